"""WARC writing, and reading by verified record boundaries.

Writing: one record a page, an HTTP response block with the page's bytes. Of equal payloads of at least ``smallest``
bytes the one with the largest id is a response, the others are revisit records (identical payload digest) that refer
to it; payloads are told apart by SHA-256 (two payloads of one SHA-1 are public). Records are written by Spark's own text sink (record terminator as line separator), so the commit protocol holds.

Reading: files are read in byte ranges by any number of tasks. A range's task looks for record magic and takes every
place with a well-formed header as a candidate; the candidate's lengths give its successor's offset. Magic inside a
payload makes false candidates, so only what the chain from offset 0 reaches counts: chains are shortened inside a
range to the offset where they leave it, and pointer jumping over these (reach doubles each round) finds the true first
record of every range. Each range is then parsed from its true first record on.

Cases: null html counts as empty, null url is an empty URI; line breaks in a url are escaped; null ids give records with
an empty id; rows that repeat the id (and url) of a group's response are responses too; a header is read to its
end however long it is; a record cut off by the end of its file isn't returned, and a chain that otherwise leads to no
record is an error; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.llm.common import RangeReader, Workspace, list_files, shuffle_partitions

MAGIC = b"WARC/1.0\r\n"
END = "\r\n\r\n"
HEAD_END = END.encode()
SMALLEST = 1000
RANGE_BYTES = 16 << 20
HEADER_BYTES = 64 << 10
URN = "urn:x-page:"
_LENGTH = re.compile(rb"\r\nContent-Length:[ \t]*(\d+)[ \t]*\r\n", re.I)


def warc_records(pages: DataFrame, ws: Workspace, smallest: int = SMALLEST) -> DataFrame:
    """Column ``value``: each page's record without its terminator."""
    page, html = F.col("page_id"), F.coalesce(F.col("html").cast("string"), F.lit(""))
    url = F.regexp_replace(F.regexp_replace(F.coalesce(F.col("url").cast("string"), F.lit("")), "\r", "%0D"), "\n", "%0A")
    rows = pages.select(page.cast("long").alias("page_id"), url.alias("url"), html.alias("html")).withColumns({"digest": F.sha1("html"), "same": F.sha2("html", 256), "bytes": F.octet_length("html")})
    me = F.struct("page_id", "url")
    groups = rows.filter(F.col("bytes") >= smallest).groupBy("same").agg(F.max(me).alias("best"), F.count(F.lit(1)).alias("n"))
    groups = ws.save(groups.filter("n > 1").select("same", "best"), "repeated-payloads")  # written: its size decides how it is joined
    joined = rows.join(groups, "same", "left")
    revisit = F.col("best").isNotNull() & ~me.eqNullSafe(F.col("best"))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("bytes").cast("string"), F.lit(END))
    block = F.when(revisit, http).otherwise(F.concat(http, F.col("html")))
    urn = lambda c: F.concat(F.lit(f"<{URN}"), F.coalesce(c.cast("string"), F.lit("")), F.lit(">\r\n"))
    again = F.when(revisit, F.concat(F.lit("WARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest\r\nWARC-Refers-To: "), urn(F.col("best.page_id")))).otherwise(F.lit(""))
    head = F.concat(
        F.lit(MAGIC.decode() + "WARC-Type: "), F.when(revisit, F.lit("revisit")).otherwise(F.lit("response")), F.lit("\r\nWARC-Record-ID: "), urn(F.col("page_id")),
        F.lit("WARC-Date: 1970-01-01T00:00:00Z\r\nWARC-Target-URI: "), F.col("url"), F.lit("\r\nWARC-Payload-Digest: sha1:"), F.col("digest"), F.lit("\r\n"), again,
        F.lit("Content-Type: application/http; msgtype=response\r\nContent-Length: "), F.octet_length(block).cast("string"), F.lit(END),
    )
    return joined.select(F.concat(head, block).alias("value"))


def write_warc(pages: DataFrame, ws: Workspace, smallest: int = SMALLEST) -> str:
    path = ws.path("warc")
    warc_records(pages, ws, smallest).write.option("lineSep", END).text(path)
    return path


def _header(f: RangeReader, data: bytes, base: int, off: int, uri: str) -> tuple[int, int] | None:
    """(block start, end of the record) of the record at ``off``; None where the file ends before its header does."""
    at, size = off - base, HEADER_BYTES
    stop = data.find(HEAD_END, at) if data.startswith(MAGIC, at) else -1
    while stop < 0:  # not within what was read: growing steps, as far as the header goes
        data, at = f.read(off, size), 0
        if not data.startswith(MAGIC) and not MAGIC.startswith(data):
            raise ValueError(f"no record at offset {off} of {uri}")
        stop = data.find(HEAD_END)
        if stop < 0 and len(data) < size:
            return None
        size *= 4
    found = _LENGTH.search(data, at, stop + 2)
    if not found:
        raise ValueError(f"no length in the record at offset {off} of {uri}")
    block = off + stop + 4 - at
    return block, block + int(found[1]) + 4


def _candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(uri, offset, offset at which its chain leaves the range) of every candidate of each range."""
    for b in batches:
        for uri, start, end in zip(*(b.column(i).to_pylist() for i in range(3))):
            f = RangeReader(uri)
            data = f.read(start, end - start + len(MAGIC) - 1)
            offs = [m.start() for m in re.finditer(re.escape(MAGIC), data)]
            step = HEADER_BYTES
            while offs and data.find(HEAD_END, offs[-1]) < 0 and (more := f.read(start + len(data), step)):
                data, step = data + more, step * 4
            leave: dict[int, int] = {}
            stop, length, before = -1, None, len(data)
            for at in reversed(offs):  # what was found for the place behind counts where nothing comes earlier
                here = data.find(HEAD_END, at, before)
                stop, length, before = here if here >= 0 else stop, _LENGTH.search(data, at, before) or length, at
                if stop >= 0 and length and length.end() <= stop + 2:
                    to = start + stop + 8 + int(length[1])
                    leave[start + at] = leave.get(to, to)
            if start == 0:
                _header(f, data, 0, 0, uri)  # a file that doesn't begin with a record is refused
            f.close()
            yield pa.RecordBatch.from_arrays([pa.array([uri] * len(leave), pa.string()), pa.array(list(leave), pa.int64()), pa.array(list(leave.values()), pa.int64())], ["uri", "off", "to"])


def true_entries(ranges: DataFrame, ws: Workspace) -> DataFrame:
    """(uri, off): the first reachable record of every range that has one."""
    jumps = ws.save(ranges.mapInArrow(_candidates, "uri string, off long, to long"), "candidates")
    reach = ranges.filter("start = 0").select("uri", F.lit(0).cast("long").alias("off"))
    useful = jumps.select("uri", F.col("to").alias("off")).distinct().unionByName(reach)
    jumps = ws.save(jumps.join(useful, ["uri", "off"], "left_semi"), "jumps-0")
    reach, known, k = ws.save(reach.join(jumps, ["uri", "off"], "left_semi"), "reach-0"), -1, 0
    while (now := reach.count()) != known:
        known, k = now, k + 1
        ahead = reach.join(jumps, ["uri", "off"]).select("uri", F.col("to").alias("off")).join(jumps.select("uri", "off"), ["uri", "off"], "left_semi")
        reach = ws.save(reach.unionByName(ahead).distinct(), f"reach-{k}")
        far = jumps.select("uri", F.col("off").alias("from"), F.col("to").alias("off")).join(jumps, ["uri", "off"])
        jumps = ws.save(far.select("uri", F.col("from").alias("off"), "to").unionByName(jumps).groupBy("uri", "off").agg(F.max("to").alias("to")), f"jumps-{k}")
    return reach


def _field(head: bytes, name: bytes) -> bytes | None:
    m = re.search(rb"\r\n" + re.escape(name) + rb":[ \t]*([^\r\n]*)", head, re.I)
    return m[1] if m else None


def _page(urn: bytes | None) -> int | None:
    m = re.fullmatch(rb"<urn:x-page:(-?\d+)>", urn or b"")
    return int(m[1]) if m else None


def _records(with_payload: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for uri, off, end in zip(*(b.column(k).to_pylist() for k in ("uri", "off", "end"))):
                f, base, out = RangeReader(uri), off, []
                data = f.read(off, end - off)
                while off < end:
                    h = _header(f, data, base, off, uri)
                    if h is None:
                        break
                    if h[1] - base <= len(data):
                        record = data[off - base : h[1] - base]
                    else:
                        record = f.read(off, h[1] - off)
                        if len(record) < h[1] - off:
                            break
                    head, block = record[: h[0] - off], record[h[0] - off : -4]
                    kind = (_field(head, b"WARC-Type") or b"").decode()
                    cut = block.find(b"\r\n\r\n")
                    payload = block[cut + 4 :]
                    if kind == "revisit":
                        size, digest = int(_field(block[: cut + 2], b"Content-Length") or 0), (_field(head, b"WARC-Payload-Digest") or b"").decode().removeprefix("sha1:")
                    else:
                        size, digest = len(payload), hashlib.sha1(payload).hexdigest()
                    out.append((_page(_field(head, b"WARC-Record-ID")), size, digest, kind, _page(_field(head, b"WARC-Refers-To")), (_field(head, b"WARC-Target-URI") or b"").decode(), payload.decode("utf-8", "replace") if with_payload else None, uri, off))
                    off = h[1]
                else:
                    _header(f, b"", off, off, uri)  # the chain goes on in another range: there is a record, or the file ends
                f.close()
                if out:
                    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url", "payload", "uri", "offset"])

    return run


def read_warc(spark: SparkSession, path: str, ws: Workspace, range_bytes: int = RANGE_BYTES, with_payload: bool = True) -> DataFrame:
    """Per record ``page_id, payload_bytes, payload_digest, record_type, refers_to, url, payload, uri, offset``."""
    files = [(u, n) for u, n in list_files(spark, path) if n]
    sizes = spark.createDataFrame(files, "uri string, size long")
    step = F.lit(range_bytes).cast("long")
    ranges = sizes.select("uri", "size", F.explode(F.sequence(F.lit(0).cast("long"), F.col("size") - 1, step)).alias("start")).select("uri", "start", F.least(F.col("start") + step, F.col("size")).alias("end"))
    total = sum(-(-n // range_bytes) for _, n in files)
    parts = max(shuffle_partitions(spark), min(total, 1 << 20))
    ranges = ws.save(ranges.repartition(parts, "uri", "start"), "ranges")
    spread = ranges.repartition(parts, "uri", "start")
    entries = true_entries(spread, ws)
    begun = entries.withColumn("start", F.expr(f"off div {range_bytes} * {range_bytes}")).groupBy("uri", "start").agg(F.min("off").alias("off"))
    todo = begun.join(ranges, ["uri", "start"]).select("uri", "off", "end").repartition(parts, "uri", "off")
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, payload string, uri string, offset long"
    return todo.mapInArrow(_records(with_payload), schema)
