"""Token-ID binary output: documents in ascending id order, encoded, written as Simple-8b files and read back.

Rows are dealt to ranges of ids (bounds are existing ids, found from the ids alone; an id with very many rows is dealt over
several ranges by the hash that orders them) and sorted there; each task writes
its files under names that follow from its range, moved into place whole, so a lost or doubled task changes nothing.
Starts come from the ranges' totals (one number a range on the driver).

Layout, little-endian: 8 bytes magic; int64 documents, ids, blocks, block size, words; then int64 doc_id, uint8
id-is-known, int64 ids of each document; uint64 block offsets; uint64 words.

Cases: null text counts as empty (its only id is the end id); null ids come first; rows that share an id are ordered by
a hash of their text; an empty table writes no files and gives an empty result; extra columns are ignored; a document
longer than a file's aim still lies in one file.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trendwatch.llm import simple8b
from trendwatch.llm.common import RangeReader, Workspace, in_ranges, partitions_for, shuffle_partitions, write_file
from trendwatch.llm.tokens import encoder, give_back, slices

MAGIC = b"TWS8IDS1"
END_ID = 2
FILE_IDS = 4 << 20


def pack_file(doc_ids: list[int | None], sizes: np.ndarray, ids: np.ndarray, block: int = simple8b.BLOCK) -> list[bytes]:
    words, offsets = simple8b.encode(ids, block)
    head = np.array([len(doc_ids), len(ids), len(offsets) - 1, block, len(words)], np.int64)
    known = np.array([d is not None for d in doc_ids], np.uint8)
    plain = np.array([d or 0 for d in doc_ids], np.int64)
    return [MAGIC, head.tobytes(), plain.tobytes(), known.tobytes(), sizes.astype(np.int64).tobytes(), offsets.tobytes(), words.tobytes()]


def unpack_file(data: bytes) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    if data[:8] != MAGIC:
        raise ValueError("not a token file")
    docs, n, blocks, block, words = np.frombuffer(data, np.int64, 5, 8)
    at = 48
    plain = np.frombuffer(data, np.int64, docs, at)
    at += 8 * docs
    known = np.frombuffer(data, np.uint8, docs, at)
    at += docs
    sizes = np.frombuffer(data[at : at + 8 * docs], np.int64)
    at += 8 * docs
    offsets = np.frombuffer(data[at : at + 8 * (blocks + 1)], np.uint64)
    at += 8 * (blocks + 1)
    ids = simple8b.decode(np.frombuffer(data[at : at + 8 * words], np.uint64), offsets, int(n), int(block))
    return [int(d) if k else None for d, k in zip(plain, known)], sizes, ids.astype(np.uint32)


def _write(folder: str, tokenizer: str, end: int, file_ids: int, plain_specials: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part, number = encoder(tokenizer, plain_specials), TaskContext.get().partitionId(), 0
        docs: list = []
        sizes: list = []
        ids: list = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal number, held
            uri = f"{folder}/part-{part:07d}-{number:05d}.tw8"
            every = np.concatenate(ids)
            write_file(uri, pack_file(docs, np.concatenate(sizes), every))
            row = {"range": part, "number": number, "uri": uri, "ids": len(every)}
            number, held = number + 1, 0
            for x in (docs, sizes, ids):
                x.clear()
            return pa.RecordBatch.from_pylist([row], pa.schema([("range", pa.int32()), ("number", pa.int32()), ("uri", pa.string()), ("ids", pa.int64())]))

        for b in batches:
            for s in slices(b, "_text"):
                got, n = enc.encode(s.column("_text"), end)
                docs.extend(s.column("_id").to_pylist())
                sizes.append(n)
                ids.append(got)
                held += len(got)
                if held >= file_ids:
                    yield flush()
        if docs:
            yield flush()
        give_back()

    return run


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for uri, start in zip(b.column("uri").to_pylist(), b.column("start").to_pylist()):
            f = RangeReader(uri)
            data = f.read(0, -1)
            f.close()
            docs, sizes, ids = unpack_file(data)
            edge = np.append(0, np.cumsum(sizes))
            raw = ids.astype("<u4")
            crc = [zlib.crc32(raw[a:z].tobytes()) for a, z in zip(edge[:-1], edge[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(start + edge[:-1]), pa.array(sizes), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])


def write_token_files(docs: DataFrame, ws: Workspace, tokenizer: str, end: int = END_ID, id_col: str = "doc_id", text_col: str = "text", file_ids: int = FILE_IDS, plain_specials: bool = False) -> DataFrame:
    """Write the files; a row for each: ``range, number, uri, ids, start`` (ids of all documents before the file)."""
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"))
    ranged, ranges = in_ranges(rows, "_id", F.xxhash64("_text"), partitions_for(docs))
    ordered = ranged.repartitionById(ranges, F.col("range")).sortWithinPartitions("_o", "_tie").select("_id", "_text")
    files = ws.save(ordered.mapInArrow(_write(ws.path("files"), tokenizer, end, file_ids, plain_specials), "range int, number int, uri string, ids long"), "manifest")
    totals = {r["range"]: r["ids"] for r in files.groupBy("range").agg(F.sum("ids").alias("ids")).collect()}  # one a range
    bases, run = [], 0
    for k in range(ranges):
        bases.append((k, run))
        run += totals.get(k, 0)
    base = F.broadcast(docs.sparkSession.createDataFrame(bases, "range int, base long"))
    before = F.sum("ids").over(Window.partitionBy("range").orderBy("number")) - F.col("ids")
    return files.join(base, "range").withColumn("start", F.col("base") + before).drop("base")


def read_token_files(files: DataFrame) -> DataFrame:
    """Per document, from the files: ``doc_id, start, n_tokens, ids_crc32``. One task decodes a few files."""
    parts = max(shuffle_partitions(files.sparkSession), files.count())
    return files.select("uri", "start").repartition(parts, "uri").mapInArrow(_read, "doc_id long, start long, n_tokens long, ids_crc32 long")
