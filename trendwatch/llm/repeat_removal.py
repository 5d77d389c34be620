"""Suffix-array dedup: every byte covered by a string of ``length`` bytes that also starts elsewhere is removed.

A collection-wide column-wise construction needs as many passes over the whole collection as its longest text has
symbols. Here the collection is first cut, without loss, into groups in which equal strings must meet:

1. every string of ``length`` bytes has an anchor (the least gram hash in it); equal strings have equal anchors at
   equal distance. An anchor and the run of starts that belong to it make one window of text;
2. windows whose anchor occurs once are done; the others are shuffled by anchor, and one column-wise construction runs
   over the windows of a group, aligned at the anchor: one symbol per window and round, order and common prefixes
   updated (``columnwise``). Between the steps lie sequential tables in the shared folder;
3. starts found are merged into removed runs by document.

Within a group all comparison is of bytes; hashes only route. Windows that repeat inside one document are settled, by
bytes, where the document is read. An anchor with more than ``group_cap`` windows (memory of one task) is split: its
strings are told apart by their SHA-256 (the identity exact dedup uses for whole texts), counted with partial
aggregation, so no task meets a whole hot group and no string is left out.

``min_words``: only removed runs of at least so many words (``[^\\x20\\x09-\\x0D]+``) go, shorter ones stay; 0 removes all.

Cases: null text counts as empty; texts shorter than ``length`` are left alone; repeated rows and repeated or null ids
are documents of their own, so each copy of a long text is removed wholly; an empty table gives an empty result; extra
columns are ignored. Kept bytes may start or end inside a character: ``kept_text`` drops such broken characters.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm import columnwise, windows
from trendwatch.llm.common import Workspace, keyed, partitions_for

LENGTH = 400
GROUP_CAP = 65_536
BLOCK_WINDOWS = 16_384
STRINGS = 1 << 17
_WORD = re.compile(rb"[^\x20\x09-\x0d]+")

_ANCHORS = "rk long, h long, p int, first int, last int"
_WINDOWS = "h long, rk long, p int, first int, win binary"
_RUNS = "rk long, first int, last int"


def _settle_inside(doc, h, p, first, last, raw, off, length):
    """Windows that stand twice in one document: all but one go, and all are known to repeat."""
    settled = np.zeros(len(doc), bool)
    drop = np.zeros(len(doc), bool)
    order = np.lexsort((h, doc))
    same = (doc[order][1:] == doc[order][:-1]) & (h[order][1:] == h[order][:-1])
    if same.any():
        member = np.zeros(len(order), bool)
        member[1:] |= same
        member[:-1] |= same
        seen: dict[tuple, int] = {}
        for i in order[member]:
            key = (doc[i], p[i] - first[i], raw[first[i] : last[i] + length].tobytes())
            if key in seen:
                settled[i] = settled[seen[key]] = drop[i] = True
            else:
                seen[key] = i
    return settled, drop


def _find_anchors(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, off = windows.text_buffer(b.column(1))
            rk = b.column(0).to_numpy(zero_copy_only=False)
            doc, h, p, first, last = windows.anchors(raw, off, length)
            settled, drop = _settle_inside(doc, h, p, first, last, raw, off, length)
            start = off[doc]
            cols = [rk[doc], h, p - start, first - start, last - start]
            for keep, known in ((~drop, False), (settled, True)):
                c = [x[keep] for x in cols]
                hs = pa.array(c[1], pa.int64(), mask=np.full(len(c[1]), known))
                yield pa.RecordBatch.from_arrays([pa.array(c[0], pa.int64()), hs, *[pa.array(x.astype(np.int32)) for x in c[2:]]], ["rk", "h", "p", "first", "last"])

    return run


def _cut_windows(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, off = windows.text_buffer(b.column("_text"))
            rk, lists = b.column("_rk").to_numpy(zero_copy_only=False), b.column("c")
            flat, sizes = lists.flatten(), np.diff(np.asarray(lists.offsets))
            doc = np.repeat(np.arange(len(rk)), sizes)
            h, p, first, last = (flat.field(k).to_numpy(zero_copy_only=False) for k in ("h", "p", "first", "last"))
            for lo in range(0, len(doc), BLOCK_WINDOWS):
                s = slice(lo, lo + BLOCK_WINDOWS)
                win = [raw[a : z + length].tobytes() for a, z in zip(off[doc[s]] + first[s], off[doc[s]] + last[s])]
                yield pa.RecordBatch.from_arrays([pa.array(h[s]), pa.array(rk[doc[s]]), pa.array(p[s]), pa.array(first[s]), pa.array(win, pa.binary())], ["h", "rk", "p", "first", "win"])

    return run


def _construct(length: int, block: int):
    """Over windows sorted by anchor: whole groups are gathered to about ``block`` windows, then constructed at once."""

    def solve(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(parts)
        h, rk, p, first = (t.column(k).to_numpy() for k in ("h", "rk", "p", "first"))
        hit = columnwise.shared_strings(h, (p - first).astype(np.int64), t.column("win").to_pylist(), length)
        text, top, bottom = columnwise.runs(hit)
        shift = p[text] - (hit.shape[0] - 1)
        return pa.RecordBatch.from_arrays([pa.array(rk[text], pa.int64()), pa.array((top + shift).astype(np.int32)), pa.array((bottom + shift).astype(np.int32))], ["rk", "first", "last"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        count = 0
        for b in batches:
            while b.num_rows:
                h = b.column(0).to_numpy()
                ends = np.flatnonzero(np.append(h[1:] != h[:-1], False)) + 1
                if held and held[-1].column(0)[-1].as_py() != h[0]:
                    ends = np.append(0, ends)
                ready = ends[ends + count >= block]
                if not len(ready):
                    held.append(b)
                    count += b.num_rows
                    break
                cut = int(ready[0])
                if cut:
                    held.append(b.slice(0, cut))
                yield solve(held)
                held, count, b = [], 0, b.slice(cut)
        if held:
            yield solve(held)

    return run


def _string_digests(length: int):
    """SHA-256 of every string of the windows, a bounded number of strings a batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sha = hashlib.sha256
        for b in batches:
            rk, first, win = (b.column(k).to_pylist() for k in ("rk", "first", "win"))
            lo = 0
            while lo < len(win):
                hi, held = lo, 0
                while hi < len(win) and held < STRINGS:
                    held += len(win[hi]) - length + 1
                    hi += 1
                count = [len(w) - length + 1 for w in win[lo:hi]]
                digests = [sha(w[k : k + length]).digest() for w, n in zip(win[lo:hi], count) for k in range(n)]
                starts = np.concatenate([np.arange(f, f + n) for f, n in zip(first[lo:hi], count)])
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(rk[lo:hi], np.int64), count)), pa.array(starts.astype(np.int32)), pa.array(digests, pa.binary())], ["rk", "first", "digest"])
                lo = hi

    return run


def repeated_runs(rows: DataFrame, ws: Workspace, length: int = LENGTH, group_cap: int = GROUP_CAP, block: int = BLOCK_WINDOWS) -> DataFrame:
    """Runs ``rk, first, last`` of starts whose string also starts elsewhere, for rows ``_rk, _text``."""
    parts = partitions_for(rows)
    found = ws.save(rows.select("_rk", "_text").mapInArrow(_find_anchors(length), _ANCHORS), "anchors")
    known = found.filter("h is null").select("rk", "first", "last")
    often = ws.save(found.filter("h is not null").groupBy("h").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"), "often")
    hot = often.filter(F.col("n") > group_cap).limit(1).count() > 0

    def cut(which: DataFrame) -> DataFrame:
        near = found.filter("h is not null").join(which.select("h"), "h", "left_semi")
        lists = near.groupBy("rk").agg(F.collect_list(F.struct("h", "p", "first", "last")).alias("c"))
        return rows.join(lists, rows["_rk"] == lists["rk"]).select("_rk", "_text", "c").mapInArrow(_cut_windows(length), _WINDOWS)

    groups = cut(often.filter(F.col("n") <= group_cap)).repartition(parts, "h").sortWithinPartitions("h")
    out = known.unionByName(groups.mapInArrow(_construct(length, block), _RUNS))
    if hot:
        strings = ws.save(cut(often.filter(F.col("n") > group_cap)).mapInArrow(_string_digests(length), "rk long, first int, digest binary"), "hot-strings")
        twice = ws.save(strings.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"), "hot-twice")
        out = out.unionByName(strings.join(twice, "digest", "left_semi").select("rk", "first", F.col("first").alias("last")))
    out = ws.save(out, "runs")
    ws.drop(often, found)
    return out


def _apply(length: int, min_words: int, with_text: bool, more: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, off = windows.text_buffer(b.column("_text"))
            lists = b.column("c")
            sizes = np.diff(np.asarray(lists.offsets))
            at = np.append(0, np.cumsum(sizes))
            flat = lists.flatten()
            firsts, lasts = (flat.field(k).to_numpy(zero_copy_only=False) for k in ("first", "last"))
            removed, spans, digest, texts, edges = [], [], [], [], []
            for i in range(b.num_rows):
                data = raw[off[i] : off[i + 1]].tobytes()
                kept, pos, gone, own = [], 0, 0, []
                if sizes[i]:
                    a, z = firsts[at[i] : at[i + 1]], lasts[at[i] : at[i + 1]].astype(np.int64) + length
                    o = np.argsort(a, kind="stable")
                    a, z = a[o], np.maximum.accumulate(z[o])
                    new = np.flatnonzero(np.append(True, a[1:] > z[:-1]))
                    for s, e in zip(a[new], np.append(z[new[1:] - 1], z[-1])):
                        if min_words and len(_WORD.findall(data, int(s), int(e))) < min_words:
                            continue
                        own.append({"start": int(s), "end": int(e)})
                        kept.append(data[pos:s])
                        gone += int(e - s)
                        pos = int(e)
                kept.append(data[pos:])
                rest = b"".join(kept)
                removed.append(gone)
                spans.append(len(own))
                digest.append(hashlib.sha256(rest).hexdigest())
                edges.append(own)
                texts.append(rest.decode("utf-8", "ignore") if with_text else None)
            yield pa.RecordBatch.from_arrays(
                [b.column("_id"), pa.array(np.diff(off)), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(digest, pa.string()), pa.array(edges, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), pa.array(texts, pa.string()), b.column("_rk"), *([b.column("_more")] if more else [])],
                ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept_text", "_rk", *(["_more"] if more else [])],
            )

    return run


def remove_repeats(docs: DataFrame, ws: Workspace, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, group_cap: int = GROUP_CAP, block: int = BLOCK_WINDOWS, with_text: bool = True, carry: tuple[str, ...] = (), min_words: int = 0) -> DataFrame:
    """Per document ``doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans, kept_text`` (and the row key ``_rk``, and
    the carried columns in a struct ``_more``)."""
    rows = keyed(docs, ws, id_col, text_col, carry)
    out = repeated_runs(rows, ws, length, group_cap, block)
    lists = out.groupBy("rk").agg(F.collect_list(F.struct("first", "last")).alias("c"))
    empty = F.expr("cast(array() as array<struct<first:int,last:int>>)")
    joined = rows.join(lists, rows["_rk"] == lists["rk"], "left").select("_rk", "_id", "_text", F.coalesce("c", empty).alias("c"), *(["_more"] if carry else []))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:long,end:long>>, kept_text string, _rk long"
    schema += f", _more {rows.schema['_more'].dataType.simpleString()}" if carry else ""
    return joined.mapInArrow(_apply(length, min_words, with_text, bool(carry)), schema)
