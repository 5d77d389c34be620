"""SimHash near-dedup with covering locality-sensitive hashing.

A fingerprint bit is set when it is set in over half of the 64-bit hashes of the text's word shingles. Two fingerprints
link when at most ``radius`` bits differ. Candidates come from structured masks: give every bit position a non-zero
vector of radius + 1 bits; for every non-zero vector v, the mask of v holds the positions whose vector has an odd inner
product with v. ``radius`` differing positions put ``radius`` equations on radius + 1 unknowns, so some v has none of
them in its mask: every linked pair agrees on the masked bits of at least one of 2^(radius+1) - 1 tables, with no misses.

Copies fall together first (work is on distinct fingerprints). A bucket is searched breadth-first and emits a spanning
forest, never its pairs. Buckets above ``bucket_cap`` are covered again on the bits not yet fixed, at most twice more;
then all but about 8 bits are fixed, so a bucket has at most a few hundred distinct fingerprints. That is exact.

Cases: null text counts as empty; a text without words has fingerprint zero and links like any other; texts shorter
than a shingle are one shingle; repeated rows and ids stay rows of their own; a component whose ids are all null has a
null component_id; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace
from trendwatch.llm.components import connected_components

SHINGLE_WORDS = 4
RADIUS = 4
BUCKET_CAP = 4096
SEED = 42
SLOTS = 64


def fingerprint(text: bytes, words: int = SHINGLE_WORDS) -> int:
    """Unsigned 64-bit fingerprint of UTF-8 bytes."""
    w = text.lower().split()
    if not w:
        return 0
    joined, n = b" ".join(w), max(1, len(w) - words + 1)
    ends = list(accumulate(len(x) + 1 for x in w))
    starts = [0, *ends[: n - 1]]
    ends = ends[words - 1 :] if len(w) >= words else ends[-1:]
    votes = np.zeros(64, np.int64)
    h = xxhash.xxh64_intdigest
    for lo in range(0, n, 1 << 14):
        hashes = np.array([h(joined[a : z - 1], SEED) for a, z in zip(starts[lo : lo + (1 << 14)], ends[lo : lo + (1 << 14)])], np.uint64)
        votes += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > n, bitorder="little").view(np.uint64)[0])


def _fingerprints(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [fingerprint(t or b"", words) for t in b.column(1).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.array(found, np.uint64).view(np.int64))], ["doc_id", "fp"])

    return run


def covering_masks(positions: list[int], radius: int) -> list[int]:
    """Masks over the given bit positions, one for each non-zero vector of radius + 1 bits, as signed 64-bit integers."""
    size = (1 << (radius + 1)) - 1
    out = []
    for v in range(1, size + 1):
        mask = sum(1 << p for i, p in enumerate(positions) if ((1 + i % size) & v).bit_count() & 1)
        out.append(mask - (1 << 64) if mask >> 63 else mask)
    return out


def _bits(mask: int) -> list[int]:
    return [p for p in range(64) if not mask >> p & 1]


def _forest(radius: int):
    """Over fingerprints sorted by bucket: edges of a spanning forest of each bucket's links."""

    def small(fp: np.ndarray, bucket: np.ndarray, most: int) -> list[np.ndarray]:
        out = []
        for s in range(1, most):
            i = np.flatnonzero((bucket[s:] == bucket[:-s]))
            if not len(i):
                break
            i = i[np.bitwise_count(fp[i] ^ fp[i + s]) <= radius]
            out.append(np.stack([fp[i], fp[i + s]], 1))
        return out

    def large(fp: np.ndarray) -> list[np.ndarray]:
        out, left = [], fp
        while len(left):
            queue, left = [left[0]], left[1:]
            while queue and len(left):
                x = queue.pop()
                near = np.bitwise_count(left ^ x) <= radius
                if near.any():
                    got = left[near]
                    out.append(np.stack([np.full(len(got), x), got], 1))
                    queue.extend(got)
                    left = left[~near]
        return out

    def solve(mask: np.ndarray, key: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        new = np.append(True, (mask[1:] != mask[:-1]) | (key[1:] != key[:-1]))
        bucket = np.cumsum(new) - 1
        sizes = np.bincount(bucket)
        few = sizes[bucket] <= 16
        out = small(fp[few], bucket[few], 16)
        starts = np.flatnonzero(new)
        for k in np.flatnonzero(sizes > 16):
            out += large(fp[starts[k] : starts[k] + sizes[k]])
        e = np.concatenate(out) if out else np.zeros((0, 2), np.uint64)
        e = np.unique(np.sort(e, axis=1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(e[:, i].view(np.int64)) for i in (0, 1)], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 3
        for b in batches:
            held = [np.concatenate([x, b.column(i).to_numpy()]) for i, x in enumerate(held)]
            change = np.flatnonzero((held[0][1:] != held[0][:-1]) | (held[1][1:] != held[1][:-1]))
            if len(held[0]) >= 1 << 16 and len(change):
                cut = int(change[-1]) + 1
                yield solve(held[0][:cut], held[1][:cut], held[2][:cut].view(np.uint64))
                held = [x[cut:] for x in held]
        if len(held[0]):
            yield solve(held[0], held[1], held[2].view(np.uint64))

    return run


def near_pairs_forest(fps: DataFrame, ws: Workspace, radius: int = RADIUS, bucket_cap: int = BUCKET_CAP) -> DataFrame:
    """Edges ``a, b`` between distinct fingerprints (``fp long``) that connect exactly what the links connect."""
    masks, rows, out = covering_masks(list(range(64)), radius), None, None
    rows = fps.select("fp", F.explode(F.array(*[F.lit(m) for m in masks])).alias("mask"))
    for depth in range(3):
        rows = rows.select("mask", F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp")
        sizes = rows.groupBy("mask", "key").agg(F.count(F.lit(1)).alias("n"))
        hot = ws.save(sizes.filter(F.col("n") > bucket_cap).select("mask", "key"), f"hot-{depth}") if depth < 2 else None
        again = hot is not None and hot.limit(1).count() > 0
        plain = rows.join(hot, ["mask", "key"], "left_anti").select("mask", "key", "fp") if again else rows
        forest = plain.repartition("mask", "key").sortWithinPartitions("mask", "key", "fp").mapInArrow(_forest(radius), "a long, b long")
        out = forest if out is None else out.unionByName(forest)
        if not again:
            return out
        nxt = [(m, m | x) for m in set(masks) for x in covering_masks(_bits(m), radius)]
        deeper = F.broadcast(fps.sparkSession.createDataFrame(nxt, "mask long, deeper long"))  # 31^2 or 31^3 rows
        rows = rows.join(hot, ["mask", "key"], "left_semi").join(deeper, "mask").select("fp", F.col("deeper").alias("mask"))
        masks = [x for _, x in nxt]
    return out


def simhash_components(docs: DataFrame, ws: Workspace, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE_WORDS, radius: int = RADIUS, bucket_cap: int = BUCKET_CAP) -> DataFrame:
    """Per row ``doc_id, fp (signed), component_id``: the least id that links lead to, itself included."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("t"))
    prints = ws.save(rows.mapInArrow(_fingerprints(words), "doc_id long, fp long"), "fingerprints")
    distinct = ws.save(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    edges = near_pairs_forest(distinct.select("fp"), ws, radius, bucket_cap)
    roots = ws.save(connected_components(edges, ws), "roots")
    slot = F.pmod(F.xxhash64("fp"), F.lit(SLOTS)).alias("slot")  # a component may hold very many fingerprints
    placed = ws.save(distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"), slot), "placed")
    some = ws.save(placed.groupBy("root", "slot").agg(F.min("least").alias("least")), "slots")
    least = ws.save(some.groupBy("root").agg(F.min("least").alias("component_id")), "least")
    by_slot = ws.save(some.select("root", "slot").join(least, "root"), "slot-labels")
    labels = ws.save(placed.join(by_slot, ["root", "slot"]).select("fp", "component_id"), "labels")
    return prints.join(labels, "fp").select("doc_id", "fp", "component_id")
