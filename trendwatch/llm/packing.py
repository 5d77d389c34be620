"""Packing along a space-filling curve.

A document's hashed token vector is projected to a few dimensions; its cell on a Hilbert curve is its key. Documents
are range-sorted by key (copies of a document share one, so a hash of the row follows it and no range is hot), and the
curve is read as one stream of ids, cut every ``length``: neighbours on the curve share sequences. The stream's rest is
cut into powers of two, so no sequence is padded. Each range's place in the stream comes from the ranges' totals (one
number a range on the driver).

Cases: null text counts as empty (its only id is the end id); repeated rows and repeated or null ids stay documents of
their own; an empty table gives an empty result; a document of any length is cut as often as needed; extra columns are
ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace, partitions_for, range_bounds, range_bucket
from trendwatch.llm.tokens import encoder, give_back, slices

LENGTH = 2048
END_ID = 1
DIMS, LEVELS, HASHED = 3, 10, 256
FINE = 8


def hilbert(cells: np.ndarray, levels: int) -> np.ndarray:
    """Hilbert keys of integer cells [n, dims] on a grid of 2**levels a side: Gray-code rotations undone level by level."""
    x = cells.astype(np.int64).T.copy()
    dims = len(x)
    top = 1 << (levels - 1)
    q = top
    while q > 1:
        low = q - 1
        for i in range(dims):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(on, low, swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    twist, q = np.zeros(x.shape[1], np.int64), top
    while q > 1:
        twist ^= np.where(x[-1] & q, q - 1, 0)
        q >>= 1
    x ^= twist
    key = np.zeros(x.shape[1], np.int64)
    for level in reversed(range(levels)):
        for i in range(dims):
            key = key << 1 | (x[i] >> level & 1)
    return key


def curve_keys(ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Curve keys of documents from their ids: signed hashing to a wide vector, unit length, a fixed projection."""
    rng = np.random.default_rng(7)
    project = rng.normal(size=(HASHED, DIMS))
    mixed = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    lane, sign = (mixed >> np.uint64(40)).astype(np.int64) % HASHED, (mixed >> np.uint64(33) & np.uint64(1)).astype(np.float64) * 2 - 1
    doc = np.repeat(np.arange(len(sizes)), sizes)
    wide = np.bincount(doc * HASHED + lane, sign, len(sizes) * HASHED).reshape(len(sizes), HASHED)
    wide /= np.maximum(np.linalg.norm(wide, axis=1, keepdims=True), 1e-9)
    cell = np.floor((1 << LEVELS) / (1 + np.exp(-2 * wide @ project))).astype(np.int64).clip(0, (1 << LEVELS) - 1)
    return hilbert(cell, LEVELS)


def _tokenize(tokenizer: str, end: int, plain_specials: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer, plain_specials)
        for b in batches:
            for s in slices(b, "_text"):
                ids, n = enc.encode(s.column("_text"), end)
                key = curve_keys(ids, n)
                raw = ids.astype("<u2" if enc.dtype == np.uint16 else "<u4").tobytes()
                off = np.append(0, np.cumsum(n)) * (len(raw) // max(1, len(ids)))
                blob = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(n), [None, pa.py_buffer(off.astype(np.int64)), pa.py_buffer(raw)]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([s.column("_id"), s.column("_h"), pa.array(key), pa.array(n), blob], ["doc_id", "h", "key", "n", "ids"])
        give_back()

    return run


def tail_cuts(rest: int) -> list[int]:
    """Lengths, powers of two from the largest, of the sequences that hold the stream's rest."""
    return [1 << k for k in reversed(range(rest.bit_length())) if rest >> k & 1]


def _pieces(length: int, bases: dict[int, int], total: int):
    full = total // length
    edges = full * length + np.append(0, np.cumsum(tail_cuts(total % length))).astype(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pos = None
        for b in batches:
            rows = []
            for part, doc, n, blob in zip(*(b.column(k).to_pylist() for k in ("range", "doc_id", "n", "ids"))):
                pos = bases[part] if pos is None else pos
                ids = np.frombuffer(blob, "<u2" if len(blob) == 2 * n else "<u4").astype("<u4")
                at = 0
                while at < n:
                    if pos < full * length:
                        seq, inside = divmod(pos, length)
                        room = length - inside
                    else:
                        k = int(np.searchsorted(edges, pos, side="right")) - 1
                        seq, inside, room = full + k, pos - int(edges[k]), int(edges[k + 1]) - pos
                    take = min(room, n - at)
                    rows.append((doc, at, take, zlib.crc32(ids[at : at + take].tobytes()), n, seq, inside))
                    at += take
                    pos += take
            if rows:
                cols = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, ws: Workspace, tokenizer: str, end: int = END_ID, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", plain_specials: bool = False) -> DataFrame:
    """Per piece ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset``."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), text.alias("_text"), F.xxhash64(F.col(id_col), text).alias("_h"))
    coded = ws.save(rows.mapInArrow(_tokenize(tokenizer, end, plain_specials), "doc_id long, h long, key long, n long, ids binary"), "coded")
    spread = F.shiftleft("key", 63 - DIMS * LEVELS).bitwiseOR(F.shiftrightunsigned("h", DIMS * LEVELS + 1))
    coded = coded.withColumn("place", spread)
    parts = partitions_for(docs)
    bounds = range_bounds(coded.select("place"), "place", FINE * parts)
    fine = coded.withColumn("fine", range_bucket(F.col("place"), bounds))
    totals = {r["fine"]: r["n"] for r in fine.groupBy("fine").agg(F.sum("n").alias("n")).collect()}  # FINE numbers a task
    target, run, bases, range_of = max(1, -(-sum(totals.values()) // parts)), 0, {}, []
    for k in range(len(bounds) + 1):  # consecutive fine ranges make one range of about equal ids
        range_of.append(run // target)
        bases.setdefault(run // target, run)
        run += totals.get(k, 0)
    ranged = fine.withColumn("range", F.get(F.from_json(F.lit(str(range_of)), "array<int>"), F.col("fine")))
    ordered = ranged.select("range", "place", "h", "doc_id", "n", "ids").repartitionById(range_of[-1] + 1, F.col("range")).sortWithinPartitions("place", "h", "doc_id")
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return ordered.mapInArrow(_pieces(length, bases, run), schema)
