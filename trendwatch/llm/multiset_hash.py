"""Document fingerprints: a homomorphic hash of the multiset of a text's paragraphs (lines).

Each paragraph is hashed to a wide vector; a fingerprint is the sum of its paragraphs' vectors, lane by lane, modulo
powers of two. So it doesn't depend on their order, and paragraphs are inserted and deleted by adding and subtracting.
The vector has two parts: ``LANES`` uniform 32-bit lanes (modulo 2^32) decide equality, and ``SKETCH`` signed lanes (modulo
2^32 too) to which every five-word shingle of the paragraph adds +1 or -1 in one lane chosen by its hash. The squared
length of the difference of two sketches estimates the number of shingles in which two texts differ, whence a likeness
between 0 and 1 (1 for equal fingerprints).

Cases: null text counts as empty, which is one empty paragraph; paragraphs shorter than a shingle are one shingle;
repeated rows and ids stay rows (those that share an id are ordered by a hash of their text); null ids come first; a
lone document is its own next one; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import in_ranges, partitions_for

LANES = 32
SKETCH = 256
WORDS = 5


class Fingerprint:
    """A sum of paragraph vectors. ``+`` and ``-`` are those of multisets of paragraphs."""

    __slots__ = ("exact", "sketch")

    def __init__(self, exact: np.ndarray | None = None, sketch: np.ndarray | None = None):
        self.exact = np.zeros(LANES, np.uint32) if exact is None else exact
        self.sketch = np.zeros(SKETCH, np.int32) if sketch is None else sketch

    @classmethod
    def of(cls, text: str) -> Fingerprint:
        exact, hashes = np.zeros(LANES, np.uint32), []
        h = xxhash.xxh64_intdigest
        for p in text.split("\n"):
            raw = p.encode()
            exact += np.frombuffer(hashlib.shake_128(raw).digest(4 * LANES), "<u4")
            w = raw.split()
            if len(w) <= WORDS:
                hashes.append(h(b" ".join(w)))
            else:
                hashes.extend([h(b" ".join(w[i : i + WORDS])) for i in range(len(w) - WORDS + 1)])
        v = np.array(hashes, np.uint64)
        lane, sign = (v % np.uint64(SKETCH)).astype(np.int64), (v >> np.uint64(40) & np.uint64(1)).astype(np.float64) * 2 - 1
        total = np.bincount(lane, sign, SKETCH).astype(np.int64)
        return cls(exact, total.astype(np.int32))

    def __add__(self, other: Fingerprint) -> Fingerprint:
        return Fingerprint(self.exact + other.exact, self.sketch + other.sketch)

    def __sub__(self, other: Fingerprint) -> Fingerprint:
        return Fingerprint(self.exact - other.exact, self.sketch - other.sketch)

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Fingerprint) and bool((self.exact == other.exact).all() and (self.sketch == other.sketch).all())

    __hash__ = None

    def text(self) -> str:
        return base64.b64encode(self.exact.astype("<u4").tobytes() + self.sketch.astype("<i4").tobytes()).decode()

    @classmethod
    def parse(cls, text: str) -> Fingerprint:
        raw = base64.b64decode(text)
        return cls(np.frombuffer(raw, "<u4", LANES).copy(), np.frombuffer(raw, "<i4", SKETCH, 4 * LANES).copy())

    def near(self, other: Fingerprint) -> float:
        if self == other:
            return 1.0
        square = lambda x: float((x.astype(np.float64) ** 2).sum())
        both = square(self.sketch) + square(other.sketch)
        return min(1.0, max(0.0, 1 - square(self.sketch.astype(np.float64) - other.sketch) / both)) if both else 0.0


def _edit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over one range in order (its rows, then a copy of the row after them): each row with its next one."""
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    last, done = None, False

    def row(now: tuple, text: str, print_: Fingerprint) -> tuple:
        doc, own, mine = now
        half = len(own) // 2
        edited = own[: len(own) - half] + text[:half]
        changed = Fingerprint.of(edited)
        return doc, len(own), hashlib.sha256(edited.encode()).hexdigest(), mine.text(), changed.text(), mine.near(changed), mine.near(print_)

    for b in batches:
        rows = []
        for doc, text, copy in zip(*(b.column(k).to_pylist() for k in ("_id", "_text", "copy"))):
            if copy and (last is None or done):
                continue
            print_ = Fingerprint.of(text)
            if last is not None:
                rows.append(row(last, text, print_))
            last, done = (doc, text, print_), copy
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()])], names)


def fingerprint_edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited text (second half replaced by the beginning of the next document).

    Rows are dealt to ranges of ids; the first row of every range goes to the range before as well (that of the first range
    to the last), so one shuffle brings each row and its next one together. The first rows are found by one narrow aggregate,
    a row a range (``MAX_RANGES`` at most).
    """
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"))
    ranged, ranges = in_ranges(rows, "_id", F.xxhash64("_text"), partitions_for(docs))
    place = F.col("_o").cast("decimal(38,0)") * F.lit(1 << 32) + F.shiftright(F.col("_tie"), 32)  # a number, so that the aggregate hashes
    ranged = ranged.withColumn("_place", place.cast("decimal(38,0)"))
    firsts = sorted((r["range"], r["first"]) for r in ranged.groupBy("range").agg(F.min("_place").alias("first")).collect())
    copies = [(p, firsts[k - 1][0]) for k, (_, p) in enumerate(firsts)]
    marks = F.broadcast(docs.sparkSession.createDataFrame(copies, "_place decimal(38,0), copy_to int"))
    places = F.filter(F.array(F.struct(F.col("range"), F.lit(False).alias("copy")), F.struct(F.col("copy_to").alias("range"), F.lit(True).alias("copy"))), lambda p: p["range"].isNotNull())
    dealt = ranged.join(marks, "_place", "left").select("_id", "_text", "_o", "_tie", F.explode(places).alias("p")).select("_id", "_text", "_o", "_tie", "p.range", "p.copy")
    ordered = dealt.repartitionById(ranges, F.col("range")).sortWithinPartitions("copy", "_o", "_tie")
    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return ordered.select("_id", "_text", "copy").mapInArrow(_edit, schema)
