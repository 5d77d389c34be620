"""Quality by compression: zstandard dictionaries of good and of bad labelled text.

A text is cut into windows of fixed bytes. Each window is compressed with a dictionary built from good text and with
one built from bad text; the difference of the sizes over their sum, weighted over the whole text, is its raw value,
and a logistic curve fitted by cross-fitting on the labelled sample makes it a score. A second input of the
curve is the share to which the text compresses at all (repetition compresses alike with either dictionary).

The sample is bounded: ``per_label`` rows for each label, one ``piece`` of each row. Everything else covers all rows.

Cases: null counts as empty; an empty text has the score of a text on which the dictionaries agree; rows without label
are scored alike; labels other than 0 and 1 are not learnt from; a document with several label rows counts as often;
with one label or none the score is the share of label 1 (0.5 without any); repeated rows and null ids are scored like
others; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import crc32_mod
from trendwatch.llm.training import label_counts, pieces, sampled

PER_LABEL = 3000
PIECE = 4096
WINDOW = 512
DICT_BYTES = 112 << 10
SHRINK = 200  # bytes of undecided text that each text counts as having besides its own
FRAME = 4  # bytes of a frame that hold no text
CUT = 0.3
FOLDS = 3


@dataclass(frozen=True)
class QualityModel:
    good: bytes
    bad: bytes
    weights: tuple[float, ...]
    center: tuple[float, ...]
    scale: tuple[float, ...]
    prior: float

    def sizes(self) -> _Sizes:
        return _Sizes(self.good, self.bad)

    def score(self, values: np.ndarray) -> np.ndarray:
        if not self.weights:
            return np.full(len(values), self.prior)
        z = _basis((values - np.array(self.center)) / np.array(self.scale)) @ np.array(self.weights)
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


class _Sizes:
    """Compressed sizes of a text's windows with both dictionaries and with none, made into values."""

    def __init__(self, good: bytes, bad: bytes, level: int = 3):
        make = lambda d: zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(d, dict_type=zstandard.DICT_TYPE_AUTO) if d else None, write_content_size=False, write_checksum=False, write_dict_id=False)
        self._with = [make(good), make(bad), make(b"")]

    def values(self, text: bytes) -> tuple[float, float]:
        """(bad minus good over their sum, size without dictionary over length), both drawn to (0, 1/2) for short texts."""
        g = b = p = 0
        good, bad, plain = self._with
        for i in range(0, len(text), WINDOW):
            w = text[i : i + WINDOW]
            g += len(good.compress(w)) - FRAME
            b += len(bad.compress(w)) - FRAME
            p += len(plain.compress(w)) - FRAME
        return (b - g) / (b + g + SHRINK), (p + SHRINK / 2) / (len(text) + SHRINK)


def _basis(x: np.ndarray) -> np.ndarray:
    d, r = x[:, 0], x[:, 1]
    return np.stack([np.ones(len(x)), d, r, d * d, r * r, d * r], axis=1)


def _dictionary(pieces: list[bytes], size: int) -> bytes:
    """Trained content of the pieces; the last pieces themselves where there are too few to train on."""
    try:
        return zstandard.train_dictionary(size, pieces).as_bytes()
    except zstandard.ZstdError:
        return b"".join(pieces)[-size:]


def fit_quality(docs: DataFrame, labels: DataFrame, per_label: int = PER_LABEL, piece: int = PIECE, dict_bytes: int = DICT_BYTES) -> QualityModel:
    """Fit on documents whose crc32 of the id modulo 5 is not 0: dictionaries from two of three pieces (as in each fold),
    the curve by cross-fitting. Labels are sampled before they meet the texts, so the join's small side has about
    2 * ``per_label`` rows whatever the input."""
    y = labels.select(F.col("doc_id").cast("long").alias("_label_id"), F.col("quality").cast("int").alias("quality"))
    y = y.filter(F.col("quality").isin(0, 1) & (crc32_mod(F.col("_label_id"), 5) != 0))
    count = label_counts(y, "quality")
    chosen = F.broadcast(sampled(y, "quality", F.col("_label_id"), count, per_label))
    rows = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").cast("string").alias("_text")).join(chosen, F.col("_id") == F.col("_label_id"))
    sample = [(v, t.encode()) for v, t in pieces(rows.filter("_text is not null"), "quality", "_text", F.col("_id"), piece) if t]
    ones = sum(y for y, _ in sample)
    prior = count.get(1, 0) / sum(count.values()) if count else 0.5
    if not 0 < ones < len(sample):
        return QualityModel(b"", b"", (), (), (), prior)
    seen, folds = {0: 0, 1: 0}, []
    for y, _ in sample:
        seen[y] += 1
        folds.append(seen[y] % FOLDS)
    whole = lambda skip: [_dictionary([t[i : i + WINDOW] for (v, t), f in zip(sample, folds) if v == y and f != skip for i in range(0, len(t), WINDOW)], dict_bytes) for y in (1, 0)]
    x, y = [], []
    for k in range(FOLDS):  # each piece is measured with dictionaries that haven't seen it
        sizes = _Sizes(*whole(k))
        for (v, t), f in zip(sample, folds):
            if f == k:
                x.append(sizes.values(t))
                y.append(v)
    x, y, (good, bad) = np.array(x), np.array(y, float), whole(0)
    center, scale = x.mean(0), np.maximum(x.std(0), 1e-6)
    a = _basis((x - center) / scale)
    share = y.mean()
    weight = np.where(y == 1, prior / share, (1 - prior) / (1 - share))
    w = np.zeros(a.shape[1])
    for _ in range(60):  # Newton steps of ridge logistic regression, weighted to the labels' true shares
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (weight * (y - p)) - 0.5 * w
        hess = (a * (weight * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ a + 0.5 * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w += np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return QualityModel(good, bad, tuple(map(float, w)), tuple(map(float, center)), tuple(map(float, scale)), prior)


def _score(model_of, cut: float, text_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = model_of()
        sizes = model.sizes() if model.weights else None
        for b in batches:
            texts = b.column(text_col).cast(pa.binary()).to_pylist()
            x = np.array([sizes.values(t or b"") for t in texts]).reshape(-1, 2) if sizes else np.zeros((len(texts), 2))
            s = model.score(x)
            rest = [b.column(i) for i in range(b.num_columns)]
            yield pa.RecordBatch.from_arrays([*rest, pa.array(s), pa.array((s >= cut).astype(np.int32))], [*b.schema.names, "score", "predicted"])

    return run


def score_quality(rows: DataFrame, model: QualityModel, cut: float = CUT, text_col: str = "_text") -> DataFrame:
    """``rows`` and ``score double, predicted int``. The model (two small dictionaries) is broadcast."""
    shared = rows.sparkSession.sparkContext.broadcast(model)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + ", score double, predicted int"
    return rows.mapInArrow(_score(lambda: shared.value, cut, text_col), schema)
