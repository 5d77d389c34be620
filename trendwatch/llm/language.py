"""Language identification by a small convolutional network over bytes, written and trained in numpy.

Windows of a fixed number of bytes; filters of several widths over the (case-folded) bytes, whose responses come from
tables of byte pairs and are added; maximum over the window; one linear layer and softmax. A text's language has the
largest sum of log-probabilities over all its windows, so whole texts count. Training sees a bounded sample: about
``per_label`` rows of each language (of the 512 most frequent ones, should there be more), one piece of ``piece`` bytes each, all of it ``epochs`` times; so the number of
steps grows with the languages and with nothing else.

Cases: null text, empty text or text without a letter is ``und`` with score 0; with no labelled row every text is
``und``; short texts are one padded window; repeated rows, null ids and extra columns change nothing; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import crc32_mod
from trendwatch.llm.training import labelled_pieces

WINDOW = 512
WIDTHS = (2, 3, 4)
FILTERS = 16
PER_LABEL = 1500
PIECE = 2048
CLASSES = 145
EPOCHS = 2
_LETTER = regex.compile(r"\p{L}")


def _fold() -> np.ndarray:
    """Byte -> class: letters without case, one class of digits, a few of marks; bytes that begin a character keep a class
    each (they tell scripts apart), and so do those that continue one, but for case in the Latin block."""
    table = np.full(256, 29, np.uint8)
    for b in range(256):
        c = chr(b)
        if c.isascii() and c.isalpha():
            table[b] = 1 + ord(c.lower()) - 97
        elif c.isascii() and c.isdigit():
            table[b] = 27
        elif b in (32, 9, 10, 13):
            table[b] = 28
        elif 0x80 <= b < 0xC0:
            table[b] = 30 + b % 64
        elif 0xC2 <= b < 0xF5:
            table[b] = 94 + b - 0xC2
    return table


_CLASS = _fold()


@dataclass
class LanguageModel:
    labels: list[str]
    tables: list[np.ndarray]  # one [width, CLASSES, FILTERS] for each width
    dense: np.ndarray  # [len(WIDTHS) * FILTERS + 1, labels]

    def pooled(self, windows: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """(largest responses [windows, all filters], where) of class windows [windows, bytes]; training's plain form."""
        out, where = [], []
        for t in self.tables:
            n = windows.shape[1] - len(t) + 1
            r = sum(t[j][windows[:, j : j + n]] for j in range(len(t)))
            at = r.argmax(axis=1)
            where.append(at)
            out.append(np.take_along_axis(r, at[:, None, :], 1)[:, 0])
        return np.concatenate(out, 1), where

    def fast_pooled(self, pairs: list[list[np.ndarray]], windows: np.ndarray) -> np.ndarray:
        """The same responses from pair tables: a gather of FILTERS values for each two bytes of a filter."""
        out = []
        two = windows[:, :-1].astype(np.int32) * CLASSES + windows[:, 1:]
        for t, halves in zip(self.tables, pairs):
            n = windows.shape[1] - len(t) + 1
            r = halves[0][two[:, :n]]
            if len(t) == 3:
                r += halves[1][windows[:, 2 : 2 + n]]
            elif len(t) == 4:
                r += halves[1][two[:, 2 : 2 + n]]
            out.append(r.max(axis=1))
        return np.concatenate(out, 1)

    def pair_tables(self) -> list[list[np.ndarray]]:
        out = []
        for t in self.tables:
            halves = [np.ascontiguousarray((t[0][:, None, :] + t[1][None, :, :]).reshape(-1, FILTERS), np.float32)]
            if len(t) == 3:
                halves.append(t[2].astype(np.float32))
            elif len(t) == 4:
                halves.append(np.ascontiguousarray((t[2][:, None, :] + t[3][None, :, :]).reshape(-1, FILTERS), np.float32))
            out.append(halves)
        return out

    def log_probabilities(self, pooled: np.ndarray) -> np.ndarray:
        z = np.maximum(pooled, 0) @ self.dense[:-1] + self.dense[-1]
        z -= z.max(axis=1, keepdims=True)
        return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


def cut_windows(raw: np.ndarray) -> np.ndarray:
    """Class windows [n, WINDOW] of all of a text's bytes; the last is moved back to end with the text."""
    if len(raw) <= WINDOW:
        out = np.full((1, WINDOW), _CLASS[32], np.uint8)
        out[0, : len(raw)] = _CLASS[raw]
        return out
    c = _CLASS[raw]
    starts = np.append(np.arange(0, len(raw) - WINDOW, WINDOW), len(raw) - WINDOW)
    return np.lib.stride_tricks.sliding_window_view(c, WINDOW)[starts]


def train(sample: list[tuple[str, str]], epochs: int = EPOCHS, batch: int = 32, rate: float = 0.01, seed: int = 3) -> LanguageModel | None:
    """Adam on cross-entropy; the gradient of the maximum goes to the bytes where it was met."""
    labels = sorted({y for y, _ in sample})
    if not labels:
        return None
    rng = np.random.default_rng(seed)
    x = [cut_windows(np.frombuffer(t.encode(), np.uint8)) for _, t in sample]
    y = np.repeat([labels.index(k) for k, _ in sample], [len(w) for w in x])
    x = np.concatenate(x)
    m = LanguageModel(labels, [rng.normal(0, 0.3, (w, CLASSES, FILTERS)) for w in WIDTHS], rng.normal(0, 0.1, (len(WIDTHS) * FILTERS + 1, len(labels))))
    params = [*m.tables, m.dense]
    first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    for _ in range(epochs):
        for k in np.array_split(rng.permutation(len(x)), max(1, len(x) // batch)):
            step += 1
            pooled, where = m.pooled(x[k])
            h = np.maximum(pooled, 0)
            d = np.exp(m.log_probabilities(pooled))
            d[np.arange(len(k)), y[k]] -= 1
            d /= len(k)
            grads = [np.zeros_like(t) for t in m.tables] + [np.concatenate([h.T @ d, d.sum(0, keepdims=True)]) + 1e-4 * m.dense]
            dh = (d @ m.dense[:-1].T) * (pooled > 0)
            for i, (t, at) in enumerate(zip(m.tables, where)):
                part = dh[:, i * FILTERS : (i + 1) * FILTERS]
                for j in range(len(t)):
                    np.add.at(grads[i][j], (x[k][np.arange(len(k))[:, None], at + j], np.arange(FILTERS)[None, :]), part)
            for i, (p, g) in enumerate(zip(params, grads)):
                first[i] += 0.1 * (g - first[i])
                second[i] += 0.001 * (g * g - second[i])
                p -= rate * (first[i] / (1 - 0.9**step)) / (np.sqrt(second[i] / (1 - 0.999**step)) + 1e-8)
    return m


def _predict(model_of):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model_of()
        pairs = m.pair_tables() if m else None
        for b in batches:
            texts = b.column("_text").to_pylist()
            lang, score = ["und"] * len(texts), [0.0] * len(texts)
            todo = [i for i, t in enumerate(texts) if m and t and _LETTER.search(t)]
            group: list[np.ndarray] = []
            sums = np.zeros((len(texts), len(m.labels) if m else 1))
            owner: list[int] = []

            def settle() -> None:
                own, w = np.array(owner), np.concatenate(group)
                for lo in range(0, len(w), 64):
                    lp = m.log_probabilities(m.fast_pooled(pairs, w[lo : lo + 64]))
                    np.add.at(sums, own[lo : lo + 64], lp)
                group.clear()
                owner.clear()

            for i in todo:
                w = cut_windows(np.frombuffer(texts[i].encode(), np.uint8))
                group.append(w)
                owner.extend([i] * len(w))
                if len(owner) >= 2048:
                    settle()
            if owner:
                settle()
            for i in todo:
                s = sums[i] - sums[i].max()
                p = np.exp(s) / np.exp(s).sum()
                k = int(p.argmax())
                lang[i], score[i] = m.labels[k], float(p[k])
            yield pa.RecordBatch.from_arrays([b.column("_id"), b.column("held_out"), pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return run


def identify_languages(docs: DataFrame, per_label: int = PER_LABEL, piece: int = PIECE, epochs: int = EPOCHS) -> DataFrame:
    """Per row ``doc_id, held_out, lang_pred, score``; learns from rows whose crc32 of the id modulo 4 is not 2."""
    rows = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").cast("string").alias("_text"), F.col("lang").cast("string").alias("lang"))
    rows = rows.withColumn("held_out", crc32_mod(F.col("_id"), 4) == 2)
    learn = rows.filter(~F.col("held_out") & F.col("lang").isNotNull() & (F.length("_text") > 0))
    model = train(labelled_pieces(learn, "lang", "_text", F.coalesce(F.xxhash64("_id", "_text"), F.lit(0)), per_label, piece), epochs)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    return rows.select("_id", "_text", "held_out").mapInArrow(_predict(lambda: shared.value), "doc_id long, held_out boolean, lang_pred string, score double")
