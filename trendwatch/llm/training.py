"""Bounded samples of labelled rows for the small models that are fitted on the driver."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _unit(salt: str, order: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit(salt), order), F.lit(1 << 30)) / float(1 << 30)


MAX_LABELS = 512


def label_counts(rows: DataFrame, label: str, most: int = MAX_LABELS) -> dict:
    """Rows of each label, for the ``most`` labels with most rows (ties by the label): a dirty column has no bound."""
    counts = rows.groupBy(label).agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), label).limit(most)
    return {r[label]: r["n"] for r in counts.collect()}


def sampled(rows: DataFrame, label: str, order: Column, counts: dict, per_label: int) -> DataFrame:
    """About ``per_label`` rows of each label, chosen by a hash of ``order``: independent of partitions and row order,
    and bounded by the parameter and the number of labels; rows of labels that aren't counted are left out."""
    if not counts:
        return rows.limit(0)
    share = F.create_map(*[x for k, n in counts.items() for x in (F.lit(k), F.lit(min(1.0, per_label / n)))])
    return rows.filter(_unit("row", order) < F.element_at(share, F.col(label)))


def pieces(rows: DataFrame, label: str, text: str, order: Column, piece: int) -> list[tuple]:
    """(label, piece) of sampled rows: ``piece`` characters from a place of the text chosen by hash."""
    at = F.floor(_unit("place", order) * F.greatest(F.lit(1), F.length(text) - piece + 1)).cast("int") + 1
    found = rows.select(F.col(label), F.substring(F.col(text), at, F.lit(piece)).alias("piece"), order.alias("o")).collect()
    return [(r[label], r["piece"]) for r in sorted(found, key=lambda r: (str(r[label]), r["o"], r["piece"]))]


def labelled_pieces(rows: DataFrame, label: str, text: str, order: Column, per_label: int, piece: int) -> list[tuple]:
    """Both steps for rows that carry label and text."""
    return pieces(sampled(rows, label, order, label_counts(rows, label), per_label), label, text, order, piece)
