"""Small dense linear algebra inside one row, by higher-order functions (no join, no Python)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

Matrix = Column  # array<array<double>>


def matrix(cells: list[list[Column]]) -> Matrix:
    return F.array(*[F.array(*row) for row in cells]).cast("array<array<double>>")


def _eliminate(rows: Matrix, size: int) -> Column:
    """Reduce a widened matrix, one fold over the pivots; the pivot row goes to the bottom, so the order is restored at
    the end. State: the rows, and the least pivot met."""

    def step(state: Column, q: Column) -> Column:
        m, top = state["m"], state["m"][0]
        pivot = top[q]
        scaled = F.transform(top, lambda v: v / F.when(F.abs(pivot) < 1e-300, F.lit(None)).otherwise(pivot))
        rest = F.transform(F.slice(m, 2, size), lambda row: F.zip_with(row, scaled, lambda a, b: a - row[q] * b))
        return F.struct(F.concat(rest, F.array(scaled)).alias("m"), F.least(state["least"], F.coalesce(pivot, F.lit(0.0))).alias("least"))

    start = F.struct(rows.alias("m"), F.lit(float("inf")).alias("least"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(size - 1)), start, step)


def solve_scaled(gram: list[list[Column]], rhs: list[Column]) -> Column:
    """struct(beta array<double>, pivot double): the system is scaled to unit diagonal first, so the least pivot says how
    near to singular it is, free of units."""
    K = len(rhs)
    root = [F.sqrt(F.nullif(gram[i][i], F.lit(0.0))) for i in range(K)]
    wide = matrix([[gram[a][b] / (root[a] * root[b]) for b in range(K)] + [rhs[a] / root[a]] for a in range(K)])
    done = _eliminate(wide, K)
    beta = lambda d: F.zip_with(F.transform(d["m"], lambda r: r[K]), F.array(*root), lambda v, s: v / s)
    return F.transform(F.array(done), lambda d: F.struct(beta(d).alias("beta"), d["least"].alias("pivot")))[0]


def invert(gram: Column, size: int) -> Column:
    """Inverse of an array<array<double>> by widening with the identity."""
    wide = F.transform(gram, lambda row, i: F.concat(row, F.transform(F.sequence(F.lit(0), F.lit(size - 1)), lambda j: (i == j).cast("double"))))
    done = F.transform(F.array(_eliminate(wide, size)), lambda d: d["m"])[0]
    return F.transform(done, lambda row: F.slice(row, size + 1, size))


def matvec(m: Column, v: Column) -> Column:
    return F.transform(m, lambda row: dot(row, v))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def prefix_sums(values: Column, run: int = 64) -> Column:
    """0 and the running sums of an array. Arrays grow by copying only, so runs of ``run`` values are summed up on their
    own, and each is then moved by the sum of the runs before it: copies grow as N * run, not as N squared."""
    grow = lambda a, x: F.concat(a, F.array(F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit(0.0)) + x))
    none = F.array().cast("array<double>")
    starts = F.when(F.size(values) > 0, F.sequence(F.lit(1), F.size(values), F.lit(run))).otherwise(F.array().cast("array<int>"))
    runs = F.transform(starts, lambda s: F.aggregate(F.slice(values, s, F.lit(run)), none, grow))
    start = F.struct(F.lit(0.0).alias("base"), F.array(F.array(F.lit(0.0))).alias("out"))
    step = lambda st, r: F.struct((st["base"] + F.element_at(r, -1)).alias("base"), F.concat(st["out"], F.array(F.transform(r, lambda v: v + st["base"]))).alias("out"))
    return F.when(values.isNotNull(), F.flatten(F.aggregate(runs, start, step, lambda st: st["out"])))
