"""Shared plumbing of the corpus operators: shared-folder tables, row keys, range buckets, file access.

Nothing here keeps state on one machine: intermediate tables go to the folder that the session names in
``spark.checkpoint.dir`` (a lost executor then costs a re-read, not a failure), and every helper that brings
values to the driver brings at most ``MAX_RANGES`` of them, whatever the number of documents.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.sources.files import shared_root


UNKNOWN_BYTES = 1 << 50
MAX_RANGES = 1 << 16  # ranges whose bounds and totals the driver holds: they get larger beyond that, not more


class Workspace:
    """Written tables of one operator run below the shared folder.

    ``save`` cuts lineage by writing Parquet and reading it again; ``drop`` frees a table that no later plan reads.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
        self._n = 0

    def path(self, name: str) -> str:
        self._n += 1
        return f"{self.root}/{self._n:03d}-{name}"

    def save(self, df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
        path = self.path(name)
        df.write.option("compression", codec).parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._workspace_path = path
        return out

    def drop(self, *frames: DataFrame) -> None:
        for df in frames:
            self.remove(df._workspace_path)

    def clear(self) -> None:
        self.remove(self.root)

    def remove(self, path: str) -> None:
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def partitions_for(df: DataFrame, bytes_each: int = 24 << 20) -> int:
    """Partitions so that each holds about ``bytes_each`` of the scanned input (planner's size estimate); the session's
    number where the planner knows no size, as over local rows or after joins."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(1, shuffle_partitions(df.sparkSession), -(-size // bytes_each) if size < UNKNOWN_BYTES else 0)


def fold_ascii(col: Column) -> Column:
    """Lower-case A-Z only; null counts as empty. Pure-ASCII rows take the fast byte path."""
    text = F.coalesce(col, F.lit(""))
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, upper, lower))


def crc32_mod(doc_id: Column, mod: int) -> Column:
    """crc32 of the id's decimal text modulo ``mod``; a null id counts as the empty text (crc32 0)."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(mod))


def _ids_clash(docs: DataFrame, id_col: str) -> bool:
    seen = docs.select(F.col(id_col).cast("long").alias("_id")).groupBy("_id").agg(F.count(F.lit(1)).alias("n"))
    return seen.filter("n > 1 or _id is null").limit(1).count() > 0


def row_keyed(docs: DataFrame, ws: Workspace, id_col: str = "doc_id") -> DataFrame:
    """``docs`` and a unique ``_rk long``: the id where it is unique and not null (one narrow aggregate decides),
    otherwise a key of a written copy, so that null and repeated ids stay separate rows."""
    if not _ids_clash(docs, id_col):
        return docs.withColumn("_rk", F.col(id_col).cast("long"))
    return ws.save(docs.withColumn("_rk", F.monotonically_increasing_id()), "rows")


def keyed(docs: DataFrame, ws: Workspace, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """``_rk long, _id long, _text string`` (null: empty), unique by ``_rk`` as in ``row_keyed``, and ``_more``, a
    struct of the carried columns, if any. Other columns are left behind."""
    more = [F.struct(*carry).alias("_more")] if carry else []
    base = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("_text"), *more)
    return row_keyed(base, ws, "_id")


def range_bounds(df: DataFrame, col: str, parts: int) -> list[int]:
    """At most ``parts - 1`` existing values of a long column that cut it into near-equal ranges (ids only are read)."""
    parts = min(parts, MAX_RANGES)
    if parts < 2:
        return []
    fractions = [i / parts for i in range(1, parts)]
    found = df.agg(F.percentile_approx(col, fractions, max(10_000, 20 * parts))).first()[0]
    return sorted(set(found or []))


def range_bucket(col: Column, bounds: list[int]) -> Column:
    """Number of bounds at or below the value, by binary search in one expression; null sorts first (bucket 0)."""
    if not bounds:
        return F.lit(0)
    table = F.array(*[F.lit(b) for b in bounds]) if len(bounds) < 64 else F.from_json(F.lit(str(bounds)), "array<bigint>")
    steps = [1 << i for i in reversed(range(len(bounds).bit_length()))]
    step = lambda lo, s: F.when(F.coalesce(F.get(table, lo + s - 1) <= col, F.lit(False)), lo + s).otherwise(lo)
    return F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), step)


LEAST = -(1 << 63)


def in_ranges(rows: DataFrame, key: str, tie: Column, parts: int) -> tuple[DataFrame, int]:
    """``rows`` with ``_o`` (the long key, null as the least), ``_tie`` and ``range``, and the number of ranges.

    Ranges are near-equal and follow the order (``_o``, ``_tie``). Bounds are existing keys; a key that holds several bounds
    has its rows dealt over that many ranges by ``_tie`` (a long, spread like a hash), so no key makes a range hot.
    """
    rows = rows.withColumns({"_o": F.coalesce(F.col(key), F.lit(LEAST)), "_tie": tie})
    parts = min(parts, MAX_RANGES)
    fractions = [i / parts for i in range(1, parts)]
    found = rows.agg(F.percentile_approx("_o", fractions, max(10_000, 20 * parts))).first()[0] if fractions else None
    bounds = sorted(found or [])
    upto = range_bucket(F.col("_o"), bounds)
    if len(set(bounds)) == len(bounds):
        return rows.withColumn("range", upto), len(bounds) + 1
    below = F.when(F.col("_o") == LEAST, 0).otherwise(range_bucket(F.col("_o") - 1, bounds))
    place = (F.shiftright(F.col("_tie"), 32) + (1 << 31)) / float(1 << 32)  # in [0, 1), rising with the tie
    rows = rows.withColumns({"_below": below, "_upto": upto})
    many = F.col("_upto") - F.col("_below")
    at = F.when(many > 1, F.col("_below") + 1 + F.floor(place * many)).otherwise(F.col("_upto")).cast("int")
    return rows.withColumn("range", at).drop("_below", "_upto"), len(bounds) + 1


# ---- files beside Spark's own writers: local or shared mounts by plain calls, other stores through pyarrow ----


def _local(uri: str) -> str | None:
    if uri.startswith("file:"):
        return "/" + uri[5:].lstrip("/")
    return uri if uri.startswith("/") else None


def write_file(uri: str, chunks: Iterable[bytes]) -> int:
    """Write a whole file under a private name, then move it into place: a retried or doubled task leaves one whole file."""
    total, own = 0, f"{uri}.{uuid.uuid4().hex}.part"
    path = _local(uri)
    if path is not None:
        os.makedirs(os.path.dirname(path), exist_ok=True)
        tmp = _local(own)
        with open(tmp, "wb") as f:
            for c in chunks:
                total += f.write(c)
        os.replace(tmp, path)
        return total
    from pyarrow import fs

    store, at = fs.FileSystem.from_uri(uri)
    _, tmp = fs.FileSystem.from_uri(own)
    store.create_dir(at.rsplit("/", 1)[0], recursive=True)
    with store.open_output_stream(tmp) as f:
        for c in chunks:
            f.write(c)
            total += len(c)
    store.move(tmp, at)
    return total


class RangeReader:
    """Byte ranges of one file."""

    def __init__(self, uri: str):
        path = _local(uri)
        if path is not None:
            self._f = open(path, "rb")
        else:
            from pyarrow import fs

            store, at = fs.FileSystem.from_uri(uri)
            self._f = store.open_input_file(at)

    def read(self, start: int, length: int) -> bytes:
        self._f.seek(start)
        return self._f.read(length)

    def close(self) -> None:
        self._f.close()


def list_files(spark: SparkSession, path: str, prefix: str = "part-") -> list[tuple[str, int]]:
    """Names and sizes of a folder's data files (their number follows the partition count)."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
    return sorted((str(s.getPath()), int(s.getLen())) for s in fs.listStatus(p) if s.getPath().getName().startswith(prefix))
