"""Exact dedup by deterministic block naming (DataFrame functions only).

Each normalised text is cut into blocks of fixed size. The distinct blocks are sorted and get integer names; then
adjacent names are paired, distinct pairs get names in turn, and so on until one name is left for each document.
Names are given to contents, not to digests, so two documents end with the same (level, name) exactly when their
texts are equal. Digests only route: a 128-bit digest carries a block's name back to the documents, so the text is
shuffled once; the naming step counts the contents of each digest, and if any digest had two contents, the blocks
themselves are joined instead.

Cases: null text counts as empty (an empty text is one empty block); repeated rows and repeated or null ids stay rows
of their own; among rows with equal text the one with the largest id stays (null ids are smallest, and of rows that
share the id one is chosen); an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace, fold_ascii

BLOCK_BYTES = 8192


def _digests(block: Column, bits: int) -> list[Column]:
    first, second = F.xxhash64(block), F.xxhash64(F.lit(7), block)
    if bits >= 128:
        return [first.alias("d1"), second.alias("d2")]
    return [F.pmod(first, F.lit(1 << bits)).alias("d1"), F.lit(0).cast("long").alias("d2")]


def _blocks(text: Column, block_bytes: int) -> Column:
    """Array of consecutive byte blocks; the empty text has one empty block."""
    raw = text.cast("binary")
    last = F.greatest(F.lit(0), F.ceil(F.octet_length(text) / block_bytes).cast("int") - 1)
    return F.transform(F.sequence(F.lit(0), last), lambda i: F.substring(raw, i * block_bytes + 1, F.lit(block_bytes)))


def _named(distinct: DataFrame, by: list[str], name: str) -> DataFrame:
    """Increasing integers for rows that are distinct and hash-dealt already: sorted in each partition, then numbered."""
    return distinct.sortWithinPartitions(*by).withColumn(name, F.monotonically_increasing_id())


def block_identities(docs: DataFrame, ws: Workspace, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, digest_bits: int = 128, carry: tuple[str, ...] = ()) -> DataFrame:
    """Rows ``rid, doc_id, text_sha256, level, name`` and the carried columns: (level, name) is the collision-free identity of the text."""
    norm = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), *carry, fold_ascii(F.col(text_col).cast("string")).alias("t"))
    cut = norm.withColumn("b", _blocks(F.col("t"), block_bytes))
    digest = F.transform("b", lambda x: F.struct(*_digests(x, digest_bits)))

    distinct = norm.select(F.explode(_blocks(F.col("t"), block_bytes)).alias("block")).select(*_digests(F.col("block"), digest_bits), "block").distinct()
    names = ws.save(_named(distinct, ["block"], "name").select("d1", "d2", "name"), "block-names")
    clash = names.groupBy("d1", "d2").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").limit(1).count()

    if not clash:
        rows = ws.save(cut.select("rid", "doc_id", *carry, F.sha2("t", 256).alias("text_sha256"), digest.alias("b")), "rows")
        at0 = rows.select("rid", F.posexplode("b").alias("pos", "d")).select("rid", "pos", "d.d1", "d.d2").join(names, ["d1", "d2"])
    else:
        rows = ws.save(cut.select("rid", "doc_id", *carry, F.sha2("t", 256).alias("text_sha256"), F.col("b")), "rows")
        contents = ws.save(_named(distinct, ["block"], "name").select("block", "name"), "block-contents")
        at0 = rows.select("rid", F.posexplode("b").alias("pos", "block")).join(contents, "block")
    size = rows.select("rid", F.size("b").alias("n"))
    level = ws.save(at0.select("rid", "pos", "name").join(size, "rid"), "level-0")
    ws.drop(names)

    done, k = level.filter("n = 1").select("rid", F.lit(0).alias("level"), "name"), 0
    longest = level.agg(F.max("n")).first()[0] or 0
    while longest > 1:
        k += 1
        side = lambda bit: F.max(F.when(F.col("pos") % 2 == bit, F.col("name")))
        pairs = level.filter("n > 1").groupBy("rid", F.expr("pos div 2").cast("int").alias("pos"), F.expr("(n + 1) div 2").cast("int").alias("n")).agg(side(0).alias("l"), F.coalesce(side(1), F.lit(-1)).alias("r"))
        pairs = ws.save(pairs, f"pairs-{k}")
        pair_names = ws.save(_named(pairs.select("l", "r").distinct(), ["l", "r"], "name"), f"pair-names-{k}")
        level = ws.save(pairs.join(pair_names, ["l", "r"]).select("rid", "pos", "name", "n"), f"level-{k}")
        done = done.unionByName(level.filter("n = 1").select("rid", F.lit(k).alias("level"), "name"))
        ws.drop(pairs, pair_names)
        longest = (longest + 1) // 2
    return rows.select("rid", "doc_id", *carry, "text_sha256").join(done, "rid")


def exact_dedup(docs: DataFrame, ws: Workspace, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = BLOCK_BYTES, digest_bits: int = 128, carry: tuple[str, ...] = ()) -> DataFrame:
    """Per row: ``rid, doc_id, keep_id, group_size, kept, text_sha256`` and the carried columns.

    Group sizes and kept ids are pre-aggregated before any shuffle; the table of groups is written, so that the join
    back is between two plain exchanges, which adaptive execution splits where one text holds much of all rows.
    """
    ident = ws.save(block_identities(docs, ws, id_col, text_col, block_bytes, digest_bits, carry), "identities")
    best = F.max(F.struct("doc_id", "rid"))
    groups = ws.save(ident.groupBy("level", "name").agg(best.alias("best"), F.count(F.lit(1)).alias("group_size")), "groups")
    return ident.join(groups, ["level", "name"]).select("rid", "doc_id", *carry, F.col("best.doc_id").alias("keep_id"), "group_size", (F.col("rid") == F.col("best.rid")).alias("kept"), "text_sha256")
