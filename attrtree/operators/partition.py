"""Splitting lists: the winner by the test, the other lists by a probe of record ids.

A split row here: node, attr, kind, threshold, subset, left_n, right_n, and nulls_left where lists hold nulls: the side of the records
whose value is null (right without that column).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def split_winning(lists: DataFrame, splits: DataFrame) -> DataFrame:
    """The winners' lists with the child of each record: (node, attr, rid, cls, child)."""
    side = F.coalesce(F.col("nulls_left"), F.lit(False)) if "nulls_left" in splits.columns else F.lit(False)
    s = F.broadcast(splits.select("node", "attr", "threshold", "subset", side.alias("nulls_left")))  # one row per open node
    goes_left = F.coalesce(F.col("num") <= F.col("threshold"), F.array_contains("subset", F.col("cat")), F.col("nulls_left"))
    return lists.join(s, ["node", "attr"]).withColumn("child", F.when(goes_left, 2 * F.col("node")).otherwise(2 * F.col("node") + 1)).drop("threshold", "subset", "nulls_left")


def build_probe(won: DataFrame, splits: DataFrame, side: str = "smaller") -> DataFrame:
    """(node, rid, child) of both children, the left one, or the smaller one (the left one of equal ones)."""
    rows = won.select("node", "rid", "child")
    if side == "both":
        return rows
    if side == "left":
        return rows.where(F.col("child") == 2 * F.col("node"))
    small = splits.select("node", F.when(F.col("left_n") <= F.col("right_n"), 2 * F.col("node")).otherwise(2 * F.col("node") + 1).alias("small"))
    return rows.join(F.broadcast(small), "node").where("child = small").drop("small")


def probe_chunks(probe: DataFrame) -> DataFrame:
    """The probe's ids as bitmaps: (node, child, chunk, bits, ids); ids count from 1."""
    return probe.groupBy("node", "child", F.expr("bitmap_bucket_number(rid)").alias("chunk")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(rid))").alias("bits"), F.count("*").alias("ids"))


def split_losing(lists: DataFrame, probe: DataFrame, splits: DataFrame, how: str = "auto", ids: int | None = None, limit: int = 2_000_000) -> DataFrame:
    """All lists with the child of each record.

    how: broadcast (a probe of at most `limit` ids, as counted by the split: `ids`), shuffle, bitmap (probe of probe_chunks' form), or auto.
    """
    if how == "auto":
        how = "broadcast" if ids is not None and ids <= limit else "shuffle"
    sizes = F.broadcast(splits.select("node", F.when(F.col("left_n") <= F.col("right_n"), 2 * F.col("node") + 1).otherwise(2 * F.col("node")).alias("large")))
    if how == "bitmap":
        # a row per chunk, with the bitmaps of both children where the probe has both
        sides = {n: F.max(F.when(F.col("child") % 2 == n, F.col("bits"))).alias(f"_bits{n}") for n in (0, 1)}
        chunks = probe.groupBy("node", "chunk").agg(*sides.values())
        rows = lists.withColumn("chunk", F.expr("bitmap_bucket_number(rid)")).join(chunks, ["node", "chunk"], "left").withColumn("_at", F.expr("bitmap_bit_position(rid)"))
        present = [F.expr(f"getbit(cast(conv(hex(substring(_bits{n}, cast(_at div 8 as int) + 1, 1)), 16, 10) as int), cast(_at % 8 as int))") == 1 for n in (0, 1)]
        rows = rows.withColumn("hit", F.when(present[0], 2 * F.col("node")).when(present[1], 2 * F.col("node") + 1)).drop("chunk", "_bits0", "_bits1", "_at")
    else:
        hits = probe.select("node", "rid", F.col("child").alias("hit"))
        rows = lists.join(F.broadcast(hits) if how == "broadcast" else hits.hint("merge"), ["node", "rid"], "left")
    return rows.join(sizes, "node").withColumn("child", F.coalesce("hit", "large")).drop("hit", "large")


def semi_children(lists: DataFrame, probe: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Records in the probe and records not in it, as two plans."""
    ids = probe.select("node", "rid")
    return lists.join(ids, ["node", "rid"], "left_semi"), lists.join(ids, ["node", "rid"], "left_anti")
