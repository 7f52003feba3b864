"""Count matrices: class counts per value, their sums over fragments, and running sums over ordered values."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def wide_counts(rows: DataFrame, keys: list[str], classes: list[str]) -> DataFrame:
    """Class counts c0.. as columns, by the keys; summed up in the map tasks first."""
    return rows.groupBy(*keys).agg(*(F.sum(F.when(F.col("cls") == c, 1).otherwise(0)).alias(f"c{k}") for k, c in enumerate(classes)))


def categorical_counts(lists: DataFrame) -> DataFrame:
    """(node, attr, value, cls, cnt); lists: (node, attr, cat, cls)."""
    return lists.groupBy("node", "attr", F.col("cat").alias("value"), "cls").agg(F.count("*").alias("cnt"))


def merge_counts(parts: DataFrame) -> DataFrame:
    """The matrices of several fragments as one."""
    return parts.groupBy("node", "attr", "value", "cls").agg(F.sum("cnt").alias("cnt"))


def prefix_counts(counts: DataFrame, k: int) -> DataFrame:
    """l0..: class counts of values up to each one, t0..: of the node; one running sum per (node, attr)."""
    upto = W.partitionBy("node", "attr").orderBy("num").rowsBetween(W.unboundedPreceding, 0)
    whole = W.partitionBy("node", "attr")
    return counts.select("*", *(F.sum(f"c{i}").over(upto).alias(f"l{i}") for i in range(k)), *(F.sum(f"c{i}").over(whole).alias(f"t{i}") for i in range(k)))


def cut_points(counts: DataFrame, buckets: int) -> DataFrame:
    """Per attribute, an array of at most `buckets` values that spread its distinct values evenly."""
    shares = [i / buckets for i in range(1, buckets)]
    return counts.groupBy("attr").agg(F.array_sort(F.array_distinct(F.percentile_approx("num", shares, max(1000, 8 * buckets)))).alias("cuts"))


#: Values (of all nodes together) that a range should hold at most, and the most ranges of an attribute.
RANGE_VALUES, MOST_RANGES = 1 << 18, 1 << 14


def enough_buckets(values: int, least: int = 64) -> int:
    """Ranges for so many (node, value) pairs of an attribute: a range stays small however many there are."""
    return min(MOST_RANGES, max(least, values // RANGE_VALUES + 1))


def place_among(cuts: str, value: str = "num", step: int = 64):
    """How many sorted cut points lie below the value; beyond `step` of them, first among every `step`th one."""
    below = lambda a: F.size(F.filter(a, lambda x: x < F.col(value)))
    coarse = F.transform(F.sequence(F.lit(step), F.greatest(F.size(cuts), F.lit(step)), F.lit(step)), lambda i: F.get(F.col(cuts), i - 1))
    start = step * below(coarse)
    return F.when(F.size(cuts) <= step, below(F.col(cuts))).otherwise(start + below(F.slice(F.col(cuts), start + 1, F.lit(step))))


def range_offsets(bucketed: DataFrame, k: int) -> DataFrame:
    """Class counts of all lower buckets, and of the node: where each bucket's own running sum starts."""
    totals = bucketed.groupBy("node", "attr", "bucket").agg(*(F.sum(f"c{i}").alias(f"c{i}") for i in range(k)))
    before = W.partitionBy("node", "attr").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy("node", "attr")
    return totals.select("node", "attr", "bucket", *(F.coalesce(F.sum(f"c{i}").over(before), F.lit(0)).alias(f"o{i}") for i in range(k)), *(F.sum(f"c{i}").over(whole).alias(f"t{i}") for i in range(k)))


def bucketed(counts: DataFrame, cuts: DataFrame) -> DataFrame:
    """Counts with the number of cut points below their value as their bucket; cuts: a row per attribute."""
    return counts.join(F.broadcast(cuts), "attr").withColumn("bucket", place_among("cuts")).drop("cuts")


def prefix_counts_two_level(counts: DataFrame, k: int, buckets: int = 64, cuts: DataFrame | None = None) -> DataFrame:
    """As prefix_counts, but no task holds all values of an attribute: running sums inside value ranges on the ranges' offsets."""
    own = bucketed(counts, cut_points(counts, buckets) if cuts is None else cuts)
    upto = W.partitionBy("node", "attr", "bucket").orderBy("num").rowsBetween(W.unboundedPreceding, 0)
    local = own.select("*", *(F.sum(f"c{i}").over(upto).alias(f"p{i}") for i in range(k)))
    both = local.join(range_offsets(own, k), ["node", "attr", "bucket"])
    return both.select("node", "attr", "num", *(f"c{i}" for i in range(k)), *((F.col(f"p{i}") + F.col(f"o{i}")).alias(f"l{i}") for i in range(k)), *(f"t{i}" for i in range(k)))
