"""Exact threshold search without ordering all values: buckets whose best possible score can't win are never looked into."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.impurity import split_score
from pyspark.sql import Window as W

from .counts import cut_points, place_among, wide_counts
from .splits import best_continuous
from .storage import stored


def pruned_best(lists: DataFrame, classes: list[str], buckets: int = 64) -> DataFrame:
    """Best threshold per (node, attr) by Gini; lists: (node, attr, num, cls).

    The value ranges are cut by a sketch of the values. First pass: class counts of the ranges alone. The score is concave in the left counts, so over a range
    it is nowhere below its smallest corner. Second pass: only rows in ranges with a corner at or below the node's best range boundary are counted value by value; a
    threshold at a range's boundary is the last one of that range. The ranges that stay alive are joined by shuffle if they're many.
    """
    k = len(classes)
    cuts = F.broadcast(stored(cut_points(lists, buckets), "cuts"))  # a row per attribute
    own = lists.join(cuts, "attr").withColumn("bucket", place_among("cuts")).drop("cuts")
    sums = stored(wide_counts(own, ["node", "attr", "bucket"], classes), "range-counts")
    before, whole = W.partitionBy("node", "attr").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1), W.partitionBy("node", "attr")
    ranges = sums.select("*", *(F.coalesce(F.sum(f"c{i}").over(before), F.lit(0)).alias(f"o{i}") for i in range(k)), *(F.sum(f"c{i}").over(whole).alias(f"t{i}") for i in range(k)))
    total = [F.col(f"t{i}") for i in range(k)]
    low, high = [F.col(f"o{i}") for i in range(k)], [F.col(f"o{i}") + F.col(f"c{i}") for i in range(k)]
    corners = [split_score([h if up else x for up, x, h in zip(which, low, high, strict=True)], total) for which in product((False, True), repeat=k)]
    marked = ranges.withColumn("bound", F.coalesce(F.least(*corners), F.lit(0.0))).withColumn("best_edge", F.min(split_score(high, total)).over(whole))
    alive = marked.where(F.col("best_edge").isNull() | (F.col("bound") <= F.col("best_edge") + 1e-9)).select("node", "attr", "bucket", *(f"o{i}" for i in range(k)), *(f"t{i}" for i in range(k)))
    alive = stored(alive, "live-ranges")
    inside = wide_counts(own.join(alive.select("node", "attr", "bucket"), ["node", "attr", "bucket"], "left_semi"), ["node", "attr", "bucket", "num"], classes).join(alive, ["node", "attr", "bucket"])
    upto = W.partitionBy("node", "attr", "bucket").orderBy("num").rowsBetween(W.unboundedPreceding, 0)
    prefixes = inside.select("node", "attr", "num", *((F.sum(f"c{i}").over(upto) + F.col(f"o{i}")).alias(f"l{i}") for i in range(k)), *(f"t{i}" for i in range(k)))
    return best_continuous(prefixes, k)
