"""Split search on count matrices: one best split per node and attribute, per site, and in all.

A split row: node, attr, pos (the attribute's place, for ties), score, kind, threshold, subset (the values that go left), left counts l0.. and node counts t0...
The best one has the smallest (score, pos, threshold, size of the subset, subset).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.impurity import SCORES, split_value

SPLIT = ["node", "attr", "pos", "score", "kind", "threshold", "subset"]


def _counts(prefix: str, k: int):
    return [F.col(f"{prefix}{i}") for i in range(k)]


def _total(prefix: str, k: int):
    return reduce(lambda a, b: a + b, _counts(prefix, k))


def continuous_candidates(prefixes: DataFrame, k: int, criterion: str = "gini") -> DataFrame:
    """Every threshold but the largest value, with its score."""
    rows = prefixes.where(F.col("num").isNotNull() & (_total("t", k) > _total("l", k)))
    return rows.withColumn("score", SCORES[criterion](_counts("l", k), _counts("t", k)))


def _first(rows: DataFrame, keys: list[str], order: list) -> DataFrame:
    names = [c for c in rows.columns if c not in keys]
    ranked = F.struct(*(x.alias(f"o{i}") for i, x in enumerate(order)), *(F.col(c) for c in names))
    return rows.groupBy(*keys).agg(F.min(ranked).alias("best")).select(*keys, *(F.col(f"best.{c}").alias(c) for c in names))


def best_continuous(prefixes: DataFrame, k: int, criterion: str = "gini", threshold: str = "left_max") -> DataFrame:
    """One row per (node, attr); the threshold is the largest left value, or the middle between it and the next one."""
    rows = continuous_candidates(prefixes, k, criterion) if threshold == "left_max" else continuous_candidates(prefixes.withColumn("next", F.lead("num").over(W.partitionBy("node", "attr").orderBy("num"))), k, criterion)
    best = _first(rows, ["node", "attr"], [F.col("score"), F.col("num")])
    cut = F.col("num") if threshold == "left_max" else (F.col("num") + F.col("next")) / 2
    return best.select("node", "attr", "score", F.lit("continuous").alias("kind"), cut.alias("threshold"), F.lit(None).cast("array<string>").alias("subset"), *(f"l{i}" for i in range(k)), *(f"t{i}" for i in range(k)))


def _gathered(counts: DataFrame, k: int) -> DataFrame:
    """A row per (node, attr) with its values (not many: they're the values of a categorical attribute) in order."""
    values = F.sort_array(F.collect_list(F.struct(F.col("cat").alias("value"), *(F.col(f"c{i}") for i in range(k)))))
    return counts.where(F.col("cat").isNotNull()).groupBy("node", "attr").agg(values.alias("values"), *(F.sum(f"c{i}").alias(f"t{i}") for i in range(k)))


def _sum_of(i: int):
    return F.aggregate("left", F.lit(0).cast("long"), lambda a, x: a + x[f"c{i}"])


def _scored_subsets(subsets: DataFrame, k: int, criterion: str) -> DataFrame:
    """subsets: (node, attr, left, t0..) with left an array of values' structs."""
    rows = subsets.select("node", "attr", F.transform("left", lambda x: x["value"]).alias("subset"), *(_sum_of(i).alias(f"l{i}") for i in range(k)), *(f"t{i}" for i in range(k)))
    rows = rows.withColumn("score", SCORES[criterion](_counts("l", k), _counts("t", k)))
    best = _first(rows, ["node", "attr"], [F.col("score"), F.size("subset"), F.col("subset")])
    return best.select("node", "attr", "score", F.lit("categorical").alias("kind"), F.lit(None).cast("double").alias("threshold"), "subset", *(f"l{i}" for i in range(k)), *(f"t{i}" for i in range(k)))


def best_categorical(counts: DataFrame, k: int, criterion: str = "gini", mode: str = "auto", limit: int = 12) -> DataFrame:
    """One row per (node, attr); counts: (node, attr, cat, c0..). The first value stands on the left.

    exhaustive: all subsets, up to `limit` values, beyond it as auto; ordered: subsets along the share of class 0, best for two classes; one_vs_rest; greedy: values
    join the left side one at a time while the score falls; auto: exhaustive, and beyond `limit` ordered for two classes, else greedy.
    """
    rows = _gathered(counts, k).where(F.size("values") > 1)
    n = F.size("values")
    if mode in ("auto", "exhaustive"):
        small, large = rows.where(n <= limit), rows.where(n > limit)
        return _exhaustive(small, k, criterion).unionByName(_ordered(large, k, criterion) if k == 2 else _greedy(large, k, criterion))
    if mode == "ordered" and k != 2:
        raise ValueError("subsets along the share of a class are best for two classes only")
    return {"ordered": _ordered, "greedy": _greedy, "one_vs_rest": _one_vs_rest}[mode](rows, k, criterion)


def _exhaustive(rows: DataFrame, k: int, criterion: str) -> DataFrame:
    masks = rows.withColumn("mask", F.explode(F.sequence(F.lit(0), F.expr("shiftleft(1, size(values) - 1) - 2"))))
    return _scored_subsets(masks.withColumn("left", F.expr("filter(values, (x, i) -> i = 0 OR getbit(mask, greatest(i - 1, 0)) = 1)")), k, criterion)


def _pinned(rows: DataFrame) -> DataFrame:
    """The side with the first value is the left one."""
    return rows.withColumn("left", F.expr("sort_array(if(exists(`left`, x -> x.value = values[0].value), `left`, array_except(values, `left`)))"))


def _ordered(rows: DataFrame, k: int, criterion: str) -> DataFrame:
    by_share = F.sort_array(F.transform("values", lambda x: F.struct((x["c0"] / reduce(lambda a, b: a + b, [x[f"c{i}"] for i in range(k)])).alias("share"), x.alias("x"))))
    runs = rows.withColumn("by", F.transform(by_share, lambda x: x["x"])).withColumn("cut", F.explode(F.sequence(F.lit(1), F.size("values") - 1))).withColumn("left", F.slice("by", F.lit(1), F.col("cut")))
    return _scored_subsets(_pinned(runs), k, criterion)


def _one_vs_rest(rows: DataFrame, k: int, criterion: str) -> DataFrame:
    return _scored_subsets(_pinned(rows.withColumn("one", F.explode("values")).withColumn("left", F.array("one"))), k, criterion)


def _greedy(rows: DataFrame, k: int, criterion: str) -> DataFrame:
    """A group is one attribute's values at a node, so it is small."""
    import pandas as pd

    schema = "node long, attr string, subset array<string>, " + ", ".join(f"l{i} long" for i in range(k)) + ", " + ", ".join(f"t{i} long" for i in range(k))

    def run(frames):
        for frame in frames:
            out = []
            for r in frame.itertuples():
                total = [getattr(r, f"t{i}") for i in range(k)]
                values = [(v["value"], [v[f"c{i}"] for i in range(k)]) for v in r.values]
                left, have, best = {values[0][0]}, list(values[0][1]), None
                while len(left) < len(values) - 1 or best is None:
                    now = split_value(criterion, have, total)
                    best = now if best is None else best
                    tries = [(split_value(criterion, [a + b for a, b in zip(have, c, strict=True)], total), v, c) for v, c in values if v not in left] if len(left) < len(values) - 1 else []
                    score, v, c = min(tries, default=(best, None, None), key=lambda x: (x[0], x[1] or ""))
                    if v is None or score >= best:
                        break
                    best, have = score, [a + b for a, b in zip(have, c, strict=True)]
                    left.add(v)
                out.append((r.node, r.attr, sorted(left), *have, *total))
            yield pd.DataFrame(out, columns=[x.split()[0] for x in schema.split(", ")])

    found = rows.mapInPandas(run, schema).withColumn("score", SCORES[criterion](_counts("l", k), _counts("t", k)))
    return found.select("node", "attr", "score", F.lit("categorical").alias("kind"), F.lit(None).cast("double").alias("threshold"), "subset", *(f"l{i}" for i in range(k)), *(f"t{i}" for i in range(k)))


def with_positions(bests: DataFrame, names: list[str]) -> DataFrame:
    place = F.create_map(*(x for i, n in enumerate(names) for x in (F.lit(n), F.lit(i))))
    return bests.withColumn("pos", place[F.col("attr")])


def global_best(bests: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The best split of each node over all attributes (with keys (node, site): of each site)."""
    return _first(bests, keys or ["node"], [F.col("score"), F.col("pos"), F.col("threshold"), F.size("subset"), F.col("subset")])
