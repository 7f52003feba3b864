"""Registered queries on the given tables, each with SQL that says the same by itself."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .. import measures
from ..baselines import class_list_level, class_list_tree, row_parallel_tree
from ..functions.impurity import entropy, gini
from ..operators import counts as cm
from ..operators import lists as al
from ..operators import partition as pt
from ..operators import splits as sp
from ..operators.grow import Options, level_bests, train
from ..operators.lists import AttributeSpec
from ..runtime import preprocess
from ..runtime.jobs import match
from ..sources import pick_replica
from ..streaming import status
from . import inputs, sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, text: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if text is not None:
            ORACLE_SQL[name] = text
        return fn

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


LI = inputs.PLANTED_LINES
IDS = f"p AS ({inputs.PLANTED_IDS_SQL})"
ROOT_CLASSES = ("0", "1")


def at_root(df: DataFrame, specs: list[AttributeSpec]) -> DataFrame:
    return al.attribute_lists(df.withColumn("rid", F.lit(0).cast("long")), specs, "cls").withColumn("node", F.lit(1).cast("long"))


# ---- lists


@query("list_categorical", f"WITH {IDS} SELECT 'l_returnflag' AS attr, rid, CAST(NULL AS DOUBLE) AS num, l_returnflag AS cat, cls FROM p")
def _(spark, d):
    return al.attribute_list(inputs.planted_with_ids(spark, d), AttributeSpec("l_returnflag", "categorical"), "cls")


@query("list_continuous_ranked", f"WITH {IDS} SELECT rid, l_extendedprice AS num, cls, row_number() OVER (ORDER BY l_extendedprice, rid) AS place FROM p")
def _(spark, d):
    rows = al.attribute_list(inputs.planted_with_ids(spark, d), AttributeSpec("l_extendedprice", "continuous"), "cls")
    # the ranks by ranges: no task holds the whole list
    cut = rows.select("num").distinct().agg(F.percentile_approx("num", [i / 32 for i in range(1, 32)], 1000).alias("cuts"))
    own = rows.crossJoin(F.broadcast(cut)).withColumn("bucket", F.size(F.filter("cuts", lambda x: x < F.col("num")))).drop("cuts")
    before = own.groupBy("bucket").count().withColumn("before", F.coalesce(F.sum("count").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("count")
    local = F.row_number().over(W.partitionBy("bucket").orderBy("num", "rid"))
    return own.withColumn("local", local).join(F.broadcast(before), "bucket").select("rid", "num", "cls", (F.col("before") + F.col("local")).alias("place"))


@query("lists_long_sizes", f"SELECT a.attr, CAST(count(*) AS BIGINT) AS records, CAST(count(DISTINCT CASE a.attr WHEN 'l_quantity' THEN CAST(l_quantity AS VARCHAR) WHEN 'l_extendedprice' THEN CAST(l_extendedprice AS VARCHAR) WHEN 'l_returnflag' THEN l_returnflag ELSE l_linestatus END) AS BIGINT) AS distinct_values FROM ({LI.duck}) CROSS JOIN (VALUES ('l_quantity'), ('l_extendedprice'), ('l_returnflag'), ('l_linestatus')) a(attr) GROUP BY 1")
def _(spark, d):
    rows = at_root(LI.frame(spark, d), LI.specs)
    return rows.groupBy("attr").agg(F.count("*").alias("records"), F.count_distinct(F.coalesce(F.col("num").cast("string"), "cat")).alias("distinct_values"))


@query("class_histogram", f"SELECT cls, count(*) AS cnt FROM ({LI.duck}) GROUP BY 1")
def _(spark, d):
    return al.class_counts(LI.frame(spark, d), "cls")


@query("fragment_sizes", "SELECT CAST(o_orderkey % 8 AS INT) AS frag, count(*) AS cnt FROM orders GROUP BY 1")
def _(spark, d):
    return al.fragment_rows(al.with_record_id(table(spark, d, "orders"), "natural", "o_orderkey"), 8).groupBy("frag").agg(F.count("*").alias("cnt"))


# ---- count matrices


@query("counts_categorical", f"SELECT 1 AS node, 'l_returnflag' AS attr, l_returnflag AS value, cls, count(*) AS cnt FROM ({LI.duck}) GROUP BY ALL")
def _(spark, d):
    rows = at_root(LI.frame(spark, d), [AttributeSpec("l_returnflag", "categorical")])
    return cm.categorical_counts(rows).withColumn("node", F.col("node").cast("int"))


@query("counts_merged_fragments", f"SELECT 1 AS node, 'l_linestatus' AS attr, l_linestatus AS value, cls, CAST(count(*) AS BIGINT) AS cnt FROM ({LI.duck}) GROUP BY ALL")
def _(spark, d):
    rows = at_root(LI.frame(spark, d), [AttributeSpec("l_linestatus", "categorical")]).withColumn("frag", F.spark_partition_id())
    parts = rows.groupBy("frag", "node", "attr", F.col("cat").alias("value"), "cls").agg(F.count("*").alias("cnt"))
    return cm.merge_counts(parts).withColumn("node", F.col("node").cast("int"))


_PREFIX = f"SELECT num, CAST(sum(c0) OVER w AS BIGINT) AS l0, CAST(sum(c1) OVER w AS BIGINT) AS l1, CAST(sum(c0) OVER () - sum(c0) OVER w AS BIGINT) AS g0, CAST(sum(c1) OVER () - sum(c1) OVER w AS BIGINT) AS g1 FROM (SELECT %s AS num, sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS c0, sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS c1 FROM ({LI.duck}) GROUP BY 1) WINDOW w AS (ORDER BY num ROWS UNBOUNDED PRECEDING)"


def _prefixes(spark, d, name, how):
    rows = at_root(LI.frame(spark, d), [AttributeSpec(name, "continuous")])
    found = how(cm.wide_counts(rows, ["node", "attr", "num"], ["0", "1"]), 2)
    return found.select("num", "l0", "l1", (F.col("t0") - F.col("l0")).alias("g0"), (F.col("t1") - F.col("l1")).alias("g1"))


@query("counts_continuous_prefix", _PREFIX % "l_quantity")
def _(spark, d):
    return _prefixes(spark, d, "l_quantity", cm.prefix_counts)


@query("counts_two_level", _PREFIX % "l_extendedprice")
def _(spark, d):
    return _prefixes(spark, d, "l_extendedprice", cm.prefix_counts_two_level)


@query("counts_range_offsets", f"SELECT bucket, CAST(coalesce(sum(c0) OVER w, 0) AS BIGINT) AS o0, CAST(coalesce(sum(c1) OVER w, 0) AS BIGINT) AS o1 FROM (SELECT CAST(l_quantity > 10 AS INT) + CAST(l_quantity > 20 AS INT) + CAST(l_quantity > 30 AS INT) + CAST(l_quantity > 40 AS INT) AS bucket, sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS c0, sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS c1 FROM ({LI.duck}) GROUP BY 1) WINDOW w AS (ORDER BY bucket ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)")
def _(spark, d):
    rows = at_root(LI.frame(spark, d), [AttributeSpec("l_quantity", "continuous")])
    cuts = spark.createDataFrame([("l_quantity", [10.0, 20.0, 30.0, 40.0])], "attr string, cuts array<double>")
    own = cm.bucketed(cm.wide_counts(rows, ["node", "attr", "num"], ["0", "1"]), cuts)
    return cm.range_offsets(own, 2).select("bucket", "o0", "o1")


# ---- splits

_BEST = "SELECT attr, score, threshold, array_to_string(subset, ',') AS subset, l0, l1 FROM b"


def _shown(bests: DataFrame, k: int = 2) -> DataFrame:
    return bests.select("attr", "score", "threshold", F.array_join("subset", ",").alias("subset"), *(f"l{i}" for i in range(k)))


@query("gini_curve_quantity", f"WITH c AS (SELECT l_quantity AS num, sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS c0, sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS c1 FROM ({LI.duck}) GROUP BY 1), p AS (SELECT num, sum(c0) OVER w AS l0, sum(c1) OVER w AS l1, sum(c0) OVER () AS t0, sum(c1) OVER () AS t1 FROM c WINDOW w AS (ORDER BY num ROWS UNBOUNDED PRECEDING)) SELECT num AS threshold, {sql.score(2)} AS score FROM p WHERE t0 + t1 > l0 + l1")
def _(spark, d):
    rows = at_root(LI.frame(spark, d), [AttributeSpec("l_quantity", "continuous")])
    return sp.continuous_candidates(cm.prefix_counts(cm.wide_counts(rows, ["node", "attr", "num"], ["0", "1"]), 2), 2).select(F.col("num").alias("threshold"), "score")


@query("root_impurity", f"SELECT round(1 - (CAST(a AS DOUBLE) * a + CAST(b AS DOUBLE) * b) / (CAST(a + b AS DOUBLE) * (a + b)), 12) AS gini_of, round(-(a / (a + b)) * log2(a / (a + b)) - (b / (a + b)) * log2(b / (a + b)), 9) AS entropy_of FROM (SELECT CAST(sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS BIGINT) AS a, CAST(sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS BIGINT) AS b FROM ({LI.duck}))")
def _(spark, d):
    c = LI.frame(spark, d).agg(F.count_if(F.col("cls") == "0").alias("a"), F.count_if(F.col("cls") == "1").alias("b"))
    own = [F.col("a"), F.col("b")]
    return c.select(gini(own).alias("gini_of"), F.round(entropy(own), 9).alias("entropy_of"))


@query("best_continuous_per_attr", f"WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)} {_BEST} WHERE kind = 'continuous'")
def _(spark, d):
    return _shown(level_bests(at_root(LI.frame(spark, d), LI.specs[:2]), LI.specs[:2], ["0", "1"], Options()))


@query("best_categorical_exhaustive", f"WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)} {_BEST} WHERE kind = 'categorical'")
def _(spark, d):
    return _shown(level_bests(at_root(LI.frame(spark, d), LI.specs[2:]), LI.specs[2:], ["0", "1"], Options(categorical="exhaustive")))


@query("best_categorical_ordered", ORACLE_SQL["best_categorical_exhaustive"])
def _(spark, d):
    return _shown(level_bests(at_root(LI.frame(spark, d), LI.specs[2:]), LI.specs[2:], ["0", "1"], Options(categorical="ordered")))


@query("best_categorical_one_vs_rest", f"WITH {sql.root(LI)}, v AS (SELECT l_returnflag AS cat, sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS l0, sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS l1 FROM rows0 GROUP BY 1), t AS (SELECT *, sum(l0) OVER () AS t0, sum(l1) OVER () AS t1 FROM v) SELECT cat AS one, {sql.score(2)} AS score FROM t ORDER BY score, one LIMIT 1")
def _(spark, d):
    spec = [AttributeSpec("l_returnflag", "categorical")]
    best = level_bests(at_root(LI.frame(spark, d), spec), spec, ["0", "1"], Options(categorical="one_vs_rest"))
    return best.select(F.when(F.size("subset") == 1, F.col("subset")[0]).otherwise(F.array_except(F.array(*map(F.lit, "ANR")), "subset")[0]).alias("one"), "score")


@query("best_site_split", f"WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)} SELECT site, attr, score FROM (SELECT CASE WHEN pos % 2 = 0 THEN 'site0' ELSE 'site1' END AS site, attr, score, row_number() OVER (PARTITION BY pos % 2 ORDER BY score, pos) AS turn FROM b) WHERE turn = 1")
def _(spark, d):
    from ..operators.placement import assign_attributes

    bests = level_bests(at_root(LI.frame(spark, d), LI.specs), LI.specs, ["0", "1"], Options())
    where = F.create_map(*(F.lit(x) for site, own in assign_attributes(LI.specs, 2).items() for s in own for x in (s.name, site)))
    return sp.global_best(bests.withColumn("site", where[F.col("attr")]), ["node", "site"]).select("site", "attr", "score")


@query("best_global_split", f"WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)}, {sql.winners('w', 'b')} SELECT attr, score, threshold, array_to_string(subset, ',') AS subset, l0, l1 FROM w")
def _(spark, d):
    return _shown(sp.global_best(level_bests(at_root(LI.frame(spark, d), LI.specs), LI.specs, ["0", "1"], Options())))


@query("best_split_pruned", ORACLE_SQL["best_global_split"])
def _(spark, d):
    from ..operators.pruned import pruned_best

    rows = at_root(LI.frame(spark, d), LI.specs)
    found = sp.with_positions(pruned_best(rows.where("num IS NOT NULL"), ["0", "1"]).unionByName(sp.best_categorical(cm.wide_counts(rows.where("cat IS NOT NULL"), ["node", "attr", "cat"], ["0", "1"]), 2)), [s.name for s in LI.specs])
    return _shown(sp.global_best(found))


_E = "CASE WHEN {a} > 0 THEN -({a} / {n}) * log2({a} / {n}) ELSE 0 END"


@query("entropy_gain", f"WITH v AS (SELECT l_returnflag AS cat, CAST(count(*) AS DOUBLE) AS n, CAST(sum(CASE WHEN cls = '0' THEN 1 ELSE 0 END) AS DOUBLE) AS a, CAST(sum(CASE WHEN cls = '1' THEN 1 ELSE 0 END) AS DOUBLE) AS b FROM ({LI.duck}) GROUP BY 1) SELECT round((SELECT {_E.format(a='sum(a)', n='sum(n)')} + {_E.format(a='sum(b)', n='sum(n)')} FROM v) - (SELECT sum(n * ({_E.format(a='a', n='n')} + {_E.format(a='b', n='n')})) / sum(n) FROM v), 9) AS gain")
def _(spark, d):
    v = LI.frame(spark, d).groupBy("l_returnflag").agg(F.count_if(F.col("cls") == "0").alias("a"), F.count_if(F.col("cls") == "1").alias("b"))
    own = [F.col("a"), F.col("b")]
    n = F.col("a") + F.col("b")
    both = v.agg(F.sum("a").alias("a"), F.sum("b").alias("b"), (F.sum(n * entropy(own)) / F.sum(n)).alias("inner"))
    return both.select(F.round(entropy(own) - F.col("inner"), 9).alias("gain"))


@query("gain_ratio_multiway", ORACLE_SQL["entropy_gain"].replace("SELECT round((SELECT", "SELECT round(((SELECT").replace("FROM v), 9) AS gain", "FROM v)) / (SELECT sum(-(n / s) * log2(n / s)) FROM v, (SELECT sum(n) AS s FROM v)), 9) AS ratio"))
def _(spark, d):
    v = LI.frame(spark, d).groupBy("l_returnflag").agg(F.count_if(F.col("cls") == "0").alias("a"), F.count_if(F.col("cls") == "1").alias("b"))
    own, n = [F.col("a"), F.col("b")], F.col("a") + F.col("b")
    total = v.agg(F.sum(n).alias("s"))
    both = v.crossJoin(F.broadcast(total)).agg(F.sum("a").alias("a"), F.sum("b").alias("b"), (F.sum(n * entropy(own)) / F.sum(n)).alias("inner"), F.sum(-(n / F.col("s")) * F.log2(n / F.col("s"))).alias("info"))
    return both.select(F.round((entropy(own) - F.col("inner")) / F.col("info"), 9).alias("ratio"))


def _root_query(name: str, source: inputs.Input, classes: tuple[str, ...] | None = None):
    k = len(classes or source.classes)

    def run(spark, d):
        rows = at_root(source.frame(spark, d), source.specs)
        return _shown(sp.global_best(level_bests(rows, source.specs, list(classes or source.classes), Options())), k)

    text = f"WITH {sql.root(source)}, {sql.bests('b', 'rows0', source, classes)}, {sql.winners('w', 'b')} SELECT attr, score, threshold, array_to_string(subset, ',') AS subset, {', '.join(f'l{i}' for i in range(k))} FROM w"
    query(name, text)(run)


for _name, _source, _classes in (
    ("best_split_orders_multiclass", inputs.ORDERS, None),
    ("best_split_events_multiclass", inputs.EVENTS, None),
    ("best_split_embeddings", inputs.EMBEDDINGS, None),
    ("best_split_documents", inputs.DOCUMENTS, None),
    ("best_split_conversations", inputs.CONVERSATIONS, None),
    ("best_split_lang", inputs.LANGUAGE, None),
    ("best_split_pages", inputs.PAGES, ("de", "en", "es", "fr")),
    ("private_sites_best_split", inputs.SITES, None),
):
    _root_query(_name, _source, _classes)


# ---- partition

_W = f"w AS (SELECT max(threshold) AS thr FROM (WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)}, {sql.winners('w', 'b')} SELECT threshold FROM w))"
_WON = f"WITH {IDS}, {_W}, won AS (SELECT rid, cls, l_returnflag, l_linestatus, CASE WHEN l_extendedprice <= thr THEN 2 ELSE 3 END AS child FROM p, w)"


def _won(spark, d):
    rows = inputs.planted_with_ids(spark, d)
    lists = al.attribute_lists(rows, LI.specs, "cls").withColumn("node", F.lit(1).cast("long"))
    best = sp.global_best(level_bests(lists, LI.specs, ["0", "1"], Options()))
    cut = best.select("node", "attr", "threshold", "subset", (F.col("l0") + F.col("l1")).alias("left_n"), (F.col("t0") + F.col("t1") - F.col("l0") - F.col("l1")).alias("right_n"))
    return lists, cut, pt.split_winning(lists, cut)


@query("winner_children", f"{_WON} SELECT CAST(child AS BIGINT) AS child, cls, count(*) AS cnt FROM won GROUP BY 1, 2")
def _(spark, d):
    return _won(spark, d)[2].groupBy("child", "cls").agg(F.count("*").alias("cnt"))


@query("probe_smaller_child", f"{_WON} SELECT CAST(1 AS BIGINT) AS node, rid, CAST(child AS BIGINT) AS child FROM won WHERE child = (SELECT child FROM won GROUP BY child ORDER BY count(*), child LIMIT 1)")
def _(spark, d):
    _, cut, won = _won(spark, d)
    return pt.build_probe(won, cut, "smaller")


@query("probe_chunks", f"{_WON} SELECT CAST((rid - 1) // 32768 + 1 AS BIGINT) AS chunk, count(*) AS ids FROM won WHERE child = (SELECT child FROM won GROUP BY child ORDER BY count(*), child LIMIT 1) GROUP BY 1")
def _(spark, d):
    _, cut, won = _won(spark, d)
    chunks = pt.probe_chunks(pt.build_probe(won, cut, "smaller"))
    return chunks.select("chunk", F.expr("bitmap_count(bits)").alias("ids"))


_LOST = f"{_WON} SELECT CAST(child AS BIGINT) AS child, l_returnflag AS cat, cls, count(*) AS cnt FROM won GROUP BY ALL"


def _losers(how):
    def run(spark, d):
        lists, cut, won = _won(spark, d)
        probe = pt.build_probe(won, cut, "smaller")
        lost = pt.split_losing(lists.where("attr = 'l_returnflag'"), pt.probe_chunks(probe) if how == "bitmap" else probe, cut, how)
        return lost.groupBy("child", "cat", "cls").agg(F.count("*").alias("cnt"))

    return run


query("loser_children", _LOST)(_losers("shuffle"))
query("loser_children_bitmap", _LOST)(_losers("bitmap"))


@query("children_disjoint_complete", f"WITH {IDS} SELECT count(*) AS records, CAST(0 AS BIGINT) AS in_both FROM p")
def _(spark, d):
    lists, cut, won = _won(spark, d)
    own = lists.where("attr = 'l_linestatus'")
    inside, outside = pt.semi_children(own, pt.build_probe(won, cut, "smaller"))
    both = inside.select("rid", F.lit(1).alias("a")).join(outside.select("rid", F.lit(1).alias("b")), "rid", "full")
    return both.agg(F.count("*").alias("records"), F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("in_both"))


# ---- growth


def _leaf_query(name: str, source: inputs.Input, depth: int, **options):
    text = f"WITH {sql.grown(source, depth)} SELECT CAST(node AS BIGINT) AS leaf, cls, count(*) AS cnt FROM rows{depth} GROUP BY 1, 2"

    def run(spark, d):
        df = source.frame(spark, d)
        model = train(df, "cls", source.specs, max_depth=depth, nulls="majority_side", **options)
        return model.transform(df).groupBy("leaf", "cls").agg(F.count("*").alias("cnt"))

    query(name, text)(run)


_leaf_query("level1_nodes", LI, 1)
_leaf_query("level2_nodes", LI, 2)
_leaf_query("level3_leaves", LI, 3, order="depth_first")
_leaf_query("tree_leaf_counts_planted", LI, 3)
_leaf_query("tree_leaf_counts_exact_search", LI, 3, search="exact")
_leaf_query("tree_leaf_counts_sites", inputs.SITES, 3)
_leaf_query("tree_leaf_counts_conversations", inputs.CONVERSATIONS, 3)
_leaf_query("tree_leaf_counts_lang", inputs.LANGUAGE, 3)
_leaf_query("tree_leaf_counts_noisy", inputs.NOISY_LINES, 3)


_leaf_query("tree_leaf_counts_nulls", inputs.NULL_LINES, 3)


def _with_nulls(source: inputs.Input, **options):
    def run(spark, d):
        df = al.with_record_id(source.frame(spark, d), "dense")
        model = train(df, "cls", source.specs, max_depth=2, **options)
        return model.transform(df).groupBy("leaf", "cls").agg(F.count("*").alias("cnt"))

    return run


_TWO_LEVELS = "WITH {0} SELECT CAST(node AS BIGINT) AS leaf, cls, count(*) AS cnt FROM rows2 GROUP BY 1, 2"
query("tree_leaf_counts_nulls_marked", _TWO_LEVELS.format(sql.grown(inputs.NULL_LINES, 2)))(_with_nulls(inputs.NULL_LINES, nulls="majority_side", state="mark", how="bitmap", probe="both"))
query("tree_leaf_counts_null_value", _TWO_LEVELS.format(sql.grown(inputs.NULL_VALUE_LINES, 2)))(_with_nulls(inputs.NULL_VALUE_LINES, nulls="as_value", state="rewrite"))
query("class_list_tree", _TWO_LEVELS.format(sql.grown(LI, 2)))(lambda spark, d: _class_list(spark, d))


def _class_list(spark, d):
    df = al.with_record_id(LI.frame(spark, d), "dense")
    return class_list_tree(df, "cls", LI.specs, max_depth=2).transform(df).groupBy("leaf", "cls").agg(F.count("*").alias("cnt"))


@query("level2_best_splits", f"WITH {sql.grown(LI, 2)} SELECT CAST(node AS BIGINT) AS node, attr, score, threshold, array_to_string(subset, ',') AS subset FROM best1")
def _(spark, d):
    model = train(LI.frame(spark, d), "cls", LI.specs, max_depth=2)
    return model.to_frame(spark).where("kind = 'test' AND depth = 1").select("node", "attr", "score", "threshold", F.array_join("subset", ",").alias("subset"))


_SCORED = "s AS (SELECT r.cls, first_value(r.cls) OVER (PARTITION BY r.node ORDER BY c.n DESC, r.cls) AS prediction FROM rows3 r JOIN (SELECT node, cls, count(*) AS n FROM rows3 GROUP BY 1, 2) c ON r.node = c.node AND r.cls = c.cls)"


def _scored(source):
    def run(spark, d):
        df = source.frame(spark, d)
        return train(df, "cls", source.specs, max_depth=3).transform(df)

    return run


def _told(name: str, source: inputs.Input):
    query(name, f"WITH {sql.grown(source, 3)}, {_SCORED} SELECT prediction, count(*) AS cnt FROM s GROUP BY 1")(lambda spark, d: _scored(source)(spark, d).groupBy("prediction").agg(F.count("*").alias("cnt")))


_told("tree_scores_planted", LI)
_told("tree_scores_noisy", inputs.NOISY_LINES)


@query("confusion_planted", f"WITH {sql.grown(LI, 3)}, {_SCORED} SELECT cls, prediction, count(*) AS cnt FROM s GROUP BY 1, 2")
def _(spark, d):
    return measures.confusion(_scored(LI)(spark, d))


@query("confusion_noisy", f"WITH {sql.grown(inputs.NOISY_LINES, 3)}, {_SCORED} SELECT cls, prediction, count(*) AS cnt FROM s GROUP BY 1, 2")
def _(spark, d):
    return measures.confusion(_scored(inputs.NOISY_LINES)(spark, d))


@query("accuracy_by_class", f"WITH {sql.grown(inputs.NOISY_LINES, 3)}, {_SCORED}, c AS (SELECT cls, prediction, count(*) AS cnt FROM s GROUP BY 1, 2) SELECT k AS cls, round((SELECT sum(cnt) FROM c WHERE cls = k AND prediction = k) / (SELECT sum(cnt) FROM c WHERE cls = k), 6) AS recall, round((SELECT sum(cnt) FROM c WHERE cls = k AND prediction = k) / (SELECT sum(cnt) FROM c WHERE prediction = k), 6) AS precision_of, round((SELECT sum(cnt) FROM c WHERE cls = prediction) / (SELECT sum(cnt) FROM c), 6) AS accuracy FROM (VALUES ('0'), ('1')) v(k)")
def _(spark, d):
    return measures.evaluate(_scored(inputs.NOISY_LINES)(spark, d)).select("cls", "recall", "precision_of", "accuracy")


@query("class_list_level", f"WITH {sql.root(LI)}, {sql.bests('b', 'rows0', LI)} {_BEST} WHERE attr = 'l_extendedprice'")
def _(spark, d):
    rows = inputs.planted_with_ids(spark, d)
    spec = AttributeSpec("l_extendedprice", "continuous")
    level = class_list_level(rows, "cls", spec, rows.select("rid", "cls", F.lit(1).cast("long").alias("node")))
    return _shown(level_bests(level, [spec], ["0", "1"], Options()))


@query("row_parallel_level", f"WITH {sql.grown(LI, 2)} SELECT CAST(node AS BIGINT) AS leaf, CAST(count(*) AS BIGINT) AS cnt FROM rows2 GROUP BY 1")
def _(spark, d):
    df = al.with_record_id(LI.frame(spark, d), "dense")
    model = row_parallel_tree(df, "cls", LI.specs, 4, max_depth=2)
    return model.transform(df).groupBy("leaf").agg(F.count("*").alias("cnt"))


@query("private_sites_tree", ORACLE_SQL["tree_leaf_counts_sites"])
def _(spark, d):
    from ..operators.grow import train_sites

    rows = al.with_record_id(inputs.SITES.frame(spark, d), "dense")
    own: dict[str, list[AttributeSpec]] = {}
    for s in inputs.SITES.specs:
        site = inputs.SITE_OF[s.name[0]]
        own.setdefault(site, []).append(AttributeSpec(s.name, s.kind, site))
    frames = {site: rows.select("rid", "cls", *(s.name for s in specs)) for site, specs in own.items()}
    model = train_sites(frames, "cls", own, max_depth=3)
    return model.transform(rows).groupBy("leaf", "cls").agg(F.count("*").alias("cnt"))


# ---- measures

# the trace of events stands for the log of repeated runs
_TRACED = "runs AS (SELECT CASE WHEN user_id % 4 = 0 THEN 'single' ELSE 'workers' END AS config, CASE user_id % 4 WHEN 0 THEN 0 WHEN 1 THEN 1 WHEN 2 THEN 2 WHEN 3 THEN 4 END AS workers, (event_id % 5 + 1) * 1000000 AS n, avg(CAST(round(value * 100) AS BIGINT)) / 100 AS seconds FROM events GROUP BY 1, 2, 3), base AS (SELECT n, seconds AS base FROM runs WHERE config = 'workers' AND workers = 1)"


def _runs(spark, d):
    return measures.mean_runs(measures.traced_runs(table(spark, d, "events")))


@query("normalised_times", f"WITH {_TRACED} SELECT n, config, workers, round(seconds / base, 4) AS normalised FROM runs JOIN base USING (n)")
def _(spark, d):
    return measures.normalised(_runs(spark, d))


@query("scaleup_serial_share", f"WITH {_TRACED} SELECT n, workers, round(base / seconds, 4) AS speed_up, round(base / seconds / workers, 4) AS efficiency, round((seconds / base - 1.0::DOUBLE / workers) / (1 - 1.0::DOUBLE / workers), 4) AS serial_share FROM runs JOIN base USING (n) WHERE config = 'workers' AND workers > 1")
def _(spark, d):
    return measures.scale_up(_runs(spark, d))


@query("distribution_cost", f"WITH {_TRACED} SELECT n, round(base - seconds, 2) AS cost_s FROM runs JOIN base USING (n) WHERE config = 'single'")
def _(spark, d):
    return measures.distribution_cost(_runs(spark, d))


# the trace of events stands for a run log: who did what at which level in how many seconds
_SPANS = "spans AS (SELECT event_type AS op, CAST(user_id % 4 AS INT) AS level, concat('site', CAST(user_id % 3 AS VARCHAR(9))) AS site, concat('a', CAST(event_id % 5 AS VARCHAR(9))) AS attr, value AS seconds FROM events)"


def _spans(spark, d):
    return table(spark, d, "events").select(F.col("event_type").alias("op"), (F.col("user_id") % 4).cast("int").alias("level"), F.concat(F.lit("site"), F.col("user_id") % 3).alias("site"), F.concat(F.lit("a"), F.col("event_id") % 5).alias("attr"), F.col("value").alias("seconds"))


def _per_attribute(name: str, op: str):
    text = f"WITH {_SPANS}, s AS (SELECT level, attr, sum(seconds) AS seconds FROM spans WHERE op = '{op}' GROUP BY 1, 2) SELECT level, attr, round(seconds, 4) AS seconds, round(seconds / sum(seconds) OVER (PARTITION BY level), 6) AS share FROM s"
    query(name, text)(lambda spark, d: measures.times_by_attribute(_spans(spark, d), op).select("level", "attr", F.round("seconds", 4).alias("seconds"), F.round("share", 6).alias("share")))


_per_attribute("search_times_by_attribute", "click")
_per_attribute("split_times_by_attribute", "view")


@query("barrier_times", f"WITH {_SPANS}, s AS (SELECT level, site, sum(seconds) AS s FROM spans WHERE op = 'click' GROUP BY 1, 2) SELECT level, count(*) AS sites, round(max(s), 4) AS slowest_s, round(count(*) * max(s) - sum(s), 4) AS idle_s, round((count(*) * max(s) - sum(s)) / (count(*) * max(s)), 6) AS idle_share FROM s GROUP BY 1")
def _(spark, d):
    return measures.barrier_times(_spans(spark, d), "click").select("level", "sites", *(F.round(c, n).alias(c) for c, n in (("slowest_s", 4), ("idle_s", 4), ("idle_share", 6))))


@query("cumulative_list_bytes", "SELECT level, attr, bytes, CAST(sum(bytes) OVER (PARTITION BY attr ORDER BY level) AS BIGINT) AS all_bytes FROM (SELECT CAST(user_id % 4 AS INT) AS level, event_type AS attr, CAST(sum(octet_length(encode(props))) AS BIGINT) AS bytes FROM events GROUP BY 1, 2)")
def _(spark, d):
    return measures.cumulative_bytes(table(spark, d, "events").select((F.col("user_id") % 4).cast("int").alias("level"), F.col("event_type").alias("attr"), F.octet_length("props").cast("long").alias("bytes")))


@query("queue_and_exec", "SELECT user_id % 7 AS clients, count(*) AS jobs, round(avg(value - value / 2), 4) AS queue_s, round(avg(event_id % 10), 4) AS exec_s FROM events GROUP BY 1")
def _(spark, d):
    log = table(spark, d, "events").select((F.col("user_id") % 7).alias("clients"), (F.col("value") / 2).alias("submitted_s"), F.col("value").alias("started_s"), (F.col("value") + F.col("event_id") % 10).alias("finished_s"))
    return measures.queue_and_exec(log).select("clients", "jobs", F.round("queue_s", 4).alias("queue_s"), F.round("exec_s", 4).alias("exec_s"))


@query("responsiveness", "SELECT user_id % 7 AS clients, count(*) AS calls, round(avg(CASE WHEN value <= 50 THEN 1.0 ELSE 0.0 END), 6) AS within FROM events WHERE event_type = 'view' GROUP BY 1")
def _(spark, d):
    log = table(spark, d, "events").select((F.col("user_id") % 7).alias("clients"), F.col("event_type").alias("op"), F.col("value").alias("seconds"))
    return measures.responsiveness(log, "view", 50.0).select("clients", "calls", F.round("within", 6).alias("within"))


@query("sizeup_fit", f"WITH {_TRACED} SELECT config, workers, round(regr_slope(seconds, n / 1e6::DOUBLE), 4) AS s_per_million, round(regr_intercept(seconds, n / 1e6::DOUBLE), 4) AS fixed_s FROM runs GROUP BY 1, 2")
def _(spark, d):
    return measures.size_up(_runs(spark, d))


@query("load_factors", "WITH l AS (SELECT user_id % 7 AS clients, avg(CAST(round(value * 100) AS BIGINT)) / 100 AS seconds FROM events GROUP BY 1) SELECT * FROM (SELECT clients, lag(clients) OVER (ORDER BY clients) AS from_clients, round(seconds / lag(seconds) OVER (ORDER BY clients), 4) AS factor FROM l) WHERE from_clients IS NOT NULL")
def _(spark, d):
    calls = table(spark, d, "events").select((F.col("user_id") % 7).alias("clients"), F.round(F.col("value") * 100).cast("long").alias("seconds"))
    return measures.growth_factors(calls.groupBy("clients").agg((F.avg("seconds") / 100).alias("seconds")))


_NUM = "strlen(CAST(CAST({c} AS DECIMAL(20,2)) AS VARCHAR))"


@query("list_text_bytes", f"WITH {IDS} " + " UNION ALL ".join(f"SELECT '{s.name}' AS attr, CAST(sum({_NUM.format(c=s.name) if s.kind == 'continuous' else f'strlen({s.name})'} + strlen(CAST(rid AS VARCHAR)) + strlen(cls) + 3) AS BIGINT) AS bytes, count(*) AS records FROM p" for s in LI.specs))
def _(spark, d):
    return measures.list_text_bytes(al.attribute_lists(inputs.planted_with_ids(spark, d), LI.specs, "cls"))


_SMALL = "child = (SELECT child FROM won GROUP BY child ORDER BY count(*), child LIMIT 1)"


@query("probe_text_bytes", f"{_WON} SELECT CAST(1 AS BIGINT) AS node, CAST(sum(strlen(CAST(rid AS VARCHAR)) + 1) AS BIGINT) AS bytes, count(*) AS ids FROM won WHERE {_SMALL}")
def _(spark, d):
    _, cut, won = _won(spark, d)
    return measures.probe_text_bytes(pt.build_probe(won, cut))


@query("probe_binary_bytes", f"{_WON} SELECT CAST(1 AS BIGINT) AS node, 8 * count(*) AS id_bytes, 4096 * count(DISTINCT (rid - 1) // 32768) AS bitmap_bytes, least(8 * count(*), 4096 * count(DISTINCT (rid - 1) // 32768)) AS bytes FROM won WHERE {_SMALL}")
def _(spark, d):
    _, cut, won = _won(spark, d)
    return measures.probe_binary_bytes(pt.build_probe(won, cut))


@query("comm_bytes_by_workers", f"{_WON} SELECT CAST(1 AS BIGINT) AS node, CAST(k AS INT) AS workers, CAST(sum(strlen(CAST(rid AS VARCHAR)) + 1) * (k - 1) AS BIGINT) AS sent FROM won, (VALUES (1), (2), (4)) v(k) WHERE {_SMALL} GROUP BY k")
def _(spark, d):
    _, cut, won = _won(spark, d)
    sizes = measures.probe_text_bytes(pt.build_probe(won, cut))
    out = None
    for k in (1, 2, 4):
        part = measures.communication(sizes, k).withColumn("workers", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out.select("node", "workers", "sent")


# ---- jobs and status records


@query("ops_response", "SELECT event_type AS op, count(*) AS calls, round(avg(value), 6) AS mean_s, max(value) AS max_s FROM events GROUP BY 1")
def _(spark, d):
    log = table(spark, d, "events").select(F.lit(1).alias("clients"), F.col("event_type").alias("op"), F.col("value").alias("seconds"))
    return measures.client_ops(log).select("op", "calls", F.round("mean_s", 6).alias("mean_s"), "max_s")


@query("ops_by_load", "WITH l AS (SELECT date_trunc('day', ts) AS day, count(DISTINCT user_id) AS clients FROM events GROUP BY 1) SELECT clients, event_type AS op, count(*) AS calls, round(avg(value), 6) AS mean_s FROM events JOIN l ON date_trunc('day', ts) = day GROUP BY 1, 2")
def _(spark, d):
    e = table(spark, d, "events").withColumn("day", F.date_trunc("day", "ts"))
    load = e.groupBy("day").agg(F.count_distinct("user_id").alias("clients"))
    log = e.join(load, "day").select("clients", F.col("event_type").alias("op"), F.col("value").alias("seconds"))
    return measures.client_ops(log).select("clients", "op", "calls", F.round("mean_s", 6).alias("mean_s"))


@query("latest_state", "SELECT user_id, arg_max(event_type, event_id) AS state FROM events GROUP BY 1")
def _(spark, d):
    return status.latest_state(table(spark, d, "events")).select("user_id", "state")


_REGISTER = "SELECT s_name AS provider, r_name AS kind, s_acctbal AS capacity, n_name AS place FROM {supplier} JOIN {nation} ON s_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey"


def _providers(spark, d):
    return spark.sql(_REGISTER, **{t: table(spark, d, t) for t in ("supplier", "nation", "region")})


_PROVIDERS = _REGISTER.replace("{", "").replace("}", "")


@query("provider_match", f"SELECT provider, capacity FROM ({_PROVIDERS}) WHERE kind = 'ASIA' AND capacity >= 1000 ORDER BY capacity DESC, provider LIMIT 5")
def _(spark, d):
    return match(_providers(spark, d), {"kind": ("=", "ASIA"), "capacity": (">=", 1000)}, "capacity DESC, provider", 5).select("provider", "capacity")


@query("provider_topk", f"SELECT kind, provider FROM (SELECT *, row_number() OVER (PARTITION BY kind ORDER BY capacity DESC, provider) AS turn FROM ({_PROVIDERS})) WHERE turn <= 3")
def _(spark, d):
    turn = F.row_number().over(W.partitionBy("kind").orderBy(F.desc("capacity"), "provider"))
    return _providers(spark, d).withColumn("turn", turn).where("turn <= 3").select("kind", "provider")


@query("journal_errors", "SELECT user_id, count(*) AS errors, max(ts) AS last_at FROM events WHERE event_type = 'error' GROUP BY 1")
def _(spark, d):
    return table(spark, d, "events").where("event_type = 'error'").groupBy("user_id").agg(F.count("*").alias("errors"), F.max("ts").alias("last_at"))


@query("replica_choice", "SELECT n_name AS logical, arg_min(s_name, (s_acctbal, s_name)) AS physical, min(s_acctbal) AS cost FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def _(spark, d):
    s, n = table(spark, d, "supplier"), table(spark, d, "nation")
    return pick_replica(s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).select(F.col("n_name").alias("logical"), F.col("s_name").alias("physical"), F.lit("local").alias("site"), F.col("s_acctbal").alias("cost")))


@query("asof_metadata", "SELECT event_id, (SELECT max(m.event_id) FROM events m WHERE m.user_id = e.user_id AND m.event_type = 'view' AND m.event_id < e.event_id) AS last_view FROM events e WHERE event_type = 'click'")
def _(spark, d):
    e = table(spark, d, "events").where("event_type IN ('view', 'click')")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, -1))
    return e.withColumn("last_view", seen).where("event_type = 'click'").select("event_id", "last_view")


@query("sessions_batch", "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS began, count(*) AS reports FROM s GROUP BY user_id, k")
def _(spark, d):
    return status.client_sessions(table(spark, d, "events"))


@query("tumbling_batch", "SELECT date_trunc('day', ts) AS window_start, event_type, count(*) AS calls, round(avg(value), 6) AS mean_value FROM events GROUP BY 1, 2")
def _(spark, d):
    return status.op_windows(table(spark, d, "events")).withColumn("mean_value", F.round("mean_value", 6))


@query("sliding_batch", "SELECT w AS window_start, count(*) AS calls FROM (SELECT unnest([time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 3 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 3 HOUR]) AS w FROM events) GROUP BY 1")
def _(spark, d):
    return status.load_windows(table(spark, d, "events"))


# ---- preparation, cubes, further kinds


@query("discretise_width", "SELECT b AS l_extendedprice_bucket, count(*) AS cnt FROM (SELECT CAST(CASE WHEN l_extendedprice < 0 THEN 0 WHEN l_extendedprice >= 100000 THEN 11 ELSE floor(l_extendedprice * 10 / 100000) + 1 END AS BIGINT) AS b FROM lineitem) GROUP BY 1")
def _(spark, d):
    rows = preprocess.discretise(table(spark, d, "lineitem"), "l_extendedprice", 0, 100000, 10)
    return rows.groupBy(F.col("l_extendedprice_bucket").cast("long").alias("l_extendedprice_bucket")).agg(F.count("*").alias("cnt"))


@query("zscore", "SELECT p_partkey, round((p_retailprice - (SELECT avg(p_retailprice) FROM part)) / (SELECT stddev_pop(p_retailprice) FROM part), 6) AS z FROM part")
def _(spark, d):
    return preprocess.z_scores(table(spark, d, "part"), "p_retailprice").select("p_partkey", F.round("p_retailprice_z", 6).alias("z"))


@query("fill_nulls", "SELECT d.doc_id, coalesce(quality, -1) AS quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def _(spark, d):
    return preprocess.fill_missing(table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels"), "doc_id", "left"), {"quality": -1}).select("doc_id", "quality")


@query("cube_revenue", "SELECT r_name, o_orderpriority, year(o_orderdate) AS y, grouping(r_name, o_orderpriority, y) AS gid, round(sum(o_totalprice), 2) AS revenue, count(*) AS orders_n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, o_orderpriority, y)")
def _(spark, d):
    o, c, n, r = (table(spark, d, t) for t in ("orders", "customer", "nation", "region"))
    star = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == r.r_regionkey).withColumn("y", F.year("o_orderdate").cast("long"))
    return preprocess.cube(star, ["r_name", "o_orderpriority", "y"], {"revenue": "round(sum(o_totalprice), 2)", "orders_n": "count(*)"})


@query("rollup_dates", "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS orders_n FROM orders GROUP BY ROLLUP (y, m)")
def _(spark, d):
    o = table(spark, d, "orders").select(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"))
    return o.rollup("y", "m").agg(F.count("*").alias("orders_n"))


@query("grouping_sets_counts", "SELECT l_returnflag, l_linestatus, count(*) AS cnt FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def _(spark, d):
    l = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus")  # noqa: E741
    return l.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(F.count("*").alias("cnt"))


@query("pair_support", "WITH i AS (SELECT DISTINCT o_custkey AS b, o_orderpriority AS i FROM orders) SELECT x.i AS a, y.i AS b, count(*) AS support FROM i x JOIN i y ON x.b = y.b AND x.i < y.i GROUP BY 1, 2 HAVING count(*) >= 10")
def _(spark, d):
    return preprocess.pair_support(table(spark, d, "orders"), "o_custkey", "o_orderpriority", 10)


@query("contaminated_by_containment", "SELECT d.doc_id, b.item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def _(spark, d):
    docs, bench = table(spark, d, "documents"), table(spark, d, "benchmark")
    return preprocess.containing(docs, bench)  # a filter step before mining
