"""Golden trees, equality of all ways to grow one, and edge cases."""

import math

import pytest
from pyspark.sql import functions as F

from attrtree import baselines, measures
from attrtree.operators import lists as al
from attrtree.operators.grow import Ledger, train
from attrtree.operators.lists import AttributeSpec
from attrtree.operators.model import TreeModel, prune, same_tree
from attrtree.operators.placement import assign_attributes
from attrtree.plans import inputs

LI = inputs.PLANTED_LINES


def brute_tree(rows, specs, classes, max_depth=62):
    """Exact tree on lists of (values..., class); the same tie rules, by trying everything."""
    from itertools import combinations

    def weighted(left, right):
        n = len(left) + len(right)
        part = lambda r: len(r) - sum(sum(x[-1] == c for x in r) ** 2 for c in classes) / len(r)
        return round((part(left) + part(right)) / n, 12)

    def grow(own, code, out):
        counts = tuple(sum(r[-1] == c for r in own) for c in classes)
        impurity, best = 1 - sum(c * c for c in counts) / len(own) ** 2, None
        if max(counts) < len(own) and code.bit_length() - 1 < max_depth:
            for j, s in enumerate(specs):
                values = sorted({r[j] for r in own})
                if s.kind == "continuous":
                    tests = [((v,), lambda r, v=v, j=j: r[j] <= v) for v in values[:-1]]
                else:
                    tests = [((len(c) + 1, (values[0], *c)), lambda r, s={values[0], *c}, j=j: r[j] in s) for n in range(len(values) - 1) for c in combinations(values[1:], n)]
                for tie, test in tests:
                    left, right = [r for r in own if test(r)], [r for r in own if not test(r)]
                    key = (weighted(left, right), j, tie)
                    if best is None or key < best[0]:
                        best = (key, left, right)
        if best is None or impurity - best[0][0] <= 1e-9:
            out[code] = (None, counts)
            return
        out[code] = ((specs[best[0][1]].name, best[0][2][-1]), counts)
        grow(best[1], 2 * code, out)
        grow(best[2], 2 * code + 1, out)

    out: dict = {}
    grow(rows, 1, out)
    return out


def shape(model):
    return {c: (None if n.attr is None else (n.attr, n.threshold if n.subset is None else n.subset), n.counts) for c, n in model.nodes.items()}


def test_planted_tree(spark, sf):
    df = LI.frame(spark, sf)
    m = train(df, "cls", LI.specs)
    assert {c: n.size for c, n in m.nodes.items() if n.attr is None} == {4: 26478, 10: 6431, 11: 6766, 12: 6463, 13: 3271, 7: 10591}
    assert (m.nodes[1].attr, m.nodes[1].threshold, m.nodes[1].score) == ("l_extendedprice", 69999.77, 0.326548788606)
    assert m.nodes[2].subset == ("A", "N") and m.nodes[3].threshold == m.nodes[5].threshold == 24
    scored = m.transform(df)
    assert scored.where("prediction <> cls").count() == 0
    df.createOrReplaceTempView("li")
    assert spark.sql(f"SELECT * FROM li WHERE {m.to_sql()} <> cls").count() == 0
    assert same_tree(TreeModel.from_json(m.to_json()), m) and m.to_pmml().count("<Node") == 11 and len(m.rules()) == 6 and m.to_frame(spark).count() == 11


@pytest.mark.parametrize(
    "options",
    [
        {"search": "exact"},
        {"order": "depth_first"},
        {"workers": 1, "state": "mark"},
        {"workers": 2, "state": "mark", "probe": "both", "assign": "lpt"},
        {"workers": 4, "state": "mark", "how": "bitmap", "layout": "vertical"},
        {"state": "rewrite", "list_format": "csv", "how": "shuffle"},
        {"state": "rewrite", "list_format": "orc", "order": "depth_first"},
        {"preset": "row_parallel"},
        {"categorical": "ordered"},
        {"categorical": "greedy"},
    ],
)
def test_every_way_gives_the_same_tree(spark, sf_small, options):
    df = al.with_record_id(LI.frame(spark, sf_small), "dense")
    want = train(df, "cls", LI.specs, max_depth=3)
    assert want.nodes[1].threshold == 69997.5
    assert same_tree(train(df, "cls", LI.specs, max_depth=3, **options), want)


def test_weather_trees(spark):
    df = inputs.weather(spark)
    m = train(df, "play", inputs.WEATHER_SPECS)
    rows = [(t, h, o, w, p) for o, t, h, w, p in inputs.WEATHER]
    assert shape(m) == brute_tree(rows, inputs.WEATHER_SPECS, ["no", "yes"])
    assert m.nodes[1].subset == ("overcast",) and (m.nodes[7].attr, m.nodes[7].threshold) == ("temperature", 70)
    c45 = baselines.memory_c45(df, "play", inputs.WEATHER_SPECS)
    assert c45["attr"] == "outlook" and c45["children"]["sunny"]["attr"] == "humidity" and c45["children"]["sunny"]["threshold"] == 75
    assert c45["children"]["rainy"]["attr"] == "windy" and len(baselines.leaves_of(c45)) == 5
    with pytest.raises(baselines.TooLarge):
        baselines.memory_c45(inputs.weather(spark, 100), "play", inputs.WEATHER_SPECS, max_rows=1000)


def test_natural_tree_by_brute_force(spark, sf):
    c = inputs.CONVERSATIONS
    df = c.frame(spark, sf)
    rows = [(r.turn, r.text_length, r.cls) for r in df.collect()]
    assert shape(train(df, "cls", c.specs, max_depth=3)) == brute_tree(rows, c.specs, list(c.classes), 3)


def test_private_sites_and_ledger(spark, sf_small):
    from attrtree.operators.grow import train_sites

    rows = al.with_record_id(inputs.SITES.frame(spark, sf_small), "dense")
    own: dict = {}
    for s in inputs.SITES.specs:
        own.setdefault(inputs.SITE_OF[s.name[0]], []).append(AttributeSpec(s.name, s.kind, inputs.SITE_OF[s.name[0]]))
    frames = {site: rows.select("rid", "cls", *(s.name for s in specs)) for site, specs in own.items()}
    ledger = Ledger()
    flat = [s for specs in own.values() for s in specs]
    m = train_sites(frames, "cls", own, ledger, max_depth=2)
    assert same_tree(m, train(rows, "cls", flat, max_depth=2))
    assert {k for k, *_ in ledger.messages} == {"split", "probe"}
    root = min(m.nodes[2].size, m.nodes[3].size)
    assert [x[4] for x in ledger.messages if x[0] == "probe" and x[1] == 0] == [root] * 3


def test_smaller_probe_sends_less(spark, sf_small):
    df = al.with_record_id(LI.frame(spark, sf_small), "dense")
    sent = {}
    for probe in ("smaller", "both"):
        ledger = Ledger()
        train(df, "cls", LI.specs, ledger, workers=4, probe=probe, state="mark", max_depth=2)
        sent[probe] = ledger.total("probe")
    assert 0 < sent["smaller"] < sent["both"]


def test_edges(spark):
    def frame(rows, schema="a double, b string, cls string"):
        return spark.createDataFrame(rows, schema)

    specs = [AttributeSpec("a", "continuous"), AttributeSpec("b", "categorical")]
    one = train(frame([(1.0, "x", "k")] * 3), "cls", specs)
    assert set(one.nodes) == {1}
    same = train(frame([(1.0, "x", "k"), (1.0, "x", "j")]), "cls", specs)
    assert set(same.nodes) == {1} and same.label_of(same.nodes[1]) == "j"
    with pytest.raises(ValueError, match="no labelled rows"):
        train(frame([]), "cls", specs)
    with pytest.raises(ValueError, match="nulls"):
        train(frame([(None, "x", "k"), (1.0, "x", "j")]), "cls", specs)
    nulls = frame([(None, "x", "k"), (math.nan, "x", "k"), (1.0, "x", "j"), (2.0, "x", "k"), (-0.0, "x", "j"), (0.0, None, "j"), (3.0, "y", "k")])
    m = train(nulls, "cls", specs, nulls="majority_side")
    assert m.transform(nulls).where("prediction IS NULL").count() == 0
    assert sum(n.size for n in m.leaves()) == 7
    rows = [(float(i), chr(97 + i % 14), "k" if i % 14 in (1, 5, 9) else "j") for i in range(280)]
    wide = train(frame(rows), "cls", [specs[1]])
    assert wide.nodes[1].score == 0 and set(wide.nodes[1].subset) == {chr(97 + i) for i in range(14) if i not in (1, 5, 9)}
    three = train(frame([(float(i), "x", "abc"[i // 10]) for i in range(30)]), "cls", [specs[0]])
    assert len(three.leaves()) == 3
    assert train(frame([(1.0, "x", "k"), (2.0, "x", "j")]), "cls", specs, min_rows=3).nodes[1].attr is None
    for how in ("entropy", "gain_ratio"):
        assert len(train(frame([(float(i), "x", "ab"[i // 10]) for i in range(20)]), "cls", [specs[0]], criterion=how).leaves()) == 2
    mid = train(frame([(1.0, "x", "k"), (2.0, "x", "j")]), "cls", specs, threshold="midpoint")
    assert mid.nodes[1].threshold == 1.5
    nan = train(frame([(1.0, "x", "k"), (2.0, "x", "j")]), "cls", [specs[0]])
    assert nan.transform(frame([(math.nan, None, None)])).first().prediction == "k"


def test_pruning(spark, sf):
    df = inputs.NOISY_LINES.frame(spark, sf)
    full = train(df, "cls", LI.specs, max_depth=6)
    small = prune(full, "pessimistic", 0.25)
    assert 6 <= len(small.leaves()) < len(full.leaves())
    assert len(prune(full, "cost_complexity", alpha=0.5).leaves()) == 1
    held = {r["leaf"]: (r["a"], r["b"]) for r in full.transform(df.sample(0.2, 3)).groupBy("leaf").agg(F.count_if(F.col("cls") == "0").alias("a"), F.count_if(F.col("cls") == "1").alias("b")).collect()}
    assert len(prune(full, "reduced_error", held_out=held).leaves()) <= len(full.leaves())
    right = small.transform(df).where("prediction = cls").count()
    assert 0.945 < right / 60_000 < 0.96


def test_lists_placement_and_bytes(spark, sf_small, tmp_path):
    rows = inputs.planted_with_ids(spark, sf_small)
    lists = al.attribute_lists(rows, LI.specs, "cls")
    for fmt in ("csv", "parquet", "orc"):
        al.write_lists(lists, f"{tmp_path}/{fmt}", fmt)
        assert al.read_lists(spark, f"{tmp_path}/{fmt}", fmt).exceptAll(lists).count() == 0
    sizes = {f: sum(measures.path_bytes(spark, f"{tmp_path}/{f}").values()) for f in ("csv", "parquet")}
    assert sizes["parquet"] < sizes["csv"]
    for how in ("round_robin", "lpt"):
        placed = assign_attributes(LI.specs, 2, how, {"l_quantity": 9})
        assert sorted(s.name for own in placed.values() for s in own) == sorted(s.name for s in LI.specs)
    ranged = al.sort_list(al.attribute_list(rows, LI.specs[1], "cls"), 4).withColumn("p", F.spark_partition_id())
    edges = ranged.groupBy("p").agg(F.min("num").alias("a"), F.max("num").alias("b")).orderBy("p").collect()
    assert all(x.b <= y.a for x, y in zip(edges, edges[1:], strict=False))
    dense = al.with_record_id(LI.frame(spark, sf_small), "dense").agg(F.min("rid"), F.max("rid"), F.count_distinct("rid")).first()
    assert tuple(dense) == (1, 6000, 6000)


def test_plans_scan_only_what_is_needed(spark, sf):
    plan = LI.frame(spark, sf).select("l_quantity", "cls")._jdf.queryExecution().executedPlan().toString()
    assert "l_partkey" not in plan and "Python" not in plan


def test_cost_model_and_mllib(spark, sf_small):
    runs = [(n, k, s) for n, _, *times in measures.TRAINING_SECONDS for k, s in zip((1, 2, 4), times, strict=True)]
    rates = measures.fit_cost_model(runs)
    told = [measures.cost_model(n, 4, k, *rates) for n, k, _ in runs if n == 10_000_000]
    assert told[0] > told[1] > 0
    model = baselines.mllib_tree(LI.frame(spark, sf_small), "cls", LI.specs)
    rows = model.transform(LI.frame(spark, sf_small))
    assert rows.where("prediction = _label").count() > 5500


def test_exhaustive_with_many_values(spark):
    from attrtree.operators.splits import best_categorical

    for k in (2, 3):
        counts = spark.createDataFrame([(1, "a", f"v{i:02}", *(5 * (i % k == j) for j in range(k))) for i in range(14)], "node long, attr string, cat string, " + ", ".join(f"c{j} long" for j in range(k)))
        got = best_categorical(counts, k, mode="exhaustive").collect()
        assert [(r.attr, r.subset) for r in got] == [(r.attr, r.subset) for r in best_categorical(counts, k).collect()] and len(got) == 1


NULL_ROWS = [(i, None if i % 7 == 0 else float(i % 23), None if i % 5 == 1 else "xyz"[i * i % 3], "k" if (i % 23 > 11) == (i * i % 3 == 1) else "j") for i in range(1, 401)]


@pytest.mark.parametrize("nulls", ["majority_side", "as_value"])
def test_nulls_every_way(spark, nulls):
    """Counts are those of the rows at each node, whatever the state and the probe."""
    from attrtree.operators.grow import train_sites

    df = spark.createDataFrame(NULL_ROWS, "rid long, a double, b string, cls string").coalesce(2)
    specs = [AttributeSpec("a", "continuous"), AttributeSpec("b", "categorical")]
    want = train(df, "cls", specs, nulls=nulls, max_depth=3)
    assert len(want.nodes) > 3 and min(min(n.counts) for n in want.nodes.values()) >= 0
    real = {(r.leaf, r.cls): r["count"] for r in want.transform(df).groupBy("leaf", "cls").count().collect()}
    assert real == {(n.code, c): k for n in want.leaves() for c, k in zip(want.classes, n.counts, strict=True) if k}
    df.createOrReplaceTempView("some_nulls")
    told = spark.sql(f"SELECT rid, {want.to_sql()} AS told FROM some_nulls").join(want.transform(df).select("rid", "prediction"), "rid")
    assert told.where("told <> prediction").count() == 0
    ways = [{"state": "mark", "probe": "both", "how": "bitmap"}, {"state": "rewrite", "probe": "both", "how": "bitmap"}, {"state": "mark", "how": "shuffle"}, {"state": "rewrite", "probe": "both", "how": "broadcast", "layout": "hybrid"}]
    for o in ways:
        assert same_tree(train(df, "cls", specs, nulls=nulls, max_depth=3, **o), want), o
    own = {"A": specs[:1], "B": specs[1:]}
    frames = {"A": df.select("rid", "a", "cls"), "B": df.select("rid", "b", "cls")}
    assert same_tree(train_sites(frames, "cls", own, nulls=nulls, max_depth=3, probe="both", how="bitmap"), want)
    with pytest.raises(ValueError, match="nulls"):
        train_sites(frames, "cls", own)
    assert same_tree(baselines.class_list_tree(df, "cls", specs, nulls=nulls, max_depth=3), want)


def test_large_trees_by_a_table_of_tests(spark, sf_small, tmp_path):
    df = LI.frame(spark, sf_small).limit(500)
    m = train(df, "cls", LI.specs, max_depth=3)
    want = df.withColumn("leaf", m.node_column(df)).groupBy("leaf").count().collect()
    assert sorted(m.with_leaf(df, largest=1).groupBy("leaf").count().collect()) == sorted(want)
    m.save(spark, f"{tmp_path}/m")
    assert same_tree(TreeModel.load(spark, f"{tmp_path}/m"), m)


def test_one_scan_a_level(spark, sf_small):
    """A level reads its lists once; all else reads the table of counts."""
    from attrtree.operators.grow import Options, level_bests
    from attrtree.plans.queries import at_root

    found = level_bests(at_root(LI.frame(spark, sf_small), LI.specs), LI.specs, ["0", "1"], Options())
    assert found.inputFiles() and all("level-counts" in f for f in found.inputFiles())


def test_times_and_bytes_by_attribute(spark):
    ledger = Ledger()
    train(inputs.synthetic(spark, 500), "cls", LI.specs, ledger, state="rewrite", list_format="csv", each_attribute=True, max_depth=1)
    assert {a for op, _, _, a, _ in ledger.spans if op == "search" and a} == {s.name for s in LI.specs} == {a for op, _, _, a, _ in ledger.spans if op == "split" and a}
    rows = measures.cumulative_bytes(spark.createDataFrame(ledger.lists, "level int, attr string, bytes long")).collect()
    assert all(r.all_bytes >= r.bytes > 0 for r in rows) and {r.level for r in rows} == {0, 1}
    ledger = Ledger()
    train(inputs.synthetic(spark, 500), "cls", LI.specs, ledger, preset="row_parallel", fragments=3, max_depth=1)
    assert {m[2] for m in ledger.messages if m[0] == "matrix"} == {"fragment0", "fragment1", "fragment2"}


def test_greedy_follows_the_criterion(spark):
    from attrtree.functions.impurity import SCORES, split_value

    for name in SCORES:
        row = spark.range(1).select(SCORES[name]([F.lit(3), F.lit(1)], [F.lit(9), F.lit(7)]).alias("x")).first()
        assert abs(row.x - split_value(name, [3, 1], [9, 7])) < 1e-9
