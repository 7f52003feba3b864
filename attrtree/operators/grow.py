"""Growing trees level by level (or node by node) with exact splits.

The default keeps no state: a row's node is an expression of the tree so far, so each level is one pass over the source that
aggregates class counts of (node, attribute, value) in the map tasks into a table, which everything else of the level reads. `state='mark'` keeps the
node of each record in a table that probes move on, `state='rewrite'` writes new lists with every level, as column sites without a common table must.
All of them give the same tree. Nulls: `error` refuses them; `majority_side` counts a null with the child that has more of the known records (the left one of
equal ones), and the split says so to whoever splits lists; `as_value` makes a null of a categorical attribute the value '' (numbers as majority_side).
"""

from __future__ import annotations

import re
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from time import perf_counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.impurity import node_impurity
from .counts import enough_buckets, prefix_counts, prefix_counts_two_level, wide_counts
from .lists import AttributeSpec, attribute_lists, entries_of, infer_attributes, value_of
from .model import Node, TreeModel
from .partition import build_probe, probe_chunks, split_losing, split_winning
from .placement import assign_attributes
from .splits import best_categorical, best_continuous, global_best, with_positions
from .storage import shared_dir, stored

#: More open nodes than this are not taken to the driver in one level.
MAX_OPEN = 1_000_000


@dataclass(frozen=True)
class Options:
    criterion: str = "gini"
    categorical: str = "auto"
    exhaustive_limit: int = 12
    threshold: str = "left_max"
    search: str = "two_level"  # or exact: one running sum per node and attribute
    buckets: int = 64
    state: str = "recompute"  # mark, rewrite
    probe: str = "smaller"  # both
    how: str = "auto"  # broadcast, shuffle, bitmap
    order: str = "level"  # depth_first
    layout: str = "auto"  # vertical: lists whole; horizontal: rows dealt to processors; hybrid: each list in fragments; for kept lists
    fragments: int = 4  # processors, or pieces of a list, of the last two
    each_attribute: bool = False  # search and split attribute by attribute, so that the ledger has a time for each
    site_threads: int = 0  # sites that search at a time (0: all of them)
    workers: int = 0  # 0: one host; k: the columns of k sites, messages are counted
    assign: str = "round_robin"
    parts: int | None = None
    list_format: str = "parquet"
    min_rows: int = 2
    max_depth: int = 62
    min_gain: float = 1e-9
    max_nodes: int = 1_000_000
    nulls: str = "error"  # as_value (categorical), majority_side


MAY_CROSS = {
    "split": r"node|attr|kind|score|threshold|subset|pos|[lt]\d+",  # a site's best split of a node and its class counts
    "probe": r"node|child|rid|chunk|bits|ids",
    "sizes": r"node|left_n|right_n",
}


class Leak(ValueError):
    pass


@dataclass
class Ledger:
    """What passed between sites and coordinator, and when."""

    messages: list[tuple[str, int, str, str, int]] = field(default_factory=list)  # kind, level, from, to, rows or bytes
    spans: list[tuple[str, int, str | None, str | None, float]] = field(default_factory=list)  # op, level, site, attr, seconds
    lists: list[tuple[int, str, int]] = field(default_factory=list)  # level, attr, bytes written
    crossed: list[tuple[str, int, str, tuple[str, ...]]] = field(default_factory=list)  # kind, level, site it left, its columns

    def crossing(self, kind: str, level: int, site: str, rows: DataFrame) -> DataFrame:
        """The rows, once it is sure that they hold no values or labels of single records."""
        own = [c for c in rows.columns if not re.fullmatch(MAY_CROSS[kind], c)]
        if own:
            raise Leak(f"{own} may not leave {site}")
        self.crossed.append((kind, level, site, tuple(rows.columns)))
        return rows

    def send(self, kind: str, level: int, source: str, target: str, amount: int) -> None:
        self.messages.append((kind, level, source, target, amount))

    def timed(self, op: str, level: int, began: float, site: str | None = None, attr: str | None = None) -> None:
        self.spans.append((op, level, site, attr, perf_counter() - began))

    def frame(self, spark: SparkSession) -> DataFrame:
        """The spans as a run log."""
        return spark.createDataFrame(self.spans, "op string, level int, site string, attr string, seconds double")

    def total(self, kind: str) -> int:
        return sum(m[4] for m in self.messages if m[0] == kind)


PRESETS = {
    "spark": Options(),
    "single": Options(workers=0),
    "one_worker": Options(workers=1, state="mark"),
    "workers_2": Options(workers=2, state="mark"),
    "workers_4": Options(workers=4, state="mark"),
    "prototype": Options(workers=4, state="rewrite", list_format="csv", order="depth_first", search="exact"),
    "row_parallel": Options(state="rewrite", layout="horizontal", search="two_level"),
}


def level_counts(lists: DataFrame, classes: list[str], keys: tuple[str, ...] = ("node", "attr", "num", "cat")) -> DataFrame:
    """Class counts of all values that are known, in one pass over lists in long form."""
    return wide_counts(lists.where("num IS NOT NULL OR cat IS NOT NULL"), list(keys), classes)


def search_counts(counts: DataFrame, specs: list[AttributeSpec], classes: list[str], o: Options) -> DataFrame:
    """Best split of each (node, attribute) from a table of level counts, which is small beside the lists but read more than once."""
    k, out = len(classes), None
    if any(s.kind == "continuous" for s in specs):
        own = counts.where("num IS NOT NULL").drop("cat")
        if o.search == "exact":
            prefixes = prefix_counts(own, k)
        else:
            values = max((r["count"] for r in own.groupBy("attr").count().collect()), default=0)  # one row per attribute
            prefixes = prefix_counts_two_level(own, k, enough_buckets(values, o.buckets))
        out = best_continuous(prefixes, k, o.criterion, o.threshold)
    if any(s.kind == "categorical" for s in specs):
        found = best_categorical(counts.where("cat IS NOT NULL").drop("num"), k, o.criterion, o.categorical, o.exhaustive_limit)
        out = found if out is None else out.unionByName(found)
    return with_positions(out, [s.name for s in specs])


def level_bests(lists: DataFrame, specs: list[AttributeSpec], classes: list[str], o: Options) -> DataFrame:
    """Best split of each (node, attribute) of lists in long form: (node, attr, num, cat, cls). The lists are read once."""
    return search_counts(stored(level_counts(lists, classes), "level-counts"), specs, classes, o)


def _decide(model: TreeModel, found: Iterable, o: Options) -> tuple[list[int], list[tuple]]:
    """Puts the chosen splits into the model: the children, and the split rows (SPLITS)."""
    new, splits, k = [], [], len(model.classes)
    for r in sorted(found, key=lambda r: r["node"]):
        node = model.nodes[r["node"]]
        if r["score"] is None or node_impurity(o.criterion, list(node.counts)) - r["score"] <= o.min_gain or len(model.nodes) + 2 > o.max_nodes:
            continue
        left = [int(r[f"l{i}"]) for i in range(k)]
        known = [int(r[f"t{i}"]) - x for i, x in enumerate(left)]
        nulls_left = sum(left) >= sum(known)
        if nulls_left:
            left = [n - x for n, x in zip(node.counts, known, strict=True)]
        right = [n - x for n, x in zip(node.counts, left, strict=True)]
        subset = None if r["subset"] is None else tuple(r["subset"])
        model.nodes[node.code] = Node(node.code, node.counts, r["attr"], r["threshold"], subset, r["score"])
        model.nodes[2 * node.code], model.nodes[2 * node.code + 1] = Node(2 * node.code, tuple(left)), Node(2 * node.code + 1, tuple(right))
        new += [2 * node.code, 2 * node.code + 1]
        splits.append((node.code, r["attr"], r["threshold"], r["subset"], sum(left), sum(right), nulls_left))
    return new, splits


SPLITS = "node long, attr string, threshold double, subset array<string>, left_n long, right_n long, nulls_left boolean"
LISTS = "rid long, num double, cat string, cls string"


def _at_nodes(rows: DataFrame, codes: list[int], column: str = "node") -> DataFrame:
    """Rows at some of the nodes; many codes (at most MAX_OPEN) as a table."""
    if len(codes) <= 200:
        return rows.where(F.col(column).isin(*codes))
    return rows.join(F.broadcast(rows.sparkSession.createDataFrame([(c,) for c in codes], f"{column} long")), column, "left_semi")


def _refuse_nulls(rows: DataFrame, specs: list[AttributeSpec]) -> None:
    bad = rows.agg(*(F.count_if(value_of(rows, s).isNull()).alias(s.name) for s in specs)).first()
    if any(bad):
        raise ValueError(f"nulls in {[s.name for s, n in zip(specs, bad, strict=True) if n]}; see the option nulls")


def _histogram(rows: DataFrame, label: str) -> dict[str, int]:
    counted = {r["cls"]: r["count"] for r in rows.groupBy(F.col(label).cast("string").alias("cls")).count().collect()}  # one row per class
    if not counted:
        raise ValueError("no labelled rows")
    return counted


def _fragmented(lists: DataFrame, o: Options) -> DataFrame:
    return lists.withColumn("frag", F.pmod(F.xxhash64("rid"), F.lit(o.fragments)).cast("int")) if o.layout in ("horizontal", "hybrid") else lists.withColumn("frag", F.lit(0))


def _write_lists(lists: DataFrame, path: str, schema: str, o: Options, level: int, ledger: Ledger) -> DataFrame:
    """Lists of a level by the layout: a folder per attribute, per processor with its own lists, or per attribute and fragment."""
    from ..measures import path_bytes

    by = {"horizontal": ["frag", "attr"], "hybrid": ["attr", "frag"]}.get(o.layout, ["attr"])
    spark, out = lists.sparkSession, _fragmented(lists, o) if "frag" not in lists.columns else lists
    if o.layout in ("vertical", "hybrid", "horizontal"):  # a task per folder's piece, more than one where the cluster has more tasks
        parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
        out = out.repartition(parts, *by, F.pmod(F.xxhash64("rid"), F.lit(parts)))
    (out if "frag" in by else out.drop("frag")).write.partitionBy(*by).format(o.list_format).save(path)
    ledger.lists += [(level, name, size) for name, size in path_bytes(spark, path, "attr=").items()]
    read = spark.read.schema(f"{schema}, " + ", ".join(f"{c} {'int' if c == 'frag' else 'string'}" for c in by)).format(o.list_format).load(path)
    return read if "frag" in by else read.withColumn("frag", F.lit(0))


def _searched(current: DataFrame, model: TreeModel, o: Options, ledger: Ledger, level: int, where: dict[str, str]) -> list:
    """The best split of each open node."""
    specs, classes = list(model.attributes), list(model.classes)
    began = perf_counter()
    if "frag" in current.columns and o.layout in ("horizontal", "hybrid"):  # every processor counts its rows, the matrices are added up
        own = stored(level_counts(current, classes, ("frag", "node", "attr", "num", "cat")), "fragment-counts")
        for r in own.groupBy("frag").count().collect():  # one row per processor
            ledger.send("matrix", level, f"fragment{r['frag']}", "coordinator", r["count"])
        current = own.groupBy("node", "attr", "num", "cat").agg(*(F.sum(f"c{i}").alias(f"c{i}") for i in range(len(classes))))
        counts = stored(current, "level-counts")
    elif o.each_attribute:
        counts, found = None, None
        for s in specs:
            began = perf_counter()
            own = level_bests(current.where(F.col("attr") == s.name), [s], classes, o).drop("pos")
            own = stored(with_positions(own, [x.name for x in specs]), "attribute-bests")
            found = own if found is None else found.unionByName(own)
            ledger.timed("search", level, began, where[s.name], s.name)
        return global_best(found).collect()
    else:
        counts = stored(level_counts(current, classes), "level-counts")
    out = global_best(search_counts(counts, specs, classes, o)).collect()  # one row per open node
    ledger.timed("search", level, began)
    return out


def train(df: DataFrame, label: str, attributes: list[AttributeSpec] | None = None, ledger: Ledger | None = None, **options) -> TreeModel:
    """A tree on the rows of df with a label; rows without one are left out. `state` other than recompute needs a rid column."""
    o = options.pop("preset", None)
    o = Options(**{**(PRESETS[o].__dict__ if isinstance(o, str) else {}), **options})
    specs = attributes or infer_attributes(df, label)
    rows = df.where(F.col(label).isNotNull())
    if o.nulls == "error":
        _refuse_nulls(rows, specs)
    null_value = "" if o.nulls == "as_value" else None
    counted = _histogram(rows, label)
    classes = sorted(counted)
    model = TreeModel(label, tuple(classes), tuple(specs), {1: Node(1, tuple(counted[c] for c in classes))}, null_value)
    ledger = ledger if ledger is not None else Ledger()
    sites = assign_attributes(specs, max(1, o.workers), o.assign)
    where = {s.name: site for site, own in sites.items() for s in own}
    keep = o.state != "recompute"
    spark = df.sparkSession
    work = shared_dir(spark, "tree") if keep else ""
    if keep:
        base = _write_lists(attribute_lists(rows, specs, label, null_value), f"{work}/lists-0", LISTS, o, 0, ledger)
        lists, marks = base.withColumn("node", F.lit(1).cast("long")), None
    level, open_nodes = 0, [1]
    while open_nodes:
        batch, rest = (open_nodes[:1], open_nodes[1:]) if o.order == "depth_first" else (open_nodes, [])
        able = [c for c in batch if _may_split(model.nodes[c], o)]
        if len(able) > MAX_OPEN:
            raise ValueError("too many open nodes for one level")
        if not able:
            open_nodes = rest
            continue
        if keep:
            current = _at_nodes(lists, able)
        else:
            wide = _at_nodes(model.with_leaf(rows, "_node"), able, "_node")
            current = wide.select(F.col("_node").alias("node"), F.col(label).cast("string").alias("cls"), entries_of(df, specs, null_value))
        found = _searched(current, model, o, ledger, level, where)
        for site in sites:
            ledger.send("split", level, site, "coordinator", len(able))
        new, splits = _decide(model, found, o)
        for code, attr, *_, left_n, right_n, _ in splits:
            for site in sites:
                if site != where[attr]:
                    ledger.send("probe", level, where[attr], site, min(left_n, right_n) if o.probe == "smaller" else model.nodes[code].size)
        if keep and splits:
            began = perf_counter()
            cut = spark.createDataFrame(splits, SPLITS)
            parents = [x[0] for x in splits]
            split_lists = _at_nodes(lists, parents)
            probe = build_probe(split_winning(split_lists, cut), cut, o.probe)
            ids = sum(min(x[4], x[5]) if o.probe == "smaller" else x[4] + x[5] for x in splits)
            if o.how == "bitmap":
                probe = probe_chunks(probe)
            probe = stored(probe.select("node", "child", *(("chunk", "bits", "ids") if o.how == "bitmap" else ("rid",))), "probe")
            if o.each_attribute:
                ledger.timed("winner", level, began)
            if o.state == "rewrite":
                lists = _rewritten(lists, split_lists, probe, cut, ids, parents, f"{work}/lists-{level + 1}", o, level, ledger, where)
            else:
                one = split_lists.where(F.col("attr") == specs[0].name)
                moved = split_losing(one, probe, cut, o.how, ids).select("rid", F.col("child").alias("node"))
                if o.order == "depth_first" and marks is not None:
                    moved = moved.unionByName(marks.where(~F.col("node").isin(*parents)))
                marks = stored(moved, f"marks-{level + 1}")
                lists = base.join(marks, "rid")
            ledger.timed("split", level, began)
        open_nodes = new + rest if o.order == "depth_first" else new
        level += 1
    return model


def _rewritten(lists, split_lists, probe, cut, ids, parents, path, o: Options, level: int, ledger: Ledger, where: dict[str, str]) -> DataFrame:
    """The lists of the next level, all at once or attribute by attribute."""
    columns, schema = ["rid", "num", "cat", "cls", "node", "attr", "frag"], f"{LISTS}, node long"
    moved = split_losing(split_lists, probe, cut, o.how, ids).drop("node").withColumnRenamed("child", "node").select(*columns)
    if o.order == "depth_first":
        moved = moved.unionByName(lists.where(~F.col("node").isin(*parents)).select(*columns))
    if not o.each_attribute:
        return _write_lists(moved, path, schema, o, level + 1, ledger)
    out = None
    for name, site in where.items():
        began = perf_counter()
        own = _write_lists(moved.where(F.col("attr") == name), f"{path}-{name}", schema, o, level + 1, ledger)
        out = own if out is None else out.unionByName(own)
        ledger.timed("split", level, began, site, name)
    return out


def _may_split(node: Node, o: Options) -> bool:
    return node.size >= max(2, o.min_rows) and max(node.counts) < node.size and node.code.bit_length() - 1 < o.max_depth


def train_sites(sites: dict[str, DataFrame], label: str, attributes: dict[str, list[AttributeSpec]], ledger: Ledger | None = None, **options) -> TreeModel:
    """A tree over columns that stay at their sites; each frame has rid, its columns and the label. The order is by level.

    Only best splits, child sizes and probe ids leave a site. The frames are never joined on anything but the probes' ids. The sites search side by side, each in a
    thread of the coordinator, which waits for the slowest one (a barrier); the ledger has the time of each.
    """
    o, ledger = Options(**options), ledger if ledger is not None else Ledger()
    if o.order != "level":
        raise ValueError("sites grow level by level")
    specs = [s for own in attributes.values() for s in own]
    first = next(iter(sites.values()))
    spark = first.sparkSession
    work, null_value = shared_dir(spark, "sites"), "" if o.nulls == "as_value" else None
    lists = {}
    for site, own in attributes.items():
        rows = sites[site].where(F.col(label).isNotNull())
        if o.nulls == "error":
            _refuse_nulls(rows, own)
        lists[site] = _write_lists(attribute_lists(rows, own, label, null_value), f"{work}/{site}-0", LISTS, o, 0, ledger).withColumn("node", F.lit(1).cast("long"))
    counted = _histogram(first.where(F.col(label).isNotNull()), label)
    classes = sorted(counted)
    model = TreeModel(label, tuple(classes), tuple(specs), {1: Node(1, tuple(counted[c] for c in classes))}, null_value)
    names, site_of = [s.name for s in specs], {s.name: site for site, own in attributes.items() for s in own}
    level, able = 0, [1]

    def search(site: str) -> list:
        began = perf_counter()
        found = level_bests(_at_nodes(lists[site], able), attributes[site], classes, o).drop("pos")
        out = ledger.crossing("split", level, site, global_best(with_positions(found, names))).collect()  # one row per open node
        ledger.timed("search", level, began, site)
        return out

    def move(site: str) -> DataFrame:
        began = perf_counter()
        moved = split_losing(_at_nodes(lists[site], [x[0] for x in splits]), probe, cut, o.how, ids).drop("node").withColumnRenamed("child", "node")
        out = _write_lists(moved.select("rid", "num", "cat", "cls", "attr", "frag", "node"), f"{work}/{site}-{level + 1}", f"{LISTS}, node long", o, level + 1, ledger)
        ledger.timed("split", level, began, site)
        return out

    with ThreadPoolExecutor(o.site_threads or len(sites)) as pool:
        while able := [c for c in able if _may_split(model.nodes[c], o)]:
            if len(able) > MAX_OPEN:
                raise ValueError("too many open nodes for one level")
            best: dict = {}
            for site, found in zip(attributes, pool.map(search, attributes), strict=True):
                ledger.send("split", level, site, "coordinator", len(found))
                for r in found:
                    if r["score"] is not None and (r["node"] not in best or (r["score"], r["pos"]) < (best[r["node"]]["score"], best[r["node"]]["pos"])):
                        best[r["node"]] = r
            new, splits = _decide(model, best.values(), o)
            if not splits:
                break
            probe = None
            for site in sorted({site_of[x[1]] for x in splits}):
                own = [x for x in splits if site_of[x[1]] == site]
                cut = spark.createDataFrame(own, SPLITS)
                part = build_probe(split_winning(_at_nodes(lists[site], [x[0] for x in own]), cut), cut, o.probe).select("node", "rid", "child")
                part = ledger.crossing("probe", level, site, part)
                probe = part if probe is None else probe.unionByName(part)
                for other in sites:
                    if other != site:
                        ledger.send("probe", level, site, other, sum(min(x[4], x[5]) if o.probe == "smaller" else x[4] + x[5] for x in own))
            probe = stored(probe_chunks(probe) if o.how == "bitmap" else probe, "site-probe")
            # the other sites learn the children's sizes, not the tests
            cut = ledger.crossing("sizes", level, "coordinator", spark.createDataFrame(splits, SPLITS).select("node", "left_n", "right_n"))
            ids = sum(min(x[4], x[5]) if o.probe == "smaller" else x[4] + x[5] for x in splits)
            lists = dict(zip(sites, pool.map(move, sites), strict=True))
            level, able = level + 1, new
    return model
