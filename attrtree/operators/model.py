"""Decision trees as values: scoring expressions, rules, SQL, JSON, PMML and tables; pruning."""

from __future__ import annotations

import json
from dataclasses import dataclass, field
from math import sqrt
from xml.sax.saxutils import escape, quoteattr

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .lists import AttributeSpec, value_of


@dataclass(frozen=True)
class Node:
    code: int  # root 1, children 2i (test true) and 2i + 1
    counts: tuple[int, ...]
    attr: str | None = None  # None: a leaf
    threshold: float | None = None
    subset: tuple[str, ...] | None = None
    score: float | None = None

    @property
    def size(self) -> int:
        return sum(self.counts)


@dataclass(frozen=True)
class TreeModel:
    label: str
    classes: tuple[str, ...]
    attributes: tuple[AttributeSpec, ...]
    nodes: dict[int, Node] = field(default_factory=dict)
    null_value: str | None = None  # what a null of a categorical attribute counts as

    def label_of(self, node: Node) -> str:
        """The most frequent class, the smallest of several."""
        return min(zip(self.classes, node.counts, strict=True), key=lambda x: (-x[1], x[0]))[0]

    def leaves(self) -> list[Node]:
        return [n for _, n in sorted(self.nodes.items()) if n.attr is None]

    def nulls_left(self, node: Node) -> bool:
        """A null goes to the larger child."""
        left, right = self.nodes.get(2 * node.code), self.nodes.get(2 * node.code + 1)
        return left is not None and right is not None and left.size >= right.size

    def test(self, df: DataFrame, node: Node) -> Column:
        """Whether a row goes left."""
        spec = next(s for s in self.attributes if s.name == node.attr)
        value = value_of(df, spec, self.null_value)
        known = value <= node.threshold if node.threshold is not None else value.isin(*node.subset)
        return F.coalesce(known, F.lit(self.nulls_left(node)))

    def node_column(self, df: DataFrame) -> Column:
        """The code of the leaf of each row, as one expression; for small trees."""

        def at(code: int) -> Column:
            node = self.nodes[code]
            if node.attr is None:
                return F.lit(code).cast("long")
            return F.when(self.test(df, node), at(2 * code)).otherwise(at(2 * code + 1))

        return at(1)

    def with_leaf(self, df: DataFrame, name: str = "leaf", largest: int = 200) -> DataFrame:
        """The code of the leaf of each row; beyond `largest` leaves by a table of the tests, a broadcast join per depth, so that the plan
        grows with the depth of the tree only (at most max_nodes rows; a test is some 100 bytes)."""
        if len(self.nodes) < 2 * largest:
            return df.withColumn(name, self.node_column(df))
        spark, place = df.sparkSession, {s.name: i + 1 for i, s in enumerate(self.attributes)}
        tests = [(n.code, place[n.attr], n.threshold, None if n.subset is None else list(n.subset), self.nulls_left(n)) for n in self.nodes.values() if n.attr is not None]
        table = F.broadcast(spark.createDataFrame(tests, "_code long, _place int, _threshold double, _subset array<string>, _nulls boolean"))
        nums = F.array(*(value_of(df, s) if s.kind == "continuous" else F.lit(None).cast("double") for s in self.attributes))
        cats = F.array(*(value_of(df, s, self.null_value) if s.kind == "categorical" else F.lit(None).cast("string") for s in self.attributes))
        out = df.withColumn(name, F.lit(1).cast("long")).withColumn("_nums", nums).withColumn("_cats", cats)
        left = F.coalesce(F.element_at("_nums", F.col("_place")) <= F.col("_threshold"), F.array_contains("_subset", F.element_at("_cats", F.col("_place"))), F.col("_nulls"))
        for _ in range(max(self.nodes).bit_length() - 1):
            step = F.when(F.col("_code").isNull(), F.col(name)).when(left, 2 * F.col(name)).otherwise(2 * F.col(name) + 1)
            out = out.join(table, F.col(name) == F.col("_code"), "left").withColumn(name, step).drop("_code", "_place", "_threshold", "_subset", "_nulls")
        return out.drop("_nums", "_cats")

    def transform(self, df: DataFrame) -> DataFrame:
        """leaf and prediction columns; works on streams too."""
        out = self.with_leaf(df)
        labels = [(n.code, self.label_of(n)) for n in self.leaves()]
        if len(labels) <= 200:
            return out.withColumn("prediction", F.create_map(*(x for code, told in labels for x in (F.lit(code).cast("long"), F.lit(told))))[F.col("leaf")])
        table = df.sparkSession.createDataFrame(labels, "leaf long, prediction string")
        return out.join(F.broadcast(table), "leaf", "left").select(*df.columns, "leaf", "prediction")

    def _condition(self, node: Node, left: bool = True) -> str:
        """The test or its opposite; a null is named where it goes, so that each text is true or false for nulls too."""
        name = node.attr
        if node.threshold is not None:
            text = f"{name} {'<=' if left else '>'} {node.threshold!r}"
        else:
            values = ", ".join("'" + v.replace("'", "''") + "'" for v in node.subset)
            if self.null_value is not None:
                return f"COALESCE({name}, '{self.null_value}') {'IN' if left else 'NOT IN'} ({values})"
            text = f"{name} {'IN' if left else 'NOT IN'} ({values})"
        return f"({text} OR {name} IS NULL)" if self.nulls_left(node) == left else text

    def to_sql(self) -> str:
        """A CASE expression of the predicted class."""

        def at(code: int) -> str:
            node = self.nodes[code]
            if node.attr is None:
                return "'" + self.label_of(node).replace("'", "''") + "'"
            return f"CASE WHEN {self._condition(node)} THEN {at(2 * code)} ELSE {at(2 * code + 1)} END"

        return at(1)

    def rules(self) -> list[str]:
        out = []
        for leaf in self.leaves():
            parts, code = [], leaf.code
            while code > 1:
                parts.append(self._condition(self.nodes[code // 2], code % 2 == 0))
                code //= 2
            out.append(f"{' AND '.join(reversed(parts)) or 'TRUE'} => {self.label_of(leaf)}")
        return out

    def to_json(self) -> str:
        nodes = [{"code": n.code, "counts": n.counts, "attr": n.attr, "threshold": n.threshold, "subset": n.subset, "score": n.score} for _, n in sorted(self.nodes.items())]
        return json.dumps({"label": self.label, "classes": self.classes, "attributes": [[s.name, s.kind, s.site] for s in self.attributes], "nodes": nodes, "null_value": self.null_value})

    @staticmethod
    def from_json(text: str) -> TreeModel:
        d = json.loads(text)
        nodes = {n["code"]: Node(n["code"], tuple(n["counts"]), n["attr"], n["threshold"], None if n["subset"] is None else tuple(n["subset"]), n["score"]) for n in d["nodes"]}
        return TreeModel(d["label"], tuple(d["classes"]), tuple(AttributeSpec(*a) for a in d["attributes"]), nodes, d.get("null_value"))

    def save(self, spark: SparkSession, path: str) -> None:
        """One row of JSON, in any store that Spark writes to."""
        spark.createDataFrame([(self.to_json(),)], "model string").coalesce(1).write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> TreeModel:
        return TreeModel.from_json(spark.read.parquet(path).first()["model"])

    def to_pmml(self) -> str:
        def at(code: int, test: str) -> str:
            node, inner = self.nodes[code], ""
            if node.attr is not None:
                name = quoteattr(node.attr)
                if node.threshold is not None:
                    yes, no = (f'<SimplePredicate field={name} operator="{op}" value="{node.threshold!r}"/>' for op in ("lessOrEqual", "greaterThan"))
                else:
                    array = f'<Array type="string" n="{len(node.subset)}">{escape(" ".join(quoteattr(v) for v in node.subset))}</Array>'
                    yes, no = (f'<SimpleSetPredicate field={name} booleanOperator="{op}">{array}</SimpleSetPredicate>' for op in ("isIn", "isNotIn"))
                inner = at(2 * code, yes) + at(2 * code + 1, no)
            return f'<Node id="{code}" score={quoteattr(self.label_of(node))} recordCount="{node.size}">{test}{inner}</Node>'

        fields = "".join(f'<DataField name={quoteattr(s.name)} optype="{s.kind}" dataType="{"double" if s.kind == "continuous" else "string"}"/>' for s in self.attributes)
        return f'<PMML version="4.4" xmlns="http://www.dmg.org/PMML-4_4"><Header/><DataDictionary>{fields}</DataDictionary><TreeModel functionName="classification">{at(1, "<True/>")}</TreeModel></PMML>'

    def to_frame(self, spark: SparkSession) -> DataFrame:
        rows = [(n.code, n.code // 2 or None, n.code.bit_length() - 1, "leaf" if n.attr is None else "test", n.attr, n.threshold, None if n.subset is None else list(n.subset), n.score, dict(zip(self.classes, n.counts, strict=True)), self.label_of(n)) for _, n in sorted(self.nodes.items())]
        return spark.createDataFrame(rows, "node long, parent long, depth int, kind string, attr string, threshold double, subset array<string>, score double, counts map<string,long>, label string")


def same_tree(a: TreeModel, b: TreeModel) -> bool:
    key = lambda m: {c: (n.attr, n.threshold, n.subset, n.counts) for c, n in m.nodes.items()}
    return a.classes == b.classes and key(a) == key(b)


# ---- pruning


def _cut(model: TreeModel, code: int) -> TreeModel:
    below = {c for c in model.nodes if c != code and c >> max(0, c.bit_length() - code.bit_length()) == code}
    nodes = {c: n for c, n in model.nodes.items() if c not in below}
    nodes[code] = Node(code, nodes[code].counts)
    return TreeModel(model.label, model.classes, model.attributes, nodes, model.null_value)


def _z(cf: float) -> float:
    from statistics import NormalDist

    return NormalDist().inv_cdf(1 - cf)


def upper_errors(errors: float, n: float, cf: float = 0.25) -> float:
    """Expected errors at the upper confidence limit of the error share."""
    if n == 0:
        return 0.0
    if errors < 1e-9:
        return n * (1 - cf ** (1 / n))
    z, f = _z(cf), (errors + 0.5) / n
    if f >= 1:
        return float(errors)
    return n * min(1.0, (f + z * z / (2 * n) + z * sqrt(max(0.0, f / n - f * f / n + z * z / (4 * n * n)))) / (1 + z * z / n))


def prune(model: TreeModel, how: str = "pessimistic", cf: float = 0.25, held_out: dict[int, tuple[int, ...]] | None = None, alpha: float = 0.0) -> TreeModel:
    """Subtrees become leaves, from the bottom: pessimistic (confidence cf), reduced_error (class counts of held-out
    rows by leaf code), or cost_complexity (alpha errors per row for each leaf)."""
    wrong = lambda n: n.size - max(n.counts)
    n_all = model.nodes[1].size

    def held(code: int) -> tuple[int, ...]:
        inside = [v for c, v in (held_out or {}).items() if c >> max(0, c.bit_length() - code.bit_length()) == code]
        return tuple(map(sum, zip(*inside, strict=True))) if inside else (0,) * len(model.classes)

    def cost(m: TreeModel, code: int) -> float:
        node = m.nodes[code]
        if node.attr is not None:
            return cost(m, 2 * code) + cost(m, 2 * code + 1)
        return leaf_cost(node)

    def leaf_cost(node: Node) -> float:
        if how == "pessimistic":
            return upper_errors(wrong(node), node.size, cf)
        if how == "reduced_error":
            own = held(node.code)
            return sum(own) - own[model.classes.index(model.label_of(node))]
        return wrong(node) / n_all + alpha

    for code in sorted(model.nodes, reverse=True):
        node = model.nodes.get(code)
        if node is not None and node.attr is not None and leaf_cost(node) <= cost(model, code) + (0.1 if how == "pessimistic" else 0):
            model = _cut(model, code)
    return model
