"""Functions for SQL users: a model as a UDF, Gini as a SQL function, and the path of a row through a tree as a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.model import TreeModel


def register_gini(spark: SparkSession, name: str = "gini_of_two") -> None:
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a BIGINT, b BIGINT) RETURNS DOUBLE RETURN 1 - (CAST(a AS DOUBLE) * a + CAST(b AS DOUBLE) * b) / (CAST(a + b AS DOUBLE) * (a + b))")


def _walk(model: TreeModel, row: dict) -> list[tuple[int, str, bool]]:
    """(node, condition, outcome) of each test on the way; a null goes to the larger child."""
    out, code = [], 1
    while model.nodes[code].attr is not None:
        node = model.nodes[code]
        value = row.get(node.attr)
        if value is None or value != value:
            goes = model.nodes[2 * code].size >= model.nodes[2 * code + 1].size
        else:
            goes = value <= node.threshold if node.threshold is not None else value in node.subset
        out.append((code, model._condition(node), bool(goes)))
        code = 2 * code + (not goes)
    return out


def register_model_udf(spark: SparkSession, name: str, model: TreeModel) -> None:
    """A pandas UDF of the model's attributes in order; `model.transform` is the faster form."""
    text = model.to_json()

    @F.pandas_udf("string")
    def predict(*columns: pd.Series) -> pd.Series:
        own = TreeModel.from_json(text)
        names = [a.name for a in own.attributes]
        out = []
        for values in zip(*columns, strict=True):
            path = _walk(own, dict(zip(names, values, strict=True)))
            code = 1 if not path else 2 * path[-1][0] + (not path[-1][2])
            out.append(own.label_of(own.nodes[code]))
        return pd.Series(out, dtype=object)

    spark.udf.register(name, predict)


def register_path_udtf(spark: SparkSession, name: str, model: TreeModel) -> None:
    """A table function of the attributes in order: one row per visited test."""
    text = model.to_json()

    class Path:
        def eval(self, *values):
            own = TreeModel.from_json(text)
            yield from _walk(own, dict(zip([a.name for a in own.attributes], values, strict=True)))

    spark.udtf.register(name, F.udtf(Path, returnType="node: bigint, test: string, outcome: boolean"))
