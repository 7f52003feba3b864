"""Opening data behind one interface."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class DataSource:
    name: str
    format: str = "parquet"  # parquet, csv, json, orc, jdbc, arff, table, query
    location: str = ""
    options: dict[str, str] = field(default_factory=dict)


def open_source(spark: SparkSession, source: DataSource) -> DataFrame:
    if source.format == "table":
        return spark.table(source.location)
    if source.format == "query":
        return spark.sql(source.location)
    if source.format == "arff":
        return read_arff(spark, source.location)
    reader = spark.read.format(source.format).options(**source.options)
    return reader.load(source.location) if source.location else reader.load()


def mediate(spark: SparkSession, sources: list[DataSource], mapping: dict[str, dict[str, str]] | None = None) -> DataFrame:
    """Several sources as one relation by column name; mapping renames a source's columns (theirs: ours)."""
    frames = []
    for s in sources:
        df = open_source(spark, s)
        frames.append(df.withColumnsRenamed((mapping or {}).get(s.name, {})))
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), frames)


def pick_replica(replicas: DataFrame) -> DataFrame:
    """The cheapest copy of each logical file; replicas: (logical, physical, site, cost)."""
    return replicas.groupBy("logical").agg(F.min_by("physical", F.struct("cost", "physical")).alias("physical"), F.min("cost").alias("cost"))


def read_arff(spark: SparkSession, path: str) -> DataFrame:
    """An attribute-relation file: the header is read on the driver up to its data mark, the rows by Spark."""
    lines = spark.read.text(path)
    header = lines.where(F.trim("value").rlike("^@")).collect()  # declarations only
    names, kinds = [], []
    for r in header:
        m = re.match(r"\s*@attribute\s+('[^']*'|\"[^\"]*\"|\S+)\s+(.+?)\s*$", r.value, re.I)
        if m:
            names.append(m[1].strip("'\""))
            kinds.append("double" if re.match(r"(numeric|real|integer)\b", m[2], re.I) else "string")
    rows = lines.where(~F.trim("value").rlike("^[@%]") & (F.trim("value") != "")).select(F.split("value", "\\s*,\\s*").alias("v"))
    value = lambda i: F.when(F.trim(F.col("v")[i]) != "?", F.regexp_replace(F.trim(F.col("v")[i]), "^['\"]|['\"]$", ""))
    return rows.select(*(value(i).cast(k).alias(n) for i, (n, k) in enumerate(zip(names, kinds, strict=True))))
