"""Attribute lists: one column as (rid, value, class), sorted by value if continuous."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .storage import stored


@dataclass(frozen=True)
class AttributeSpec:
    name: str
    kind: str  # continuous or categorical
    site: str = "local"


def infer_attributes(df: DataFrame, label: str, categorical: tuple[str, ...] = (), skip: tuple[str, ...] = ("rid",)) -> list[AttributeSpec]:
    """Numbers and times are continuous, strings and booleans categorical; others can't be attributes."""
    out = []
    for f in df.schema.fields:
        if f.name == label or f.name in skip:
            continue
        if f.name in categorical or isinstance(f.dataType, (T.StringType, T.BooleanType)):
            out.append(AttributeSpec(f.name, "categorical"))
        elif isinstance(f.dataType, (T.NumericType, T.DateType, T.TimestampType)):
            out.append(AttributeSpec(f.name, "continuous"))
        else:
            raise TypeError(f"{f.name}: {f.dataType.simpleString()} is no attribute type")
    return out


def value_of(df: DataFrame, spec: AttributeSpec, null_value: str | None = None) -> Column:
    """The attribute as a double (times in microseconds, NaN as null, -0.0 as 0.0) or a string, null_value in place of a null string."""
    c, kind = F.col(f"`{spec.name}`"), df.schema[spec.name].dataType
    if spec.kind == "categorical":
        return c.cast("string") if null_value is None else F.coalesce(c.cast("string"), F.lit(null_value))
    if isinstance(kind, (T.DateType, T.TimestampType)):
        return F.unix_micros(c.cast("timestamp")).cast("double")
    d = c.cast("double")
    return F.when(~F.isnan(d), d + F.lit(0.0))


def with_record_id(df: DataFrame, mode: str = "natural", key: str | None = None) -> DataFrame:
    """A rid column: an existing key, a hash of all columns, dense numbers from 1, or the rank in a total order, by ranges."""
    if mode == "natural":
        return df.withColumn("rid", F.col(key).cast("long"))
    if mode == "hash":
        return df.withColumn("rid", F.xxhash64(*df.columns))
    if mode == "ordered":
        return ranked_by(df, df.columns).withColumnRenamed("place", "rid")
    if mode == "dense":
        # numbers within ranges of a hash order, and the ranges' offsets: no task sees more than its range
        spread = df.withColumn("_h", F.xxhash64(*df.columns)).withColumn("_bucket", F.pmod(F.col("_h"), F.lit(1024)))
        sizes = spread.groupBy("_bucket").count().withColumn("_before", F.coalesce(F.sum("count").over(W.orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("count")
        place = F.row_number().over(W.partitionBy("_bucket").orderBy("_h", *df.columns))
        return spread.withColumn("_place", place).join(F.broadcast(sizes), "_bucket").withColumn("rid", F.col("_before") + F.col("_place")).drop("_h", "_bucket", "_before", "_place")
    raise ValueError(mode)


def attribute_list(df: DataFrame, spec: AttributeSpec, label: str) -> DataFrame:
    value = value_of(df, spec)
    num, cat = (value, F.lit(None).cast("string")) if spec.kind == "continuous" else (F.lit(None).cast("double"), value)
    return df.select(F.lit(spec.name).alias("attr"), F.col("rid"), num.alias("num"), cat.alias("cat"), F.col(label).cast("string").alias("cls"))


def entries_of(df: DataFrame, specs: list[AttributeSpec], null_value: str | None = None) -> Column:
    """Each attribute of a row as (attr, num, cat), a row each."""
    none = {"num": F.lit(None).cast("double"), "cat": F.lit(None).cast("string")}
    return F.inline(F.array(*(F.struct(F.lit(s.name).alias("attr"), *((value_of(df, s, null_value) if (s.kind == "continuous") == (n == "num") else none[n]).alias(n) for n in ("num", "cat"))) for s in specs)))


def attribute_lists(df: DataFrame, specs: list[AttributeSpec], label: str, null_value: str | None = None) -> DataFrame:
    """All lists in long form, in one pass over the rows."""
    return df.select("rid", F.col(label).cast("string").alias("cls"), entries_of(df, specs, null_value)).select("attr", "rid", "num", "cat", "cls")


def ranked_by(df: DataFrame, order: list[str], rows_per_range: int = 1 << 20) -> DataFrame:
    """place: the rank from 1 in the order of the columns, equal rows in any order. No task holds more than some range of values.

    Ranges are cut at sampled values of all columns of the order, so that only rows equal in all of them must share one.
    """
    rows = stored(df, "ranked-rows")
    ranges = max(8, rows.count() // rows_per_range + 1)
    dealt = rows.repartitionByRange(ranges, *order).withColumn("_range", F.spark_partition_id())
    dealt = stored(dealt, "ranges")  # written, as the ranges are sampled
    sizes = dealt.groupBy("_range").count()  # one row per range
    before = sizes.withColumn("_before", F.coalesce(F.sum("count").over(W.orderBy("_range").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("count")
    inner = F.row_number().over(W.partitionBy("_range").orderBy(*order))
    return dealt.withColumn("_inner", inner).join(F.broadcast(before), "_range").withColumn("place", (F.col("_before") + F.col("_inner")).cast("long")).drop("_range", "_inner", "_before")


def sort_list(lists: DataFrame, parts: int | None = None) -> DataFrame:
    """Value order; with parts, by ranges that are sorted side by side."""
    return lists.orderBy("num", "rid") if parts is None else lists.repartitionByRange(parts, "num", "rid").sortWithinPartitions("num", "rid")


def fragment_rows(df: DataFrame, n: int) -> DataFrame:
    """An even split over n processors, by the record id."""
    return df.withColumn("frag", F.pmod(F.col("rid"), F.lit(n)).cast("int"))


def write_lists(lists: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Lists by attribute, as text (csv) or binary (parquet, orc)."""
    lists.write.partitionBy("attr").mode("overwrite").format(fmt).save(path)


def read_lists(spark, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.schema("rid long, num double, cat string, cls string, attr string").format(fmt).load(path).select("attr", "rid", "num", "cat", "cls")


def class_counts(df: DataFrame, label: str) -> DataFrame:
    return df.groupBy(F.col(label).cast("string").alias("cls")).agg(F.count("*").alias("cnt"))
