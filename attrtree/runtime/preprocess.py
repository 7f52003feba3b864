"""Preparing techniques, cubes, and the further mining kinds."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType


def fill_missing(df: DataFrame, values: dict) -> DataFrame:
    return df.na.fill(values)


def discretise(df: DataFrame, column: str, low: float, high: float, buckets: int) -> DataFrame:
    """Buckets of equal width from 1; 0 and buckets + 1 lie outside."""
    return df.withColumn(f"{column}_bucket", F.expr(f"width_bucket({column}, CAST({low} AS DOUBLE), CAST({high} AS DOUBLE), {buckets})"))


def z_scores(df: DataFrame, column: str) -> DataFrame:
    """Distance from the mean in standard deviations; mean and deviation are one aggregated row beside the table."""
    both = df.agg(F.avg(column).alias("_mean"), F.stddev_pop(column).alias("_sd"))
    return df.crossJoin(F.broadcast(both)).withColumn(f"{column}_z", F.try_divide(F.col(column) - F.col("_mean"), F.nullif("_sd", F.lit(0.0)))).drop("_mean", "_sd")


def sample(df: DataFrame, column: str, shares: dict, seed: int = 1) -> DataFrame:
    return df.sampleBy(column, {k: float(v) for k, v in shares.items()}, seed)


def cube(df: DataFrame, dims: list[str], measures: dict[str, str]) -> DataFrame:
    return df.cube(*dims).agg(F.grouping_id().alias("gid"), *(F.expr(e).alias(n) for n, e in measures.items()))


def pair_support(df: DataFrame, basket: str, item: str, least: int) -> DataFrame:
    """Pairs of items in at least so many baskets: single items are filtered first, pairs are made inside each basket's sorted item set."""
    items = df.select(F.col(basket).alias("b"), F.col(item).alias("i")).distinct()
    often = items.groupBy("i").count().where(F.col("count") >= least).select("i")
    sets = items.join(often, "i").groupBy("b").agg(F.sort_array(F.collect_set("i")).alias("s"))
    firsts = sets.select(F.posexplode("s").alias("at", "a"), "s")
    return firsts.select("a", F.explode(F.slice("s", F.col("at") + 2, F.size("s"))).alias("b")).groupBy("a", "b").agg(F.count("*").alias("support")).where(F.col("support") >= least)


def clusters(df: DataFrame, columns: list[str], k: int, seed: int = 1) -> DataFrame:
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=columns, outputCol="_features").transform(df)
    return KMeans(k=k, seed=seed, featuresCol="_features", predictionCol="cluster").fit(rows).transform(rows).drop("_features")


#: Bytes of a passage's beginning that its key is chosen from, and of the gram that is hashed.
KEY_SPAN, KEY_GRAM = 32, 8


def _least_grams(text: bytes) -> np.ndarray:
    """The least gram hash of every KEY_SPAN bytes in a row, each value once."""
    data = np.frombuffer(text, dtype=np.uint8).astype(np.uint64)
    n = len(data) - KEY_GRAM + 1
    if len(data) < KEY_SPAN:
        return np.zeros(0, dtype=np.int64)
    h = np.zeros(n, dtype=np.uint64)
    for k in range(KEY_GRAM):
        h |= data[k : k + n] << np.uint64(8 * k)
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    size, span = 1, KEY_SPAN - KEY_GRAM + 1
    while 2 * size <= span:
        h, size = np.minimum(h[:-size], h[size:]), 2 * size
    rest = span - size
    return np.unique(np.minimum(h[: len(h) - rest], h[rest:])).view(np.int64)


@F.pandas_udf(ArrayType(LongType()))
def _text_keys(texts: pd.Series) -> pd.Series:
    return pd.Series([None if t is None else _least_grams(t) for t in texts], index=texts.index, dtype=object)


def containing(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """(doc_id, item_id) of each row of docs whose text contains the text of a row of passages.

    A text that contains a passage contains its first KEY_SPAN bytes, so the least gram of these is among the text's keys. Shorter passages
    are compared with every text.
    """
    long = F.octet_length("text") >= KEY_SPAN
    keys = passages.where(long).select("item_id", F.col("text").alias("passage"), F.explode(_text_keys(F.substring(F.col("text").cast("binary"), 1, KEY_SPAN))).alias("key"))
    short = passages.where(~long).select("item_id", F.col("text").alias("passage"))
    found = docs.select("doc_id", "text", F.explode(_text_keys(F.col("text").cast("binary"))).alias("key")).join(keys, "key")
    pairs = found.select("doc_id", "item_id", "text", "passage").unionByName(docs.select("doc_id", "text").crossJoin(F.broadcast(short)))
    return pairs.where(F.contains("text", "passage")).select("doc_id", "item_id")
