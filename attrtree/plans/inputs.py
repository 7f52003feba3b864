"""Training inputs made of the given tables; each with its attributes, label and classes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.lists import AttributeSpec

PLANTED = "CASE WHEN (l_quantity <= 24 AND l_returnflag = 'R') OR (l_quantity > 24 AND l_extendedprice > 70000) THEN 1 ELSE 0 END"
FLIP = "(7 * l_orderkey + 3 * l_linenumber) % 20 = 0"
LINE_COLUMNS = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"


@dataclass(frozen=True)
class Input:
    """sql gives the rows in both engines' common SQL: the attributes by name, and cls as text."""

    sql: str
    continuous: tuple[str, ...]
    categorical: tuple[str, ...]
    classes: tuple[str, ...]
    tables: tuple[str, ...]
    spark_sql: str | None = None

    @property
    def specs(self) -> list[AttributeSpec]:
        return [*(AttributeSpec(n, "continuous") for n in self.continuous), *(AttributeSpec(n, "categorical") for n in self.categorical)]

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in self.tables}
        text = self.spark_sql or self.sql
        for t in self.tables:
            text = text.replace(f"@{t}", "{" + t + "}")
        return spark.sql(text, **frames)

    @property
    def duck(self) -> str:
        text = self.sql
        for t in self.tables:
            text = text.replace(f"@{t}", t)
        return text


PLANTED_LINES = Input(f"SELECT l_quantity, l_extendedprice, l_returnflag, l_linestatus, CAST({PLANTED} AS VARCHAR(9)) AS cls FROM @lineitem", ("l_quantity", "l_extendedprice"), ("l_returnflag", "l_linestatus"), ("0", "1"), ("lineitem",))
NOISY_LINES = Input(f"SELECT l_quantity, l_extendedprice, l_returnflag, l_linestatus, CAST(CASE WHEN {FLIP} THEN 1 - ({PLANTED}) ELSE {PLANTED} END AS VARCHAR(9)) AS cls FROM @lineitem", ("l_quantity", "l_extendedprice"), ("l_returnflag", "l_linestatus"), ("0", "1"), ("lineitem",))
_NULLS = f"SELECT CASE WHEN l_orderkey % 10 = 0 THEN NULL ELSE l_quantity END AS l_quantity, CASE WHEN l_orderkey % 4 = 1 THEN NULL ELSE l_extendedprice END AS l_extendedprice, CASE WHEN l_linenumber = 2 THEN @none ELSE l_returnflag END AS l_returnflag, l_linestatus, CAST({PLANTED} AS VARCHAR(9)) AS cls FROM @lineitem"
NULL_LINES = Input(_NULLS.replace("@none", "NULL"), ("l_quantity", "l_extendedprice"), ("l_returnflag", "l_linestatus"), ("0", "1"), ("lineitem",))
NULL_VALUE_LINES = Input(_NULLS.replace("@none", "''"), ("l_quantity", "l_extendedprice"), ("l_returnflag", "l_linestatus"), ("0", "1"), ("lineitem",), _NULLS.replace("@none", "NULL"))
ORDERS = Input("SELECT o_totalprice, CAST(epoch_us(o_orderdate) AS DOUBLE) AS o_orderdate, o_orderpriority, o_orderstatus AS cls FROM @orders", ("o_totalprice", "o_orderdate"), ("o_orderpriority",), ("F", "O", "P"), ("orders",), "SELECT o_totalprice, CAST(unix_micros(CAST(o_orderdate AS TIMESTAMP)) AS DOUBLE) AS o_orderdate, o_orderpriority, o_orderstatus AS cls FROM @orders")
EVENTS = Input("SELECT value, CAST(hour(ts) AS DOUBLE) AS hour_of, CAST(json_extract(props, '$.k') AS DOUBLE) AS k, event_type AS cls FROM @events", ("value", "hour_of", "k"), (), ("click", "error", "purchase", "signup", "view"), ("events",), "SELECT value, CAST(hour(ts) AS DOUBLE) AS hour_of, CAST(get_json_object(props, '$.k') AS DOUBLE) AS k, event_type AS cls FROM @events")
DOCUMENTS = Input("SELECT CAST(n_chars AS DOUBLE) AS n_chars, lang, CAST(quality AS VARCHAR(9)) AS cls FROM @documents JOIN @labels USING (doc_id)", ("n_chars",), ("lang",), ("0", "1"), ("documents", "labels"))
CONVERSATIONS = Input("SELECT CAST(turn AS DOUBLE) AS turn, CAST(length(text) AS DOUBLE) AS text_length, role AS cls FROM @conversations", ("turn", "text_length"), (), ("assistant", "system", "user"), ("conversations",))
_MARKS = {"e_acute": "é", "u_umlaut": "ü", "n_tilde": "ñ", "sharp_s": "ß", "o_umlaut": "ö", "e_grave": "è"}
LANGUAGE = Input("SELECT CAST(n_chars AS DOUBLE) AS n_chars, " + ", ".join(f"CAST(length(text) - length(replace(text, '{c}', '')) AS DOUBLE) AS {n}" for n, c in _MARKS.items()) + ", lang AS cls FROM @documents", ("n_chars", *_MARKS), (), ("de", "en", "es", "fr"), ("documents",))
PAGES = Input(
    "SELECT CAST(length(html) AS DOUBLE) AS html_length, CAST(length(html) - length(replace(html, '<', '')) AS DOUBLE) AS tags, split_part(url, ':', 1) AS scheme, regexp_extract(html, '<html[^>]*lang=\"([a-z]+)\"', 1) AS cls FROM @pages",
    ("html_length", "tags"), ("scheme",), (), ("pages",),
    "SELECT CAST(length(html) AS DOUBLE) AS html_length, CAST(length(html) - length(replace(html, '<', '')) AS DOUBLE) AS tags, split_part(url, ':', 1) AS scheme, regexp_extract(html, '<html[^>]*lang=\"([a-z]+)\"', 1) AS cls FROM @pages",
)
EMBEDDINGS = Input("SELECT " + ", ".join(f"CAST(embedding[{i + 1}] AS DOUBLE) AS e{i:02d}" for i in range(64)) + ", CAST(label AS VARCHAR(9)) AS cls FROM @embeddings", tuple(f"e{i:02d}" for i in range(64)), (), tuple(str(i) for i in range(10)), ("embeddings",), "SELECT " + ", ".join(f"CAST(element_at(embedding, {i + 1}) AS DOUBLE) AS e{i:02d}" for i in range(64)) + ", CAST(label AS VARCHAR(9)) AS cls FROM @embeddings")
SITE_CLASS = "CASE WHEN (o_totalprice <= 250000 AND c_mktsegment IN ('BUILDING', 'MACHINERY')) OR (o_totalprice > 250000 AND p_size > 30) THEN '1' ELSE '0' END"
_SITES = "SELECT l_quantity, l_extendedprice, o_totalprice, CAST({us}(o_orderdate) AS DOUBLE) AS o_orderdate, c_acctbal, CAST(p_size AS DOUBLE) AS p_size, l_returnflag, l_linestatus, o_orderpriority, c_mktsegment, p_type, " + SITE_CLASS + " AS cls FROM @lineitem JOIN @orders ON l_orderkey = o_orderkey JOIN @customer ON o_custkey = c_custkey JOIN @part ON l_partkey = p_partkey"
SITES = Input(_SITES.replace("{us}", "epoch_us"), ("l_quantity", "l_extendedprice", "o_totalprice", "o_orderdate", "c_acctbal", "p_size"), ("l_returnflag", "l_linestatus", "o_orderpriority", "c_mktsegment", "p_type"), ("0", "1"), ("lineitem", "orders", "customer", "part"), _SITES.replace("{us}(o_orderdate)", "unix_micros(CAST(o_orderdate AS TIMESTAMP))"))
SITE_OF = {"l": "A", "o": "B", "c": "C", "p": "D"}


def planted_with_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted lines with the rank in the total order of all columns as rid (lineitem has no key)."""
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    from ..operators.lists import with_record_id

    return with_record_id(rows.select(*LINE_COLUMNS.split(", ")), "ordered").withColumn("cls", F.expr(f"CAST({PLANTED} AS STRING)"))


PLANTED_IDS_SQL = f"SELECT *, CAST({PLANTED} AS VARCHAR) AS cls, row_number() OVER (ORDER BY {LINE_COLUMNS}) AS rid FROM lineitem"


def replicated(df: DataFrame, times: int) -> DataFrame:
    """Each row so many times, with fresh rids if it has one."""
    out = df.withColumn("_copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    return (out.withColumn("rid", F.col("rid") * times + F.col("_copy")) if "rid" in df.columns else out).drop("_copy")


def synthetic(spark: SparkSession, n: int) -> DataFrame:
    """n records of two continuous and two categorical columns and a planted class, from hashes of their number."""
    h = lambda k: F.pmod(F.xxhash64("rid", F.lit(k)), F.lit(1_000_000)).cast("double") / 1_000_000
    rows = spark.range(1, n + 1).withColumnRenamed("id", "rid").select("rid", F.floor(1 + 50 * h(1)).cast("double").alias("l_quantity"), F.round(900 + 104_000 * h(2), 2).alias("l_extendedprice"), F.element_at(F.array(*map(F.lit, "ANR")), (F.floor(3 * h(3)) + 1).cast("int")).alias("l_returnflag"), F.element_at(F.array(*map(F.lit, "FO")), (F.floor(2 * h(4)) + 1).cast("int")).alias("l_linestatus"))
    return rows.withColumn("cls", F.expr(f"CAST({PLANTED} AS STRING)"))


WEATHER = [
    ("sunny", 85.0, 85.0, "false", "no"), ("sunny", 80.0, 90.0, "true", "no"), ("overcast", 83.0, 86.0, "false", "yes"), ("rainy", 70.0, 96.0, "false", "yes"), ("rainy", 68.0, 80.0, "false", "yes"),
    ("rainy", 65.0, 70.0, "true", "no"), ("overcast", 64.0, 65.0, "true", "yes"), ("sunny", 72.0, 95.0, "false", "no"), ("sunny", 69.0, 70.0, "false", "yes"), ("rainy", 75.0, 80.0, "false", "yes"),
    ("sunny", 75.0, 70.0, "true", "yes"), ("overcast", 72.0, 90.0, "true", "yes"), ("overcast", 81.0, 75.0, "false", "yes"), ("rainy", 71.0, 91.0, "true", "no"),
]
WEATHER_SPECS = [AttributeSpec("temperature", "continuous"), AttributeSpec("humidity", "continuous"), AttributeSpec("outlook", "categorical"), AttributeSpec("windy", "categorical")]


def weather(spark: SparkSession, times: int = 1) -> DataFrame:
    rows = spark.createDataFrame(WEATHER, "outlook string, temperature double, humidity double, windy string, play string")
    return rows if times == 1 else replicated(rows, times)
