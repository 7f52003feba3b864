"""Cost and accuracy measures as frames over run logs, list sizes and predictions.

A run log has (config, workers, n, seconds) rows, several for repeated runs.
"""

from __future__ import annotations

from functools import reduce
from time import perf_counter

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Published training times in seconds, by records: one machine, and a coordinator with 1, 2 and 4 workers (fixed values).
TRAINING_SECONDS = [
    (100000, 114.93, 116.91, 87.81, 75.44),
    (500000, 465.48, 554.20, 394.97, 335.67),
    (1000000, 909.59, 1106.25, 773.59, 665.26),
    (5000000, 4410.98, 4820.19, 3596.07, 3203.75),
    (10000000, 9013.70, 10329.29, 7472.79, 7076.76),
]
#: Published mean response of a full client cycle in seconds, by clients (fixed values).
CLIENT_SECONDS = [(1, 6.1), (5, 6.5), (10, 6.9), (50, 9.2), (100, 12.7)]


def published_runs(spark: SparkSession) -> DataFrame:
    rows = [(c, w, n, s) for n, *times in TRAINING_SECONDS for (c, w), s in zip((("single", 0), ("workers", 1), ("workers", 2), ("workers", 4)), times, strict=True)]
    return spark.createDataFrame(rows, "config string, workers int, n long, seconds double")


def traced_runs(events: DataFrame) -> DataFrame:
    """A run log out of the trace of events: each is one of many runs of its configuration and number of records; hundredths of a second, so that sums are exact."""
    config = F.when(F.col("user_id") % 4 == 0, "single").otherwise("workers")
    workers = F.expr("CASE user_id % 4 WHEN 0 THEN 0 WHEN 1 THEN 1 WHEN 2 THEN 2 WHEN 3 THEN 4 END")
    return events.select(config.alias("config"), workers.alias("workers"), ((F.col("event_id") % 5 + 1) * 1_000_000).alias("n"), F.round(F.col("value") * 100).cast("long").alias("seconds"))


def mean_runs(runs: DataFrame) -> DataFrame:
    """One run for all of a configuration and number of records, with their mean time; from hundredths of a second."""
    return summary(runs).select("config", "workers", "n", (F.col("mean_s") / 100).alias("seconds"))


def timed(fn, repeats: int = 3) -> list[float]:
    out = []
    for _ in range(repeats):
        began = perf_counter()
        fn()
        out.append(perf_counter() - began)
    return out


def summary(runs: DataFrame) -> DataFrame:
    """Mean and best time of repeated runs."""
    return runs.groupBy("config", "workers", "n").agg(F.count("*").alias("runs"), F.avg("seconds").alias("mean_s"), F.min("seconds").alias("min_s"))


def normalised(runs: DataFrame) -> DataFrame:
    """Each time over that of a coordinator with one worker at the same number of records."""
    base = runs.where("config = 'workers' AND workers = 1").select("n", F.col("seconds").alias("base"))
    return runs.join(base, "n").select("n", "config", "workers", F.round(F.col("seconds") / F.col("base"), 4).alias("normalised"))


def scale_up(runs: DataFrame) -> DataFrame:
    """Speed-up over one worker, efficiency, and the serial share that Amdahl's law gives for it."""
    base = runs.where("config = 'workers' AND workers = 1").select("n", F.col("seconds").alias("base"))
    speed, k = F.col("base") / F.col("seconds"), F.col("workers")
    return runs.where("config = 'workers' AND workers > 1").join(base, "n").select("n", "workers", F.round(speed, 4).alias("speed_up"), F.round(speed / k, 4).alias("efficiency"), F.round((1 / speed - 1 / k) / (1 - 1 / k), 4).alias("serial_share"))


def distribution_cost(runs: DataFrame) -> DataFrame:
    """Coordinator and one worker apart, less the same on one machine."""
    one = runs.where("config = 'single'").select("n", F.col("seconds").alias("single_s"))
    apart = runs.where("config = 'workers' AND workers = 1").select("n", F.col("seconds").alias("apart_s"))
    return one.join(apart, "n").select("n", F.round(F.col("apart_s") - F.col("single_s"), 2).alias("cost_s"))


def size_up(runs: DataFrame) -> DataFrame:
    """The line through the times by records: slope for 1,000,000 records and intercept."""
    return runs.groupBy("config", "workers").agg(F.round(F.regr_slope("seconds", F.col("n") / 1e6), 4).alias("s_per_million"), F.round(F.regr_intercept("seconds", F.col("n") / 1e6), 4).alias("fixed_s"))


def growth_factors(loads: DataFrame) -> DataFrame:
    """Response at each load over the response at the next smaller one; loads: (clients, seconds)."""
    order = W.orderBy("clients")
    return loads.select("clients", F.lag("clients").over(order).alias("from_clients"), F.round(F.col("seconds") / F.lag("seconds").over(order), 4).alias("factor")).where("from_clients IS NOT NULL")


def list_text_bytes(lists: DataFrame) -> DataFrame:
    """Bytes of each list as text: value, rid and class with separators and a line end."""
    value = F.coalesce(F.col("num").cast("decimal(20,2)").cast("string"), F.col("cat"))
    size = F.octet_length(value) + F.octet_length(F.col("rid").cast("string")) + F.octet_length("cls") + 3
    return lists.groupBy("attr").agg(F.sum(size).alias("bytes"), F.count("*").alias("records"))


def probe_text_bytes(probe: DataFrame) -> DataFrame:
    """Bytes of each node's probe as text: ids with a separator each."""
    return probe.groupBy("node").agg(F.sum(F.octet_length(F.col("rid").cast("string")) + 1).alias("bytes"), F.count("*").alias("ids"))


def probe_binary_bytes(probe: DataFrame) -> DataFrame:
    """Plain ids of eight bytes beside bitmap chunks of 4,096 bytes, and the smaller of the two."""
    chunk = F.expr("bitmap_bucket_number(rid)")
    out = probe.groupBy("node").agg((8 * F.count("*")).alias("id_bytes"), (4096 * F.count_distinct(chunk)).alias("bitmap_bytes"))
    return out.withColumn("bytes", F.least("id_bytes", "bitmap_bytes"))


def communication(sizes: DataFrame, workers: Column | int) -> DataFrame:
    """Bytes that go from the winner to the sites without the winning column; sizes: (node, bytes)."""
    return sizes.select("node", (F.col("bytes") * (F.lit(workers) - 1)).alias("sent"))


def confusion(scored: DataFrame, label: str = "cls") -> DataFrame:
    return scored.groupBy(F.col(label).alias("cls"), "prediction").agg(F.count("*").alias("cnt"))


def evaluate(scored: DataFrame, label: str = "cls") -> DataFrame:
    """Precision and recall of each class, and accuracy and kappa of all."""
    c = confusion(scored, label)
    n, right = F.sum("cnt").over(W.partitionBy()), F.when(F.col("cls") == F.col("prediction"), F.col("cnt")).otherwise(0)
    marked = c.select("*", n.alias("n"), F.sum(right).over(W.partitionBy()).alias("hits"), F.sum("cnt").over(W.partitionBy("cls")).alias("real"), F.sum("cnt").over(W.partitionBy("prediction")).alias("told"))
    own = marked.groupBy("cls").agg(F.max("real").alias("real"), F.sum(right).alias("hit"), F.max("n").alias("n"), F.max("hits").alias("hits"))
    told = c.groupBy(F.col("prediction").alias("cls")).agg(F.sum("cnt").alias("told"))
    both = own.join(told, "cls", "left").withColumn("told", F.coalesce("told", F.lit(0)))
    chance = F.sum(F.col("real") * F.col("told")).over(W.partitionBy()) / (F.col("n") * F.col("n"))
    accuracy = F.col("hits") / F.col("n")
    return both.select("cls", F.round(F.col("hit") / F.col("real"), 6).alias("recall"), F.round(F.try_divide(F.col("hit"), F.col("told")), 6).alias("precision_of"), F.round(accuracy, 6).alias("accuracy"), F.round((accuracy - chance) / (1 - chance), 6).alias("kappa"))


def client_ops(log: DataFrame) -> DataFrame:
    """Response of each operation by load; log: (clients, op, seconds)."""
    return log.groupBy("clients", "op").agg(F.count("*").alias("calls"), F.avg("seconds").alias("mean_s"), F.max("seconds").alias("max_s"), F.percentile("seconds", 0.95).alias("p95_s"))


def load_grid(log: DataFrame, planned: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Mean total response over clients and records, and the planned cells that are missing (memory ceilings)."""
    done = log.groupBy("clients", "n").agg(F.avg("seconds").alias("mean_s"))
    return done, planned.join(done, ["clients", "n"], "left_anti")


def cost_model(n: float, attributes: int, k: int, search: float, split: float, send: float, share: float = 0.3) -> float:
    """Seconds of a level: search and losers' splits are dealt to k sites, the winner's split is not, the probe goes to k - 1 sites."""
    return search * n * attributes / k + split * n + send * share * n * max(0, k - 1) + split * n * (attributes - 1) / k


def fit_cost_model(runs: list[tuple[float, int, float]], attributes: int = 4) -> tuple[float, float, float]:
    """Least-squares rates (search, split, send) from (n, workers, seconds) of whole runs."""
    import numpy as np

    rows = np.array([[n * attributes / k, n + n * (attributes - 1) / k, 0.3 * n * max(0, k - 1)] for n, k, _ in runs])
    found, *_ = np.linalg.lstsq(rows, np.array([s for *_, s in runs]), rcond=None)
    return tuple(float(x) for x in found)


def path_bytes(spark: SparkSession, path: str, prefix: str = "") -> dict[str, int]:
    """Bytes of the files below a path by its first folders, or by the folders at any depth whose name starts with the prefix (without it); by Hadoop's file system."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    top, out = jvm.org.apache.hadoop.fs.Path(path), {}
    fs = top.getFileSystem(conf)

    def visit(at) -> None:
        for s in fs.listStatus(at):
            if s.isDirectory():
                name = s.getPath().getName()
                if name.startswith(prefix):
                    key = name.removeprefix(prefix)
                    out[key] = out.get(key, 0) + fs.getContentSummary(s.getPath()).getLength()
                else:
                    visit(s.getPath())

    visit(top)
    return out


def times_by_attribute(log: DataFrame, op: str = "search") -> DataFrame:
    """Seconds of each attribute by level, and its share of the level; log: (op, level, site, attr, seconds), as Ledger.frame."""
    own = log.where((F.col("op") == op) & F.col("attr").isNotNull()).groupBy("level", "attr").agg(F.sum("seconds").alias("seconds"))
    return own.withColumn("share", F.try_divide("seconds", F.sum("seconds").over(W.partitionBy("level"))))


def barrier_times(log: DataFrame, op: str = "search") -> DataFrame:
    """Per level: the slowest site, the seconds that the others waited for it, and the share of all sites' time that is waiting."""
    own = log.where((F.col("op") == op) & F.col("site").isNotNull()).groupBy("level", "site").agg(F.sum("seconds").alias("s"))
    out = own.groupBy("level").agg(F.count("*").alias("sites"), F.max("s").alias("slowest_s"), F.sum("s").alias("busy_s"))
    return out.select("level", "sites", "slowest_s", (F.col("sites") * F.col("slowest_s") - F.col("busy_s")).alias("idle_s"), F.try_divide(F.col("sites") * F.col("slowest_s") - F.col("busy_s"), F.col("sites") * F.col("slowest_s")).alias("idle_share"))


def cumulative_bytes(lists: DataFrame) -> DataFrame:
    """Bytes of all lists of each attribute up to each level; lists: (level, attr, bytes)."""
    per = lists.groupBy("level", "attr").agg(F.sum("bytes").alias("bytes"))
    return per.withColumn("all_bytes", F.sum("bytes").over(W.partitionBy("attr").orderBy("level")))


def queue_and_exec(log: DataFrame) -> DataFrame:
    """Waiting and running time of jobs by load; log: (clients, submitted_s, started_s, finished_s)."""
    return log.groupBy("clients").agg(F.count("*").alias("jobs"), F.avg(F.col("started_s") - F.col("submitted_s")).alias("queue_s"), F.avg(F.col("finished_s") - F.col("started_s")).alias("exec_s"))


def responsiveness(log: DataFrame, op: str, limit: float) -> DataFrame:
    """Share of the calls of an operation answered within the limit, by load; log: (clients, op, seconds)."""
    return log.where(F.col("op") == op).groupBy("clients").agg(F.count("*").alias("calls"), F.avg((F.col("seconds") <= limit).cast("double")).alias("within"))


def total(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, columns)
