"""The experiments as functions that return run logs; sizes are arguments, so that the long ones stay a choice."""

from __future__ import annotations

import time
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import measures
from ..baselines import TooLarge, memory_c45
from ..operators import lists as al
from ..operators.grow import PRESETS, Ledger, Options, train, train_sites
from ..runtime.jobs import JobFactory, client_run
from . import inputs

RUNS = "config string, workers int, n long, seconds double"


def _runs(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RUNS)


def scale_up(spark: SparkSession, sizes: Sequence[int] = (100_000,), repeats: int = 3, max_depth: int = 3) -> DataFrame:
    """Training time of one host, and of a coordinator with 1, 2 and 4 sites, on synthetic records (size-up too, over several sizes)."""
    out = []
    for n in sizes:
        df = inputs.synthetic(spark, n)
        for name in ("single", "one_worker", "workers_2", "workers_4"):
            o = {**PRESETS[name].__dict__, "max_depth": max_depth}
            for seconds in measures.timed(lambda df=df, o=o: train(df, "cls", inputs.PLANTED_LINES.specs, **o), repeats):
                out.append(("single" if name == "single" else "workers", o["workers"], n, seconds))
    return _runs(spark, out)


def memory_size_up(spark: SparkSession, sizes: Sequence[int] = (10_000, 25_000), repeats: int = 3, max_rows: int = 200_000) -> tuple[DataFrame, list[int]]:
    """The in-memory learner by records, and the sizes beyond its ceiling."""
    out, missing = [], []
    for n in sizes:
        df = inputs.synthetic(spark, n)
        try:
            out += [("memory", 0, n, s) for s in measures.timed(lambda df=df: memory_c45(df, "cls", inputs.PLANTED_LINES.specs, max_rows=max_rows), repeats)]
        except TooLarge:
            missing.append(n)
    return _runs(spark, out), missing


def client_load(spark: SparkSession, sf_dir: str, clients: Sequence[int] = (1, 5, 10), poll: float = 0.1, max_threads: int = 16) -> DataFrame:
    """Full client cycles of tree jobs by the number of clients at a time: (clients, op, seconds)."""
    path = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_load-{uuid.uuid4().hex}"
    inputs.PLANTED_LINES.frame(spark, sf_dir).write.parquet(path)
    document = {"kind": "tree", "source": {"name": "lines", "location": path}, "label": "cls", "params": {"max_depth": 2}}
    out = []
    for n in clients:
        factory = JobFactory(spark, max_threads=max_threads)
        out += client_run(factory, document, n, poll)
        factory.close()
    return spark.createDataFrame(out, "clients int, op string, seconds double")


def thread_limit(factory: JobFactory, document: dict, clients: Sequence[int] = (1, 4, 16)) -> DataFrame:
    """Waiting and running time of so many jobs that are submitted at once; beyond the factory's threads they wait."""
    rows = []
    for n in clients:
        own = [factory.create() for _ in range(n)]
        for job in own:
            job.submit(document)
        for job in own:
            job.wait()
            queued, run = job.queued_and_run()
            rows.append((n, 0.0, queued, queued + run))
            job.destroy()
    return measures.queue_and_exec(factory.spark.createDataFrame(rows, "clients int, submitted_s double, started_s double, finished_s double"))


def load_grid(spark: SparkSession, clients: Sequence[int] = (1, 5), sizes: Sequence[int] = (10_000, 20_000), max_rows: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """Mean total response of in-memory jobs over clients and records, and the cells that are missing."""
    rows, root = [], spark.conf.get("spark.sql.warehouse.dir").rstrip("/")
    for n in sizes:
        path = f"{root}/_grid-{uuid.uuid4().hex}"
        inputs.synthetic(spark, n).drop("rid").write.parquet(path)
        document = {"kind": "c45", "source": {"name": "s", "location": path}, "label": "cls", "params": {"max_rows": max_rows}}
        for c in clients:
            factory = JobFactory(spark)
            failed = len(factory.journal.rows)
            log = client_run(factory, document, c)
            if not any(r[3] == "error" for r in factory.journal.rows[failed:]):
                rows += [(c, n, s) for _, op, s in log if op == "total"]
            factory.close()
    planned = spark.createDataFrame([(c, n) for c in clients for n in sizes], "clients int, n long")
    return measures.load_grid(spark.createDataFrame(rows, "clients int, n long, seconds double"), planned)


def attribute_times(spark: SparkSession, n: int = 100_000, max_depth: int = 3) -> tuple[DataFrame, DataFrame]:
    """Search and split seconds of each attribute by level, of text lists that are rewritten with every level; and the bytes of all lists up to each level."""
    ledger = Ledger()
    train(inputs.synthetic(spark, n), "cls", inputs.PLANTED_LINES.specs, ledger, state="rewrite", list_format="csv", each_attribute=True, max_depth=max_depth)
    log = ledger.frame(spark)
    lists = spark.createDataFrame(ledger.lists, "level int, attr string, bytes long")
    both = [measures.times_by_attribute(log, op).withColumn("op", F.lit(op)) for op in ("search", "split")]
    return both[0].unionByName(both[1]), measures.cumulative_bytes(lists)


def waiting(spark: SparkSession, n: int = 50_000, max_depth: int = 2) -> DataFrame:
    """Seconds that sites wait for the slowest one at the barrier of each level."""
    rows, ledger = inputs.synthetic(spark, n), Ledger()
    own = {f"site{i}": [s] for i, s in enumerate(inputs.PLANTED_LINES.specs)}
    train_sites({site: rows.select("rid", "cls", specs[0].name) for site, specs in own.items()}, "cls", own, ledger, max_depth=max_depth)
    return measures.barrier_times(ledger.frame(spark))


def poll_sweep(spark: SparkSession, sf_dir: str, polls: Sequence[float] = (0.05, 0.1, 0.5), clients: int = 2) -> DataFrame:
    """Mean response of each operation by the polling interval: (poll, op, calls, mean_s)."""
    out = None
    for poll in polls:
        own = measures.client_ops(client_load(spark, sf_dir, (clients,), poll)).select(F.lit(poll).alias("poll"), "op", "calls", "mean_s")
        out = own if out is None else out.unionByName(own)
    return out


def disk_space(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """Bytes of each initial list as text and binary, and of the probes of a planted tree by level."""
    df = inputs.planted_with_ids(spark, sf_dir)
    lists, out = al.attribute_lists(df, inputs.PLANTED_LINES.specs, "cls"), []
    for fmt in ("csv", "parquet"):
        al.write_lists(lists, f"{path}/{fmt}", fmt)
        out += [(fmt, k.removeprefix("attr="), v) for k, v in measures.path_bytes(spark, f"{path}/{fmt}").items()]
    ledger = Ledger()
    train(df, "cls", inputs.PLANTED_LINES.specs, ledger, workers=4, state="mark", max_depth=3)
    out += [("probe ids", f"level {level}", n) for kind, level, _, _, n in ledger.messages if kind == "probe"]
    return spark.createDataFrame(out, "what string, part string, amount long")


#: Options that are run against one another.
ABLATIONS: dict[str, list[dict]] = {
    "state": [{"state": s} for s in ("recompute", "mark", "rewrite")],
    "probe": [{"state": "mark", "probe": p} for p in ("smaller", "both")],
    "chunks": [{"state": "mark", "how": h} for h in ("shuffle", "bitmap")],
    "format": [{"state": "rewrite", "list_format": f} for f in ("csv", "parquet")],
    "search": [{"search": s} for s in ("exact", "two_level")],
    "order": [{"order": o} for o in ("level", "depth_first")],
    "layout": [{"state": "rewrite", "layout": x} for x in ("vertical", "horizontal", "hybrid")],
    "attributes": [{"each_attribute": x} for x in (False, True)],
}


def ablation(spark: SparkSession, what: str, n: int = 20_000, max_depth: int = 2) -> DataFrame:
    """(option, seconds, probe_ids) of each variant on the same records."""
    df, out = inputs.synthetic(spark, n), []
    for o in ABLATIONS[what]:
        ledger, began = Ledger(), time.perf_counter()
        train(df, "cls", inputs.PLANTED_LINES.specs, ledger, **{**Options(workers=4).__dict__, **o, "max_depth": max_depth})
        out.append((str(o), time.perf_counter() - began, ledger.total("probe")))
    return spark.createDataFrame(out, "option string, seconds double, probe_ids long")
