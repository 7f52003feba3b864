"""Jobs: documents are validated, run in threads of their own, and tell their state at any time."""

from __future__ import annotations

import json
import threading
import time
import uuid
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field
from enum import Enum
from typing import Any
from xml.etree import ElementTree

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.lists import AttributeSpec, infer_attributes
from ..sources import DataSource, open_source


class JobState(Enum):
    READY = "READY"
    RUNNING = "RUNNING"
    FINISHED = "FINISHED"
    ERROR = "ERROR"
    DESTROYED = "DESTROYED"


MOVES = {
    JobState.READY: {JobState.RUNNING, JobState.DESTROYED},
    JobState.RUNNING: {JobState.FINISHED, JobState.ERROR, JobState.DESTROYED},
    JobState.FINISHED: {JobState.RUNNING, JobState.DESTROYED},
    JobState.ERROR: {JobState.RUNNING, JobState.DESTROYED},
    JobState.DESTROYED: set(),
}


class IllegalMove(RuntimeError):
    pass


class InvalidDocument(ValueError):
    pass


@dataclass
class Context:
    """What a technique gets: the session, its source, and ways to report."""

    spark: SparkSession
    job: Job
    source: DataFrame | None

    def log(self, text: str, level: str = "info") -> None:
        self.job._say(level, text)

    def progress(self, share: float) -> None:
        self.job._progress = min(1.0, max(0.0, share))

    @property
    def cancelled(self) -> bool:
        return self.job.state is JobState.DESTROYED


class Technique:
    """Base of all kinds of job: subclass it, or wrap a function with register_function."""

    kind = ""
    params: dict[str, type] = {}
    needs_label = False

    def run(self, ctx: Context, doc: dict) -> Any:
        raise NotImplementedError


class Catalogue:
    """The kinds of job that are offered; may change while running."""

    def __init__(self):
        self._kinds: dict[str, Technique] = {}
        self._lock = threading.Lock()

    def add(self, technique: Technique) -> None:
        with self._lock:
            self._kinds[technique.kind] = technique

    def register_function(self, kind: str, fn, params: dict[str, type] | None = None) -> None:
        wrapped = type(kind, (Technique,), {"kind": kind, "params": params or {}, "run": lambda self, ctx, doc: fn(ctx, doc)})
        self.add(wrapped())

    def remove(self, kind: str) -> None:
        with self._lock:
            self._kinds.pop(kind, None)

    def get(self, kind: str) -> Technique | None:
        return self._kinds.get(kind)

    def publish(self, spark: SparkSession) -> DataFrame:
        rows = [(k, json.dumps({p: t.__name__ for p, t in v.params.items()}), v.needs_label) for k, v in sorted(self._kinds.items())]
        return spark.createDataFrame(rows, "kind string, params string, needs_label boolean")

    @staticmethod
    def load(kinds: list[str] | None = None) -> Catalogue:
        out = Catalogue()
        for technique in standard_techniques():
            if kinds is None or technique.kind in kinds:
                out.add(technique)
        return out


def parse_document(text: str | dict) -> dict:
    """A job document from JSON or its XML twin (elements by name, <attributes> and <params> as lists of <entry name=...>)."""
    if isinstance(text, dict):
        return text
    try:
        if text.lstrip().startswith("<"):
            top = ElementTree.fromstring(text)
            doc: dict[str, Any] = {"kind": top.findtext("kind")}
            if (s := top.find("source")) is not None:
                doc["source"] = {c.tag: c.text for c in s}
            if (label := top.findtext("label")) is not None:
                doc["label"] = int(label) if label.isdigit() else label
            doc["params"] = {e.get("name"): json.loads(e.text) for e in top.findall("params/entry")}
            doc["attributes"] = [dict(e.attrib) for e in top.findall("attributes/entry")] or None
            return doc
        doc = json.loads(text)
    except (ValueError, ElementTree.ParseError) as e:
        raise InvalidDocument(f"not well-formed: {e}") from e
    if not isinstance(doc, dict):
        raise InvalidDocument("not well-formed: an object is needed")
    return doc


def validate(catalogue: Catalogue, doc: dict) -> list[str]:
    issues = []
    technique = catalogue.get(doc.get("kind") or "")
    if technique is None:
        return [f"kind: {doc.get('kind')!r} is not offered"]
    for key in doc:
        if key not in ("kind", "source", "label", "attributes", "params", "deliver", "requires", "steps"):
            issues.append(f"{key}: unknown field")
    if (source := doc.get("source")) is not None and (not isinstance(source, dict) or not {"name", "location"} <= source.keys()):
        issues.append("source: name and location are needed")
    if technique.needs_label and doc.get("label") is None:
        issues.append("label: needed")
    for name, value in (doc.get("params") or {}).items():
        kind = technique.params.get(name)
        if kind is None:
            issues.append(f"params.{name}: unknown")
        elif not isinstance(value, kind) and not (kind is float and isinstance(value, int)):
            issues.append(f"params.{name}: {kind.__name__} is needed")
    return issues


@dataclass
class Journal:
    """Append-only record of what happened; kept in memory and written out as Parquet by day."""

    rows: list[tuple] = field(default_factory=list)

    def write(self, job: str, category: str, level: str, text: str) -> None:
        self.rows.append((time.time(), job, category, level, text))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "at double, job string, category string, level string, text string").withColumn("at", F.timestamp_seconds("at"))

    def flush(self, spark: SparkSession, path: str) -> None:
        rows, self.rows = self.rows, []
        if rows:
            Journal(rows).frame(spark).withColumn("day", F.to_date("at")).write.mode("append").partitionBy("day").parquet(path)


class Job:
    """One service instance: at most one running operation, observable at any time without running anything on the cluster."""

    def __init__(self, factory: JobFactory):
        self.id, self.factory, self.state = f"job-{uuid.uuid4().hex[:12]}", factory, JobState.READY
        self._messages: list[tuple[float, str, str]] = []
        self._progress, self._result, self._error, self.document = 0.0, None, None, None
        self._lock, self._future = threading.Lock(), None
        self._times: dict[str, float] = {}  # submitted, began, ended

    def _move(self, to: JobState) -> None:
        with self._lock:
            if to not in MOVES[self.state]:
                raise IllegalMove(f"{self.state.value} -> {to.value}")
            self.state = to
        self.factory.journal.write(self.id, "state", "info", to.value)
        self.factory.info.note(self)

    def _say(self, level: str, text: str) -> None:
        self._messages.append((time.time(), level, text))
        self.factory.journal.write(self.id, "message", level, text)

    def submit(self, document: str | dict) -> Future:
        doc = parse_document(document)
        if issues := validate(self.factory.catalogue, doc):
            raise InvalidDocument("; ".join(issues))
        self._move(JobState.RUNNING)
        self.document, self._progress, self._error = doc, 0.0, None
        self._times = {"submitted": time.perf_counter()}
        self._future = self.factory.pool.submit(self._run, doc)
        return self._future

    def _run(self, doc: dict) -> None:
        spark = self.factory.spark
        self._times["began"] = time.perf_counter()
        try:
            spark.addTag(self.id)
            spark.sparkContext.setLocalProperty("spark.scheduler.pool", self.id)
            source = doc.get("source")
            df = None if source is None else open_source(spark, DataSource(source["name"], source.get("format", "parquet"), source["location"], source.get("options") or {}))
            if df is not None and isinstance(doc.get("label"), int):
                doc = {**doc, "label": df.columns[doc["label"]]}
            result = self.factory.catalogue.get(doc["kind"]).run(Context(spark, self, df), doc)
            if (to := doc.get("deliver")) and isinstance(result, DataFrame):
                result.write.mode("overwrite").format(to.get("format", "parquet")).save(to["path"])
            self._result, self._progress = result, 1.0
            self._move(JobState.FINISHED)
        except IllegalMove:
            pass  # destroyed meanwhile
        except Exception as e:  # noqa: BLE001  a technique may fail in any way; the client reads it from the job
            self._error = f"{type(e).__name__}: {e}"
            self._say("error", self._error)
            if self.state is JobState.RUNNING:
                self._move(JobState.ERROR)
        finally:
            spark.removeTag(self.id)
            self._times["ended"] = time.perf_counter()

    def status(self) -> dict:
        return {"id": self.id, "state": self.state.value, "progress": self._progress, "error": self._error, "document": self.document}

    def progress(self) -> float:
        return self._progress

    def queued_and_run(self) -> tuple[float, float]:
        """Seconds in the queue and seconds of work of the last run; what has not ended counts until now."""
        now, t = time.perf_counter(), self._times
        if "submitted" not in t:
            return 0.0, 0.0
        began = t.get("began", now)
        return began - t["submitted"], t.get("ended", now) - began

    def messages(self) -> list[tuple[float, str, str]]:
        return list(self._messages)

    def wait(self, timeout: float | None = None) -> JobState:
        if self._future is not None:
            self._future.result(timeout)
        return self.state

    def output(self, form: str = "value") -> Any:
        """The result as it is, or a model as json, sql, pmml, rules or a frame of its nodes."""
        if self.state is not JobState.FINISHED:
            raise IllegalMove(f"no result in state {self.state.value}")
        r = self._result
        forms = {"value": lambda: r, "json": lambda: r.to_json(), "sql": lambda: r.to_sql(), "pmml": lambda: r.to_pmml(), "rules": lambda: r.rules(), "frame": lambda: r.to_frame(self.factory.spark)}
        return forms[form]()

    def destroy(self) -> None:
        self._move(JobState.DESTROYED)
        self.factory.spark.interruptTag(self.id)
        self.factory.info.forget(self)


class InfoService:
    """Static and dynamic metadata of providers, their heartbeats, and snapshots of running instances."""

    def __init__(self):
        self._providers: dict[str, tuple[str, dict, dict, float]] = {}
        self._jobs: dict[str, Job] = {}
        self._lock = threading.Lock()
        self._receivers: list = []
        self._halt: threading.Event | None = None

    def register(self, provider: str, kind: str, static: dict[str, str], dynamic: dict[str, float] | None = None) -> None:
        with self._lock:
            self._providers[provider] = (kind, static, dynamic or {}, time.time())

    def heartbeat(self, provider: str, dynamic: dict[str, float]) -> None:
        with self._lock:
            kind, static, old, _ = self._providers[provider]
            self._providers[provider] = (kind, static, {**old, **dynamic}, time.time())

    def expire(self, ttl: float) -> list[str]:
        with self._lock:
            gone = [p for p, v in self._providers.items() if time.time() - v[3] > ttl]
            for p in gone:
                del self._providers[p]
        return gone

    def note(self, job: Job) -> None:
        with self._lock:
            self._jobs[job.id] = job

    def forget(self, job: Job) -> None:
        with self._lock:
            self._jobs.pop(job.id, None)

    def running(self) -> list[dict]:
        with self._lock:
            return [j.status() for j in self._jobs.values() if j.state is JobState.RUNNING]

    def snapshot(self) -> list[dict]:
        """Status of every known instance, whatever its state."""
        with self._lock:
            return [j.status() for j in self._jobs.values()]

    def subscribe(self, receive) -> None:
        """`receive` is called with each pushed snapshot."""
        with self._lock:
            self._receivers.append(receive)

    def push(self) -> int:
        """Sends the snapshot to all receivers; how many took it. One that fails misses this snapshot only."""
        states, taken = self.snapshot(), 0
        for receive in list(self._receivers):
            try:
                receive(states)
                taken += 1
            except Exception:  # noqa: BLE001  a receiver may fail in any way, the others still get theirs
                continue
        return taken

    def push_every(self, seconds: float) -> None:
        """Pushes in a thread of its own until stop_pushing."""
        self.stop_pushing()
        halt = self._halt = threading.Event()

        def run() -> None:
            while not halt.wait(seconds):
                self.push()

        threading.Thread(target=run, daemon=True).start()

    def stop_pushing(self) -> None:
        if self._halt is not None:
            self._halt.set()
            self._halt = None

    def instances(self, spark: SparkSession) -> DataFrame:
        rows = [(s["id"], s["state"], float(s["progress"]), s["error"], (s["document"] or {}).get("kind")) for s in self.snapshot()]
        return spark.createDataFrame(rows, "id string, state string, progress double, error string, kind string")

    def query(self, spark: SparkSession, sql: str) -> DataFrame:
        """SQL over {providers} and {instances}, as they are now."""
        return spark.sql(sql, providers=self.providers(spark), instances=self.instances(spark))

    def providers(self, spark: SparkSession) -> DataFrame:
        with self._lock:
            rows = [(p, k, s, d, t) for p, (k, s, d, t) in sorted(self._providers.items())]
        return spark.createDataFrame(rows, "provider string, kind string, static map<string,string>, dynamic map<string,double>, updated_at double").withColumn("updated_at", F.timestamp_seconds("updated_at"))


class JobFactory:
    """Creates jobs on one session; at most max_threads run at a time, the others wait."""

    def __init__(self, spark: SparkSession, catalogue: Catalogue | None = None, max_threads: int = 16):
        self.spark, self.catalogue = spark, catalogue or Catalogue.load()
        self.pool, self.journal, self.info = ThreadPoolExecutor(max_threads), Journal(), InfoService()

    def create(self) -> Job:
        job = Job(self)
        self.info.note(job)
        self.journal.write(job.id, "create", "info", "created")
        return job

    def close(self) -> None:
        self.info.stop_pushing()
        self.pool.shutdown(wait=True, cancel_futures=True)


# ---- broker, scheduler, workflow


def match(providers: DataFrame, requires: str | dict, rank_by: str = "capacity DESC", limit: int = 1) -> DataFrame:
    """The best providers for a specification: an SQL predicate, or fields {column: [operator, value]} that must all hold."""
    if isinstance(requires, dict):
        for column, (op, value) in requires.items():
            c = F.col(column)
            providers = providers.where({"=": c == value, ">=": c >= value, "<=": c <= value, ">": c > value, "<": c < value}[op])
    else:
        providers = providers.where(requires)
    return providers.orderBy(*(F.expr(x.rsplit(" ", 1)[0]).desc() if x.upper().endswith(" DESC") else F.expr(x) for x in (p.strip() for p in rank_by.split(",")))).limit(limit)


class Scheduler:
    """Reservations of providers' capacities, and which provider a job goes to. Safe to use from many threads."""

    def __init__(self, capacities: dict[str, float], policy: str = "least_loaded", journal: Journal | None = None):
        self.capacities, self.policy, self.load, self.turn, self.journal = capacities, policy, dict.fromkeys(capacities, 0.0), 0, journal
        self._lock = threading.RLock()

    def reserve(self, provider: str, amount: float) -> bool:
        with self._lock:
            ok = self.load[provider] + amount <= self.capacities[provider]
            if ok:
                self.load[provider] += amount
        if self.journal:
            self.journal.write(provider, "reservation", "info" if ok else "warn", f"{amount} {'granted' if ok else 'refused'}")
        return ok

    def release(self, provider: str, amount: float) -> None:
        with self._lock:
            self.load[provider] = max(0.0, self.load[provider] - amount)

    def place(self, amount: float = 1.0) -> str | None:
        with self._lock:
            names = sorted(self.capacities)
            if self.policy == "least_loaded":
                names.sort(key=lambda p: (self.load[p] / self.capacities[p], p))
            elif self.policy == "fair":
                self.turn += 1
                names = names[(self.turn - 1) % len(names) :] + names[: (self.turn - 1) % len(names)]
            return next((p for p in names if self.reserve(p, amount)), None)


class Workflow:
    """Jobs in the order of their dependencies; on_error: stop, skip what depends on a failure, or retry."""

    def __init__(self, factory: JobFactory, steps: dict[str, tuple[dict, list[str]]], on_error: str = "stop", retries: int = 1):
        self.factory, self.steps, self.on_error, self.retries = factory, steps, on_error, retries

    def run(self) -> dict[str, JobState]:
        done: dict[str, JobState] = {}
        while len(done) < len(self.steps):
            able = [s for s, (_, needs) in self.steps.items() if s not in done and all(n in done for n in needs)]
            if not able:
                raise ValueError("the steps wait for one another")
            for name in able:
                doc, needs = self.steps[name]
                if any(done[n] is not JobState.FINISHED for n in needs):
                    done[name] = JobState.DESTROYED
                    continue
                for _ in range(1 + (self.retries if self.on_error == "retry" else 0)):
                    job = self.factory.create()
                    job.submit(doc)
                    done[name] = job.wait()
                    if done[name] is JobState.FINISHED:
                        break
                if done[name] is JobState.ERROR and self.on_error == "stop":
                    return done | {s: JobState.DESTROYED for s in self.steps if s not in done}
        return done


# ---- kinds of job


def _specs(doc: dict, df: DataFrame) -> list[AttributeSpec]:
    given = doc.get("attributes")
    return [AttributeSpec(a["name"], a["kind"], a.get("site", "local")) for a in given] if given else infer_attributes(df, doc["label"])


class TreeTechnique(Technique):
    kind, needs_label = "tree", True
    params = {"criterion": str, "max_depth": int, "min_rows": int, "workers": int, "state": str, "search": str, "prune": str, "cf": float}

    def run(self, ctx, doc):
        from ..operators.grow import train
        from ..operators.model import prune

        p = dict(doc.get("params") or {})
        how, cf = p.pop("prune", None), p.pop("cf", 0.25)
        ctx.log("training")
        model = train(ctx.source, doc["label"], _specs(doc, ctx.source), **p)
        ctx.progress(0.9)
        return prune(model, how, cf) if how else model


class MemoryTechnique(Technique):
    kind, needs_label = "c45", True
    params = {"cf": float, "max_rows": int, "min_rows": int}

    def run(self, ctx, doc):
        from ..baselines import memory_c45

        return memory_c45(ctx.source, doc["label"], _specs(doc, ctx.source), **(doc.get("params") or {}))


def standard_techniques() -> list[Technique]:
    from . import preprocess

    out: list[Technique] = [TreeTechnique(), MemoryTechnique()]
    for kind, fn, params in (
        ("fill", preprocess.fill_missing, {"values": dict}),
        ("discretise", preprocess.discretise, {"column": str, "low": float, "high": float, "buckets": int}),
        ("normalise", preprocess.z_scores, {"column": str}),
        ("sample", preprocess.sample, {"column": str, "shares": dict, "seed": int}),
        ("cube", preprocess.cube, {"dims": list, "measures": dict}),
        ("pairs", preprocess.pair_support, {"basket": str, "item": str, "least": int}),
        ("clusters", preprocess.clusters, {"columns": list, "k": int, "seed": int}),
    ):
        out.append(type(kind, (Technique,), {"kind": kind, "params": params, "run": lambda self, ctx, doc, fn=fn: fn(ctx.source, **(doc.get("params") or {}))})())
    return out


def client_run(factory: JobFactory, document: dict, clients: int, poll: float = 0.05) -> list[tuple[int, str, float]]:
    """So many clients at a time go through create, submit, polls, result and destroy: (clients, op, seconds) rows."""
    log: list[tuple[int, str, float]] = []

    def one() -> None:
        def timed(op, fn):
            began = time.perf_counter()
            out = fn()
            log.append((clients, op, time.perf_counter() - began))
            return out

        began = time.perf_counter()
        job = timed("create", factory.create)
        timed("submit", lambda: job.submit(document))
        while timed("poll_status", job.status)["state"] == JobState.RUNNING.value:
            timed("poll_progress", job.progress)
            time.sleep(poll)
        log.append((clients, "exec", time.perf_counter() - began))
        log.extend((clients, op, seconds) for op, seconds in zip(("queue", "run"), job.queued_and_run(), strict=True))
        timed("destroy", job.destroy)
        log.append((clients, "total", time.perf_counter() - began))

    threads = [threading.Thread(target=one) for _ in range(clients)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    return log
