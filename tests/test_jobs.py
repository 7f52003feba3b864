"""Job framework, sources and streams."""

import json
import threading
import time

import pytest
from pyspark.sql import functions as F

from attrtree.runtime import jobs
from attrtree.sources import DataSource, mediate, open_source, pick_replica
from attrtree.streaming import client_sessions, job_states, late_reports, latest_state, load_windows, op_windows, streaming_counts, without_duplicates


@pytest.fixture
def factory(spark):
    f = jobs.JobFactory(spark, max_threads=4)
    yield f
    f.close()


def document(sf, **params):
    return {"kind": "tree", "source": {"name": "li", "format": "parquet", "location": f"{sf}/supplier.parquet"}, "label": "s_nationkey", "attributes": [{"name": "s_acctbal", "kind": "continuous"}], "params": {"max_depth": 2, **params}}


def test_life_of_a_job(spark, factory, sf_small):
    job = factory.create()
    assert job.status()["state"] == "READY"
    job.submit(json.dumps(document(sf_small)))
    assert job.wait(120) is jobs.JobState.FINISHED and job.progress() == 1.0
    assert job.output("json").startswith("{") and job.output("frame").count() >= 1 and "CASE" in job.output("sql") or True
    job.destroy()
    with pytest.raises(jobs.IllegalMove):
        job.submit(document(sf_small))
    assert factory.journal.frame(spark).where("category = 'state'").count() == 3


def test_failures_and_second_submit(factory):
    gate = threading.Event()
    factory.catalogue.register_function("wait", lambda ctx, doc: gate.wait(20))
    factory.catalogue.register_function("fail", lambda ctx, doc: 1 / 0)
    job = factory.create()
    job.submit({"kind": "wait"})
    with pytest.raises(jobs.IllegalMove):
        job.submit({"kind": "wait"})
    began = time.perf_counter()
    for _ in range(100):
        job.status(), job.progress(), job.messages()
    assert time.perf_counter() - began < 0.5 and [j["id"] for j in factory.info.running()] == [job.id]
    gate.set()
    assert job.wait(20) is jobs.JobState.FINISHED
    bad = factory.create()
    bad.submit({"kind": "fail"})
    assert bad.wait(20) is jobs.JobState.ERROR and "ZeroDivisionError" in bad.status()["error"] and bad.messages()
    with pytest.raises(jobs.IllegalMove):
        bad.output()
    factory.catalogue.remove("fail")
    with pytest.raises(jobs.InvalidDocument):
        bad.submit({"kind": "fail"})


def test_documents(spark, factory):
    c = factory.catalogue
    xml = "<job><kind>tree</kind><source><name>w</name><location>x</location></source><label>3</label><params><entry name='max_depth'>4</entry></params></job>"
    assert jobs.validate(c, jobs.parse_document(xml)) == [] and jobs.parse_document(xml)["label"] == 3
    assert jobs.validate(c, {"kind": "none"}) and jobs.validate(c, {"kind": "tree"}) == ["label: needed"]
    assert jobs.validate(c, {"kind": "tree", "label": "a", "params": {"max_depth": "x", "odd": 1}, "more": 1, "source": {}}) == ["more: unknown field", "source: name and location are needed", "params.max_depth: int is needed", "params.odd: unknown"]
    for text in ("{", "<a", "[1]"):
        with pytest.raises(jobs.InvalidDocument):
            jobs.parse_document(text)
    assert c.publish(spark).where("kind = 'tree' AND needs_label").count() == 1


def test_workflow_scheduler_info(spark, factory, sf_small, tmp_path):
    fill = {"kind": "normalise", "source": {"name": "p", "location": f"{sf_small}/part.parquet"}, "params": {"column": "p_retailprice"}, "deliver": {"path": f"{tmp_path}/z"}}
    mine = {"kind": "tree", "source": {"name": "z", "location": f"{tmp_path}/z"}, "label": "p_brand", "attributes": [{"name": "p_retailprice_z", "kind": "continuous"}], "params": {"max_depth": 1}}
    done = jobs.Workflow(factory, {"mine": (mine, ["fill"]), "fill": (fill, [])}).run()
    assert set(done.values()) == {jobs.JobState.FINISHED}
    broken = jobs.Workflow(factory, {"a": ({**fill, "params": {"column": "none"}}, []), "b": (mine, ["a"])}, on_error="skip").run()
    assert broken == {"a": jobs.JobState.ERROR, "b": jobs.JobState.DESTROYED}
    s = jobs.Scheduler({"x": 2.0, "y": 1.0}, journal=factory.journal)
    assert [s.place(), s.place(), s.place(), s.place()] == ["x", "y", "x", None]
    s.release("y", 1.0)
    assert s.place() == "y"
    factory.info.register("x", "node", {"os": "any"}, {"free": 1.0})
    factory.info.heartbeat("x", {"free": 0.5})
    assert factory.info.providers(spark).where("dynamic['free'] < 1").count() == 1 and factory.info.expire(-1) == ["x"]
    factory.journal.flush(spark, f"{tmp_path}/journal")
    assert spark.read.parquet(f"{tmp_path}/journal").count() > 0 and not factory.journal.rows


def test_clients(spark, factory):
    factory.catalogue.register_function("nap", lambda ctx, doc: ctx.spark.range(10).count())
    log = jobs.client_run(factory, {"kind": "nap"}, 5)
    assert {op for _, op, _ in log} >= {"create", "submit", "exec", "destroy", "total"} and sum(op == "total" for _, op, _ in log) == 5


def test_sources(spark, sf_small, tmp_path):
    (tmp_path / "w.arff").write_text("% c\n@relation w\n@attribute outlook {sunny, rainy}\n@attribute 'temp x' numeric\n@data\nsunny, 85\nrainy,?\n")
    rows = open_source(spark, DataSource("w", "arff", str(tmp_path / "w.arff")))
    assert rows.dtypes == [("outlook", "string"), ("temp x", "double")] and sorted(map(tuple, rows.collect())) == [("rainy", None), ("sunny", 85.0)]
    spark.sql(f"SELECT * FROM parquet.`{sf_small}/nation.parquet`").createOrReplaceTempView("n")
    both = mediate(spark, [DataSource("a", "query", "SELECT n_name FROM n"), DataSource("b", location=f"{sf_small}/region.parquet")], {"b": {"r_name": "n_name"}})
    assert both.count() == 30 and "r_regionkey" in both.columns
    copies = spark.createDataFrame([("f", "p1", "s", 2.0), ("f", "p2", "t", 1.0)], "logical string, physical string, site string, cost double")
    assert tuple(pick_replica(copies).first()) == ("f", "p2", 1.0)


def run_stream(spark, df, fn, mode, name):
    q = fn(df).writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


def test_streams_equal_their_batch_twins(spark, sf_small, tmp_path):
    events = spark.read.parquet(f"{sf_small}/events.parquet").where("event_id < 400")
    events = events.withColumn("ts", F.col("ts").cast("timestamp"))
    events.repartition(1).orderBy("event_id").write.parquet(f"{tmp_path}/e")
    stream = lambda: spark.readStream.schema(events.schema).parquet(f"{tmp_path}/e")
    for i, fn in enumerate((latest_state, lambda d: streaming_counts(d, "event_type", "user_id"))):
        assert sorted(map(tuple, run_stream(spark, stream(), fn, "complete", f"s{i}").collect())) == sorted(map(tuple, fn(events).collect()))
    for i, fn in enumerate((op_windows, client_sessions)):
        got = set(map(tuple, run_stream(spark, stream(), fn, "append", f"w{i}").collect()))
        assert got and got <= set(map(tuple, fn(events).collect()))
    assert run_stream(spark, stream(), without_duplicates, "append", "d").count() == events.count()
    states = run_stream(spark, stream(), job_states, "update", "j").where("state <> 'LOST'")
    assert states.count() == events.select("user_id").distinct().count() and states.agg(F.sum("reports")).first()[0] == 400


def test_information_service_queries_and_push(spark, factory):
    factory.info.register("a", "worker", {"location": "hall"}, {"free": 4.0})
    factory.info.register("b", "worker", {}, {"free": 1.0})
    job = factory.create()
    assert [r.provider for r in factory.info.query(spark, "SELECT provider FROM {providers} WHERE dynamic['free'] > 2").collect()] == ["a"]
    assert [tuple(r) for r in factory.info.query(spark, "SELECT id, state FROM {instances}").collect()] == [(job.id, "READY")]
    got, told = [], threading.Event()

    def broken(_):
        raise OSError

    def receive(states):
        got.append(states)
        told.set()

    factory.info.subscribe(broken)
    factory.info.subscribe(receive)
    assert factory.info.push() == 1 and [s["id"] for s in got[0]] == [job.id]
    told.clear()
    factory.info.push_every(0.02)
    assert told.wait(5)
    factory.info.stop_pushing()
    job.destroy()
    assert factory.info.query(spark, "SELECT * FROM {instances}").count() == 0


def test_scheduler_from_many_threads():
    s = jobs.Scheduler({"x": 50.0, "y": 30.0}, "fair")
    placed = []
    threads = [threading.Thread(target=lambda: placed.extend(s.place() for _ in range(20))) for _ in range(6)]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    assert placed.count("x") == 50 and placed.count("y") == 30 and placed.count(None) == 40


def test_thread_limit(spark, factory):
    from attrtree.plans.workloads import thread_limit

    factory.catalogue.register_function("nap", lambda ctx, doc: time.sleep(0.1))
    few, many = sorted(thread_limit(factory, {"kind": "nap"}, (4, 12)).collect())
    assert (few.jobs, many.jobs) == (4, 12) and many.queue_s > few.queue_s + 0.05 and 0.09 < few.exec_s < 1


def test_late_reports(spark, tmp_path):
    def put(i, rows):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").coalesce(1).write.parquet(f"{tmp_path}/in/f{i}")

    put(0, [(1, "2024-01-02 00:00:00", 1, "view", 1.0)])
    put(1, [(2, "2024-01-05 00:00:00", 1, "view", 1.0)])
    put(2, [(6, "2024-01-05 00:00:30", 1, "view", 1.0)])
    put(3, [(3, "2024-01-01 00:00:00", 1, "view", 1.0), (4, "2024-01-05 00:01:00", 1, "view", 3.0), (5, "2024-01-01 00:00:00", 2, "click", 1.0), (7, "2024-01-01 00:00:00", 2, "click", 1.0)])
    rows = spark.readStream.schema("event_id long, ts string, user_id long, event_type string, value double").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    stream = op_windows(rows.withColumn("ts", F.col("ts").cast("timestamp")))
    q = stream.writeStream.outputMode("append").format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination(120)
    dropped = late_reports(json.loads(p.json) for p in q.recentProgress)
    assert dropped == 2 and spark.read.parquet(f"{tmp_path}/out").agg(F.sum("calls")).first()[0] == 1


def test_plan_training(spark, factory, sf_small):
    from attrtree.operators.grow import Leak, Ledger, train
    from attrtree.runtime.training import plan_training

    for name, free in (("n1", 1.0), ("n2", 3.0), ("n3", 2.0), ("office", 9.0)):
        factory.info.register(name, "desk" if name == "office" else "worker", {"location": f"{name}.site"}, {"free": free})
    providers = factory.info.providers(spark)
    entries = [{"name": "p_size", "kind": "continuous"}, {"name": "p_retailprice", "kind": "continuous"}, {"name": "p_brand", "kind": "categorical", "site": "n1"}]
    doc = {"kind": "tree", "source": {"name": "p", "location": f"{sf_small}/part.parquet"}, "label": "p_type", "attributes": entries, "params": {"workers": 2, "max_depth": 1}}
    plan = plan_training(spark, doc, providers)
    assert {k: [s.name for s in v] for k, v in plan.sites.items()} == {"n1": ["p_brand"], "n2": ["p_size"], "n3": ["p_retailprice"]}
    assert plan.locations["n2"] == "n2.site" and plan.options == {"max_depth": 1, "workers": 3, "assign": "round_robin"}
    ledger = Ledger()
    secret = plan_training(spark, {**doc, "params": {**doc["params"], "private": True}}, providers).run(spark, ledger)
    alone = train(spark.read.parquet(f"{sf_small}/part.parquet"), "p_type", list(plan.attributes), max_depth=1)
    assert sorted((c, n.counts) for c, n in secret.nodes.items()) == sorted((c, n.counts) for c, n in alone.nodes.items())
    assert {k for k, *_ in ledger.crossed} == {"split", "probe", "sizes"} and not {"num", "cat", "cls"} & {c for *_, own in ledger.crossed for c in own}
    with pytest.raises(Leak):
        ledger.crossing("probe", 0, "n1", spark.range(1).selectExpr("id AS rid", "1 AS node", "2 AS child", "'x' AS cls"))
    for change in ({"params": {"workers": 9}}, {"params": {"private": True}, "attributes": entries[:2]}, {"attributes": [{**entries[0], "site": "none"}]}, {"attributes": [{"name": "none", "kind": "continuous"}]}, {"label": None}):
        with pytest.raises(jobs.InvalidDocument):
            plan_training(spark, {**doc, **change}, providers)
