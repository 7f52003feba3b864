"""Every registered query of the reference's methods against its SQL in DuckDB."""

import datetime
import decimal
import math

import duckdb
import pytest

from attrtree.plans import queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 9) + 0.0
    if isinstance(v, decimal.Decimal):
        return round(float(v), 9)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    return v


def ordered(rows, names):
    at = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(plain(r[i]) for i in at) for r in rows), key=lambda r: tuple((x is None, str(x)) for x in r)), sorted(names)


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query_equals_its_sql(spark, sf, duck, name):
    df = queries.QUERIES[name](spark, sf)
    found = duck.execute(queries.ORACLE_SQL[name])
    want, names = ordered(found.fetchall(), [c[0] for c in found.description])
    got, own = ordered([tuple(r) for r in df.collect()], df.columns)
    assert own == names
    assert len(got) == len(want) > 0
    assert got == want


def test_containment_by_brute_force(spark):
    long = "first line\nsecond line of a passage that goes on and on"
    docs = [(1, f'so "{long}".'), (2, f"[{long}]\t"), (3, "a bc d"), (4, None), (None, f"x{long}é"), (5, long[:-1]), (5, f"é{long}{long}")]
    items = [(1, long), (2, "bc"), (3, None), (4, ""), (5, "é" + long)]
    from attrtree.runtime.preprocess import containing

    got = containing(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    want = [(d, i) for d, t in docs for i, p in items if t is not None and p is not None and p in t]
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


def test_containment_on_the_larger_tables(spark):
    sf = "/root/testdata/sf0.1"
    import duckdb

    want = duckdb.sql(f"SELECT d.doc_id, b.item_id FROM '{sf}/documents.parquet' d JOIN '{sf}/benchmark.parquet' b ON contains(d.text, b.text)").fetchall()
    assert sorted(map(tuple, queries.QUERIES["contaminated_by_containment"](spark, sf).collect())) == sorted(want)


@pytest.mark.parametrize("name", ["distribution_cost", "load_factors", "normalised_times", "scaleup_serial_share", "sizeup_fit"])
def test_measures_read_the_trace(spark, sf, name):
    assert "/events.parquet" in " ".join(queries.QUERIES[name](spark, sf).inputFiles())


def test_measures_of_the_published_runs(spark):
    from attrtree import measures

    runs = measures.published_runs(spark)
    assert {r.n: r.cost_s for r in measures.distribution_cost(runs).collect()}[100000] == 1.98
    assert {(r.n, r.workers): r.normalised for r in measures.normalised(runs).collect()}[100000, 2] == 0.7511
    share = {(r.n, r.workers): r for r in measures.scale_up(runs).collect()}[100000, 2]
    assert (share.speed_up, share.efficiency, share.serial_share) == (1.3314, 0.6657, 0.5022)
    assert {r.config for r in measures.size_up(runs).collect()} == {"single", "workers"}
    loads = spark.createDataFrame(measures.CLIENT_SECONDS, "clients int, seconds double")
    assert sorted((r.from_clients, r.clients, r.factor) for r in measures.growth_factors(loads).collect())[0] == (1, 5, 1.0656)
