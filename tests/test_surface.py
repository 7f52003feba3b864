from pyspark.sql import functions as F

from attrtree.functions.surface import register_gini, register_model_udf, register_path_udtf
from attrtree.operators.grow import train
from attrtree.plans import inputs, workloads


def test_sql_surface(spark, sf_small):
    df = inputs.PLANTED_LINES.frame(spark, sf_small)
    model = train(df, "cls", inputs.PLANTED_LINES.specs, max_depth=3)
    register_gini(spark)
    assert abs(spark.sql("SELECT gini_of_two(4002, 1998) AS g").first().g - 0.444222) < 1e-9
    register_model_udf(spark, "told", model)
    model.transform(df).createOrReplaceTempView("told_lines")
    assert spark.sql("SELECT * FROM told_lines WHERE told(l_quantity, l_extendedprice, l_returnflag, l_linestatus) <> prediction").count() == 0
    register_path_udtf(spark, "path_of", model)
    assert [r.outcome for r in spark.sql("SELECT * FROM path_of(30.0D, 80000.0D, 'A', 'F')").collect()] == [False, False]


def test_workloads(spark, sf_small, tmp_path):
    runs = workloads.scale_up(spark, (2000,), 1, 1)
    assert runs.count() == 4 and runs.agg(F.min("seconds")).first()[0] > 0
    done, missing = workloads.memory_size_up(spark, (500, 2000), 1, max_rows=1000)
    assert done.count() == 1 and missing == [2000]
    assert workloads.client_load(spark, sf_small, (2,)).where("op = 'total'").count() == 2
    cells, absent = workloads.load_grid(spark, (1,), (300, 2000), max_rows=1000)
    assert cells.count() == 1 and absent.count() == 1
    space = workloads.disk_space(spark, sf_small, str(tmp_path)).groupBy("what").agg(F.sum("amount").alias("s"))
    sizes = {r.what: r.s for r in space.collect()}
    assert sizes["parquet"] < sizes["csv"]
    probe = {r.option: r.probe_ids for r in workloads.ablation(spark, "probe", 2000, 1).collect()}
    assert len(set(probe.values())) == 2
