"""The pipeline's stages against brute force on their own inputs, and the whole."""

import corpus_pipeline
from attrtree.llm import decontaminate, quality_model

from .test_near_dup import brute as near_brute
from .test_substrings import brute as span_brute
from .test_tokens import check_packing


def test_stages_and_run(spark, sf_small):
    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    names, now = docs.columns, docs
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        rows = [(r.doc_id, r.text) for r in now.collect()]
        out = stage(spark, now, sf_small)
        assert out.columns == names and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema]
        got = {r.doc_id: r.text for r in out.collect()}
        if name == "quality":
            model = quality_model.train(*quality_model.sample(now, spark.read.parquet(f"{sf_small}/labels.parquet"), "quality"))
            assert got == {i: t for i, t in rows if model.scores([t.encode()])[0] >= quality_model.THRESHOLD} and 0 < len(got) < len(rows)
        elif name == "near_duplicates":
            assert set(got) == {i for i, _, c, keep in near_brute(rows) if keep}
        elif name == "repeated_passages":
            want = {i: (n, gone) for i, n, gone, *_ in span_brute(rows, 200)}
            assert all(want[i][0] - want[i][1] - 3 * 99 <= len(t.encode()) <= want[i][0] - want[i][1] for i, t in got.items()) and set(got) == set(want)
        else:
            flagged = {r.doc_id for r in decontaminate.leaks(now, spark.read.parquet(f"{sf_small}/benchmark.parquet")).collect()}
            assert flagged and set(got) == {i for i, _ in rows} - flagged
        kept[name] = got
        now = spark.createDataFrame(out.collect(), out.schema).repartition(3)
    packed = corpus_pipeline.STAGES[-1][1](spark, now, sf_small).collect()
    check_packing([(r.doc_id, r.text) for r in now.collect()], packed, 2048)
    whole = corpus_pipeline.run(spark, sf_small).select("doc_id", "piece", "length", "ids_crc32").collect()
    assert sorted(map(tuple, whole)) == sorted((r.doc_id, r.piece, r.length, r.ids_crc32) for r in packed)
