import random
import re
import zlib

import duckdb
import numpy as np
import pytest

from attrtree.llm import decontaminate, licence_scan, line_rules, quality_model, toxicity


def documents(spark, rows, schema="doc_id long, text string, whole string"):
    return spark.createDataFrame([(i, t, "w") for i, t in rows], schema).repartition(3)


ODD = [(None, "no id"), (1, None), (2, ""), (3, " \n\t "), (4, "twice"), (4, "twice"), (5, "long " * 40_000)]


# ---- decontamination


def test_leaks_by_brute_force(spark, sf):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    items = {r.item_id: r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    split = lambda t: re.findall(r"[a-z0-9\x80-￿]+", t.lower())
    want = set()
    flat = {i: " " + " ".join(split(t)) + " " for i, t in docs.items()}
    for item, text in items.items():
        w = split(text)
        runs = [" " + " ".join(w[k : k + 13]) + " " for k in range(max(1, len(w) - 12))]
        want |= {(i, item) for i, t in flat.items() if any(r in t for r in runs)}
    got = {(r.doc_id, r.item_id) for r in decontaminate.op1_decontamination(spark, sf).collect()}
    assert want and got == want


def test_replaced_words_and_odd_rows(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    item = [word() for _ in range(40)]
    near = [word() if k % 9 == 4 else w for k, w in enumerate(item)]
    rows = [*ODD, (10, " ".join([word() for _ in range(50)] + near)), (11, " ".join(item).upper()), (12, " ".join(word() for _ in range(90))), (13, "A b, c!"), (14, " ".join(item[:9]))]
    docs = documents(spark, rows)
    bench = spark.createDataFrame([(7, " ".join(item)), (8, "a b c"), (9, None), (10, "")], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r for r in decontaminate.leaks(docs, bench).collect()}
    assert set(got) == {(10, 7), (11, 7), (13, 8)}
    assert got[11, 7].n_matched == 40 and got[10, 7].doc_word == 50 and got[10, 7].n_matched == sum(a == b for a, b in zip(item, near, strict=True))
    left = decontaminate.without_leaks(docs, bench)
    assert left.columns == docs.columns and left.count() == len(rows) - 3
    assert decontaminate.leaks(docs.limit(0), bench).count() == 0 and decontaminate.leaks(docs, bench.limit(0)).count() == 0


def test_blocks_give_the_same(spark, sf, monkeypatch):
    docs, bench = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    whole = sorted(decontaminate.leaks(docs, bench).collect())
    monkeypatch.setattr(decontaminate.blocks, "__defaults__", ("item_id", "text", 20_000))
    assert len(list(decontaminate.blocks(bench))) > 1
    assert sorted(decontaminate.leaks(docs, bench).collect()) == whole


# ---- line rules


@pytest.mark.parametrize("rows", [None, [*ODD, (8, "| a | b | c |\nfine line of words.\nfine line of words.\n" + "x y z " * 5), (9, "é ü\x0bñ # $\nclick here\n\n" + " ".join(f"w{i}" for i in range(99)))]])
def test_line_rules_by_sql(spark, sf, rows):
    con = duckdb.connect()
    if rows is None:
        con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
        got = line_rules.op6_quality_rules(spark, sf)
    else:
        rows = [r for r in rows if r != (4, "twice")] + [(4, "twice")]  # the SQL counts by doc_id
        con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
        con.executemany("INSERT INTO documents VALUES (?, ?)", [list(r) for r in rows])
        got = line_rules.measured(documents(spark, rows)).select("whole.doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
    key = lambda r: (r[0] is not None, r[0] or 0)
    assert sorted(map(tuple, got.collect()), key=key) == sorted(con.sql(line_rules.OP6_SQL).fetchall(), key=key)


def test_line_rules_keep_columns(spark):
    text = "\n".join(" ".join(f"word{i}x{k}" for k in range(9)) + "." for i in range(9)) + "\nclick here for more"
    got = line_rules.cleaned(documents(spark, [*ODD, (20, text)])).collect()
    assert [(r.doc_id, r.whole) for r in got] == [(20, "w")] and "click" not in got[0].text and got[0].text.count("\n") == 8
    assert line_rules.measured(documents(spark, ODD).limit(0)).count() == 0


# ---- licences


def test_licence_scan_by_the_model(spark, sf):
    model, want = licence_scan.model(), []
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        for k, line in enumerate(r.text.split("\n")):
            if re.search(licence_scan.ANCHORS, line.lower()):
                p = model.probabilities(line)
                best = max(range(len(p)), key=p.__getitem__)
                if licence_scan.NAMES[best] != licence_scan.UNKNOWN and p[best] >= licence_scan.MIN_PROBABILITY:
                    want.append((r.doc_id, k, licence_scan.NAMES[best], round(p[best], 4)))
    got = [(r.doc_id, r.paragraph, r.family, round(r.probability, 4)) for r in licence_scan.op5_licence_scan(spark, sf).collect()]
    assert want and sorted(got) == sorted(want)


def test_licence_families(spark):
    rows = [*ODD, (30, "intro\nReleased under the MIT License.\nLicensed under the Apache License, Version 2.0."), (31, "She has a driving license."), (32, "licence"), (33, "SPDX-License-Identifier: BSD-3-Clause")]
    got = sorted((r.doc_id, r.paragraph, r.family, r.confirmed) for r in licence_scan.scan(documents(spark, rows)).collect())
    assert got == [(30, 1, "MIT", True), (30, 2, "Apache-2.0", True), (33, 0, "BSD", True)]
    assert licence_scan.scan(documents(spark, ODD).limit(0)).count() == 0


def test_every_template_is_found(spark):
    own = [(40 + i, family, text) for i, (family, text) in enumerate((f, t) for f, texts in licence_scan.TEMPLATES.items() for t in texts)]
    judge = licence_scan.model().probabilities
    want = {i for i, _, t in own for p in [judge(t)] if licence_scan.NAMES[int(np.argmax(p))] != licence_scan.UNKNOWN and max(p) >= licence_scan.MIN_PROBABILITY}
    got = {r.doc_id for r in licence_scan.scan(documents(spark, [(i, t) for i, _, t in own])).collect()}
    assert got == want and {i for i, _, t in own if t.startswith(("permission to use", "proprietary and"))} <= got


# ---- classifiers


def ranked(scores, labels):
    s, y = np.asarray(scores), np.asarray(labels)
    return (s[y == 1][:, None] > s[y == 0][None, :]).mean() + 0.5 * (s[y == 1][:, None] == s[y == 0][None, :]).mean()


@pytest.mark.parametrize(("query", "label", "least"), [(quality_model.op10_quality_model, "quality", 0.97), (toxicity.op8_toxicity, "toxic", 0.9)])
def test_held_out_accuracy(spark, query, label, least):
    sf = "/root/testdata/sf0.1"
    labels = {r.doc_id: r[label] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = query(spark, sf).collect()
    assert len(rows) == 10_000 and all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    own = [r for r in rows if r.held_out and r.doc_id in labels]
    assert ranked([r.score for r in own], [labels[r.doc_id] for r in own]) > least


def test_learned_documents_take_three_bytes_a_feature():
    rng = random.Random(3)
    texts = [b"", b"a", " é \n".encode(), b"so so so " * 400, *(bytes(rng.randrange(256) for _ in range(n)) for n in (40, 3000, 200_000))]
    held = quality_model.Documents(texts)
    n = 0
    for i, text in enumerate(texts):
        flat = np.concatenate([b[low[0] : high[0]] for b, (low, high) in quality_model.features([text])])
        own, times = np.unique(flat, return_counts=True)
        got, share = held[i]
        assert np.array_equal(got, own) and np.array_equal(share, (times / max(1, len(flat))).astype(np.float32))
        n += len(own)
    assert held.often and held.edges[-1] == n and held.low.itemsize + held.times.itemsize == 3


def test_toxic_words_of_a_minority():
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    text = lambda more: " ".join(w for _ in range(40) for w in (word(), *more())).encode()
    rows = [(text(lambda: ("zzinsult",)), 1) for _ in range(56)] + [(text(lambda: ("qystem" + word(),)), 1) for _ in range(8)] + [(text(tuple), 0) for _ in range(530)]
    rng.shuffle(rows)
    model = toxicity.train([t for t, _ in rows], [k for _, k in rows])
    assert b" zzinsult" in model.toxic and b" qystem" in model.toxic and b"qystem" not in model.ordinary


def test_toxic_recall_by_language():
    sf = "/root/testdata/sf0.1"
    rows = duckdb.sql(f"SELECT doc_id, lang, toxic, text FROM '{sf}/documents.parquet' JOIN '{sf}/labels.parquet' USING (doc_id) ORDER BY doc_id").fetchall()
    held = lambda i: zlib.crc32(str(i).encode()) % 4 == 2
    own = sorted((zlib.crc32(str(i).encode()), i, k, t.encode()) for i, _, k, t in rows if not held(i))
    model = toxicity.train([t for *_, t in own], [k for _, _, k, _ in own])
    caught = {here: [model.score(t.encode()) >= toxicity.THRESHOLD for i, lang, k, t in rows if held(i) and k == 1 and (lang == "en") == here] for here in (True, False)}
    assert np.mean(caught[True]) > 0.8 and np.mean(caught[False]) > 0.35


def test_toxic_windows_are_all_counted(monkeypatch):
    model = toxicity.Model(b" ", b" ", np.zeros(5))
    monkeypatch.setattr(model, "differences", lambda text: [toxicity.CLEAR] * 100 + [0] * 100)
    assert model.measures(b"")[3:] == [np.log1p(100), 0.5]


@pytest.mark.parametrize("module", [quality_model, toxicity])
def test_classifiers_on_odd_rows(spark, module):
    docs = documents(spark, [*ODD, *((i, f"good words {i} stand here" if i % 2 else f"awful trash {i} !!! ###") for i in range(100, 180))])
    labels = spark.createDataFrame([(i, i % 2, 1 - i % 2) for i in range(100, 180)] + [(1, 1, 1), (None, 1, 1), (2, None, None)], "doc_id long, quality int, toxic int")
    for own in (labels, labels.limit(0)):
        model = module.train(*module.sample(docs, own, "quality")) if module is quality_model else module.fitted(docs, own)
        got = module.scored(docs, model).collect()
        assert len(got) == len(ODD) + 80 and all(0 <= r.score <= 1 for r in got)
        assert module.scored(docs.limit(0), model).count() == 0


def test_repeated_words_meet_on_lines(spark):
    """Items and texts of one word many times: hits in proportion to the words, and the rows of brute force."""
    items = [(i, b"same " * 60) for i in range(20)] + [(90, b"a b " * 30)]
    index = decontaminate.Index(items)
    text = b"same " * 2000 + b"other words " + b"a b " * 40
    hits = index.hits(decontaminate.word_hashes([text])[0])
    assert len(hits) <= 20 * 2100 + 2 * 140
    want = set()
    for mask in decontaminate.MASKS:
        own = decontaminate.seeds(decontaminate.word_hashes([text])[0], mask).tolist()
        for k in (0, 20):
            for p, x in enumerate(decontaminate.seeds(index.words[k], mask).tolist()):
                want |= {(k, at - p) for at, y in enumerate(own) if x == y}
    assert {tuple(h) for h in hits.tolist() if h[0] in (0, 20)} == want
    found = decontaminate.overlaps(index, [text, b"same " * 12, b""])
    assert len(found[0]) == 21 and found[0][0]["n_matched"] == 60 and found[1] == found[2] == []
