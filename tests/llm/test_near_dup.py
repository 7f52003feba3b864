import re

from attrtree.llm import near_dup, stages


def brute(rows):
    sets = []
    for _, text in rows:
        w = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower() if (text or "").isascii() else re.sub(rb"[A-Z]+", lambda m: m[0].lower(), (text or "").encode()))
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    where = {}
    for i, s in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(i)
    up = list(range(len(rows)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, s in enumerate(sets):
        shared = {}
        for x in s:
            for j in where[x]:
                if j > i:
                    shared[j] = shared.get(j, 0) + 1
        for j, n in shared.items():
            if 100 * n >= 75 * (len(s) + len(sets[j]) - n):
                up[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (doc_id, _) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), doc_id), doc_id)
    return [(doc_id, len(sets[i]), least[root(i)], doc_id == least[root(i)]) for i, (doc_id, _) in enumerate(rows)]


def test_op4_on_the_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    assert sorted(map(tuple, near_dup.op4_near_duplicates(spark, sf).collect())) == sorted(brute(rows))


def test_chains_groups_and_common_passages(spark):
    import random

    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    passage = [word() for _ in range(60)]
    base, rows = [word() for _ in range(200)], []
    for i in range(60):  # a chain: each changes a few words of the one before
        base = [word() if rng.random() < 0.02 else w for w in base]
        rows.append((i, " ".join(base)))
    whole = [word() for _ in range(150)]
    for i in range(60, 160):  # copies around one original
        rows.append((i, " ".join(word() if rng.random() < 0.02 else w for w in whole)))
    for i in range(160, 300):  # a passage in common, else different
        rows.append((i, " ".join([word() for _ in range(60)] + passage + [word() for _ in range(60)])))
    rows += [(300, "a b"), (301, "A  b"), (302, ""), (303, None), (304, " \n"), (305, "a b c d e"), (306, "x" * 200_000)]
    rng.shuffle(rows)
    docs = spark.createDataFrame([(i, t, "z") for i, t in rows], "doc_id long, text string, key string").repartition(4)
    assert sorted(map(tuple, near_dup.near_duplicates(docs).collect())) == sorted(brute(rows))


def test_odd_rows(spark):
    docs = spark.createDataFrame([(None, "a b c d e f"), (4, "a b c d e f"), (4, "a b c d e f"), (9, "A b c d e f")], "doc_id long, text string")
    got = sorted(map(tuple, near_dup.near_duplicates(docs).collect()), key=str)
    assert got == sorted([(None, 2, None, True), (4, 2, 4, True), (4, 2, 4, True), (9, 2, 4, False)], key=str)
    assert near_dup.near_duplicates(docs.limit(0)).count() == 0


def test_stage_keeps_one_row_of_each_group(spark):
    one, two, three = (" ".join(f"{c}{i}" for i in range(60)) for c in "abc")
    rows = [(4, one), (4, one), (None, one), (None, two), (None, two), (9, one + " z"), (9, three), (5, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted(map(tuple, stages.near_duplicates(spark, docs, "").collect()), key=str)
    assert got == sorted([(4, one), (None, two), (9, three), (5, None)], key=str)
