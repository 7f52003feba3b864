import hashlib
import random

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from attrtree.llm import substrings


def brute(rows, length):
    texts = [(t or "").encode() for _, t in rows]
    seen = {}
    for t in texts:
        for i in range(len(t) - length + 1):
            w = t[i : i + length]
            seen[w] = seen.get(w, 0) + 1
    out = []
    for (doc_id, _), t in zip(rows, texts, strict=True):
        gone = np.zeros(len(t), dtype=bool)
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                gone[i : i + length] = True
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out.append((doc_id, len(t), int(gone.sum()), runs, hashlib.sha256(np.frombuffer(t, np.uint8)[~gone].tobytes()).hexdigest()))
    return sorted(out, key=str)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.binary(max_size=60).map(lambda b: bytes(x % 3 + 97 for x in b)), min_size=1, max_size=6), st.integers(2, 12))
def test_classes_are_equal_windows(contexts, length):
    contexts = [c for c in contexts if len(c) >= length]
    if contexts:
        starts = np.array([len(c) - length + 1 for c in contexts])
        _, number = substrings.window_classes(contexts, starts, length)
        windows = [c[i : i + length] for c in contexts for i in range(len(c) - length + 1)]
        by: dict = {}
        for w, k in zip(windows, number.tolist(), strict=True):
            by.setdefault(w, set()).add(k)
        assert all(len(x) == 1 for x in by.values()) and len(set.union(*by.values())) == len(by)


def test_contexts_cover_every_window_once():
    rng = random.Random(1)
    texts = [bytes(rng.choice(b"ab ") for _ in range(n)) for n in (0, 10, 199, 200, 201, 5000)] + [b"z" * 9000]
    text, start, starts, key, _, _ = substrings.contexts_of(texts)
    seen: dict = {}
    for t, s, n, k in zip(text.tolist(), start.tolist(), starts.tolist(), key.tolist(), strict=True):
        for i in range(s, s + n):
            assert seen.setdefault((t, i), k) == k
            assert seen.setdefault(texts[t][i : i + 200], k) == k
    assert sum(isinstance(x, tuple) for x in seen) == sum(max(0, len(t) - 199) for t in texts)


def test_op3_on_the_table(spark, sf_small):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_small}/documents.parquet").collect()]
    assert sorted(map(tuple, substrings.op3_repeated_passages(spark, sf_small).collect()), key=str) == brute(rows, 200)


def test_split_keys_and_odd_rows(spark, monkeypatch):
    monkeypatch.setattr(substrings, "BATCH", 3000)
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghé") for _ in range(6))
    passage = " ".join(word() for _ in range(80))
    rows = [(i, f"{' '.join(word() for _ in range(rng.randrange(60)))} {passage} {' '.join(word() for _ in range(rng.randrange(60)))}") for i in range(60)]
    rows += [(None, "q" * 5000), (None, "q" * 3000), (70, None), (71, ""), (72, "w" * 199), (73, "unique " + " ".join(word() for _ in range(99)))]
    rows += [(80, "same row " * 40)] * 2 + [(81, passage[:199]), (82, passage[5:205])]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, spans int").repartition(5)
    assert sorted(map(tuple, substrings.repeated_bytes(docs).collect()), key=str) == brute(rows, 200)
    kept = {r.doc_id: r for r in substrings.without_repeats(docs).collect()}
    assert kept[73].text == rows[65][1] and kept[70].text is None and kept[82].text == "" and kept[73].spans == 1
    assert substrings.repeated_bytes(docs.limit(0)).count() == 0 and substrings.without_repeats(docs.limit(0)).count() == 0


def test_finer_runs_are_decided_by_their_windows():
    """Every window stands in one run, equal windows have one key at every width, and at width 1 a key has one window."""
    rng = random.Random(4)
    core = bytes(rng.choice(b"abcd") for _ in range(400))
    texts = [bytes(rng.choice(b"xyz") for _ in range(rng.randrange(80))) + core[rng.randrange(40) :] for _ in range(60)] + [b"ab " * 300, b"z" * 700]
    text, start, starts, key, _, _ = substrings.contexts_of(texts)
    contexts = [texts[t][a : a + n + 199] for t, a, n in zip(text.tolist(), start.tolist(), starts.tolist(), strict=True)]
    for width in (64, 16, 4, 1):
        own, low, count, finer, _ = substrings.finer_contexts(contexts, starts, key.view(np.uint64), width)
        assert np.array_equal(np.bincount(own, weights=count), starts)
        keys, windows = {}, {}
        for o, a, n, k in zip(own.tolist(), low.tolist(), count.tolist(), finer.tolist(), strict=True):
            for i in range(a, a + n):
                assert keys.setdefault(contexts[o][i : i + 200], k) == k
                windows.setdefault(k, set()).add(contexts[o][i : i + 200])
        assert width > 1 or all(len(x) == 1 for x in windows.values())


def test_large_group_of_near_copies(spark, monkeypatch):
    """A group whose keys are dealt again down to single places equals brute force; the runs found there are few."""
    monkeypatch.setattr(substrings, "BATCH", 1000)
    rng = random.Random(5)
    base = ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(90)]
    rows = []
    for i in range(400):
        words = list(base)
        words[rng.randrange(90)] = f"w{rng.randrange(9)}"
        words[rng.randrange(90)] = f"own{i}"
        rows.append((i, " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert sorted(map(tuple, substrings.repeated_bytes(docs).collect()), key=str) == brute(rows, 200)


def test_texts_are_dealt_once_for_light_and_heavy_keys(spark, monkeypatch):
    cuts, cut = [], substrings._cut
    monkeypatch.setattr(substrings, "BATCH", 1000)
    monkeypatch.setattr(substrings, "_cut", lambda contexts, *rest: cuts.append(contexts) or cut(contexts, *rest))
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    common, few = " ".join(word() for _ in range(50)), " ".join(word() for _ in range(40))
    rows = [(i, f"{word()} {common} {word()}") for i in range(40)] + [(50 + i, f"{word()} {few} {word()}") for i in range(2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert sorted(map(tuple, substrings.repeated_bytes(docs).collect()), key=str) == brute(rows, 200)
    assert len(cuts) == 1


def test_cut_characters_go_whole():
    assert substrings.kept_text("aéb".encode(), [(2, 3)]) == "ab"
