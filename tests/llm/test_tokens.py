import functools
import zlib

import numpy as np
from attrtree import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from attrtree.llm import packing, separator_scan, token_files
from attrtree.llm.text import Encoder, shared_dir

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = [(3, "b  c\n d", "x"), (None, "no id", "x"), (1, None, "x"), (7, "", "x"), (7, "twice", "x"), (7, "twice", "x"), (2, "word " * 30_000, None), (5, "one two three\x01 'tis <|endoftext|> ́x á É", "x")]


def odd(spark):
    return spark.createDataFrame(ODD, "doc_id long, text string, length string").repartition(3)


def ids_of(path, texts):
    return [e.ids for e in Tokenizer.from_file(path).encode_batch(texts, add_special_tokens=False)]


@pytest.mark.parametrize("path", [BYTE, WORD])
@settings(max_examples=150, deadline=None)
@given(texts=st.lists(st.text(alphabet="ab .,'\n\t ́É!1\x01sA*%|İΣς)", max_size=40), min_size=1, max_size=5))
def test_pieces_give_the_ids_of_whole_texts(path, texts):
    encoder = known_encoder(path)
    assert [np.frombuffer(x, "<u4").tolist() for x in encoder.encode(texts)] == ids_of(path, texts)


@functools.cache
def known_encoder(path):
    return Encoder(path)


@pytest.mark.parametrize("path", [BYTE, WORD])
def test_every_character_beside_punctuation(path):
    """All characters up to the third plane before and after punctuation, a newline and a letter."""
    encoder = known_encoder(path)
    signs = [chr(i) for i in range(1, 0x30000) if not 0xD800 <= i < 0xE000]
    for at in range(0, len(signs), 4096):
        own = signs[at : at + 4096]
        texts = [" ".join(f"{c}. a{c}) .{c} x\n{c}." for c in own[k : k + 8]) for k in range(0, len(own), 8)]
        assert [np.frombuffer(x, "<u4").tolist() for x in encoder.encode(texts)] == ids_of(path, texts)


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 40), max_size=3000), st.integers(6, 16))
def test_code_round_trip(values, limit):
    ids = np.array(values, dtype=np.uint32)
    counts = np.bincount(ids, minlength=41)
    bits = token_files.code_lengths(counts, limit)
    used = bits[bits > 0].astype(float)
    assert len(used) == (counts > 0).sum() and (bits <= limit).all() and (2.0**-used).sum() <= 1
    _, codes = token_files.canonical(bits)
    payload, checkpoints = token_files.encode(ids, bits, codes)
    assert token_files.Decoder(bits).decode(payload, checkpoints, len(ids)).tolist() == values


def test_code_is_the_best_one():
    counts = np.array([45, 13, 12, 16, 9, 5])
    assert token_files.code_lengths(counts).tolist() == [1, 3, 3, 3, 4, 4]
    assert token_files.code_lengths(counts, 3).max() == 3


def expected_files(rows, path):
    rows = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or ""))
    at, out = 0, []
    for (doc_id, *_), ids in zip(rows, ids_of(path, [r[1] or "" for r in rows]), strict=True):
        data = np.array([*ids, 0], dtype="<u4").tobytes()
        out.append((doc_id, at, len(ids) + 1, zlib.crc32(data)))
        at += len(ids) + 1
    return out


def test_token_file_of_odd_rows(spark):
    path = token_files.write_token_file(odd(spark), shared_dir(spark, "t"), BYTE)
    got = [tuple(r) for r in token_files.read_token_file(spark, path).select("doc_id", "start", "n_tokens", "ids_crc32").collect()]
    assert sorted(got, key=lambda r: r[1]) == expected_files(ODD, BYTE)


def test_token_file_of_no_rows(spark):
    path = token_files.write_token_file(odd(spark).limit(0), shared_dir(spark, "t"), BYTE)
    assert token_files.read_token_file(spark, path).count() == 0


def test_op2_on_the_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = [tuple(r) for r in token_files.op2_token_files(spark, sf).collect()]
    assert sorted(got, key=lambda r: r[1]) == expected_files(rows, BYTE)


def test_scan_stitches_blocks(spark):
    docs = spark.createDataFrame([(None,), ("",), ("a b c",), ("word " * 3000,), ("z",)], "text string").coalesce(1)
    flat = separator_scan.write_flat(docs, BYTE, 50256, block_bytes=256)
    got = [tuple(r)[1:] for r in separator_scan.scan(flat, 50256).orderBy("doc_index").collect()]
    at, want = 0, []
    for k, ids in enumerate(ids_of(BYTE, ["", "", "a b c", "word " * 3000, "z"])):
        want.append((k, at, len(ids) + 1, True))
        at += len(ids) + 1
    assert got == want
    cut = flat.where("block_no < 10")
    last = separator_scan.scan(cut, 50256).orderBy("doc_index").collect()[-1]
    assert (last.doc_index, last.n_tokens, last.terminated) == (3, 1280 - 6, False)
    assert separator_scan.scan(flat.limit(0), 50256).count() == 0


def test_op9_on_the_table(spark, sf):
    tokenizer = Tokenizer.from_file(BYTE)
    want = sorted(len(e.ids) + 1 for e in tokenizer.encode_batch([r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()], add_special_tokens=False))
    got = separator_scan.op9_token_counts(spark, sf).collect()
    assert sorted(r.n_tokens for r in got) == want and all(r.terminated for r in got)


def check_packing(rows, got, capacity):
    want = {}
    for (doc_id, *_), ids in zip(rows, ids_of(WORD, [r[1] or "" for r in rows]), strict=True):
        ids = [*ids, 0]
        for k, a in enumerate(range(0, len(ids), capacity)):
            part = ids[a : a + capacity]
            want.setdefault((doc_id, k, a, len(part), zlib.crc32(np.array(part, dtype="<u4").tobytes())), []).append(1)
    keys = {}
    for r in got:
        keys.setdefault(tuple(r)[:5], []).append(1)
    assert keys == want
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins), sum(r.length for r in got)


def test_scan_of_odd_rows(spark):
    rows = [(1, None), (1, None), (None, ""), (2, "a b"), (2, "a b"), (3, "c")]
    docs = spark.createDataFrame(rows, "file_id long, text string").selectExpr("file_id", "text", "1 AS payload", "2 AS block_no", "3 AS k").coalesce(1)
    flat = separator_scan.write_flat(docs, BYTE, 50256).selectExpr("*", "7 AS k", "8 AS place", "9 AS n_tokens")
    got = [tuple(r) for r in separator_scan.scan(flat, 50256).orderBy("doc_index").collect()]
    sizes = [len(x) + 1 for x in ids_of(BYTE, [t or "" for _, t in rows])]
    assert got == [(0, i, sum(sizes[:i]), n, True) for i, n in enumerate(sizes)]
    cut = spark.createDataFrame([(None, None, np.array([5, 50256], "<u2").tobytes()), (None, 0, np.array([6], "<u2").tobytes()), (None, 1, None)], "file_id long, block_no long, payload binary")
    assert sorted(tuple(r) for r in separator_scan.scan(cut, 50256).collect()) == [(-1, 0, 0, 2, True), (-1, 1, 2, 1, False)]


def test_plan_takes_sums_of_two_and_three():
    assert packing.plan({1000: 2, 500: 2, 548: 2}) == [((1000, 548, 500), 2)]
    assert packing.plan({1048: 3, 400: 3, 300: 6}) == [((1048, 400, 300, 300), 3)]
    assert packing.plan({1024: 5}) in ([((1024, 1024), 2), ((1024,), 1)], [((1024,), 1), ((1024, 1024), 2)])
    assert packing.plan({}) == []


def test_packing_of_odd_rows(spark):
    got = packing.pack(odd(spark), WORD, capacity=64).collect()
    check_packing(ODD, got, 64)
    assert packing.pack(odd(spark).limit(0), WORD).count() == 0


def test_op7_on_the_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    bins, total = check_packing(rows, packing.op7_packing(spark, sf).collect(), 2048)
    assert bins <= -(-total // 2048) + 1


@settings(max_examples=100, deadline=None)
@given(st.dictionaries(st.integers(1, 32), st.integers(1, 50), max_size=20))
def test_plan_places_every_piece(counts):
    used: dict = {}
    for pattern, n in packing.plan(counts, 32):
        assert n > 0 and sum(pattern) <= 32
        for x in pattern:
            used[x] = used.get(x, 0) + n
    assert used == counts
