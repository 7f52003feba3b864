"""Removal of repeated passages: every byte under a string of `MIN_BYTES` bytes that also starts elsewhere in the corpus.

The suffixes are dealt so that equal windows of MIN_BYTES bytes meet: a window's key is the smallest hash among its
`GRAM`-byte grams, which its bytes alone decide. Runs of window starts with one key form a context. Contexts whose
key occurs once in the corpus, by a gram that occurs once, hold nothing repeated; equal contexts are one with a weight. The
contexts of a key (those of many keys together, about `WORK` bytes) get a suffix order and its Burrows-Wheeler transform. Starting with
the interval of all suffixes, backward extension in breadth-first order sets the common prefixes of neighbouring suffixes by
increasing length and stops at MIN_BYTES; what is still unset then is longer. Suffixes between two set places share
their window, and it is repeated where their weights add up to two or more.

A key with more than `BATCH` bytes of different contexts is dealt again. The place of the key's first gram in a window is decided by the window's bytes
too, and so are the bytes that all windows with a place in some range have in common: key, range and common bytes are the new key of the
run of windows inside the range. The ranges narrow by four at a time, down to one place, where all windows of a key are equal and one
context with a weight. Runs whose new key occurs once are gone at once, equal ones are one again, so that every window goes through the search above in
some part of bounded size and a group costs rows in proportion to its size. Nothing is gathered per document but its own runs.

Cases: null and empty texts have no bytes; texts shorter than MIN_BYTES lose nothing; equal rows repeat one another, with
equal or null doc_id too; an empty table gives an empty result; other columns are not read by `repeated_bytes` and stay in
`without_repeats`. There, a character that loses some of its bytes goes as a whole.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import mix64, pieces, span_hashes, stored, to_bytes

MIN_BYTES = 200
GRAM = 32
BATCH = 1 << 20
WORK = 1 << 18
LONGEST_RUN = 4096


# ---- contexts ----------------------------------------------------------------------------------------


def _sliding(what, values: np.ndarray, across: int) -> np.ndarray:
    """Minimum or maximum of each `across` neighbours, by doubling."""
    wide = 1
    while 2 * wide <= across:
        values = what(values[:-wide], values[wide:])
        wide *= 2
    return what(values[: len(values) - (across - wide)], values[across - wide :]) if wide < across else values


def _gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    h, step = data.astype(np.uint64) + np.uint64(1), 1
    while step < gram:
        h = h[:-step] * np.uint64(pow(0x9E3779B97F4A7C15, step, 1 << 64)) + h[step:]
        step *= 2
    return mix64(h)


def contexts_of(texts: list[bytes], length: int = MIN_BYTES, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(text, start, starts, key, hash, single) of each run of windows with one key; gram is a power of two.

    single: the gram with that key occurs once in the run, so that its windows differ.
    """
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
    begin = np.concatenate([[0], np.cumsum(sizes)])
    n = len(data)
    if n < length:
        none = np.zeros(0, dtype=np.int64)
        return none, none, none, none, none, none.astype(bool)
    h, across = _gram_hashes(data, gram), length - gram + 1
    low = _sliding(np.minimum, h, across)
    beyond = np.zeros(across - 1, dtype=np.uint64)
    smallest = np.flatnonzero(h == _sliding(np.maximum, np.concatenate([beyond, low, beyond]), across))
    at = np.flatnonzero(np.arange(n - length + 1) + length <= np.repeat(begin[1:], sizes)[: n - length + 1])
    if not len(at):
        none = np.zeros(0, dtype=np.int64)
        return none, none, none, none, none, none.astype(bool)
    own = low[at]
    first = np.flatnonzero(np.concatenate([[True], (own[1:] != own[:-1]) | (at[1:] != at[:-1] + 1)]))
    count = np.diff(np.append(first, len(at)))
    a, b = np.searchsorted(smallest, at[first]), np.searchsorted(smallest, at[first] + count + across - 1)
    run = np.repeat(np.arange(len(first)), b - a)
    grams = smallest[np.arange(len(run)) + np.repeat(a - (np.cumsum(b - a) - (b - a)), b - a)]
    single = np.bincount(run, weights=h[grams] == own[first][run], minlength=len(first)) == 1
    parts = -(-count // LONGEST_RUN)
    part = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
    start = np.repeat(at[first], parts) + part * LONGEST_RUN
    count = np.minimum(np.repeat(count, parts) - part * LONGEST_RUN, LONGEST_RUN)
    text = np.searchsorted(begin, start, side="right") - 1
    hashes = span_hashes(data, start, start + count + length - 1)
    return text, start - begin[text], count, np.repeat(own[first], parts).view(np.int64), hashes.view(np.int64), np.repeat(single, parts)


def finer_contexts(contexts: list[bytes], starts: np.ndarray, grams: np.ndarray, width: int, length: int = MIN_BYTES, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(context, start, starts, key, hash) of the runs of windows whose first gram with the context's hash has its place in one range of that width."""
    data = np.frombuffer(b"".join(contexts), dtype=np.uint8)
    sizes = np.fromiter(map(len, contexts), dtype=np.int64, count=len(contexts))
    begin = np.cumsum(sizes) - sizes
    h = _gram_hashes(data, gram)
    places = np.flatnonzero(h == np.repeat(grams, sizes)[: len(h)])
    own = np.repeat(np.arange(len(contexts)), starts)
    at = np.arange(len(own)) + np.repeat(begin - (np.cumsum(starts) - starts), starts)
    first = places[np.searchsorted(places, at)]  # inside the window, as its smallest gram
    part = (first - at) // width
    edge = np.flatnonzero(np.concatenate([[True], (own[1:] != own[:-1]) | (first[1:] != first[:-1]) | (part[1:] != part[:-1])]))
    count = np.diff(np.append(edge, len(at)))
    own, at, first, part = own[edge], at[edge], first[edge], part[edge]
    low, high = part * width, np.minimum((part + 1) * width, length - gram + 1) - 1
    common = span_hashes(data, first - low, first - high + length)
    key = mix64(common + mix64(grams[own] + mix64(np.uint64(width << 32) + part.astype(np.uint64))))
    return own, at - begin[own], count, key.view(np.int64), span_hashes(data, at, at + count + length - 1).view(np.int64)


# ---- Burrows-Wheeler transform -----------------------------------------------------------------------


def suffix_order(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes ordered by their first `depth` symbols at least (symbols below 512), by prefix doubling."""
    n = len(symbols)
    padded = np.concatenate([symbols.astype(np.uint64), np.zeros(7, dtype=np.uint64)])
    key = np.zeros(n, dtype=np.uint64)
    for j in range(7):
        key = (key << np.uint64(9)) | padded[j : j + n]
    width = 7
    while True:
        order = np.argsort(key)
        ranked = key[order]
        new = np.concatenate([[False], ranked[1:] != ranked[:-1]])
        level = np.cumsum(new)
        if width >= depth or level[-1] == n - 1:
            return order
        rank = np.empty(n, dtype=np.uint64)
        rank[order] = level
        key = rank << np.uint64(32)
        if width < n:
            key[:-width] |= rank[width:] + np.uint64(1)
        width *= 2


def shared_prefixes(symbols: np.ndarray, length: int = MIN_BYTES) -> tuple[np.ndarray, np.ndarray]:
    """The suffix order, and for each place in it whether that suffix shares fewer than `length` symbols with the one before.

    Symbol 0 ends a string and never belongs to a prefix.
    """
    n = len(symbols)
    order = suffix_order(symbols, length)
    before = symbols[order - 1]
    before[order == 0] = 0
    turn = np.argsort(before, kind="stable")
    head = before[turn]
    to = np.empty(n, dtype=np.int32)
    to[turn] = np.arange(n, dtype=np.int32)
    owner, taken = np.zeros(n, dtype=np.int32), np.zeros(n, dtype=bool)
    known = np.zeros(n + 1, dtype=bool)
    known[[0, n]] = True
    low, high = np.array([0]), np.array([n])
    for level in range(length):
        if not len(low):
            break
        size = high - low
        at = np.arange(size.sum()) + np.repeat(low - (np.cumsum(size) - size), size)
        own = np.repeat(np.arange(len(low), dtype=np.int32), size)
        if level:
            real = before[at] > 0
            at, own = at[real], own[real]
        goal = to[at]
        if not len(goal):
            break
        if len(goal) > n // 64:  # many places: mark them, the marks are in order
            owner[goal], taken[goal] = own, True
            goal = np.flatnonzero(taken)
            own = owner[goal]
            taken[goal] = False
        else:
            by = np.argsort(goal)
            goal, own = goal[by], own[by]
        cut = np.flatnonzero((goal[1:] != goal[:-1] + 1) | (own[1:] != own[:-1]) | (head[goal[1:]] != head[goal[:-1]]))
        low, high = goal[np.concatenate([[0], cut + 1])], goal[np.append(cut, len(goal) - 1)] + 1
        new = ~known[high]
        if not level:  # the strings' ends have their own interval
            known[high] = True
            low, high = low[head[low] > 0], high[head[low] > 0]
            continue
        low, high = low[new], high[new]
        known[high] = True
    return order, known[:n]


def window_classes(contexts: list[bytes], starts: np.ndarray, length: int = MIN_BYTES) -> tuple[np.ndarray, np.ndarray]:
    """For the first starts[i] windows of each context, one after another: their place in the text, and a number that equal windows share."""
    symbols = np.zeros(sum(map(len, contexts)) + len(contexts), dtype=np.uint16)
    sizes = np.fromiter(map(len, contexts), dtype=np.int64, count=len(contexts))
    begin = np.cumsum(sizes + 1) - sizes - 1
    inside = np.arange(sizes.sum()) + np.repeat(np.arange(len(contexts)), sizes)
    symbols[inside] = np.frombuffer(b"".join(contexts), dtype=np.uint8).astype(np.uint16) + 1
    order, edge = shared_prefixes(symbols, length)
    number = np.empty(len(symbols), dtype=np.int64)
    number[order] = np.cumsum(edge)
    at = np.arange(starts.sum()) + np.repeat(begin - (np.cumsum(starts) - starts), starts)
    return at, number[at]


# ---- corpus ------------------------------------------------------------------------------------------


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.withColumn("row", F.xxhash64("doc_id", "text"))


def _contexts(keyed: DataFrame, length: int) -> DataFrame:
    def run(batches):
        for batch in pieces(batches, 1 << 20):
            text, start, starts, key, content, single = contexts_of([to_bytes(t) for t in batch.column("text").to_pylist()], length)
            row = batch.column("row").to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(row[text]), batch.column("doc_id").take(pa.array(text)), pa.array(start), pa.array(starts.astype(np.int32)), pa.array(key), pa.array(content), pa.array(single)], ["row", "doc_id", "start", "starts", "key", "content", "single"])

    return keyed.select("row", "doc_id", "text").mapInArrow(run, "row long, doc_id long, start long, starts int, key long, content long, single boolean")


def _cut(contexts: DataFrame, keyed: DataFrame, length: int) -> DataFrame:
    """The contexts (key, content, starts, weight, heavy, and a place `at` where they stand) with their bytes."""
    item = F.struct("key", "content", "weight", "starts", "heavy", F.col("at.start").alias("start"))
    items = contexts.groupBy(F.col("at.row").alias("row"), F.col("at.doc_id").alias("doc_id")).agg(F.collect_list(item).alias("items"))
    one, two = keyed.alias("one"), items.alias("two")
    wanted = one.join(two, (F.col("one.row") == F.col("two.row")) & F.col("one.doc_id").eqNullSafe(F.col("two.doc_id"))).select("text", "items")

    def run(batches):
        for batch in pieces(batches, 1 << 20):
            out = []
            for text, own in zip(batch.column("text").to_pylist(), batch.column("items").to_pylist(), strict=True):
                data = to_bytes(text)
                for x in own:
                    out.append((x["key"], x["content"], x["weight"], x["starts"], x["heavy"], data[x["start"] : x["start"] + x["starts"] + length - 1]))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.bool_(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["key", "content", "weight", "starts", "heavy", "bytes"])

    # a repeated row stands there more than once; its contexts are needed once
    return wanted.mapInArrow(run, "key long, content long, weight long, starts int, heavy boolean, bytes binary")


def _searched(contexts: DataFrame, length: int) -> DataFrame:
    """(key, content, low, high) Runs of repeated windows: first and last byte in the context."""

    def search(rows):
        key, content, weight, starts = (np.array([r[k] for r in rows]) for k in range(4))
        _, number = window_classes([r[4] for r in rows], starts, length)
        own = np.repeat(np.arange(len(rows)), starts)
        place = np.arange(len(own)) - np.repeat(np.cumsum(starts) - starts, starts)
        again = np.bincount(number, weights=weight[own])[number] >= 2
        along = np.concatenate([[False], again[1:] & again[:-1] & (own[1:] == own[:-1])])
        first = np.flatnonzero(again & ~along)
        last = np.flatnonzero(again & ~np.append(along[1:], False))
        columns = [key[own[first]], content[own[first]], place[first], place[last] + length]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["key", "content", "low", "high"])

    def run(batches):
        held, size, last = [], 0, None
        for batch in pieces(batches, BATCH, "bytes"):
            for r in zip(*(batch.column(c).to_pylist() for c in ("key", "content", "weight", "starts", "bytes")), strict=True):
                if size >= WORK and r[0] != last:
                    yield search(held)
                    held, size = [], 0
                if held and r[:2] == held[-1][:2]:  # a repeated row's
                    continue
                held.append(r)
                size += len(r[4])
                last = r[0]
        if held:
            yield search(held)

    parts = int(contexts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return contexts.repartition(parts, "key").sortWithinPartitions("key", "content").mapInArrow(run, "key long, content long, low long, high long")


def _finer(contexts: DataFrame, width: int, length: int) -> DataFrame:
    def run(batches):
        for batch in pieces(batches, 1 << 20, "bytes"):
            starts, grams = batch.column("starts").to_numpy().astype(np.int64), batch.column("gram").to_numpy().view(np.uint64)
            own, low, count, key, content = finer_contexts(batch.column("bytes").to_pylist(), starts, grams, width, length)
            up = [batch.column(c).take(pa.array(own)) for c in ("key", "content", "gram", "weight")]
            yield pa.RecordBatch.from_arrays([*up, pa.array(low), pa.array(count.astype(np.int32)), pa.array(key), pa.array(content)], ["key", "content", "gram", "weight", "low", "starts", "finer_key", "finer_content"])

    return contexts.mapInArrow(run, "key long, content long, gram long, weight long, low long, starts int, finer_key long, finer_content long")


def _runs(light: DataFrame, heavy: DataFrame | None, widths: list[int], length: int) -> DataFrame:
    """Runs of repeated windows in contexts of light keys and, dealt again by ranges of the first width, of heavy ones (with their gram)."""
    runs = stored(_searched(light, length), "searched", compression="zstd")
    if heavy is None:
        return runs
    children = stored(_finer(heavy, widths[0], length), "finer-contexts", compression="zstd")
    alike = children.groupBy(F.col("finer_key").alias("key"), F.col("finer_content").alias("content"), "starts", "gram").agg(F.sum("weight").alias("weight"), F.min(F.struct("key", "content", "low")).alias("at"))
    alike = stored(alike, "distinct-finer", compression="zstd")
    keys = stored(alike.groupBy("key").agg(F.sum("weight").alias("n"), F.sum(F.col("starts") + length).alias("size")).where("n > 1").select("key", (F.col("size") > (BATCH if widths[1:] else 1 << 62)).alias("heavy")), "finer-keys")
    above = heavy.select(F.col("key").alias("_key"), F.col("content").alias("_content"), F.col("bytes").alias("_bytes"))
    own = F.substring(F.col("_bytes"), (F.col("at.low") + 1).cast("int"), F.col("starts") + length - 1).alias("bytes")
    bytes_of = alike.join(keys, "key").join(above, (F.col("at.key") == F.col("_key")) & (F.col("at.content") == F.col("_content"))).select("key", "content", "gram", "weight", "starts", "heavy", own)
    bytes_of = stored(bytes_of, "finer-bytes", compression="zstd")
    more = bytes_of.where("heavy") if not keys.where("heavy").isEmpty() else None
    inner = _runs(bytes_of.where("not heavy"), more, widths[1:], length).select(F.col("key").alias("finer_key"), F.col("content").alias("finer_content"), F.col("low").alias("first"), F.col("high").alias("last"))
    up = children.join(inner, ["finer_key", "finer_content"]).select("key", "content", (F.col("low") + F.col("first")).alias("low"), (F.col("low") + F.col("last")).alias("high"))
    return stored(runs.unionByName(up), "searched-finer", compression="zstd")


def repeated_spans(docs: DataFrame, length: int = MIN_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, doc_id, spans) with the byte ranges to remove, in any order, they may overlap; row is xxhash64 of doc_id and text."""
    keyed = _keyed(docs, id_col, text_col)
    found = stored(_contexts(keyed, length), "contexts", compression="zstd")
    twice = found.groupBy("key").agg(F.count("*").alias("n"), F.bool_and("single").alias("single")).where("n > 1 or not single").select("key")
    found = stored(found.drop("single").join(stored(twice, "shared-keys", compression="zstd"), "key"), "shared-contexts", compression="zstd")
    alike = found.groupBy("key", "content", "starts").agg(F.count("*").alias("weight"), F.min(F.struct("row", "doc_id", "start")).alias("at"))
    alike = stored(alike, "distinct-contexts", compression="zstd")
    large = stored(alike.groupBy("key").agg(F.sum(F.col("starts") + length).alias("size")).where(F.col("size") > BATCH).select("key"), "heavy-keys")
    if large.isEmpty():
        runs = _runs(_cut(alike.withColumn("heavy", F.lit(False)), keyed, length), None, [], length)
    else:
        places = length - GRAM + 1
        widths = [4**k for k in range(16, -1, -1) if 4**k < places]
        marked = alike.join(large.withColumn("heavy", F.lit(True)), "key", "left").withColumn("heavy", F.coalesce("heavy", F.lit(False)))
        both = stored(_cut(marked, keyed, length), "cut-contexts", compression="zstd")  # the texts are dealt once for light and heavy keys
        heavy = stored(both.where("heavy").dropDuplicates(["key", "content"]).withColumn("gram", F.col("key")), "heavy-contexts", compression="zstd")
        runs = _runs(both.where("not heavy"), heavy, widths, length)
    spans = found.join(runs, ["key", "content"]).select("row", "doc_id", (F.col("start") + F.col("low")).alias("low"), (F.col("start") + F.col("high")).alias("high"))
    return spans.groupBy("row", "doc_id").agg(F.collect_set(F.struct("low", "high")).alias("spans"))


def merged(spans: list[dict] | None) -> list[tuple[int, int]]:
    """Sorted ranges that neither overlap nor touch."""
    out: list[list[int]] = []
    for low, high in sorted((s["low"], s["high"]) for s in spans or ()):
        if out and low <= out[-1][1]:
            out[-1][1] = max(out[-1][1], high)
        else:
            out.append([low, high])
    return [tuple(x) for x in out]


def _beside(docs: DataFrame, spans: DataFrame) -> DataFrame:
    spans = spans.select(F.col("row").alias("_row"), F.col("doc_id").alias("_doc_id"), "spans")
    return docs.join(spans, (docs["row"] == spans["_row"]) & docs["doc_id"].eqNullSafe(spans["_doc_id"]), "left")


def repeated_bytes(docs: DataFrame, length: int = MIN_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    spans = stored(repeated_spans(docs, length, id_col, text_col), "spans")

    def run(batches):
        for batch in pieces(batches):
            out = []
            for doc_id, text, own in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "text", "spans")), strict=True):
                data, at, digest = to_bytes(text), 0, hashlib.sha256()
                ranges = merged(own)
                for low, high in ranges:
                    digest.update(data[at:low])
                    at = high
                digest.update(data[at:])
                out.append((doc_id, len(data), sum(b - a for a, b in ranges), len(ranges), digest.hexdigest()))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    both = _beside(_keyed(docs, id_col, text_col), spans).select("doc_id", "text", "spans")
    return both.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def kept_text(data: bytes, ranges: list[tuple[int, int]]) -> str:
    """The bytes outside the ranges; characters that are cut go whole."""
    at, out = 0, []
    for low, high in [*ranges, (len(data), len(data))]:
        out.append(data[at:low].decode("utf-8", "ignore"))
        at = high
    return "".join(out)


def without_repeats(docs: DataFrame, length: int = MIN_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents with their repeated bytes removed from the text; all columns stay."""
    spans = stored(repeated_spans(docs, length, id_col, text_col), "spans")
    names = docs.columns
    both = docs.select(F.struct(*(F.col(f"`{c}`") for c in names)).alias("whole"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).withColumn("row", F.xxhash64("doc_id", "text"))
    both = _beside(both, spans).select("whole", "text", "spans")

    @F.pandas_udf("string")
    def cut(texts, spans):
        return texts.combine(spans, lambda t, s: None if t is None else t if s is None or not len(s) else kept_text(to_bytes(t), merged(list(s))))

    text = F.when(F.col("spans").isNull(), F.col("text")).otherwise(cut("text", "spans"))
    return both.select(*((text if c == text_col else F.col(f"whole.`{c}`")).alias(c) for c in names))


def op3_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_bytes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
