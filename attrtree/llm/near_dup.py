"""Near-duplicate documents by MinHash signatures and a multi-index Hamming join.

A document is the set of its distinct five-word shingles (64-bit hashes). Equal sets are one entry from the start.
`FUNCTIONS` minima form its signature. The signature is split into chunks of `CHUNK` symbols; two signatures that
differ in fewer than 2 * chunks symbols have, by the pigeonhole principle, a chunk with one error at most, so every chunk is
indexed once for each symbol left out, and such pairs share a key for certain. (At similarity 0.75 a quarter of the symbols
differ on average; that no chunk agrees up to one error then has a probability of 1e-7.)

No bucket is expanded into all its pairs. In a first round each bucket's most central entry (whose keys are the most
frequent) is compared with the others; what links to it is joined. In a second round only entries whose buckets still hold
several components are searched, between components: sets that similar must share one of their rarest shingles, so
what has too many shingles of its own pairs with nothing, and pairs of far signatures are left out. All links are
confirmed on the full sets of the whole texts.

Cases: null, empty and white texts have no shingles and link with nothing; with fewer than five words the whole sequence is
the one shingle; rows with a null doc_id keep their row with a null component and are kept; rows that repeat a doc_id each keep their row and are
judged by their own text; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .text import LOWER, joined, mix64, pieces, span_hashes, stored, to_bytes, words

SHINGLE = 5
FUNCTIONS, CHUNK = 48, 4
#: Signatures farther apart are not compared on full sets: at similarity 0.75 the distance is 11 on average, its deviation 3.
FAR = 27

_RNG = np.random.default_rng(20240229)
_ODD = _RNG.integers(0, 1 << 63, FUNCTIONS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_FLIP = _RNG.integers(0, 1 << 63, FUNCTIONS, dtype=np.uint64)


def shingle_sets(texts: list[bytes], size: int = SHINGLE) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    data, starts = joined(texts)
    data = LOWER[data]
    begin, end = words(data)
    hashes = span_hashes(data, begin, end)
    edge = np.searchsorted(begin, starts)
    step = np.uint64(0x9FB21C651E98DF25)
    rolled = np.zeros(max(0, len(hashes) - size + 1), dtype=np.uint64)
    for k in range(size):
        rolled = rolled * step + hashes[k : k + len(rolled)]
    rolled = mix64(rolled)
    out = []
    for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
        if b - a >= size:
            out.append(np.unique(rolled[a : b - size + 1]))
        elif b > a:
            short = np.uint64(b - a)
            for h in hashes[a:b]:
                short = np.uint64((int(short) * int(step) + int(h)) & 0xFFFFFFFFFFFFFFFF)
            out.append(mix64(np.array([short ^ np.uint64(0x5A5A5A5A)])))
        else:
            out.append(hashes[:0])
    return out


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """Minima of the sets (none of them empty), a row each."""
    if not sets:
        return np.zeros((0, FUNCTIONS), dtype=np.uint64)
    out = np.empty((len(sets), FUNCTIONS), dtype=np.uint64)
    lengths = np.array([len(s) for s in sets])
    at = 0
    while at < len(sets):  # in portions that stay in the cache
        to = at + max(1, int(np.searchsorted(np.cumsum(lengths[at:]), 1 << 15)))
        flat = np.concatenate(sets[at:to])
        edge = np.concatenate([[0], np.cumsum(lengths[at:to])[:-1]])
        for j in range(FUNCTIONS):
            out[at:to, j] = np.minimum.reduceat((flat ^ _FLIP[j]) * _ODD[j], edge)
        at = to
    return out


def sketches(minima: np.ndarray) -> list[np.ndarray]:
    """Four bits of each symbol, sixteen symbols in a signed 64-bit integer."""
    four = mix64(minima) >> np.uint64(60)
    shift = (np.arange(16, dtype=np.uint64) * np.uint64(4))[None, :]
    return [(four[:, a : a + 16] << shift).sum(axis=1, dtype=np.uint64).view(np.int64) for a in range(0, FUNCTIONS, 16)]


def chunk_keys(minima: np.ndarray) -> np.ndarray:
    """(rows, chunks * CHUNK) keys: of each chunk once for each symbol left out."""
    out = []
    for c in range(FUNCTIONS // CHUNK):
        for left_out in range(CHUNK):
            key = np.full(len(minima), c * CHUNK + left_out + 1, dtype=np.uint64)
            for j in range(CHUNK):
                if j != left_out:
                    key = mix64(key * np.uint64(0x9E3779B97F4A7C15) + minima[:, c * CHUNK + j])
            out.append(key.view(np.int64))
    return np.stack(out, axis=1) if len(minima) else np.zeros((0, FUNCTIONS), dtype=np.int64)


def _signed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    def run(batches):
        for batch in pieces(batches):
            sets = shingle_sets([to_bytes(t) for t in batch.column("text").to_pylist()])
            n = np.array([len(s) for s in sets])
            full = np.flatnonzero(n)
            minima = np.zeros((len(sets), FUNCTIONS), dtype=np.uint64)
            minima[full] = signatures([sets[i] for i in full])
            one, two = np.zeros(len(sets), dtype=np.uint64), np.zeros(len(sets), dtype=np.uint64)
            for i in full:
                one[i], two[i] = np.add.reduce(sets[i]), np.add.reduce(mix64(sets[i]))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n.astype(np.int64)), pa.array(mix64(one).view(np.int64)), pa.array(two.view(np.int64)), *(pa.array(x) for x in sketches(minima)), pa.array([m.tobytes() for m in minima], pa.binary())],
                ["doc_id", "n_shingles", "one", "two", "s0", "s1", "s2", "minima"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_shingles long, one long, two long, s0 long, s1 long, s2 long, minima binary")


def _keys(entries: DataFrame) -> DataFrame:
    """(key, rep) for each entry, FUNCTIONS of them."""

    def run(batches):
        for batch in batches:
            minima = np.frombuffer(b"".join(batch.column("minima").to_pylist()), dtype=np.uint64).reshape(-1, FUNCTIONS)
            keys = chunk_keys(minima)
            yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1)), pa.array(np.repeat(batch.column("rep").to_numpy(), keys.shape[1]))], ["key", "rep"])

    return entries.select("rep", "minima").mapInArrow(run, "key long, rep long")


def distance(a: str, b: str):
    """Number of symbols in which two sketches differ."""
    total = F.lit(0)
    for k in range(3):
        x = F.col(f"{a}.s{k}").bitwiseXOR(F.col(f"{b}.s{k}"))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2)).bitwiseAND(F.lit(0x1111111111111111))
        total = total + F.bit_count(x)
    return total


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, by alternating large and small stars; edges (a, b) are not null."""
    pairs = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "stars")
    state = None
    while True:
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = stored(large, "stars")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        pairs = stored(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "stars")
        now = tuple(pairs.agg(F.count("*"), F.coalesce(F.bit_xor(F.xxhash64("u", "v")), F.lit(0)), F.coalesce(F.sum(F.pmod(F.xxhash64("v", "u"), F.lit(1 << 31))), F.lit(0))).first())
        if now == state:
            return pairs.select(F.col("u").alias("node"), F.col("v").alias("component"))
        state = now


def _confirmed(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Of the pairs (a, b), those whose whole texts' shingle sets are that similar; texts: (rep, text)."""

    def run(batches):
        name, own = None, None
        for batch in pieces(batches, 2 << 20, "text_b"):
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            others = shingle_sets([to_bytes(t) for t in batch.column("text_b").to_pylist()])
            keep = []
            for i, (x, other) in enumerate(zip(a, others, strict=True)):
                if x != name:
                    name, own = x, shingle_sets([to_bytes(batch.column("text_a")[i].as_py())])[0]
                shared = len(own) + len(other) - len(np.union1d(own, other))
                if 100 * shared >= percent * (len(own) + len(other) - shared):
                    keep.append(i)
            yield pa.RecordBatch.from_arrays([pa.array([a[i] for i in keep], pa.int64()), pa.array([b[i] for i in keep], pa.int64())], ["a", "b"])

    first = pairs.join(texts.select(F.col("rep").alias("a"), F.col("text").alias("text_a")), "a")
    return first.join(texts.select(F.col("rep").alias("b"), F.col("text").alias("text_b")), "b").select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long")


def _prefix_pairs(reps: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different components, among them all that can be that similar; reps: (rep, component), texts: (rep, text).

    Two sets so similar share one of the rarest shingles of each: of n shingles, all but the `percent` of them that the other must hold, and one
    more. Shingles that no other set has come first in that order and pair with nothing. From the first shingle in common on, both must hold as many
    as such sets share.
    """

    def run(batches):
        for batch in pieces(batches, 1 << 20):
            sets = shingle_sets([to_bytes(t) for t in batch.column("text").to_pylist()])
            n = np.array([len(x) for x in sets])
            rep, component = (np.repeat(batch.column(c).to_numpy(), n) for c in ("rep", "component"))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(sets).view(np.int64)), pa.array(rep), pa.array(component), pa.array(np.repeat(n, n).astype(np.int64))], ["shingle", "rep", "component", "size"])

    rows = reps.join(texts, "rep").mapInArrow(run, "shingle long, rep long, component long, size long")
    rows = stored(rows, "open-shingles", compression="zstd")
    common = rows.groupBy("shingle").agg(F.count("*").alias("sets")).where("sets > 1")
    shared = rows.join(common, "shingle")
    turn = F.row_number().over(W.partitionBy("rep").orderBy("sets", "shingle"))
    held = F.count("*").over(W.partitionBy("rep"))
    needed = F.floor((F.col("size") * percent + 99) / 100)
    prefix = shared.withColumn("turn", turn).withColumn("held", held).where(F.col("turn") <= F.col("held") - needed + 1).select("shingle", "rep", "component", "size", (F.col("held") - F.col("turn") + 1).alias("rest"))
    one, two = prefix.alias("one"), prefix.alias("two")
    # what the two can still share from their first common shingle on
    alike = (100 + percent) * F.least("one.rest", "two.rest") >= percent * (F.col("one.size") + F.col("two.size"))
    return (
        one.join(two, (F.col("one.shingle") == F.col("two.shingle")) & (F.col("one.rep") < F.col("two.rep")) & (F.col("one.component") != F.col("two.component")) & alike)
        .select(F.col("one.rep").alias("a"), F.col("two.rep").alias("b"))
        .distinct()
    )


def near_duplicates(docs: DataFrame, percent: int = 75, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, n_shingles, component_id, kept."""
    signed = stored(_signed(docs, id_col, text_col), "signatures")
    entries = stored(
        signed.where("n_shingles > 0 and doc_id is not null").groupBy("one", "two", "n_shingles").agg(F.min("doc_id").alias("rep"), F.first("minima").alias("minima"), *(F.first(f"s{k}").alias(f"s{k}") for k in range(3))),
        "entries",
    )
    keys = _keys(entries)
    buckets = keys.groupBy("key").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("rep")).alias("x")).where("n > 1")
    # members of buckets with company; of buckets with the same members one is enough
    several = buckets.groupBy("n", "x").agg(F.min("key").alias("key"), F.count("*").alias("times"))
    members = stored(keys.join(several.select("key", "n", "times"), "key"), "members")
    central = members.groupBy("rep").agg(F.sum(F.col("n") * F.col("times")).alias("weight"))
    texts = stored(
        docs.select(F.col(id_col).cast("long").alias("rep"), F.col(text_col).alias("text")).join(central.select("rep").hint("merge"), "rep", "left_semi"),  # the same plan at every size
        "candidate-texts",
    )
    sketch = entries.select("rep", "s0", "s1", "s2")

    def close(pairs: DataFrame) -> DataFrame:
        one, two = sketch.alias("one"), sketch.alias("two")
        return pairs.join(one, F.col("a") == F.col("one.rep")).join(two, F.col("b") == F.col("two.rep")).where(distance("one", "two") <= FAR).select("a", "b")

    weighted = stored(members.join(central, "rep").select("key", "rep", "n", "weight"), "weighted-members")
    leaders = weighted.groupBy("key").agg(F.max_by("rep", F.struct("weight", -F.col("rep"))).alias("lead"))
    stars = weighted.join(leaders, "key").where("rep <> lead").select(F.col("lead").alias("a"), F.col("rep").alias("b")).distinct()
    links = stored(_confirmed(close(stars), texts, percent), "links")

    joined_so_far = components(links)
    known = weighted.select("key", "rep", "n").join(joined_so_far.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    mixed = known.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("key")
    open_reps = known.join(mixed, "key").select("rep", "component").distinct()
    cross = close(_prefix_pairs(open_reps, texts, percent))
    cross = cross.join(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti")
    more = stored(_confirmed(cross, texts, percent), "links")
    groups = components(joined_so_far.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))

    of_set = entries.select("one", "two", F.col("n_shingles").alias("size"), "rep")
    own = signed.select("doc_id", "n_shingles", "one", "two")
    found = own.join(of_set, (own.one == of_set.one) & (own.two == of_set.two) & (own.n_shingles == of_set.size) & (own.n_shingles > 0) & own.doc_id.isNotNull(), "left").select("doc_id", "n_shingles", "rep")
    found = found.join(groups.select(F.col("node").alias("rep"), "component"), "rep", "left")
    return found.select("doc_id", "n_shingles", F.coalesce("component", "rep", "doc_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
