"""Quality scores by supervised subword embeddings.

A document's features are its words and its character 3-, 4- and 5-grams (bytes, with case), hashed to `BUCKETS` rows of an embedding,
and one that stands for every word that repeats the word before it.
The document vector is the mean of its features' rows; a softmax over the two labels stands on it. Rows and softmax are
learned together by stochastic gradient descent in numpy on the driver, and the logits calibrated, on at most `MAX_DOCS` labelled documents (those with
the smallest hash of their id) with whole texts, of at most `MAX_BYTES` bytes in all.

To score, the two sides of the softmax are folded into the rows, so that a feature is one fixed-point number and a document the mean of its
features' numbers: sums of integers, the same however rows are batched.

Cases: null and empty texts have no features and get the score of the bias; a null doc_id keeps its row (held_out null); rows
with equal doc_id each get their own score; labels that are null, or without a text, are not learned; without labels
of both kinds every score is the share of label 1 (0.5 with no labels); an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import joined, span_hashes, to_bytes, words

BUCKETS = 1 << 17  # `Documents` tells buckets by 16 bits and a half
DIMENSION = 8
GRAMS = (3, 4, 5)
MAX_DOCS = 8_000
MAX_BYTES = 48 << 20
EPOCHS = 6
RATE = 40.0
THRESHOLD = 0.7
SCALE = 1 << 20

_PRIME = 0x9E3779B1


def held_out(doc_id) -> F.Column:
    """crc32 of the id as text, modulo 4, is 2."""
    return F.pmod(F.crc32(F.col(doc_id).cast("long").cast("string").cast("binary")), F.lit(4)) == 2


def features(texts: list[bytes]) -> list[tuple[np.ndarray, np.ndarray]]:
    """(buckets, edges) for each kind of feature: those of text i are buckets[edges[i]:edges[i + 1]], with some between texts left out."""
    data, starts = joined(texts)
    out = []
    begin, end = words(data)
    edge = np.searchsorted(begin, starts)
    buckets = (span_hashes(data, begin, end) & np.uint64(BUCKETS - 1)).astype(np.int64)
    out.append((buckets, np.stack([edge[:-1], edge[1:]])))
    again = np.flatnonzero(np.concatenate([[False], buckets[1:] == buckets[:-1]]))
    again = again[~np.isin(again, edge)]
    edge = np.searchsorted(again, edge)
    out.append((np.zeros(len(again), dtype=np.int64), np.stack([edge[:-1], edge[1:]])))
    rolled = data.astype(np.uint32) + np.uint32(1)
    byte = rolled
    for n in range(2, max(GRAMS) + 1):
        rolled = rolled[:-1] * np.uint32(_PRIME) + byte[n - 1 :]
        if n in GRAMS:
            h = rolled ^ np.uint32(n * 0x85EBCA6B & 0xFFFFFFFF)
            h = (h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
            buckets = ((h ^ (h >> np.uint32(12))) & np.uint32(BUCKETS - 1)).astype(np.int64)
            low = starts[:-1]
            high = np.maximum(low, starts[1:] - 1 - n + 1)  # without the gap behind the text
            out.append((buckets, np.minimum(np.stack([low, high]), len(buckets))))
    return out


class Model:
    """Folded rows (fixed point) and the bias."""

    def __init__(self, rows: np.ndarray, bias: float):
        self.rows, self.bias = rows, bias

    def scores(self, texts: list[bytes]) -> np.ndarray:
        total, count = np.zeros(len(texts), dtype=np.int64), np.zeros(len(texts), dtype=np.int64)
        for buckets, (low, high) in features(texts):
            summed = np.concatenate([[0], np.cumsum(self.rows[buckets], dtype=np.int64)])
            total += summed[high] - summed[low]
            count += high - low
        return 1 / (1 + np.exp(-(self.bias + total / SCALE / np.maximum(count, 1))))


class Documents:
    """(buckets, shares) of the distinct features of each text, as many times as asked for, in three bytes a feature.

    The buckets of a document ascend, so their lower 16 bits and the number of those below 65,536 tell them all; counts above 255 stand apart.
    The driver holds these for all documents at once. The arrays have room for every feature there can be: only what is written takes memory,
    and it goes back at the end.
    """

    def __init__(self, texts: list[bytes]):
        room = sum(min(BUCKETS, 4 * len(t) + 2) for t in texts)
        self.low, self.times = np.empty(room, dtype=np.uint16), np.empty(room, dtype=np.uint8)
        self.edges, self.below, self.total = np.zeros(len(texts) + 1, dtype=np.int64), np.zeros(len(texts), dtype=np.int64), np.zeros(len(texts), dtype=np.int64)
        self.often: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for i, text in enumerate(texts):
            flat = np.concatenate([b[low[0] : high[0]] for b, (low, high) in features([text])])
            own, times = np.unique(flat, return_counts=True)
            a, b = self.edges[i], self.edges[i] + len(own)
            self.low[a:b], self.times[a:b] = own & 0xFFFF, np.minimum(times, 255)
            self.edges[i + 1], self.below[i], self.total[i] = b, np.searchsorted(own, 1 << 16), len(flat)
            often = np.flatnonzero(times > 255)
            if len(often):
                self.often[i] = often.astype(np.int32), times[often]

    def __len__(self) -> int:
        return len(self.total)

    def __getitem__(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.edges[i], self.edges[i + 1]
        own, times = self.low[a:b].astype(np.int32), self.times[a:b].astype(np.int64)
        own[self.below[i] :] += 1 << 16
        if i in self.often:
            at, n = self.often[i]
            times[at] = n
        return own, (times / max(1, self.total[i])).astype(np.float32)


def calibrated(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Logistic regression by Newton steps, with a small ridge."""
    w = np.zeros(x.shape[1])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(len(w)), x.T @ (y - p) - 0.1 * w)
        w = w + np.clip(step, -2, 2)
    return w


def train(texts: list[bytes], labels: list[int], seed: int = 7) -> Model:
    """Stochastic gradient descent over the documents; the rows of a document's features move together."""
    y = np.asarray(labels, dtype=np.float64)
    share = (y.sum() + 0.5) / (len(y) + 1) if len(y) else 0.5
    bias = float(np.log(share / (1 - share)))
    if not len(y) or y.min() == y.max():
        return Model(np.zeros(BUCKETS, dtype=np.int32), bias)
    documents = Documents(texts)
    rng = np.random.default_rng(seed)
    rows = rng.normal(0, 0.05, (BUCKETS, DIMENSION)).astype(np.float32)
    softmax = rng.normal(0, 0.5, (DIMENSION, 2)).astype(np.float32)
    offset = np.array([0.0, bias], dtype=np.float32)
    steps, done = EPOCHS * len(documents), 0
    for _ in range(EPOCHS):
        for i in rng.permutation(len(documents)):
            own, weight = documents[i]
            rate = RATE * (1 - done / steps)
            done += 1
            if not len(own):
                continue
            hidden = weight @ rows[own]
            z = hidden @ softmax + offset
            z = np.exp(z - z.max())
            error = z / z.sum()
            error[int(y[i])] -= 1
            back = softmax @ error
            softmax -= np.float32(0.01 * rate / RATE * 10) * np.outer(hidden, error)
            offset -= np.float32(0.01 * rate / RATE) * error
            rows[own] -= (np.float32(rate) * weight)[:, None] * back[None, :]
    folded, bias = rows @ (softmax[:, 1] - softmax[:, 0]), float(offset[1] - offset[0])
    own = np.array([weight @ folded[own] + bias if len(own) else bias for own, weight in map(documents.__getitem__, range(len(documents)))], dtype=np.float64)
    shift, slope = calibrated(np.stack([np.ones(len(own)), own], axis=1), y)
    folded, bias = folded * slope, bias * slope + shift
    return Model(np.clip(np.rint(folded.astype(np.float64) * SCALE), -(1 << 31) + 1, (1 << 31) - 1).astype(np.int32), bias)


def sample(docs: DataFrame, labels: DataFrame, label: str, max_docs: int = MAX_DOCS, max_bytes: int = MAX_BYTES) -> tuple[list[bytes], list[int]]:
    """Texts and labels to learn from: at most so many documents that aren't held out, by the hash of their id, and at most so many bytes."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).where(F.col("label").isNotNull() & ~held_out("doc_id"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(max_docs)
    return collected(docs, chosen, max_bytes)


def collected(docs: DataFrame, chosen: DataFrame, max_bytes: int) -> tuple[list[bytes], list[int]]:
    """Texts and labels of the chosen documents (doc_id, label), by the crc32 of their id, up to max_bytes; the sizes are looked at before any text comes to the driver."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("text is not null").join(F.broadcast(chosen), "doc_id")
    keys, size = {}, 0
    for _, doc_id, label, n in sorted((zlib.crc32(str(r.doc_id).encode()), r.doc_id, r.label, r.n) for r in rows.select("doc_id", "label", F.octet_length("text").alias("n")).collect()):
        size += n
        if size > max_bytes and keys:
            break
        keys[doc_id, label] = max(n, keys.get((doc_id, label), 0))
    if not keys:
        return [], []
    kept = docs.sparkSession.createDataFrame([(*k, n) for k, n in keys.items()], "doc_id long, label int, most int")
    found = rows.join(F.broadcast(kept), ["doc_id", "label"]).where(F.octet_length("text") <= F.col("most")).select("doc_id", "label", "text").collect()
    own = sorted((zlib.crc32(str(r.doc_id).encode()), r.doc_id, r.label, r.text) for r in found)
    return [to_bytes(r[3]) for r in own], [int(r[2]) for r in own]


def scored(docs: DataFrame, model: Model, text_col: str = "text", name: str = "score") -> DataFrame:
    """The documents with a score column."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # BUCKETS numbers

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        data = [to_bytes(t) for t in texts]
        part = np.cumsum([len(x) for x in data]) // (1 << 20)
        out = np.zeros(len(data))
        for k in np.unique(part):
            own = np.flatnonzero(part == k)
            out[own] = shared.value.scores([data[i] for i in own])
        return pd.Series(out, index=texts.index)

    return docs.withColumn(name, score(F.col(f"`{text_col}`")))


def op10_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = train(*sample(docs, labels, "quality"))
    rows = scored(docs.select("doc_id", "text"), model)
    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), held_out("doc_id").alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
