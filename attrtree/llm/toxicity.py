"""Toxicity by compression distance.

Two zstandard dictionaries are trained, one on ordinary text and one on what sets toxic text apart: the words of toxic documents
that begin like few words of ordinary documents (`LEAST` toxic documents, `BAR` standard errors and `RATIO` times the share of
ordinary ones, for some beginning of `STARTS` bytes, so that stems with ever other endings count). The ordinary text is learned without words that hold such a
beginning. A window is compressed with the
ordinary dictionary behind a stretch of more ordinary text, and with the same dictionary behind the toxic one, so that the two
lengths differ by what toxic text explains of the window. A document is its windows of whole words, of `WINDOW` bytes
or little more, over its whole text, in lower case (A-Z). Its largest differences, summed over one and over two windows, how many
windows differ by `CLEAR` bytes or more and which share of all go through a logistic calibration that is fitted on documents which the dictionaries have not seen.

All is learned on the driver from at most `MAX_TOXIC` toxic and `MAX_ORDINARY` ordinary labelled documents (those with the smallest hash
of their id), with at most `MAX_BYTES` bytes of whole texts.

Cases: null, empty and white texts have no windows and differences of 0; a null doc_id keeps its row (held_out null); rows with equal
doc_id each get their own score; null labels are not learned; without labels of both kinds every score is the share of label 1
(0.5 with no labels); an empty table gives an empty result.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .quality_model import calibrated, collected, held_out
from .text import to_bytes

WINDOW = 120
LEVEL = 9
CLEAR = 4
ORDINARY_BYTES, TOXIC_BYTES = 110 << 10, 8 << 10
LEAST, BAR, RATIO = 3, 5, 4
STARTS = range(4, 11)
MAX_TOXIC, MAX_ORDINARY = 2_000, 6_000
MAX_BYTES = 40 << 20
THRESHOLD = 0.3

_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def windows(text: bytes) -> list[bytes]:
    """The text's words, lower case and a space around each, in runs of WINDOW bytes or little more."""
    out, held, size = [], [], 1
    for word in text.translate(_LOWER).split():
        held.append(word)
        size += len(word) + 1
        if size >= WINDOW:
            out.append(b" " + b" ".join(held) + b" ")
            held, size = [], 1
    if held:
        out.append(b" " + b" ".join(held) + b" ")
    return out


def _padded(text: bytes) -> set[bytes]:
    return {b" " + w + b" " for w in text.split()}


def telling_starts(toxic: list[bytes], ordinary: list[bytes]) -> set[bytes]:
    """Beginnings of words (with the space before) that are far more frequent in toxic documents."""
    own, here = [_padded(t) for t in toxic], {}
    for size in STARTS:  # what is rare stays so when it grows
        counts = Counter()
        for words in own:
            counts.update({w[:size] for w in words if len(w) >= size and (size == STARTS[0] or w[: size - 1] in here)})
        here |= {g: n for g, n in counts.items() if n >= LEAST}
    there = Counter()
    for t in ordinary:
        there.update({w[:size] for w in _padded(t) for size in STARTS if len(w) >= size and w[:size] in here})
    a, b = len(toxic), len(ordinary)
    good = set()
    for gram, n in here.items():
        m = there[gram]
        p = (n + m) / (a + b)
        if n * b > RATIO * m * a and (n / a - m / b) > BAR * np.sqrt(p * (1 - p) * (1 / a + 1 / b) + 1e-12):
            good.add(gram)
    return good


def telling_words(texts: list[bytes], good: set[bytes]) -> list[bytes]:
    """The words that begin so, each time they stand there."""
    return [w for t in texts for w in (b" " + x + b" " for x in t.split()) if any(w[:size] in good for size in STARTS)]


def without(texts: list[bytes], good: set[bytes]) -> list[bytes]:
    """The texts without words that begin so, or hold such a beginning of five letters or more anywhere."""
    bodies = {g.strip() for g in good if len(g.strip()) >= 5}
    sizes = sorted({len(g) for g in bodies})
    known: dict[bytes, bool] = {}

    def told(word: bytes) -> bool:
        if word not in known:
            w = b" " + word + b" "
            known[word] = any(w[:size] in good for size in STARTS) or any(word[i : i + size] in bodies for size in sizes for i in range(len(word) - size + 1))
        return known[word]

    return [b" ".join(w for w in t.split() if not told(w)) for t in texts]


def _dictionary(size: int, samples: list[bytes]) -> bytes:
    """A trained dictionary's bytes; too few samples to train are taken as they are."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[:size]


class Model:
    """Two dictionaries and the calibration of the differences."""

    def __init__(self, ordinary: bytes, toxic: bytes, weights: np.ndarray):
        self.ordinary, self.toxic, self.weights, self.pair = ordinary, toxic, weights, None

    def __getstate__(self):
        return self.ordinary, self.toxic, self.weights

    def __setstate__(self, state):
        self.__init__(*state)

    def compressors(self):
        if self.pair is None:
            settings = zstandard.ZstdCompressionParameters.from_level(LEVEL, format=zstandard.FORMAT_ZSTD1_MAGICLESS, write_content_size=False, write_checksum=False, write_dict_id=False, min_match=3)
            pair = []
            for content in (self.ordinary, self.toxic):
                known = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
                known.precompute_compress(compression_params=settings)
                pair.append(zstandard.ZstdCompressor(dict_data=known, compression_params=settings).compress)
            self.pair = pair
        return self.pair

    def differences(self, text: bytes) -> list[int]:
        plain, toxic = self.compressors()
        return [len(plain(w)) - len(toxic(w)) for w in windows(text)]

    def measures(self, text: bytes) -> list[float]:
        d = sorted(self.differences(text), reverse=True)
        clear = sum(x >= CLEAR for x in d)
        return [1.0, max(0, d[0]) if d else 0, max(0, sum(d[:2])) if d else 0, float(np.log1p(clear)), clear / max(1, len(d))]

    def score(self, text: bytes) -> float:
        return float(1 / (1 + np.exp(-np.dot(self.measures(text), self.weights)))) if len(self.toxic) else float(self.weights[0])


def train(texts: list[bytes], labels: list[int]) -> Model:
    """Dictionaries on three quarters of the documents, calibration on the rest."""
    y = np.asarray(labels)
    if not len(y) or y.min() == y.max():
        return Model(b"", b"", np.array([y.mean() if len(y) else 0.5]))
    lower = [t.translate(_LOWER) for t in texts]
    learn = np.arange(len(y)) % 4 != 0
    if not (y[learn] == 1).any() or not (y[learn] == 0).any():
        learn[:] = True
    toxic, ordinary = ([t for t, k, own in zip(lower, labels, learn, strict=True) if k == kind and own] for kind in (1, 0))
    good = telling_starts(toxic, ordinary)
    words = telling_words(toxic, good)
    cut = [t[a : a + 100] for t in without(ordinary, good) for a in range(0, len(t), 100)] or [b" "]
    known, apart = _dictionary(ORDINARY_BYTES, cut), _dictionary(TOXIC_BYTES, words * 3) if words else b" "
    more = b" ".join(cut[-(2 * TOXIC_BYTES // 100) :])[: len(apart)]
    model = Model(more + known, apart + known, np.zeros(5))
    rest = np.flatnonzero(~learn) if not learn.all() else np.arange(len(y))
    model.weights = calibrated(np.array([model.measures(texts[i]) for i in rest]), y[rest])
    return model


def sample(docs: DataFrame, labels: DataFrame, label: str = "toxic") -> tuple[list[bytes], list[int], tuple[int, int]]:
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("label")).where(F.col("label").isNotNull() & ~held_out("doc_id"))
    turn = (F.xxhash64("doc_id"), F.col("doc_id"))
    chosen = known.where("label = 1").orderBy(*turn).limit(MAX_TOXIC).unionByName(known.where("label = 0").orderBy(*turn).limit(MAX_ORDINARY))
    texts, out = collected(docs, chosen, MAX_BYTES)
    # the shares of the labels as they are in the table, for the calibration
    n = dict(known.groupBy("label").count().collect())
    return texts, out, (n.get(1, 0), n.get(0, 0))


def fitted(docs: DataFrame, labels: DataFrame, label: str = "toxic") -> Model:
    """Learned from the sample; the bias is moved to the labels' shares in the whole table."""
    texts, kinds, (ones, zeros) = sample(docs, labels, label)
    model = train(texts, kinds)
    if len(model.weights) == 5:
        own = sum(kinds) / (len(kinds) - sum(kinds))
        model.weights[0] += np.log((ones / zeros) / own)
    return model


def scored(docs: DataFrame, model: Model, text_col: str = "text", name: str = "score") -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)  # two dictionaries of bounded size

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        return pd.Series([shared.value.score(to_bytes(t)) for t in texts], index=texts.index, dtype=float)

    return docs.withColumn(name, score(F.col(f"`{text_col}`")))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    rows = scored(docs.select("doc_id", "text"), fitted(docs, labels))
    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), held_out("doc_id").alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
