"""Benchmark decontamination by spaced seeds.

Texts are words of letters, digits and bytes beyond ASCII, without case. Each fixed mask hashes some of the words of a window and
ignores the others, so that a replaced word at an ignored place does not hide the window; the masks ignore different
places. The hashes of all windows of the benchmark are the table that every window of every document is looked
up in. A hit fixes how item and document lie against one another; along that line the best stretch is sought (a match counts 1, a
mismatch -3), and the stretch counts if it has `MIN_WORDS` words, or as many as the item has, and three quarters of them match.

The table goes to the workers in blocks of at most `BLOCK_SEEDS` hashes (32 MB); a larger benchmark makes more passes over the
documents, with the same rows as a result.

Cases: null, empty and wordless texts and items overlap with nothing; items shorter than a mask are looked up by all their words; repeated
items and rows give rows each; an empty table gives an empty result; of the documents the id and the text are read, and
`without_leaks` keeps all columns.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import joined, mix64, span_hashes, to_bytes

MASKS = ("111010110011", "110110011101", "101101110011", "111101001011")
SPAN = 12
MIN_WORDS = 13
BLOCK_SEEDS = 1_500_000
FOUND = "array<struct<item_id:bigint,n_matched:int,n_aligned:int,doc_word:bigint,item_word:int>>"

_WORD = np.zeros(256, dtype=np.uint8)
_WORD[48:58], _WORD[97:123], _WORD[128:] = np.arange(48, 58), np.arange(97, 123), np.arange(128, 256)
_WORD[65:91] = np.arange(97, 123)


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words of the texts, and where each text's words begin (one more than texts)."""
    data, starts = joined(texts)
    data = _WORD[data]
    edge = np.flatnonzero(np.diff(np.concatenate([[0], (data > 0).view(np.int8), [0]])))
    begin, end = edge[0::2], edge[1::2]
    return span_hashes(data, begin, end), np.searchsorted(begin, starts)


def seeds(hashes: np.ndarray, mask: str) -> np.ndarray:
    """A hash for each window, of the words that the mask keeps."""
    n = max(0, len(hashes) - len(mask) + 1)
    out = np.full(n, int(mask, 2) * 64 + len(mask), dtype=np.uint64)
    for j, keep in enumerate(mask):
        if keep == "1":
            out = out * np.uint64(0x9FB21C651E98DF25) + hashes[j : j + n]
    return mix64(out)


class Index:
    """Hashes of a block of items."""

    def __init__(self, items: list[tuple[int, bytes]]):
        hashes, edge = word_hashes([t for _, t in items])
        self.ids = [i for i, _ in items]
        self.words = [hashes[a:b] for a, b in zip(edge, edge[1:], strict=False)]
        self.masks = {*MASKS} | {"1" * len(w) for w in self.words if 0 < len(w) < SPAN}
        keys, item, place = [], [], []
        for k, w in enumerate(self.words):
            for mask in MASKS if len(w) >= SPAN else ["1" * len(w)] * (len(w) > 0):
                own = seeds(w, mask)
                keys.append(own)
                item.append(np.full(len(own), k))
                place.append(np.arange(len(own)))
        keys = np.concatenate(keys) if keys else np.zeros(0, dtype=np.uint64)
        order = np.argsort(keys, kind="stable")
        keys, item, place = keys[order], np.concatenate([order[:0], *item])[order], np.concatenate([order[:0], *place])[order]
        # equal seeds at neighbouring places of an item (repeated words) are one entry, a run
        first = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]) | (item[1:] != item[:-1]) | (place[1:] != place[:-1] + 1)])) if len(keys) else order
        self.keys, self.item, self.place, self.run = keys[first], item[first], place[first], np.diff(np.append(first, len(keys)))
        self.bits = np.zeros(1 << 22, dtype=bool)
        self.bits[(self.keys & np.uint64((1 << 22) - 1)).astype(np.int64)] = True

    def hits(self, hashes: np.ndarray) -> np.ndarray:
        """Distinct (item, document word that stands under the item's first word, may be negative) pairs, one a row."""
        out = [np.zeros((0, 2), dtype=np.int64)]
        for mask in sorted(self.masks):
            own = seeds(hashes, mask)
            at = np.flatnonzero(self.bits[(own & np.uint64((1 << 22) - 1)).astype(np.int64)])
            # neighbouring windows with one seed are a run too; two runs meet on neighbouring lines, as many as their places together
            first = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1] + 1) | (own[at[1:]] != own[at[:-1]])])) if len(at) else at
            at, run = at[first], np.diff(np.append(first, len(at)))
            low, high = np.searchsorted(self.keys, own[at]), np.searchsorted(self.keys, own[at], side="right")
            n = high - low
            row = np.arange(n.sum()) + np.repeat(low - (np.cumsum(n) - n), n)
            lines = np.repeat(run, n) + self.run[row] - 1
            line = np.repeat(np.repeat(at, n) - self.place[row] - self.run[row] + 1, lines) + np.arange(lines.sum()) - np.repeat(np.cumsum(lines) - lines, lines)
            out.append(np.stack([np.repeat(self.item[row], lines), line], axis=1))
        return np.unique(np.concatenate(out), axis=0)


def best_stretch(same: np.ndarray) -> tuple[int, int]:
    """The stretch [a, b) with the largest sum of 1 for a match and -3 for a mismatch."""
    total = np.concatenate([[0], np.cumsum(np.where(same, 1, -3))])
    low = np.minimum.accumulate(total)
    b = int(np.argmax(total - low))
    return int(np.argmax(total[: b + 1] == low[b])), b


def overlaps(index: Index, texts: list[bytes]) -> list[list[dict]]:
    """For each text, the items that it overlaps with, each by its best line."""
    hashes, edge = word_hashes(texts)
    out: list[list[dict]] = [[] for _ in texts]
    found: dict[tuple[int, int], dict] = {}
    for item, line in index.hits(hashes).tolist():
        words = index.words[item]
        a, b = max(0, -line), min(len(words), len(hashes) - line)
        # hits across two texts are cut to each of them
        for t in range(int(np.searchsorted(edge, line + a, side="right")) - 1, int(np.searchsorted(edge, line + b))):
            low, high = max(a, int(edge[t]) - line), min(b, int(edge[t + 1]) - line)
            if high <= low:
                continue
            same = words[low:high] == hashes[line + low : line + high]
            x, y = best_stretch(same)
            matched = int(same[x:y].sum())
            if y - x >= min(MIN_WORDS, len(words)) and 4 * matched >= 3 * (y - x):
                new = {"item_id": index.ids[item], "n_matched": matched, "n_aligned": y - x, "doc_word": line + low + x - int(edge[t]), "item_word": low + x}
                old = found.get((t, item))
                if old is None or (-new["n_matched"], new["doc_word"]) < (-old["n_matched"], old["doc_word"]):
                    found[t, item] = new
    for (t, _), row in sorted(found.items()):
        out[t].append(row)
    return out


def blocks(benchmark: DataFrame, item_col: str = "item_id", text_col: str = "text", limit: int = BLOCK_SEEDS) -> Iterator[Index]:
    """The benchmark's items in blocks of bounded size, one collected and held at a time."""
    rows = benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.col(text_col).alias("text")).where("text is not null")
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    parts = -(-2 * len(MASKS) * size // (2 * limit)) or 1  # a word has two bytes at least, and gives a hash for each mask
    for k in range(parts):
        own = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == k).collect()
        if own:
            yield Index([(r.item_id, to_bytes(r.text)) for r in sorted(own, key=lambda r: (r.item_id is None, r.item_id or 0, r.text))])


def with_overlaps(docs: DataFrame, index: Index, text_col: str, name: str) -> DataFrame:
    """The documents with a column (FOUND) of the items of one block that they overlap with."""
    shared = docs.sparkSession.sparkContext.broadcast(index)  # a block of bounded size

    @F.pandas_udf(FOUND)
    def find(texts: pd.Series) -> pd.Series:
        out, data = [], [to_bytes(t) for t in texts]
        sizes = np.cumsum([len(x) for x in data]) // (2 << 20)
        for k in np.unique(sizes):
            own = np.flatnonzero(sizes == k)
            out += overlaps(shared.value, [data[i] for i in own])
        return pd.Series(out, index=texts.index, dtype=object)

    return docs.withColumn(name, find(F.col(f"`{text_col}`")))


def leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, item_id, n_matched, n_aligned, doc_word, item_word) for each document and item that overlap."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    out = None
    for index in blocks(benchmark):
        part = with_overlaps(rows, index, "text", "found").select("doc_id", F.inline("found"))
        out = part if out is None else out.unionByName(part)
    if out is None:
        out = rows.sparkSession.createDataFrame([], "doc_id long, item_id long, n_matched int, n_aligned int, doc_word long, item_word int")
    return out


def without_leaks(docs: DataFrame, benchmark: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents that overlap with no item; all columns stay."""
    names, mark = docs.columns, "_found_overlaps"
    while mark in names:
        mark += "_"
    for index in blocks(benchmark):
        docs = with_overlaps(docs, index, text_col, mark).where(F.size(mark) == 0).select(*(F.col(f"`{c}`") for c in names))
    return docs


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
