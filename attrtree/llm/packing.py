"""Best-fit packing of token sequences by exact complements.

Pieces matter for the plan only by their length, so the plan is made on the number of pieces of each length
(at most `capacity` numbers). From the longest length down, the space that a piece leaves is looked up
among the single lengths, the sums of two and the sums of three that are still available; a combination that
fills the space exactly is used as often as its scarcest member allows. Sums of two are indexed by their sum when it is first asked for; sums of three are a length and
an entry of that index. What has no exact complement is
packed best-fit, longest first, many equal pieces at a time. The plan is a list of patterns with how often each occurs; the
pieces of a length take its places by their rank, which is a prefix sum of counts that each task took, so that
no length is ever gathered in one place.

Cases: a null text is empty and is one piece with the end id; a null doc_id is kept as null; repeated rows are packed each; an
empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .text import crc, encoder_of, pieces, stored

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, turn long"
CAPACITY = 2048


def cut_pieces(docs: DataFrame, tokenizer: str, end_id: int = 0, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", known: int = 1_600_000) -> DataFrame:
    """(PIECES) Ids of each document and the end id, cut into pieces; task and turn number the pieces of a length.

    known bounds the pre-tokens that a worker keeps (some 170 bytes each)."""

    def run(batches):
        encoder, task, seen = encoder_of(tokenizer, limit=known), TaskContext.get().partitionId(), np.zeros(capacity + 1, dtype=np.int64)
        end, size = np.asarray([end_id], "<u4").tobytes(), 4 * capacity
        for batch in pieces(batches, 1 << 22):
            rows = []
            coded = encoder.encode([t or "" for t in batch.column("text").to_pylist()])
            for name, ids in zip(batch.column("doc_id").to_pylist(), coded, strict=True):
                ids += end
                for k, at in enumerate(range(0, len(ids), size)):
                    part = ids[at : at + size]
                    n = len(part) // 4
                    rows.append((name, k, at // 4, n, crc(part), task, int(seen[n])))
                    seen[n] += 1
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32", "task", "turn"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, PIECES)


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths that share a sequence, longest first) with their numbers, for so many pieces of each length."""
    left = np.zeros(capacity + 1, dtype=np.int64)
    for length, n in counts.items():
        left[length] += n
    out: list[tuple[tuple[int, ...], int]] = []

    def use(combination: tuple[int, ...]) -> None:
        members, times = np.unique(combination, return_counts=True)
        n = int((left[members] // times).min())
        left[members] -= n * times
        out.append((tuple(sorted(combination, reverse=True)), n))

    def fits(*combination: int) -> bool:
        members, times = np.unique(combination, return_counts=True)
        return bool((left[members] >= times).all())

    # sums of two, by sum: the smaller members, from the first one on that may still be available (numbers only ever fall)
    sums: dict[int, np.ndarray] = {}
    first: dict[int, int] = {}

    def pair(total: int, *others: int) -> tuple[int, int] | None:
        """Two lengths with that sum that are available beside the others."""
        if total not in sums:
            have = np.flatnonzero(left[: total // 2 + 1])
            sums[total], first[total] = have[left[total - have] > 0].astype(np.int32), 0
        own, at, spent = sums[total], first[total], True
        while at < len(own):
            a = int(own[at])
            if fits(*others, a, total - a):
                return a, total - a
            spent = spent and not fits(a, total - a)  # not merely taken by the others
            at += 1
            if spent:
                first[total] = at
        return None

    def exact(longest: int, third: list[int]) -> tuple[int, ...] | None:
        """A combination of up to three that fills the space beside a piece of that length."""
        gap = capacity - longest
        if gap == 0:
            return ()
        if fits(longest, gap):
            return (gap,)
        if (found := pair(gap, longest)) is not None:
            return found
        while third:  # the least member of three; one without a sum of two beside it now has none later
            c = third[-1]
            if left[c] and (found := pair(gap - c, longest, c)) is not None:
                return c, *found
            third.pop()
        return None

    for longest in range(capacity, 0, -1):
        third = np.flatnonzero(left[: (capacity - longest) // 3 + 1])[::-1].tolist() if left[longest] else []
        while left[longest] and (found := exact(longest, third)) is not None:
            use((longest, *found))
    # the rest: best fit, longest first; open patterns of equal space form a group
    opened: dict[int, list[list]] = {}
    spaces = np.zeros(capacity + 1, dtype=bool)
    for length in range(capacity, 0, -1):
        n = int(left[length])
        while n:
            fit = np.flatnonzero(spaces[length:])
            if len(fit):
                space = int(fit[0]) + length
                pattern, have = opened[space].pop()
                if not opened[space]:
                    spaces[space] = False
                took = min(n, have)
                if took < have:
                    opened[space].append([pattern, have - took])
                    spaces[space] = True
            else:
                each = capacity // length  # a new sequence takes as many of this length as it holds
                took, pattern, space = (n // each, (length,) * (each - 1), capacity - (each - 1) * length) if n >= each else (1, (length,) * (n - 1), capacity - (n - 1) * length)
            n -= took * (1 if len(fit) else len(pattern) + 1)
            pattern, space = (*pattern, length), space - length
            if space:
                opened.setdefault(space, []).append([pattern, took])
                spaces[space] = True
            else:
                out.append((pattern, took))
    return out + [(tuple(p), n) for groups in opened.values() for p, n in groups]


def packed(parts: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Pieces (PIECES, of a stored table) with sequence_id and offset."""
    numbers = parts.groupBy("task", "length").agg(F.count("*").alias("n"))
    by_task = numbers.withColumn("earlier", F.coalesce(F.sum("n").over(W.partitionBy("length").orderBy("task").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("n")
    totals = {r.length: r.n for r in numbers.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # one row per length
    places: dict[int, list[tuple[int, int, int]]] = {}  # length: (first rank, first sequence, offset)
    taken, sequence = dict.fromkeys(totals, 0), 0
    for pattern, n in plan(totals, capacity):
        offset = 0
        for length in pattern:
            places.setdefault(length, []).append((taken[length], sequence, offset))
            taken[length] += n
            offset += length
        sequence += n
    tables = {k: np.asarray(v, dtype=np.int64) for k, v in places.items()}

    def run(batches):
        for batch in batches:
            length = batch.column("length").to_numpy()
            rank = batch.column("turn").to_numpy() + batch.column("earlier").to_numpy()
            where = np.zeros((2, len(rank)), dtype=np.int64)
            order = np.argsort(length, kind="stable")
            for own in np.split(order, np.flatnonzero(np.diff(length[order])) + 1) if len(order) else ():
                table = tables[int(length[own[0]])]
                k = np.searchsorted(table[:, 0], rank[own], side="right") - 1
                where[0, own], where[1, own] = table[k, 1] + rank[own] - table[k, 0], table[k, 2]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(where[0]), pa.array(where[1])], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return parts.join(by_task, ["task", "length"]).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack(docs: DataFrame, tokenizer: str, end_id: int = 0, capacity: int = CAPACITY, known: int = 1_600_000) -> DataFrame:
    return packed(stored(cut_pieces(docs, tokenizer, end_id, capacity, known=known), "pieces"), capacity)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from attrtree import _tokenizer_assets

    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("word_bpe_49k.json"))
