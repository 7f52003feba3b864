"""Token files by canonical length-limited Huffman codes.

A corpus is tokenised in ascending doc_id order into blocks of whole documents. The ids are counted over
the whole corpus, package-merge gives the best code lengths up to a limit, and the lengths alone (the
code is canonical) form the codebook. Each block is coded by itself, with the bit offset of every
`STEP`th id as a checkpoint, so that a block is decoded without any other and its checkpoints are
decoded side by side: one table look-up per id gives the symbol and the bits to go on.

Layout of a token file: a folder with `codebook` (id, bits) and `blocks`, both Parquet, so that any store
that Spark reaches can hold it. A row of `blocks` has pid and seq (its place), start (ids before it in the
file), doc_ids and lengths (its documents), checkpoints (little-endian 64-bit bit offsets) and payload.

Cases: a null text counts as empty and gives the end id alone; a null doc_id comes first; rows with
equal doc_id are all kept, ordered by text; an empty table gives an empty file (codebook and blocks have no rows); other
columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .text import crc, encoder_of, pieces, shared_dir, stored

STEP = 1024
BLOCK_IDS = 1 << 18
RAW = "pid int, seq int, at long, n long, doc_ids array<long>, lengths array<long>, ids binary"
BLOCKS = "pid int, seq int, start long, doc_ids array<long>, lengths array<long>, checkpoints binary, payload binary"


# ---- codes -------------------------------------------------------------------------------------------


def code_lengths(counts: np.ndarray, limit: int = 16) -> np.ndarray:
    """Best prefix-code lengths up to `limit` for the symbols with a count (package-merge); 0 for the others."""
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), dtype=np.uint8)
    n = len(used)
    if n <= 1:
        out[used] = 1
        return out
    limit = max(limit, int(n - 1).bit_length())
    order = used[np.argsort(counts[used], kind="stable")]
    leaves = counts[order].astype(np.float64)
    level, masks = leaves, []
    for _ in range(limit - 1):
        packages = level[: len(level) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([leaves, packages])
        turn = np.argsort(both, kind="stable")
        masks.append(turn < n)
        level = both[turn]
    bits, take = np.zeros(n, dtype=np.int64), 2 * n - 2
    for mask in reversed(masks):
        own = int(mask[:take].sum())
        bits[:own] += 1
        take = 2 * (take - own)
    bits[:take] += 1
    out[order] = bits
    return out


def canonical(bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols in code order and the code of each symbol."""
    order = np.flatnonzero(bits)
    order = order[np.argsort(bits[order], kind="stable")]
    top = int(bits.max(initial=0))
    steps = np.left_shift(np.uint64(1), (top - bits[order].astype(np.int64)).astype(np.uint64))
    first = np.concatenate([[np.uint64(0)], np.cumsum(steps)[:-1]]) if len(order) else steps
    codes = np.zeros(len(bits), dtype=np.uint64)
    codes[order] = first >> (top - bits[order].astype(np.int64)).astype(np.uint64)
    return order, codes


def encode(ids: np.ndarray, bits: np.ndarray, codes: np.ndarray) -> tuple[bytes, bytes]:
    """Payload and checkpoints of one block."""
    if not len(ids):
        return b"", b""
    length = bits[ids].astype(np.int64)
    at = np.cumsum(length) - length
    total = int(at[-1] + length[-1])
    word = at >> 5
    value = codes[ids] << (64 - (at & 31) - length).astype(np.uint64)
    starts = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
    packed = np.zeros((total >> 5) + 2, dtype=np.uint64)
    packed[word[starts]] += np.add.reduceat(value >> np.uint64(32), starts)
    packed[word[starts] + 1] += np.add.reduceat(value & np.uint64(0xFFFFFFFF), starts)
    return packed.astype(">u4").tobytes()[: (total + 7) // 8], at[::STEP].astype("<u8").tobytes()


class Decoder:
    """Table-driven decoding of blocks of one codebook."""

    def __init__(self, bits: np.ndarray):
        self.top = int(bits.max(initial=1))
        order, _ = canonical(bits)
        spread = np.left_shift(1, self.top - bits[order].astype(np.int64))
        self.symbol = np.zeros(1 << self.top, dtype=np.uint32)
        self.length = np.ones(1 << self.top, dtype=np.int64)
        filled = int(spread.sum())
        self.symbol[:filled] = np.repeat(order, spread)
        self.length[:filled] = np.repeat(bits[order].astype(np.int64), spread)

    def decode(self, payload: bytes, checkpoints: bytes, n: int) -> np.ndarray:
        if not n:
            return np.zeros(0, dtype=np.uint32)
        words = np.frombuffer(payload + b"\0" * (-len(payload) % 4 + 4 * (STEP * self.top // 32 + 4)), dtype=">u4").astype(np.uint64)
        pair = (words[:-1] << np.uint64(32)) | words[1:]
        at = np.frombuffer(checkpoints, dtype="<u8").astype(np.int64)
        steps, shift = min(STEP, n), np.uint64(64 - self.top)
        out = np.empty((steps, len(at)), dtype=np.uint32)
        for k in range(steps):
            seen = ((pair[at >> 5] << (at & 31).astype(np.uint64)) >> shift).astype(np.int64)
            out[k] = self.symbol[seen]
            at = at + self.length[seen]
        return out.T.reshape(-1)[:n]


# ---- corpus ------------------------------------------------------------------------------------------


def tokenised(docs: DataFrame, tokenizer: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Blocks of whole documents (RAW) in ascending doc_id order, ids as little-endian integers of two or four bytes."""
    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).repartitionByRange(parts, F.asc_nulls_first("doc_id")).sortWithinPartitions(F.asc_nulls_first("doc_id"), F.asc_nulls_first("text"))

    def run(batches):
        encoder, pid, seq, at = encoder_of(tokenizer, limit=700_000), TaskContext.get().partitionId(), 0, 0
        kind, end = "<u2" if max(encoder.size, end_id + 1) <= 1 << 16 else "<u4", np.asarray([end_id], "<u4").tobytes()
        names, held, n = [], [], 0

        def block():
            lengths = [len(x) // 4 for x in held]
            ids = np.frombuffer(b"".join(held), dtype="<u4").astype(kind)
            return pa.RecordBatch.from_arrays([pa.array([pid], pa.int32()), pa.array([seq], pa.int32()), pa.array([at]), pa.array([n]), pa.array([names], pa.list_(pa.int64())), pa.array([lengths], pa.list_(pa.int64())), pa.array([ids.tobytes()])], ["pid", "seq", "at", "n", "doc_ids", "lengths", "ids"])

        for batch in pieces(batches, 1 << 22):
            coded = encoder.encode([t or "" for t in batch.column("text").to_pylist()])
            for name, ids in zip(batch.column("doc_id").to_pylist(), coded, strict=True):
                names.append(name)
                held.append(ids + end)
                n += len(ids) // 4 + 1
                if n >= BLOCK_IDS:
                    yield block()
                    seq, at, names, held, n = seq + 1, at + n, [], [], 0
        if names:
            yield block()

    return rows.mapInArrow(run, RAW)


def id_counts(raw: DataFrame) -> DataFrame:
    """(id, n) over all blocks; each task adds its own blocks up first."""

    def run(batches):
        total = np.zeros(0, dtype=np.int64)
        for batch in batches:
            for ids, n in zip(batch.column("ids").to_pylist(), batch.column("n").to_pylist(), strict=True):
                part = np.bincount(np.frombuffer(ids, dtype="<u2" if len(ids) == 2 * n else "<u4"))
                if len(part) > len(total):
                    part, total = total, part
                total[: len(part)] += part
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int64)), pa.array(total[used].astype(np.int64))], ["id", "n"])

    return raw.select("n", "ids").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))


def write_token_file(docs: DataFrame, path: str, tokenizer: str, end_id: int = 0, max_bits: int = 16) -> str:
    """Tokenise, count, code and write; returns the path."""
    spark = docs.sparkSession
    raw = stored(tokenised(docs, tokenizer, end_id), "token-blocks", compression="zstd")
    found = id_counts(raw).collect()  # at most one row per id of the vocabulary
    counts = np.zeros(max((r.id for r in found), default=0) + 1, dtype=np.int64)
    counts[[r.id for r in found]] = [r.n for r in found]
    bits = code_lengths(counts, max_bits)
    _, codes = canonical(bits)
    spark.createDataFrame([(int(i), int(bits[i])) for i in np.flatnonzero(bits)], "id int, bits int").coalesce(1).write.mode("overwrite").parquet(f"{path}/codebook")
    # one row per task that tokenised
    sizes = {r.pid: r.n for r in raw.groupBy("pid").agg(F.sum("n").alias("n")).collect()}
    base, before = {}, 0
    for pid in sorted(sizes):
        base[pid], before = before, before + sizes[pid]

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                ids = np.frombuffer(r["ids"], dtype="<u2" if len(r["ids"]) == 2 * r["n"] else "<u4")
                payload, checkpoints = encode(ids, bits, codes)
                yield pa.RecordBatch.from_arrays([pa.array([r["pid"]], pa.int32()), pa.array([r["seq"]], pa.int32()), pa.array([base[r["pid"]] + r["at"]]), pa.array([r["doc_ids"]], pa.list_(pa.int64())), pa.array([r["lengths"]], pa.list_(pa.int64())), pa.array([checkpoints]), pa.array([payload])], ["pid", "seq", "start", "doc_ids", "lengths", "checkpoints", "payload"])

    raw.mapInArrow(run, BLOCKS).write.mode("overwrite").option("compression", "uncompressed").parquet(f"{path}/blocks")
    return path


def read_blocks(spark: SparkSession, path: str) -> tuple[DataFrame, np.ndarray]:
    book = spark.read.schema("id int, bits int").parquet(f"{path}/codebook").collect()  # one row per used id
    bits = np.zeros(max((r.id for r in book), default=0) + 1, dtype=np.uint8)
    bits[[r.id for r in book]] = [r.bits for r in book]
    return spark.read.schema(BLOCKS).parquet(f"{path}/blocks"), bits


def read_token_file(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """Per document of a token file: doc_id, start, n_tokens, ids_crc32 and, if asked for, ids."""
    blocks, bits = read_blocks(spark, path)

    def run(batches):
        decoder = Decoder(bits)
        for batch in batches:
            for r in batch.to_pylist():
                lengths = r["lengths"]
                ids = decoder.decode(r["payload"], r["checkpoints"], sum(lengths)).astype("<u4")
                raw, edge = ids.tobytes(), np.concatenate([[0], np.cumsum(lengths, dtype=np.int64)])
                at = (4 * edge).tolist()
                columns = [pa.array(r["doc_ids"], pa.int64()), pa.array(edge[:-1] + r["start"]), pa.array(lengths, pa.int64()), pa.array([crc(raw[a:b]) for a, b in zip(at, at[1:], strict=False)], pa.int64())]
                names = ["doc_id", "start", "n_tokens", "ids_crc32"]
                if with_ids:
                    columns.append(pa.array([ids[a:b] for a, b in zip(edge, edge[1:], strict=False)], pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)

    return blocks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids)


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from attrtree import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    path = write_token_file(docs, shared_dir(spark, "token-file"), _tokenizer_assets.path("byte_bpe_50k.json"))
    return read_token_file(spark, path, with_ids=False)
