"""Token counts of flat, unindexed token files by a scan for end-of-document ids.

A flat file is a run of fixed-width ids cut into blocks at any place; it has no index of documents. Every
block is searched by itself in one vectorised comparison. Documents that lie between two separators of
a block are complete there; the first one of a block needs what earlier blocks hold of it. One small row
per block (its ids, separators and open tail) goes through a prefix scan in block order, and the scan's
result completes the first document of each block, its index and its start.

Counts include the end id. What follows the last separator of a file is given as a document that isn't
terminated; if nothing follows, there is no such row. Cases: empty blocks and files are allowed, documents may
span any number of blocks, and an empty document is a separator alone. Null and empty texts are empty documents; repeated rows are written
each; other columns of the documents and of the blocks, whatever their names, are not read. A null file_id is file -1, a null block_no
is block -1 of its file, a null payload is empty; a file's block number must stand only once. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .text import encoder_of, pieces, stored

BLOCK_BYTES = 1 << 20


def write_flat(docs: DataFrame, tokenizer: str, end_id: int, text_col: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Tokenise into one flat file per task, in the rows' order: (file_id, block_no, payload), ids of two or four bytes.

    Special tokens' strings in a text are ordinary text, so that the end id stands only at the ends.
    A null text counts as empty.
    """

    def run(batches):
        encoder, file_id, block_no, rest = encoder_of(tokenizer, plain_specials=True), TaskContext.get().partitionId(), 0, b""
        kind, end = "<u2" if max(encoder.size, end_id + 1) <= 1 << 16 else "<u4", np.asarray([end_id], "<u4").tobytes()

        def block(data):
            return pa.RecordBatch.from_arrays([pa.array([file_id], pa.int64()), pa.array([block_no], pa.int64()), pa.array([data])], ["file_id", "block_no", "payload"])

        for batch in pieces(batches):
            coded = encoder.encode([t or "" for t in batch.column("text").to_pylist()])
            rest += np.frombuffer(b"".join(x + end for x in coded), dtype="<u4").astype(kind).tobytes()
            cut = len(rest) // block_bytes * block_bytes
            for at in range(0, cut, block_bytes):
                yield block(rest[at : at + block_bytes])
                block_no += 1
            rest = rest[cut:]
        if rest:
            yield block(rest)

    return docs.select(F.col(text_col).alias("text")).mapInArrow(run, "file_id long, block_no long, payload binary")


def scan(blocks: DataFrame, end_id: int, width: int = 2) -> DataFrame:
    """One row per document of the flat files: file_id, doc_index, start, n_tokens, terminated.

    blocks: (file_id, block_no, payload) with `width` bytes an id.
    """

    def run(batches):
        for batch in batches:
            for file_id, block_no, payload in zip(*(batch.column(c).to_pylist() for c in ("file_id", "block_no", "payload")), strict=True):
                ids = np.frombuffer(payload or b"", dtype=f"<u{width}")
                at = np.flatnonzero(ids == end_id).astype(np.int64)
                begin = np.concatenate([[0], at[:-1] + 1]) if len(at) else at
                n = len(at) + 1  # the last row is the block's own
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(n, file_id, np.int64)), pa.array(np.full(n, block_no, np.int64)), pa.array(np.append(np.arange(len(at)), -1)), pa.array(np.append(begin, len(ids))), pa.array(np.append(at + 1 - begin, len(ids) - (at[-1] + 1 if len(at) else 0)))],
                    ["file_id", "block_no", "k", "place", "length"],
                )

    numbered = blocks.select(*(F.coalesce(F.col(c).cast("long"), F.lit(-1)).alias(c) for c in ("file_id", "block_no")), "payload")
    found = stored(numbered.mapInArrow(run, "file_id long, block_no long, k long, place long, length long"), "separator-scan")
    docs = found.where("k >= 0")
    seps = docs.groupBy("file_id", "block_no").agg(F.count("*").alias("seps"))
    before = W.partitionBy("file_id").orderBy("block_no").rowsBetween(W.unboundedPreceding, -1)
    upto = W.partitionBy("file_id").orderBy("block_no").rowsBetween(W.unboundedPreceding, 0)
    carried = (
        found.where("k < 0")
        .select("file_id", "block_no", F.col("place").alias("ids"), F.col("length").alias("tail"))
        .join(seps, ["file_id", "block_no"], "left")
        .withColumn("seps", F.coalesce("seps", F.lit(0)))
        .withColumn("ids_before", F.coalesce(F.sum("ids").over(before), F.lit(0)))
        .withColumn("seps_before", F.coalesce(F.sum("seps").over(before), F.lit(0)))
        # where the open document begins: behind the last separator so far
        .withColumn("open_at", F.coalesce(F.max(F.when(F.col("seps") > 0, F.col("ids_before") + F.col("ids") - F.col("tail"))).over(before), F.lit(0)))
        .withColumn("end_open", F.coalesce(F.max(F.when(F.col("seps") > 0, F.col("ids_before") + F.col("ids") - F.col("tail"))).over(upto), F.lit(0)))
        .withColumn("last", F.lead("block_no").over(W.partitionBy("file_id").orderBy("block_no")).isNull())
    )
    start = F.when(F.col("k") == 0, F.col("open_at")).otherwise(F.col("ids_before") + F.col("place"))
    whole = docs.join(carried.select("file_id", "block_no", "ids_before", "seps_before", "open_at"), ["file_id", "block_no"]).select(
        "file_id", (F.col("seps_before") + F.col("k")).alias("doc_index"), start.alias("start"), (F.col("ids_before") + F.col("place") + F.col("length") - start).alias("n_tokens"), F.lit(True).alias("terminated")
    )
    end = F.col("ids_before") + F.col("ids")
    open_docs = carried.where(F.col("last") & (F.col("end_open") < end)).select("file_id", (F.col("seps_before") + F.col("seps")).alias("doc_index"), F.col("end_open").alias("start"), (end - F.col("end_open")).alias("n_tokens"), F.lit(False).alias("terminated"))
    return whole.unionByName(open_docs)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from attrtree import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    flat = stored(write_flat(docs, _tokenizer_assets.path("byte_bpe_50k.json"), 50256), "flat-tokens", compression="zstd")
    return scan(flat, 50256)
