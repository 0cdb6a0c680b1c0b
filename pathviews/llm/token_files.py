"""Token ids as binary files: Simple-8b blocks in ascending doc_id order.

A file is Parquet with one row per block: the part and block number that order it, the ids before
it in its part, the documents and their numbers of ids, and the packed ids. Spark's commit protocol writes it, so tasks may be lost and
run again. Within a block the counts give every document's offset; blocks are independent of each other.

Edge cases: null texts count as empty; every document ends with the end id, so an empty one has that
only; rows without doc_id come first; rows that repeat a doc_id are documents of their own, side by
side; an empty table gives files without rows; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import simple8b
from .common import ship_package, store, table
from .encoder import encoder

END_ID = 0
BLOCK_IDS = 1 << 17
BLOCKS = "part long, block long, first long, n_ids long, doc_ids array<long>, counts array<long>, packed binary"


def encode_blocks(docs: DataFrame, tokenizer_path: str | None = None) -> DataFrame:
    """Packed blocks of all documents; parts ascend with doc_id, and blocks within parts."""
    ship_package(docs.sparkSession)

    def made(batches):
        encode, part, block, first = encoder(tokenizer_path).encode, TaskContext.get().partitionId(), 0, 0
        ids, counts, waiting, size = [], [], [], 0

        def row():
            whole = np.concatenate(ids)
            columns = [[part], [block], [first], [len(whole)], [waiting], [np.concatenate(counts)], [simple8b.pack(whole)]]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["part", "block", "first", "n_ids", "doc_ids", "counts", "packed"])

        for batch in batches:
            names, at = batch.column(0).to_pylist(), 0
            texts = [t or "" for t in batch.column(1).to_pylist()]
            for n, found, sizes in encode(texts):
                ids.append(np.insert(found, np.cumsum(sizes), END_ID))
                counts.append(sizes + 1)
                waiting += names[at : at + n]
                at, size = at + n, size + len(ids[-1])
                if size >= BLOCK_IDS:
                    yield row()
                    ids, counts, waiting, size, block, first = [], [], [], 0, block + 1, first + size
        if waiting:
            yield row()

    ordered = docs.select(F.col("doc_id").cast("long"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    return ordered.mapInArrow(made, BLOCKS)


def placed_blocks(blocks: DataFrame) -> DataFrame:
    """Blocks whose ``first`` counts the ids of all parts before, too.

    The parts' totals are one row per written file, a number that the writer's partitions bound, so they
    are ordered in one place and broadcast; the blocks themselves are not exchanged.
    """
    parts = blocks.groupBy("part").agg(F.sum("n_ids").alias("ids"))
    before = parts.select("part", (F.sum("ids").over(Window.orderBy("part")) - F.col("ids")).alias("before"))
    return blocks.join(F.broadcast(before), "part").withColumn("first", F.col("first") + F.col("before")).drop("before")


def read_documents(blocks: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens and crc32 of the ids of every document, decoded from its block."""
    ship_package(blocks.sparkSession)

    def made(batches):
        for batch in batches:
            for doc_ids, counts, packed, first in zip(*(batch.column(i) for i in range(4)), strict=True):
                sizes = counts.values.to_numpy()
                data = simple8b.unpack(packed.as_buffer()).astype("<u4").tobytes()
                ends = np.cumsum(sizes)
                bounds = (4 * np.concatenate([[0], ends])).tolist()
                crc = [zlib.crc32(data[a:b]) for a, b in zip(bounds, bounds[1:], strict=False)]
                yield pa.RecordBatch.from_arrays(
                    [doc_ids.values, pa.array(first.as_py() + ends - sizes), counts.values, pa.array(crc, pa.int64())],
                    ["doc_id", "start", "n_tokens", "ids_crc32"],
                )

    return placed_blocks(blocks).select("doc_ids", "counts", "packed", "first").mapInArrow(made, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op10_simple8b_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded, written as block files, and read back."""
    path = store(encode_blocks(table(spark, sf_dir, "documents")), "token-blocks")
    return read_documents(spark.read.schema(BLOCKS).parquet(path))
