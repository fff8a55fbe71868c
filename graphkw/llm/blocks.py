"""Blocks of whole documents, and an exchange of packed hash arrays between blocks and hash ranges.

Some corpus-wide questions ask, for very many hashes, what the rest of the corpus says about each. A
row per hash would drown the shuffle in overhead, so documents are packed into blocks of about a
megabyte; a block sends one binary array per range of hashes, and gets an answer array back in the
same order. What repeats inside a block is merged before it is sent, so a hot hash costs one entry per
block at most.
"""

from __future__ import annotations

import gc

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm import common

BLOCK_BYTES = 1 << 20
#: Raw bytes of text behind one hash range.
RANGE_BYTES = 16 << 20
MOST_BITS = 18
BLOCK_SCHEMA = "block long, size long, ids binary, ends binary, data binary"
#: A null id is never smaller than another.
NULL_ID = (1 << 63) - 1


def write_blocks(documents: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Pack every document, whole, into blocks; a written table. ids and ends are little-endian int64 arrays."""
    common.tuned(documents.sparkSession)

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import zstandard
        from pyspark import TaskContext

        pack = zstandard.ZstdCompressor(level=3)
        first, ids, parts, size, seq = TaskContext.get().partitionId() << 40, [], [], 0, 0

        def block():
            ends = np.cumsum([len(p) for p in parts]).astype("<i8")
            return pa.RecordBatch.from_arrays([pa.array([first + seq], pa.int64()), pa.array([size], pa.int64()), pa.array([np.array(ids, "<i8").tobytes()], pa.binary()), pa.array([ends.tobytes()], pa.binary()), pa.array([pack.compress(b"".join(parts))], pa.binary())], names=["block", "size", "ids", "ends", "data"])

        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                raw = text.encode()
                if parts and size + len(raw) > block_bytes:
                    yield block()
                    ids, parts, size, seq = [], [], 0, seq + 1
                ids.append(NULL_ID if doc is None else doc)
                parts.append(raw)
                size += len(raw)
        if parts:
            yield block()

    src = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return common.written(src.mapInArrow(run, BLOCK_SCHEMA), "blocks")


def unpack_block(ids: bytes, ends: bytes, data: bytes):
    """(ids, ends, raw bytes) of one block."""
    import numpy as np
    import zstandard

    raw = zstandard.ZstdDecompressor().decompress(data) if data else b""
    return np.frombuffer(ids, "<i8"), np.frombuffer(ends, "<i8"), raw


def range_bits(blocks: DataFrame, range_bytes: int = RANGE_BYTES) -> int:
    """log2 of the number of hash ranges for these blocks."""
    total = blocks.agg(F.sum("size")).first()[0] or 0
    return min(MOST_BITS, max(1, (total // range_bytes).bit_length()))


def cut_by_range(hashes, bits: int):
    """Ascending hashes: (range, lo, hi) of each range that has some."""
    import numpy as np

    at = np.searchsorted(hashes >> np.uint64(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))
    return [(r, int(at[r]), int(at[r + 1])) for r in range(1 << bits) if at[r] < at[r + 1]]


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark._jvm.System.gc()
