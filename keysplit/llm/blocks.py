"""Blocks: bounded runs of whole texts handled as one row, and packed exchanges between blocks and buckets.

Positions or words of a corpus are far too many for a row each. A block (a few megabytes of whole
texts) sends each bucket one row that packs all it has for it, and gets its answers packed as well;
rows then number blocks times buckets at most, and both grow with the input, so that neither a block
nor a bucket outgrows a task.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame

from . import common

SIZE = 4 << 20
TEXTS = 1 << 16  # of a block at most, so that 16 bits number them


def packed(value: object, level: int = 1) -> bytes:
    return zstandard.ZstdCompressor(level=level).compress(pickle.dumps(value, protocol=5))


def unpacked(data: bytes) -> object:
    return pickle.loads(zstandard.ZstdDecompressor().decompress(data))


def gathered(batches: Iterator[pa.RecordBatch], size: int = SIZE) -> Iterator[tuple[int, list, list[bytes]]]:
    """(block, doc_ids, texts as UTF-8) from Arrow batches of doc_id and text; a null text is the empty one.

    A block's number holds the task's partition in its high bits, so that a rerun gives the same blocks.
    """
    from pyspark import TaskContext

    block, ids, texts, held = TaskContext.get().partitionId() << 32, [], [], 0
    for batch in batches:
        for part in common.slices(batch, 4096, 1 << 20):
            ids += part.column(0).to_pylist()
            new = [(t or "").encode() for t in part.column(1).to_pylist()]
            texts += new
            held += sum(map(len, new))
            if held >= size or len(ids) + 4096 > TEXTS:
                yield block, ids, texts
                block, ids, texts, held = block + 1, [], [], 0
    if ids:
        yield block, ids, texts


def buckets_for(docs: DataFrame) -> int:
    """How many buckets an input is dealt out to: in proportion to its partitions."""
    return max(8, 2 * docs.rdd.getNumPartitions())


@dataclass(frozen=True)
class Kinds:
    """A table written to the shared folder, one part of it for each value of its column ``kind``."""

    df: DataFrame
    path: str

    def drop(self, *kinds: str) -> None:
        """Deletes parts that nothing will read any more."""
        common.delete(self.df.sparkSession, *[f"{self.path}/kind={k}" for k in kinds])


def by_kind(df: DataFrame, tag: str) -> Kinds:
    path = common.scratch_path(df.sparkSession, tag)
    df.write.partitionBy("kind").option("compression", "none").parquet(path)
    return Kinds(df.sparkSession.read.schema(df.schema).parquet(path), path)
