"""Helpers shared by the training-data operators: reading, shared scratch tables, Arrow loops."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from keysplit.ship import ship

_scratch: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame) -> DataFrame:
    """Only ``doc_id`` and ``text``: other columns, whatever their names, are not carried along."""
    ship(docs.sparkSession)
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))


def remainder(n: int) -> Column:
    """crc32 of doc_id written as text, modulo n; a null id counts as an empty text."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % n


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only in local mode, and only where none is configured."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="keysplit-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def delete(spark: SparkSession, *paths: str) -> None:
    """Removes folders of the shared folder, if they are there."""
    for path in paths:
        hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def _drop_scratch() -> None:
    for spark, path in _scratch:
        try:
            delete(spark, path)
        except Exception:  # the session may be gone at exit; its folder is then the cluster's to clear
            return


atexit.register(_drop_scratch)


def scratch_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_dir(spark)}/keysplit-{tag}-{uuid.uuid4().hex}"
    _scratch.append((spark, path))
    return path


def settled(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written to the shared folder and read back: lineage is cut, lost executors lose nothing."""
    return settled_at(df, tag)[0]


def settled_at(df: DataFrame, tag: str) -> tuple[DataFrame, str]:
    """The same, and the folder, to be deleted once nothing reads it any more."""
    path = scratch_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


#: a key with more than this share of a side's rows is hot; there are fewer hot keys than its inverse
HOT_SHARE = 1 / 1000


def joined(many: DataFrame, one: DataFrame, key: str, hot: DataFrame | None = None) -> DataFrame:
    """The equi-join of rows with a table that has each key once; ``many`` should be cheap to read twice.

    Rows of hot keys would all go to one task: they meet their keys by broadcast, of fewer than 1 / HOT_SHARE rows
    whatever the data; all others are shuffled. hot: ``many``'s rows by key, columns key and n, if known.
    """
    hot = many.groupBy(key).agg(F.count("*").alias("n")) if hot is None else hot.select(key, "n")
    total = hot.agg(F.sum("n").alias("n")).first()["n"] or 0
    hot = settled(hot.filter(F.col("n") > max(1.0, total * HOT_SHARE)).select(key), "hot-keys")
    if not hot.limit(1).count():
        return many.join(one, key)
    few = settled(one.join(F.broadcast(hot), key, "left_semi"), "hot-rows")  # fewer than 1 / HOT_SHARE rows
    by_few = many.join(F.broadcast(few), key)
    by_key = many.join(F.broadcast(hot), key, "left_anti").join(one, key)
    return by_few.unionByName(by_key)


def slices(batch: pa.RecordBatch, rows: int = 512, size: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of at most ``rows`` rows and about ``size`` bytes of strings (a longer row stands alone)."""
    total = np.zeros(batch.num_rows, np.int64)
    for c in batch.columns:
        if pa.types.is_string(c.type) or pa.types.is_binary(c.type) or pa.types.is_large_string(c.type):
            total += pc.fill_null(pc.binary_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, at = np.cumsum(total), 0
    while at < batch.num_rows:
        limit = size + (int(ends[at - 1]) if at else 0)
        to = min(at + rows, max(at + 1, int(np.searchsorted(ends, limit, side="right"))))
        yield batch.slice(at, to - at)
        at = to


def by_rows(df: DataFrame, schema: str, row: Callable[..., list[tuple]], rows: int = 512) -> DataFrame:
    """mapInArrow over slices of bounded rows and bytes; ``row`` gets column lists, gives output tuples."""
    out = arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, rows):
                yield to_batch(row(*[c.to_pylist() for c in part.columns]), out)

    return df.mapInArrow(run, schema)


def to_batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)


_ARROW = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "float": pa.float32(), "string": pa.string(), "boolean": pa.bool_(), "binary": pa.binary(), "array<string>": pa.list_(pa.string()), "array<int>": pa.list_(pa.int32()), "array<long>": pa.list_(pa.int64())}


def arrow_schema(ddl: str) -> pa.Schema:
    """The Arrow form of a flat DDL schema; works in workers, where no session is."""
    return pa.schema([(name, _ARROW[kind]) for name, kind in (x.strip().split(" ", 1) for x in ddl.split(","))])


def filtered(df: DataFrame, keep: Callable[[pa.RecordBatch], list[bool]]) -> DataFrame:
    """The rows, with all their columns, that ``keep`` says stay; it sees slices of bounded size."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 2048):
                yield part.filter(pa.array(keep(part), pa.bool_()))

    return df.mapInArrow(run, df.schema)


def text_of(batch: pa.RecordBatch) -> list[str | None]:
    return batch.column(batch.schema.get_field_index("text")).to_pylist()
