"""Token counts through a digest cache.

Every text is known by the SHA-256 of its content; counts are stored under (content digest, tokenizer
digest). A run joins its texts to the stored counts, encodes each distinct missing text once and
appends the new counts to the store.

A digest that many rows share is met by broadcast (see ``common.joined``), all others by a shuffle of digests.

Content is "normalised" by identity only, as the count must be the library's for the very bytes; a
null text counts as the empty one. Repeated texts are encoded once; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common, vocab

TOKENIZER = "byte_bpe_50k.json"
LIMIT = 512
STORE = "digest binary, tokenizer string, n_tokens long"


def _digest() -> Column:
    return F.unhex(F.sha2(F.col("text").cast("binary"), 256))


def _encode(texts: DataFrame, tokenizer: str) -> DataFrame:
    """digest, text -> digest, n_tokens."""

    def rows(digests, ts):
        words = vocab.shared_counts(tokenizer)
        return [(d, words.count(t)) for d, t in zip(digests, ts, strict=True)]

    return common.by_rows(texts, "digest binary, n_tokens long", rows, 256)


def counted(docs: DataFrame, store: str, tokenizer: str = TOKENIZER, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit; ``store`` is the folder of stored counts (made if absent)."""
    spark, version = docs.sparkSession, vocab.version(tokenizer)
    text = common.texts(docs).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    marked = common.settled(text.select("doc_id", _digest().alias("digest"), F.octet_length("text").cast("long").alias("n_bytes")), "digests")
    stored = _stored(spark, store).filter(F.col("tokenizer") == version).select("digest", "n_tokens")
    each = marked.groupBy("digest").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("n"))
    misses = each.drop("n").join(stored, "digest", "left_anti")
    one = text.withColumn("digest", _digest()).join(misses.hint("shuffle_hash"), ["doc_id", "digest"], "left_semi")
    # a null or repeated doc_id could name several rows, or none, of one digest: the few that are left come by digest
    _encode(one.select("digest", "text"), tokenizer).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens")).withColumn("tokenizer", F.lit(version)).select("digest", "tokenizer", "n_tokens").write.mode("append").parquet(store)
    known = _stored(spark, store).filter(F.col("tokenizer") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    if misses.filter("doc_id is null").limit(1).count():
        rest = text.filter("doc_id is null").withColumn("digest", _digest()).join(known, "digest", "left_anti")
        _encode(rest.select("digest", "text").dropDuplicates(["digest"]), tokenizer).withColumn("tokenizer", F.lit(version)).select("digest", "tokenizer", "n_tokens").write.mode("append").parquet(store)
        known = _stored(spark, store).filter(F.col("tokenizer") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    return common.joined(marked, known, "digest", each).select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def _stored(spark, store: str) -> DataFrame:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(store)
    if path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path):
        return spark.read.schema(STORE).parquet(store)
    return spark.createDataFrame([], STORE)
