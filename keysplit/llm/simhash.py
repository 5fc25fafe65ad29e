"""SimHash near-duplicates through pigeonhole blocks.

64-bit fingerprints over word shingles; two fingerprints link at ``max_bits`` (4) or fewer differing
bits. Cut into 7 blocks, a close pair agrees on at least 3 of them, so each distinct fingerprint is
filed under its 35 triples of blocks; members of one file are compared exactly and only a spanning
forest of the verified links leaves the task. A file of more than ``run_limit`` fingerprints is not
compared there: its members go to the exact ball join, where two fingerprints within four bits share
a value at most two bits away from both.

Defined results: a null or word-less text has fingerprint zero and links like any other; repeated
rows and ties share a fingerprint; a null doc_id takes part but never names a component; an empty
table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common
from .components import components

BLOCKS = ((0, 9), (9, 9), (18, 9), (27, 9), (36, 9), (45, 9), (54, 10))
MAX_BITS = 4
RUN_LIMIT = 20_000
SMALL_RUN = 6


def fingerprint(text: str | None, shingle: int = 4) -> int:
    """The unsigned fingerprint of one text."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        hashes = [xxhash.xxh64_intdigest(b" ".join(words), 42)]
    else:
        whole = b" ".join(words)
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate([[0], ends[:-1]])
        digest = xxhash.xxh64_intdigest
        hashes = [digest(whole[a:b], 42) for a, b in zip(starts[: len(words) - shingle + 1].tolist(), (ends[shingle - 1 :] - 1).tolist(), strict=True)]
    count = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = np.array(hashes[at : at + (1 << 16)], dtype="<u8")
        count += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint32)
    return int(np.packbits(count * 2 > len(hashes), bitorder="little").view("<u8")[0])


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """doc_id and ``fp`` (the fingerprint as a signed long) of every row."""
    return common.by_rows(common.texts(docs), "doc_id long, fp long", lambda ids, ts: [(i, signed(fingerprint(t, shingle))) for i, t in zip(ids, ts, strict=True)])


def _forest(fps: np.ndarray) -> list[tuple[int, int]]:
    """Spanning edges of the links among the fingerprints of one file."""
    rest, out = fps, []
    while len(rest):
        root, rest = rest[0], rest[1:]
        front = [root]
        while front and len(rest):
            near = np.bitwise_count(rest ^ front.pop()) <= MAX_BITS
            if near.any():
                found = rest[near]
                rest = rest[~near]
                out += [(root, x) for x in found]
                front += list(found)
    return out


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (key, fp) sorted by key, to links (a, b) of verified pairs; members of overfull files as hot rows."""
    held_k, held_f = np.empty(0, np.int64), np.empty(0, np.uint64)
    over: int | None = None  # the key of an overfull file whose rows are passed on

    def emit(a, b, hot):
        return pa.RecordBatch.from_arrays([pa.array(np.asarray(a, np.uint64).view(np.int64)), pa.array(np.asarray(b, np.uint64).view(np.int64)), pa.array(np.full(len(a), hot))], names=["a", "b", "hot"])

    def closed(keys: np.ndarray, fps: np.ndarray):
        if len(keys) < 2:
            return
        cut = np.flatnonzero(np.diff(keys)) + 1
        starts, sizes = np.concatenate([[0], cut]), np.diff(np.concatenate([[0], cut, [len(keys)]]))
        small = np.repeat(sizes <= SMALL_RUN, sizes)
        for lag in range(1, SMALL_RUN):
            same = np.flatnonzero((keys[lag:] == keys[:-lag]) & small[lag:])
            near = same[np.bitwise_count(fps[same] ^ fps[same + lag]) <= MAX_BITS]
            if len(near):
                yield emit(fps[near], fps[near + lag], False)
        for s, n in zip(starts[sizes > SMALL_RUN], sizes[sizes > SMALL_RUN], strict=True):
            if n > RUN_LIMIT:
                yield emit(fps[s : s + n], fps[s : s + n], True)
            elif edges := _forest(fps[s : s + n]):
                yield emit([e[0] for e in edges], [e[1] for e in edges], False)

    for batch in batches:
        keys, fps = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64)
        if over is not None:
            n = int(np.searchsorted(keys, over, side="right"))
            if n:
                yield emit(fps[:n], fps[:n], True)
            keys, fps = keys[n:], fps[n:]
            if not len(keys):
                continue
            over = None
        keys, fps = np.concatenate([held_k, keys]), np.concatenate([held_f, fps])
        if not len(keys):
            continue
        last = int(np.searchsorted(keys, keys[-1], side="left"))
        yield from closed(keys[:last], fps[:last])
        held_k, held_f = keys[last:], fps[last:]
        if len(held_k) > RUN_LIMIT:
            yield emit(held_f, held_f, True)
            over, held_k, held_f = int(held_k[-1]), held_k[:0], held_f[:0]
    yield from closed(held_k, held_f)


def links(distinct: DataFrame) -> DataFrame:
    """Links (a, b) between distinct fingerprints (column ``fp``) that connect whatever is within four bits."""
    spark = distinct.sparkSession
    parts = [F.shiftrightunsigned("fp", at).bitwiseAND((1 << n) - 1) for at, n in BLOCKS]
    keys = []
    for k, chosen in enumerate(combinations(range(len(BLOCKS)), len(BLOCKS) - MAX_BITS)):
        key = F.lit(k).cast("long")
        for b in chosen:
            key = F.shiftleft(key, BLOCKS[b][1]).bitwiseOR(parts[b])
        keys.append(key)
    filed = distinct.select(F.explode(F.array(*keys)).alias("key"), "fp")
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = common.settled(filed.repartition(n, "key").sortWithinPartitions("key", "fp").mapInArrow(_links, "a long, b long, hot boolean"), "simhash-links")
    out = found.filter("not hot").select("a", "b").distinct()
    if found.filter("hot").limit(1).count():
        out = out.union(_ball(found.filter("hot").select(F.col("a").alias("fp")).distinct())).distinct()
    return out


def _ball(hot: DataFrame) -> DataFrame:
    """Exact links among many fingerprints: both ends of a close pair meet in a value two flips away at most."""
    flips = [0] + [1 << i for i in range(64)] + [(1 << i) | (1 << j) for i, j in combinations(range(64), 2)]
    near = hot.select("fp", F.explode(F.array(*[F.lit(signed(x)) for x in flips])).alias("flip")).select("fp", F.col("fp").bitwiseXOR(F.col("flip")).alias("mid"))
    least = near.groupBy("mid").agg(F.min("fp").alias("a"), F.count("*").alias("n")).filter("n > 1").select("mid", "a")
    return near.join(least, "mid").filter("fp <> a").select("a", F.col("fp").alias("b")).distinct()


def _rooted(marked: DataFrame) -> DataFrame:
    """(fp, root, component_id) of every fingerprint of rows (doc_id, fp)."""
    distinct = common.settled(marked.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "simhash-distinct")
    joined = components(links(distinct.select("fp")))  # node, root: of linked fingerprints only
    rooted = distinct.join(joined.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first_id", F.coalesce("root", "fp").alias("root"))
    rooted = common.settled(rooted, "simhash-rooted")
    least = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    return common.joined(rooted, least, "root").select("fp", "root", "component_id")


def near_duplicates(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """doc_id, fp (signed) and component_id (smallest doc_id reachable through links) of every row."""
    marked = common.settled(fingerprints(docs, shingle), "simhash-fp")
    return common.joined(marked, _rooted(marked).select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


def _digests(text: Column) -> tuple[Column, Column]:
    """128 bits that stand for a text."""
    return F.xxhash64(text).alias("_mark"), F.xxhash64(F.lit(1), text).alias("_more")


def representatives(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """One whole row of each group of near-duplicates: the one of the smallest doc_id, if any has one.

    Of texts of the group that share that doc_id (or have none) the one of the smallest digest stays, of
    rows that repeat both any one. A doc_id on texts of several groups stands for each of them by itself.
    """
    read = common.texts(docs).select("doc_id", "text", *_digests(F.col("text")))
    row = lambda ids, ts, marks, more: [(i, signed(fingerprint(t, shingle)), a, b) for i, t, a, b in zip(ids, ts, marks, more, strict=True)]
    marked = common.settled(common.by_rows(read, "doc_id long, fp long, _mark long, _more long", row), "simhash-fp")
    each = common.settled(marked.groupBy("doc_id", "fp", "_mark", "_more").agg(F.count("*").alias("n")), "simhash-texts")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "_mark", "_more", "n"))
    kept = common.settled(common.joined(each, _rooted(marked), "fp").groupBy("root").agg(first.alias("x")).select("x.*"), "simhash-kept")
    names = docs.columns
    own = docs.toDF(*[f"c{k}" for k in range(len(names))])  # whatever the columns' names, none clashes
    text, key = own[f"c{names.index('text')}"].cast("string"), own[f"c{names.index('doc_id')}"].cast("long")
    own = own.select("*", key.alias("_id"), *_digests(text))
    total = kept.agg(F.sum("n").alias("n")).first()["n"] or 0
    hot = F.col("n") > max(1.0, total * common.HOT_SHARE)

    def among(rows: DataFrame, table: DataFrame, how: str) -> DataFrame:
        return rows.join(table, [rows["_id"].eqNullSafe(table["doc_id"]), rows["_mark"] == table["_mark"], rows["_more"] == table["_more"]], how)

    if not kept.filter("n > 1").limit(1).count():
        out = among(own, kept.hint("shuffle_hash"), "left_semi")
    else:  # a row that is there very often goes to no task of its own
        often = common.settled(kept.filter(hot), "simhash-often")  # fewer than 1 / HOT_SHARE rows
        out = among(own, F.broadcast(often), "left_semi").unionByName(among(among(own, F.broadcast(often), "left_anti"), kept.filter(~hot).hint("shuffle_hash"), "left_semi"))
        out = out.dropDuplicates(["_id", "_mark", "_more"])
    return out.select(*[F.col(f"c{k}").alias(n) for k, n in enumerate(names)])
