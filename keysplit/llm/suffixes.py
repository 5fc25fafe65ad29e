"""Repeated byte strings by distributed prefix doubling.

A position's rank for span h stands for its next h bytes: Spark deals the names of positions out by range,
sorts them, and numbers the distinct ones (``ranked``). The rank for twice the span comes from sorting the
pairs (rank at p, rank at p + h) the same way (``doubled``). A position whose rank is its own drops out after
each sort; the doubling ends at the length asked for, 400 bytes unless ``Lengths`` says otherwise (figures below are
for these; halves of odd lengths overlap by a byte). First ranks are those of the next 200 bytes, named by 128 bits;
pairs of ranks are compared as they are.

Ranking every position of a corpus would move tens of times the corpus per round, so positions that cannot
be repeated, and such as surely are, are taken out first, by content alone:

1. Anchors: the least 16-byte hash of each window of 184 positions. A repeated 400-byte string has
   the anchor of its own first window at the same place in each occurrence, with 200 bytes after it inside
   the string, so a position can only be repeated if its anchor's rank for 200 bytes is.
2. Cells: up to 16 neighbouring positions at the same distances from their anchor. All their strings share
   the cell's 385-byte core; unless that is repeated, none of them is. If the cell's whole stretch (from
   its first position to 400 bytes after its last) is repeated, all of them are. Only cells with repeated
   cores that are cut off somewhere inside the stretch, and one cell of each distinct stretch with such a
   core, go on.
3. Positions: all of those cells' positions p, and p + 200, are ranked for 200 bytes; then the pairs.

No repeated position is missed; names, cores and stretches are fingerprints of 128 bits. Within a block equal
anchors and equal stretches are merged before they are sent, so that a text with very many copies costs each
block one name.

Defined results: null and empty texts have no bytes and nothing removed; repeated rows are each
other's copies, also under one doc_id; matches never cross documents; an empty table gives no rows. What is kept of
a text are bytes, as a string may begin or end inside a character. A text is held whole by one task, up to the 2 GB
that Spark allows a value.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks, common

SPAN = 400
FIRST, SECOND = 1, 2  # a position is ranked as the first or the second half of a string
GRAM = 16
CELL = 16
LEVEL = 5  # of compression of what blocks hold
WITHIN = 0x80  # a cell whose stretch is repeated within its block
ALL, NAMED = 1, 2  # a cell's repeated as a whole; its positions are to be named
ROWS = "doc_id long, n_bytes long, starts array<long>, ends array<long>, kept binary"


@dataclass(frozen=True)
class Lengths:
    """The length of the strings whose repeats go, and the lengths that follow from it."""

    span: int = SPAN

    def __post_init__(self):
        if self.span <= 2 * GRAM:
            raise ValueError(f"strings of {self.span} bytes: the shortest that can be found are of {2 * GRAM + 1}")

    @property
    def half(self) -> int:
        return (self.span + 1) // 2

    @property
    def second(self) -> int:
        """How far a string's second half is from its first."""
        return self.span - self.half

    @property
    def window(self) -> int:
        return self.half - GRAM

    @property
    def core(self) -> int:
        return self.span - CELL + 1


def names(data: bytes, at: np.ndarray, width: int) -> np.ndarray:
    """128-bit names (n, 2) of the ``width`` bytes at each position."""
    digest = xxhash.xxh3_128_digest
    return np.frombuffer(b"".join([digest(data[p : p + width]) for p in at.tolist()]), "<u8").reshape(-1, 2)


def _least(data: bytes, start: int, many: int, window: int) -> np.ndarray:
    """For each of the windows over ``many`` positions from ``start``: where its least hash is, counted from there."""
    words = np.ndarray((many + GRAM - 8,), "<u8", data, start, (1,)) * np.uint64(0x9E3779B97F4A7C15)
    h = (words[:many] ^ (words[8 : many + 8] >> np.uint64(23))) * np.uint64(0xC2B2AE3D27D4EB4F)
    h &= np.uint64(0xFFFFFFFF00000000)
    h |= np.arange(many, dtype=np.uint64)
    grid = np.concatenate([h, np.full(-many % window, np.uint64(2**64 - 1))]).reshape(-1, window)
    left = np.minimum.accumulate(grid, axis=1).ravel()
    right = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    m = many - window + 1
    return (np.minimum(right[:m], left[window - 1 : window - 1 + m]) & np.uint64(0xFFFFFFFF)).astype(np.int64)


def anchors(data: bytes, starts: np.ndarray, ends: np.ndarray, lengths: Lengths) -> tuple[np.ndarray, np.ndarray]:
    """Anchor positions, rising, and the first position each stands for (they stand for runs of positions).

    Only positions with a whole string left in their document count; ``starts`` and ``ends`` are documents.
    """
    n, span, window = len(data), lengths.span, lengths.window
    if n < span:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    m = n - GRAM - window + 2  # windows
    least = np.empty(m, np.int32)
    for a in range(0, m, 1 << 18):
        b = min(m, a + (1 << 18))
        least[a:b] = a + _least(data, a, b - a + window - 1, window)[: b - a]
    change = np.zeros(n + 1, np.int8)
    long = ends - starts >= span
    change[starts[long]] += 1
    change[ends[long] - span + 1] -= 1
    at = np.flatnonzero(np.cumsum(change[:n], dtype=np.int8) > 0)
    of = least[at].astype(np.int64)
    new = np.flatnonzero(np.concatenate([[True], (np.diff(of) != 0) | (np.diff(at) != 1)])) if len(at) else at
    return of[new], at[new]


def _names(block: int, at: np.ndarray, name: np.ndarray, role: np.ndarray) -> pa.RecordBatch:
    """Rows of names to be ranked."""
    n, half = len(at), name.view(np.int64)
    return _rows(n, kind=pa.repeat("name", n), block=pa.repeat(block, n), hi=pa.array(half[:, 1]), lo=pa.array(half[:, 0]), at=pa.array(at.astype(np.int32)), role=pa.array(role.astype(np.int32)))


def _anchors_sent(block: int, at: np.ndarray, name: np.ndarray) -> tuple[list[tuple], pa.RecordBatch]:
    """A block's anchors: a name repeated within the block is sent once, without a position."""
    order = np.lexsort((name[:, 0], name[:, 1]))
    key, at = name[order], at[order]
    first = np.concatenate([[True], (key[1:] != key[:-1]).any(axis=1)])
    run = np.cumsum(first) - 1
    many = np.bincount(run) > 1
    own = [("reply", -1, block, blocks.packed(at[many[run]].astype(np.uint32)))] if many.any() else []
    return own, _names(block, np.where(many, -1, at[first]), key[first], np.full(int(first.sum()), FIRST))


def _rerank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (a, b, block, at, role) sorted by (a, b), to (block, at, role, rank) of those whose (a, b) occurs again.

    Ranks rise with (a, b) over the whole table: a task's partition, then the distinct pairs within it.
    """
    from pyspark import TaskContext

    base, rank = TaskContext.get().partitionId() << 40, 0
    key, first, again = None, None, False  # the run that goes on: its pair, its first row, whether that has been given
    for batch in batches:
        if not batch.num_rows:
            continue
        a, b, block, at, role = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        new = np.concatenate([[key != (a[0], b[0])], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
        ranks = rank + np.cumsum(new)
        same = ~new
        same[:-1] |= ~new[1:]
        if not new[0] and not again:
            yield _ranks([first[0]], [first[1]], [first[2]], [base + rank])
        yield _ranks(block[same], at[same], role[same], base + ranks[same])
        key, rank, again = (a[-1], b[-1]), int(ranks[-1]), bool(same[-1])
        first = (block[-1], at[-1], role[-1])


def _ranks(block, at, role, rank) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(block, pa.int64()), pa.array(at, pa.int32()), pa.array(role, pa.int32()), pa.array(rank, pa.int64())], names=["block", "at", "role", "rank"])


def ranked(pairs: DataFrame, parts: int) -> DataFrame:
    """block, at, role and rank of the rows (a, b, block, at, role) whose pair (a, b) is not the only one of its kind."""
    dealt = pairs.repartitionByRange(parts, "a", "b").sortWithinPartitions("a", "b")
    return dealt.mapInArrow(_rerank, "block long, at int, role int, rank long")


def doubled(ranks: DataFrame, span: int, parts: int) -> DataFrame:
    """Ranks for twice the span of the positions that were ranked as FIRST, from those at p and at p + span."""
    first, second = (F.when(F.col("role").bitwiseAND(r) > 0, F.struct((F.col("at") - d).alias("at"), F.lit(r).alias("half"), "rank")) for r, d in ((FIRST, 0), (SECOND, span)))
    halves = ranks.select("block", F.explode(F.array(first, second)).alias("x")).filter("x is not null").select("block", "x.*")
    at = lambda r: F.max(F.when(F.col("half") == r, F.col("rank")))
    both = halves.groupBy("block", "at").agg(at(FIRST).alias("a"), at(SECOND).alias("b")).filter("a is not null and b is not null")
    return ranked(both.select("a", "b", "block", "at", F.lit(FIRST).alias("role")), parts)


CELL_ROW = np.dtype([("core", "<u8", 2), ("stretch", "<u8", 2), ("low", "<u4"), ("more", "u1")])


def _sent_cells(block: int, low: np.ndarray, more: np.ndarray, core: np.ndarray, stretch: np.ndarray, buckets: int) -> list[tuple]:
    """Rows that pack a block's cells by their cores' buckets; of equal stretches one cell is sent, marked WITHIN."""
    bucket = (core[:, 1] % np.uint64(buckets)).astype(np.int64)
    order = np.lexsort((stretch[:, 0], stretch[:, 1], core[:, 0], core[:, 1], bucket))
    bucket, core, stretch, low, more = bucket[order], core[order], stretch[order], low[order], more[order].astype(np.uint8)
    first = np.concatenate([[True], (core[1:] != core[:-1]).any(axis=1) | (stretch[1:] != stretch[:-1]).any(axis=1)])
    run = np.cumsum(first) - 1
    many = np.bincount(run) > 1
    out = []
    if many.any():
        out.append(("reply", -1, block, blocks.packed((low[many[run]].astype(np.uint32), more[many[run]], np.full(int(many[run].sum()), ALL, np.uint8)))))
    rows = np.empty(int(first.sum()), CELL_ROW)
    rows["core"], rows["stretch"], rows["low"], rows["more"] = core[first], stretch[first], low[first], np.where(many, more[first] | WITHIN, more[first])
    bucket = bucket[first]
    edge = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]])
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        out.append(("cell", int(bucket[a]), block, rows[a:b].tobytes()))
    return out


def _reranked_cells(table: pa.Table) -> pa.Table:
    """One bucket's cells, sorted by core and stretch; each block gets those repeated as a whole, or to be named."""
    block = table.column("block").to_pylist()
    parts = [np.frombuffer(data, CELL_ROW) for data in table.column("payload").to_pylist()]
    rows, source = np.concatenate(parts), np.repeat(np.arange(len(parts)), [len(p) for p in parts])
    core, stretch, low, more = (rows[c] for c in ("core", "stretch", "low", "more"))
    order = np.lexsort((stretch[:, 0], stretch[:, 1], core[:, 0], core[:, 1]))
    core, stretch, within = core[order], stretch[order], (more[order] & WITHIN) > 0
    new_core = np.concatenate([[True], (core[1:] != core[:-1]).any(axis=1)])
    new = np.concatenate([[True], new_core[1:] | (stretch[1:] != stretch[:-1]).any(axis=1)])
    of_core, of = np.cumsum(new_core) - 1, np.cumsum(new) - 1
    whole = ((np.bincount(of) > 1) | (np.bincount(of, within) > 0))[of]
    repeated = ((np.bincount(of_core) > 1) | (np.bincount(of_core, within) > 0))[of_core]
    cut_off = repeated & ~whole
    active = (np.bincount(of_core, cut_off) > 0)[of_core]
    status = np.empty(len(core), np.uint8)
    status[order] = np.where(whole, ALL, 0) | np.where(active & (cut_off | (whole & new)), NAMED, 0)
    hit = np.flatnonzero(status)
    cut = np.searchsorted(source[hit], np.arange(len(block) + 1))
    return _replies([(b, blocks.packed((low[h], more[h] & 15, status[h]))) for k, b in enumerate(block) if len(h := hit[cut[k] : cut[k + 1]])])


def _replies(rows: list[tuple]) -> pa.Table:
    return pa.table({"block": pa.array([r[0] for r in rows], pa.int64()), "payload": pa.array([r[1] for r in rows], pa.binary())})


PARTS = "kind string, bucket int, block long, payload binary, hi long, lo long, at int, role int"
SCHEMA = common.arrow_schema(PARTS)


def _rows(n: int, **columns: pa.Array) -> pa.RecordBatch:
    """A batch of the given columns of PARTS, the others null."""
    return pa.RecordBatch.from_arrays([columns[f.name].cast(f.type) if f.name in columns else pa.nulls(n, f.type) for f in SCHEMA], schema=SCHEMA)


def _part(rows: list[tuple]) -> pa.RecordBatch:
    """Packed rows (kind, bucket, block, payload) as one batch."""
    return common.to_batch([(*r, None, None, None, None) for r in rows], SCHEMA)


def _done(block: int, ids: list, texts: list[bytes]) -> list[tuple]:
    """The row of a block's texts that lose nothing."""
    return [("done", -1, block, blocks.packed((ids, texts), LEVEL))] if ids else []


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts that lose nothing, a row each again."""
    out = common.arrow_schema(ROWS)
    for batch in batches:
        for data in batch.column(0):
            yield common.to_batch([(d, len(t), [], [], t) for d, t in zip(*blocks.unpacked(data.as_py()), strict=True)], out)


def _steps(rising: np.ndarray) -> np.ndarray:
    """Rising numbers as their differences, which compress well."""
    return np.diff(rising, prepend=0).astype(np.int32)


def _first(lengths: Lengths):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, texts in blocks.gathered(batches):
            short = [(d, t) for d, t in zip(ids, texts, strict=True) if len(t) < lengths.span]
            long = [(d, t) for d, t in zip(ids, texts, strict=True) if len(t) >= lengths.span]
            rows, sent = _done(block, [d for d, _ in short], [t for _, t in short]), None
            if long:
                ids, texts = [d for d, _ in long], [t for _, t in long]
                data, sizes = b"".join(texts), np.array([len(t) for t in texts])
                ends = np.cumsum(sizes)
                at, stands = anchors(data, ends - sizes, ends, lengths)
                spot = np.unique(at)
                own, sent = _anchors_sent(block, spot, names(data, spot, lengths.half))
                rows += [*own, ("block", -1, block, blocks.packed((ids, sizes, data, _steps(at), _steps(stands)), LEVEL))]
            yield _part(rows)
            if sent:
                yield sent

    return run


def _open(table: pa.Table) -> tuple[tuple, list]:
    """A block's own payload and the answers it got."""
    own, found = None, []
    for kind, data in zip(table.column("kind").to_pylist(), table.column("payload").to_pylist(), strict=True):
        if kind == "block":
            own = blocks.unpacked(data)
        elif data is not None:
            found.append(blocks.unpacked(data))
    return own, found


def _spots(table: pa.Table) -> list[np.ndarray]:
    """The positions among the answers that came a row each."""
    at = table.column("at").drop_null().to_numpy()
    return [at[at >= 0]]


def _positions(found: list) -> np.ndarray:
    return np.unique(np.concatenate(found)).astype(np.int64) if found else np.empty(0, np.int64)


def _narrowed(ids: list, sizes: np.ndarray, data: bytes, spots: list[np.ndarray]) -> tuple:
    """The documents that hold any of the given positions, ids and texts of the others, and how far positions move."""
    ends = np.cumsum(sizes)
    keep = np.zeros(len(ids), bool)
    for x in spots:
        keep[np.searchsorted(ends, x, side="right")] = True
    starts = ends - sizes
    done = [ids[k] for k in np.flatnonzero(~keep)], [data[starts[k] : ends[k]] for k in np.flatnonzero(~keep)]
    own = [ids[k] for k in np.flatnonzero(keep)], sizes[keep], b"".join([data[starts[k] : ends[k]] for k in np.flatnonzero(keep)])
    shift = np.cumsum(np.where(keep, 0, sizes))
    return own, done, lambda x: x - shift[np.searchsorted(ends, x, side="right")]


def _spread(low: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The positions of runs that begin at ``low``."""
    return np.repeat(low - np.cumsum(size) + size, size) + np.arange(size.sum())


def _second(lengths: Lengths, buckets: int):
    def run(table: pa.Table) -> pa.Table:
        (ids, sizes, data, at, stands), found = _open(table)
        block, at, stands = table.column("block")[0].as_py(), np.cumsum(at, dtype=np.int64), np.cumsum(stands, dtype=np.int64)
        ends = np.cumsum(sizes)
        # an anchor stands for the positions from ``stands`` to the next anchor's, or the last of its document
        last = np.minimum(np.concatenate([stands[1:], [len(data)]]), ends[np.searchsorted(ends, stands, side="right")] - lengths.span + 1) - 1
        good = np.isin(at, _positions(found + _spots(table)))
        at, near, far = at[good], at[good] - last[good], at[good] - stands[good]  # distances to the last and the first position
        k = _spread(near // CELL, far // CELL - near // CELL + 1)
        of = np.repeat(np.arange(len(at)), far // CELL - near // CELL + 1)
        high, low = at[of] - np.maximum(near[of], k * CELL), at[of] - np.minimum(far[of], k * CELL + CELL - 1)
        own, done, moved = _narrowed(ids, sizes, data, [low])
        rows = _done(block, *done)
        if len(low):
            rows += _sent_cells(block, moved(low), high - low, names(data, at[of] - k * CELL, lengths.core), _stretches(data, low, high + lengths.span), buckets)
            rows.append(("block", -1, block, blocks.packed(own, LEVEL)))
        return pa.Table.from_batches([_part(rows)])

    return run


def _stretches(data: bytes, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    digest = xxhash.xxh3_128_digest
    return np.frombuffer(b"".join([digest(data[a:b]) for a, b in zip(low.tolist(), high.tolist(), strict=True)]), "<u8").reshape(-1, 2)


def _third(lengths: Lengths):
    def run(table: pa.Table) -> pa.Table:
        (ids, sizes, data), found = _open(table)
        block = table.column("block")[0].as_py()
        low, more, status = (np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.empty(0, np.uint8) for _ in range(3))
        low, more = low.astype(np.int64), more.astype(np.int64)
        own, done, moved = _narrowed(ids, sizes, data, [low])
        rows, out = _done(block, *done), []
        if len(low):
            named, whole = (status & NAMED) > 0, (status & ALL) > 0
            spot = np.unique(_spread(low[named], more[named] + 1))
            if len(spot):
                both = np.union1d(spot, spot + lengths.second)
                role = np.where(np.isin(both, spot, assume_unique=True), FIRST, 0) | np.where(np.isin(both, spot + lengths.second, assume_unique=True), SECOND, 0)
                out.append(_names(block, moved(both), names(data, both, lengths.half), role))
            rows.append(("block", -1, block, blocks.packed((*own, moved(low[whole]).astype(np.uint32), more[whole].astype(np.uint8)), LEVEL)))
        return pa.Table.from_batches([_part(rows), *out])

    return run


def _fourth(lengths: Lengths):
    def run(table: pa.Table) -> pa.Table:
        (ids, sizes, data, low, more), _ = _open(table)
        step, spot, low = np.zeros(len(data) + lengths.span + 1, np.int32), _positions(_spots(table)), low.astype(np.int64)
        for at, size in ((spot, np.full(len(spot), lengths.span)), (low, more.astype(np.int64) + lengths.span)):
            step += np.bincount(at, minlength=len(step)).astype(np.int32)
            step -= np.bincount(at + size, minlength=len(step)).astype(np.int32)
        gone = np.cumsum(step[: len(data)]) > 0
        buf, rows, at = np.frombuffer(data, np.uint8), [], 0
        for d, n in zip(ids, sizes.tolist(), strict=True):
            g = gone[at : at + n]
            edge = np.flatnonzero(np.diff(g, prepend=False, append=False))
            rows.append((d, n, edge[::2], edge[1::2], buf[at : at + n][~g].tobytes()))
            at += n
        return pa.Table.from_batches([common.to_batch(rows, common.arrow_schema(ROWS))])

    return run


def deduplicated(docs: DataFrame, span: int = SPAN) -> DataFrame:
    """doc_id, n_bytes, starts and ends of the runs removed and the bytes kept, of every row.

    Removed are the bytes covered by a string of ``span`` bytes, 33 at least, that starts anywhere else too. Runs are
    maximal, in bytes of the UTF-8 text, ends exclusive.
    """
    lengths, text = Lengths(span), common.texts(docs)
    buckets = blocks.buckets_for(text)
    own = ["kind", "block", "payload"]

    def answered(parts: DataFrame, answers: DataFrame):
        mine = parts.filter("kind in ('block', 'reply')").select(*own)
        return mine.unionByName(answers.withColumn("kind", F.lit("reply")), allowMissingColumns=True).groupBy("block")

    def named(parts: DataFrame) -> DataFrame:
        return parts.filter("kind = 'name'").select(F.col("hi").alias("a"), F.col("lo").alias("b"), "block", "at", "role")

    done = []

    def step(parts: DataFrame, tag: str, before: blocks.Kinds | None) -> blocks.Kinds:
        """Writes a step; of the one before only finished documents are needed any more."""
        new = blocks.by_kind(parts, tag)
        done.append(new.df.filter("kind = 'done'").select("payload"))
        if before:
            before.drop("block", "name", "cell", "reply")
        return new

    one = step(text.mapInArrow(_first(lengths), PARTS), "anchors", None)
    spots = ranked(named(one.df), buckets).filter("at >= 0").select("block", "at")
    two = step(answered(one.df, spots).applyInArrow(_second(lengths, buckets), PARTS), "cells", one)
    cells = two.df.filter("kind = 'cell'").select("bucket", "block", "payload").groupBy("bucket").applyInArrow(_reranked_cells, "block long, payload binary")
    three = step(answered(two.df, cells).applyInArrow(_third(lengths), PARTS), "positions", two)
    repeated = doubled(ranked(named(three.df), buckets), lengths.second, buckets).select("block", "at")
    last = answered(three.df, repeated).applyInArrow(_fourth(lengths), ROWS)
    for d in done:
        last = last.unionByName(d.mapInArrow(_whole, ROWS))
    return last


def without_repeats(docs: DataFrame, span: int = SPAN) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans and kept_sha256 of every row: the outcome of ``deduplicated`` in figures."""
    removed = F.aggregate(F.arrays_zip("starts", "ends"), F.lit(0).cast("long"), lambda n, x: n + x["ends"] - x["starts"])
    return deduplicated(docs, span).select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("starts").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
