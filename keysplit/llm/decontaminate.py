"""Benchmark decontamination: a broadcast hash set of the normalised test windows.

Words are runs of 0-9, a-z and non-ASCII characters after lower-casing A-Z. A benchmark item gives
every window of ``window`` consecutive words (an item with fewer words, but not none, is one window).
Training texts are scanned whole: words outside the benchmark's vocabulary break a text into runs, and
only runs as long as a window are looked up in the hash set, whose keys are whole windows, so a hit is
verified by the look-up itself.

The benchmark is broadcast in slices of at most ``SLICE_BYTES`` of text each. One slice is the usual
case; a larger benchmark costs one more pass over the texts for each slice and no more memory.

Defined results: a null text has no words and is never contaminated; items of a null text are skipped, those of a
null id hit but are not listed; repeated items each count; an empty benchmark gives no hits; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.ship import ship

from . import common

WINDOW = 13
SLICE_BYTES = 32 << 20
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_FOLD).split()


class Windows:
    """The windows of some benchmark items, keyed by word numbers, by length."""

    def __init__(self, items: list[tuple[str, str]], window: int = WINDOW):
        self.ids: dict[bytes, int] = {}
        self.by_size: dict[int, dict[tuple, dict[str, None]]] = {}
        for item, text in items:
            w = [self.ids.setdefault(x, len(self.ids)) for x in words(text)]
            n = min(window, len(w))
            for at in range(len(w) - n + 1) if n else ():
                owners = self.by_size.setdefault(n, {}).setdefault(tuple(w[at : at + n]), {})
                if item is not None:
                    owners[item] = None

    def hits(self, ws: list[bytes]) -> tuple[np.ndarray, set[str]]:
        """A mask of the words inside an occurring window, and the items whose windows occur."""
        mask, items = np.zeros(len(ws), bool), set()
        get = self.ids.get
        ids = [get(w, -1) for w in ws]
        known = np.fromiter(ids, np.int64, len(ids)) >= 0
        edge = np.flatnonzero(np.diff(np.concatenate([[False], known, [False]]).view(np.int8)))
        for n, found in self.by_size.items():
            for a, b in zip(edge[::2][np.diff(edge)[::2] >= n], edge[1::2][np.diff(edge)[::2] >= n], strict=True):
                for at in range(a, b - n + 1):
                    owners = found.get(tuple(ids[at : at + n]))
                    if owners is not None:
                        mask[at : at + n] = True
                        items.update(owners)
        return mask, items


_made: list = []  # of this worker: the items last seen and their windows


def _windows(shared, window: int) -> Windows:
    """The hash set of a broadcast slice, made once in a worker whatever tasks it runs."""
    items = shared.value
    if not _made or _made[0] is not items or _made[1] != window:
        _made[:] = [items, window, Windows(items, window)]
    return _made[2]


def _slices(benchmark: DataFrame) -> Iterator[list[tuple[str, str]]]:
    """Item ids (as strings) and texts, in lists of bounded size; rows arrive one by one, at least one list comes."""
    out, size = [], 0
    rows = benchmark.select(F.col("item_id").cast("string"), F.col("text").cast("string")).filter("text is not null")
    for item, text in rows.toLocalIterator():
        if size and size + len(text) > SLICE_BYTES:
            yield out
            out, size = [], 0
        out.append((item, text))
        size += len(text)
    yield out


def scan(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, text, n_words, hit (the mask of hit words, packed bits), items (sorted ids of items that occur)."""
    spark = docs.sparkSession
    out = common.texts(docs).withColumns({"hit": F.lit(None).cast("binary"), "items": F.array().cast("array<string>")})
    slices = _slices(benchmark)
    items = next(slices)
    while items is not None:
        after = next(slices, None)
        shared = spark.sparkContext.broadcast(items)

        def rows(ids, ts, hits, known, shared=shared):
            known_windows, out = _windows(shared, window), []
            for i, t, h, old in zip(ids, ts, hits, known, strict=True):
                ws = words(t)
                mask, found = known_windows.hits(ws)
                if h:
                    mask |= np.unpackbits(np.frombuffer(h, np.uint8), count=len(ws)).astype(bool)
                out.append((i, t, len(ws), np.packbits(mask).tobytes() if mask.any() else None, sorted({*old, *found})))
            return out

        out = common.by_rows(out.select("doc_id", "text", "hit", "items"), "doc_id long, text string, n_words long, hit binary, items array<string>", rows)
        if after is not None:
            out = common.settled(out, "benchmark-slice")
        items = after
    return out


def judge(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated: hit words make up a twentieth or more."""
    return _judged(scan(docs, benchmark, window).select("doc_id", "n_words", "hit", "items"), "doc_id")


def _judged(scanned: DataFrame, key: str) -> DataFrame:
    def rows(ids, n_words, masks, items):
        out = []
        for i, n, m, found in zip(ids, n_words, masks, items, strict=True):
            n_hit = int(np.unpackbits(np.frombuffer(m, np.uint8)).sum()) if m else 0
            out.append((i, n, n_hit, len(found), hashlib.sha256(",".join(found).encode()).hexdigest(), n_hit > 0 and 20 * n_hit >= n))
        return out

    return common.by_rows(scanned, f"{key} long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean", rows, 4096)


def without_spans(text: str | None, mask: np.ndarray) -> str | None:
    """The text without its hit words (and what stands between two hit neighbours)."""
    if text is None or not mask.any():
        return text
    data = text.encode()
    fold = np.frombuffer(data.translate(_FOLD), np.uint8) != 32
    edge = np.flatnonzero(np.diff(np.concatenate([[False], fold, [False]]).view(np.int8)))
    starts, ends, kept, at = edge[::2], edge[1::2], [], 0
    runs = np.flatnonzero(np.diff(np.concatenate([[False], mask, [False]]).view(np.int8)))
    for a, b in zip(runs[::2], runs[1::2], strict=True):
        kept.append(data[at : starts[a]])
        at = ends[b - 1]
    return (b"".join(kept) + data[at:]).decode()


def clean(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows, whole, that are not contaminated."""
    spark, at = docs.sparkSession, docs.columns.index("text")
    ship(spark)
    mask_column = "hit" + "_" * max(map(len, docs.columns))  # a name that no input column has
    out, slices = docs.withColumn("text", docs["text"].cast("string")).select("*", F.lit(None).cast("binary").alias(mask_column)), _slices(benchmark)
    items = next(slices)
    while items is not None:
        after = next(slices, None)
        shared = spark.sparkContext.broadcast(items)

        def run(batches, shared=shared, last=after is None):
            known = _windows(shared, window)
            for batch in batches:
                for part in common.slices(batch, 2048):
                    masks = []
                    for t, old in zip(part.column(at).to_pylist(), part.column(part.num_columns - 1).to_pylist(), strict=True):
                        ws = words(t)
                        mask, _ = known.hits(ws)
                        if old:
                            mask |= np.unpackbits(np.frombuffer(old, np.uint8), count=len(ws)).astype(bool)
                        masks.append((np.packbits(mask).tobytes() if mask.any() else None, 20 * int(mask.sum()) < max(1, len(ws))))
                    part = part.set_column(part.num_columns - 1, mask_column, pa.array([m for m, _ in masks], pa.binary()))
                    yield part.filter(pa.array([ok or not m for m, ok in masks], pa.bool_())) if last else part

        out = out.mapInArrow(run, out.schema)
        if after is not None:
            out = common.settled(out, "benchmark-slice")
        items = after
    return out.drop(mask_column)
