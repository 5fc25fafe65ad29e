"""Compression-distance toxicity: two trained zstandard dictionaries and calibrated thresholds.

From a bounded sample of labelled training rows zstandard trains one dictionary on the windows of ordinary text
and one on the windows of toxic text that hold a stretch typical of it (the other windows of toxic texts are
ordinary ones). A window is a word with the blanks around it, longer words in overlapping pieces. Every window
of a text is compressed with either dictionary, and the ordinary length less the toxic one tells how much closer
it is to toxic text. A text is judged by its closest windows. Threshold and slope are calibrated on sampled rows
that the dictionaries were not trained on.

Each byte is written as three before compression, so that what a match saves stands out from what it costs.
Copies among the sampled rows are thinned out first: they would make chance stretches look typical.

Parameters of the fit: ``TOXIC`` and ``ORDINARY`` rows at most, chosen by hash, of ``CLASS_BYTES`` in all and
``TEXT_BYTES`` each at most (longer texts are not learned from). Scoring reads every byte of every text.

Defined results: null and empty texts score as no window at all; a doc_id labelled more than once counts as
toxic if any label says so; of a labelled doc_id on several texts the least text is learned from; null labels are
not learned from; without rows of both classes every score is 0; where there are too few windows to train a
dictionary on, they are the dictionary as they are; repeated rows score alike; an empty table gives no rows.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

TOXIC, ORDINARY = 1600, 3200
CLASS_BYTES, TEXT_BYTES = 24 << 20, 1 << 20
GRAM = 5
SKEW = 2.3
#: sizes of the dictionaries and of the segments they are trained in, in bytes of text
TOXIC_SIZE, TOXIC_SEGMENT, ORDINARY_SIZE, ORDINARY_SEGMENT = 4096, 15, 16384, 20
OFTEN = 30  # a frequent ordinary window counts so often at most
WIDE = 20
THRESHOLD = 0.7
CACHE_WORDS = 500_000
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_CODES = np.random.default_rng(5).integers(0, 256, (256, 3)).astype(np.uint8)


def words(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_FOLD).split()


def expanded(data: bytes) -> bytes:
    return _CODES[np.frombuffer(data, np.uint8)].tobytes()


def _thinned(texts: list[list[bytes]]) -> list[list[bytes]]:
    """Without texts that share a quarter of their least triples of words with earlier ones."""
    seen: set[int] = set()
    out = []
    for ws in texts:
        least = sorted({zlib.crc32(b" ".join(ws[k : k + 3])) for k in range(max(1, len(ws) - 2))})[:8]
        if 4 * sum(h in seen for h in least) < len(least):
            out.append(ws)
            seen.update(least)
    return out


def _grams(texts: list[list[bytes]]) -> Counter:
    """In how many texts each stretch of GRAM bytes of a word with its blanks occurs."""
    count: Counter = Counter()
    for ws in texts:
        found = set()
        for w in set(ws):
            w = b" " + w + b" "
            found.update(w[k : k + GRAM] for k in range(len(w) - GRAM + 1))
        count.update(found)
    return count


def _typical(own: Counter, other: Counter, n_own: int, n_other: int) -> set[bytes]:
    least = max(3, 0.008 * n_own)
    return {g for g, n in own.items() if n >= least and math.log((n + 0.5) / (n_own + 1)) - math.log((other[g] + 0.5) / (n_other + 1)) > SKEW}


def _windows(word: bytes) -> list[bytes]:
    """A word with the blanks around it, in overlapping pieces if it is long."""
    full = b" " + word + b" "
    return [full[k : k + WIDE] for k in range(0, max(1, len(full) - WIDE // 2), WIDE // 2)]


def _window_counts(texts: list[list[bytes]]) -> Counter:
    count: Counter = Counter()
    for w, n in Counter(w for ws in texts for w in ws).items():
        for x in _windows(w):
            count[x] += n
    return count


def _trained(count: Counter, size: int, segment: int) -> bytes:
    """A dictionary of about ``size`` bytes of text, trained on windows as often as they are counted."""
    samples = [expanded(w) for w, n in sorted(count.items()) for _ in range(n)]
    samples = [samples[k] for k in np.random.default_rng(3).permutation(len(samples))]
    try:
        return zstandard.train_dictionary(3 * size, samples, k=3 * segment, d=8).as_bytes()
    except zstandard.ZstdError:  # too few samples
        return b"".join(expanded(w) for w, _ in reversed(count.most_common(size // WIDE)))


class Model:
    """Two dictionaries, the threshold on the closest window and the slope of the score."""

    def __init__(self, toxic: bytes, ordinary: bytes, threshold: float = 9.0, slope: float = 0.8):
        self.toxic, self.ordinary, self.threshold, self.slope = toxic, ordinary, threshold, slope
        self._open()

    def __getstate__(self):
        return self.toxic, self.ordinary, self.threshold, self.slope

    def __setstate__(self, state):
        self.toxic, self.ordinary, self.threshold, self.slope = state
        self._open()

    def _open(self) -> None:
        kinds = zstandard.ZstdCompressionParameters(window_log=16, hash_log=14, chain_log=14, search_log=3, min_match=7, strategy=zstandard.STRATEGY_FAST, write_checksum=0, write_content_size=0, write_dict_id=0, format=zstandard.FORMAT_ZSTD1_MAGICLESS)
        self.compress = []
        for data in (self.toxic, self.ordinary):
            own = zstandard.ZstdCompressionDict(data, dict_type=zstandard.DICT_TYPE_AUTO)
            own.precompute_compress(compression_params=kinds)
            self.compress.append(zstandard.ZstdCompressor(dict_data=own, compression_params=kinds).compress)
        self.known: dict[bytes, int] = {}

    def closeness(self, word: bytes) -> int:
        """Of the closest window of a word: how much shorter it gets with the toxic dictionary than with the ordinary one."""
        best = -WIDE
        for window in map(expanded, _windows(word)):
            near, far = (len(c(window)) for c in self.compress)
            best = max(best, far - near)
        return best

    def closest(self, ws: list[bytes]) -> tuple[int, int]:
        """The closest window of a text, and how many distinct words reach the threshold."""
        known, many = self.known, 0
        if len(known) > CACHE_WORDS:
            known.clear()
        best = -WIDE
        for w in set(ws):
            d = known.get(w)
            if d is None:
                d = known[w] = self.closeness(w)
            if d > best:
                best = d
            many += d >= self.threshold
        return best, many

    def score(self, text: str | None) -> float:
        ws = words(text)
        if not ws:
            return 0.0
        best, many = self.closest(ws)
        x = self.slope * (best - self.threshold + 0.5 + 0.5 * min(4, max(0, many - 1))) + math.log(THRESHOLD / (1 - THRESHOLD))
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, x))))


def fit(rows: list[tuple[str, int]]) -> Model | None:
    """From (text, label) rows; every third calibrates."""
    made: dict[int, list] = {0: [], 1: []}
    held: list[tuple[list[bytes], int]] = []
    for k, (text, label) in enumerate(rows):
        ws = words(text)
        if ws:
            held.append((ws, label)) if k % 3 == 2 else made[label].append(ws)
    made = {k: _thinned(v) for k, v in made.items()}
    if not made[0] or not made[1]:
        return None
    grams = {k: _grams(v) for k, v in made.items()}
    typical = _typical(grams[1], grams[0], len(made[1]), len(made[0]))
    toxic = Counter({w: n for w, n in _window_counts(made[1]).items() if any(w[k : k + GRAM] in typical for k in range(len(w) - GRAM + 1))})
    usual = Counter({w: min(n, OFTEN) for w, n in _window_counts(made[0]).items()})
    model = Model(_trained(toxic, TOXIC_SIZE, TOXIC_SEGMENT), _trained(usual, ORDINARY_SIZE, ORDINARY_SEGMENT))
    _calibrate(model, held)
    return model


def _calibrate(model: Model, held: list[tuple[list[bytes], int]]) -> None:
    """The lowest threshold at which few ordinary rows pass and toxic ones gain: the best rate of catches less twice the rate of false ones."""
    got = [(model.closest(ws)[0], label) for ws, label in held]
    n = [max(1, sum(1 for _, x in got if x == k)) for k in (0, 1)]
    best = (-1.0, model.threshold)
    for t in sorted({d for d, _ in got}):
        caught, wrong = (sum(1 for d, x in got if x == k and d >= t) / n[k] for k in (1, 0))
        best = max(best, (caught - 2 * wrong, float(t)))
    if best[0] > 0:
        model.threshold = best[1]


def sample(docs: DataFrame, labels: DataFrame, held_mod: int, held_rest: int) -> list[tuple[str, int]]:
    """Bounded: the rows of least hash of each class."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).filter("doc_id is not null and toxic in (0, 1)").filter(common.remainder(held_mod) != held_rest)
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).withColumn("h", F.xxhash64("doc_id", F.lit("toxicity sample")))
    picked = known.filter("toxic = 1").orderBy("h", "doc_id").limit(TOXIC).union(known.filter("toxic = 0").orderBy("h", "doc_id").limit(ORDINARY))
    text = common.texts(docs).join(F.broadcast(picked), "doc_id").groupBy("h", "doc_id", "toxic").agg(F.min("text").alias("text"))
    text = text.withColumn("size", F.octet_length("text")).filter(F.col("size") <= TEXT_BYTES)
    upto = F.sum("size").over(Window.partitionBy("toxic").orderBy("h", "doc_id").rowsBetween(Window.unboundedPreceding, 0))
    rows = text.withColumn("upto", upto).filter(F.col("upto") <= CLASS_BYTES).orderBy("h", "doc_id").select("text", "toxic").collect()  # TOXIC + ORDINARY at most
    return [(r["text"], r["toxic"]) for r in rows]


def scored(docs: DataFrame, labels: DataFrame, held_mod: int = 3, held_rest: int = 1) -> DataFrame:
    """doc_id, held_out, score and predicted of every row; learns from the others than remainder ``held_rest``."""
    model = fit(sample(docs, labels, held_mod, held_rest))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = common.arrow_schema("doc_id long, held_out boolean, score double, predicted int")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, 2048):
                ids, texts, held = (c.to_pylist() for c in part.columns)
                scores = [shared.value.score(t) if shared.value else 0.0 for t in texts]
                yield common.to_batch([(i, h, s, int(s >= THRESHOLD)) for i, h, s in zip(ids, held, scores, strict=True)], schema)

    return common.texts(docs).withColumn("held", common.remainder(held_mod) == held_rest).mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def ordinary(docs: DataFrame, labels: DataFrame, held_mod: int = 3, held_rest: int = 1) -> DataFrame:
    """The rows, whole, that are not predicted toxic."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(sample(docs, labels, held_mod, held_rest)))
    return common.filtered(docs, lambda part: [not shared.value or shared.value.score(t) < THRESHOLD for t in common.text_of(part)])
