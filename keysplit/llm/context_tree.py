"""Language-model scoring by context-tree weighting over bytes.

Each byte is eight binary decisions down a tree of 255 nodes, each made in the contexts of the last
0..``DEPTH`` bytes. A context node keeps how often either bit followed in the training texts; its
Krichevsky-Trofimov estimate comes in closed form from the two counts, and the weighted probability of a
node halves between that estimate and the product over its longer contexts. Scoring mixes the estimates
along the path of contexts by the weights this gives; a context never seen in training defers to its
parent. Texts are scored over their bytes, A-Z lower-cased, and a closing byte 255 (never part of
UTF-8), which also fills the context before the first byte, so that probabilities sum to one over texts.

Counts depend on nothing but (context, byte) pairs, so the corpus is gathered as counts of distinct
pairs: blocks of texts send each bucket their pairs, a bucket owns whole subtrees (all contexts that end
in the same two bytes) and weights them, the two levels above (65,535 nodes at most) are weighted from the
buckets' sums, and each block gets the log probabilities of just its own pairs back. A bucket's blocks are dealt
to shares of about ``SHARE`` blocks, as a frequent pair of bytes has pairs in every block: a share sums its
blocks' counts, the bucket's subtrees are built from the shares' sums, and each share answers its own blocks from
them. Word counts of the base score take the same way. No model is broadcast but for those two levels; what
is gathered grows with the corpus.

Defined results: a null text is the empty one, which has one token (its end) and one byte to score;
repeated rows count each; with no training text every estimate is one half a bit; an empty table gives no
rows.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks, common

DEPTH = 5
EDGE = 255
SHALLOW = 2
SHARE = 64
END = b"\n"
LN2 = math.log(2)
_HALF_LOGS = np.concatenate([[0.0], np.cumsum(np.log(np.arange(1 << 14) + 0.5))])
_LOGS = np.concatenate([[0.0], np.cumsum(np.log(np.arange(1, 1 << 15)))])


def _rising(n: np.ndarray, half: bool) -> np.ndarray:
    """log of 0.5 * 1.5 * ... (n factors) or of n!."""
    known, n = (_HALF_LOGS, n) if half else (_LOGS, n)
    small = np.minimum(n, len(known) - 1)
    out = known[small]
    large = n > small
    if large.any():
        x = n[large] + (0.5 if half else 1.0)
        stirling = (x - 0.5) * np.log(x) - x + 0.5 * math.log(2 * math.pi) + 1 / (12 * x) - 1 / (360 * x**3)
        out[large] = stirling - (0.5 * math.log(math.pi) if half else 0.0)
    return out


def estimate(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """log of the Krichevsky-Trofimov probability of a sequence with these counts."""
    return _rising(zeros, True) + _rising(ones, True) - _rising(zeros + ones, False)


def pairs(data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """(context, byte) of every byte of closed texts laid end to end: the last byte first, the coded byte lowest."""
    n, size = len(data), np.diff(np.concatenate([starts, [len(data)]]))
    code = data.astype(np.uint64)
    wide = code << np.uint64(8 * DEPTH)
    for d in range(1, DEPTH + 1):
        code[d:] |= wide[:-d] if d < n else wide[:0]
        wide >>= np.uint64(8)
    for k in range(DEPTH):  # before the first byte of a text there is its edge, not the text before it
        first = starts[size > k] + k
        code[first] |= np.uint64(((1 << 8 * (DEPTH - k)) - 1) << 8)
    return code


def by_text(codes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct codes, rising; then, code by code, the place of each occurrence among them and its text.

    Codes of 48 bits and at most ``blocks.TEXTS`` texts fit into one number, which sorts much faster than an index does.
    """
    size = np.diff(np.concatenate([starts, [len(codes)]]))
    key = np.sort(codes << np.uint64(16) | np.repeat(np.arange(len(starts), dtype=np.uint64), size))
    rising = key >> np.uint64(16)
    new = np.concatenate([[True], rising[1:] != rising[:-1]])
    return rising[new], np.cumsum(new) - 1, (key & np.uint64(0xFFFF)).astype(np.int64)


def closed(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The texts, each with its closing byte, as one array, and where each starts."""
    ends = np.cumsum([len(t) + 1 for t in texts])
    return np.frombuffer(b"\xff".join([*texts, b""]), np.uint8), ends - np.diff(np.concatenate([[0], ends]))


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, rising, and their counts."""
    order = np.argsort(keys)
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.empty(0, np.int64)
    return keys[first], np.add.reduceat(counts, first) if len(first) else counts


class Level:
    """The nodes of one context length and one bit of the byte: keys (context, bits so far), counts and weights."""

    def __init__(self, key: np.ndarray, zeros: np.ndarray, ones: np.ndarray, below: np.ndarray | None):
        """below: each node's sum of weighted log probabilities over longer contexts, if there are any."""
        self.key, self.zeros, self.ones = key, zeros, ones
        own = estimate(zeros, ones)
        self.weighted = own if below is None else np.logaddexp(own, below) - LN2
        self.stop = np.ones(len(key)) if below is None else np.exp(own - LN2 - self.weighted)

    def mixed(self, key: np.ndarray, bit: np.ndarray, deeper: np.ndarray) -> np.ndarray:
        """Probability of each bit from this length on; ``deeper`` is NaN where no longer context is known."""
        if not len(self.key):
            return deeper
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        seen = self.key[at] == key
        here = (np.where(bit, self.ones[at], self.zeros[at]) + 0.5) / (self.zeros[at] + self.ones[at] + 1.0)
        stop = self.stop[at]
        return np.where(seen, np.where(np.isnan(deeper), here, stop * here + (1 - stop) * deeper), deeper)


def levels(codes: np.ndarray, counts: np.ndarray, down_to: int = SHALLOW, below: dict | None = None, deepest: int = DEPTH) -> dict[tuple[int, int], Level]:
    """Levels (length, bit) of the subtrees over distinct pairs; ``codes`` have ``deepest`` context bytes.

    below: for lengths whose longer contexts are elsewhere, the sums by (length, bit): (key, sum).
    """
    out: dict[tuple[int, int], Level] = {}
    for d in range(deepest, down_to - 1, -1):
        if d < deepest:
            codes, counts = summed((codes >> np.uint64(16) << np.uint64(8)) | (codes & np.uint64(255)), counts)
        for j in range(8):
            ones = np.where((codes >> np.uint64(7 - j)) & np.uint64(1), counts, 0)
            node = codes >> np.uint64(8 - j)
            first = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]])) if len(node) else np.empty(0, np.int64)
            key = node[first]
            n, one = (np.add.reduceat(x, first) if len(first) else np.empty(0, np.int64) for x in (counts, ones))
            under = None
            if d < deepest:
                child = out[d + 1, j]
                parent = (child.key >> np.uint64(8 + j) << np.uint64(j)) | (child.key & np.uint64((1 << j) - 1))
                under = np.bincount(np.searchsorted(key, parent), child.weighted, len(key))
            elif below is not None:
                k, v = below[d, j]
                under = np.bincount(np.searchsorted(key, k), v, len(key))
            out[d, j] = Level(key, n - one, one, under)
    return out


def log_probabilities(codes: np.ndarray, deep: dict, shallow: dict) -> np.ndarray:
    """Natural log of the mixed probability of the byte of each pair in its context."""
    total = np.zeros(len(codes))
    for j in range(8):
        bit = (codes >> np.uint64(7 - j)) & np.uint64(1) == 1
        p = np.full(len(codes), np.nan)
        for d in range(DEPTH, -1, -1):
            key = (codes >> np.uint64(8 * (DEPTH + 1 - d)) << np.uint64(j)) | ((codes & np.uint64(255)) >> np.uint64(8 - j))
            level = (deep if d >= SHALLOW else shallow).get((d, j))
            if level:
                p = level.mixed(key, bit, p)
        total += np.log(np.where(np.isnan(p), 0.5, p))
    return total


# -- what blocks send, and buckets answer


def bucket_of(codes: np.ndarray, buckets: int) -> np.ndarray:
    """By the last two bytes of context, so that a bucket owns whole subtrees."""
    return ((codes >> np.uint64(8 * (DEPTH - 1))) * np.uint64(0x9E3779B1) % np.uint64(1 << 32) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)


def _narrow(values: np.ndarray) -> np.ndarray:
    top = int(values.max()) if len(values) else 0
    return values.astype(next(t for t in (np.uint8, np.uint16, np.uint32, np.uint64) if top <= np.iinfo(t).max))


def _coded(codes: np.ndarray) -> np.ndarray:
    """Rising codes as steps, in as few bytes as they take, one byte place after the other."""
    steps = np.diff(codes, prepend=np.uint64(0))
    return np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8)[:, : DEPTH + 1].T)


def _decoded(places: np.ndarray) -> np.ndarray:
    out = np.zeros((places.shape[1], 8), np.uint8)
    out[:, : DEPTH + 1] = places.T
    return np.cumsum(out.reshape(-1).view("<u8"), dtype=np.uint64)


PARTS = "kind string, bucket int, block long, payload binary"
SUMS = "length int, bit int, key long, zeros long, ones long, below double"
ROWS = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _words(texts: list[bytes]) -> Iterator[list[bytes]]:
    for t in texts:
        yield t.split()


def word_bucket(words: list[bytes], buckets: int) -> np.ndarray:
    return np.fromiter(map(zlib.crc32, words), np.int64, len(words)) % buckets


def _gather(buckets: int, held_mod: int, held_rest: int):
    schema = common.arrow_schema(PARTS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, texts in blocks.gathered(batches):
            texts = [t.lower() for t in texts]
            held = np.array([zlib.crc32(b"" if d is None else str(d).encode()) % held_mod == held_rest for d in ids])
            rows = [("block", -1, block, blocks.packed((ids, held, texts)))]
            data, starts = closed(texts)
            codes = pairs(data, starts)
            codes = np.sort((codes << np.uint64(1)) | np.repeat(held, np.diff(np.concatenate([starts, [len(data)]]))))
            trained, codes = codes & np.uint64(1) == 0, codes >> np.uint64(1)
            first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]]))
            counts = np.add.reduceat(trained, first, dtype=np.int64)
            codes = codes[first]
            of = bucket_of(codes, buckets)
            order = np.argsort(of, kind="stable")
            edge = np.searchsorted(of[order], np.arange(buckets + 1))
            for b in range(buckets):
                mine = order[edge[b] : edge[b + 1]]
                if len(mine):
                    rows.append(("pair", b, block, blocks.packed((_coded(codes[mine]), _narrow(counts[mine])))))
            known: Counter = Counter()
            for ws, h in zip(_words(texts), held, strict=True):
                if h:
                    known.update(dict.fromkeys(ws, 0))
                else:
                    known.update(ws)
            known[END] = int((~held).sum())
            words = sorted(known)
            of = word_bucket(words, buckets)
            for b in np.unique(of).tolist():
                mine = [words[k] for k in np.flatnonzero(of == b)]
                rows.append(("word", b, block, blocks.packed((b" ".join(mine), _narrow(np.array([known[w] for w in mine]))))))
            yield common.to_batch(rows, schema)

    return run


def _merged(table: pa.Table, summed_apart: bool = False) -> tuple[np.ndarray, np.ndarray, list]:
    """Distinct trained pairs of a bucket with their counts, and each block's pairs.

    summed_apart: the counts are in rows without a block, not in those of the blocks.
    """
    asked, codes, counts = [], [np.empty(0, np.uint64)], [np.empty(0, np.int64)]
    of = table.column("block").to_pylist() if "block" in table.column_names else [None] * len(table)
    for b, data in zip(of, table.column("payload").to_pylist(), strict=True):
        places, n = blocks.unpacked(data)
        c = _decoded(places)
        if b is not None:  # a block's pairs; shares' sums hold the counts of all blocks
            asked.append((b, c))
        if b is None or not summed_apart:
            codes.append(c[n > 0])
            counts.append(n[n > 0].astype(np.int64))
        if sum(map(len, codes)) > 1 << 22:
            merged = summed(np.concatenate(codes), np.concatenate(counts))
            codes, counts = [merged[0]], [merged[1]]
    return *summed(np.concatenate(codes), np.concatenate(counts)), asked


def _share_sums(table: pa.Table) -> pa.Table:
    """Counts of a share's distinct pairs, packed like a block's."""
    codes, counts, _ = _merged(table)
    return pa.table({"bucket": table.column("bucket")[:1], "payload": pa.array([blocks.packed((_coded(codes), _narrow(counts)))], pa.binary())})


def _upper_sums(table: pa.Table) -> pa.Table:
    """What the levels above need of a bucket: counts and weighted sums by the nodes of one-byte contexts."""
    codes, counts, _ = _merged(table)
    deep = levels(codes, counts)
    rows = []
    for j in range(8):
        level = deep[SHALLOW, j]
        parent = ((level.key >> np.uint64(8 + j) << np.uint64(j)) | (level.key & np.uint64((1 << j) - 1))).astype(np.int64)
        key, at = np.unique(parent, return_inverse=True)
        sums = [np.bincount(at, x, len(key)) for x in (level.zeros, level.ones, level.weighted)]
        rows += [(SHALLOW - 1, j, int(k), int(z), int(o), float(w)) for k, z, o, w in zip(key, *sums, strict=True)]
    return pa.Table.from_batches([common.to_batch(rows, common.arrow_schema(SUMS))])


def upper_levels(rows: list) -> dict[tuple[int, int], Level]:
    """The levels of contexts of one and no byte, from the buckets' sums."""
    out: dict[tuple[int, int], Level] = {}
    for j in range(8):
        mine = sorted((r for r in rows if r["bit"] == j), key=lambda r: r["key"])
        key = np.array([r["key"] for r in mine], np.uint64)
        zeros, ones, below = (np.array([r[c] for r in mine], t) for c, t in (("zeros", np.int64), ("ones", np.int64), ("below", float)))
        out[1, j] = one = Level(key, zeros, ones, below)
        top = key & np.uint64((1 << j) - 1)
        root, at = np.unique(top, return_inverse=True)
        sums = [np.bincount(at, x, len(root)) for x in (zeros, ones, one.weighted)]
        out[0, j] = Level(root, sums[0].astype(np.int64), sums[1].astype(np.int64), sums[2])
    return out


def _answer(shared):
    def run(table: pa.Table) -> pa.Table:
        codes, counts, asked = _merged(table, True)
        deep, rows, bucket = levels(codes, counts), [], table.column("bucket")[0].as_py()
        if not asked:
            return pa.Table.from_batches([common.to_batch([], common.arrow_schema("block long, kind string, bucket int, payload binary"))])
        every = np.unique(np.concatenate([c for _, c in asked]))
        found = np.concatenate([log_probabilities(every[k : k + (1 << 18)], deep, shared.value) for k in range(0, len(every), 1 << 18)]).astype(np.float32)
        for b, c in asked:
            rows.append((b, "pair", bucket, found[np.searchsorted(every, c)].tobytes()))
        return pa.Table.from_batches([common.to_batch(rows, common.arrow_schema("block long, kind string, bucket int, payload binary"))])

    return run


def _word_counts(table: pa.Table) -> pa.Table:
    """Counts of a bucket's words over all blocks, for each block in the order it sent them; the bucket's totals in the place of a block."""
    total: Counter = Counter()
    asked = [(b, *blocks.unpacked(d)) for b, d in zip(table.column("block").to_pylist(), table.column("payload").to_pylist(), strict=True)]
    for _, words, n in asked:
        for w, c in zip(_split(words), n.tolist(), strict=True):
            total[w] += c
    bucket = table.column("bucket")[0].as_py()
    rows = [(b, "word", bucket, np.array([total[w] for w in _split(words)], "<i8").tobytes()) for b, words, _ in asked]
    rows += [(sum(total.values()), "tokens", bucket, None), (sum(c > 0 for c in total.values()), "distinct", bucket, None)]
    return pa.Table.from_batches([common.to_batch(rows, common.arrow_schema("block long, kind string, bucket int, payload binary"))])


def _split(words: bytes) -> list[bytes]:
    return words.split(b" ")


def _score(buckets: int, n_train: int, n_distinct: int):
    def run(table: pa.Table) -> pa.Table:
        got: dict[tuple[str, int], bytes] = {}
        own: tuple = ()
        for kind, b, data in zip(table.column("kind").to_pylist(), table.column("bucket").to_pylist(), table.column("payload").to_pylist(), strict=True):
            if kind == "block":
                own = blocks.unpacked(data)
            else:
                got[kind, b] = data
        ids, held, texts = own
        data, starts = closed(texts)
        codes, place, text = by_text(pairs(data, starts), starts)
        of = bucket_of(codes, buckets)
        logs = np.empty(len(codes))
        for b in np.unique(of).tolist():
            logs[of == b] = np.frombuffer(got["pair", b], np.float32)
        scores = np.bincount(text, logs[place], len(starts)) / math.log(10)
        words = sorted(set().union(*map(bytes.split, texts), [END]))
        of = word_bucket(words, buckets)
        count = np.empty(len(words), np.int64)
        for b in np.unique(of).tolist():
            count[of == b] = np.frombuffer(got["word", b], "<i8")
        below = math.log10(n_train + n_distinct + 1)
        log_count = dict(zip(words, np.log10(count + 1.0).tolist(), strict=True))
        new = {w for w, c in zip(words, count.tolist(), strict=True) if not c}
        rows = []
        for d, h, ws, s in zip(ids, held.tolist(), _words(texts), scores.tolist(), strict=True):
            n = len(ws) + 1
            known = n - (END in new) - (0 if new.isdisjoint(ws) else sum(map(new.__contains__, ws)))
            rows.append((d, h, n, known, n_train, math.fsum(map(log_count.__getitem__, ws)) + log_count[END] - n * below, s))
        return pa.Table.from_batches([common.to_batch(rows, common.arrow_schema(ROWS))])

    return run


def score(docs: DataFrame, held_mod: int = 7, held_rest: int = 2) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score (log10) of every row."""
    text = common.texts(docs)
    buckets = blocks.buckets_for(text)
    parts = blocks.by_kind(text.mapInArrow(_gather(buckets, held_mod, held_rest), PARTS), "contexts").df
    shares = -(-parts.filter("kind = 'block'").count() // SHARE)
    asked = parts.filter("kind = 'pair'").select("bucket", F.pmod(F.xxhash64("block"), F.lit(max(1, shares))).cast("int").alias("share"), "block", "payload")
    summed_up = common.settled(asked.groupBy("bucket", "share").applyInArrow(_share_sums, "bucket int, payload binary"), "shares")
    sums = summed_up.groupBy("bucket").applyInArrow(_upper_sums, SUMS).groupBy("length", "bit", "key").agg(F.sum("zeros").alias("zeros"), F.sum("ones").alias("ones"), F.sum("below").alias("below"))
    shared = docs.sparkSession.sparkContext.broadcast(upper_levels(sums.collect()))  # at most 65,280 rows
    trees = summed_up.select("bucket", F.explode(F.sequence(F.lit(0), F.lit(max(1, shares) - 1))).alias("share"), F.lit(None).cast("long").alias("block"), "payload")
    reply = "block long, kind string, bucket int, payload binary"
    words = common.settled(parts.filter("kind = 'word'").select("bucket", "block", "payload").groupBy("bucket").applyInArrow(_word_counts, reply), "words")
    totals = {r["kind"]: r["n"] for r in words.filter("kind <> 'word'").groupBy("kind").agg(F.sum("block").alias("n")).collect()}
    n, v = totals.get("tokens", 0), totals.get("distinct", 0)
    cols = ["block", "kind", "bucket", "payload"]
    answers = asked.union(trees).groupBy("bucket", "share").applyInArrow(_answer(shared), reply).union(words.filter("kind = 'word'").select(*cols))
    return parts.filter("kind = 'block'").select(*cols).union(answers).groupBy("block").applyInArrow(_score(buckets, n, v), ROWS)
