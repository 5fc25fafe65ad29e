"""Order-preserving packing of tokenized documents into sequences of bounded length.

Windows are cut where documents or sentences end, by dynamic programming over those places: a window
costs its padding plus a truncation penalty for the place it ends at. As padding is the window's
length short of the limit, the best start of a window ending at e minimises cost(s) + s over the last
``limit`` tokens, a sliding minimum kept in a monotone queue: one pass, each place enters and leaves
once. Only inside a stretch without an end of more than ``stride`` tokens are further places added, at even
distances and a penalty that no ordinary padding reaches, so that every text can be cut. ``boundaries`` reports
what share of the cuts is at ends.

The order kept is that of the rows within an input partition; a task packs its own rows, buffer by
buffer, and holds a bounded number of tokens. The last window of a task, if short, is split into
powers of two, which need no padding, where that costs less than padding it.

Defined results: a null or empty text still has its closing id; repeated rows are packed one by one; a
null doc_id stays null; an empty table gives no rows.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common, vocab

TOKENIZER = "word_bpe_49k.json"
CLOSING_ID = 2


@dataclass(frozen=True)
class Costs:
    """Truncation penalties in padded tokens: a window ending inside a document after a sentence, or within one.

    stride: how long a stretch without an end may be before it can be cut inside. short: what a further, short
    sequence costs at the end of a task.
    """

    sentence: int = 8
    inside: int = 512
    stride: int = 1024
    short: int = 24


def places(n: int, doc_ends: np.ndarray, sentence_ends: np.ndarray, limit: int, costs: Costs) -> tuple[np.ndarray, np.ndarray]:
    """Cut places (token offsets in 1..n, rising, the last is n) and their penalties."""
    at = np.union1d(np.union1d(doc_ends, sentence_ends), [n])
    gaps = np.diff(np.concatenate([[0], at]))
    wide = np.flatnonzero(gaps > min(costs.stride, limit))
    step = min(costs.stride, limit)
    extra = [np.arange(at[k] - gaps[k] + step, at[k], step) for k in wide]
    if extra:
        at = np.union1d(at, np.concatenate(extra))
    penalty = np.full(len(at), costs.inside)
    penalty[np.isin(at, sentence_ends, assume_unique=True)] = costs.sentence
    penalty[np.isin(at, doc_ends, assume_unique=True)] = 0
    penalty[-1] = 0
    return at, penalty


def windows(at: np.ndarray, penalty: np.ndarray, limit: int) -> list[int]:
    """Ends of the windows, from the first token on, of least total padding and penalty."""
    spots, cost, back = [0, *at.tolist()], [0], [0]
    queue: deque[tuple[int, int]] = deque([(0, 0)])  # (cost + place, index), values rising
    for k, (e, p) in enumerate(zip(spots[1:], penalty.tolist(), strict=True), 1):
        while spots[queue[0][1]] < e - limit:
            queue.popleft()
        value, k0 = queue[0]
        c = value + limit - e + p
        cost.append(c)
        back.append(k0)
        while queue and queue[-1][0] >= c + e:
            queue.pop()
        queue.append((c + e, k))
    out, k = [], len(spots) - 1
    while k:
        out.append(spots[k])
        k = back[k]
    return out[::-1]


def padding(length: int, limit: int) -> int:
    """Padded ids of one sequence: up to the limit, but none at a power of two."""
    return 0 if length & (length - 1) == 0 else limit - length


def tail(length: int, limit: int, costs: Costs) -> list[int]:
    """The lengths into which the last window of a task is split."""
    if padding(length, limit) == 0:
        return [length]
    bits = [1 << b for b in range(length.bit_length() - 1, -1, -1) if length >> b & 1]
    return bits if costs.short * (len(bits) - 1) < padding(length, limit) else [length]


class Packer:
    """Packs a stream of token buffers; all but the last windows of a buffer are settled as it comes."""

    def __init__(self, first: int, limit: int, ends_sentence: np.ndarray, costs: Costs):
        self.limit, self.ends, self.costs, self.sequence = limit, ends_sentence, costs, first
        self.ids, self.docs = np.empty(0, "<u4"), []  # docs: [doc_id, tokens, tokens before the buffer]

    def add(self, doc_ids: list, ids: np.ndarray, sizes: np.ndarray) -> list[tuple]:
        self.ids = np.concatenate([self.ids, ids])
        self.docs += [[d, int(n), 0] for d, n in zip(doc_ids, sizes, strict=True)]
        return self._cut(False) if len(self.ids) > 64 * self.limit else []

    def close(self) -> list[tuple]:
        return self._cut(True) if self.docs else []

    def _cut(self, last: bool) -> list[tuple]:
        ids, limit = self.ids, self.limit
        doc_ends = np.cumsum([n - used for _, n, used in self.docs])
        sentences = np.flatnonzero(self.ends[np.minimum(ids, len(self.ends) - 1)]) + 1
        ends = windows(*places(len(ids), doc_ends, sentences, limit, self.costs), limit)
        if last:
            start = ends[-2] if len(ends) > 1 else 0
            ends[-1:] = (start + np.cumsum(tail(ends[-1] - start, limit, self.costs))).tolist()
        else:
            ends = ends[: -min(len(ends) - 1, 8)]
        out, upto = [], ends[-1]
        bounds = np.union1d(doc_ends[doc_ends < upto], ends).tolist()
        k, w, a, base = 0, 0, 0, 0
        for b in bounds:
            doc = self.docs[k]
            over = doc[2] + b - a == doc[1]
            cut = "document" if over else "sentence" if self.ends[min(int(ids[b - 1]), len(self.ends) - 1)] else "inside"
            out.append((doc[0], doc[2], b - a, vocab.ids_crc(ids[a:b]), doc[1], self.sequence, a - base, cut))
            doc[2] += b - a
            k += over
            if b == ends[w]:
                w, base = w + 1, b
                self.sequence += 1
            a = b
        self.ids, self.docs = ids[upto:].copy(), self.docs[k:]
        return out


def pack(docs: DataFrame, limit: int = 4096, tokenizer: str = TOKENIZER, costs: Costs = Costs()) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, and what ends it (``cut``).

    Sequence ids are unique: the input partition's number in the high bits. cut: document, sentence or inside.
    """
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, cut string"
    out = common.arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        words, packer = vocab.shared_ids(tokenizer), None
        for batch in batches:
            for part in common.slices(batch, 4096):
                packer = packer or Packer(TaskContext.get().partitionId() << 40, limit, words.ends_sentence, costs)
                flat, sizes = words.ids(part.column(1))
                ends = np.cumsum(sizes)
                closed = np.insert(flat, ends, CLOSING_ID)
                if rows := packer.add(part.column(0).to_pylist(), closed.astype("<u4", copy=False), sizes + 1):
                    yield common.to_batch(rows, out)
        if packer and (rows := packer.close()):
            yield common.to_batch(rows, out)

    return common.texts(docs).mapInArrow(run, schema)


def boundaries(pieces: DataFrame) -> DataFrame:
    """How many sequences end at the end of a document, of a sentence, or inside one, and their share in per mille."""
    last = pieces.groupBy("sequence_id").agg(F.max_by("cut", "offset").alias("cut"))
    per = last.groupBy("cut").agg(F.count("*").alias("n"))  # three rows
    return per.select("cut", "n", F.call_function("div", F.col("n") * 1000, F.sum("n").over(Window.partitionBy())).alias("permille"))
