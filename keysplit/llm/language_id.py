"""Language identification by a bidirectional gated recurrent network over bytes.

Texts are cut into windows of ``WINDOW`` bytes, each read in both directions from an empty state; every
position is labelled from the two states, and a document's probabilities pool the log probabilities of
all its positions. The network is trained in numpy by backpropagation through time with Adam, on windows of the
same length drawn from a bounded sample of whole texts: about ``SAMPLE`` texts a language, of ``TEXT_BYTES`` each
and ``BYTES`` in all at most. Every language of the training rows is learnt; where there are so many that the
sample would pass about ``ROWS`` texts, they share these evenly, with one text each at least (of a language that
has longer texts only, the beginning of one). The sample is drawn by hash, its size does not grow with the rows
of a language; prediction reads every byte of every text.

Defined results: ``und`` with score 0 for a null text or one without a letter; with no labelled text at
all every text is ``und``; repeated rows get the same answer; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

WINDOW = 128
SAMPLE = 800
TEXT_BYTES, BYTES = 1 << 20, 32 << 20
ROWS = 51_200
HIDDEN = 6
STEPS = 260
BATCH = 96
UND = "und"


class Network:
    """Weights of both directions and of the output; gates stand in the order update, reset, candidate."""

    def __init__(self, names: list[str], hidden: int = HIDDEN, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.names, self.hidden = names, hidden
        self.p = {}
        for d in ("f", "b"):
            self.p[f"x{d}"] = rng.normal(0, 0.3, (256, 3 * hidden)).astype(np.float32)
            self.p[f"u{d}"] = (rng.normal(0, 1, (hidden, 3 * hidden)) / np.sqrt(hidden)).astype(np.float32)
        self.p["o"] = (rng.normal(0, 1, (2 * hidden, len(names))) / np.sqrt(2 * hidden)).astype(np.float32)
        self.p["c"] = np.zeros(len(names), np.float32)

    def states(self, seq: np.ndarray, d: str, keep: list | None = None) -> np.ndarray:
        """States (steps, batch, hidden) of one direction over byte rows (steps, batch); ``keep`` gets what training needs."""
        x, u, n = self.p["x" + d], self.p["u" + d], self.hidden
        h = np.zeros((seq.shape[1], n), np.float32)
        out = np.empty((*seq.shape, n), np.float32)
        for t in range(len(seq)):
            a = x[seq[t]]
            r = h @ u
            a[:, : 2 * n] += r[:, : 2 * n]
            gates = a[:, : 2 * n]
            np.tanh(np.multiply(gates, 0.5, out=gates), out=gates)
            gates *= 0.5
            gates += 0.5
            cand = a[:, 2 * n :]
            cand += gates[:, n:] * r[:, 2 * n :]
            np.tanh(cand, out=cand)
            new = cand + gates[:, :n] * (h - cand)
            if keep is not None:
                keep.append((h, a, r[:, 2 * n :]))
            out[t] = h = new
        return out

    def gradients(self, seq: np.ndarray, labels: np.ndarray) -> dict[str, np.ndarray]:
        """Of the mean cross-entropy over all positions of byte rows (batch, steps) with a label a row."""
        n, steps = self.hidden, seq.shape[1]
        kept: dict[str, list] = {"f": [], "b": []}
        order = {"f": np.ascontiguousarray(seq.T), "b": np.ascontiguousarray(seq.T[::-1])}
        f, b = (self.states(order[d], d, kept[d]) for d in "fb")
        both = np.concatenate([f, b[::-1]], axis=2)
        logit = both @ self.p["o"] + self.p["c"]
        e = np.exp(logit - logit.max(axis=2, keepdims=True))
        err = e / e.sum(axis=2, keepdims=True)
        err[:, np.arange(len(labels)), labels] -= 1
        err /= seq.size
        flat = err.reshape(-1, err.shape[2])
        g = {"o": both.reshape(-1, 2 * n).T @ flat, "c": flat.sum(axis=0)}
        back = err @ self.p["o"].T
        for d, dh_all in (("f", back[:, :, :n]), ("b", back[::-1, :, n:])):
            u = self.p["u" + d]
            gx, gu, dh = np.zeros_like(self.p["x" + d]), np.zeros_like(u), np.zeros((seq.shape[0], n), np.float32)
            steps_da = np.empty((steps, seq.shape[0], 3 * n), np.float32)
            for t in range(steps - 1, -1, -1):
                h, a, rn = kept[d][t]
                z, r, cand = a[:, :n], a[:, n : 2 * n], a[:, 2 * n :]
                dh = dh + dh_all[t]
                dcand = dh * (1 - z) * (1 - cand * cand)
                da = np.concatenate([dh * (h - cand) * z * (1 - z), dcand * rn * r * (1 - r), dcand], axis=1)
                steps_da[t] = da
                dr = da.copy()
                dr[:, 2 * n :] *= r
                gu += h.T @ dr
                dh = dh * z + dr @ u.T
            np.add.at(gx, order[d].ravel(), steps_da.reshape(-1, 3 * n))
            g["x" + d], g["u" + d] = gx, gu
        return g

    def votes(self, seq: np.ndarray, d: str) -> np.ndarray:
        """What one direction adds to each position's logits, (steps, languages, batch).

        The same states as ``states``, with the batch in the last place, where numpy works on whole rows.
        """
        n = self.hidden
        x, u = (np.ascontiguousarray(self.p[k + d].T) for k in "xu")
        x[: 2 * n] *= 0.5  # half the argument, for the gates' form by tanh
        u[: 2 * n] *= 0.5
        o = np.ascontiguousarray((self.p["o"][:n] if d == "f" else self.p["o"][n:]).T)
        h, a, r = (np.zeros((k * n, seq.shape[1]), o.dtype) for k in (1, 3, 3))
        out = np.empty((len(seq), len(self.names), seq.shape[1]), o.dtype)
        for t in range(len(seq)):
            np.take(x, seq[t], axis=1, out=a, mode="clip")
            np.matmul(u, h, out=r)
            twice, cand, rest = a[: 2 * n], a[2 * n :], r[2 * n :]
            twice += r[: 2 * n]
            np.tanh(twice, out=twice)
            twice += 1  # both gates, doubled
            rest *= twice[n:]
            rest *= 0.5
            cand += rest
            np.tanh(cand, out=cand)
            h -= cand
            h *= twice[:n]
            h *= 0.5
            h += cand
            np.matmul(o, h, out=out[t])
        return out

    def log_probabilities(self, rows: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Sums over positions of each window's log probabilities; rows (windows, WINDOW), padded after their length."""
        order = np.ascontiguousarray(rows.T)
        t = np.arange(rows.shape[1])[:, None]
        back = np.where(t < lengths, lengths - 1 - t, t)
        logit = self.votes(order, "f")
        logit += self.p["c"][:, None]
        logit += np.take_along_axis(self.votes(np.take_along_axis(order, back, axis=0), "b"), back[:, None, :], axis=0)
        logit -= logit.max(axis=1, keepdims=True)
        logit -= np.log(np.exp(logit).sum(axis=1, keepdims=True))
        logit *= (t < lengths)[:, None, :]
        return logit.sum(axis=0, dtype=np.float64).T


def train(texts: list[bytes], labels: list[str], steps: int | None = None, seed: int = 11) -> Network:
    """Adam over windows drawn evenly by language, then at random within a text; many languages take more steps."""
    names = sorted(set(labels))
    steps = steps or STEPS * -(-len(names) // 64)
    net, rng = Network(names), np.random.default_rng(seed)
    of = [[t for t, x in zip(texts, labels, strict=True) if x == name] for name in names]
    first, second = ({k: np.zeros_like(v) for k, v in net.p.items()} for _ in range(2))
    for step in range(1, steps + 1):
        y = rng.integers(len(names), size=BATCH)
        rows = np.full((BATCH, WINDOW), 32, np.uint8)
        for k, c in enumerate(y):
            t = of[c][rng.integers(len(of[c]))]
            at = rng.integers(max(1, len(t) - WINDOW + 1))
            piece = t[at : at + WINDOW]
            rows[k, : len(piece)] = np.frombuffer(piece, np.uint8)
        rate = 0.02 * min(1.0, step / 20) * (1 - 0.9 * step / steps)
        for k, g in net.gradients(rows, y).items():
            g = np.clip(g, -1, 1)
            first[k] = 0.9 * first[k] + 0.1 * g
            second[k] = 0.99 * second[k] + 0.01 * g * g
            net.p[k] -= (rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
    return net


def predict(net: Network, texts: list[bytes], values: int = 1 << 14) -> list[tuple[str, float]]:
    """The likeliest language of each text and its pooled probability."""
    sizes = np.array([len(t) for t in texts])
    n_win = -(-sizes // WINDOW)
    buf = np.zeros(int((n_win * WINDOW).sum()), np.uint8)
    at = np.cumsum(n_win * WINDOW) - n_win * WINDOW
    for a, t in zip(at.tolist(), texts, strict=True):
        buf[a : a + len(t)] = np.frombuffer(t, np.uint8)
    rows = buf.reshape(-1, WINDOW)
    lengths = np.full(len(rows), WINDOW)
    last = np.cumsum(n_win) - 1
    full = n_win > 0
    lengths[last[full]] = sizes[full] - (n_win[full] - 1) * WINDOW
    sums = np.zeros((len(rows), len(net.names)))
    windows = max(16, min(4096, values // len(net.names)))
    order = np.argsort(lengths, kind="stable")  # short windows together need few steps
    for k in range(0, len(rows), windows):
        part = order[k : k + windows]
        sums[part] = net.log_probabilities(rows[part, : lengths[part].max()], lengths[part])
    of = np.repeat(np.arange(len(texts)), n_win)
    total = np.stack([np.bincount(of, sums[:, c], len(texts)) for c in range(len(net.names))], axis=1) / np.maximum(sizes, 1)[:, None]
    p = np.exp(total - total.max(axis=1, keepdims=True))
    p /= p.sum(axis=1, keepdims=True)
    best = p.argmax(axis=1)
    return [(net.names[c], round(float(q), 6)) for c, q in zip(best, p[np.arange(len(texts)), best], strict=True)]


def sample(docs: DataFrame, held_mod: int, held_rest: int) -> list[tuple[bytes, str]]:
    """The training sample, by hash: about SAMPLE texts of each language, or an even share of ROWS."""
    known = docs.filter("lang is not null and text is not null and trim(text) <> ''").filter(common.remainder(held_mod) != held_rest)
    h = F.xxhash64(F.col("doc_id"), F.col("text"), F.lit("language sample"))
    known = known.withColumn("h", h).withColumn("place", F.shiftrightunsigned("h", 11))
    counts = known.groupBy("lang").agg(F.count("*").alias("n"), F.min("place").alias("least")).collect()
    if not counts:
        return []
    each = max(1, min(SAMPLE, ROWS // len(counts)))
    # the least hash of a language is always in, so that none is left out by chance
    limits = [(r["lang"], max(r["least"], int(min(1.0, each / r["n"]) * (1 << 53)))) for r in counts]
    limit = docs.sparkSession.createDataFrame(limits, "lang string, most long")
    picked = known.join(F.broadcast(limit), "lang").filter("place <= most")
    picked = picked.groupBy("lang", "h").agg(F.min("text").alias("text")).withColumn("size", F.octet_length("text"))  # a repeated row counts once
    fits = F.col("size") <= TEXT_BYTES
    order = Window.partitionBy("lang").orderBy(~fits, "h")
    ranked = picked.withColumns({"rank": F.row_number().over(order), "upto": F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0))})
    kept = ranked.filter((F.col("rank") == 1) | (fits & (F.col("rank") <= 2 * each) & (F.col("upto") <= BYTES // len(counts))))
    rows = kept.orderBy("h", "lang", "rank").select("lang", F.substring("text", 1, TEXT_BYTES // 4).alias("start"), "text", fits.alias("fits")).select("lang", F.when(F.col("fits"), F.col("text")).otherwise(F.col("start")).alias("text")).collect()
    return [(r["text"].encode(), r["lang"]) for r in rows]


def identify(docs: DataFrame, held_mod: int = 4, held_rest: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row; learns from the others than remainder ``held_rest``."""
    base = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"), docs["lang"].cast("string").alias("lang"))
    picked = sample(base, held_mod, held_rest)
    net = train([t for t, _ in picked], [x for _, x in picked]) if picked else None
    shared = docs.sparkSession.sparkContext.broadcast(net)
    schema = common.arrow_schema("doc_id long, held_out boolean, lang_pred string, score double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, 2048, 2 << 20):
                ids, texts, held = (c.to_pylist() for c in part.columns)
                lettered = [k for k, t in enumerate(texts) if t and any(map(str.isalpha, t))]
                out = [(i, h, UND, 0.0) for i, h in zip(ids, held, strict=True)]
                if shared.value and lettered:
                    for k, (name, p) in zip(lettered, predict(shared.value, [texts[k].encode() for k in lettered]), strict=True):
                        out[k] = (ids[k], held[k], name, p)
                yield common.to_batch(out, schema)

    return common.texts(docs).withColumn("held", common.remainder(held_mod) == held_rest).mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")
