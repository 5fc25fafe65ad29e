"""Personal data by bootstrapped contextual extraction.

Seeds are what patterns of form find for certain: e-mail and IP addresses, card numbers that pass Luhn,
international phone numbers, and secrets (access key ids, hexadecimal tokens, password assignments). The words
around seeds induce lexical patterns: one or two words before, one after, one on either side. A scan of the
corpus counts what stands in the slots of the patterns that enough distinct seeds induce; patterns whose slots
hold little else are sure (looser written forms of the kind, which may be unseen instances, do not count). Candidates come from the slots of sure patterns, whatever their form: any token that
is no plain word, and longer spans in looser written forms of a kind (blanks inside them included; every way to
read neighbouring groups of digits is one). Spark scores the graph of patterns and instances in turns: a pattern
by the share of sure mentions among all in its slots, an instance by the sure patterns that meet it. Candidates
met by ``PATTERNS`` sure patterns become instances of their kind; a scan finds all their mentions, which count
as sure and induce patterns in the next turn, until a turn accepts nothing new (more than ``ROUNDS`` turns are
an error). Seeds always stay.

Scores are counts over the whole corpus; a pattern that meets a large share of all rows (a frequent word) is
only ever an aggregate, never a gathered group. Patterns and instances go to the scans in slices of bounded
size, one more scan each beyond the first.

Defined results: null and empty texts have no spans; repeated rows have the same spans, and their mentions
count each; patterns and instances are texts of any length; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.ship import ship

from . import common

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "secret")
ROUNDS = 1000
SUPPORT = 4
CONFIDENCE = 0.8
PATTERNS = 2
#: bytes of patterns or instances that one scan looks for
SLICE_BYTES = 32 << 20
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_EDGE = ".,;:!?\"'()[]{}<>"
_TOKEN = re.compile(r'[^\s="]+|=')
#: certain forms of secrets
_KEY_ID = re.compile(r"(?<![0-9A-Za-z])AKIA[0-9A-Z]{16}(?![0-9A-Za-z])")
_HEX = re.compile(r"(?<![0-9A-Za-z])[0-9a-f]{40}(?![0-9A-Za-z])")
_PASSWORD = re.compile(r"(?<![0-9A-Za-z])password=([^\s\"']{8,})")
_DIGITS = re.compile(r"[^0-9]")
#: written forms of each kind that are looser than the seeds'
_AT = re.compile(r"@|\(at\)|\[at\]")
_SITE = re.compile(r"[\w.()\[\]-]++")
_BEFORE_AT = frozenset("_.%+-")
_GAP = r"(?:[-_:,.]|\[\.\]|\(\.\))"
_LOOSE_IP = re.compile(r"(?<![0-9])(?=([0-9]{1,3}(?:[-_:,]|\[\.\]|\(\.\))[0-9]{1,3}(?:" + _GAP + r"[0-9]{1,3}){2})(?![0-9]))")
_RUN = re.compile(r"[0-9]++(?:[ ()./_-]++[0-9]++)*")
_GROUP = re.compile(r"[0-9]++")
_LOOSE_CARD = re.compile(r"[0-9](?:[ ./_-]?[0-9]){12,18}")
_LOOSE_PHONE = re.compile(r"\(?[0-9](?:[ ().0-9/-]*[0-9])?")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    out, at, free = [], text.find("@"), 0
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            out.append((start, found.end()))
            free = found.end()
        at = text.find("@", max(free, at + 1))
    return out


def seeds(text: str) -> list[tuple[str, int, int]]:
    """The certain spans, by kind and start."""
    out = [("email", a, b) for a, b in emails(text)]
    if not any(d in text for d in "0123456789"):
        return out
    out += [("ip", *m.span()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = _DIGITS.sub("", m[0])
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in _PHONE.finditer(text) if 9 <= len(_DIGITS.sub("", m[0])) <= 15]
    return out


def secrets(text: str) -> list[tuple[str, int, int]]:
    """The certain secrets."""
    out = [("secret", *m.span(1)) for m in _PASSWORD.finditer(text)] if "password=" in text else []
    if any(d in text for d in "0123456789"):
        out += [("secret", *m.span()) for m in _KEY_ID.finditer(text)] if "AKIA" in text else []
        out += [("secret", *m.span()) for m in _HEX.finditer(text) if not m[0].isdigit() and not m[0].isalpha()]
    return out


def certain(text: str) -> list[tuple[str, int, int]]:
    return seeds(text) + secrets(text)


def _readings(text: str, at: int, end: int) -> list[tuple[str, int, int]]:
    """Every span of text[at:end] that is of a looser form of a kind; they may overlap."""
    out, free = [], at
    for m in _AT.finditer(text, at, end):
        if m.start() < free:
            continue
        start = m.start()
        while start > free and (text[start - 1].isalnum() or text[start - 1] in _BEFORE_AT):
            start -= 1
        site = _SITE.match(text, m.end(), end)
        if site and start < m.start():
            a, b = start, free = start, site.end()
            while a < m.start() and text[a] in _EDGE:
                a += 1
            while b > m.end() and text[b - 1] in _EDGE:
                b -= 1
            if a < m.start() and b > m.end():
                out.append(("email", a, b))
    out += [("ip", *m.span(1)) for m in _LOOSE_IP.finditer(text, at, end)]
    for run in _RUN.finditer(text, at, end):
        if run.end() - run.start() < 7:
            continue
        groups = [m.span() for m in _GROUP.finditer(text, *run.span())]
        for k, (a, _) in enumerate(groups):
            opened = a > at and text[a - 1] == "("
            n = 0
            for c, b in groups[k:]:
                n += b - c
                if n > 19:
                    break
                if n >= 13 and _LOOSE_CARD.fullmatch(text, a, b):
                    out.append(("card", a, b))
                if 7 <= n <= 15 and _LOOSE_PHONE.fullmatch(text, a, b):
                    out.append(("phone", a - (opened and ")" in text[a:b]), b))
    return out


def candidates(text: str, taken: list[tuple[str, int, int]]) -> list[tuple[str, int, int, bool]]:
    """Spans of a looser written form of a kind outside the certain spans, blanks inside them included.

    Neighbouring numbers can be read together or apart, and all readings are given. The last field says
    whether a reading is the main one, the longest from the left; the others overlap one that is.
    """
    found, at = [], 0
    for a, b in [*sorted((a, b) for _, a, b in taken), (len(text), len(text))]:
        if a > at:
            found += _readings(text, at, a)
        at = max(at, b)
    out, free = [], 0
    for kind, a, b in sorted(found, key=lambda x: (x[1], -x[2], KINDS.index(x[0]))):
        out.append((kind, a, b, a >= free))
        if a >= free:
            free = b
    return out


# -- words around mentions, and what stands in slots


def words(text: str) -> list[str]:
    """Lower-cased words without the signs at their edges; an equals sign is a word."""
    return [w for x in text.lower().replace("=", " = ").replace('"', " ").split() if (w := x.strip(_EDGE))]


def placed(text: str) -> tuple[list[str], list[int], list[int]]:
    """The same words, and where each starts and ends."""
    found, starts, ends = [], [], []
    for m in _TOKEN.finditer(text):
        raw, a = m[0], m.start()
        left = raw.lstrip(_EDGE)
        word = left.rstrip(_EDGE)
        if word:
            a += len(raw) - len(left)
            found.append(word.lower())
            starts.append(a)
            ends.append(a + len(word))
    return found, starts, ends


def patterns(ws: list[str], before: int, after: int) -> list[str]:
    """The patterns around a slot that begins after word ``before`` and ends before word ``after`` (-1, len: none)."""
    out = []
    if before >= 0:
        out.append(f"l {ws[before]}")
        if before:
            out.append(f"ll {ws[before - 1]} {ws[before]}")
    if after < len(ws):
        out.append(f"r {ws[after]}")
        if before >= 0:
            out.append(f"lr {ws[before]} {ws[after]}")
    return out


def free(text: str) -> tuple[list[str], list[int], list[int], list[bool]]:
    """The words, where they start and end, and whether each is by itself: no part of a certain or larger loose span."""
    ws, starts, ends = placed(text)
    sure = certain(text)
    taken = [(a, b, True) for _, a, b in sure] + [(a, b, False) for _, a, b, _ in candidates(text, sure)]
    alone = [True] * len(ws)
    for a, b, always in taken:
        for k in range(bisect_right(ends, a), bisect_left(starts, b)):
            if always or a < starts[k] or b > ends[k]:
                alone[k] = False
    return ws, starts, ends, alone


def _slot(starts: list[int], ends: list[int], start: int, end: int) -> tuple[int, int]:
    """The words before and after a span, as ``patterns`` wants them; none where the span begins or ends inside a word."""
    j, k = bisect_right(ends, start), bisect_left(starts, end)
    before = -1 if j < len(starts) and starts[j] < start else j - 1
    after = len(starts) if k and ends[k - 1] > end else k
    return before, after


class Slots:
    """Looks for the slots of a set of patterns."""

    def __init__(self, wanted: list[str]):
        self.wanted = set(wanted)
        parts = [p.split(" ") for p in wanted]
        self.left = {p[1] if p[0] in ("l", "lr") else p[2] for p in parts if p[0] != "r"}
        self.right = {p[1] for p in parts if p[0] == "r"}

    def count(self, ws: list[str], into: Counter) -> None:
        """Adds how often a word stands in each pattern's slot."""
        left, right, wanted, last = self.left, self.right, self.wanted, len(ws) - 1
        for k, w in enumerate(ws):
            if w in left and k < last:
                for p in patterns(ws, k, k + 2):
                    if p[0] == "l" and p in wanted:
                        into[p] += 1
            if w in right and k:
                p = f"r {w}"
                into[p] += p in wanted

    def found(self, ws: list[str]) -> Iterator[tuple[int, str]]:
        """(word in a slot, pattern)."""
        for k, w in enumerate(ws):
            if (k and ws[k - 1] in self.left) or (k + 1 < len(ws) and ws[k + 1] in self.right):
                if not w.isalpha():
                    for p in patterns(ws, k - 1, k + 1):
                        if p in self.wanted:
                            yield k, p


def spans(found: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(found, key=lambda x: (KINDS.index(x[0]), x[1], x[2])))


def _lists(df: DataFrame, *columns: str) -> Iterator[list]:
    """The rows as tuples, in lists of bounded size; they arrive one by one."""
    out, size = [], 0
    for row in df.select(*columns).toLocalIterator():
        out.append(tuple(row))
        size += sum(map(len, out[-1])) + 64
        if size > SLICE_BYTES:
            yield out
            out, size = [], 0
    if out:
        yield out


def _emitted(docs: DataFrame, schema: str, per_text: Callable[[str], list[tuple]], tag: str) -> DataFrame:
    """What ``per_text`` gives for every text, written once."""

    def rows(texts):
        return [x for t in texts if t for x in per_text(t)]

    return common.settled(common.by_rows(common.texts(docs).select("text"), schema, rows), tag)


def _mentions(docs: DataFrame) -> DataFrame:
    """kind, instance, pattern, sure, slot: of every certain span and looser written form, with each pattern around it.

    sure: 1 of certain spans, 0 of looser forms. slot: 1 of the first that stands in a slot, 0 of other readings of it
    (and of what takes more than one word where the pattern is on either side, which is no slot of one word).
    """

    def per_text(t: str) -> list[tuple]:
        sure = certain(t)
        every = [(1, *x) for x in sure] + [(0, *x[:3]) for x in candidates(t, sure)]
        if not every:
            return []
        ws, starts, ends = placed(t)
        out, seen = [], set()
        for flag, k, a, b in every:
            before, after = _slot(starts, ends, a, b)
            for p in patterns(ws, before, after):
                slot = (k, p, after if p[0] == "r" else before)
                out.append((k, _instance(t, a, b), p, flag, int(slot not in seen and not (p.startswith("lr") and after > before + 2))))
                seen.add(slot)
        return out

    return _emitted(docs, "kind string, instance string, pattern string, sure int, slot int", per_text, "mentions")


def _instance(text: str, start: int, end: int) -> str:
    return " ".join(text[start:end].lower().split())


def _slot_counts(docs: DataFrame, lifted: DataFrame) -> DataFrame:
    """pattern, n: how many words stand in the slots of the patterns, over the whole corpus."""
    out, spark = None, docs.sparkSession
    for part in _lists(lifted, "pattern"):
        shared = spark.sparkContext.broadcast([p for p, in part])

        def run(batches, shared=shared):
            slots, total = Slots(shared.value), Counter()
            for batch in batches:
                for t in batch.column(0).to_pylist():
                    if t:
                        slots.count(words(t), total)
            yield common.to_batch(list(total.items()), common.arrow_schema("pattern string, n long"))

        found = common.settled(common.texts(docs).select("text").mapInArrow(run, "pattern string, n long").groupBy("pattern").agg(F.sum("n").alias("n")), "slot-counts")
        out = found if out is None else out.unionByName(found)
    return out if out is not None else spark.createDataFrame([], "pattern string, n long")


def _slot_words(docs: DataFrame, sure: DataFrame) -> DataFrame:
    """kind, instance, pattern: words that are no plain ones in the slots of sure patterns, outside certain spans."""
    out, spark = None, docs.sparkSession
    for part in _lists(sure, "pattern", "kind"):
        shared = spark.sparkContext.broadcast(part)
        made: dict[int, tuple] = {}

        def per_text(t: str, shared=shared, made=made) -> list[tuple]:
            if not made:
                kinds: dict[str, list[str]] = {}
                for p, k in shared.value:
                    kinds.setdefault(p, []).append(k)
                made[0] = Slots(list(kinds)), kinds
            slots, kinds = made[0]
            if next(slots.found(words(t)), None) is None:
                return []
            ws, _, _, alone = free(t)
            return [(kind, ws[k], p) for k, p in slots.found(ws) if alone[k] for kind in kinds[p]]

        found = _emitted(docs, "kind string, instance string, pattern string", per_text, "slot-words")
        out = found if out is None else out.unionByName(found)
    return out if out is not None else spark.createDataFrame([], "kind string, instance string, pattern string")


def _instance_patterns(docs: DataFrame, accepted: DataFrame) -> DataFrame:
    """kind, instance, pattern of every mention of accepted words that stand by themselves."""
    out, spark = None, docs.sparkSession
    for part in _lists(accepted, "instance", "kind"):
        shared = spark.sparkContext.broadcast(part)
        made: dict[int, dict] = {}

        def per_text(t: str, shared=shared, made=made) -> list[tuple]:
            if not made:
                made[0] = _by_instance(shared.value)
            kinds, ws = made[0], words(t)
            if kinds.keys().isdisjoint(ws):
                return []
            ws, _, _, alone = free(t)
            return [(kind, w, p) for k, w in enumerate(ws) if w in kinds and alone[k] for kind in kinds[w] for p in patterns(ws, k - 1, k + 1)]

        found = _emitted(docs, "kind string, instance string, pattern string", per_text, "instance-mentions")
        out = found if out is None else out.unionByName(found)
    return out if out is not None else spark.createDataFrame([], "kind string, instance string, pattern string")


def _by_instance(pairs: list[tuple[str, str]]) -> dict[str, list[str]]:
    kinds: dict[str, list[str]] = {}
    for i, k in pairs:
        kinds.setdefault(i, []).append(k)
    return kinds


def _accepted(docs: DataFrame, rounds: int) -> DataFrame:
    """kind and instance of the candidates that the patterns vouch for."""
    spark, three = docs.sparkSession, ["kind", "instance", "pattern"]
    mentions = _mentions(docs)
    loose = mentions.filter("sure = 0").select(*three)
    sure = mentions.filter("sure = 1").select(*three, F.lit(0).alias("word"))  # word: found in the slots of patterns only
    covered = common.settled(mentions.groupBy("kind", "pattern").agg(F.sum("slot").alias("covered")).filter("covered > 0"), "covered")
    counted = None  # of all patterns looked at so far: words in their slots
    met = None  # words in the slots of patterns that have been sure
    asked = spark.createDataFrame([], "kind string, pattern string")
    known, size = spark.createDataFrame([], "kind string, instance string"), 0
    for _ in range(rounds):
        # a frequent pattern is summed by instance before it moves on
        each = sure.groupBy(*three).agg(F.count("*").alias("n"), F.sum("word").alias("word"))
        good = each.groupBy("kind", "pattern").agg(F.sum("n").alias("good"), F.count("*").alias("support"), F.sum("word").alias("word"))
        lifted = common.settled(good.filter(F.col("support") >= SUPPORT), "lifted")
        new = lifted.select("pattern").distinct()
        fresh = _slot_counts(docs, new if counted is None else new.join(counted, "pattern", "left_anti"))
        counted = fresh if counted is None else common.settled(counted.unionByName(fresh), "slot-counts")
        other = F.greatest(F.lit(0), F.coalesce("n", F.lit(0)) - F.coalesce("covered", F.lit(0)) - F.col("word"))
        confident = lifted.join(counted, "pattern", "left").join(covered, ["kind", "pattern"], "left").filter(F.col("good") >= CONFIDENCE * (F.col("good") + other)).select("kind", "pattern")
        confident = common.settled(confident, "confident")
        more = _slot_words(docs, confident.join(asked, ["kind", "pattern"], "left_anti"))
        asked = common.settled(asked.unionByName(confident).distinct(), "asked")
        met = more if met is None else met.unionByName(more)
        edges = loose.unionByName(met).join(confident, ["kind", "pattern"]).distinct()
        now = edges.groupBy("kind", "instance").agg(F.count("*").alias("n")).filter(F.col("n") >= PATTERNS).select("kind", "instance")
        now = common.settled(now.unionByName(known).distinct(), "accepted")  # what has been accepted stays
        n = now.count()
        if n == size:
            return now
        added = now.join(known, ["kind", "instance"], "left_anti")
        in_form = loose.join(added, ["kind", "instance"], "left_semi")
        words_of = added.join(loose, ["kind", "instance"], "left_anti")
        sure = sure.unionByName(in_form.withColumn("word", F.lit(0))).unionByName(_instance_patterns(docs, words_of).withColumn("word", F.lit(1)))
        known, size = now, n
    raise RuntimeError(f"personal data did not settle in {rounds} rounds")


def _added(text: str, kinds: dict[str, list[str]]) -> list[tuple[str, int, int]]:
    """Spans of accepted instances outside the certain ones, words and looser written forms alike."""
    sure = certain(text)
    out = {(k, a, b) for k, a, b, _ in candidates(text, sure) if k in kinds.get(_instance(text, a, b), ())}
    if not kinds.keys().isdisjoint(words(text)):
        for w, a, b, alone in zip(*free(text), strict=True):
            if alone and w in kinds:
                out.update((k, a, b) for k in kinds[w])
    return sorted(out)


def _with_spans(docs: DataFrame, rounds: int, column: str) -> DataFrame:
    """``docs`` and a last column of all spans but the certain ones of its texts."""
    out = docs.select("*", F.lit("").alias(column))
    at = docs.columns.index("text")
    for part in _lists(_accepted(docs, rounds), "instance", "kind"):
        shared = docs.sparkSession.sparkContext.broadcast(part)
        made: dict[int, dict] = {}

        def run(batches, shared=shared, made=made):
            for batch in batches:
                for rows in common.slices(batch, 2048):
                    if not made:
                        made[0] = _by_instance(shared.value)
                    new = [",".join([*([old] if old else []), *(f"{k}:{a}:{b}" for k, a, b in _added(t, made[0]))]) if t else old for t, old in zip(rows.column(at).to_pylist(), rows.column(rows.num_columns - 1).to_pylist(), strict=True)]
                    yield rows.set_column(rows.num_columns - 1, column, pa.array(new, pa.string()))

        out = out.mapInArrow(run, out.schema)
    return out


def _all(text: str | None, added: str) -> list[tuple[str, int, int]]:
    more = [(k, int(a), int(b)) for k, a, b in (x.split(":") for x in added.split(",") if x)]
    return certain(text or "") + more


def find(docs: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, counts and digest of the certain spans of the four base kinds, and all spans, of every row."""

    def rows(ids, texts, added):
        out = []
        for i, t, more in zip(ids, texts, added, strict=True):
            base = seeds(t or "")
            n = [sum(k == kind for k, _, _ in base) for kind in BASE_KINDS]
            out.append((i, *n, hashlib.sha256(spans(base).encode()).hexdigest(), spans(_all(t, more))))
        return out

    return common.by_rows(_with_spans(common.texts(docs), rounds, "added"), "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string", rows)


def masked(text: str | None, spans_of: str) -> str | None:
    """The text with each span replaced by its kind in brackets; of overlapping spans the earlier, longer one counts."""
    if text is None or not spans_of:
        return text
    out, at = [], 0
    for a, b, kind in sorted(((int(a), -int(b), k) for k, a, b in (s.split(":") for s in spans_of.split(",")))):
        if a >= at:
            out += [text[at:a], f"[{kind}]"]
            at = -b
        elif -b > at:  # what stands out beyond an overlap goes too
            at = -b
    return "".join([*out, text[at:]])


def mask(docs: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """All rows, with every span of ``text`` replaced by its kind in brackets (and n_chars, if there, to match)."""
    ship(docs.sparkSession)
    names, types = docs.columns, dict(docs.dtypes)
    at = names.index("text")
    column = "spans" + "_" * max(map(len, names))  # a name that no input column has

    def run(batches):
        for batch in batches:
            for part in common.slices(batch, 2048):
                columns = [part.column(k) for k in range(len(names))]
                old = columns[at].to_pylist()
                new = [masked(t, spans(_all(t, a))) for t, a in zip(old, part.column(part.num_columns - 1).to_pylist(), strict=True)]
                columns[at] = pa.array(new, columns[at].type)
                if types.get("n_chars") in ("bigint", "int"):
                    k = names.index("n_chars")
                    columns[k] = pa.array([c if t == u else len(u or "") for c, t, u in zip(columns[k].to_pylist(), old, new, strict=True)], columns[k].type)
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return _with_spans(docs.withColumn("text", docs["text"].cast("string")), rounds, column).mapInArrow(run, docs.schema)
