"""The training-data operators against brute force, exact round trips, and odd inputs."""

import hashlib
import random
import zlib

import numpy as np
import pytest
import xxhash

from keysplit.llm import common, components, decontaminate, media, packing, personal, queries, simhash, suffixes, token_counts, toxicity, vocab

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, extra string"
BASE = "the quick brown fox jumps over the lazy dog while seventeen sailors sing about rivers and mountains in the evening light of harbour towns "


def frame(spark, rows):
    """(doc_id, text) rows with the other columns of documents, and one more."""
    return spark.createDataFrame([(i, t, "en" if i is None or i % 3 else None, f"s{(i or 0) % 3}", len(t or ""), "x") for i, t in rows], SCHEMA)


ODD = [(0, None), (1, ""), (2, " \n\t "), (3, "a"), (4, "a"), (4, "a"), (None, "word " * 30), (7, "ünïcödé ß 日本語 🙂 " * 5), (8, "x" * 50_000), (9, "<|endoftext|> <|startoftext|> it's"), (10, BASE * 40), (11, BASE * 40), (12, "\x1c\x85\xa0 é é")]


@pytest.fixture(scope="module")
def odd(spark):
    return frame(spark, ODD)


@pytest.fixture(scope="module")
def empty(spark):
    return frame(spark, [])


@pytest.fixture(scope="module")
def docs(spark, data):
    return common.table(spark, data, "documents")


def texts(df):
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


# -- packing and token counts


def test_ids_and_counts_are_the_librarys(docs):
    import pyarrow as pa

    rng = random.Random(1)
    made = ["".join(rng.choice(" \n\t\x1c\x85 a1'é́<|>sİ.!?ǅßΣ") for _ in range(rng.randint(0, 14))) for _ in range(3000)]
    ts = [t or "" for _, t in [*texts(docs), *ODD]] + made
    words, tok = vocab.WordIds(packing.TOKENIZER), vocab.library(packing.TOKENIZER)
    flat, n = words.ids(pa.array(ts))
    ends = np.cumsum(n)
    assert all(flat[e - k : e].tolist() == tok.encode(t, add_special_tokens=False).ids for t, e, k in zip(ts, ends, n, strict=True))
    counts = vocab.Counts(token_counts.TOKENIZER)
    assert all(counts.count(t) == len(vocab.library(token_counts.TOKENIZER).encode(t, add_special_tokens=False).ids) for t in ts)


@pytest.mark.parametrize("which", ["docs", "odd", "empty"])
def test_packing(request, which):
    df = request.getfixturevalue(which)
    pieces = packing.pack(df).collect()
    tok = vocab.library(packing.TOKENIZER)
    want = {}
    for i, t in texts(df):
        want.setdefault(i, []).append([*tok.encode(t or "", add_special_tokens=False).ids, packing.CLOSING_ID])
    by_seq, by_doc = {}, {}
    for p in pieces:
        by_seq.setdefault(p["sequence_id"], []).append(p)
        by_doc.setdefault(p["doc_id"], []).append(p)
    padded = used = 0
    for seq in by_seq.values():
        at = 0
        for p in sorted(seq, key=lambda p: p["offset"]):
            assert p["offset"] == at and p["length"] > 0
            at += p["length"]
        assert at <= 4096
        used += at
        padded += packing.padding(at, 4096)
    assert sum(p["length"] for p in pieces) == sum(len(x) for xs in want.values() for x in xs) == used
    assert padded <= 0.05 * used + 4096
    for i, found in by_doc.items():
        crcs = sorted((p["start"], p["length"], p["ids_crc32"]) for p in found)
        exact = sorted((s, n, vocab.ids_crc(np.array(x[s : s + n], "<u4"))) for x in want[i] for s, n in {(p["start"], p["length"]) for p in found if p["doc_tokens"] == len(x)})
        assert set(crcs) <= set(exact)


def test_cuts_are_at_ends_of_documents_or_sentences(spark):
    docs = common.table(spark, "/root/testdata/sf0.01", "documents")
    share = {r["cut"]: r["permille"] for r in packing.boundaries(packing.pack(docs)).collect()}
    assert share.get("document", 0) + share.get("sentence", 0) > 950 and share.get("inside", 0) < 50


def test_windows_are_the_cheapest():
    rng = random.Random(3)
    for _ in range(200):
        at = np.array(sorted(rng.sample(range(1, 60), rng.randint(1, 12))))
        limit = int(max(np.diff(np.concatenate([[0], at])).max(), rng.randint(5, 25)))
        penalty = np.array([rng.choice([0, 3, 9]) for _ in at])
        best = {0: 0}
        for e, p in zip(at.tolist(), penalty.tolist(), strict=True):
            best[e] = min(c + limit - (e - s) + p for s, c in best.items() if 0 < e - s <= limit)
        ends = packing.windows(at, penalty, limit)
        cost, s = 0, 0
        for e in ends:
            cost += limit - (e - s) + penalty[at.tolist().index(e)]
            s = e
        assert cost == best[at[-1]]


def test_token_cache(spark, docs, odd, empty):
    for df in (docs, odd, empty):
        store = common.scratch_path(spark, "counts")
        one = sorted(map(str, token_counts.counted(df, store).collect()))
        n = spark.read.parquet(store).count()
        assert n == df.selectExpr("coalesce(text, '') AS t").distinct().count()
        assert sorted(map(str, token_counts.counted(df, store).collect())) == one
        assert spark.read.parquet(store).count() == n  # nothing was encoded again
        assert len(one) == df.count()


# -- near and exact duplicates


def brute_components(fps):
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= 4:
                parent[find(a)] = find(b)
    return [find(x) for x in range(len(fps))]


def plain_fingerprint(text):
    words = "".join(c.lower() if c.isascii() else c for c in text or "").encode().split()
    if not words:
        return 0
    shingles = [b" ".join(words[k : k + 4]) for k in range(max(1, len(words) - 3))]
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


@pytest.mark.parametrize("which", ["docs", "odd", "empty"])
def test_simhash(request, which):
    df = request.getfixturevalue(which)
    rows = texts(df)
    fps = [plain_fingerprint(t) for _, t in rows]
    root = brute_components(fps)
    least = {}
    for (i, _), r in zip(rows, root, strict=True):
        if i is not None:
            least[r] = min(i, least.get(r, i))
    want = sorted((str(i), f & (2**64 - 1), least.get(r)) for (i, _), f, r in zip(rows, fps, root, strict=True))
    got = sorted((str(r["doc_id"]), r["fp"] & (2**64 - 1), r["component_id"]) for r in simhash.near_duplicates(df).collect())
    assert got == want
    kept = [r["doc_id"] for r in simhash.representatives(df).collect()]
    assert sorted(map(str, kept)) == sorted(map(str, set(least.values()))) + ["None"] * len(set(root) - set(least))


def test_one_row_of_each_group_stays_whatever_its_doc_id(spark):
    rng = random.Random(5)
    far = [" ".join(str(rng.random()) for _ in range(40)) for _ in range(8)]
    rows = [(7, t) for t in far[:5]] + [(1, far[5]), (9, far[5]), (9, far[6]), (2, far[7]), (None, far[7]), (None, "nameless " + far[0] + far[1]), (7, far[0])]
    fps = [plain_fingerprint(t) for _, t in rows]
    root = brute_components(fps)
    assert len(set(root)) == 9
    kept = sorted(map(str, texts(simhash.representatives(frame(spark, rows)))))
    want = {}
    for (i, t), r in zip(rows, root, strict=True):
        want[r] = min(want.get(r, (2,)), (i is None, i or 0, t))
    assert kept == sorted(str((None if no else i, t)) for no, i, t in want.values())


def test_close_fingerprints_link_in_every_way(spark, monkeypatch):
    rng = random.Random(9)
    centre = [rng.getrandbits(64) for _ in range(6)]
    fps = sorted({c ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 7))) for c in centre for _ in range(60)})
    df = spark.createDataFrame([(simhash.signed(f),) for f in fps], "fp long")
    want = {}
    for f, r in zip(fps, brute_components(fps), strict=True):
        want.setdefault(r, set()).add(simhash.signed(f))
    want = sorted(map(sorted, (g for g in want.values() if len(g) > 1)))
    for ball in (False, True):
        found = simhash._ball(df) if ball else simhash.links(df)
        groups = {}
        for r in components.components(found).collect():
            groups.setdefault(r["root"], set()).add(r["node"])
        assert sorted(map(sorted, groups.values())) == want


def test_overfull_files_are_passed_on(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(simhash, "RUN_LIMIT", 10)
    keys = np.repeat([1, 2, 3], [4, 40, 4]).astype(np.int64)
    fps = np.arange(48, dtype=np.int64)
    batches = [pa.RecordBatch.from_arrays([pa.array(keys[a : a + 7]), pa.array(fps[a : a + 7])], names=["key", "fp"]) for a in range(0, 48, 7)]
    out = pa.Table.from_batches(list(simhash._links(iter(batches)))).to_pylist()
    assert {r["a"] for r in out if r["hot"]} == set(range(4, 44))
    assert {r["a"] for r in out if not r["hot"]} | {r["b"] for r in out if not r["hot"]} == {0, 1, 2, 3, 44, 45, 46, 47}


@pytest.mark.parametrize("which", ["docs", "odd", "empty", "made"])
def test_suffixes(spark, request, which):
    if which == "made":
        rng = random.Random(4)
        parts = ["".join(rng.choice("abcde \n") for _ in range(rng.randint(200, 900))) for _ in range(12)]
        df = frame(spark, [(i, "".join(rng.choice(parts)[rng.randint(0, 90) :] for _ in range(rng.randint(1, 4)))) for i in range(60)]).repartition(9)  # a block each
    else:
        df = request.getfixturevalue(which)
    rows = [(i, (t or "").encode()) for i, t in texts(df)]
    count = {}
    for _, b in rows:
        for k in range(len(b) - 399):
            h = hashlib.blake2b(b[k : k + 400], digest_size=12).digest()
            count[h] = count.get(h, 0) + 1
    want = []
    for i, b in rows:
        gone, last = bytearray(len(b) + 1), 0
        for k in range(len(b) - 399):
            if count[hashlib.blake2b(b[k : k + 400], digest_size=12).digest()] > 1:
                a = max(k, last)
                gone[a : k + 400] = b"\1" * (k + 400 - a)
                last = k + 400
        kept = bytes(x for x, g in zip(b, gone, strict=False) if not g)
        want.append((str(i), len(b), sum(gone), sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1])), hashlib.sha256(kept).hexdigest()))
    got = [(str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.without_repeats(df).collect()]
    assert sorted(got) == sorted(want)


@pytest.mark.parametrize("span", [33, 201, 256, 400])
def test_suffixes_of_any_length_as_texts_and_runs(spark, data, span):
    """Passages of over 50 words and under 400 bytes, planted in texts without other repeats: shorter strings find them."""
    long = [r["text"] for r in common.table(spark, data, "benchmark").collect() if len(r["text"].split()) > 50]
    assert long and all(len(p.encode()) < 400 for p in long)
    rng = random.Random(7)
    plain = lambda: "".join(rng.choice("abcdefghiß \n") for _ in range(rng.randint(0, 700)))
    rows = [(i, plain() + (long[i % len(long)] if i % 3 else "") + plain()) for i in range(40)]
    rows += [(100, None), (100, ""), (None, rows[1][1]), (101, "ab" * 600)]
    seen = {}
    for _, t in rows:
        b = (t or "").encode()
        for k in range(len(b) - span + 1):
            seen[b[k : k + span]] = seen.get(b[k : k + span], 0) + 1
    want = []
    for i, t in rows:
        b, gone = (t or "").encode(), set()
        for k in range(len(b) - span + 1):
            if seen[b[k : k + span]] > 1:
                gone.update(range(k, k + span))
        starts = [k for k in sorted(gone) if k - 1 not in gone]
        ends = [k + 1 for k in sorted(gone) if k + 1 not in gone]
        want.append((str(i), len(b), starts, ends, bytes(x for k, x in enumerate(b) if k not in gone)))
    df = frame(spark, rows).repartition(5)
    got = [(str(r["doc_id"]), r["n_bytes"], r["starts"], r["ends"], bytes(r["kept"])) for r in suffixes.deduplicated(df, span).collect()]
    assert sorted(got) == sorted(want)
    planted = {str(i) for i in range(40) if i % 3} - {"1"}  # 1 has a copy
    assert {r[0] for r in got if r[2] and r[0] in planted} == (planted if span < 271 else set())
    with pytest.raises(ValueError, match="33"):
        suffixes.deduplicated(df, 32)


# -- decontamination and personal data


def plain_words(text):
    import re

    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in text or ""))


@pytest.mark.parametrize("small", [False, True])
def test_decontamination(spark, data, docs, monkeypatch, small):
    if small:  # several passes over slices of the benchmark
        monkeypatch.setattr(decontaminate, "SLICE_BYTES", 2000)
    items = [(r["item_id"], r["text"]) for r in common.table(spark, data, "benchmark").collect()]
    items += [(900, "only four words here"), (901, ""), (902, None), (None, "an item without a name")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    extra = [(5004, "see an item without a name"), (5000, "x only four words here y"), (5001, items[0][1] + " tail " * 9), (5002, None), (5003, " ".join(plain_words(items[1][1])[:13]) + " z" * 400), *ODD]
    df = docs.select("doc_id", "text").unionByName(frame(spark, extra).select("doc_id", "text"))
    windows = {}
    for i, t in items:
        w = plain_words(t)
        n = min(13, len(w))
        for k in range(len(w) - n + 1) if n else ():
            windows.setdefault(tuple(w[k : k + n]), set()).add(str(i))
    want = []
    for i, t in texts(df):
        w, hit, found = plain_words(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if owners := windows.get(tuple(w[k : k + n])):
                    hit.update(range(k, k + n))
                    found |= owners - {"None"}  # an item without a name is not listed
        want.append((str(i), len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    got = [(str(r["doc_id"]), r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) for r in decontaminate.judge(df, bench).collect()]
    assert sorted(got) == sorted(want) and any(x[-1] for x in want)
    kept = sorted(str(r["doc_id"]) for r in decontaminate.clean(df, bench).collect())
    assert kept == sorted(x[0] for x in want if not x[-1])


def test_spans_are_cut_out():
    text = "Keep, this -- one two three; and this."
    mask = np.array([False, False, True, True, True, False, False])
    assert decontaminate.without_spans(text, mask) == "Keep, this -- ; and this."


def plain_seeds(text):
    import re

    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        if 13 <= len(d) <= 19 and sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(reversed(d))) % 10 == 0:
            out.append(("card", *m.span()))
    out += [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return out


def test_seeds_equal_the_plain_patterns(docs):
    rng = random.Random(2)
    made = ["".join(rng.choice(["1", "22", ".", "@", "a", "-", "+1", " ", "(", "4111 1111 1111 1111", "b.c", "%", "é", "10.0.0.1", "555-123-4567"]) for _ in range(rng.randint(1, 25))) for _ in range(4000)]
    for t in [t or "" for _, t in texts(docs)] + made:
        assert sorted(personal.seeds(t)) == sorted(plain_seeds(t)), t


def test_bootstrapping_finds_what_stands_like_seeds(spark):
    rows = [(k, f"note {'xyz'[k % 3]} call me under number +1 415 555 {1000 + k} today please, {BASE[: 20 + k]}") for k in range(12)]
    rows += [(50, "so call me under number 415-555-7777 today please"), (51, f"version 415-555-8888 of {BASE}"), (52, None), (53, "")]
    got = {r["doc_id"]: r for r in personal.find(frame(spark, rows)).collect()}
    assert got[50]["spans"].startswith("phone:24:") and got[50]["n_phone"] == 0
    assert got[51]["spans"] == "" and got[52]["spans"] == "" and got[0]["n_phone"] == 1
    masked = {r["doc_id"]: r for r in personal.mask(frame(spark, rows)).collect()}
    assert masked[50]["text"] == "so call me under number [phone] today please" and masked[51]["text"].startswith("version 415") and masked[52]["text"] is None
    assert masked[50]["n_chars"] == len(masked[50]["text"]) and len(masked) == len(rows)


def test_candidates_may_hold_blanks_and_be_long(spark):
    rows = [(k, f"note {'xyz'[k % 3]} call me under number +1 415 555 {1000 + k} today please, {BASE[: 20 + k]}") for k in range(12)]
    rows += [(20 + k, f"so {'xyz'[k % 3]} pay with account 4111 1111 1111 {c} before noon, {BASE[: 20 + k]}") for k, c in enumerate(["1111", "1129", "1137", "1145", "1152", "1160"])]
    rows += [(40 + k, f"do {'xyz'[k % 3]} write to address joe{k}@site.org for more, {BASE[: 20 + k]}") for k in range(6)]
    long = "j" * 80 + "(at)site.org"
    rows += [(50, "call me under number (415) 555 7777 today"), (51, "call me under number 415 555 8888 2 today"), (52, "pay with account 4111 1111 1111 1112 before noon"), (53, f"write to address {long} for more"), (54, "call me under number 415-555-7777 415-555-9999 today")]
    rows += [(55, "version 415 555 8889 of it")]
    got = {r["doc_id"]: r["text"] for r in personal.mask(frame(spark, rows)).collect()}
    assert got[50] == "call me under number [phone] today" and got[51] == "call me under number [phone] today"
    assert got[52] == "pay with account [card] before noon" and got[53] == "write to address [email] for more"
    assert "415-555-7777" not in got[54] and got[55] == rows[-1][1]
    found = {(k, t[a:b]) for t in ["(415) 555 7777 415 555 8888 10[.]0[.]0[.]7"] for k, a, b, _ in personal.candidates(t, [])}
    assert {("phone", "(415) 555 7777"), ("phone", "415 555 8888"), ("ip", "10[.]0[.]0[.]7")} <= found


def test_bootstrapping_goes_on_until_nothing_is_new(spark):
    stage = [(f"cue{k} tag{k}", f"cue{k + 1} tag{k + 1}") for k in range(4)]
    rows, i = [], 0
    for n in range(6):  # seeds vouch for the first cue
        rows.append((i := i + 1, f"cue0 tag0 +1 415 555 {2000 + n} mid{i}"))
    for k, pair in enumerate(stage):  # each number stands at a cue that is known and at the next
        for n in range(6):
            for cue in pair:
                rows.append((i := i + 1, f"{cue} {300 + k}-555-{4000 + n} mid{i}"))
    got = {r["doc_id"]: r["spans"] for r in personal.find(frame(spark, rows)).collect()}
    assert all(got[i].count("phone") == 1 for i, _ in rows)
    with pytest.raises(RuntimeError):
        personal.find(frame(spark, rows), rounds=2)


def test_what_stands_in_a_slot_may_have_any_form(spark):
    rows = [(k, f"do {'xyz'[k % 3]} write to address joe{k}@site.org for more, {BASE[: 20 + k]}") for k in range(20)]
    rows += [(50, "now write to address <joe#42/site>, for more"), (51, "joe#42/site said so"), (52, "write to address nobody for more"), (53, "other joe#43/site here")]
    got = {r["doc_id"]: r for r in personal.find(frame(spark, rows)).collect()}
    assert got[50]["spans"] == "email:22:33" and got[51]["spans"] == "email:0:11" and got[50]["n_email"] == 0
    assert got[52]["spans"] == got[53]["spans"] == ""  # a plain word is no identifier; no slot vouches for the other


def test_unseen_identifiers_of_the_given_tables(spark):
    docs = common.table(spark, "/root/testdata/sf0.1", "documents")
    by_id = dict(texts(docs))
    new = set()
    for r in personal.find(docs).collect():
        t = by_id[r["doc_id"]] or ""
        new |= {t[int(a) : int(b)] for k, a, b in (x.split(":") for x in r["spans"].split(",") if x) if (k, int(a), int(b)) not in personal.certain(t)}
    assert new and all(not personal.certain(x) for x in new)


def test_personal_odd(odd, empty, docs):
    assert personal.find(odd).count() == len(ODD) and personal.find(empty).count() == 0 and personal.mask(empty).count() == 0
    got = {r["doc_id"]: r for r in personal.find(docs).collect()}
    for i, t in texts(docs):
        want = personal.spans(plain_seeds(t or ""))
        assert got[i]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert not want or set(want.split(",")) <= set(got[i]["spans"].split(","))


@pytest.mark.parametrize("size", [40, 1 << 20])
def test_personal_slices_change_nothing(spark, monkeypatch, size):
    monkeypatch.setattr(personal, "SLICE_BYTES", size)
    rows = [(k, f"do {'xyz'[k % 3]} write to address joe{k}@site.org for more, {BASE[: 20 + k]}") for k in range(20)]
    rows += [(50 + k, f"now write to address <joe#{k}/site>, for more") for k in range(3)]
    got = personal.find(frame(spark, rows)).filter("doc_id >= 50").collect()
    assert len(got) == 3 and all(r["spans"].startswith("email:22:3") for r in got)

# -- media


def test_payloads_come_back(docs, odd, empty):
    for df in (docs, odd, empty):
        ts = texts(df)
        got = sorted(map(tuple, (r[:-4] for r in media.read_back(media.store(df)).collect())), key=str)
        want = []
        for i, t in ts:
            p = media.padded(t)
            e = media.encode(p)
            want.append((i, len((t or "").encode()), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-16:]), len(e), hashlib.sha256(e).hexdigest()))
        assert got == sorted(want, key=str)
    pixels = media.tensors(media.store(docs.limit(3))).collect()
    assert all(len(r["rgb"]) == 3 * r["height"] * r["width"] for r in pixels)


def test_serial_reading_agrees(docs):
    payloads = [media.padded(t) for _, t in texts(docs)[:6]] + [bytes(range(256)) * 3, b"\xff" * 192, b"e t" * 640]
    data = media.encode_many(payloads)
    assert [media.encode(p) for p in payloads] == data
    fast = media.read_many(data)
    for d, f, p in zip(data, fast, payloads, strict=True):
        slow = media.read_serially(d)
        assert all((a.blocks == b.blocks).all() for a, b in zip(slow.components, f.components, strict=True))
        assert (media.rgb(slow) == media.rgb(f)).all() and media.payload_of(f) == p
    for k in (2, 40, len(data[0]) // 2):
        with pytest.raises(ValueError):
            media.read(data[0][:-k])
    with pytest.raises(ValueError):
        media.read(b"not a picture")


class _Written:
    """A progressive JPEG written by the book, symbol by symbol, for the reader to be held against."""

    def __init__(self, blocks, sampling, size, restart=0):
        self.blocks, self.sampling, (self.height, self.width), self.restart = blocks, sampling, size, restart
        self.bits, self.out = [], [b"\xff\xd8"]

    def segment(self, marker, body):
        self.out.append(bytes([0xFF, marker]) + (len(body) + 2).to_bytes(2, "big") + body)

    def head(self):
        self.segment(0xDB, b"\0" + bytes(range(1, 65)))
        self.segment(0xC2, b"\x08" + self.height.to_bytes(2, "big") + self.width.to_bytes(2, "big") + b"\x03" + b"".join(bytes([k + 1, h << 4 | v, 0]) for k, (h, v) in enumerate(self.sampling)))
        # every byte may be a symbol, of eight bits but for the last, so that no code is all ones
        self.segment(0xC4, b"".join(bytes([kind, 0, 0, 0, 0, 0, 0, 0, 254, 4] + [0] * 7) + bytes(x for x in range(256)) + bytes([0, 0]) for kind in (0x00, 0x10)))
        self.segment(0xDD, self.restart.to_bytes(2, "big"))

    def put(self, value, n):
        self.bits += [value >> (n - 1 - k) & 1 for k in range(n)]

    def symbol(self, s):
        self.put(s, 8) if s < 254 else self.put(2 * 254 + (s - 254), 9)

    def number(self, v):
        size = abs(v).bit_length()
        self.put(v if v > 0 else v + (1 << size) - 1, size)

    def flush(self):
        self.bits += [1] * (-len(self.bits) % 8)
        data = bytes(int("".join(map(str, self.bits[k : k + 8])), 2) for k in range(0, len(self.bits), 8))
        self.bits = []
        return data.replace(b"\xff", b"\xff\0")

    def scan(self, comps, start, end, high, low, write):
        self.segment(0xDA, bytes([len(comps)]) + b"".join(bytes([c + 1, 0]) for c in comps) + bytes([start, end, high << 4 | low]))
        if len(comps) > 1:
            h, v = (max(x) for x in zip(*self.sampling))
            rows, cols = -(-self.height // (8 * v)), -(-self.width // (8 * h))
            units = [[(c, y * self.sampling[c][1] + j, x * self.sampling[c][0] + i) for c in comps for j in range(self.sampling[c][1]) for i in range(self.sampling[c][0])] for y in range(rows) for x in range(cols)]
        else:
            c = comps[0]
            h, v = (max(x) for x in zip(*self.sampling))
            wide, tall = -(-(-(-self.width * self.sampling[c][0] // h)) // 8), -(-(-(-self.height * self.sampling[c][1] // v)) // 8)
            units = [[(c, y, x)] for y in range(tall) for x in range(wide)]
        each = self.restart or len(units)
        for k in range(0, len(units), each):
            if k:
                self.out.append(bytes([0xFF, 0xD0 + (k // each - 1) % 8]))
            write(units[k : k + each])
            self.out.append(self.flush())

    def dc(self, low):
        def write(units):
            before = [0, 0, 0]
            for c, y, x in (b for u in units for b in u):
                v = int(self.blocks[c][y, x, 0]) >> low
                d, before[c] = v - before[c], v
                self.symbol(abs(d).bit_length())
                self.number(d) if d else None

        self.scan([0, 1, 2], 0, 0, 0, low, write)

    def dc_more(self, low):
        self.scan([0, 1, 2], 0, 0, low + 1, low, lambda units: [self.put(int(self.blocks[c][y, x, 0]) >> low & 1, 1) for u in units for c, y, x in u])

    def _run(self, run):
        n = run.bit_length() - 1
        self.symbol(n << 4)
        self.put(run - (1 << n), n)

    def ac(self, c, start, end, low):
        def write(units):
            run = 0
            for _, y, x in (b for u in units for b in u):
                skip = 0
                cut = [int(np.sign(v)) * (abs(int(v)) >> low) for v in self.blocks[c][y, x, start : end + 1]]
                last = max((k for k, v in enumerate(cut) if v), default=-1)
                if last >= 0 and run:
                    self._run(run)
                    run = 0
                for v in cut[: last + 1]:
                    if not v:
                        skip += 1
                        continue
                    while skip > 15:
                        self.symbol(0xF0)
                        skip -= 16
                    self.symbol(skip << 4 | abs(v).bit_length())
                    self.number(v)
                    skip = 0
                run += last + 1 < len(cut)
            if run:
                self._run(run)

        self.scan([c], start, end, 0, low, write)

    def ac_more(self, c, start, end, low):
        def write(units):
            run, kept = 0, []  # an end-of-band run and the corrections that it holds back
            for _, y, x in (b for u in units for b in u):
                cut = [int(np.sign(v)) * (abs(int(v)) >> low) for v in self.blocks[c][y, x, start : end + 1]]
                last, skip, own = max((k for k, v in enumerate(cut) if abs(v) == 1), default=-1), 0, []
                if last >= 0 and run:
                    self._run(run)
                    self.bits += kept
                    run, kept = 0, []
                for k, v in enumerate(cut):
                    if k <= last and skip == 16:
                        self.symbol(0xF0)
                        self.bits += own
                        skip, own = 0, []
                    if abs(v) > 1:
                        own.append(abs(v) & 1)
                    elif v:
                        self.symbol(skip << 4 | 1)
                        self.put(int(v > 0), 1)
                        self.bits += own
                        skip, own = 0, []
                    else:
                        skip += 1
                if last + 1 < len(cut):
                    run, kept = run + 1, kept + own
            if run:
                self._run(run)
                self.bits += kept

        self.scan([c], start, end, low + 1, low, write)

    def data(self):
        return b"".join([*self.out, b"\xff\xd9"])


@pytest.mark.parametrize("sampling,size,restart", [(((2, 2), (1, 1), (1, 1)), (37, 50), 0), (((2, 1), (1, 1), (1, 1)), (24, 33), 3), (((1, 1), (1, 1), (1, 1)), (17, 9), 1), (((1, 2), (1, 1), (1, 1)), (40, 16), 0)])
def test_any_progressive_picture_is_read(sampling, size, restart):
    """Differing symbols, zero runs, end-of-band runs, corrections and subsampled chroma, against pictures written by the book."""
    rng = np.random.default_rng(sum(size) + restart)
    h, v = (max(x) for x in zip(*sampling))
    rows, cols = -(-size[0] // (8 * v)), -(-size[1] // (8 * h))
    blocks = []
    for ch, cv in sampling:
        b = np.where(rng.random((rows * cv, cols * ch, 64)) < 0.2, np.round(rng.normal(0, 9, (rows * cv, cols * ch, 64))), 0).astype(int)
        b[rng.random(b.shape[:2]) < 0.4, 1:] = 0  # whole blocks without AC, for runs of them
        b[:, :, 0] = rng.integers(-300, 300, b.shape[:2])
        blocks.append(b)
    w = _Written(blocks, sampling, size, restart)
    w.head()
    w.dc(1)
    for c in (1, 0, 2):
        w.ac(c, 1, 5, 2)
        w.ac(c, 6, 63, 2)
    w.dc_more(0)
    for low in (1, 0):
        for c in (0, 2, 1):
            w.ac_more(c, 1, 63, low)
    image, slow = media.read(w.data()), media.read_serially(w.data())
    assert all((a.blocks == b.blocks).all() for a, b in zip(image.components, slow.components, strict=True))
    for c, want in zip(image.components, blocks, strict=True):
        got, seen = c.blocks, want.copy()
        seen[c.high :, :, 1:] = seen[:, c.wide :, 1:] = 0  # what no single-component scan covers
        assert (got == seen).all()
    pixels = media.rgb(image)
    assert pixels.shape == (*size, 3)
    # chroma at half the size covers two pixels either way
    x, u = np.arange(8), np.arange(8)
    basis = np.cos((2 * x[:, None] + 1) * u[None, :] * np.pi / 16) * np.where(u == 0, np.sqrt(1 / 8), 0.5)
    planes = []
    for c, (ch, cv) in zip(image.components, sampling, strict=True):
        plane = np.zeros((c.blocks.shape[0] * 8, c.blocks.shape[1] * 8))
        for y in range(c.blocks.shape[0]):
            for z in range(c.blocks.shape[1]):
                square = np.zeros((8, 8))
                for k, at in enumerate(media.ZIGZAG):
                    square[at // 8, at % 8] = c.blocks[y, z, k] * (k + 1)
                plane[8 * y : 8 * y + 8, 8 * z : 8 * z + 8] = basis @ square @ basis.T
        planes.append(np.clip(np.rint(np.array([[plane[i * cv // v, j * ch // h] for j in range(size[1])] for i in range(size[0])]) + 128), 0, 255))
    lum, cb, cr = planes[0], planes[1] - 128, planes[2] - 128
    want = np.clip(np.rint(np.stack([lum + 1.402 * cr, lum - 0.344136 * cb - 0.714136 * cr, lum + 1.772 * cb], axis=2)), 0, 255)
    assert np.abs(pixels.astype(int) - want).max() <= 2


# -- classifiers and scores


def auc(scores, labels):
    order = np.argsort(scores, kind="stable")
    rank = np.empty(len(order))
    rank[order] = np.arange(len(order))
    n = labels.sum()
    return (rank[labels == 1].sum() - n * (n - 1) / 2) / (n * (len(labels) - n))


def toy(n, seed, share=0.3):
    rng = random.Random(seed)
    plain, bad = ["river", "mountain", "evening", "harbour", "window", "garden", "letter", "copper"], ["grolbek", "snurgle", "vextor"]
    rows = []
    for k in range(n):
        toxic = rng.random() < share
        ws = [rng.choice(plain) + rng.choice(["", "s", "ly", "ish"]) for _ in range(rng.randint(20, 60))]
        if toxic:
            ws[rng.randrange(len(ws))] = rng.choice(bad) + rng.choice(["", "s", "ing"])
        rows.append((k, " ".join(ws), int(toxic)))
    return rows


def test_toxicity(spark, odd, empty):
    rows = toy(900, 1)
    df = frame(spark, [(i, t) for i, t, _ in rows])
    labels = spark.createDataFrame([(i, 1, x) for i, _, x in rows] + [(None, 1, 1), (5, 0, None)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in toxicity.scored(df, labels).collect()}
    held = [(got[i]["score"], x) for i, _, x in rows if got[i]["held_out"]]
    assert {i: got[i]["held_out"] for i, _, _ in rows} == {i: zlib.crc32(str(i).encode()) % 3 == 1 for i, _, _ in rows}
    assert auc(np.array([s for s, _ in held]), np.array([x for _, x in held])) > 0.97
    assert all(r["predicted"] == int(r["score"] >= 0.7) and 0 <= r["score"] <= 1 for r in got.values())
    kept = {r["doc_id"] for r in toxicity.ordinary(df, labels).collect()}
    assert kept == {i for i, r in got.items() if not r["predicted"]}
    assert toxicity.scored(odd, labels).count() == len(ODD) and toxicity.scored(empty, labels).count() == 0
    assert {r["score"] for r in toxicity.scored(df, labels.limit(0)).collect()} == {0.0}


def test_language(spark, docs, odd, empty):
    from keysplit.llm import language_id as li

    got = {r["doc_id"]: r for r in li.identify(docs).collect()}
    lang = {r["doc_id"]: (r["lang"], r["text"]) for r in docs.collect()}
    held = [(got[i]["lang_pred"], lang[i][0]) for i in got if got[i]["held_out"] and len(lang[i][1] or "") > 20]
    assert len(held) > 20 and np.mean([a == b for a, b in held]) > 0.9
    some = {(r["doc_id"], r["lang_pred"]) for r in li.identify(odd).collect()}
    assert (0, "und") in some and (2, "und") in some
    assert li.identify(empty).count() == 0


def test_every_language_is_learnt(spark, monkeypatch):
    from keysplit.llm import language_id as li

    rows = [(k, f"text {k} of this language", f"l{min(k % 100, 69):02d}", "s", 1, "x") for k in range(2000)] + [(5000, "only one", "rare", "s", 1, "x"), (None, "no id", "lost", "s", 1, "x")]
    df = spark.createDataFrame(rows * 2, SCHEMA)
    trained = {r[2] for r in rows if zlib.crc32(str("" if r[0] is None else r[0]).encode()) % 4 != 2}
    assert len(trained) > 70
    for most in (51_200, 140, 3):
        monkeypatch.setattr(li, "ROWS", most)
        got = li.sample(df, 4, 2)
        assert {x for _, x in got} == trained and len(got) <= max(2 * most, 2 * len(trained))


def test_gradients():
    from keysplit.llm.language_id import Network

    rng = np.random.default_rng(0)
    net = Network(["a", "b", "c"])
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    seq, y = rng.integers(0, 256, (5, 7)).astype(np.uint8), rng.integers(0, 3, 5)
    g = net.gradients(seq, y)

    def loss():
        return -sum(net.log_probabilities(seq[k : k + 1], np.array([7]))[0][y[k]] for k in range(5)) / 35

    for k, at in (("uf", (3, 2)), ("ub", (1, 9)), ("o", (2, 1)), ("xf", (int(seq[0, 1]), 4)), ("c", (1,))):
        v = net.p[k][at]
        net.p[k][at] = v + 1e-3
        a = loss()
        net.p[k][at] = v - 1e-3
        b = loss()
        net.p[k][at] = v
        assert abs((a - b) / 2e-3 - g[k][at]) < 1e-2 * abs(g[k][at]) + 1e-6


@pytest.mark.parametrize("which", ["docs", "odd", "empty"])
def test_context_tree(request, which):
    import math
    from collections import Counter

    from keysplit.llm import context_tree as ct

    df = request.getfixturevalue(which)
    rows = [(i, (t or "").encode().lower()) for i, t in texts(df)]
    got = sorted(map(tuple, ct.score(df).collect()), key=str)
    if not rows:
        assert got == []
        return
    held = [zlib.crc32(b"" if i is None else str(i).encode()) % 7 == 2 for i, _ in rows]
    known = Counter(w for (_, b), h in zip(rows, held, strict=True) if not h for w in [*b.split(), b"\n"])
    n, v = sum(known.values()), len(known)
    data, starts = ct.closed([b for _, b in rows])
    codes = ct.pairs(data, starts)
    train = np.repeat(~np.array(held), np.diff(np.concatenate([starts, [len(data)]])))
    tree = ct.levels(*ct.summed(codes[train], np.ones(train.sum(), np.int64)), 0)
    scores = np.add.reduceat(ct.log_probabilities(codes, tree, tree), starts) / math.log(10)
    want = sorted(((i, h, len(b.split()) + 1, sum(known[w] > 0 for w in [*b.split(), b"\n"]), n, sum(math.log10((known[w] + 1) / (n + v + 1)) for w in [*b.split(), b"\n"]), float(s)) for (i, b), h, s in zip(rows, held, scores, strict=True)), key=str)
    for a, b in zip(got, want, strict=True):
        assert a[:5] == b[:5] and a[5] == pytest.approx(b[5], rel=1e-6) and a[6] == pytest.approx(b[6], rel=1e-3, abs=1e-2)


def test_context_tree_is_a_distribution_and_weights_are_exact():
    import math

    from keysplit.llm import context_tree as ct

    data, starts = ct.closed([b"abracadabra abracadabra", b"banana bandana", b""])
    codes = ct.pairs(data, starts)
    tree = ct.levels(*ct.summed(codes, np.ones(len(codes), np.int64)), 0)
    for c in (codes[3], codes[-1]):
        every = (c >> np.uint64(8) << np.uint64(8)) | np.arange(256, dtype=np.uint64)
        assert np.exp(ct.log_probabilities(every, tree, tree)).sum() == pytest.approx(1)
    # the root's weighted probability, bit by bit of the first decision, by the defining recursion
    def kt(zeros, ones):
        p, a, b = 0.0, 0, 0
        for bit in [0] * zeros + [1] * ones:
            p += math.log(((b if bit else a) + 0.5) / (a + b + 1))
            a, b = a + (bit == 0), b + (bit == 1)
        return p

    def weighted(some, depth):
        own = kt(sum(1 for _, b in some if b < 128), sum(1 for _, b in some if b >= 128))
        if depth == ct.DEPTH:
            return own
        groups = {}
        for ctx, b in some:
            groups.setdefault(ctx[: depth + 1], []).append((ctx, b))
        return np.logaddexp(own, sum(weighted(g, depth + 1) for g in groups.values())) - math.log(2)

    pairs = [(tuple((int(c) >> (8 * (ct.DEPTH - k))) & 255 for k in range(ct.DEPTH)), int(c) & 255) for c in codes]
    assert tree[0, 0].weighted[0] == pytest.approx(weighted(pairs, 0))


# -- queries and the pipeline


def test_every_query_takes_odd_tables(spark, tmp_path, data):
    import shutil

    for name in ("labels", "benchmark"):
        shutil.copy(f"{data}/{name}.parquet", tmp_path / f"{name}.parquet")
    for rows in (ODD, []):
        frame(spark, rows).coalesce(1).write.mode("overwrite").parquet(str(tmp_path / "documents.parquet"))
        for name, q in queries.queries().items():
            got = q(spark, str(tmp_path)).collect()
            assert len(got) == len(rows) or name == "op2_packing", name


# -- stages on odd tables, and joins with hot keys


CLASHING = "_id long, _mark string, _more string, fp long, root long, hit string, spans string, h long, n long, of_mark string, added_spans string, toxic int, upto long"


@pytest.fixture(scope="module")
def clashing(spark):
    """Odd rows under columns whose names operators might use themselves."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + CLASHING
    more = [(20, "mail joe@site.org"), (20, "mail joe@site.org"), (None, "mail ann@site.org"), (None, None), (21, BASE * 40 + " once")]
    names = CLASHING.count(",") + 1
    made = [k.strip().split()[1] for k in CLASHING.split(",")]
    values = tuple("7" if t == "string" else 7 for t in made)
    assert len(values) == names
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), *values) for i, t in [*ODD, *more]], schema)


def test_representatives_of_odd_tables(clashing):
    kept = simhash.representatives(clashing)
    assert kept.columns == clashing.columns and kept.schema == clashing.schema
    rows = [(r["doc_id"], r["text"]) for r in kept.collect()]
    groups = {}
    for i, t in texts(clashing):
        groups.setdefault(simhash.fingerprint(t), []).append((i, t))
    fps = list(groups)
    linked = {f: f for f in fps}
    for f in fps:
        for g in fps:
            if (f ^ g).bit_count() <= 4:
                a, b = linked[f], linked[g]
                linked = {k: min(a, b) if v in (a, b) else v for k, v in linked.items()}
    roots = {}
    for f, members in groups.items():
        roots.setdefault(linked[f], []).extend(members)
    assert len(rows) == len(roots)
    for members in roots.values():
        best = min((i for i, _ in members if i is not None), default=None)
        assert sum(r in members for r in set(rows)) == 1 and any(r[0] == best for r in rows if r in members)
    assert simhash.representatives(clashing.limit(0)).count() == 0


def test_clean_mask_and_ordinary_on_odd_tables(spark, data, clashing, monkeypatch):
    bench = spark.createDataFrame([(1, "mail joe site org"), (None, "word word word"), (2, None)], "item_id long, text string")
    for size in (decontaminate.SLICE_BYTES, 10):
        monkeypatch.setattr(decontaminate, "SLICE_BYTES", size)
        kept = decontaminate.clean(clashing, bench)
        assert kept.schema == clashing.schema
        want = [r for r in texts(clashing) if not (set(plain_words(r[1])) & {"joe", "word"})]
        assert sorted(map(str, texts(kept))) == sorted(map(str, want))
    masked = personal.mask(clashing)
    assert masked.schema == clashing.schema and masked.count() == clashing.count()
    got = sorted(str((i, t)) for i, t in texts(masked))
    assert got == sorted(str((i, t.replace("joe@site.org", "[email]").replace("ann@site.org", "[email]") if t else t)) for i, t in texts(clashing))
    assert all(r["n_chars"] == len(r["text"] or "") for r in masked.select("n_chars", "text").collect())
    labels = common.table(spark, data, "labels")
    ordinary = toxicity.ordinary(clashing, labels)
    assert ordinary.schema == clashing.schema and ordinary.count() <= clashing.count()
    for stage in (lambda d: decontaminate.clean(d, bench), personal.mask, lambda d: toxicity.ordinary(d, labels)):
        assert stage(clashing.limit(0)).count() == 0


def test_hot_keys_are_joined_like_others(spark):
    many = spark.createDataFrame([(k, 1 if k % 3 else None if k % 6 else k) for k in range(3000)], "id long, k long")
    one = spark.createDataFrame([(k, k * 10) for k in range(0, 3000, 2)] + [(1, 5)], "k long, v long")
    got = common.joined(many, one, "k")
    assert sorted(map(tuple, got.select("id", "k", "v").collect())) == sorted(map(tuple, many.join(one, "k").select("id", "k", "v").collect()))
    assert common.joined(many.limit(0), one, "k").count() == 0
