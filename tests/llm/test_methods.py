"""The dealt methods against versions written independently of them."""

import heapq
import math
import random
import re
import struct
import zlib
from functools import lru_cache

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from stcorr.llm import decontamination, language_id, near_duplicates, quality_model, quality_rules, queries, secrets, sharding, substring_dedup, token_counts
from stcorr.llm.textarrays import word_hashes

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def rows(docs):
    return [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]


# --- 1: least guess cost, span by span ---


def _segment_costs(v):
    """Every named segment of ``v`` by its rule, each found by trying all spans."""
    rank, out = secrets.guess_ranks(), {}

    def put(i, j, bits):
        out[i, j] = min(out.get((i, j), math.inf), bits)

    alphabet = lambda c: math.log2(10) if c.isdigit() else math.log2(26) if c.isascii() and c.isalpha() else math.log2(33) if ord(c) < 128 else math.log2(100)
    date = re.compile(r"((?:19|20)\d\d)(?:([-/._]?)(0?[1-9]|1[0-2])\2(0[1-9]|[12]\d|3[01]|[1-9]))?|(0[1-9]|[12]\d|3[01])([-/._]?)(0[1-9]|1[0-2])\6((?:19|20)\d\d|\d\d)")
    for i in range(len(v)):
        for j in range(i + 1, len(v) + 1):
            part = v[i:j]
            for form, extra in ((part.lower(), 0), ("".join(secrets.LEET.get(c, c) for c in part.lower()), 2)):
                if form in rank and (not extra or form != part.lower()):
                    upper = sum(c.isupper() for c in part)
                    case = 0 if not upper else 1 if part in (part.upper(), part.capitalize()) else upper
                    put(i, j, math.log2(rank[form]) + 1 + extra + case)
            if (m := date.match(v, i)) and m.end() == j:
                put(i, j, math.log2(120) if len(part) == 4 else math.log2(120 * 365) + (0 if part.isdigit() else 2))
            for p in range(1, 9):
                times, rest = divmod(j - i, p)
                if rest or times < 2 or j - i < 3 or any(part[k] != part[k - p] for k in range(p, j - i)):
                    continue
                if any(p % d == 0 and part[:p] == part[:d] * (p // d) for d in range(1, p)):
                    continue
                longest = i < p or v[i - p : i] != part[:p]
                if times <= 8 or longest:
                    put(i, j, sum(map(alphabet, part[:p])) + math.log2(times))
            if j - i >= 3:
                if all(secrets._near(a, b) for a, b in zip(part, part[1:])):
                    put(i, j, math.log2(47) + 0.7 * math.log2(3) * (j - i - 1))
                if all(abs(ord(a) - ord(b)) == 1 and a.isalnum() and b.isalnum() for a, b in zip(part, part[1:])):
                    put(i, j, math.log2(36) + 0.14 * (j - i - 1))
    return out, [alphabet(c) for c in v]


def _least_bits(v):
    segments, single = _segment_costs(v)

    @lru_cache(maxsize=None)
    def best(i, open_brute):
        if i == len(v):
            return 0.0
        out = single[i] + (0 if open_brute or i == 0 else 1.5) + best(i + 1, True)
        for (a, j), bits in segments.items():
            if a == i:
                out = min(out, bits + (1.5 if i else 0) + best(j, False))
        return out

    return best(0, False)


def test_guess_bits_by_all_spans():
    rng = random.Random(2)
    values = ["", "asdfghellozxcvbn", "P@ssw0rd2024!", "abcabcabcabcabcabcabcabcabcabc", "xxxxxxxxxxxxxxx1", "Tr0ub4dor&3", "19991231x", "31.12.1999", "qwe123qwe123", "zyxwv987", "aAbBcC"]
    values += ["".join(rng.choices("abcs0q1w2e3-A.pas", k=rng.randrange(1, 18))) for _ in range(150)]
    for v in values:
        assert abs(secrets.guess_bits(v) - _least_bits(v)) < 1e-9, v


def test_guess_spans(spark):
    """Spans of kind guess are exactly the values in a credential context that are dear by trying all spans."""
    names = "password|passwd|passphrase|pwd|secret|token|api[_-]?key|credential|auth[_-]?key|private[_-]?key|access[_-]?key"
    context = re.compile(rf"(?ai:{names})(?i:s?)" + r"""["']?[\x20\t]*(?::=|=>|[:=])[\x20\t]*["']?([^\s"'<>,;]+)""")
    rng = random.Random(12)
    values = ["24be64439e3e49cf46b2d7c90f3602", "changeme", "correcthorsebattery", "qwertyuiop123", "Xk9$vQ2!pLmZ", "(hunter2)", "aaaaaaaaaaaaaaaaaaaa", "é9Zk-22mQx.", "short"]
    values += ["".join(rng.choices("abcXYZ0189$!-_", k=rng.randrange(4, 20))) for _ in range(40)]
    lead = ["password = ", "PWD:", "my_api-key\t=> '", "Tokens: \"", "auth_key:=", "credential=", "no context "]
    rows = [(i, f"some text ü {rng.choice(lead)}{v}, then {rng.choice(lead)}{rng.choice(values)}\nend") for i, v in enumerate(values)]
    found = secrets.scan_secrets(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    got = {r["doc_id"]: {(x["start"], x["end"]) for x in r["spans"] if x["kind"] == "guess"} for r in found}
    seen = cheap = 0
    for i, text in rows:
        want = set()
        for m in context.finditer(text):
            value = m[1].rstrip(".)]}") or m[1]
            if len(value) >= 6 and _least_bits(value) >= secrets.MIN_BITS:
                want.add((m.start(1), m.start(1) + len(value)))
            else:
                cheap += 1
        assert want == got[i], text
        seen += len(want)
    assert seen > 10 and cheap > 10


def test_long_value():
    """A value of very many characters is scored in linear time."""
    assert secrets.guess_bits("x" * 60_000) < 30 and secrets.guess_bits("q7-" * 20_000) < 60
    assert secrets.find_spans("password = " + "Zk9-" * 15_000)[0][2] == "assign"


# --- 2: rendezvous scores ---


def _shard_of(key, weights):
    """The shard by the public hash function itself."""
    seed = 42 if key is None else xxhash.xxh64_intdigest(struct.pack("<q", key), 42)
    scores = []
    for s, w in enumerate(weights):
        u = ((xxhash.xxh64_intdigest(struct.pack("<i", s), seed) >> 11) + 0.5) / 2**53
        scores.append(-w / math.log(u))
    return max(range(len(weights)), key=lambda s: (scores[s], -s))


def test_shards_by_score(spark, sf, rows):
    weights = [1.0] * 24
    out = queries.op2_rendezvous_sharding(spark, sf).collect()
    for r in out:
        assert r["shard"] == _shard_of(r["doc_id"], weights) and r["grown_shard"] == _shard_of(r["doc_id"], [*weights, 1.0])
    uneven = [0.5, 2.0, 1.0]
    for r in sharding.shard_records(spark.range(500).select(F.col("id").alias("doc_id"), F.lit("t").alias("text")), uneven).collect():
        assert r["shard"] == _shard_of(r["doc_id"], uneven)


def test_slots_order(spark, sf):
    """Inside a shard and bucket slots follow the key; they are the same whatever the partitions."""
    d = spark.read.parquet(f"{sf}/documents.parquet")
    once = sorted(map(tuple, sharding.shard_records(d, [1.0] * 5).collect()))
    assert once == sorted(map(tuple, sharding.shard_records(d.repartition(7), [1.0] * 5).collect()))
    few = sorted(map(tuple, sharding.shard_records(d, [1.0] * 5, buckets=1).collect()))
    for s in range(5):
        own = sorted((r[5], r[0]) for r in few if r[4] == s)
        assert [x for x, _ in own] == list(range(len(own))) and [k for _, k in own] == sorted(k for _, k in own)


# --- 3: hyperdimensional profiles ---


def _symbols(text):
    table = language_id._symbol_table()
    out = [0]
    for c in text or "":
        s = int(table[ord(c)])
        if s or out[-1]:
            out.append(s)
    if out[-1]:
        out.append(0)
    return out


def test_language_by_plain_vectors(spark, sf, docs):
    """Prototypes and cosines built trigram by trigram give the same language and score."""
    letters = language_id.letter_vectors().astype(int)
    turned = [np.roll(letters, k, 1) for k in (2, 1, 0)]
    data = docs.select("doc_id", "text", "lang").collect()

    def bundle(text):
        s = _symbols(text)
        if len(s) < 3:
            return None
        x = np.array(s)
        return (turned[0][x[:-2]] * turned[1][x[1:-1]] * turned[2][x[2:]]).sum(0), len(s) - 2

    own = {r["doc_id"]: bundle(r["text"]) for r in data}
    sums = {}
    for r in data:
        if r["lang"] is not None and own[r["doc_id"]] and zlib.crc32(str(r["doc_id"]).encode()) % 5:
            v, n = own[r["doc_id"]]
            sums[r["lang"]] = sums.get(r["lang"], 0) + v / n
    names = sorted(sums)
    got = {r["doc_id"]: r for r in queries.op3_language_id(spark, sf).collect()}
    for i, b in own.items():
        if b is None:
            assert got[i]["lang_pred"] == "und" and got[i]["score"] == 0
            continue
        cos = [b[0] @ sums[x] / np.linalg.norm(b[0]) / np.linalg.norm(sums[x]) for x in names]
        assert abs(got[i]["score"] - max(0, max(cos))) < 1e-4
        if sorted(cos)[-1] - sorted(cos)[-2] > 1e-4:
            assert got[i]["lang_pred"] == names[int(np.argmax(cos))]


def test_many_languages(spark):
    """Beyond the bound the rarest labels teach nothing, and every text is still told."""
    rows = [(i, f"l{i % 9}", f"{'abcdefghi'[i % 9]}{'klmnopqrs'[i % 9]} " * 60) for i in range(90)] + [(100, "l0", "ak ak ak")]
    df = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    p = language_id.learn(df, F.lit(True), most=4)
    assert p.languages == ["l0", "l1", "l2", "l3"]
    assert language_id.identify(df, p).where("lang_pred is null").count() == 0
    refs = quality_rules.references(df, most=4)
    assert refs.languages == ["l0", "l1", "l2", "l3"] and quality_rules.quality_rules(df, refs).count() == 91


# --- 4: splices ---


def test_splices_happen(rows, monkeypatch):
    """Chunks are spliced inside overlaps, not by encoding the whole after all."""
    text = " ".join(t for _, t in rows if t)[:40_000]
    m, spans = token_counts.model(token_counts.MODEL), []

    class Spy:
        def encode(self, t, **k):
            spans.append(len(t))
            return m.encode(t, **k)

    token_counts.joinable_pairs(token_counts.MODEL)
    monkeypatch.setattr(token_counts, "model", lambda name: Spy())
    assert token_counts.count_tokens(text, chunk=2000, overlap=100) == len(m.encode(text))
    assert max(spans) < 9000 and len(spans) > 15


def test_cut_needs_agreement():
    """Where the two encodings differ, a splice comes after the last difference; one common boundary proves nothing."""
    raw = b"aa bb cc dd ee ff gg hh ii jj kk"
    left = np.array([0, *range(2, len(raw), 3)])
    cut = lambda right, high=len(raw): token_counts.common_cut(raw, left, np.array(right), 0, high, frozenset())
    assert cut(left) == 2
    assert cut(sorted([*left, 12])) == 14
    assert cut(sorted([*left, 21])) == 0
    assert cut(left, 12) == 0
    assert token_counts.common_cut(b"x" * 60, np.array([0]), np.array([30]), 0, 60, frozenset()) == 0


# --- 6: hinge loss ---


def test_ratios_and_machine(rng=np.random.default_rng(3)):
    """The weights reach the least regularised hinge loss that plain subgradient steps find."""
    x = [np.sort(rng.choice(12, 4, False)) for _ in range(50)]
    y = np.array([1.0 if (r < 5).sum() > 1 else -1.0 for r in x])
    scale, cost = rng.uniform(0.5, 1.5, 12), np.full(50, 0.7)
    w = quality_model.dual_coordinate_descent(x, scale, y, cost, 400)
    dense = np.zeros((50, 12))
    for i, r in enumerate(x):
        dense[i, r] = scale[r] / np.sqrt(len(r))
    loss = lambda w: 0.5 * w @ w + (cost * np.maximum(0, 1 - y * (dense @ w))).sum()
    v, best = np.zeros(12), np.inf
    for t in range(1, 20_000):
        v -= (v - ((cost * y * (y * (dense @ v) < 1))[:, None] * dense).sum(0)) / (t + 10)
        best = min(best, loss(v))
    assert loss(w) <= best + 1e-3


def test_quality_held_out(spark, sf):
    """Accuracy where no label was read, and log-count ratios by counting."""
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    out = queries.op6_quality_classifier(spark, sf).collect()
    held = [r for r in out if r["held_out"] and r["doc_id"] in labels]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in out)
    assert len(held) >= 10 and sum(r["predicted"] == labels[r["doc_id"]] for r in held) >= 0.85 * len(held)
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("text is not null")
    known = docs.join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").select("text", F.col("quality").alias("label"))
    ratios, size, filled = quality_model.log_count_ratios(known)
    count = np.zeros((2, quality_model.WIDTH))
    import pyarrow as pa

    for r in known.collect():
        count[r["label"], quality_model.indicators(pa.array([r["text"]]))[0]] += 1
    want = (count[1] + 1) / (count[1] + 1).sum() / ((count[0] + 1) / (count[0] + 1).sum())
    assert np.allclose(ratios, np.log(want)) and filled == {y: int(count[y].sum()) for y in (0, 1)}
    few = quality_model.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"), F.lit(True), indicators_per_class=20_000)
    assert np.isfinite(few.weights).all() and few.weights.any()


# --- 7: names of classes ---


def test_classes_told_apart(spark):
    """Sets that share a 64-bit name are still different classes; copies of them stay together."""
    rows = [(1, 7, 100), (2, 7, 100), (3, 7, 200), (4, 8, 100), (5, None, None), (6, 9, 300), (7, 7, 200)]
    sketched = spark.createDataFrame(rows, "doc_id long, cls long, check long")
    apart = {r["doc_id"]: r["cls"] for r in near_duplicates.told_apart(sketched).collect()}
    assert apart[1] == apart[2] != apart[3] == apart[7] and len({apart[i] for i in (1, 3, 4, 6)}) == 4 and apart[5] is None and apart[4] == 8
    one, two = (near_duplicates.class_of(np.sort(np.array(x, np.uint64))) for x in ([1, 2, 3], [1, 2, 4]))
    assert one[0] != two[0] and one[1] != two[1] and one[0] != one[1]


def test_links_through_rows_without_id(spark):
    """Near copies without an id are confirmed like others, and join documents that only they link."""
    words = [f"w{i}" for i in range(120)]
    a, b, c = words[:], words[:], words[:]
    b[5] = "x"
    c[5], c[60], c[90] = "x", "y", "z"
    rows = [(None, " ".join(b)), (1, " ".join(a)), (None, " ".join(b) + " tail"), (9, " ".join(f"q{i}" for i in range(50)))]
    out = near_duplicates.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"] or 0, r["component_id"]) for r in out) == [(0, 1), (0, 1), (1, 1), (9, 9)]
    only = spark.createDataFrame([(None, " ".join(b)), (None, " ".join(b) + " tail")], "doc_id long, text string")
    assert near_duplicates.keep_one(only).count() == 1


# --- 8: greedy string tiling ---


def _greedy(doc, item, shortest):
    """Longest common run of unmarked words first, then the earliest in doc and item, until none is long enough."""
    doc, item, out = list(doc), list(item), []
    used_d, used_i = [False] * len(doc), [False] * len(item)
    while True:
        best = (0, 0, 0)
        for i in range(len(doc)):
            for j in range(len(item)):
                n = 0
                while i + n < len(doc) and j + n < len(item) and doc[i + n] == item[j + n] and not used_d[i + n] and not used_i[j + n]:
                    n += 1
                if n > best[0]:
                    best = (n, i, j)
        n, i, j = best
        if n < shortest:
            return sorted(out)
        out.append((i, j, n))
        for k in range(n):
            used_d[i + k] = used_i[j + k] = True


def test_tiles_by_greedy():
    rng = random.Random(4)
    for _ in range(600):
        words = "abcdefgh"[: rng.randrange(2, 9)]
        doc = np.array([ord(c) for c in rng.choices(words, k=rng.randrange(0, 26))], np.uint64)
        item = np.array([ord(c) for c in rng.choices(words, k=rng.randrange(0, 16))], np.uint64)
        for shortest in (1, 2, 4):
            assert sorted(decontamination.tiles(doc, item, shortest)) == _greedy(doc.tolist(), item.tolist(), shortest)


def _leaked(rows, bench, least=0.5):
    words = lambda t: [w.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")) for w in WORD.findall(t or "")]
    out = []
    for i, text in rows:
        found = []
        for k, t in bench:
            d, item = words(text), words(t)
            if item:
                c = sum(n for _, _, n in _greedy(d, item, min(4, len(item)))) / len(item)
                if c >= least:
                    found.append((-c, k is None, k or 0, k))
        best = min(found, default=(0.0, True, 0, None))
        out.append((i, len(found), best[3], round(-best[0], 9) + 0.0))
    return sorted(out, key=str)


def test_leaks_by_greedy(spark):
    """Both ways of a benchmark, with items of one to twenty words, against trying every item on every text."""
    rng = random.Random(6)
    vocabulary = [f"w{i}" for i in range(30)]
    bench = [(k, " ".join(rng.choices(vocabulary, k=n))) for k, n in enumerate([1, 2, 3, 3, 4, 5, 8, 12, 20, 20])] + [(None, "w1 w2"), (11, ""), (12, None), (13, "Rare words Here")]
    rows = []
    for i in range(40):
        w = rng.choices(vocabulary + ["u", "v"], k=rng.randrange(0, 25))
        if i % 3 == 0:
            item = bench[rng.randrange(4, 10)][1].split()
            cut = len(item) // 2
            w = w[:3] + item[cut:] + ["mid"] + item[:cut] + w[3:]
        rows.append((i, " ".join(w)))
    rows += [(None, "so RARE words here stand"), (90, "rare words"), (91, None), (91, "w1  w2"), (92, "common " * 50)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    b = spark.createDataFrame(bench, "item_id long, text string")
    want = _leaked(rows, [(k, t) for k, t in bench if t])
    for bound in (decontamination.LOCAL_BYTES, 0):
        got = decontamination.leaks(d, b, local_bytes=bound).collect()
        assert sorted(((r["doc_id"], r["n_items"], r["item_id"], round(r["coverage"], 9) + 0.0) for r in got), key=str) == want


def test_common_seed_makes_no_pairs(spark):
    """A seed that all texts and items share is no probe, so it brings no pairs."""
    found = spark.createDataFrame([(1, 100 + p, p, 20, 4, 1000 if p == 0 else 2) for p in range(17)] + [(2, 100, 0, 20, 4, 1000)], "item long, seed long, place long, words long, length int, docs long")
    probes = {(r["item"], r["seed"]) for r in decontamination._probes(found, 0.5).collect()}
    assert probes and (1, 100) not in probes and not any(i == 2 for i, _ in probes)


# --- 9: transforms in parts ---


def test_split_transform():
    """An anchor with very many stretches is transformed in parts with the same result."""
    rng = random.Random(8)
    core = bytes(rng.choices(b"abcd", k=24))
    tails = [bytes(rng.choices(b"ab", k=26)) for _ in range(40)]
    s = sorted({bytes(rng.choices(b"ab", k=rng.randrange(0, 27))) + core + rng.choice(tails) for _ in range(400)})
    key, order = np.arange(len(s)), np.array(rng.sample(range(1000), len(s)))
    places = [np.array([7], np.int64).tobytes()] * len(s)
    spans = []
    for most in (1 << 20, 2000):
        bits = set()
        for k, a, b in zip(*(x.tolist() for x in substring_dedup.repeated_spans(s, key, order, places, most)), strict=True):
            bits |= {(k, p) for p in range(a, b)}
        spans.append(bits)
    assert spans[0] == spans[1] and spans[0]


def test_heavy_copies(spark, monkeypatch):
    """Rows of one text with very many copies are dealt to many tasks; every one finds its class."""
    monkeypatch.setattr(substring_dedup, "HEAVY_LEAST", 5)
    monkeypatch.setattr(substring_dedup, "HEAVY_SHARE", 10)
    text = "the same text of more than fifty bytes, many times over and over"
    df = spark.createDataFrame([(i, text if i % 2 else f"text number {i} that stands once and has enough bytes to count") for i in range(200)], "doc_id long, text string")
    out = {r["doc_id"]: r["n_removed"] for r in substring_dedup.remove_repeats(df).collect()}
    assert len(out) == 200 and out[1] == 0 and all(out[i] == len(text) for i in range(3, 200, 2))


# --- 10: Jensen-Shannon verdict ---


def test_kept_by_plain_distances(spark, sf, docs):
    """References, distances and verdicts by counting words and characters one by one."""
    data = docs.select("doc_id", "text", "lang").collect()
    bin_of = {}

    def words(text):
        out = []
        for w in WORD.findall(text or ""):
            low = w.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
            if low not in bin_of:
                raw = np.frombuffer(low.encode(), np.uint8)
                bin_of[low] = int(quality_rules.word_bins(word_hashes(raw, np.array([0]), np.array([len(raw)]), lower=True))[0])
            out.append(bin_of[low])
        return out

    def classes(text):
        out = np.zeros(8)
        for c in text or "":
            k = 7 if ord(c) > 127 else 0 if c.islower() else 1 if c.isupper() else 2 if c.isdigit() else 3 if c in " \t\n\x0b\x0c\r" else 4 if c in "!\"'(),-./:;?" else 5 if c in "#$%&*+<=>@[\\]^_`{|}~" else 6
            out[k] += 1
        return out

    sums, n = {}, {}
    for r in data:
        w = words(r["text"])
        if r["lang"] is not None and len(w) >= 50:
            h = sums.setdefault(r["lang"], [np.zeros(8), {}])
            c = classes(r["text"])
            h[0] += c / c.sum()
            for b in w:
                h[1][b] = h[1].get(b, 0) + 1 / len(w)
            n[r["lang"]] = n.get(r["lang"], 0) + 1
    refs = quality_rules.references(docs)
    assert refs.languages == sorted(sums)
    for j, lang in enumerate(refs.languages):
        assert np.allclose(refs.chars[j], sums[lang][0] / n[lang])
        assert np.allclose(refs.words[j][:-1], [sums[lang][1].get(int(b), 0) / n[lang] for b in refs.bins])
        top = heapq.nlargest(20, sums[lang][1].items(), key=lambda x: x[1])
        assert {b for b, _ in top} <= set(refs.bins.tolist())

    def distance(p, q):
        m = (p + q) / 2
        kl = lambda a: sum(x * math.log2(x / y) for x, y in zip(a, m, strict=True) if x > 0)
        return math.sqrt(max(0, (kl(p) + kl(q)) / 2))

    got = {r["doc_id"]: r for r in queries.op10_quality_rules(spark, sf).collect()}
    place = {int(b): k for k, b in enumerate(refs.bins)}
    for r in data:
        w, c, out = words(r["text"]), classes(r["text"]), got[r["doc_id"]]
        dc = dw = None
        if c.sum() >= 200:
            dc = min(distance(c / c.sum(), x) for x in refs.chars)
        if len(w) >= 50:
            h = np.zeros(len(refs.bins) + 1)
            for b in w:
                h[place.get(b, len(refs.bins))] += 1
            dw = min(distance(h / h.sum(), x) for x in refs.words)
        for name, d in (("char_distance", dc), ("word_distance", dw)):
            assert (out[name] is None) == (d is None) and (d is None or abs(out[name] - d) < 1e-6)
        assert out["kept"] == (not out["base_failed"] and (dc is None or dc <= quality_rules.MAX_CHAR_DISTANCE) and (dw is None or dw <= quality_rules.MAX_WORD_DISTANCE))
