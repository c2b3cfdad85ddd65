"""Each operator against brute force on small fixtures, and on nulls, empties, long texts, ties, repeats, clashing columns."""

import collections
import hashlib
import math
import random
import re
import unicodedata
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from dagprobe.llm import common, labelled, line_rules, mixture, neardup, packing, pii, quality_model, registry, token_counts, topk, toxicity, url_filter

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30_000
EDGE = [
    (1, None, "en", "a", 0), (2, "", None, None, None), (3, " \t\n\n ", "en", "a", 5), (4, LONG, "en", "b", len(LONG)), (5, "x" * 60_000, "en", "b", 60_000),
    (6, "Näive café — ΑΣ “quoted” <|endoftext|> it's", "fr", "c", 10), (7, "same text here", "en", "a", 1), (8, "same text here", "en", "b", 1), (8, "same text here", "en", "b", 1), (None, "no id", "en", None, 1),
]
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def edge(spark):
    """Hostile rows, and extra columns whose names operators use inside."""
    return spark.createDataFrame(EDGE, DOCS).withColumns({c: F.lit("clash") for c in ("kept", "n_words", "size", "score", "lost", "class", "component_id", "spans", "n_tokens")})


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark, small):
    return common.table(spark, small, "documents").cache()


# ---- token counts ------------------------------------------------------------------------------------------------


def test_token_counts_equal_the_library(docs, edge, empty):
    from dagprobe import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for df in (docs, edge):
        texts = {(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()}
        want = collections.Counter((i, len((t or "").encode()), len(library.encode(t or "", add_special_tokens=False).ids)) for i, t in texts)
        got = collections.Counter((r.doc_id, r.n_bytes, r.n_tokens) for r in token_counts.token_counts(df).distinct().collect())
        assert got == want
    assert token_counts.token_counts(empty).count() == 0 and token_counts.token_counts(edge).count() == len(EDGE)
    merges = token_counts.WordMerges(_tokenizer_assets.path("word_bpe_49k.json"))
    for t in ("<|endoftext|>x<|startoftext|>", "it's we'RE 'S <|endoftext|", "é <|endoftext|>\u0301", "ab" * 5000, "\ua7cb\u0130 ῼ ﬃ 中文 १२"):
        assert merges.count(t) == len(library.encode(t, add_special_tokens=False).ids)


# ---- packing -----------------------------------------------------------------------------------------------------


def rebuilt(df, rows):
    from dagprobe import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = collections.Counter()
    for i, t in ((r.doc_id, r.text) for r in df.select("doc_id", "text").collect()):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 1], dtype="<u4")
        for s in range(0, len(ids), 2048):
            want[i, s, len(ids[s : s + 2048]), zlib.crc32(ids[s : s + 2048].tobytes()), len(ids)] += 1
    got = collections.Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in rows)
    assert got == want


def test_packing_round_trip(docs, edge, empty):
    for df, least in ((docs, 0.97), (edge, 0.8)):
        rows = packing.pack(df).collect()
        rebuilt(df, rows)
        by = collections.defaultdict(list)
        for r in rows:
            by[r.sequence_id].append((r.offset, r.length))
        for pieces in by.values():
            end = 0
            for offset, length in sorted(pieces):
                assert offset == end
                end += length
            assert end <= 2048
        assert sum(r.length for r in rows) / (2048 * len(by)) > least
    assert packing.pack(empty).count() == 0


def test_column_generation_is_near_the_bound():
    rng = np.random.default_rng(0)
    histogram = dict(collections.Counter(rng.integers(1, 257, 5000).tolist()))
    rows = packing.plan(histogram, 256)
    used = max(s + -(-(end - first) // per) for _, first, end, per, s in rows)
    assert sum(end - first for _, first, end, _, _ in rows) == 5000
    assert used <= math.ceil(sum(w * n for w, n in histogram.items()) / 256) * 1.02 + 3
    value, pattern = packing.best_pattern(np.array([3, 5]), np.array([0.3, 0.6]), 11)
    assert value == pytest.approx(1.2) and pattern.tolist() in ([0, 2], [0.0, 2.0])


# ---- personal data -----------------------------------------------------------------------------------------------

PATTERNS = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]


def holds(kind, m):
    d = re.sub("[^0-9]", "", m)
    if kind == "ip":
        return all(int(x) <= 255 for x in m.split("."))
    if kind == "card":
        s = sum(v if i % 2 == 0 else 2 * v - 9 * (v > 4) for i, v in enumerate(int(c) for c in reversed(d)))
        return 16 <= len(d) <= 19 and s % 10 == 0
    return 8 <= len(d) <= 15 if kind == "phone" else True


def base_spans(text):
    return [f"{k}:{m.start()}:{m.end()}" for k, p in PATTERNS for m in re.finditer(p, text or "") if holds(k, m[0])]


TRICKY = [
    "a@b.com@d.org x a@b.com_x@d.org 1.2.3.4.5.6.7.8 0255.000.1.256 00255.0.0.1", "call +1 (319) 555-5132 4524132264652876 or 4111 1111 1111 1111, +49-30-1234567.", "é😀 4111-1111-1111-1111 u@v.w.", "4" * 50_000, "a" * 50_000 + "@", "1." * 20_000, "a@" + "b." * 20_000, "+1" + " " * 20_000, "mail:x.y%z@ex-am.ple.", "+12345678 +1234567 1@2.3",
]


def test_personal_data_base(spark, docs, edge, empty):
    tricky = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in enumerate(TRICKY)], DOCS)
    for df in (docs, edge, tricky):
        got = collections.Counter((r.doc_id, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in pii.digest(pii.personal_data(df)).collect())
        want = collections.Counter()
        for r in df.select("doc_id", "text").collect():
            spans = base_spans(r.text)
            n = collections.Counter(s.split(":")[0] for s in spans)
            want[r.doc_id, n["email"], n["ip"], n["card"], n["phone"], hashlib.sha256(",".join(spans).encode()).hexdigest()] += 1
        assert got == want
    assert pii.personal_data(empty).count() == 0


def test_patterns_discover_unseen_identifiers(spark):
    rows = [(i, f"please dial hotline now: +1 (319) 555-{1000 + i} today", "en", "a", 0) for i in range(12)]
    rows += [(100 + i, f"please dial hotline now: 0800-77{i}-ABCD1 today", "en", "a", 0) for i in range(2)]
    rows += [(200, "the invoice number 12345678 was paid", "en", "a", 0)]
    out = {r.doc_id: r for r in pii.digest(pii.personal_data(spark.createDataFrame(rows, DOCS))).collect()}
    assert out[100].spans == "phone:25:39" and out[100].n_phone == 0 and out[200].spans == ""
    text = {r.doc_id: r.text for r in pii.redacted(spark.createDataFrame(rows, DOCS)).collect()}
    assert text[100] == "please dial hotline now: <PHONE> today" and text[0] == text[100] and text[200] == rows[-1][1]


def test_bootstrap_goes_on_from_what_it_found(spark):
    """A first context knows the numbers; the numbers it finds, seen in a second context too, make that one known; and slots of several tokens are claimed."""
    rows = [(i, f"please dial hotline now: +1 (319) 555-{1000 + i} today", "en", "a", 0) for i in range(12)]
    rows += [(100 + i, f"please dial hotline now: 030 12{i}0 5678 today", "en", "a", 0) for i in range(8)]
    rows += [(200 + i, f"my desk rings under 030 12{i}0 5678 daily", "en", "a", 0) for i in range(8)]
    rows += [(300, "my desk rings under 089 9999 1234 daily", "en", "a", 0)]
    rows += [(400 + i, f"write to me via u{i}@mail.example.org please", "en", "a", 0) for i in range(6)] + [(450, "write to me via jane at example dot com please", "en", "a", 0)]
    rows += [(500 + i, f'x api_key = "{i}{"0123456789abcdef" * 2}" y', "en", "a", 0) for i in range(6)] + [(550, 'x api_key = "hunter2!" y', "en", "a", 0), (551, "password=correct-horse9battery z", "en", "a", 0)]
    rows += [(600 + i, f"in {1990 + i} the house number {100 + i} was sold for 250000 of them", "en", "a", 0) for i in range(9)]
    df = spark.createDataFrame(rows, DOCS)
    out = {r.doc_id: r for r in pii.digest(pii.personal_data(df)).collect()}
    text = {r[0]: r[1] for r in rows}
    said = {i: [(s.split(":")[0], text[i][int(s.split(":")[1]) : int(s.split(":")[2])]) for s in r.spans.split(",") if s] for i, r in out.items()}
    assert all(said[100 + i] == [("phone", f"030 12{i}0 5678")] for i in range(8))
    assert said[300] == [("phone", "089 9999 1234")] and said[450] == [("email", "jane at example dot com")]
    assert said[550] == [("secret", "hunter2")] and said[551] == [("secret", "correct-horse9battery")]
    assert not any(said[600 + i] for i in range(9)) and out[300].n_added == 1 and out[300].n_phone == 0


def test_graph_scores_equal_a_plain_version(spark):
    rng = random.Random(4)
    graph = sorted({(rng.randrange(25), rng.randrange(60)) for _ in range(260)})
    kind = {i: rng.choice([-1, -1, 0, 1, 4]) for i in range(60)}
    df = spark.createDataFrame([(p, i, kind[i]) for p, i in graph], "pattern long, instance long, k int")
    known = None
    score = {}
    for _ in range(3):
        got = pii.trusted_patterns(df, known, 3, 0.8).collect()
        want = {}
        for p in {p for p, _ in graph}:
            speaks, support, total = collections.Counter(), collections.Counter(), 0.0
            for i in (i for q, i in graph if q == p):
                k, s = (kind[i], 1.0) if kind[i] >= 0 else score.get(i, (None, 0.0))
                total += 1.0 if kind[i] >= 0 else 0.5 + 0.5 * s
                if k is not None:
                    speaks[k] += s
                    support[k] += s >= 0.8
            if speaks:
                best = max(speaks, key=lambda k: (speaks[k], -k))
                if support[best] >= 3:
                    want[p] = best, speaks[best] / total
        assert {r.pattern: r.kind for r in got} == {p: k for p, (k, _) in want.items()}
        assert {r.pattern: r.confidence for r in got} == pytest.approx({p: c for p, (_, c) in want.items()})
        trusted = common.materialise(pii.trusted_patterns(df, known, 3, 0.8), "t")
        known = common.materialise(pii.likely_instances(df, trusted), "k")
        score = {}
        for i in (i for i in kind if kind[i] < 0):
            chance = collections.defaultdict(lambda: 1.0)
            for p, (k, c) in want.items():
                if (p, i) in set(graph):
                    chance[k] *= 1 - 0.99 * c
            if chance:
                k = min(chance, key=lambda k: (chance[k], k))
                score[i] = k, 1 - chance[k]
        found = {r.instance: r for r in known.collect()}
        assert {i: r.kind for i, r in found.items()} == {i: k for i, (k, _) in score.items()} and {i: r.score for i, r in found.items()} == pytest.approx({i: s for i, (_, s) in score.items()})


def test_redaction_merges_overlaps(spark, edge):
    df = spark.createDataFrame([(1, "a +1 4111 1111 1111 b u@v.w é 10.0.0.1", "en", "a", 0), (2, None, "en", "a", 0)], DOCS)
    rows = {r.doc_id: r.text for r in pii.redacted(df).collect()}
    assert rows == {1: "a <PHONE> b <EMAIL> é <IP>", 2: None}
    assert pii.redacted(edge).columns == edge.columns and pii.redacted(edge).count() == len(EDGE)


# ---- mixture -----------------------------------------------------------------------------------------------------


def brute_targets(size):
    names = sorted((s for s in size if s is not None)) + [None] * (None in size)
    weight = {s: (5.0, 2.0, 1.0)[i % 3] for i, s in enumerate(names)}
    total, capped, target = sum(size.values()), set(), {}
    while True:
        free = [s for s in names if s not in capped]
        left = total - sum(3 * size[s] for s in capped)
        target = {s: 3.0 * size[s] if s in capped else left * weight[s] / sum(weight[x] for x in free) for s in names}
        over = {s for s in free if target[s] > 3 * size[s]}
        if not over:
            return target
        capped |= over


def test_mixture(spark, docs, edge, empty):
    more = docs.unionByName(spark.createDataFrame([(10_000 + i, "w " * (i + 1), "en", s, 0) for i, s in enumerate(["tiny", None, "zz", None])], DOCS))
    for df in (more, edge):
        rows = mixture.mix(df).collect()
        plain = df.select("doc_id", "text", "source").collect()
        source = {r.doc_id: r.source for r in plain}
        words = collections.Counter((r.doc_id, len(WORDS.findall(r.text or ""))) for r in plain)
        assert collections.Counter((r.doc_id, r["size"]) for r in rows) == words
        size, taken = collections.Counter(), collections.Counter()
        for r in rows:
            s = source[r.doc_id]
            size[s] += r["size"]
            taken[s] += r.taken
            assert 0 <= r.taken <= 3 * r["size"] and (r["size"] == 0 or r.taken % r["size"] == 0)
        target = brute_targets(size)
        for r in rows:
            assert r.source_size == size[source[r.doc_id]] and r.target == pytest.approx(target[source[r.doc_id]], abs=1e-6)
        usable = {s: min((r["size"] for r in rows if r["size"] and source[r.doc_id] == s), default=0) for s in size}
        assert all(abs(taken[s] - target[s]) <= max(0.02 * target[s], usable[s]) + 1e-6 for s in size)
        assert collections.Counter(map(tuple, rows)) == collections.Counter(map(tuple, mixture.mix(df).collect()))
    assert mixture.mix(empty).count() == 0


def test_rounding_keeps_expectations(spark):
    df = spark.createDataFrame([(i, "w " * (1 + i % 40), "en", "a" if i % 4 else "b", 0) for i in range(600)], DOCS)
    mean = np.mean([[r.taken / r["size"] for r in sorted(mixture.mix(df, seed=s).where("source_size > 0").collect())] for s in range(6)], axis=0)
    r = mixture.mix(df).orderBy("doc_id").collect()
    want = np.array([x.target / x.source_size for x in sorted(r)])
    assert abs(mean - want).mean() < 0.35 and abs((mean - want).mean()) < 0.02


# ---- near duplicates ---------------------------------------------------------------------------------------------


def brute_components(rows, size, percent=80):
    sets = {}
    for i, t in rows:
        w = WORDS.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[j : j + size]) for j in range(max(1, len(w) - size + 1))} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {(i, len(sets[i]), find(i), find(i) == i) for i in ids}


def copies(seed=1):
    """Chains of edits (ends far apart, links between neighbours), exact copies, texts that share a passage, short texts."""
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(3000)]
    texts = []
    for _ in range(12):
        words = [rng.choice(vocabulary) for _ in range(80)]
        for _ in range(rng.randrange(1, 9)):
            texts.append(" ".join(words))
            for _ in range(rng.randrange(0, 3)):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
    passage = " ".join(rng.choice(vocabulary) for _ in range(60))
    texts += [passage + " " + " ".join(rng.choice(vocabulary) for _ in range(rng.choice([5, 12, 20, 60]))) for _ in range(40)]
    texts += ["One two", "one TWO", "one two three", "", None, "É é", "é é"]
    rng.shuffle(texts)
    return list(enumerate(texts))


@pytest.mark.parametrize("size", [4, 5])
def test_near_duplicates(spark, size):
    rows = copies(size)
    df = spark.createDataFrame([(i, t, "en", "a", 0) for i, t in rows], DOCS)
    assert {tuple(r) for r in neardup.near_duplicates(df, size=size, tile=3).collect()} == brute_components(rows, size)


def test_near_duplicates_where_ids_are_shared_or_missing(spark):
    """Sets are compared whatever their ids: two texts under one id, texts without an id."""
    text = lambda i, *new: " ".join([f"a{i}x{j}" for j in range(30)] + list(new))
    rows = [(1, text(1)), (1, text(2)), (3, text(2, "y")), (4, text(1, "z")), (None, text(3)), (7, text(3, "u")), (None, text(4)), (None, text(4, "v")), (9, text(5))]
    out = neardup.near_duplicates(spark.createDataFrame([(i, t, "en", "a", 0) for i, t in rows], DOCS), size=4).collect()
    got = collections.Counter((r.doc_id, r.component_id, r.kept) for r in out)
    assert got == collections.Counter({(1, 1, True): 2, (3, 1, False): 1, (4, 1, False): 1, (None, 7, False): 1, (7, 7, True): 1, (None, None, True): 2, (9, 9, True): 1})


def test_near_duplicates_on_edges(edge, empty):
    rows = neardup.near_duplicates(edge).collect()
    assert len(rows) == len(EDGE) and {(r.doc_id, r.component_id) for r in rows if r.doc_id in (7, 8)} == {(7, 7), (8, 7)}
    assert all(r.kept and r.component_id == r.doc_id and r.n_shingles == 0 for r in rows if r.doc_id in (1, 2, 3))
    assert neardup.near_duplicates(empty).count() == 0


def test_superminhash_estimates_with_less_variance():
    rng = np.random.default_rng(2)
    estimate = []
    for _ in range(80):
        pool = rng.integers(0, 2**63, 200, dtype=np.uint64)
        a, b = np.unique(pool[:100]), np.unique(np.concatenate([pool[:89], pool[100:111]]))
        s = neardup.signatures([a, b], 160)
        estimate.append((s[0] == s[1]).mean())
    true = 89 / 111
    assert abs(np.mean(estimate) - true) < 0.012 and np.std(estimate) < 1.1 * math.sqrt(true * (1 - true) / 160)
    one = neardup.signatures([np.array([7], dtype=np.uint64), np.empty(0, dtype=np.uint64)], 16)
    assert sorted(np.floor(one[0])) == list(range(16)) and np.isinf(one[1]).all()


# ---- line rules --------------------------------------------------------------------------------------------------


def brute_base(text):
    w = WORDS.findall(text or "")
    grams = list(zip(w, w[1:], w[2:], strict=False))
    count = collections.Counter(grams)
    covered = {j + d for j, g in enumerate(grams) if count[g] > 1 for d in range(3)}
    seen, dups = set(), 0
    for line in (text or "").split("\n"):
        if WORDS.search(line):
            dups += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), dups, len(covered), len(w) < 50 or 100 * len(covered) > 50 * len(w)


def test_base_rules(spark, docs, edge, empty):
    extra = spark.createDataFrame([(90, "a a a a b c d a a", "en", "x", 0), (91, "l\nl\n\n \nl", "en", "x", 0), (92, "p q r " * 40 + "s t u", "en", "x", 0)], DOCS)
    for df in (docs, edge, extra):
        got = collections.Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in line_rules.quality_rules(df).collect())
        assert got == collections.Counter((r.doc_id, *brute_base(r.text)) for r in df.select("doc_id", "text").collect())
    assert line_rules.quality_rules(empty).count() == 0


@pytest.mark.parametrize("broadcast", [10_000, 0])
def test_frequent_lines(spark, monkeypatch, broadcast):
    monkeypatch.setattr(line_rules, "BROADCAST_LINES", broadcast)
    rng = random.Random(3)
    prose = lambda n: " ".join(f"v{rng.randrange(10**6)}" for _ in range(n))
    footer = "Subscribe   to OUR newsletter " * 12
    rows = [(i, f"{prose(60)}\n{footer if i % 2 else footer.lower().replace('   ', ' ')}", "en", "h", 0) for i in range(30)]
    rows += [(100 + i, f"{footer}\n{footer}\n" + prose(12), "en", "h", 0) for i in range(5)]
    rows += [(200 + i, f"{prose(60)}\n{footer}", "en", "other", 0) for i in range(3)]
    copy = prose(80)
    rows += [(300 + i, copy, "en", "h", 0) for i in range(40)]
    out = {r.doc_id: r for r in line_rules.quality_rules(spark.createDataFrame(rows, DOCS), line_docs=10).collect()}
    assert not any(out[100 + i].kept for i in range(5)) and all(out[i].kept for i in range(30))
    assert out[0].cleaned == rows[0][1] and "ubscribe" not in out[1].cleaned.lower()  # the first holder keeps the line
    assert all("ubscribe" in out[200 + i].cleaned.lower() for i in range(3)) and all(out[300 + i].kept for i in range(40))


@pytest.mark.parametrize("broadcast", [50_000, 0])
def test_line_counts_equal_a_plain_version(spark, docs, monkeypatch, broadcast):
    """On the given documents, with two of each host's lines made common: counts, removed lines and verdicts by brute force."""
    monkeypatch.setattr(line_rules, "BROADCAST_LINES", broadcast)
    rows = [(r.doc_id, (r.text or "") + ("\nThe SAME   footer line" if r.doc_id % 3 else ""), "en", r.source, 0) for r in docs.collect()] + [(None, "The same footer line\nx", "en", "src0", 0), (7, "the same footer line\n" + "t " * 60, "en", None, 0)]
    norm = lambda line: " ".join(WORDS.findall(line)).lower()
    holders = collections.defaultdict(dict)
    for i, t, _, s, _ in rows:
        for line in {norm(x) for x in t.split("\n") if WORDS.search(x)}:
            holders[s, line].setdefault(t, []).append(i)
    over = {k: min((i for ids in by.values() for i in ids if i is not None), default=None) for k, by in holders.items() if len(by) > 5}
    want = collections.Counter()
    for i, t, _, s, _ in rows:
        gone = {k[1] for k in over if k[0] == s and (over[k] is None or over[k] != i)}
        left = "\n".join(x for x in t.split("\n") if not WORDS.search(x) or norm(x) not in gone)
        failed = brute_base(t)[5]
        want[i, left, not failed and (left == t or sum(map(len, WORDS.findall(left))) >= 0.3 * sum(map(len, WORDS.findall(t))))] += 1
    out = line_rules.quality_rules(spark.createDataFrame(rows, DOCS)).collect()
    assert collections.Counter((r.doc_id, r.cleaned, r.kept) for r in out) == want
    assert sum(r.cleaned != t for r, (_, t, *_) in zip(sorted(out, key=lambda r: str(r.doc_id)), sorted(rows, key=lambda r: str(r[0])), strict=True)) > 20


def test_frequent_lines_of_a_small_host(spark, tmp_path):
    """With the query's own limits: a host of 200 documents, footers in six and in five of them."""
    prose = lambda i, n: " ".join(f"u{i}x{j}" for j in range(n))
    six, five = (" ".join(f"{w}{j}" for j in range(60)) for w in ("six", "five"))
    rows = [(i, f"{prose(i, 12)}\n{six if i < 6 else five}" if i < 11 else prose(i, 60), "en", "h", 0) for i in range(200)]
    spark.createDataFrame(rows, DOCS).write.parquet(str(tmp_path / "documents.parquet"))
    assert {r.doc_id for r in registry.op10_line_rules(spark, str(tmp_path)).collect() if not r.kept} == {1, 2, 3, 4, 5}
    cleaned = {r.doc_id: r.cleaned for r in line_rules.quality_rules(spark.createDataFrame(rows, DOCS)).collect()}
    assert all(cleaned[i] == (prose(i, 12) if 0 < i < 6 else rows[i][1]) for i in range(200))


# ---- url filter --------------------------------------------------------------------------------------------------

URLS = ["http://WWW.Example.com/en/x", "https://example.com/en/1?q", "https://m.example.com/fr/", "http://a.net/es/2#f", "http://a.net/de/casino", "http://net/fr/", "http://com", "http://x.com?y/en/", "nothing", None, "http://notexample.com/en/", "http://a.org/casino/porn.html", "http://a.org/wiki/science.html", "x://y://z/w", "http://U@h.com:80/en/\nq", ""]


def brute_url(u):
    if u is None or "://" not in u:
        host = path = ""
    else:
        rest = u.split("://", 1)[1]
        m = re.match(r"(?s)([^/?#]*)([^?#]*)", rest)
        host, path = re.sub("[A-Z]", lambda c: c[0].lower(), m[1]), m[2]
    fits = [(h + p, v) for h, p, v in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, *(max(fits, key=lambda x: len(x[0])) if fits else (None, None))


def test_url_rules_and_model(spark, small):
    pages = spark.createDataFrame([(i, u, "x") for i, u in enumerate(URLS)], "page_id long, url string, verdict string").unionByName(common.table(spark, small, "pages").select("page_id", "url", F.col("html").alias("verdict")))
    rows = url_filter.judge_urls(pages).collect()
    urls = collections.defaultdict(set)
    for r in pages.collect():
        urls[r.page_id].add(brute_url(r.url))
    for r in rows:
        assert any((r.host, r.path, r.rule) == b[:3] and r.verdict == (b[3] or ("block" if r.chance > 0.5 else "allow")) for b in urls[r.page_id])
    chance = {r.path: r.chance for r in rows}
    assert chance["/casino/porn.html"] > 0.5 > chance["/wiki/science.html"]
    assert url_filter.judge_urls(pages.limit(0)).count() == 0


def test_url_model_on_names_it_has_not_seen(spark):
    """Block words that the table lacks are found by what they share with others; ordinary names are left alone."""
    held = [w for i, w in enumerate(url_filter.BLOCK_WORDS) if i % 3 == 1]
    model = url_filter.fit(spark.createDataFrame(url_filter.labelled_rows(block=[w for w in url_filter.BLOCK_WORDS if w not in held], sounds=400), "url string, label int"))
    test = [(f"https://{n}.example.org/en/77", 1) for i, w in enumerate(held) for n in url_filter.labelled_names(w, i)] + [(f"https://{url_filter.sound_name(i)}.example.com/fr/3", 0) for i in range(2000, 2400)]
    rows = spark.createDataFrame(test, "url string, y int").select("y", (url_filter.chance(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url")), model) > 0.5).alias("b")).collect()
    caught, false = np.mean([r.b for r in rows if r.y]), np.mean([r.b for r in rows if not r.y])
    assert caught > 0.3 and false < 0.03
    # New hosts of known words, on other domains and paths.
    model = url_filter.fit(url_filter.labelled_urls(spark))
    test = [(f"http://m.{n}.example.net/de/5", 1) for w in ("casino", "porn", "pills", "torrent") for n in (f"my{w}", f"{w}-city", f"the-{w}")] + [(f"http://m.{n}.example.net/de/5", 0) for n in ("therat", "thonth", "ciudad", "zeitung", "maison", "window")]
    rows = spark.createDataFrame(test, "url string, y int").select("y", (url_filter.chance(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url")), model) > 0.5).alias("b")).collect()
    assert np.mean([r.b for r in rows if r.y]) > 0.6 and not any(r.b for r in rows if not r.y)


def test_url_model_holds_out(spark):
    labelled_urls = url_filter.labelled_urls(spark).withColumn("fold", F.pmod(F.xxhash64("url"), F.lit(4)))
    model = url_filter.fit(labelled_urls.where("fold <> 0"))
    test = labelled_urls.where("fold = 0").select("label", url_filter.chance(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url")), model).alias("p")).collect()
    assert np.mean([(r.p > 0.5) == (r.label == 1) for r in test]) > 0.9
    import math as m

    host, path = "casino.example.org", "/en/100"
    marked = {"h": f"^{host}$", "p": f"^{re.sub('[0-9]+', '0', path)}$"}
    g = spark.sql("SELECT 1").select(url_filter.grams(F.lit(host), F.lit(path)).alias("g")).first().g
    assert len(g) == sum(len(s) - n + 1 for s in marked.values() for n in url_filter.GRAM_LENGTHS)
    count = collections.Counter(g)
    z = model[0] + sum(c * model[1][i] for i, c in count.items()) / m.sqrt(sum(c * c for c in count.values()))
    assert spark.sql("SELECT 1").select(url_filter.chance(F.lit(host), F.lit(path), model).alias("p")).first().p == pytest.approx(1 / (1 + m.exp(-z)))


# ---- top k -------------------------------------------------------------------------------------------------------


def test_top_k(spark):
    rng = np.random.default_rng(5)
    rows = [(i, [float(x) for x in rng.normal(0, 0.3, 8)]) for i in range(300)]
    rows += [(400 + i, [0.5] * 8) for i in range(12)]  # ties
    rows += [(500, None), (501, [1.0, None] + [0.0] * 6), (502, [float("nan")] * 8), (503, [float("inf")] * 8), (504, []), (550, [1e6] * 8), (600, [1e30, -1e30] + [1.0] * 6), (650, [0.1, 0.2]), (651, [0.3, 0.4]), (700, [3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = topk.top_k(df, df.where("vec_id % 50 = 0"), tile=64, query_tile=3).collect()
    whole = {i: [math.floor(256 * x) for x in v] for i, v in rows if v and all(x is not None and math.isfinite(x) for x in v)}
    want = set()
    clip = lambda x: max(1 - 2**63, min(2**63 - 1, x))
    for q, v in whole.items():
        if q % 50 == 0:
            scores = sorted((-clip(sum(a * b for a, b in zip(v, w, strict=True))), i) for i, w in whole.items() if i != q and len(w) == len(v))[:5]
            want |= {(q, r, i, -s) for r, (s, i) in enumerate(scores, 1)}
    assert {tuple(r) for r in got} == want
    assert topk.top_k(df.limit(0), df.limit(0)).count() == 0


# ---- classifiers -------------------------------------------------------------------------------------------------


def corpus(spark, n=700):
    """Labelled texts: junk is symbols or repeats; toxic ones hold an insult, sometimes spelled with gaps."""
    rng = random.Random(8)
    syllables = ["the", "ra", "non", "ti", "el", "mor", "as", "ver", "in", "ko", "lu", "pe"]
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randrange(1, 4)))
    insults = ["idiot", "stupid", "worthless", "scum"]
    rows, labels = [], []
    for i in range(n):
        words = [word() for _ in range(rng.randrange(15, 120))]
        quality, toxic = int(rng.random() > 0.3), int(rng.random() < 0.4)
        if not quality:
            words = [w + "***" for w in words] if rng.random() < 0.5 else [w for w in words[:9] for _ in range(9)]
        if toxic:
            words[rng.randrange(len(words))] = rng.choice(insults)
        rows.append((i, " ".join(words), "en", "a", 0))
        labels.append((i, quality, toxic))
    return spark.createDataFrame(rows, DOCS), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), {i: (q, t) for i, q, t in labels}


def test_classifiers_on_held_out_rows(spark, edge, empty):
    df, labels, truth = corpus(spark)
    for run, col in ((quality_model.quality, 0), (toxicity.toxicity, 1)):
        rows = run(df, labels).collect()
        assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
        held = [r for r in rows if r.held_out]
        assert len(held) > 100 and np.mean([r.predicted == truth[r.doc_id][col] for r in held]) > 0.95
        # Labels of held-out rows change nothing.
        flipped = labels.withColumns({c: F.when(labelled.held_out(F.col("doc_id")), 1 - F.col(c)).otherwise(F.col(c)) for c in ("quality", "toxic")})
        again = {r.doc_id: r.score for r in run(df, flipped).collect()}
        assert again == pytest.approx({r.doc_id: r.score for r in rows})
        out = run(edge, labels).collect()
        assert len(out) == len(EDGE) and all(0 <= r.score <= 1 for r in out) and run(empty, labels).count() == 0
        none = run(df.limit(5), labels.limit(0)).collect()
        assert len(none) == 5 and all(0 <= r.score <= 1 for r in none)


def test_toxicity_tolerates_gaps(spark):
    df, labels, truth = corpus(spark)
    texts = [r.text for r in df.orderBy("doc_id").collect()]
    model = toxicity.train(texts, [truth[i][1] for i in range(len(texts))])
    score = lambda *t: toxicity.score_with(model, list(t), {})
    assert all(s >= 0.7 for s in score("an idiot here", "i d i o t", "s.t.u.p.i.d thing", "Worthless!!"))
    assert all(s < 0.5 for s in score("the raven in the tower", "", "a b c d", unicodedata.normalize("NFD", "élan vital")))
    # Letters of every alphabet are read: a word that only toxic texts hold is learned whatever its script.
    other = ["\u0438\u0434\u0438\u043e\u0442", "\u767d\u75f4\u7b28\u86cb"]
    both = [re.sub("idiot|stupid|worthless|scum", lambda m: other[len(m[0]) % 2], t) for t in texts]
    model2 = toxicity.train(both, [truth[i][1] for i in range(len(texts))])
    assert all(s >= 0.7 for s in toxicity.score_with(model2, [f"the ra {other[0]} el", f"ko {other[1]}"], {})) and toxicity.score_with(model2, ["the ra \u0434\u043e\u043c el"], {})[0] < 0.5
    exact, near, far = toxicity.decisions(model, [b"stupid", b"stuxpid", b"verkonra"])
    assert exact > near > far


# ---- registry ----------------------------------------------------------------------------------------------------


def test_every_operator_has_its_query():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.queries()) == list(range(1, 11))
