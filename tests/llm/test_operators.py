"""Every corpus operator against a brute-force version, an exact round trip or held-out accuracy."""

import hashlib
import itertools
import random
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pyspark.sql.functions as F
import pytest

from edge_credit.llm import codec, components, entry, forest, jaccard, linedup, packing, quality_rules, secrets, support, toxicity, urlfilter

WORD = "[^\x20\x09-\x0d]+"
ODD_TEXTS = [None, "", " ", "\n\n", "one", "a b c", "x " * 3000, "é" * 500, "password = hunter22\npassword = hunter22", "AKIA" + "A" * 30, "a\x00b   c", "日本語 テスト。" * 40]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, None if i % 3 == 0 else "en", "s" if i % 2 else None, 1, "clash") for i, t in enumerate(ODD_TEXTS)]
    rows += [(None, "no id at all", "en", "s", 1, "x"), (3, "\n\n", "en", "s", 1, "y"), (4, "one", "en", "s", 1, "clash")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, kept string").withColumn("score", F.lit("clash")).withColumn("spans", F.lit(1)).withColumn("removed", F.lit(2)).withColumn("id", F.lit(3))


@pytest.fixture(scope="module")
def documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


@pytest.fixture(scope="module")
def texts(documents):
    return {r.doc_id: r.text or "" for r in documents.select("doc_id", "text").collect()}


def library():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(entry.vocabulary())
    t.no_padding()
    t.no_truncation()
    return t


def test_codec_equals_library(texts):
    own, lib = codec.FragmentCodec(entry.vocabulary(), remember=64), library()
    rng = random.Random(3)
    parts = ["a", "b", " ", "  ", "\n", "\t", "é", ".", "'s", "12", "日", " ", "\x1c", "<|endoftext|>", "####", "Ab"]
    fuzz = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 15))) for _ in range(4000)]
    for text in [*fuzz, *list(texts.values())[:60], *[t for t in ODD_TEXTS if t is not None]]:
        ids = own.encode(text)
        want = lib.encode(text, add_special_tokens=False).ids
        assert np.frombuffer(ids, "<u4").tolist() == want
        assert own.decode(ids) == lib.decode(want, skip_special_tokens=False)


def test_forced_boundaries_are_never_inside_tokens():
    own = codec.FragmentCodec(entry.vocabulary())
    rng = random.Random(1)
    piece = bytes(rng.randrange(256) for _ in range(4000))
    parts = own.fragments(piece)
    assert b"".join(parts) == piece and len(parts) > 1
    assert [i for p in parts for i in own.merge(p)] == own.merge(piece)


def test_codec_query(spark, odd):
    rows = codec.encode_documents(odd, entry.vocabulary()).collect()
    assert len(rows) == odd.count()
    assert sorted(r.decoded for r in rows) == sorted(t or "" for t in [x.text for x in odd.collect()])
    assert codec.encode_documents(odd.limit(0), entry.vocabulary()).count() == 0


def least_cost(places, costs, window):
    best = {0: 0}
    for j in range(1, len(places)):
        options = []
        for i in range(j):
            n = places[j] - places[i]
            if n <= window:
                options.append(best[i] + (0 if n & (n - 1) == 0 else window - n))
        best[j] = min(options) + costs[j]
    return best[len(places) - 1]


def test_packing_is_optimal():
    rng = random.Random(5)
    for _ in range(60):
        window = rng.choice([8, 16, 32])
        places = [0]
        while len(places) < 40:
            places.append(places[-1] + rng.randint(1, window))
        costs = [0, *[rng.choice([0, 2, 9]) for _ in places[1:]]]
        cuts = packing.best_cuts(np.array(places), np.array(costs), window)
        cost, last = 0, 0
        for c in cuts:
            n = c - last
            assert n <= window
            cost += (0 if n & (n - 1) == 0 else window - n) + costs[places.index(c)]
            last = c
        assert last == places[-1] and cost == least_cost(places, costs, window)


def check_packing(rows, expected):
    lib = library()
    sequences = {}
    for r in rows:
        sequences.setdefault(r.sequence_id, []).append(r)
    used = padded = 0
    for group in sequences.values():
        at = 0
        for r in sorted(group, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
        used += at
        padded += 0 if at & (at - 1) == 0 else 2048 - at
    by = {}
    for r in rows:
        by.setdefault(r.doc_id, []).append(r)
    for key, text in expected.items():
        ids = lib.encode(text or "", add_special_tokens=False).ids + [1]
        got = np.concatenate([np.frombuffer(r.ids, "<u4") for r in sorted(by[key], key=lambda r: r.start)])
        assert got.tolist() == ids and all(r.doc_tokens == len(ids) for r in by[key])
    assert used == sum(len(p) for p in [np.frombuffer(r.ids, "<u4") for r in rows])
    return padded / max(1, used + padded)


def test_packing_query(documents, texts, odd):
    share = check_packing(packing.pack_documents(documents, entry.vocabulary()).collect(), texts)
    assert share < 0.02
    rows = packing.pack_documents(odd, entry.vocabulary(), segment_tokens=500).collect()
    assert {r.doc_id for r in rows} == {r.doc_id for r in odd.collect()}
    assert packing.pack_documents(odd.limit(0), entry.vocabulary()).count() == 0


def test_marginals_equal_enumeration():
    rng = np.random.default_rng(2)
    moves, start = rng.normal(size=(2, 2)), 0.3
    lengths = np.array([1, 4, 6, 3])
    emission = rng.normal(size=lengths.sum())
    got, at = toxicity.marginals(emission, lengths, moves, start), 0
    for n in lengths:
        total, ones = 0.0, np.zeros(n)
        for states in itertools.product((0, 1), repeat=int(n)):
            score = start * states[0] + sum(emission[at + i] * s for i, s in enumerate(states)) + sum(moves[a, b] for a, b in zip(states, states[1:], strict=False))
            total += np.exp(score)
            ones += np.exp(score) * np.array(states)
        assert np.allclose(got[at : at + n], ones / total)
        at += n


def accuracy(spark, query, label, sf="/root/testdata/sf0.01"):
    rows = query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").select("predicted", label).collect()
    return sum(r[0] == r[1] for r in rows) / len(rows), len(rows)


def test_toxicity_held_out(spark):
    share, n = accuracy(spark, entry.op1_toxicity, "toxic")
    assert n > 30 and share > 0.9


def test_quality_held_out(spark):
    share, n = accuracy(spark, entry.op5_quality, "quality")
    assert n > 30 and share > 0.9


def test_models_on_odd_texts(spark, odd):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 1), (4, 1, None), (None, 1, 1), (99, 0, 1), (5, 0, 0), (5, 0, 0), (8, 1, 1)], "doc_id long, quality int, toxic int")
    from edge_credit.llm import quality_mil

    for ls in (labels, labels.limit(0)):
        rows = toxicity.score_documents(odd, toxicity.fit_field(odd, ls)).collect()
        assert len(rows) == odd.count() and all(0 <= r.score <= 1 for r in rows)
        rows = quality_mil.score_quality(odd, quality_mil.fit_quality(odd, ls)).collect()
        assert len(rows) == odd.count() and all(0 <= r.score <= 1 and abs(sum(r.attention) - 1) < 1e-6 for r in rows)


def test_toxic_spans():
    model = toxicity.ToxicField(weights={"scum": 12.0}, bias=-6.0)
    scorer = toxicity.FieldScorer(model)
    text = "You  are scum, scum\nfor ever."
    spans = scorer.spans(text, scorer.probabilities([text])[0])
    assert [text[s["start"] : s["end"]] for s in spans] == ["scum, scum"]


def test_url_rules(spark):
    urls = ["http://a.Example.org/es/1", "http://example.org/en/12?x=1", "http://x.org", "http://x.org/", "https://q.com/fr/1#t", "https://q.com/de/1", "https://q.net/de/", None, "no scheme", "http://example.orgx/es/", ""]
    rows = urlfilter.judge_urls(spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit(7))).orderBy("page_id").collect()
    assert [r.rule for r in rows] == ["example.org/es/", "example.org/en/1", None, "org/", "com/fr/", "com/de/", None, None, None, None, None]
    assert rows[0].host == "a.example.org" and rows[1].path == "/en/12" and rows[7].host == "" and rows[8].path == ""
    assert all(r.verdict in ("allow", "block") for r in rows)
    assert [r.verdict for r in rows[:2]] == ["block", "block"] and rows[4].verdict == "allow"
    assert urlfilter.judge_urls(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_url_trees_learn(spark):
    rows = [(i, f"http://h{i}.com/{'de' if i % 2 else 'fr'}/{'9' * (9 if i % 2 else 1)}") for i in range(200)]
    rows += [(1000, "http://q.net/xx/999999999"), (1001, "http://q.net/xx/9")]
    got = {r.page_id: r.verdict for r in urlfilter.judge_urls(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got[1000] == "block" and got[1001] == "allow"


def base_spans(text):
    found = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        if len(m[2]) >= 6:
            found.append((m.start(), 0, "assign", m.end()))
    found += [(m.start(), 1, "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    found += [(m.start(), 2, "hex", m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return ",".join(f"{k}:{s}:{e}" for s, _, k, e in sorted(found))


def test_secrets(spark, documents, texts, odd):
    rows = entry.op3_secret_scan(spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == len(texts)
    for r in rows:
        assert r.base_sha256 == hashlib.sha256(base_spans(texts[r.doc_id]).encode()).hexdigest()
    made = ["token=abc token: 'abcdef1'", "x😀secret = longenough; AKIA" + "B" * 16, "secret=token:abcdefgh", "0123456789abcdef0123456789 ghp_" + "Z" * 36, "", None, "API_KEY=" + "z" * 9]
    got = {r.path: r for r in secrets.find_secrets(spark.createDataFrame(list(enumerate(made)), "doc_id long, text string")).collect()}
    for i, t in enumerate(made):
        assert ",".join(f"{s.kind}:{s.start}:{s.end}" for s in got[i].spans if s.kind in ("assign", "access", "hex")) == base_spans(t or "")
    assert [s.kind for s in got[3].spans] == ["hex", "code_host"]
    assert secrets.find_secrets(odd).count() == odd.count()
    clean = {r.doc_id: r.text for r in secrets.redact(spark.createDataFrame(list(enumerate(made)), "doc_id long, text string")).collect()}
    assert clean[0] == "token=abc [REDACTED]'" and clean[5] is None and "😀[REDACTED]; [REDACTED]" in clean[1]
    assert secrets.redact(odd).columns == odd.columns and secrets.redact(odd).count() == odd.count()


def test_secret_ledger_scans_once(spark, tmp_path):
    one = spark.createDataFrame([(1, "password = hunter22"), (2, "nothing"), (3, "password = hunter22")], "doc_id long, text string")
    path = str(tmp_path / "ledger")
    first = secrets.scan_into_ledger(one, path).collect()
    assert {r.path: len(r.spans) for r in first} == {1: 1, 2: 0, 3: 1}
    assert spark.read.parquet(path).count() == 2
    two = one.unionByName(spark.createDataFrame([(4, "token = abcdefg1")], "doc_id long, text string"))
    assert {r.path: len(r.spans) for r in secrets.scan_into_ledger(two, path).collect()} == {1: 1, 2: 0, 3: 1, 4: 1}
    assert spark.read.parquet(path).count() == 3
    secrets.scan_into_ledger(two, path, version=2)
    assert spark.read.parquet(path).groupBy("rule_version").count().count() == 2


def repeated_words(words):
    windows = Counter(zip(words, words[1:], words[2:], strict=False))
    return len({k + d for k in range(len(words) - 2) if windows[tuple(words[k : k + 3])] > 1 for d in range(3)})


def test_quality_rules(spark, documents, odd, texts):
    rows = quality_rules.judge(documents, "doc_id").collect()
    assert len(rows) == len(texts)
    for r in rows:
        t = texts[r.doc_id]
        words = re.findall(WORD, t)
        lines = [x for x in t.split("\n") if re.search(WORD, x)]
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), repeated_words(words))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0])
        assert not (r.kept and r.base_failed)
    assert quality_rules.judge(odd, "doc_id").count() == odd.count()
    kept = quality_rules.keep_documents(odd)
    assert kept.columns == odd.columns and kept.count() >= 0
    assert quality_rules.keep_documents(odd.limit(0)).count() == 0


def test_forest_recall_and_order(spark, sf_dir):
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    got = forest.nearest(vectors, F.col("vec_id") % 20 == 0).collect()
    data = {r.vec_id: np.array(r.embedding, float) for r in vectors.collect()}
    ids = np.array(sorted(data))
    x = np.stack([data[i] for i in ids])
    hits = total = 0
    by = {}
    for r in got:
        by.setdefault(r.query_id, []).append(r)
        assert abs(r.score - data[r.query_id] @ data[r.vec_id]) < 1e-12
    for q, rows in by.items():
        rows.sort(key=lambda r: r["rank"])
        assert [r["rank"] for r in rows] == list(range(1, 21)) and all(r.vec_id != q for r in rows)
        assert [(-r.score, r.vec_id) for r in rows] == sorted((-r.score, r.vec_id) for r in rows)
        score = x @ data[q]
        score[ids == q] = -np.inf
        best = set(ids[np.lexsort((ids, -score))[:20]].tolist())
        hits += len(best & {r.vec_id for r in rows})
        total += 20
    assert hits / total >= 0.9


def test_forest_odd_vectors(spark):
    bad = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [-1.0, 0.0]), (8, [])]
    df = spark.createDataFrame(bad, "vec_id long, embedding array<float>")
    rows = forest.nearest(df, F.col("vec_id") % 20 == 0, block_rows=2, query_rows=1).orderBy("rank").collect()
    assert [(r.vec_id, r.score) for r in rows] == [(1, 1.0), (2, 1.0), (7, -1.0)]
    assert forest.nearest(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def union_find(nodes, links):
    root = {n: n for n in nodes}

    def top(n):
        while root[n] != n:
            n = root[n]
        return n

    for a, b in links:
        a, b = sorted((top(a), top(b)))
        root[b] = a
    return {n: top(n) for n in nodes}


@pytest.mark.parametrize("most", [200_000, 10])
def test_components(spark, monkeypatch, most):
    monkeypatch.setattr(support, "SMALL_KEYS", most)
    rng = random.Random(4)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 470)]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = union_find({x for p in links for x in p}, links)
    assert got == {n: want[n] for n in got} and {n for n in want if n not in got} == {a for a, b in links if a == b and sum(a in p for p in links) == 1}


def shingles(text, k):
    words = re.findall(WORD, re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) or frozenset([tuple(words)])


def brute_groups(texts, k, share):
    sets = {i: shingles(t, k) for i, t in texts.items()}
    links = [(a, b) for a, b in itertools.combinations(sorted(sets), 2) if sets[a] and sets[b] and (n := len(sets[a] & sets[b])) * share.denominator >= share.numerator * len(sets[a] | sets[b]) and n]
    return {i: len(s) for i, s in sets.items()}, union_find(sets, links)


def near_copies(texts):
    """The given texts and families of near copies, some linked only through others."""
    rng = random.Random(9)
    made = dict(texts)
    for f in range(6):
        words = [f"w{rng.randrange(500)}" for _ in range(80 + 40 * f)]
        for c in range(12):
            made[10_000 + 100 * f + c] = " ".join(words)
            words = list(words)
            words[rng.randrange(len(words))] = f"q{f}{c}"
    return made


def test_jaccard(spark, texts, odd):
    made = near_copies(texts) | {20_000: None, 20_001: "", 20_002: "One", 20_003: "one", 20_004: "a B c"}
    for k, share in ((4, Fraction(85, 100)), (5, Fraction(4, 5))):
        got = jaccard.jaccard_components(spark.createDataFrame(list(made.items()), "doc_id long, text string"), k, share).collect()
        sizes, roots = brute_groups(made, k, share)
        assert {r.doc_id: r.n_shingles for r in got} == sizes
        assert {r.doc_id: r.component_id for r in got} == roots
    assert jaccard.jaccard_components(odd).count() == odd.count()
    assert jaccard.jaccard_components(odd.limit(0)).count() == 0


def test_bit_bound_is_never_too_low():
    rng = np.random.default_rng(1)
    for _ in range(200):
        a, b = (np.unique(rng.integers(0, 400, rng.integers(1, 300)).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) for _ in range(2))
        for wide in (False, True):
            assert jaccard.overlap_bound(jaccard.bitmap(a, wide), jaccard.bitmap(b, wide), len(a), len(b)) >= len(np.intersect1d(a, b))


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(last + (x != y), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def test_line_dedup(spark, texts, odd):
    from tests.llm.test_line_groups import brute_by_edits, normal

    rng = random.Random(6)
    made = {k: t for k, t in sorted(texts.items()) if t and len(t) < 300}
    for f in range(4):
        words = [f"v{rng.randrange(900)}" for _ in range(60)]
        for c in range(8):
            made[30_000 + 10 * f + c] = " ".join(words) + f"\nown words {c} of {f} are few\n" + " ".join(words[:30])
            words = list(words)
            words[rng.randrange(60)] += "x"
    first, want = {}, brute_by_edits(made)[0]
    for key in sorted(made):
        for n, line in enumerate(made[key].split("\n")):
            form = normal(line) or " ".join(line.lower().split())
            if form and first.setdefault(form, (key, n)) != (key, n):
                want.add((key, n))
    documents = spark.createDataFrame(list(made.items()), "doc_id long, text string")
    assert {(r.doc_id, r.line) for r in linedup.repeated_lines(documents).collect()} == want
    for r in linedup.drop_repeated_lines(documents).collect():
        assert r.text == "\n".join(x for i, x in enumerate(made[r.doc_id].split("\n")) if (r.doc_id, i) not in want)
    out = linedup.drop_repeated_lines(odd)
    assert out.columns[:-1] == odd.columns and out.count() == odd.count()
    assert linedup.drop_repeated_lines(odd.limit(0)).count() == 0


def test_held_out_share(documents):
    from edge_credit.llm.support import held_out

    for r in documents.select("doc_id", held_out().alias("h")).limit(50).collect():
        assert r.h == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)
