"""Rows that share an id, tiles against brute force, the word scanner, the edit check and the pipeline's stages."""

import random
import re
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from edge_credit.llm import jaccard, linedup, quality_rules, tiles, wordscan
from tests.llm.test_operators import distance, shingles, union_find

LONG = " ".join(f"w{i}" for i in range(60))


def test_lines_of_rows_that_share_an_id(spark):
    rows = [(1, "a shared line of text\nbeta"), (2, "gamma\na shared line of text"), (2, "delta only here\nepsilon only here"), (None, "a shared line of text"), (None, "zeta\nunique too")]
    documents = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(r.text for r in linedup.drop_repeated_lines(documents).collect())
    assert got == sorted(["beta", "gamma", "delta only here\nepsilon only here", "a shared line of text", "zeta\nunique too"])


def test_ids_need_not_be_numbers(spark):
    documents = spark.createDataFrame([("x", LONG), ("y", LONG + " more"), ("z", "alone")], "doc_id string, text string")
    assert {r.doc_id: r.component_id for r in jaccard.jaccard_components(documents).collect()} == {"x": "x", "y": "x", "z": "z"}
    assert {r.doc_id: r.text for r in linedup.drop_repeated_lines(documents).collect()} == {"x": LONG, "y": "", "z": "alone"}


def test_jaccard_links_of_rows_that_share_an_id(spark):
    other = " ".join(f"u{i}" for i in range(60))
    rows = [(5, LONG), (7, LONG + " x"), (7, other), (8, other + " x"), (None, "one of its own"), (None, "another of its own"), (9, None)]
    got = jaccard.jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.component_id) for r in got if r.doc_id is not None) == [(5, 5), (7, 5), (7, 7), (8, 7), (9, 9)]
    assert [r.component_id for r in got if r.doc_id is None] == [None, None]
    kept = jaccard.keep_one(spark.createDataFrame([*rows, (5, LONG)], "doc_id long, text string")).collect()
    assert sorted(r.text or "" for r in kept) == sorted([LONG, other, "one of its own", "another of its own", ""])


@pytest.mark.parametrize("most", [2048, 16])
def test_tiles_against_brute_force(spark, monkeypatch, most):
    """Numbers that share a tile link if they differ by 3 at most; small parts make tiles and bundles large."""
    monkeypatch.setattr(tiles, "MOST", most)
    rng = random.Random(3)
    rows = sorted({(rng.randrange(12), rng.randrange(4000)) for _ in range(900)})
    limit = 40

    def fits(x, a, b):
        return np.abs(x["value"][a] - x["value"][b]) <= limit

    def verify(pairs):
        return pairs.where("abs(a - b) <= 3")

    traits = spark.createDataFrame([(i, i) for i in {r[1] for r in rows}], "id long, value long")
    groups = tiles.linked_groups(spark.createDataFrame(rows, "tile long, id long"), traits, fits, verify, lambda ids: ids.selectExpr("id", "id as payload"), lambda own: lambda i, j: np.array([abs(own[i] - own[k]) <= 3 for k in j]), lambda a, b: abs(a - b) <= 3)
    by_tile = {}
    for t, i in rows:
        by_tile.setdefault(t, []).append(i)
    links = [(a, b) for own in by_tile.values() for a in own for b in own if a < b <= a + 3]
    want = union_find({i for p in links for i in p}, links)
    got = {r.node: r.root for r in groups.collect()}
    parts = lambda m: {frozenset(k for k in m if m[k] == v) for v in m.values()}
    assert all(any(p <= q for q in parts(got)) for p in parts(want))  # a bundle may link members that share no tile
    whole = [(a, b) for a in traits.toPandas()["id"] for b in range(a + 1, a + 4) if b in {r[1] for r in rows}]
    wide = union_find({i for p in whole for i in p}, whole)
    assert all(any(p <= q for q in parts(wide)) for p in parts(got))


def test_words_and_hashes():
    texts = ["", None, "one  two\tthree", "x" * 1000 + " y", "\x01\x02 a", "ends here", "begins", "\u00e9t\u00e9 \u00a0 nbsp", "one two three"]
    seen, at = [], 0
    for _, data, offsets in wordscan.parts_of(pa.array(texts)):
        first, last = wordscan.word_spans(wordscan.WORD_BYTES[data], offsets)
        hashes = wordscan.span_hashes(data, first, last)
        seen += [(bytes(data[i:j]), int(h)) for i, j, h in zip(first, last, hashes, strict=True)]
    want = [w.encode() for t in texts for w in re.findall(r"[^\x20\x09-\x0D]+", t or "")]
    assert [w for w, _ in seen] == want
    assert len(dict(seen)) == len({h for _, h in seen}) == len(set(want)) and at == 0


def test_edit_check():
    rng = random.Random(1)
    for _ in range(1500):
        letters = "ab c" if rng.random() < 0.5 else "abcdefgh ij"
        x = "".join(rng.choice(letters) for _ in range(rng.randrange(60)))
        y = list(x)
        for _ in range(rng.randrange(max(1, len(x) // 3) + 1)):
            at = rng.randrange(len(y) + 1)
            y[at : at + rng.randrange(2)] = rng.choice([[], [rng.choice(letters)]])
        y = "".join(y)
        assert linedup.within_fifth(x, y) == (distance(x, y) <= max(len(x), len(y)) // 5)


def test_stages_against_brute_force(spark, sf_dir):
    """Rules, then near duplicates by all pairs on what the line stage kept, then no row lost and secrets gone."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    kept = corpus_pipeline.quality_stage(spark, docs, sf_dir)
    judged = {r.doc_id for r in quality_rules.judge(docs, "doc_id").where("kept").collect()}
    assert {r.doc_id for r in kept.select("doc_id").collect()} == judged
    lined = corpus_pipeline.line_stage(spark, kept, sf_dir).cache()
    gone = {(r.doc_id, r.line) for r in linedup.repeated_lines(kept).collect()}
    source = {r.doc_id: r.text for r in kept.collect()}
    texts = {d: "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in gone) for d, t in source.items()}
    texts = {d: t for d, t in texts.items() if t == source[d] or t.split()}
    assert {r.doc_id: r.text for r in lined.collect()} == texts
    sets = {d: shingles(t, 5) for d, t in texts.items()}
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b] and Fraction(len(sets[a] & sets[b]), len(sets[a] | sets[b])) >= Fraction(4, 5)]
    root = union_find(sets, links)
    near = corpus_pipeline.near_stage(spark, lined, sf_dir).cache()
    assert {r.doc_id for r in near.collect()} == {d for d in sets if root[d] == d}
    safe = corpus_pipeline.secret_stage(spark, near, sf_dir)
    assert safe.columns == docs.columns and safe.count() == near.count()
    packed = {r.doc_id for r in corpus_pipeline.packing_stage(spark, safe, sf_dir).select("doc_id").distinct().collect()}
    assert packed == {r.doc_id for r in near.collect()}
