"""Counts over all pairs from tiles against pairs that are made; areas, work and judges without shuffled postings."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from neardup.operators import evaluate as E, gold as G, histogram as N, near_join as J, pair_tiles as P, shingle as K, similarity as S


@pytest.fixture(params=[(7, 60, 0, 50), (2048, 1 << 19, 512, 1 << 21)])
def tiles_of(request, monkeypatch):
    for name, x in zip(("ROWS", "VALUES", "COMMON", "SPREAD"), request.param):
        monkeypatch.setattr(P, name, x)


def texts(seed: int, n: int = 40) -> list[tuple[int, list[str]]]:
    rng = random.Random(seed)
    out = []
    for i in range(n):
        words = [rng.choice("abcdefgh") * rng.randint(1, 3) for _ in range(rng.randint(0, 30))]
        out += [(2 * i, words), (2 * i + 1, words if i % 3 == 0 else [w if rng.random() > 0.15 else rng.choice("xyz") for w in words])]
    return out + [(100 + k, out[4][1]) for k in range(3)]


def test_area_equals_all_comparisons(spark, tiles_of):
    """Articles and pages differ, so that gold pairs score low, high and 0."""
    rng = random.Random(3)
    articles = texts(1)
    words = [(i, w + [rng.choice("pqrstu") for _ in range(rng.choice([0, 0, 5, 40]))] if i != 5 else ["q"]) for i, w in articles]
    docs, content = (spark.createDataFrame(x, "id long, tokens array<string>") for x in (words, articles))
    near, members, _ = J.near_classes(content, 0.4)
    gold = {(r.id_a, r.id_b) for r in J.near_pairs(content, 0.4).collect()}
    sets = {i: {tuple(w[k : k + 2]) for k in range(len(w) - 1)} for i, w in words}
    score = {p: len(sets[p[0]] & sets[p[1]]) / max(1, len(sets[p[0]] | sets[p[1]])) for p in itertools.combinations(sorted(sets), 2)}
    pos, neg = [score[p] for p in gold], [x for p, x in score.items() if p not in gold]
    want = sum(1.0 if a > b else 0.5 if a == b else 0.0 for a in pos for b in neg) / len(pos) / len(neg)
    got = E.au_roc(P.area_histogram(docs, near, members)).first()
    assert (got.n_pos, got.n_neg) == (len(pos), len(neg)) and abs(got.auc - want) < 1e-12 and 0.5 < want < 1


def test_area_without_gold(spark):
    docs = spark.createDataFrame([(1, ["a", "b"]), (2, ["c", "d"]), (3, [])], "id long, tokens array<string>")
    got = E.au_roc(P.area_histogram(docs, *J.near_classes(docs, 0.4)[:2])).first()
    assert (got.auc, got.n_pos, got.n_neg) == (None, 0, 3)


def test_work_equals_pairs_made(spark, tiles_of):
    docs = spark.createDataFrame(texts(2), "id long, tokens array<string>")
    sh = K.shingles(docs).cache()
    want = {"sharing": S.resemblance(sh).count(), "prefix_candidates": S.prefix_candidates(sh, 0.4).count(), "accepted": S.resemblance(sh, 0.4).count()}
    assert {r.step: r.pairs for r in P.work_counts(docs, 0.4).collect()} == want and len(set(want.values())) == 3


def some_pages(spark):
    rng = random.Random(4)
    out = []
    for i, (_, w) in enumerate(texts(5) + [(0, ["one"]), (0, ["one"]), (0, [])]):
        out.append((i, f"https://x.com/en/{i}", f"<html><head><title>{rng.choice(['News of it', 'Other', ''])}</title></head><body><article><h1>H</h1><p>{' '.join(w)}</p></article></body></html>"))
    return spark.createDataFrame(out, "page_id long, url string, html string")


def test_judges_equal_all_pairs(spark, tiles_of):
    pages = some_pages(spark).cache()
    words = {r.id: r.tokens for r in G.gold_content(pages).collect()}
    title = {r.page_id: r.title for r in G.page_meta(pages).select("page_id", "title").collect()}
    first = {}
    for i in sorted(words):
        first.setdefault(tuple(words[i]), i)
    of_title: dict = {}
    for i in sorted(first.values()):
        of_title.setdefault(title[i], i)
    shingles = lambda w: {tuple(w[k : k + 2]) for k in range(len(w) - 1)}
    want = {}
    for a, b in itertools.combinations(sorted(words), 2):
        x, y = words[a], words[b]
        p, q = sorted((first[tuple(x)], first[tuple(y)]))
        both, every = shingles(x) & shingles(y), shingles(x) | shingles(y)
        asked = len(both) >= 0.05 * len(every) > 0 or title[p] and title[p] == title[q] and of_title[title[p]] == p
        if x and x == y:
            want[a, b] = "identical"
        elif asked and G.edit_similarity(x, y) >= 0.5:
            want[a, b] = "near"
    got = [((r.id_a, r.id_b), r.kind) for r in G.reference_standard(pages).collect()]
    assert dict(got) == want and len(got) == len(want) and len(set(want.values())) == 2
    gold = {(r.id_a, r.id_b) for r in G.gold_pairs(pages).collect()}
    r = G.judges(pages).first()
    assert (r.both, r.only_a, r.only_b) == (len(gold & want.keys()), len(want.keys() - gold), len(gold - want.keys()))


@pytest.mark.parametrize("name", ["m_au_roc", "m_work_report", "m_gold_near", "m_judges"])
def test_queries_shuffle_no_postings(spark, sf, monkeypatch, name):
    """Neither pairs of shingles nor a class for each block are shuffled, and no shingles are written as rows."""
    from neardup.plans import methods as M

    for where, what in ((S, "resemblance"), (S, "prefix_candidates"), (N, "pair_histogram"), (N, "pair_scores"), (M, "page_sh"), (G, "propagate") if name == "m_judges" else (G, "shingle_candidates")):
        monkeypatch.setattr(where, what, lambda *a, **b: pytest.fail("pairs or shingles in rows"))
    assert M.QUERIES[name](spark, sf).count() > 0


def test_candidates_of_shingles_are_found_in_tiles(spark, tiles_of, monkeypatch):
    """As by brute force, with copies under equal, different and empty titles; no shared shingle is a row."""
    monkeypatch.setattr(P, "BATCH", 5, raising=False)
    monkeypatch.setattr(S, "resemblance", lambda *a: pytest.fail("pairs of shingles are shuffled"))
    docs = [*texts(7), *[(200 + k, ["same", "words", "here"]) for k in range(9)], (300, ["one"]), (301, [])]
    title = lambda i: "" if i % 5 == 0 or 200 <= i < 204 else f"t{i % 4}"
    titles = spark.createDataFrame([(i, title(i)) for i, _ in docs], "id long, title string")
    sets = {i: {tuple(w[k : k + 2]) for k in range(len(w) - 1)} for i, w in docs}
    score = {p: len(sets[p[0]] & sets[p[1]]) / max(1, len(sets[p[0]] | sets[p[1]])) for p in itertools.combinations(sorted(sets), 2)}
    want = sorted(p for p, x in score.items() if x >= 0.05 and (title(p[0]) != title(p[1]) or title(p[0]) == ""))
    got = sorted(tuple(r) for r in G.untitled_candidates(spark.createDataFrame(docs, "id long, tokens array<string>"), titles).collect())
    assert got == want and len(want) > 100
