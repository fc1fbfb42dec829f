"""Counts of pairs by score against all pairs, areas over bins, cutoffs in a grid, word edits, similar titles, vectors."""

import itertools
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from neardup.operators import cluster as C
from neardup.operators import evaluate as E
from neardup.operators import gold as G
from neardup.operators import histogram as N
from neardup.operators import shingle as K
from neardup.operators import similarity as S


def some_sets(n=60, seed=1):
    rng = random.Random(seed)
    sets = [frozenset(rng.sample(range(30), rng.randint(1, 9))) for _ in range(n)]
    return sets + sets[:7] + sets[:3]


@pytest.mark.parametrize("block", [4, 2048])
def test_histogram_equals_pairs(spark, block):
    sets = some_sets()
    rows = [(p, i, x) for p in (0, 1) for i, s in enumerate(sets[p:]) for x in s]
    got = {(r.param, round(r.score, 9)): r.pairs for r in N.pair_histogram(spark.createDataFrame(rows, "param int, id long, sh long"), block=block).collect()}
    want = Counter((p, round(len(a & b) / len(a | b), 9)) for p in (0, 1) for a, b in itertools.combinations(sets[p:], 2) if a & b)
    assert got == want


def test_areas_equal_all_comparisons(spark):
    rng = random.Random(2)
    rows = [(k, round(rng.random(), 3), rng.randint(0, 3), rng.randint(0, 3)) for k in "ab" for _ in range(200)]
    merged = Counter()
    for k, s, p, q in rows:
        merged[k, s, "p"] += p
        merged[k, s, "q"] += q
    hist = [(k, s, merged[k, s, "p"], merged[k, s, "q"]) for k, s in {(k, s) for k, s, *_ in rows}]
    got = {r.param: r.auc for r in E.au_roc_by(spark.createDataFrame(hist, "param string, score double, pos long, neg long")).collect()}
    for k in "ab":
        own = [(s, p, q) for n, s, p, q in hist if n == k]
        area = sum(p * q * (1.0 if a > b else 0.5 if a == b else 0.0) for a, p, _ in own for b, _, q in own)
        assert abs(got[k] - area / (sum(p for _, p, _ in own) * sum(q for *_, q in own))) < 1e-12


def test_grid_equals_single_cutoffs(spark):
    rng = random.Random(3)
    rows = [(p, i, min(40, int(rng.expovariate(0.1)))) for p in (0, 1) for i in range(40) for _ in range(20)]
    sh = spark.createDataFrame(sorted(set(rows)), "param int, id long, sh long").cache()
    grid = K.freq_filter_grid(sh, [0.0, 10.0, 30.0], min_df=3).collect()
    for p, pct in itertools.product((0, 1), (0.0, 10.0, 30.0)):
        want = {(r.id, r.sh) for r in K.freq_filter(sh.filter(F.col("param") == p).select("id", "sh"), pct, min_df=3).collect()}
        assert {(r.id, r.sh) for r in grid if r.param == p and r.percent == pct} == want


def test_word_edits():
    def table(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], last if x == y else 1 + min(last, row[j], row[j - 1])
        return row[-1]

    rng = random.Random(4)
    for _ in range(500):
        a, b = (rng.choices("abcd", k=rng.randint(0, 80)) for _ in "ab")
        assert G.word_edits(a, b) == table(a, b)
    assert G.edit_similarity([], ["a"]) == 0.0 and G.edit_similarity(["a"], ["a"]) == 1.0


def test_near_judge_finds_what_lengths_allow(spark):
    docs = spark.createDataFrame([(1, list("abcdefghij")), (2, list("abc")), (3, list("abcdefghix"))], "id long, tokens array<string>")
    pairs = spark.createDataFrame([(1, 2), (1, 3)], "id_a long, id_b long")
    assert {(r.id_a, r.id_b) for r in G.judge_near(pairs, docs, 0.25).collect()} == {(1, 2), (1, 3)}
    assert {(r.id_a, r.id_b) for r in G.judge_near(pairs, docs, 0.5).collect()} == {(1, 3)}


def test_similar_titles_equal_all_pairs(spark):
    rng = random.Random(5)
    titles = []
    for n in (2, 5, 9, 14, 18, 25, 40):
        for _ in range(4):
            base = [rng.choice("abcde ") for _ in range(n)]
            titles.append("".join(base))
            for edits in (1, 3, 5, 6):
                t = list(base)
                for _ in range(edits):
                    at = rng.randrange(len(t) + 1)
                    t[at : at + rng.randint(0, 1)] = rng.choice(["", "z", "y"])
                titles.append("".join(t))
    d = spark.createDataFrame(list(enumerate(titles)), "id long, title string")
    distinct = sorted({" ".join(t.split()) for t in titles} - {""})
    want = {(a, b): n for a, b in itertools.combinations(distinct, 2) if (n := G.word_edits(list(a), list(b))) <= 5}
    assert {(r.title_a, r.title_b): r.edits for r in G.similar_titles(d).collect()} == want


def test_open_classes_raise(spark):
    pairs = spark.createDataFrame([(i, i + 1) for i in range(200)], "id_a long, id_b long")
    with pytest.raises(RuntimeError):
        C.closure(pairs, spark.range(201), max_rounds=1)


def test_cosine_prefixes_lose_nothing(spark):
    rng = random.Random(6)
    rows = [(i, f"t{min(25, int(rng.expovariate(0.15)))}", rng.random()) for i in range(50) for _ in range(8)]
    w = spark.createDataFrame(list({(i, t): (i, t, x) for i, t, x in rows}.values()), "id long, term string, w double").cache()
    full = {(r.id_a, r.id_b): r.score for r in S.cosine(w).collect()}
    for t in (0.3, 0.7):
        got = {(r.id_a, r.id_b): r.score for r in S.cosine(w, t).collect()}
        assert got.keys() == {p for p, s in full.items() if s >= t}


def test_a_large_class_stays_linear(spark):
    d = spark.range(100_000).select("id", F.lit("same title").alias("title"))
    r = G.title_classes(d).agg(F.count(F.lit(1)).alias("n"), F.min("links").alias("a"), F.max("class_id").alias("b")).first()
    assert tuple(r) == (100_000, 99_999, 0)
