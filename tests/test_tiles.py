"""Tiles against all pairs; what is written does not grow with the square of the documents."""

import itertools
import random

import pytest

from neardup.operators import similarity as S, tiles as T


def some_sets(n: int = 90) -> list[frozenset]:
    rng = random.Random(11)
    sets = [frozenset(rng.sample(range(40), rng.randint(1, 9))) for _ in range(n)]
    return sets + sets[:9]


@pytest.mark.parametrize("rows", [5, 2048])
def test_resemblance_equals_all_pairs(spark, monkeypatch, rows):
    monkeypatch.setattr(T, "ROWS", rows)
    sets = some_sets()
    sh = spark.createDataFrame([(3 * i, x) for i, s in enumerate(sets) for x in s], "id long, sh long")
    got = [(r.id_a, r.id_b, round(r.score, 9)) for r in S.resemblance_brute(sh).collect()]
    want = [(3 * i, 3 * j, round(len(a & b) / len(a | b), 9)) for (i, a), (j, b) in itertools.combinations(enumerate(sets), 2) if a & b]
    assert sorted(got) == sorted(want)


def test_only_tiles_are_written(spark, monkeypatch):
    kinds = []
    monkeypatch.setattr(T, "persist_table", lambda df, kind, f=T.persist_table, **o: kinds.append(kind) or f(df, kind, **o))
    sh = spark.createDataFrame([(i, x) for i, s in enumerate(some_sets()) for x in s], "id long, sh long")
    w = sh.selectExpr("id", "concat('t', sh) as term", "1.0 + sh as w")
    for made in (S.resemblance_brute(sh), S.cosine(w, 0.3)):
        assert "CartesianProduct" in (plan := made._jdf.queryExecution().executedPlan().toString()) or "BroadcastNestedLoopJoin" in plan
        assert "SortMergeJoin" not in plan and "hashpartitioning" not in plan
    assert kinds == ["tiles", "tiles"]


@pytest.mark.parametrize("common", [0, 3, 256])
def test_cosine_equals_all_pairs(spark, monkeypatch, common):
    monkeypatch.setattr(T, "ROWS", 20)
    monkeypatch.setattr(T, "COMMON", common)
    rng = random.Random(12)
    docs = [{f"t{min(25, int(rng.expovariate(0.15)))}": rng.random() for _ in range(8)} for _ in range(60)]
    w = spark.createDataFrame([(i, t, x) for i, d in enumerate(docs) for t, x in d.items()] + [(0, "none", 0.0)], "id long, term string, w double")
    cos = lambda a, b: sum(a[t] * b[t] for t in a.keys() & b.keys()) / (sum(x * x for x in a.values()) * sum(x * x for x in b.values())) ** 0.5
    want = {(i, j): cos(a, b) for (i, a), (j, b) in itertools.combinations(enumerate(docs), 2)}
    for t in (0.3, 0.7):
        got = {(r.id_a, r.id_b): r.score for r in S.cosine(w, t).collect()}
        assert got.keys() == {p for p, x in want.items() if x >= t} and all(abs(got[p] - want[p]) < 1e-9 for p in got)


def test_cosine_of_terms(spark, monkeypatch):
    """As from weights in rows; terms of one document count in lengths, rows of one id are one document, a term of all weighs nothing."""
    monkeypatch.setattr(T, "ROWS", 7)
    monkeypatch.setattr(T, "SPREAD", 9)
    rng = random.Random(13)
    rows = [(i, ["all", f"only{i}"] + [f"t{min(25, int(rng.expovariate(0.15)))}" for _ in range(rng.randint(0, 20))]) for i in range(40)] + [(3, ["t1", "t2", "all"])]
    docs = spark.createDataFrame(rows, "id long, tokens array<string>")
    for idf in ("plain", "smooth"):
        want = {(r.id_a, r.id_b): r.score for r in S.cosine(S.tfidf(docs, idf)).collect() if r.score >= 0.3}
        got = {(r.id_a, r.id_b): r.score for r in T.cosine_terms(docs, 0.3, idf).collect()}
        assert got.keys() == want.keys() and len(got) > 10 and all(abs(got[p] - want[p]) < 1e-9 for p in got)


def test_the_query_makes_no_row_of_a_term(spark, sf, monkeypatch):
    from neardup.plans.methods import QUERIES

    monkeypatch.setattr(S, "tfidf", lambda *a: pytest.fail("weights in rows"))
    assert QUERIES["m_cosine"](spark, sf).count() > 0


def test_cosine_pairs_are_not_shuffled(spark, sf):
    from neardup.plans.experiments import QUERIES

    plan = QUERIES["w_cosine_vs_resemblance"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan and ("CartesianProduct" in plan or "BroadcastNestedLoopJoin" in plan)


def test_collapsed_pairs_are_not_shuffled(spark, sf, monkeypatch):
    """Pairs of the first of each class come from tiles and meet a small table of members."""
    from neardup.plans.methods import QUERIES

    monkeypatch.setattr(S, "resemblance", lambda *a: pytest.fail("pairs through shuffled postings"))
    plan = QUERIES["m_collapse_expand"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("strategy=broadcast") >= 2
