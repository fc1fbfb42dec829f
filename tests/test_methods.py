"""Worked examples and invariants of shingles, scores, clusters and measures."""

import math

import pytest
from pyspark.sql import functions as F

from neardup.operators import blocks as B
from neardup.operators import cluster as C
from neardup.operators import evaluate as E
from neardup.operators import shingle as K
from neardup.operators import similarity as S


def words(spark, *texts):
    return spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)], "id long, tokens array<string>")


def scores(df):
    return {(r.id_a, r.id_b): r.score for r in df.collect()}


def test_worked_pair(spark):
    sh = K.shingles(words(spark, "a b c d", "a b c e", "z"), 2)
    assert scores(S.resemblance(sh)) == {(0, 1): 0.5}
    assert scores(S.resemblance_brute(sh)) == {(0, 1): 0.5}


def test_short_documents(spark):
    d = words(spark, "a", "", "a b")
    assert K.shingles(d, 2).count() == 1
    assert K.shingles(d, 2, short_doc="whole").count() == 2


def test_join_equals_filter(spark):
    d = words(spark, "a b c d e f", "a b c d e g", "x y z a b c", "a b c d e f", "q r s t u v", "a b x y z q")
    sh = K.shingles(d, 2).cache()
    full = scores(S.resemblance(sh))
    for t in (0.2, 0.4, 0.6, 1.0):
        assert scores(S.resemblance_join(sh, t)) == {p: s for p, s in full.items() if s >= t}


def test_identities(spark):
    sh = K.shingles(words(spark, "a b c d", "a b c e"), 2).cache()
    assert K.sketch(sh, 1).count() == sh.count() == K.freq_filter(sh, 0.0).count()
    assert K.df_cap(sh, 3).count() == sh.count() and K.df_cap(sh, 2).count() == 2


def test_character_shingles(spark):
    got = K.shingles(words(spark, "ab cd"), 3, unit="char", kind=None)
    assert sorted(r.sh for r in got.collect()) == ["abc", "bcd"]


def test_closure(spark):
    pairs = spark.createDataFrame([(1, 2), (2, 3), (5, 6)], "id_a long, id_b long")
    ids = spark.createDataFrame([(i,) for i in range(1, 7)], "id long")
    assert {r.id: r.cluster_id for r in C.closure(pairs, ids).collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 5, 6: 5}


def test_long_path_closes(spark):
    n = 40
    pairs = spark.createDataFrame([(i, i + 1) for i in range(n)], "id_a long, id_b long")
    got = C.closure(pairs, spark.range(n + 1))
    assert {r.cluster_id for r in got.collect()} == {0}


def test_b_cubed(spark):
    out = spark.createDataFrame([(1, 1), (2, 1), (3, 1), (4, 4)], "id long, cluster_id long")
    truth = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3)], "id long, cluster_id long")
    r = E.b_cubed(out, truth).first()
    assert math.isclose(r.p, 2 / 3) and math.isclose(r.r, 3 / 4)


def test_auc_of_ties_and_empty(spark):
    scored = spark.createDataFrame([(0, 1, 0.5), (0, 2, 0.5), (1, 2, 0.5)], "id_a long, id_b long, score double")
    gold = spark.createDataFrame([(0, 1)], "id_a long, id_b long")
    n = spark.createDataFrame([(3,)], "n long")
    assert E.au_roc(E.score_histogram(scored, gold, n)).first().auc == 0.5
    assert E.au_roc(E.score_histogram(scored, gold.limit(0), n)).first().auc is None


@pytest.mark.parametrize("a, se", [(0.91076, 0.002837), (0.94275, 0.002333), (0.95883, 0.002004), (0.995, 0.000718), (0.99994, 0.0000789)])
def test_published_errors(spark, a, se):
    got = spark.range(1).select(E.se_of(F.lit(a), F.lit(4815.0), F.lit(1308195.0)).alias("se")).first().se
    assert abs(got - se) < 2e-6


def test_block_cut(spark):
    pages = spark.createDataFrame([(0, "", "<p>x <b>y</b><br>z</p><script>var a='</p>w';</script>"), (1, "", None)], "page_id long, url string, html string")
    got = [(r.page_id, list(r.tokens)) for r in B.blocks(pages).collect()]
    assert got == [(0, ["x", "y"]), (0, ["z"])]
    assert B.page_words(pages).count() == 2


def test_engines_agree(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    one = {(r.page_id, r.block_no): list(r.tokens) for r in B.blocks(pages).collect()}
    two = {(r.page_id, r.block_no): list(r.tokens) for r in B.blocks(pages, engine="arrow").collect()}
    assert one == two


def test_plan_of_the_join(spark, sf):
    from neardup.plans.methods import page_sh

    plan = S.resemblance(page_sh(spark, sf))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan


def test_flagship(spark, sf):
    from neardup.plans.registry import flagship

    assert flagship(spark, sf).count() > 0
