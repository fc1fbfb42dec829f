"""Queries meet vectors with smaller ids as well."""

from neardup.operators import similarity as S


def test_queries_meet_all_vectors(spark):
    v = spark.createDataFrame([(1, [1.0, 0.0]), (2, [1.0, 1.0]), (3, [0.0, 1.0]), (4, [1.0, 0.0])], "id long, v array<float>")
    got = {(r.id_a, r.id_b): round(r.score, 6) for r in S.cosine_dense(v, v.filter("id = 2"), 0.2).collect()}
    assert got == {(2, 1): 0.707107, (2, 3): 0.707107, (2, 4): 0.707107}
