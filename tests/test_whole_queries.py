"""Registered forms over the whole job."""

from neardup.operators import similarity as S
from neardup.plans.registry import QUERIES


def test_every_probe(spark):
    sh = spark.createDataFrame([(100, 1), (100, 2), (200, 2), (3, 2), (3, 4), (4, 5)], "id long, sh long")
    got = {(r.query_id, r.id): round(r.score, 6) for r in S.resemble_to_each(sh, sh.filter("id % 100 = 0")).collect()}
    assert got == {(100, 100): 1, (100, 200): 0.5, (100, 3): 0.333333, (200, 100): 0.5, (200, 200): 1, (200, 3): 0.5}


def test_long_texts_too(spark, sf):
    assert QUERIES["m_shingles_whole"](spark, sf).filter("n > 100").count() > 0
