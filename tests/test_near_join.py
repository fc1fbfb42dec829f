"""All pairs above a resemblance against brute force."""

import random

import pytest
from pyspark.sql import functions as F

from neardup.operators import near_join as J, shingle as K, similarity as S


def texts(seed: int) -> list[tuple[int, list[str]]]:
    rng = random.Random(seed)
    out = []
    for i in range(60):
        words = [rng.choice("abcdefgh") * rng.randint(1, 3) for _ in range(rng.randint(0, 30))]
        out.append((2 * i, words))
        near = [w if rng.random() > 0.15 else rng.choice("xyz") for w in words]
        out.append((2 * i + 1, words if i % 3 == 0 else near))
    return out


@pytest.mark.parametrize("t,alpha", [(0.4, 2), (0.3, 4), (0.8, 1), (1.0, 2)])
def test_same_as_brute_force(spark, t, alpha):
    docs = spark.createDataFrame(texts(alpha), "id long, tokens array<string>")
    want = {(r.id_a, r.id_b): round(r.score, 9) for r in S.resemblance_brute(K.shingles(docs, alpha)).filter(F.col("score") >= t).collect()}
    got = {(r.id_a, r.id_b): round(r.score, 9) for r in J.near_pairs(docs, t, alpha).collect()}
    assert got == want and len(want) > 10


def test_no_shingles_are_stored(spark, tmp_path, monkeypatch):
    """What is written is texts, ids and pairs."""
    kinds = []
    monkeypatch.setattr(J, "persist_table", lambda df, kind, f=J.persist_table, **o: kinds.append((kind, df.columns)) or f(df, kind, **o))
    docs = spark.createDataFrame(texts(5), "id long, tokens array<string>")
    J.near_pairs(docs, 0.4).count()
    assert dict(kinds) == {"texts": ["id", "t", "d"], "members": ["id", "rep"], "candidates": ["id_a", "id_b"], "near": ["id_a", "id_b", "score"]}


def test_heads_of_one_document_do_not_meet():
    import numpy as np

    a, b = J.head_pairs(np.array([7, 7, 7, 9], np.uint32), np.array([3, 1, 1, 2]), np.array([2, 2, 2, 2]), np.array([1, 1, 1, 1]), 0.4)
    assert list(zip(a, b)) == [(1, 3)]


def test_parities_lose_no_pair():
    import pyarrow as pa

    rows = [" ".join(w) for _, w in texts(9)] + [" ".join(str(k * k % 9001) for k in range(n)) for n in (1100, 1150, 2500)] + [" ".join(f"q{k}" for k in range(2400))]
    row, h = J.shingle_sets(pa.array(rows), 2)
    sets = [set(h[row == i].tolist()) for i in range(len(rows))]
    bits = J.parities(row, h, len(rows))
    for i in range(len(rows)):
        for j in range(i):
            assert J.apart(bits[i], bits[j]) <= len(sets[i] ^ sets[j])
    assert J.apart(bits[-1], bits[-2]) > 0.6 * len(sets[-1] ^ sets[-2])  # long sets are told apart


def test_diff_of_copies_and_of_others(spark):
    docs = spark.createDataFrame([(5, "a b c d e f".split()), (1, "a b c d e g".split()), (3, "a b c d e f".split()), (4, "x y z".split())], "id long, tokens array<string>")
    got = {(r.id_a, r.id_b): (r.only_a, r.only_b, r.both) for r in J.near_diff(docs, 0.4).collect()}
    assert got == {(1, 3): (["g"], ["f"], 5), (1, 5): (["g"], ["f"], 5), (3, 5): ([], [], 6)}


def test_counts_by_kind_equal_pairs(spark, monkeypatch):
    """Pairs counted by the kind of their smaller id, without members' pairs."""
    rows = texts(7) + [(200 + k, w) for k, w in enumerate([texts(7)[4][1]] * 5 + [texts(7)[5][1]] * 4)]
    docs = spark.createDataFrame(rows, "id long, tokens array<string>")
    kinds = docs.select("id", F.when(F.col("id") % 3 > 0, (F.col("id") % 3).cast("string")).alias("kind"))
    want = {r["kind"]: r["n"] for r in J.near_pairs(docs, 0.4).join(kinds.withColumnRenamed("id", "id_a"), "id_a").groupBy("kind").agg(F.count(F.lit(1)).alias("n")).collect()}
    monkeypatch.setattr(J, "expand_pairs", lambda *a: pytest.fail("pairs of members are made"))
    got = {r["kind"]: r["pairs"] for r in J.pairs_by(docs, kinds, "kind", 0.4).collect()}
    assert got == want and len(got) == 3


def test_links_folds_and_longest_without_pairs_of_members(spark, monkeypatch):
    from neardup.operators import cluster as C, gold as G

    rows = texts(7) + [(200 + k, w) for k, w in enumerate([texts(7)[4][1]] * 5 + [texts(7)[5][1]] * 4)]
    docs = spark.createDataFrame(rows, "id long, tokens array<string>").cache()
    folded, ids = docs.select("id", (F.xxhash64("id") % 4 + 4).cast("int").alias("x")).select("id", (F.col("x") % 4).alias("fold")), docs.select("id")
    pairs = J.near_pairs(docs, 0.4).cache()
    want = {(k, r.id) for k in range(4) for r in G.purge_training(folded, pairs, k).collect()}
    clusters = C.closure(pairs, ids).cache()
    classes = {(r.id, r.cluster_id) for r in clusters.collect()}
    kept = {r.id for r in C.keep_one(docs, clusters, "longest").collect()}
    monkeypatch.setattr(J, "expand_pairs", lambda *a: pytest.fail("pairs of members are made"))
    near, members, _ = J.near_classes(docs, 0.4)
    assert {(r.test, r.id) for r in G.purge_by_class(folded, near, members).collect()} == want and len(want) < 3 * len(rows)
    assert {(r.id, r.cluster_id) for r in C.closure(J.near_links(docs, 0.4), ids).collect()} == classes
    assert {r.id for r in C.longest(docs.select("id", F.size("tokens").alias("n")), clusters).collect()} == kept
