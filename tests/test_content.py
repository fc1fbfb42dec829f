"""The content classifiers learn what separates blocks."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from neardup.operators import blocks as B
from neardup.operators import content as M
from neardup.operators import evaluate as E
from neardup.operators import gold as G


def test_chain_finds_articles(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    rows = B.labelled_blocks(pages).cache()
    got = M.ChainCrf(steps=20).fit(M.sequences(rows)).transform(M.sequences(rows))
    r = E.block_prf(got, rows).first()
    assert r.p > 0.9 and r.r > 0.9


def test_folds_keep_sources_and_gold_apart(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    folds = G.assign_folds(pages)
    assert folds.count() == folds.select("source").distinct().count()
    folded, gold = G.page_folds(pages, folds).cache(), G.gold_pairs(pages).cache()
    for k in range(4):
        train = {r.id for r in G.purge_training(folded, gold, k).collect()}
        test = {r.id for r in folded.filter(f"fold = {k}").collect()}
        assert not any((r.id_a in train and r.id_b in test) or (r.id_b in train and r.id_a in test) for r in gold.collect())


def marked_pages(spark, n: int):
    """Pages of two blocks: one of a word that no other page has, which is content, and a menu."""
    block = lambda k, word, y: (k, [word], 1, 0.0, 0.0, 0, 0.0, "p", "p", y)
    kind = "page_id long, blocks array<struct<block_no int, tokens array<string>, n_tokens int, anchor_share double, nonstop double, entities int, marks double, tag_before string, tag_after string, is_content boolean>>"
    return spark.createDataFrame([(i, [block(0, f"own{i}", True), block(1, "menu", False)]) for i in range(n)], kind)


def test_chains_learn_from_every_page(spark, monkeypatch):
    monkeypatch.setattr(M, "PART", 1000, raising=False)  # several parts, and several rows in a part
    model = M.ChainCrf(features="words", steps=2).fit(marked_pages(spark, 2600)).model
    weights = [model["weights"][zlib.crc32(f"w=own{i}".encode()) % M.TABLE, 1] for i in range(2600)]
    assert min(weights) > 0


def test_folds_fitted_in_step_equal_single_fits(spark, sf):
    seqs = spark.read.parquet(f"{sf}/pages.parquet").transform(B.labelled_blocks).transform(M.sequences).cache()
    use = seqs.select("page_id", F.when(F.col("page_id") % 3 == 0, 1).when(F.col("page_id") % 3 == 1, 3).otherwise(2).alias("use"))
    got = M.fit_chains(seqs, 2, use, steps=15)
    for k, model in enumerate(got):
        alone = M.ChainCrf(steps=15).fit(seqs.join(use.filter(F.col("use").bitwiseAND(1 << k) > 0), "page_id", "left_semi")).model
        for c in ("weights", "transition", "start", "end"):
            assert np.allclose(model[c], alone[c], atol=1e-6)
