"""Accuracy of scored pairs, of clusters and of extracted content."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from neardup.operators.histogram import below


def f_measure(p: Column, r: Column) -> Column:
    return F.try_divide(2 * p * r, p + r)


def with_truth(scored: DataFrame, gold: DataFrame) -> DataFrame:
    """(id_a, id_b, score, is_dup): scored and gold pairs together; a pair without a score has 0."""
    g = gold.select("id_a", "id_b", F.lit(True).alias("is_dup"))
    return scored.join(g, ["id_a", "id_b"], "full").select("id_a", "id_b", F.coalesce("score", F.lit(0.0)).alias("score"), F.coalesce("is_dup", F.lit(False)).alias("is_dup"))


def pair_prf(scored: DataFrame, gold: DataFrame, t: float) -> DataFrame:
    """(accepted, correct, truth, p, r, f) at a threshold."""
    c = with_truth(scored, gold).agg(F.count_if(F.col("score") >= t).alias("accepted"), F.count_if((F.col("score") >= t) & F.col("is_dup")).alias("correct"), F.count_if("is_dup").alias("truth"))
    c = c.withColumn("p", F.try_divide("correct", "accepted")).withColumn("r", F.try_divide("correct", "truth"))
    return c.withColumn("f", f_measure(F.col("p"), F.col("r")))


def score_histogram(scored: DataFrame, gold: DataFrame, n_docs: DataFrame) -> DataFrame:
    """(score, pos, neg): a row for each distinct score. The pairs that share nothing are only counted, at score 0."""
    h = with_truth(scored, gold).groupBy("score").agg(F.count_if("is_dup").alias("pos"), F.count_if(~F.col("is_dup")).alias("neg"))
    seen = h.agg(F.coalesce(F.sum(F.col("pos") + F.col("neg")), F.lit(0)).alias("seen"))
    rest = n_docs.crossJoin(F.broadcast(seen)).select(F.lit(0.0).alias("score"), F.lit(0).cast("long").alias("pos"), (F.expr("n * (n - 1) div 2") - F.col("seen")).alias("neg"))
    return h.unionByName(rest).groupBy("score").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))


def roc(hist: DataFrame) -> DataFrame:
    """(score, tpr, fpr): accepted from this score on."""
    one = hist.withColumn("param", F.lit(0))
    total = F.broadcast(hist.agg(F.sum("pos").alias("p"), F.sum("neg").alias("q")))  # one row
    both = below(one, "pos", up=False).withColumnRenamed("before", "above_pos").join(below(one, "neg", up=False).select("score", F.col("before").alias("above_neg")), "score")
    return both.crossJoin(total).select("score", F.try_divide(F.col("above_pos") + F.col("pos"), "p").alias("tpr"), F.try_divide(F.col("above_neg") + F.col("neg"), "q").alias("fpr"))


def se_of(a: Column, p: Column, q: Column) -> Column:
    """Standard error of the area under the ROC curve from the numbers of positive and negative pairs."""
    q1, q2 = a / (2 - a), 2 * a * a / (1 + a)
    return F.sqrt(F.try_divide(a * (1 - a) + (p - 1) * (q1 - a * a) + (q - 1) * (q2 - a * a), p * q))


def au_roc_by(hist: DataFrame, key: str = "param") -> DataFrame:
    """(key, auc, se, n_pos, n_neg): the chance that a gold pair scores above another, ties half."""
    part = below(hist, "neg", key).withColumn("area", F.col("pos") * (F.col("before") + F.col("neg") / 2))
    one = part.groupBy(key).agg(F.sum("area").alias("area"), F.sum("pos").cast("double").alias("n_pos"), F.sum("neg").cast("double").alias("n_neg"))
    one = one.withColumn("auc", F.try_divide("area", F.col("n_pos") * F.col("n_neg")))
    return one.select(key, "auc", se_of(F.col("auc"), F.col("n_pos"), F.col("n_neg")).alias("se"), F.col("n_pos").cast("long").alias("n_pos"), F.col("n_neg").cast("long").alias("n_neg"))


def au_roc(hist: DataFrame) -> DataFrame:
    """The same of one histogram (score, pos, neg), without a key."""
    return au_roc_by(hist.withColumn("param", F.lit(0))).drop("param")


def auc_z(a1: Column, se1: Column, a2: Column, se2: Column) -> Column:
    """z of the difference of two independent areas."""
    return F.try_divide(a1 - a2, F.sqrt(se1 * se1 + se2 * se2))


def b_cubed_docs(out: DataFrame, truth: DataFrame) -> DataFrame:
    """(id, p, r) of each document, from window counts."""
    both = out.select("id", F.col("cluster_id").alias("o")).join(truth.select("id", F.col("cluster_id").alias("t")), "id")
    n = lambda *k: F.count(F.lit(1)).over(W.partitionBy(*k))
    return both.select("id", (n("o", "t") / n("o")).alias("p"), (n("o", "t") / n("t")).alias("r"))


def b_cubed(out: DataFrame, truth: DataFrame) -> DataFrame:
    """(p, r, f): means over documents, through the table of class sizes; no pair is made."""
    cells = out.select("id", F.col("cluster_id").alias("o")).join(truth.select("id", F.col("cluster_id").alias("t")), "id").groupBy("o", "t").agg(F.count(F.lit(1)).alias("c"))
    rows = cells.groupBy("o").agg(F.sum("c").alias("n_o"), F.sum(F.col("c") * F.col("c")).alias("s")).agg(F.sum(F.col("s") / F.col("n_o")).alias("p"), F.sum("n_o").alias("n"))
    cols = cells.groupBy("t").agg(F.sum("c").alias("n_t"), F.sum(F.col("c") * F.col("c")).alias("s")).agg(F.sum(F.col("s") / F.col("n_t")).alias("r"))
    one = rows.crossJoin(cols).select((F.col("p") / F.col("n")).alias("p"), (F.col("r") / F.col("n")).alias("r"))
    return one.withColumn("f", f_measure(F.col("p"), F.col("r")))


def prf_by(accepted: DataFrame, gold: DataFrame, out: DataFrame, truth: DataFrame, systems: DataFrame, key: str = "system") -> DataFrame:
    """(key, pair_p, pair_r, pair_f, cluster_p, cluster_r, cluster_f) for each row of ``systems``: :func:`pair_prf` of its accepted pairs (key, id_a, id_b) and :func:`b_cubed` of its clusters ``out`` (key, id, cluster_id)."""
    hit = accepted.join(gold.select("id_a", "id_b", F.lit(1).alias("hit")), ["id_a", "id_b"], "left").groupBy(key).agg(F.count(F.lit(1)).alias("accepted"), F.count("hit").alias("correct"))
    pair = systems.select(key).join(hit, key, "left").crossJoin(gold.agg(F.count(F.lit(1)).alias("truth")))
    pair = pair.select(key, F.try_divide(F.coalesce("correct", F.lit(0)), F.coalesce("accepted", F.lit(0))).alias("pair_p"), F.try_divide(F.coalesce("correct", F.lit(0)), "truth").alias("pair_r"))
    cells = out.select(key, "id", F.col("cluster_id").alias("o")).join(truth.select("id", F.col("cluster_id").alias("t")), "id").groupBy(key, "o", "t").agg(F.count(F.lit(1)).alias("c"))
    side = lambda by, name: cells.groupBy(key, by).agg(F.sum("c").alias("n"), F.sum(F.col("c") * F.col("c")).alias("s")).groupBy(key).agg((F.sum(F.col("s") / F.col("n")) / F.sum("n")).alias(name))
    both = pair.join(side("o", "cluster_p"), key, "left").join(side("t", "cluster_r"), key, "left")
    return both.select(key, *[c for k in ("pair", "cluster") for c in (f"{k}_p", f"{k}_r", f_measure(F.col(f"{k}_p"), F.col(f"{k}_r")).alias(f"{k}_f"))])


def exact_clusters(out: DataFrame, truth: DataFrame) -> DataFrame:
    """(classes, exact, share): truth classes that come out as they are; sizes decide, members are not collected."""
    cells = out.select("id", F.col("cluster_id").alias("o")).join(truth.select("id", F.col("cluster_id").alias("t")), "id").groupBy("o", "t").agg(F.count(F.lit(1)).alias("c"))
    o, t = cells.groupBy("o").agg(F.sum("c").alias("n_o")), cells.groupBy("t").agg(F.sum("c").alias("n_t"))
    same = cells.join(o, "o").join(t, "t").groupBy("t").agg(F.max((F.col("c") == F.col("n_o")) & (F.col("c") == F.col("n_t"))).alias("same"))
    return same.agg(F.count(F.lit(1)).alias("classes"), F.count_if("same").alias("exact")).withColumn("share", F.try_divide("exact", "classes"))


def block_prf(predicted: DataFrame, gold: DataFrame) -> DataFrame:
    """(p, r, f) of content blocks over all pages."""
    j = predicted.select("page_id", "block_no", F.col("is_content").alias("x")).join(gold.select("page_id", "block_no", F.col("is_content").alias("y")), ["page_id", "block_no"])
    c = j.agg(F.count_if("x").alias("said"), F.count_if(F.col("x") & F.col("y")).alias("right"), F.count_if("y").alias("truth"))
    c = c.select(F.try_divide("right", "said").alias("p"), F.try_divide("right", "truth").alias("r"))
    return c.withColumn("f", f_measure(F.col("p"), F.col("r")))


def perfect_pages(predicted: DataFrame, gold: DataFrame) -> DataFrame:
    """(pages, perfect, share): pages with every block right."""
    j = predicted.select("page_id", "block_no", F.col("is_content").alias("x")).join(gold.select("page_id", "block_no", F.col("is_content").alias("y")), ["page_id", "block_no"])
    pages = j.groupBy("page_id").agg(F.every(F.col("x") == F.col("y")).alias("ok"))
    return pages.agg(F.count(F.lit(1)).alias("pages"), F.count_if("ok").alias("perfect")).withColumn("share", F.try_divide("perfect", "pages"))


def census(docs: DataFrame, gold: DataFrame) -> DataFrame:
    """(n_docs, n_pairs, n_gold, n_distinct) from (id, tokens) and gold pairs."""
    d = docs.agg(F.count(F.lit(1)).alias("n_docs"), F.countDistinct(F.md5(F.array_join("tokens", " "))).alias("n_distinct"))
    g = gold.agg(F.count(F.lit(1)).alias("n_gold"))
    return d.crossJoin(g).select("n_docs", F.expr("n_docs * (n_docs - 1) div 2").alias("n_pairs"), "n_gold", "n_distinct")
