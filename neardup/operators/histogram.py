"""How many pairs have each score, without making pairs.

Areas and error rates need counts of all pairs by score, not the pairs. Documents with equal
sets are one class with a weight. Classes are dealt into blocks; a task gets two blocks,
counts what their sets share through an inverted index of one of them, and returns a row for each
distinct (shared, sizes). A class travels as often as there are blocks; nothing that grows with
the square of the documents is shuffled or stored.
"""

from __future__ import annotations

from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.operators.similarity import jaccard
from neardup.session import persist_table

#: Classes a block should have.
BLOCK = 2048
#: Pairs whose codes are kept before they are counted.
FLUSH = 1 << 22
#: Parts of the range of scores that are summed apart.
BINS = 1000


def shared_counts(values: np.ndarray, sizes: np.ndarray, weight: np.ndarray, block: np.ndarray, inside: bool) -> tuple[np.ndarray, np.ndarray]:
    """(shared << 32 | sum of sizes, number of pairs) over pairs of two blocks, or of one block with itself (``inside``)."""
    m, begin = len(sizes), np.cumsum(sizes) - sizes
    left = np.arange(m) if inside else np.flatnonzero(block == block.min())
    owner = np.repeat(np.arange(m), sizes)
    order = np.argsort(values, kind="stable")
    starts = np.flatnonzero(np.r_[True, values[order][1:] != values[order][:-1]]) if len(values) else np.empty(0, np.int64)
    run_of = np.empty(len(values), np.int64)
    run_of[order] = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(values)]))
    if not inside:  # postings of the other block alone
        order = order[block[owner[order]] != block.min()]
    lists = owner[order]
    lengths = np.bincount(run_of[order], minlength=len(starts))
    starts = np.cumsum(lengths) - lengths
    codes, totals, waiting, held = [], [], 0, (np.empty(0, np.int64), np.empty(0, np.int64))

    def counted() -> tuple[np.ndarray, np.ndarray]:
        all_codes, all_totals = np.concatenate([held[0], *codes]), np.concatenate([held[1], *totals])
        kinds, at = np.unique(all_codes, return_inverse=True)
        out = np.zeros(len(kinds), np.int64)
        np.add.at(out, at, all_totals)
        return kinds, out

    for q in left:
        runs = run_of[begin[q] : begin[q] + sizes[q]]
        n = lengths[runs]
        at = np.repeat(starts[runs] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        shared = np.bincount(lists[at], minlength=m)
        if inside:
            shared[: q + 1] = 0
        some = np.flatnonzero(shared)
        codes.append(shared[some] << 32 | (sizes[some] + sizes[q]))
        totals.append(weight[some] * weight[q])
        waiting += len(some)
        if waiting > FLUSH:
            held, codes, totals, waiting = counted(), [], [], 0
    return counted()


def pair_histogram(sh: DataFrame, key: str = "param", block: int = BLOCK) -> DataFrame:
    """(key, score, pairs): the number of pairs of documents of each score above 0, from (key, id, sh)."""
    sets = sh.groupBy(key, "id").agg(F.array_sort(F.collect_list("sh")).alias("s"))
    classes = persist_table(sets.groupBy(key, "s").agg(F.count(F.lit(1)).alias("w")), "set-classes")
    most = classes.groupBy(key).count().agg(F.max("count")).first()[0] or 0  # one row
    n = max(1, ceil(most / block))
    own = classes.withColumn("block", F.pmod(F.xxhash64("s"), F.lit(n))).withColumn("partner", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))))
    dealt = own.select(key, F.least("block", "partner").alias("i"), F.greatest("block", "partner").alias("j"), "block", "s", "w")
    kind = sh.schema[key].dataType.simpleString()

    def run(group: pa.Table) -> pa.Table:
        s = group.column("s").combine_chunks()
        number = lambda c: group.column(c).to_numpy().astype(np.int64)
        inside = group.column("i")[0].as_py() == group.column("j")[0].as_py()
        empty = not inside and len(np.unique(number("block"))) < 2
        codes, pairs = (np.empty(0, np.int64),) * 2 if empty else shared_counts(s.flatten().to_numpy(), s.value_lengths().to_numpy().astype(np.int64), number("w"), number("block"), inside)
        return pa.table({key: pa.array([group.column(key)[0].as_py()] * len(codes), group.schema.field(key).type), "c": codes >> 32, "n": codes & 0xFFFFFFFF, "pairs": pairs})

    counted = dealt.groupBy(key, "i", "j").applyInArrow(run, f"{key} {kind}, c long, n long, pairs long")
    across = counted.select(key, (F.col("c") / (F.col("n") - F.col("c"))).alias("score"), "pairs")
    same = classes.filter("w > 1").select(key, F.lit(1.0).alias("score"), F.expr("w * (w - 1) div 2").alias("pairs"))
    return across.unionByName(same).groupBy(key, "score").agg(F.sum("pairs").alias("pairs"))


def pair_scores(sh: DataFrame, pairs: DataFrame, key: str = "param") -> DataFrame:
    """(key, id_a, id_b, score) of given pairs under each value of ``key`` that has one of their sets; 0 where a set is empty."""
    ids = pairs.select(F.col("id_a").alias("id")).union(pairs.select("id_b")).distinct()
    sets = persist_table(sh.join(ids, "id", "left_semi").groupBy(key, "id").agg(F.collect_list("sh").alias("s")), "pair-sets")
    a, b = sets.select(key, F.col("id").alias("id_a"), F.col("s").alias("a")), sets.select(key, F.col("id").alias("id_b"), F.col("s").alias("b"))
    return pairs.select("id_a", "id_b").join(a, "id_a").join(b, [key, "id_b"]).select(key, "id_a", "id_b", jaccard(F.col("a"), F.col("b")).alias("score"))


def labelled_histogram(sh: DataFrame, gold: DataFrame, n_docs: DataFrame, values: DataFrame, key: str = "param") -> DataFrame:
    """(key, score, pos, neg) of all pairs of ``n_docs`` (one row, n) documents for each row of ``values`` (key); written."""
    every = pair_histogram(sh, key)
    pos = pair_scores(sh, gold, key).groupBy(key, "score").agg(F.count(F.lit(1)).alias("pos"))
    totals = values.crossJoin(n_docs.select(F.expr("n * (n - 1) div 2").alias("all"))).crossJoin(gold.agg(F.count(F.lit(1)).alias("gold")))
    above = persist_table(every.join(pos, [key, "score"], "full").select(key, "score", F.coalesce("pairs", F.lit(0)).alias("pairs"), F.coalesce("pos", F.lit(0)).alias("pos")).filter("score > 0"), "scores")
    seen = above.groupBy(key).agg(F.sum("pairs").alias("pairs"), F.sum("pos").alias("pos"))
    rest = totals.join(seen, key, "left").select(key, F.lit(0.0).alias("score"), (F.col("all") - F.coalesce("pairs", F.lit(0))).alias("pairs"), (F.col("gold") - F.coalesce("pos", F.lit(0))).alias("pos"))
    return persist_table(above.unionByName(rest).select(key, "score", "pos", (F.col("pairs") - F.col("pos")).alias("neg")), "histogram")


def below(hist: DataFrame, what: str, key: str = "param", up: bool = True) -> DataFrame:
    """``hist`` with ``before``: the sum of ``what`` over scores below (``up``) or above. Bins of scores are summed first, so no window holds all scores."""
    from pyspark.sql import Window as W

    binned = hist.withColumn("bin", F.floor(F.col("score") * BINS))
    order = lambda c: F.col(c).asc() if up else F.col(c).desc()
    far = W.partitionBy(key).orderBy(order("bin")).rowsBetween(W.unboundedPreceding, -1)
    near = W.partitionBy(key, "bin").orderBy(order("score")).rowsBetween(W.unboundedPreceding, -1)
    bins = binned.groupBy(key, "bin").agg(F.sum(what).alias("mass")).withColumn("far", F.coalesce(F.sum("mass").over(far), F.lit(0))).select(key, "bin", "far")
    inside = binned.withColumn("near", F.coalesce(F.sum(what).over(near), F.lit(0)))
    return inside.join(F.broadcast(bins), [key, "bin"]).withColumn("before", F.col("far") + F.col("near")).drop("bin", "far", "near")
