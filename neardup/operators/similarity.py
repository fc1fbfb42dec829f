"""Scores of pairs of documents, and decisions on them.

Pairs are unordered: id_a < id_b. Pairs that share nothing score 0 and are never made.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window as W, functions as F

from neardup.functions.text import normalize
from neardup.operators.shingle import sizes
from neardup.operators.tiles import cosine_tiles, resemblance_tiles
from neardup.session import persist_table

ROUND = 12


def resemblance(sh: DataFrame, min_score: float = 0.0) -> DataFrame:
    """(id_a, id_b, score) of all pairs with a shingle in common. Posting lists should be bounded (df_cap) on large corpora; see :func:`resemblance_join`."""
    sized = sh.join(sizes(sh), "id")
    a = sized.select("sh", F.col("id").alias("id_a"), F.col("n").alias("n_a"))
    b = sized.select("sh", F.col("id").alias("id_b"), F.col("n").alias("n_b"))
    both = a.join(b, "sh").filter("id_a < id_b").groupBy("id_a", "id_b", "n_a", "n_b").agg(F.count(F.lit(1)).alias("c"))
    return both.select("id_a", "id_b", (F.col("c") / (F.col("n_a") + F.col("n_b") - F.col("c"))).alias("score")).filter(F.col("score") >= min_score)


def sets(sh: DataFrame) -> DataFrame:
    return sh.groupBy("id").agg(F.array_sort(F.collect_set("sh")).alias("s"))


def jaccard(a, b):
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def resemblance_brute(sh: DataFrame) -> DataFrame:
    """The same by holding every set against every other, tile against tile."""
    return resemblance_tiles(sh)


def prefix_candidates(sh: DataFrame, t: float) -> DataFrame:
    """(id_a, id_b): pairs that can reach ``t``. Each set is ordered rare shingles first; two sets with
    resemblance t must meet in their first n - ceil(t n) + 1, and their sizes must be within a factor t."""
    df = sh.groupBy("sh").agg(F.count(F.lit(1)).alias("df")).filter("df > 1")
    n = sizes(sh)
    # Shingles of one document only order first and cannot meet: they count, but are not joined.
    ranked = sh.join(df, "sh", "left").join(n, "id").withColumn("rank", F.row_number().over(W.partitionBy("id").orderBy(F.coalesce("df", F.lit(1)), "sh")))
    head = ranked.filter((F.col("rank") <= F.col("n") - F.ceil(F.lit(t) * F.col("n") - 1e-9) + 1) & F.col("df").isNotNull()).select("id", "sh", "n")
    a = head.select("sh", F.col("id").alias("id_a"), F.col("n").alias("n_a"))
    b = head.select("sh", F.col("id").alias("id_b"), F.col("n").alias("n_b"))
    near = (F.col("n_a") >= t * F.col("n_b") - 1e-9) & (F.col("n_b") >= t * F.col("n_a") - 1e-9)
    return a.join(b, "sh").filter((F.col("id_a") < F.col("id_b")) & near).select("id_a", "id_b").distinct()


def verify(candidates: DataFrame, sh: DataFrame, t: float) -> DataFrame:
    """Exact scores of candidate pairs, those of at least ``t``. Only sets of ids in candidates are put together."""
    candidates = persist_table(candidates.select("id_a", "id_b"), "candidates")
    ids = candidates.select(F.col("id_a").alias("id")).union(candidates.select("id_b")).distinct()
    s = sets(sh.join(ids, "id", "left_semi"))
    a, b = s.select(F.col("id").alias("id_a"), F.col("s").alias("a")), s.select(F.col("id").alias("id_b"), F.col("s").alias("b"))
    return candidates.join(a, "id_a").join(b, "id_b").select("id_a", "id_b", jaccard(F.col("a"), F.col("b")).alias("score")).filter(F.col("score") >= t)


def resemblance_join(sh: DataFrame, t: float) -> DataFrame:
    """All pairs with resemblance of at least ``t``, without those that cannot reach it. Loses none."""
    return verify(prefix_candidates(sh, t), sh, t)


def resemble_to(sh: DataFrame, probe: DataFrame) -> DataFrame:
    """(id, score) of every document that shares a shingle with the one set ``probe`` (column sh)."""
    ask = probe.select("sh").distinct()
    n_ask = F.broadcast(ask.agg(F.count(F.lit(1)).alias("m")))
    hits = sh.join(F.broadcast(ask), "sh").groupBy("id").agg(F.count(F.lit(1)).alias("c"))
    return hits.join(sizes(sh), "id").crossJoin(n_ask).select("id", (F.col("c") / (F.col("n") + F.col("m") - F.col("c"))).alias("score"))


def resemble_to_each(sh: DataFrame, probes: DataFrame) -> DataFrame:
    """(query_id, id, score) of every document that shares a shingle with a set of ``probes`` (id, sh)."""
    a = probes.join(sizes(probes), "id").select("sh", F.col("id").alias("query_id"), F.col("n").alias("m"))
    hits = a.join(sh.join(sizes(sh), "id"), "sh").groupBy("query_id", "id", "m", "n").agg(F.count(F.lit(1)).alias("c"))
    return hits.select("query_id", "id", (F.col("c") / (F.col("n") + F.col("m") - F.col("c"))).alias("score"))


def tfidf(docs: DataFrame, idf: str = "plain") -> DataFrame:
    """(id, term, w) from (id, tokens): count times ln(N / df), or ln((1 + N) / (1 + df)) + 1."""
    tf = docs.select("id", F.explode("tokens").alias("term")).groupBy("id", "term").agg(F.count(F.lit(1)).alias("tf"))
    df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    total = F.broadcast(docs.agg(F.count(F.lit(1)).alias("total")))
    value = F.ln(F.col("total") / F.col("df")) if idf == "plain" else F.ln((1 + F.col("total")) / (1 + F.col("df"))) + 1
    return tf.join(df, "term").crossJoin(total).select("id", "term", (F.col("tf") * value).alias("w"))


def unit_weights(weights: DataFrame) -> DataFrame:
    """(id, term, u): weights above 0 in vectors of length 1."""
    norm = weights.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return weights.filter("w > 0").join(norm, "id").select("id", "term", (F.col("w") / F.col("norm")).alias("u"))


def cosine(weights: DataFrame, min_score: float = 0.0, max_df: int | None = None) -> DataFrame:
    """(id_a, id_b, score) of pairs that share a term of weight above 0; ``max_df`` bounds the posting lists.

    With a ``min_score`` above 0 all vectors are held against each other, tile against tile, and only pairs that reach it
    are made. No pair is lost.
    """
    w = weights
    if max_df is not None:
        w = w.join(w.filter("w > 0").groupBy("term").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") > max_df).select("term"), "term", "left_anti")
    if min_score > 0:
        return cosine_tiles(w, min_score)
    unit = persist_table(unit_weights(w), "unit-vectors")
    a, b = unit.select("term", F.col("id").alias("id_a"), F.col("u").alias("u_a")), unit.select("term", F.col("id").alias("id_b"), F.col("u").alias("u_b"))
    return a.join(b, "term").filter("id_a < id_b").groupBy("id_a", "id_b").agg(F.sum(F.col("u_a") * F.col("u_b")).alias("score")).filter(F.col("score") >= min_score)


#: Vectors that are multiplied with the queries at once, and queries in a block.
DENSE_ROWS, DENSE_QUERIES = 4096, 1024


def cosine_dense(vectors: DataFrame, queries: DataFrame, min_score: float = 0.0) -> DataFrame:
    """(id_a, id_b, score) of a stated query set (id_a) against all other vectors; (id, v) on both sides.

    Queries are dealt into blocks of about DENSE_QUERIES. Each vector goes to every block of
    queries, where batches of vectors are multiplied with it; a block is as large as it is however
    many queries there are. A vector of length 0, or of another number of dimensions, has no score.
    """
    n = max(1, -(-queries.count() // DENSE_QUERIES))
    ask = queries.select(F.pmod(F.xxhash64("id"), F.lit(n)).alias("block"), "id", "v", F.lit(True).alias("asks"))
    parts = max(1, int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions")) // n)
    split = F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part")
    all_rows = vectors.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("block"), F.pmod(F.xxhash64("id", F.lit(1)), F.lit(parts)).cast("int").alias("part"), "id", "v", F.lit(False).alias("asks"))
    rows = ask.select("block", split, "id", "v", "asks").unionByName(all_rows)

    def run(group: pa.Table) -> pa.Table:
        asks = group.column("asks").to_numpy().astype(bool)
        ids, lists = group.column("id").to_numpy(), group.column("v").combine_chunks()
        size = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
        values = lists.flatten().to_numpy().astype(np.float64)
        begin = np.cumsum(size) - size
        out = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
        for width in np.unique(size[asks]):
            mine, other = np.flatnonzero(asks & (size == width)), np.flatnonzero(~asks & (size == width))

            def matrix(at: np.ndarray, width: int = width) -> np.ndarray:
                m = values[begin[at][:, None] + np.arange(width)]
                with np.errstate(invalid="ignore", divide="ignore"):
                    return m / np.sqrt((m * m).sum(1, keepdims=True))

            left = matrix(mine)
            for k in range(0, len(other), DENSE_ROWS):
                scores = left @ matrix(other[k : k + DENSE_ROWS]).T
                i, j = np.nonzero(scores >= min_score)
                a, b = ids[mine[i]], ids[other[k + j]]
                out.append((a[a != b], b[a != b], scores[i, j][a != b]))
        a, b, score = map(np.concatenate, zip(*out))
        return pa.table({"id_a": pa.array(a, pa.int64()), "id_b": pa.array(b, pa.int64()), "score": pa.array(score, pa.float64())})

    return rows.groupBy("block", "part").applyInArrow(run, "id_a long, id_b long, score double")


def exact_groups(docs: DataFrame, digest: str = "md5", on: str = "raw") -> DataFrame:
    """(id, group_id): the smallest id with the same digest, from (id, text)."""
    text = F.coalesce("text", F.lit(""))
    text = normalize(text) if on == "normalized" else text
    d = docs.select("id", (F.md5(text) if digest == "md5" else F.sha2(text, 256)).alias("d"))
    groups = d.groupBy("d").agg(F.min("id").alias("group_id"))
    return d.join(groups, "d").select("id", "group_id")


def pairs_of_groups(groups: DataFrame) -> DataFrame:
    """All pairs inside groups (id, group_id)."""
    a, b = groups.select("group_id", F.col("id").alias("id_a")), groups.select("group_id", F.col("id").alias("id_b"))
    return a.join(b, "group_id").filter("id_a < id_b").select("id_a", "id_b")


def norm_equal_pairs(docs: DataFrame) -> DataFrame:
    """(id_a, id_b, score 1.0): equal normal forms, from (id, tokens); the texts are compared behind the digest."""
    t = docs.select("id", F.array_join("tokens", " ").alias("t")).filter("t <> ''").withColumn("d", F.md5("t"))
    a, b = t.select("d", F.col("id").alias("id_a"), F.col("t").alias("t_a")), t.select("d", F.col("id").alias("id_b"), F.col("t").alias("t_b"))
    return a.join(b, "d").filter("id_a < id_b and t_a = t_b").select("id_a", "id_b", F.lit(1.0).alias("score"))


def equal_classes(docs: DataFrame) -> DataFrame:
    """(id, class_id, links): documents (id, tokens) with words by equal normal form, with the smallest id of the class and the number of others in it."""
    t = docs.select("id", F.array_join("tokens", " ").alias("t")).filter("t <> ''").select("id", F.sha2("t", 256).alias("d"))
    return linked_classes(t)


def linked_classes(keyed: DataFrame, key: str = "d") -> DataFrame:
    """(id, class_id, links) from (id, key): counts are joined back, so a class of any size is one row a member."""
    groups = keyed.groupBy(key).agg(F.min("id").alias("class_id"), (F.count(F.lit(1)) - 1).alias("links"))
    return keyed.join(groups, key).select("id", "class_id", "links")


def decide(pairs: DataFrame, t: float, strict: bool = False) -> DataFrame:
    return pairs.filter(F.col("score") > t if strict else F.col("score") >= t)


def collapse_exact(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(one document for each distinct token list, (id, rep) of all)."""
    d = docs.withColumn("d", F.md5(F.array_join("tokens", " ")))
    rep = d.groupBy("d").agg(F.min("id").alias("rep"))
    members = d.select("id", "d").join(rep, "d").select("id", "rep")
    return docs.join(members.filter("id = rep").select("id"), "id", "left_semi"), members


def expand_pairs(pairs: DataFrame, members: DataFrame, inside: DataFrame | None = None) -> DataFrame:
    """Scores of all members from those of representatives; pairs inside a class score 1 (those in ``inside``, ids with shingles)."""
    a = members.select(F.col("rep").alias("id_a"), F.col("id").alias("x"))
    b = members.select(F.col("rep").alias("id_b"), F.col("id").alias("y"))
    across = pairs.join(a, "id_a").join(b, "id_b").select(F.least("x", "y").alias("id_a"), F.greatest("x", "y").alias("id_b"), "score")
    own = members if inside is None else members.join(inside, "id", "left_semi")
    same = pairs_of_groups(own.select("id", F.col("rep").alias("group_id"))).withColumn("score", F.lit(1.0))
    return across.unionByName(same)


def verify_clusters(clusters: DataFrame, sh: DataFrame, t: float) -> DataFrame:
    """Of the pairs inside clusters (id, cluster_id) those that reach ``t``."""
    pairs = pairs_of_groups(clusters.select("id", F.col("cluster_id").alias("group_id")))
    return verify(pairs, sh, t)


def pair_diff(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """(id_a, id_b, only_a, only_b, both): words of one side only, and how many are shared."""
    a, b = docs.select(F.col("id").alias("id_a"), F.col("tokens").alias("a")), docs.select(F.col("id").alias("id_b"), F.col("tokens").alias("b"))
    return pairs.join(a, "id_a").join(b, "id_b").select(
        "id_a", "id_b", F.array_sort(F.array_except("a", "b")).alias("only_a"), F.array_sort(F.array_except("b", "a")).alias("only_b"), F.size(F.array_intersect("a", "b")).alias("both")
    )
