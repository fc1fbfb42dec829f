"""Building a reference standard: identical pairs, reviewed near pairs, folds and splits."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window as W, functions as F

from neardup.functions.text import normalize
from neardup.operators import similarity as S
from neardup.operators.blocks import gold_content, page_meta
from neardup.operators.cluster import closure
from neardup.operators.near_join import near_classes, near_pairs
from neardup.operators.pair_tiles import edit_candidates, ordered_texts, resembling
from neardup.operators.shingle import shingles
from neardup.session import persist_table, release


def gold_pairs(pages: DataFrame, t: float = 0.4, alpha: int = 2) -> DataFrame:
    """(id_a, id_b): pages whose article texts reach resemblance ``t``."""
    return near_pairs(gold_content(pages), t, alpha).select("id_a", "id_b")


def gold_identical(docs: DataFrame) -> DataFrame:
    """(id_a, id_b, kind) of equal normal forms, from (id, tokens)."""
    return S.norm_equal_pairs(docs).select("id_a", "id_b", F.lit("identical").alias("kind"))


def title_classes(titles: DataFrame) -> DataFrame:
    """(id, class_id, links) of (id, title): equal normal forms."""
    return S.linked_classes(titles.select("id", normalize(F.col("title")).alias("d")).filter("d <> ''"))


def title_candidates(titles: DataFrame) -> DataFrame:
    """(id_a, id_b) of (id, title): the first of each class of equal normal forms with every other of it."""
    return title_classes(titles).filter("id <> class_id").select(F.col("class_id").alias("id_a"), F.col("id").alias("id_b"))


#: Characters of the windows by which similar titles are found.
GRAM = 3


def similar_titles(titles: DataFrame, most: int = 5) -> DataFrame:
    """(title_a, title_b, edits): distinct normal forms of (id, title) at most ``most`` character edits apart."""
    return similar_forms(titles.select(normalize(F.col("title")).alias("t")), most)


def similar_forms(forms: DataFrame, most: int = 5) -> DataFrame:
    """(title_a, title_b, edits): distinct strings ``t``, as they are, at most ``most`` character edits apart. Loses none.

    An edit touches at most GRAM of a title's windows of GRAM characters, so two such titles share a
    window among the first GRAM * most + 1 of each, rare ones first. Titles with no more windows than
    that are held against all that are as short, in blocks by length.
    """
    t = persist_table(forms.select("t").filter("t <> ''").distinct(), "titles")
    n = F.char_length("t") - GRAM + 1
    windows = F.transform(F.sequence(F.lit(1), n), lambda i: F.substring("t", i, F.lit(GRAM)))
    reach = GRAM * most + 1
    long = t.filter(n >= reach)
    grams = long.select("t", F.explode(windows).alias("g")).groupBy("t", "g").agg(F.count(F.lit(1)).alias("times"))
    df = grams.groupBy("g").agg(F.count(F.lit(1)).alias("df"))
    upto = F.sum("times").over(W.partitionBy("t").orderBy("df", "g").rowsBetween(W.unboundedPreceding, -1))
    heads = grams.join(df, "g").withColumn("before", F.coalesce(upto, F.lit(0))).filter(F.col("before") < reach)
    by_gram = heads.select("g", F.col("t").alias("title_a")).join(heads.select("g", F.col("t").alias("title_b")), "g").filter("title_a < title_b").select("title_a", "title_b")
    # A short title meets what is at most ``most`` characters longer, by length.
    short = t.filter(n < reach).select("t", F.char_length("t").alias("len"))
    near = t.select("t", F.explode(F.sequence(F.char_length("t") - most, F.char_length("t") + most)).alias("len")).filter(F.col("len") < reach + GRAM - 1)
    by_length = short.select("len", F.col("t").alias("x")).join(near.withColumnRenamed("t", "y"), "len").filter("x <> y").select(F.least("x", "y").alias("title_a"), F.greatest("x", "y").alias("title_b"))
    pairs = by_gram.union(by_length).distinct()
    return pairs.withColumn("edits", F.levenshtein("title_a", "title_b", most)).filter(F.col("edits").between(0, most))


def shingle_candidates(reps: DataFrame, titles: DataFrame, least: float = 0.05, alpha: int = 2) -> DataFrame:
    """Pairs that shingles find and titles do not."""
    found = S.resemblance(shingles(reps, alpha), least).select("id_a", "id_b")
    return found.join(titles, ["id_a", "id_b"], "left_anti")


def untitled_candidates(reps: DataFrame, titles: DataFrame, least: float = 0.05, alpha: int = 2) -> DataFrame:
    """Pairs that shingles find and whose titles (id, title) are different or empty: no two members of a title's class, the first or not."""
    form = normalize(F.col("title"))
    keys = titles.select("id", F.when(form == "", F.lit(0).cast("long")).otherwise(F.xxhash64(form)).alias("key"), form.isNotNull().alias("known")).filter("known")
    docs = reps.select("id", F.array_join("tokens", " ").alias("t")).join(keys.select("id", "key"), "id")
    return resembling(docs, least, alpha)


def word_edits(a: list[str], b: list[str]) -> int:
    """Fewest insertions, deletions and replacements of words. Bit-parallel: a column of the table is one integer, so the work is words of b times words of a / 64."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return len(b)
    places: dict[str, int] = {}
    for i, w in enumerate(a):
        places[w] = places.get(w, 0) | 1 << i
    full, last = (1 << len(a)) - 1, 1 << (len(a) - 1)
    up, down, edits = full, 0, len(a)  # rows whose value is one more, or one less, than that of the row above
    for w in b:
        eq = places.get(w, 0) | down
        diagonal = (((eq & up) + up) ^ up) | eq
        right_up, right_down = down | ~(diagonal | up) & full, up & diagonal
        edits += bool(right_up & last) - bool(right_down & last)
        right_up = (right_up << 1 | 1) & full
        up, down = (right_down << 1) & full | ~(diagonal | right_up) & full, right_up & diagonal
    return edits


def edit_similarity(a: list[str], b: list[str]) -> float:
    """1 - word edits / longer length; 0 if a side is empty."""
    return 1 - word_edits(a, b) / max(len(a), len(b)) if len(a) and len(b) else 0.0


def judged(candidates: DataFrame, docs: DataFrame, t: float = 0.0) -> DataFrame:
    """(id_a, id_b, similarity): word edit similarity of candidate pairs that can reach ``t`` by their lengths, in Arrow batches."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for d in batches:
            yield pd.DataFrame({"id_a": d.id_a, "id_b": d.id_b, "similarity": [edit_similarity(list(a), list(b)) for a, b in zip(d.a, d.b)]})

    a, b = docs.select(F.col("id").alias("id_a"), F.col("tokens").alias("a")), docs.select(F.col("id").alias("id_b"), F.col("tokens").alias("b"))
    # The longer list bounds the similarity: pairs whose lengths cannot reach ``t`` are out before any edit is counted.
    sized = candidates.join(a, "id_a").join(b, "id_b").filter(F.least(F.size("a"), F.size("b")) >= t * F.greatest(F.size("a"), F.size("b")) - 1e-9)
    return sized.select("id_a", "id_b", "a", "b").mapInPandas(run, "id_a long, id_b long, similarity double")


def judge_near(candidates: DataFrame, docs: DataFrame, t: float = 0.5) -> DataFrame:
    return judged(candidates, docs, t).filter(F.col("similarity") >= t).select("id_a", "id_b", F.lit("near").alias("kind"))


def propagate(near: DataFrame, members: DataFrame) -> DataFrame:
    """Near pairs of representatives, extended to all their exact copies."""
    a, b = members.select(F.col("rep").alias("id_a"), F.col("id").alias("x")), members.select(F.col("rep").alias("id_b"), F.col("id").alias("y"))
    return near.join(a, "id_a").join(b, "id_b").select(F.least("x", "y").alias("id_a"), F.greatest("x", "y").alias("id_b"), "kind")


def reviewed(pages: DataFrame, t: float = 0.5, least: float = 0.05) -> tuple[DataFrame, DataFrame, DataFrame]:
    """((id_a, id_b) near of one of each class of equal articles, (id, rep) of all pages, (id, t) of articles with words joined), all written.

    Candidates are pairs of a title, and pairs of a resemblance of ``least``; these are found tile against tile and leave
    a task only if their words allow the similarity.
    """
    texts = persist_table(gold_content(pages).select("id", F.array_join("tokens", " ").alias("t")).withColumn("d", F.md5("t")), "texts", compression="zstd")
    own = texts.groupBy("d").agg(F.min("id").alias("rep"))
    members = persist_table(texts.select("id", "d").join(own, "d").select("id", "rep"), "members")
    docs = ordered_texts(texts.select("id", "t").filter("t <> ''"), members.filter("id = rep").select("id", F.lit(1).cast("long").alias("c")))
    titles = page_meta(pages).select(F.col("page_id").alias("id"), "title").join(docs.select("id"), "id", "left_semi")
    by_title = persist_table(title_candidates(titles), "title-pairs")
    candidates = by_title.union(edit_candidates(docs, least, t).join(by_title, ["id_a", "id_b"], "left_anti"))
    near = persist_table(judge_near(candidates, docs.select("id", F.split("t", " ").alias("tokens")), t).select("id_a", "id_b"), "near")
    release(pages.sparkSession)
    return near, members, texts.select("id", "t")


def reference_standard(pages: DataFrame, t: float = 0.5) -> DataFrame:
    """(id_a, id_b, kind): the two passes together. Only one of each class of equal articles is reviewed."""
    near, members, texts = reviewed(pages, t)
    content = texts.filter("t <> ''").select("id", F.split("t", " ").alias("tokens"))
    return gold_identical(content).union(propagate(near.withColumn("kind", F.lit("near")), members))


def judges(pages: DataFrame, t: float = 0.5, resemblance: float = 0.4) -> DataFrame:
    """(both, only_a, only_b): pairs of :func:`reference_standard` (a) and of :func:`gold_pairs` (b), counted by classes of equal articles. No pair of members is made."""
    near, members, texts = reviewed(pages, t)
    scored, _, _ = near_classes(texts.filter("t <> ''").select("id", F.split("t", " ").alias("tokens")), resemblance)
    n = persist_table(members.groupBy("rep").agg(F.count(F.lit(1)).alias("n")), "class-sizes")
    a, b = n.select(F.col("rep").alias("id_a"), F.col("n").alias("n_a")), n.select(F.col("rep").alias("id_b"), F.col("n").alias("n_b"))
    links = near.withColumn("x", F.lit(True)).join(scored.select("id_a", "id_b", F.lit(True).alias("y")), ["id_a", "id_b"], "full")
    across = links.join(a, "id_a").join(b, "id_b").select((F.col("n_a") * F.col("n_b")).alias("pairs"), F.col("x").isNotNull().alias("x"), F.col("y").isNotNull().alias("y"))
    # Equal articles are near to both judges, those of one word have no shingle and are so to the first.
    copies = n.filter("n > 1").join(texts.filter("t <> ''").withColumnRenamed("id", "rep"), "rep")
    same = copies.select(F.expr("n * (n - 1) div 2").alias("pairs"), F.lit(True).alias("x"), F.contains("t", F.lit(" ")).alias("y"))
    total = lambda c, name: F.coalesce(F.sum(F.when(c, F.col("pairs"))), F.lit(0).cast("long")).alias(name)
    x, y = F.col("x"), F.col("y")
    return across.union(same).agg(total(x & y, "both"), total(x & ~y, "only_a"), total(~x & y, "only_b"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """(both, only_a, only_b) of two judges' pairs."""
    x, y = a.select("id_a", "id_b", F.lit(1).alias("x")), b.select("id_a", "id_b", F.lit(1).alias("y"))
    j = x.join(y, ["id_a", "id_b"], "full")
    return j.agg(F.count_if(F.col("x").isNotNull() & F.col("y").isNotNull()).alias("both"), F.count_if(F.col("y").isNull()).alias("only_a"), F.count_if(F.col("x").isNull()).alias("only_b"))


def reduce_sources(pages: DataFrame, min_docs: int = 3, exclude: tuple[str, ...] = ()) -> DataFrame:
    """Pages of sources that contribute enough and are not excluded."""
    meta = page_meta(pages).select("page_id", "source")
    good = meta.groupBy("source").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_docs)
    if exclude:
        good = good.filter(~F.col("source").isin(*exclude))
    return pages.join(meta.join(good, "source", "left_semi").select("page_id"), "page_id", "left_semi")


def site_tagger(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """(page_id, content): what a site's rule (suffix, start, stop) cuts out of its pages."""
    meta = page_meta(pages).select("page_id", "host")
    tagged = pages.join(meta, "page_id").join(F.broadcast(rules), F.expr("host = suffix or endswith(host, '.' || suffix)"))
    return tagged.filter("contains(html, start) and contains(html, stop)").select("page_id", F.expr("split_part(split_part(html, start, 2), stop, 1)").alias("content"))


def assign_folds(pages: DataFrame, k: int = 4, seed: int = 42) -> DataFrame:
    """(source, n, fold): sources drawn at random weighted by their articles, dealt in turn.

    Sorting by -ln(u) / n draws without replacement by weight; there are as many rows as sources.
    """
    per = page_meta(pages).groupBy("source").agg(F.count(F.lit(1)).alias("n"))
    u = (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}|"), "source")), 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)
    return per.withColumn("fold", F.pmod(F.row_number().over(W.orderBy(-F.ln(u) / F.col("n"), "source")) - 1, F.lit(k)).cast("int")).select("source", "n", "fold")


def page_folds(pages: DataFrame, folds: DataFrame) -> DataFrame:
    return page_meta(pages).select(F.col("page_id").alias("id"), "source").join(F.broadcast(folds), "source").select("id", "fold")


def purge_training(folded: DataFrame, gold: DataFrame, test_fold: int) -> DataFrame:
    """Ids to train on for a test fold: other folds' pages without a duplicate in it."""
    test = folded.filter(F.col("fold") == test_fold).select("id")
    leaks = gold.join(test, gold.id_a == test.id, "left_semi").select(F.col("id_b").alias("id")).union(gold.join(test, gold.id_b == test.id, "left_semi").select(F.col("id_a").alias("id")))
    return folded.filter(F.col("fold") != test_fold).join(leaks, "id", "left_anti").select("id")


def purge_by_class(folded: DataFrame, near: DataFrame, members: DataFrame) -> DataFrame:
    """(test, id): what :func:`purge_training` leaves for every fold of (id, fold), from pairs ``near`` of classes and their ``members`` (id, rep).

    A page has a duplicate in a fold if its class or a class that is near has a page there. Folds of classes travel, not pairs of pages.
    """
    own = persist_table(members.join(folded, "id").select("rep", F.col("fold").alias("test")).distinct(), "class-folds")
    both = near.select(F.col("id_a").alias("rep"), F.col("id_b").alias("other")).union(near.select("id_b", "id_a"))
    beside = both.join(own.withColumnRenamed("rep", "other"), "other").select("rep", "test")
    leaks = members.join(own.union(beside).distinct(), "rep").select("id", "test")
    tests = folded.sparkSession.range(4).select(F.col("id").cast("int").alias("test"))
    return folded.crossJoin(F.broadcast(tests)).filter("fold <> test").join(leaks, ["id", "test"], "left_anti").select("test", "id")


#: What :func:`dev_eval_split` does, over a table (cluster_id, n).
DEAL_SQL = "dealt AS (SELECT cluster_id, CASE WHEN (('0x' || substr(md5('half|' || cluster_id::VARCHAR), 1, 12))::BIGINT // 2 + n) % 2 = 0 THEN 'dev' ELSE 'eval' END AS part FROM {})"


def dev_eval_split(classes: DataFrame) -> DataFrame:
    """(id, part): whole classes (id, cluster_id) go to one side, by a hash of the class; no class needs to know another."""
    size = classes.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    u = F.conv(F.substring(F.md5(F.concat(F.lit("half|"), F.col("cluster_id").cast("string"))), 1, 12), 16, 10).cast("long")
    side = size.withColumn("part", F.when(F.pmod(F.floor(u / 2) + F.col("n"), F.lit(2)) == 0, "dev").otherwise("eval"))
    return classes.join(side, "cluster_id").select("id", "part")


def truth_classes(pages: DataFrame, gold: DataFrame) -> DataFrame:
    return closure(gold, pages.select(F.col("page_id").alias("id")))
