"""Mixing sources to target weights by Efraimidis-Spirakis sampling, in DataFrame functions only.

A document's key is -ln(u) / w: an exponential variable with its quality weight as rate.
Sorting a source by it is weighted sampling without replacement. A source's target is
met by complete epochs first; of what remains, documents are taken in the order of their
keys as long as the running sum of their sizes stays inside the budget, the document at
the edge for the words that are left.

Running sums don't need a source in one task: keys are dealt into buckets by their own
distribution, buckets are summed, and the sums of the buckets before it are added to the
running sum inside each bucket.

Null texts have size 0; null ids and sources are values of their own (a null source comes
last). Rows that share an id draw the same u and are ordered by their text's hash. A
weight that is null or not above 0 counts as ``least_weight``. Empty tables give no rows.
Other columns are not read by :func:`mix` and passed on by :func:`mix_documents`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from neardup.llm.common import n_words
from neardup.session import persist_table

#: Documents a bucket should have.
BUCKET_DOCS = 512


def uniform(*cs: Column, seed: int = 42) -> Column:
    """A number in (0, 1) from a hash of the columns."""
    digest = F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.coalesce(c.cast("string"), F.lit("~")) for c in cs]))
    return (F.conv(F.substring(digest, 1, 12), 16, 10).cast("double") + 0.5) / float(1 << 48)


def source_targets(sized: DataFrame, weights: list[float], share: float, most: float) -> DataFrame:
    """(source, source_size, n_docs, mean_weight, target) for each source; a row each.

    Targets are the level by weight at which all budget is spent, capped at ``most`` times the
    source's size: with sources in the order of cap a weight, the first that stays under its
    cap sets the level. This equals resharing the excess until no source is above its cap.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"), F.avg("weight").alias("mean_weight"))
    ranked = per.withColumn("rank", F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod("rank", F.lit(len(weights))) + 1).cast("int"))
    ranked = ranked.withColumn("w", w).withColumn("cap", most * F.col("source_size"))
    fill = W.orderBy(F.col("cap") / F.col("w"), "rank")
    before = fill.rowsBetween(W.unboundedPreceding, -1)
    after = fill.rowsBetween(0, W.unboundedFollowing)
    everything = W.partitionBy()
    level = (share * F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("w").over(after)
    leveled = ranked.withColumn("level", level)
    free = F.when(F.col("level") * F.col("w") <= F.col("cap"), F.col("level"))
    return leveled.withColumn("level", F.max(free).over(everything)).select(
        "source", "source_size", "n_docs", "mean_weight", F.least(F.col("cap"), F.coalesce(F.col("level") * F.col("w"), F.col("cap"))).alias("target")
    )


def mix(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), share: float = 1.5, most: float = 2.0, quality: DataFrame | None = None, least_weight: float = 0.5, seed: int = 42, text: str = "text", key: str = "doc_id", source: str = "source") -> DataFrame:
    """(key, source, text_hash, size, source_size, target, epochs, taken) for every document.

    ``quality`` has (key, weight), a row for each key; documents without one weigh 1.
    """
    sized = docs.select(F.col(key).alias("id"), F.col(source).alias("source"), n_words(F.col(text)).alias("size"), F.coalesce(F.xxhash64(text), F.lit(0)).alias("text_hash"))
    if quality is not None:
        sized = sized.join(quality.select(F.col(key).alias("id"), "weight"), "id", "left")
    else:
        sized = sized.withColumn("weight", F.lit(1.0))
    weight = F.when(F.col("weight").isNull(), 1.0).when(F.col("weight") > 0, F.col("weight")).otherwise(least_weight)
    sized = sized.withColumn("weight", weight).withColumn("es_key", -F.ln(uniform(F.col("id"), seed=seed)) / F.col("weight"))
    sized = persist_table(sized, "mix-keys", compression="zstd")
    targets = persist_table(source_targets(sized, list(weights), share, most), "mix-targets")
    placed = sized.withColumnRenamed("source", "_source").join(F.broadcast(targets) if targets.limit(100_001).count() <= 100_000 else targets, F.col("_source").eqNullSafe(F.col("source"))).drop("_source")
    n_buckets = F.ceil(F.col("n_docs") / BUCKET_DOCS)
    # 1 - exp(-key * mean weight) is close to uniform and rises with the key.
    bucket = F.least(n_buckets - 1, F.floor((1 - F.exp(-F.col("es_key") * F.col("mean_weight"))) * n_buckets)).cast("long")
    placed = placed.withColumn("bucket", bucket)
    upto = W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    sums = placed.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size")).withColumn("bucket_before", F.coalesce(F.sum("bucket_size").over(upto), F.lit(0)))
    order = W.partitionBy("source", "bucket").orderBy("es_key", F.col("id").asc_nulls_last(), "text_hash", "size").rowsBetween(W.unboundedPreceding, -1)
    inside = placed.withColumn("inside_before", F.coalesce(F.sum("size").over(order), F.lit(0)))
    b = sums.select(F.col("source").alias("_source"), F.col("bucket").alias("_bucket"), "bucket_before")
    run = inside.join(b, inside.source.eqNullSafe(b._source) & (inside.bucket == b._bucket))
    epochs = F.when(F.col("source_size") > 0, F.floor(F.round(F.col("target")).cast("long") / F.col("source_size"))).otherwise(0).cast("long")
    left = F.round(F.col("target")).cast("long") - F.col("epochs") * F.col("source_size") - F.col("bucket_before") - F.col("inside_before")
    part = F.greatest(F.lit(0), F.least(F.col("size"), left))
    return run.withColumn("epochs", epochs).select(
        F.col("id").alias(key), "source", "text_hash", "size", "source_size", "target", "epochs", (F.col("epochs") * F.col("size") + part).cast("long").alias("taken")
    )


def mix_documents(docs: DataFrame, text: str = "text", key: str = "doc_id", **options) -> DataFrame:
    """The rows of ``docs`` that the mix takes words of, with ``taken`` behind their columns (in place of a column of this name).

    Equal rows (same id and text) share what they get evenly, rounded down.
    """
    mixed = mix(docs, text=text, key=key, **options).groupBy(F.col(key).alias("id"), "text_hash").agg(F.floor(F.sum("taken") / F.count(F.lit(1))).alias("taken")).filter("taken > 0")
    # The row travels as one struct, so that no name of its columns can clash.
    own = docs.select(F.struct(*docs.columns).alias("row"), F.coalesce(F.xxhash64(text), F.lit(0)).alias("own_hash"))
    both = own.join(persist_table(mixed, "mixed").hint("merge"), F.col("row")[key].eqNullSafe(F.col("id")) & (F.col("own_hash") == F.col("text_hash")))
    return both.select(*[F.col("row")[c].alias(c) for c in docs.columns if c != "taken"], "taken")
