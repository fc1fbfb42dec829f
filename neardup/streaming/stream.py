"""The same operators on arriving data. Each stream runs once over what is there (availableNow)
with its checkpoint in the shared folder, so that a rerun goes on where it stopped."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.functions.text import normalize, tokens
from neardup.operators.shingle import shingles
from neardup.operators.similarity import resemblance_join
from neardup.plans import oracles as O
from neardup.session import fresh_path, persist_table, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def arriving(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A stream of a given table's rows: written as files once, then read as they arrive."""
    path = fresh_path(spark, f"in-{name}")
    part = table(spark, sf_dir, name).select(*(columns or ["*"]))
    part.repartition(2).write.parquet(path)
    return spark.readStream.schema(part.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream to its end into Parquet and returns what it wrote."""
    spark = stream.sparkSession
    out = fresh_path(spark, "out")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", fresh_path(spark, "progress")).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).outputMode(mode).option("checkpointLocation", fresh_path(spark, "progress")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return arriving(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value").withColumn("ts", F.col("ts").cast("timestamp"))


@query("s_exact_dedup", f"SELECT DISTINCT md5(array_to_string({O.tok('text')}, ' ')) AS digest FROM documents")
def exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First arrivals only, by digest of the normal form. A document arrives a second after the one before it; state is dropped a day behind."""
    arrived = F.timestamp_seconds(F.lit(1_704_067_200) + F.col("doc_id"))
    s = arriving(spark, sf_dir, "documents", "doc_id", "text").select(F.md5(normalize(F.col("text"))).alias("digest"), arrived.alias("seen"))
    return drained(s.withWatermark("seen", "1 day").dropDuplicatesWithinWatermark(["digest"])).select("digest")


def by_batch(stream: DataFrame, add: Callable[[DataFrame, int], None]) -> None:
    """Runs ``add`` on each batch to the end of the stream."""
    progress = fresh_path(stream.sparkSession, "progress")
    stream.writeStream.foreachBatch(add).option("checkpointLocation", progress).trigger(availableNow=True).start().awaitTermination()


SETS5 = f"dw AS (SELECT doc_id AS id, {O.tok('text')} AS tokens FROM documents), sh AS (SELECT DISTINCT id, unnest(CASE WHEN len(tokens) >= 5 THEN {O.shingle_list(5)} WHEN len(tokens) > 0 THEN [{O.h60("array_to_string(tokens, ' ')")}] END) AS sh FROM dw), {O.scored('sc', 'sh')}"


@query("s_near_index", f"WITH {SETS5} SELECT id_a AS id, id_b AS doc_id, round(score, 6) AS score FROM sc WHERE score >= 0.8")
def near_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arriving documents against all that came before and with them: resemblance of at least 0.8 over shingles of 5 words (a shorter text: itself).

    Each batch is merged into the index as a part of its own, written over if the batch is
    repeated. Only documents that share a shingle with the batch are read for its pairs.
    """
    index, out = fresh_path(spark, "index"), fresh_path(spark, "pairs")
    schema = "id long, sh long"

    def add(batch: DataFrame, i: int) -> None:
        new = shingles(batch.select(F.col("doc_id").alias("id"), tokens(F.col("text")).alias("tokens")), 5, short_doc="whole")
        new.write.mode("overwrite").parquet(f"{index}/batch={i}")
        merged, own = spark.read.schema(schema + ", batch long").parquet(index), spark.read.schema(schema).parquet(f"{index}/batch={i}")
        near = merged.join(own.select("sh").distinct(), "sh", "left_semi").select("id").distinct()
        ids = own.select("id").distinct()
        pairs = resemblance_join(persist_table(merged.select("id", "sh").join(near, "id", "left_semi"), "near-shingles"), 0.8)
        fresh = pairs.join(ids.withColumnRenamed("id", "id_a"), "id_a", "left_semi").union(pairs.join(ids.withColumnRenamed("id", "id_b"), "id_b", "left_semi").select("id_a", "id_b", "score"))
        fresh.distinct().write.mode("overwrite").parquet(f"{out}/batch={i}")

    by_batch(arriving(spark, sf_dir, "documents", "doc_id", "text"), add)
    found = spark.read.schema("id_a long, id_b long, score double, batch long").parquet(out)
    return found.select(F.col("id_a").alias("id"), F.col("id_b").alias("doc_id"), F.round("score", 6).alias("score"))


@query("s_incremental_closure", "SELECT vec_id AS id, min(vec_id) OVER (PARTITION BY label) AS cluster_id FROM embeddings")
def incremental_closure(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes kept up to date by batches: a batch's edges (here to the first of the same label, old or new) join those of the stored classes, and all is closed again."""
    from neardup.operators.cluster import closure

    stored = [fresh_path(spark, "labels")]
    schema = "id long, label int, cluster_id long"
    spark.createDataFrame([], schema).write.parquet(stored[0])
    stream = arriving(spark, sf_dir, "embeddings", "vec_id", "label").select(F.col("vec_id").alias("id"), F.col("label").cast("int").alias("label"))

    def add(batch: DataFrame, _: int) -> None:
        old = spark.read.schema(schema).parquet(stored[-1])
        rows = persist_table(old.select("id", "label").unionByName(batch), "rows")
        first = rows.groupBy("label").agg(F.min("id").alias("id_a"))
        edges = batch.join(first, "label").select("id_a", F.col("id").alias("id_b")).union(old.join(first, "label").select("id_a", F.col("cluster_id").alias("id_b")).distinct())
        edges = edges.union(old.select(F.col("cluster_id").alias("id_a"), F.col("id").alias("id_b")))
        stored.append(fresh_path(spark, "labels"))
        closure(edges, rows.select("id")).join(rows, "id").select("id", "label", "cluster_id").write.parquet(stored[-1])

    by_batch(stream, add)
    return spark.read.schema(schema).parquet(stored[-1]).select("id", "cluster_id")


@query("s_tumbling", "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", "60 days").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(e.select(F.col("window.start").alias("start"), "event_type", "n"), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("s_sliding", "SELECT time_bucket(INTERVAL 15 MINUTES, ts) - INTERVAL 15 MINUTES * k AS start, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL")
def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count(F.lit(1)).alias("n"))
    return drained(e.select(F.col("window.start").alias("start"), "n"), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("s_session", "SELECT user_id, count(DISTINCT s) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id")
def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(e.select("user_id", "n"), "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


@query("s_stream_join", "SELECT v.event_id AS view_id, c.event_id AS click_id FROM events v JOIN events c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 5 MINUTES")
def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks within five minutes of a view; both sides' state ends by watermark."""
    side = lambda kind, p: events(spark, sf_dir).filter(F.col("event_type") == kind).select(F.col("event_id").alias(f"{kind}_id"), F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts")).withWatermark(f"{p}_ts", "60 days")
    j = side("view", "v").join(side("click", "c"), F.expr("v_user = c_user and c_ts >= v_ts and c_ts <= v_ts + interval 5 minutes"))
    return drained(j.select("view_id", "click_id"))


@query("s_late", """WITH h AS (SELECT * FROM events WHERE ts >= TIMESTAMP '2024-01-16'), e AS (SELECT * FROM events WHERE ts < TIMESTAMP '2024-01-16'), m AS (SELECT max(ts) - INTERVAL 10 MINUTE AS mark FROM h)
  SELECT date_trunc('hour', ts) AS start, count(*) AS n, (SELECT count(*) > 0 FROM e) AS some_dropped FROM h, m WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= mark GROUP BY ALL""")
def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts by hour with a short watermark: the second half of the month arrives first, so the first half comes too late and is dropped; progress counts that."""
    path, out = fresh_path(spark, "in-events"), fresh_path(spark, "out")
    given = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    cut = F.lit("2024-01-16").cast("timestamp")
    given.limit(0).write.parquet(path)
    stream = spark.readStream.schema(given.schema).parquet(path).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    rows, progress, dropped = stream.select(F.col("window.start").alias("start"), "n"), fresh_path(spark, "progress"), 0
    for part in (given.filter(F.col("ts") >= cut), given.filter(F.col("ts") < cut)):  # each after the mark that the one before it set
        part.coalesce(1).write.mode("append").parquet(path)
        q = rows.writeStream.format("parquet").option("path", out).option("checkpointLocation", progress).trigger(availableNow=True).start()
        q.awaitTermination()
        dropped += sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    return spark.read.schema(rows.schema).parquet(out).select(F.col("start").cast("timestamp_ntz").alias("start"), "n", F.lit(dropped > 0).alias("some_dropped"))


@query("s_modes", "SELECT mode, event_type, count(*) AS n FROM events, (VALUES ('append'), ('complete'), ('update')) m(mode) GROUP BY ALL")
def modes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same counts from each output mode: rows appended and counted, the last whole table, the last update of each key."""
    counts = lambda: events(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    updates = fresh_path(spark, "updates")
    keep = lambda df, i: df.write.mode("overwrite").parquet(f"{updates}/batch={i}")
    counted = counts().writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", fresh_path(spark, "progress"))
    counted.trigger(availableNow=True).start().awaitTermination()
    last = spark.read.schema("event_type string, n long, batch long").parquet(updates).groupBy("event_type").agg(F.max_by("n", "batch").alias("n"))
    rows = drained(events(spark, sf_dir).select("event_type")).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    parts = {"append": rows, "complete": drained(counts(), "complete"), "update": last}
    out = [df.select(F.lit(mode).alias("mode"), "event_type", "n") for mode, df in parts.items()]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query("s_restart", "SELECT count(*) AS arrived, count(DISTINCT event_id) AS events FROM events")
def restart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three runs over one checkpoint: half of the rows, then the other half, then nothing new. Each row comes out once."""
    path, out, progress = (fresh_path(spark, kind) for kind in ("in-events", "out", "progress"))
    given = table(spark, sf_dir, "events").select("event_id", "event_type")
    half = F.pmod(F.xxhash64("event_id"), F.lit(2))
    for part in (given.filter(half == 0), given.filter(half == 1), None):
        if part is not None:
            part.write.mode("append").parquet(path)
        q = spark.readStream.schema(given.schema).parquet(path).writeStream.format("parquet").option("path", out)
        q.option("checkpointLocation", progress).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(given.schema).parquet(out).agg(F.count(F.lit(1)).alias("arrived"), F.countDistinct("event_id").alias("events"))
