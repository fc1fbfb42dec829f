"""The operators of this subpackage as queries over the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.llm import decontaminate, lang_id, line_dedup, mixing, repetition, secret_scan, simhash, token_count, toxicity, warc
from neardup.session import table


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from neardup import _tokenizer_assets

    return token_count.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op2_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition.repetition_quality(table(spark, sf_dir, "documents"))


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def quality_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, weight): 2 for documents labelled good, 0.5 for bad ones."""
    labels = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return labels.select("doc_id", F.when(F.col("quality") == 1, 2.0).when(F.col("quality") == 0, 0.5).otherwise(1.0).alias("weight"))


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents"), quality=quality_weights(spark, sf_dir))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score_toxicity(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return secret_scan.scan(docs, secret_scan.train(docs))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return lang_id.identify(docs, lang_id.train(docs))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.find_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    clean = line_dedup.drop_shared_lines(table(spark, sf_dir, "documents"))
    return clean.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_token_counts, op2_repetition, op3_warc, op4_mixing, op5_toxicity, op6_simhash, op7_secrets, op8_decontamination, op9_language_id, op10_line_dedup)
}

ORACLES: dict[str, str] = {
    "op3_warc": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
        g AS (SELECT html, max(page_id) AS top FROM p GROUP BY html),
        d AS (SELECT p.page_id, octet_length(encode(p.html)) AS n, sha1(p.html) AS hex, g.top FROM p JOIN g ON p.html = g.html),
        b AS (SELECT *, list_reduce(list_transform(range(20), lambda i: lpad(to_binary(('0x' || substr(hex, 1 + 2 * i, 2))::INTEGER), 8, '0')), lambda x, y: x || y) AS bits FROM d)
        SELECT page_id, n AS payload_bytes,
          list_reduce(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_reduce(list_transform(range(5), lambda k: substr(bits, 5 * i + k + 1, 1)::INTEGER), lambda x, y: 2 * x + y), 1)), lambda x, y: x || y) AS payload_digest,
          CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
          CASE WHEN page_id = top THEN NULL ELSE top END AS refers_to
        FROM b""",
    "op10_line_dedup": """
        WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos FROM documents),
        k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
        o AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5)
        SELECT k.doc_id, count(*) AS n_lines, count(*) FILTER (WHERE o.key IS NOT NULL AND k.doc_id <> o.keeper) AS n_dropped,
          sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE o.key IS NULL OR k.doc_id = o.keeper), '')) AS kept_sha256
        FROM k LEFT JOIN o ON k.key = o.key GROUP BY k.doc_id""",
    "op8_decontamination": """
        WITH d AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
        i AS (SELECT item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
        iw AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[s : s + least(len(w), 10) - 1], ' ') AS g
               FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS s FROM i WHERE len(w) > 0)),
        sizes AS (SELECT DISTINCT n FROM iw),
        dw AS (SELECT doc_id, s, n, array_to_string(w[s : s + n - 1], ' ') AS g FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS s FROM d, sizes WHERE len(w) >= n)),
        hit AS (SELECT doc_id, s, dw.n, item_id FROM dw JOIN iw ON dw.g = iw.g AND dw.n = iw.n),
        pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM hit) GROUP BY doc_id),
        it AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM hit GROUP BY doc_id)
        SELECT d.doc_id, coalesce(len(w), 0) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
        FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN it USING (doc_id)""",
    "op4_mixing": """
        WITH q AS (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY doc_id),
        s AS (SELECT d.doc_id, source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS size,
                -ln((('0x' || substr(md5('42|' || coalesce(d.doc_id::VARCHAR, '~')), 1, 12))::BIGINT::DOUBLE + 0.5) / 281474976710656.0) / CASE quality WHEN 1 THEN 2.0 WHEN 0 THEN 0.5 ELSE 1.0 END AS es_key
              FROM documents d LEFT JOIN q ON d.doc_id = q.doc_id),
        p AS (SELECT source, sum(size)::BIGINT AS source_size, [5.0, 2.0, 1.0][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS w FROM s GROUP BY source),
        c AS (SELECT a.source, a.source_size, a.w, 2.0 * a.source_size AS cap,
                (SELECT 1.5 * sum(source_size) FROM p) AS budget FROM p a),
        l AS (SELECT x.source, (x.budget - coalesce(sum(y.cap) FILTER (WHERE y.cap / y.w < x.cap / x.w), 0)) / sum(y.w) FILTER (WHERE y.cap / y.w >= x.cap / x.w) AS level, x.w, x.cap
              FROM c x, c y GROUP BY x.source, x.budget, x.w, x.cap),
        v AS (SELECT max(level) AS level FROM l WHERE level * w <= cap),
        t AS (SELECT c.source, source_size, CASE WHEN v.level IS NULL OR v.level * w > cap THEN cap ELSE v.level * w END AS target FROM c, v),
        o AS (SELECT s.doc_id, size, source_size, target, coalesce(sum(size) OVER (PARTITION BY s.source ORDER BY es_key, s.doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
              FROM s JOIN t ON s.source IS NOT DISTINCT FROM t.source)
        SELECT doc_id, size::BIGINT AS size, source_size, target,
          (CASE WHEN source_size > 0 THEN (round(target)::BIGINT // source_size) * size + greatest(0, least(size, round(target)::BIGINT % source_size - before)) ELSE 0 END)::BIGINT AS taken
        FROM o""",
}
