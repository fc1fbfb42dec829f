"""A corpus pipeline: stages that each take and return documents.

All stages: rows are kept or dropped whole, and repeated rows, null ids and sources, null, empty
and very long texts, an empty table and further columns of any name are as the operators define
them. Null and empty texts have no language and go in the first stage. Of equal texts the one of
the smallest id stays (null ids last).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from neardup.llm import decontaminate, lang_id, line_dedup, mixing, simhash
from neardup.session import fresh_path, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter and those whose language stays unclear."""
    return lang_id.keep_identified(docs, lang_id.train(docs))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that many documents share; n_chars follows the text."""
    return line_dedup.clean_documents(docs, length="n_chars")


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies: SimHash over five words, links checked for similarity 0.8."""
    return simhash.keep_similar(docs, words=5, least=0.8)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in which a passage of the benchmark occurs."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the mix takes words of, with their number in ``taken`` (repeats counted)."""
    from neardup.llm.queries import quality_weights

    return mixing.mix_documents(docs, quality=quality_weights(spark, sf_dir))


STAGES = [("language_id", language), ("line_dedup", lines), ("simhash_dedup", near_copies), ("decontamination", benchmark), ("mixing", mixture)]

#: Stages that learn or compare fingerprints are not SQL; tests/llm/test_pipeline.py holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = fresh_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
