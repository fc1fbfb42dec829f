"""The near-duplicate stream against brute force."""

from pyspark.sql import functions as F

from neardup.functions.text import tokens
from neardup.streaming.stream import near_index


def test_stream_equals_brute_force(spark, tmp_path):
    long = [f"w{i}" for i in range(200)]
    texts = ["two words", "Two words", "a b c d e f g", "a b c d e f g", "", " ".join(long), " ".join(long[:100] + ["x"] + long[101:])]
    texts += [" ".join(long[:40] + [f"{k}y{i}" for i in range(160)]) for k in "pq"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    rows = spark.read.parquet(f"{tmp_path}/documents.parquet").select("doc_id", tokens(F.col("text")).alias("t")).collect()
    sets = {r.doc_id: {tuple(r.t[i : i + 5]) for i in range(max(1, len(r.t) - 4))} if r.t else set() for r in rows}
    want = {(i, j): len(a & b) / len(a | b) for i, a in sets.items() for j, b in sets.items() if i < j and a | b and len(a & b) / len(a | b) >= 0.8}
    assert {(r.id, r.doc_id): r.score for r in near_index(spark, str(tmp_path)).collect()} == {k: round(v, 6) for k, v in want.items()} and len(want) == 3
