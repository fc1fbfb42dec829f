"""Sketches of characters from arrays against the plan that digests every window."""

import random

from pyspark.sql import functions as F

from neardup.functions import text as X
from neardup.operators import shingle as K


def test_windows_are_digested_once(spark, monkeypatch):
    rng = random.Random(2)
    words = ["ab", "abc", "Ärger", "été", "漢字", "𠀀𠀁", "x1", "straße"]
    docs = [(i, " ".join(rng.choice(words) for _ in range(rng.choice([0, 1, 3, 60, 200])))) for i in range(60)] + [(60, None), (61, "12345678"), (62, "1234567")]
    df = spark.createDataFrame(docs, "id long, text string").repartition(3)
    plain = df.select("id", X.unsegmented(F.col("text")).alias("t"))
    marks = K.shingle_array(F.filter(F.split("t", ""), lambda c: c != ""), 8, sep="")
    want = {r.id: {str(x) for x in r.s if x % 5 == 0} if r.s else set() for r in plain.select("id", marks.alias("s")).collect()}
    for chars, known in ((1 << 20, 1 << 21), (300, 40)):
        monkeypatch.setattr(K, "CHARS", chars)
        monkeypatch.setattr(K, "KNOWN", known)
        rows = K.char_sketch(plain, 8, 5).collect()
        assert {r.id: set(r.tokens) for r in rows} == want and all(len(r.tokens) == len(set(r.tokens)) for r in rows)
    assert sum(map(len, want.values())) > 100
    calls = []
    real = K.hashlib.md5
    monkeypatch.setattr(K.hashlib, "md5", lambda x: calls.append(x) or real(x))
    K.sketched_chars(["abcdefgh" * 50, "abcdefgh" * 20], 8, 5, [K.np.empty(0, K.np.uint64), K.np.empty(0, K.np.int64)])
    assert len(calls) == 8
