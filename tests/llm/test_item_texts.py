"""Benchmark items that share an id or have none."""

from neardup.llm import decontaminate

A = "a1 a2 a3 a4 a5 a6 a7 a8 a9 a10 a11 a12"
B = "b1 b2 b3 b4 b5 b6 b7 b8 b9 b10 b11 b12"
SHORT = "s1 s2 s3 s4"


def test_texts_of_one_item_and_null_items(spark):
    items = [(1, A), (1, B.replace("b1 ", "nowhere ")), (2, SHORT), (2, "elsewhere t2 t3"), (None, "n1 n2 n3 n4 n5"), (None, "m1 m2 m3"), (3, SHORT)]
    docs = [(1, f"x {A} y"), (2, f"x {B}"), (3, f"{SHORT} z"), (4, "o n1 n2 n3 n4 n5 p"), (5, "m1 m2 m3"), (6, "a1 b2 t2 t3"), (7, f"m1 m2 m3 {SHORT}")]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    q = spark.createDataFrame(items, "item_id long, text string")
    got = {r.doc_id: (r.n_hit, list(r["items"])) for r in decontaminate.find_items(d, q).collect()}
    assert got == {1: (12, ["1"]), 2: (11, ["1"]), 3: (4, ["2", "3"]), 4: (5, []), 5: (3, []), 6: (0, []), 7: (7, ["2", "3"])}
    assert [r.doc_id for r in decontaminate.drop_contaminated(d, q).collect()] == [6]
