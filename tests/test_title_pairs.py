"""Pairs by titles: strings as they are given, and classes of more than two."""

from neardup.operators import gold as G


def test_similar_forms_keep_spaces_at_the_end(spark):
    got = {tuple(r) for r in G.similar_forms(spark.createDataFrame([("keiten ",), ("thing",), ("vi",)], "t string")).collect()}
    assert got == {("keiten ", "thing", 5), ("thing", "vi", 4)}  # without the space, keiten would be 5 edits from vi too


def test_no_pair_of_a_title_is_a_shingle_candidate(spark):
    docs = spark.createDataFrame([(i, "one two three four".split()) for i in range(5)], "id long, tokens array<string>")
    titles = spark.createDataFrame([(0, "A title"), (1, "a  TITLE"), (2, "A title!"), (3, ""), (4, None)], "id long, title string")
    got = {tuple(r) for r in G.untitled_candidates(docs, titles).collect()}
    assert got == {(0, 3), (0, 4), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)}  # 1 and 2 are neither the first of their title
