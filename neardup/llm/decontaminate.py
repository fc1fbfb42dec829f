"""Benchmark decontamination with a distributed positional inverted index, in DataFrame functions only.

Terms are counted first. The index then holds (term, document, position) of the words that
are among the two rarest of a window of the tests, sorted by term inside each file so that a
reader of few terms skips most row groups. To find a phrase, the posting lists of its two
rarest terms are shifted by their offsets and intersected; what is left is an alignment of a test item with a document, and the words of
the document decide which windows of the item really occur there.

Words are runs of ASCII letters and digits and of anything beyond ASCII, with A-Z in lower
case. A window is ``window`` consecutive words of an item; an item of fewer words, but
not none, is one window. Null texts have no words. Rows that share an id share candidates
and are judged each by their own words; a null id is an id. Repeated items count once;
texts that share an item id are found each by their own words. A null item id is an id:
its passages count, but it is not listed. Other columns are passed on.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from neardup.llm.common import LOWER, UPPER
from neardup.session import checked_broadcast, persist_table

#: What parts words: ASCII but letters and digits.
PARTING = "".join(chr(c) for c in range(0x80) if not chr(c).isalnum())
WINDOW = 10


def terms(text: Column) -> Column:
    """The words of a text, in order; empty for null."""
    spaced = F.translate(text, PARTING + UPPER, " " * len(PARTING) + LOWER)
    return F.coalesce(F.array_remove(F.split(spaced, " "), ""), F.array().cast("array<string>"))


def term_counts(docs: DataFrame, vocabulary: DataFrame, text: str = "text") -> DataFrame:
    """(term, n): how often ``docs`` have each word of ``vocabulary`` (column term); words that they lack are left out. A written table."""
    words = docs.select(F.explode(terms(F.col(text))).alias("word")).groupBy(F.xxhash64("word").alias("term")).agg(F.count(F.lit(1)).alias("n"))
    return persist_table(words.join(vocabulary, "term", "left_semi"), "term-counts")


def positional_index(docs: DataFrame, vocabulary: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(term, id, pos), with the hash of each word of ``docs`` that is in ``vocabulary`` (column term), as a written table."""
    words = docs.select(F.col(key).alias("id"), F.posexplode(terms(F.col(text))).alias("pos", "word"))
    postings = words.select(F.xxhash64("word").alias("term"), "id", "pos").join(checked_broadcast(vocabulary), "term")
    return persist_table(postings.sortWithinPartitions("term", "id", "pos"), "index", compression="zstd")


def item_terms(items: DataFrame, text: str = "text", item: str = "item_id") -> DataFrame:
    """(item, words, own, at, term): a row for each word of each text of an item; ``own`` names the text."""
    texts = items.select(F.col(item).alias("item"), terms(F.col(text)).alias("words")).distinct()
    return texts.withColumn("own", F.xxhash64("item", "words")).select("item", "words", "own", F.posexplode("words").alias("at", "word")).select("item", "words", "own", "at", F.xxhash64("word").alias("term"))


def window_anchors(placed: DataFrame, counts: DataFrame, window: int) -> DataFrame:
    """(own, at_1, term_1, at_2, term_2): the two rarest positions of each window whose words all occur."""
    known = placed.join(counts, "term", "left").select("own", "at", "term", F.coalesce("n", F.lit(0)).alias("n"), F.size("words").alias("len"))
    rows = known.select("*", F.explode(F.sequence(F.greatest(F.lit(0), F.col("at") - window + 1), F.greatest(F.lit(0), F.least(F.col("at"), F.col("len") - window)))).alias("start"))
    best = rows.groupBy("own", "start").agg(F.min("n").alias("least"), F.array_sort(F.collect_list(F.struct("n", "at", "term"))).alias("ranked"))
    two = best.filter("least > 0").select("own", F.element_at("ranked", 1).alias("x"), F.element_at("ranked", F.least(F.lit(2), F.size("ranked"))).alias("y"))
    return two.select("own", F.col("x.at").alias("at_1"), F.col("x.term").alias("term_1"), F.col("y.at").alias("at_2"), F.col("y.term").alias("term_2")).distinct()


def intersect_lists(index: DataFrame, anchors: DataFrame) -> DataFrame:
    """(id, own, shift): alignments in which both anchors of a window stand where they should.

    Word p of the text stands at position ``shift`` + p of the document.
    """

    def shifted(n: int) -> DataFrame:
        a = anchors.select(F.col(f"term_{n}").alias("term"), "own", "at_1", "at_2").distinct()
        return index.join(checked_broadcast(a), "term").select("id", "own", "at_1", "at_2", (F.col("pos") - F.col(f"at_{n}")).alias("shift"))

    first, second = shifted(1), shifted(2)
    on = first.id.eqNullSafe(second.id) & (first["own"] == second["own"]) & (first.at_1 == second.at_1) & (first.at_2 == second.at_2) & (first["shift"] == second["shift"])
    return first.join(second, on, "left_semi").select("id", "own", "shift").distinct()


def phrase_hits(alignments: Column, words: Column, window: int) -> Column:
    """For each alignment (item, words, shift): the item and the positions of the document inside occurring windows."""

    def one(a: Column) -> Column:
        n = F.size(a["words"])
        need = F.least(n, F.lit(window))
        same = F.transform(a["words"], lambda w, i: F.coalesce(F.get(words, a["shift"] + i) == w, F.lit(False)))
        starts = F.filter(
            F.transform(F.sequence(F.lit(0), n - need), lambda s: F.when(F.forall(F.slice(same, s + 1, need), lambda x: x), s)), lambda s: s.isNotNull()
        )
        at = F.array_distinct(F.flatten(F.transform(starts, lambda s: F.sequence(a["shift"] + s, a["shift"] + s + need - 1))))
        return F.struct(a["item"].alias("item"), at.alias("at"))

    return F.filter(F.transform(alignments, one), lambda h: F.size(h["at"]) > 0)


def rows_with_hits(docs: DataFrame, items: DataFrame, window: int, text: str, key: str, item: str) -> DataFrame:
    """(row, n_words, n_hit, items)"""
    placed = persist_table(item_terms(items, text, item), "item-terms")
    counts = term_counts(docs, placed.select("term").distinct(), text)
    anchors = persist_table(window_anchors(placed, counts, window), "anchors")
    rarest = persist_table(anchors.select(F.explode(F.array("term_1", "term_2")).alias("term")).distinct(), "anchor-terms")
    index = positional_index(docs, rarest, text, key)
    found = persist_table(intersect_lists(index, anchors), "alignments")
    texts = placed.select("item", "words", "own").dropDuplicates(["own"])
    lists = found.join(checked_broadcast(texts), "own").groupBy("id").agg(F.collect_list(F.struct("item", "words", "shift")).alias("_found"))
    lists = persist_table(lists, "alignment-lists")
    # Always the same join: one shuffle of the texts, whatever the size of the lists.
    # The row travels as one struct, so that no name of its columns can clash.
    both = docs.select(F.struct(*docs.columns).alias("row")).join(lists.hint("merge"), F.col("row")[key].eqNullSafe(F.col("id")), "left")
    body = F.col("row")[text]
    with_hits = both.select("row", F.when(F.col("_found").isNotNull(), exact_hits(F.col("_found"), body, window)).alias("hits"))
    return with_hits.select(
        "row", F.size(terms(body)).cast("long").alias("n_words"),
        F.coalesce(F.size(F.array_distinct(F.flatten(F.col("hits")["at"]))), F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce(F.array_sort(F.array_compact(F.array_distinct(F.transform(F.col("hits"), lambda h: h["item"].cast("string"))))), F.array().cast("array<string>")).alias("items"),
    )


def find_items(docs: DataFrame, items: DataFrame, window: int = WINDOW, text: str = "text", key: str = "doc_id", item: str = "item_id") -> DataFrame:
    """``docs`` with n_words, n_hit (words inside occurring windows) and items (sorted ids, as strings, of items with such windows)."""
    new = ["n_words", "n_hit", "items"]
    return rows_with_hits(docs, items, window, text, key, item).select(*[F.col("row")[c].alias(c) for c in docs.columns if c not in new], *new)


def exact_hits(found: Column, text: Column, window: int) -> Column:
    """phrase_hits with the words made once: they are bound by a one-element transform."""
    return F.element_at(F.transform(F.array(terms(text)), lambda words: phrase_hits(found, words, window)), 1)


def drop_contaminated(docs: DataFrame, items: DataFrame, window: int = WINDOW, text: str = "text", key: str = "doc_id", item: str = "item_id") -> DataFrame:
    """The rows of ``docs`` in which no window of an item occurs."""
    return rows_with_hits(docs, items, window, text, key, item).filter("n_hit = 0").select("row.*")


def within(index: DataFrame, words: list[str], distance: int) -> DataFrame:
    """(id, first, last): proximity matches, the shortest stretches of at most ``distance`` positions from one word to another that have all ``words``.

    A stretch with a shorter one inside is not listed. Documents are narrowed down by the rarest
    word; then each occurrence looks back for the last place of each other word.
    """
    asked = sorted(set(words))
    ask = index.sparkSession.createDataFrame([(w,) for w in asked], "word string").select(F.xxhash64("word").alias("term"), "word")
    lists = persist_table(index.join(F.broadcast(ask), "term").select("id", "pos", "word"), "postings")  # as many rows as words are asked for
    rarest = lists.groupBy("word").agg(F.count(F.lit(1)).alias("n")).orderBy("n", "word").limit(1).select("word")
    ids = lists.join(F.broadcast(rarest), "word").select(F.col("id").alias("_id")).distinct()
    near = lists.join(ids, F.col("id").eqNullSafe(F.col("_id")), "left_semi")
    back = W.partitionBy("id").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    last_of = F.array(*[F.last(F.when(F.col("word") == w, F.col("pos")), True).over(back) for w in asked])
    ends = near.select("id", F.col("pos").alias("last"), last_of.alias("places")).filter(F.forall("places", lambda p: p.isNotNull()))
    return ends.groupBy("id", F.array_min("places").alias("first")).agg(F.min("last").alias("last")).filter(F.col("last") - F.col("first") <= distance)
