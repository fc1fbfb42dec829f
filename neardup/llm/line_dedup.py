"""Removes lines that many documents share.

Lines are exploded with their positions and known by two independent 64-bit hashes of
their key, so no text is shuffled to count. A hash has one row for each document that has it,
with the line's positions there, so a line that most documents have is spread over all tasks.
What a text loses comes back to it as positions, and what is between them is put together
again. All steps are linear in the lines of a text.

A key is the line without ASCII white space at both ends and with A-Z in lower case. A
null or empty text is one empty line; a null text comes back as an empty one. Rows that
share an id count as one document and are each cleaned; rows with a null id are one
document whose id is smaller than any other. An empty table gives no rows. Other columns
are passed on, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from neardup.functions.html import bind
from neardup.llm.common import ascii_lower
from neardup.session import persist_table

WHITE = " \t\n\x0b\x0c\r"


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(WHITE)))


def shared_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(id, text_hash, lost): for each text that loses lines their positions from 0, in order; written to the shared folder."""
    texts = docs.select(F.col(key).alias("id"), F.xxhash64(text).alias("text_hash"), lines_of(F.col(text)).alias("lines"))  # the hash once a text, not once a line
    lines = texts.select("id", "text_hash", F.posexplode("lines").alias("pos", "line"))
    keys = lines.filter(F.char_length("line") >= min_chars).withColumn("k", line_key(F.col("line"))).filter(F.char_length("k") >= min_chars)
    hashed = keys.select(F.xxhash64("k").alias("h"), F.xxhash64(F.lit("2"), "k").alias("g"), "id", F.struct("text_hash", "pos").alias("at"))
    pairs = persist_table(hashed.groupBy("h", "g", "id").agg(F.collect_list("at").alias("at")), "line-hashes", compression="zstd")
    often = pairs.groupBy("h", "g").agg(F.count(F.lit(1)).alias("n"), F.max("id").alias("keeper")).filter(F.col("n") >= min_docs)
    often = persist_table(often, "shared-lines")  # apart from the join, so that a frequent line's rows can be split over tasks
    lost = pairs.join(often, ["h", "g"]).filter(~F.col("id").eqNullSafe(F.col("keeper"))).select("id", F.inline("at"))
    # Equal rows name the same positions.
    return persist_table(lost.groupBy("id", "text_hash").agg(F.array_sort(F.collect_set("pos")).alias("lost")), "lost-lines")


def without(lines: Column, lost: Column) -> Column:
    """``lines`` without those at the positions ``lost``: the stretches between them, one behind the other."""
    before = F.concat(F.array(F.lit(-1)), lost)
    stretches = F.zip_with(before, F.concat(lost, F.array(F.size(lines))), lambda a, b: F.struct((a + 2).alias("start"), (b - a - 1).alias("n")))
    return F.flatten(F.transform(stretches, lambda x: F.slice(lines, x["start"], x["n"])))


def cleaned(docs: DataFrame, min_chars: int, min_docs: int, text: str, key: str) -> DataFrame:
    """(row, n_lines, n_dropped, text): each row of ``docs`` as one struct, so that no name of its columns can clash."""
    lost = shared_lines(docs, min_chars, min_docs, text, key)
    own = docs.select(F.struct(*docs.columns).alias("row"), F.xxhash64(text).alias("own_hash"))
    # Always the same join: one shuffle of the texts, whatever the size of the lists.
    both = own.join(lost.hint("merge"), F.col("row")[key].eqNullSafe(F.col("id")) & (F.col("own_hash") == F.col("text_hash")), "left")
    body = F.coalesce(F.col("row")[text], F.lit(""))
    stay = bind(lines_of(body), lambda x: F.array_join(without(x, F.col("lost")), "\n"))
    n = F.size(lines_of(body)).cast("long")
    return both.select("row", n.alias("n_lines"), F.coalesce(F.size("lost"), F.lit(0)).cast("long").alias("n_dropped"), F.when(F.col("lost").isNull(), body).otherwise(stay).alias("text"))


def drop_shared_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with ``text`` cleaned, and ``n_lines`` and ``n_dropped`` in front of its other columns (in place of columns of these names)."""
    new = ["n_lines", "n_dropped"]
    out = cleaned(docs, min_chars, min_docs, text, key)
    return out.select(*new, *[F.col("text").alias(c) if c == text else F.col("row")[c].alias(c) for c in docs.columns if c not in new])


def clean_documents(docs: DataFrame, min_chars: int = 40, min_docs: int = 5, text: str = "text", key: str = "doc_id", length: str | None = None) -> DataFrame:
    """``docs``, all columns as they are but ``text``, which is cleaned, and its length in code points in the column ``length``, if named."""
    value = {text: F.col("text")} | ({length: F.char_length("text").cast("long")} if length else {})
    return cleaned(docs, min_chars, min_docs, text, key).select(*[value.get(c, F.col("row")[c]).alias(c) for c in docs.columns])
