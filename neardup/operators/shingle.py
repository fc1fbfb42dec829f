"""Shingle sets and their reductions. Long form throughout: (id, sh), distinct."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from neardup.functions.html import bind


def hash_shingle(c: Column, kind: str | None = "md5") -> Column:
    """60 bits of MD5 (the same in other engines), xxhash64, or the text itself."""
    if kind is None:
        return c
    return F.xxhash64(c) if kind == "xx64" else F.conv(F.substring(F.md5(c), 1, 15), 16, 10).cast("long")


def shingle_array(units: Column, alpha: int, kind: str | None = "md5", short_doc: str = "empty", sep: str = " ", distinct: bool = True) -> Column:
    """Shingles of ``alpha`` units; a shorter list gives none, or itself with short_doc='whole'."""
    def windows(u: Column) -> Column:
        n = F.size(u)
        all_of = F.transform(F.sequence(F.lit(1), n - alpha + 1), lambda i: hash_shingle(F.array_join(F.slice(u, i, alpha), sep), kind))
        whole = F.when(F.lit(short_doc == "whole") & (n > 0), F.array(hash_shingle(F.array_join(u, sep), kind)))
        return F.when(n >= alpha, all_of).otherwise(whole)

    out = bind(units, windows)
    return F.array_distinct(out) if distinct else out


def shingles(docs: DataFrame, alpha: int = 2, unit: str = "word", kind: str | None = "md5", short_doc: str = "empty") -> DataFrame:
    """(id, sh) from (id, tokens). ``unit`` char: windows of characters of the unsegmented text. No shuffle."""
    units, sep = F.col("tokens"), " "
    if unit == "char":
        units, sep = F.filter(F.split(F.array_join("tokens", ""), ""), lambda c: c != ""), ""
    return docs.select("id", F.explode(shingle_array(units, alpha, kind, short_doc, sep)).alias("sh"))


def block_shingles(blocks: DataFrame, alpha: int = 2, kind: str | None = "md5") -> DataFrame:
    """(id, sh) with windows that do not cross block borders."""
    return blocks.select(F.col("page_id").alias("id"), F.explode(shingle_array(F.col("tokens"), alpha, kind)).alias("sh")).distinct()


def shingle_counts(docs: DataFrame, alpha: int, kind: str | None = "md5") -> DataFrame:
    """(id, sh, tf): with the number of times each occurs."""
    return docs.select("id", F.explode(shingle_array(F.col("tokens"), alpha, kind, distinct=False)).alias("sh")).groupBy("id", "sh").agg(F.count(F.lit(1)).alias("tf"))


def sketch(sh: DataFrame, m: int = 25) -> DataFrame:
    """The shingles whose hash is a multiple of ``m``: the same uniform choice in every document."""
    return sh.filter(F.pmod("sh", F.lit(m)) == 0)


#: Characters that are cut into windows at once, and windows whose digests a task keeps.
CHARS, KNOWN = 1 << 20, 1 << 21


def sketched_chars(texts: list[str], alpha: int, m: int, known: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the distinct windows of ``alpha`` characters whose :func:`hash_shingle` is a multiple of ``m``; by row, then hash.

    Equal windows are digested once. ``known`` is what a task has digested, sorted windows' own hashes and digests; it is brought up to date.
    """
    whole = "".join(texts)
    size = np.array([len(t) for t in texts], np.int64)
    row = np.repeat(np.arange(len(texts)), size)
    n = max(0, len(whole) - alpha + 1)
    at = np.flatnonzero(row[:n] == row[alpha - 1 : alpha - 1 + n])
    codes = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    codes = (codes + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    codes ^= codes >> np.uint64(29)
    h = codes[:n].copy()
    for k in range(1, alpha):
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0xFF51AFD7ED558CCD) + codes[k : k + n]
    kinds, first, place = np.unique(h[at], return_index=True, return_inverse=True)
    seen, digests = known
    where = np.minimum(np.searchsorted(seen, kinds), max(0, len(seen) - 1))
    new = seen[where] != kinds if len(seen) else np.ones(len(kinds), bool)
    found = np.empty(len(kinds), np.int64)
    found[~new] = digests[where[~new]]
    found[new] = [int.from_bytes(hashlib.md5(whole[i : i + alpha].encode("utf-8", "surrogatepass")).digest()[:8], "big") >> 4 for i in at[first[new]].tolist()]
    if len(seen) + np.count_nonzero(new) > KNOWN:
        known[:] = kinds, found
    else:
        both = np.r_[seen, kinds[new]]
        order = np.argsort(both, kind="stable")
        known[:] = both[order], np.r_[digests, found[new]][order]
    v, row = found[place], row[at]
    row, v = row[v % m == 0], v[v % m == 0]
    order = np.lexsort((v, row))
    row, v = row[order], v[order]
    once = np.ones(len(v), bool)
    once[1:] = (v[1:] != v[:-1]) | (row[1:] != row[:-1])
    return row[once], v[once]


def char_sketch(docs: DataFrame, alpha: int, m: int) -> DataFrame:
    """(id, tokens): the hashes that :func:`sketch` leaves of a text's windows of ``alpha`` characters, as sorted words; from (id, t)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = [np.empty(0, np.uint64), np.empty(0, np.int64)]
        for b in batches:
            t = b.column("t").fill_null("")
            upto = np.cumsum(pc.utf8_length(t).to_numpy(zero_copy_only=False).astype(np.int64))
            cuts = np.unique(np.r_[0, np.searchsorted(upto, np.arange(CHARS, upto[-1] if len(upto) else 0, CHARS)), len(t)])
            for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                row, v = sketched_chars(t.slice(i, j - i).to_pylist(), alpha, m, known)
                ends = np.searchsorted(row, np.arange(j - i + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([b.column("id").slice(i, j - i), pa.ListArray.from_arrays(pa.array(ends), pa.array(v).cast(pa.string()))], names=["id", "tokens"])

    return docs.select("id", "t").mapInArrow(run, "id long, tokens array<string>")


def supershingles(docs: DataFrame, alpha: int = 2, m: int = 5, beta: int = 4, order: str = "position") -> DataFrame:
    """(id, ss): shingles over the shingles that the sketch leaves, in the document's order or by value. One row stays one row until the end."""
    kept = F.filter(shingle_array(F.col("tokens"), alpha), lambda x: F.pmod(x, F.lit(m)) == 0)
    kept = F.array_sort(kept) if order == "value" else kept
    return docs.select("id", F.explode(shingle_array(F.transform(kept, lambda x: x.cast("string")), beta)).alias("ss"))


def supershingle_pairs(ss: DataFrame) -> DataFrame:
    """(id_a, id_b): documents with a supershingle in common. Rare keys, so an equi-join is enough."""
    a, b = ss.select(F.col("id").alias("id_a"), "ss"), ss.select(F.col("id").alias("id_b"), "ss")
    return a.join(b, "ss").filter("id_a < id_b").select("id_a", "id_b").distinct()


def frequencies(sh: DataFrame) -> DataFrame:
    """(sh, df)"""
    return sh.groupBy("sh").agg(F.count(F.lit(1)).alias("df"))


def df_cap(sh: DataFrame, cap: int = 1000) -> DataFrame:
    """Without shingles of ``cap`` documents or more; bounds every posting list."""
    heavy = frequencies(sh).filter(F.col("df") >= cap).select("sh")
    return sh.join(heavy, "sh", "left_anti").select("id", "sh")


def cutoff(freqs: DataFrame, percent: float, basis: str = "types", ties: str = "keep", min_df: int = 0) -> DataFrame:
    """One row: levels of frequency from ``level`` on go; of the level ``edge`` the ``rest`` smallest hashes go.

    Only the histogram of frequencies is sorted; it has few rows whatever the number of shingles.
    """
    weight = F.col("n") if basis == "types" else F.col("n") * F.col("f")
    hist = freqs.groupBy(F.col("f")).agg(F.count(F.lit(1)).alias("n")).withColumn("mass", weight)
    down = W.orderBy(F.col("f").desc()).rowsBetween(W.unboundedPreceding, 0)
    acc = hist.withColumn("upto", F.sum("mass").over(down)).withColumn("budget", F.sum("mass").over(W.partitionBy()) * F.lit(percent / 100))
    inside = F.col("upto") <= F.col("budget")
    crossing = ~inside & (F.col("upto") - F.col("mass") < F.col("budget"))
    out = acc.agg(
        F.min(F.when(inside if ties != "drop" else inside | crossing, F.col("f"))).alias("level"),
        F.max(F.when(crossing, F.col("f"))).alias("edge"),
        F.max(F.when(crossing, F.floor((F.col("budget") - F.col("upto") + F.col("mass")) / F.when(F.lit(basis == "types"), F.lit(1)).otherwise(F.col("f"))))).alias("rest"),
    )
    return out.select(F.when(F.col("level") >= min_df, F.col("level")).when(F.col("level").isNotNull(), F.lit(min_df)).alias("level"), F.when(F.col("edge") >= min_df, F.col("edge")).alias("edge"), "rest")


def freq_filter(sh: DataFrame, percent: float, by: str = "df", basis: str = "types", ties: str = "keep", min_df: int = 0, counts: DataFrame | None = None) -> DataFrame:
    """Without the ``percent`` most frequent shingles.

    ``ties`` keep: a level of frequency goes only if all of it fits; drop: the level at the edge goes
    too; hash: of it as many go as fit, by hash. ``by`` tf counts occurrences (from ``counts``).
    """
    if percent <= 0:
        return sh
    freqs = (sh.groupBy("sh").agg(F.count(F.lit(1)).alias("f")) if by == "df" else counts.groupBy("sh").agg(F.sum("tf").alias("f")))
    edge = F.broadcast(cutoff(freqs, percent, basis, ties, min_df))  # one row
    gone = freqs.crossJoin(edge).withColumn("rank", F.lit(0))
    if ties == "hash":
        at_edge = gone.filter(F.col("f") == F.col("edge")).withColumn("rank", F.row_number().over(W.partitionBy("f").orderBy("sh")))
        heavy = gone.filter(F.col("f") >= F.col("level")).select("sh").union(at_edge.filter(F.col("rank") <= F.col("rest")).select("sh"))
    else:
        heavy = gone.filter(F.col("f") >= F.col("level")).select("sh")
    return sh.join(heavy, "sh", "left_anti").select("id", "sh")


def freq_filter_grid(sh: DataFrame, percents: list[float], key: str = "param", min_df: int = 0) -> DataFrame:
    """(key, percent, id, sh): :func:`freq_filter` under each percentage at once, within each value of ``key``. One count of frequencies serves all."""
    freqs = sh.groupBy(key, "sh").agg(F.count(F.lit(1)).alias("f"))
    levels = freqs.groupBy(key, "f").agg(F.count(F.lit(1)).alias("n"))  # a row for each frequency that occurs
    down = W.partitionBy(key).orderBy(F.col("f").desc()).rowsBetween(W.unboundedPreceding, 0)
    upto = levels.select(key, "f", F.sum("n").over(down).alias("upto"), F.sum("n").over(W.partitionBy(key)).alias("total"))
    spread = upto.select("*", F.explode(F.array(*[F.lit(float(p)) for p in percents])).alias("percent"))
    cut = spread.groupBy(key, "percent").agg(F.min(F.when(F.col("upto") <= F.col("percent") / 100 * F.col("total"), F.greatest("f", F.lit(min_df)))).alias("level"))
    kept = sh.join(freqs, [key, "sh"]).join(F.broadcast(cut), key)  # one row for each setting
    return kept.filter(F.col("f") < F.coalesce("level", F.lit(1 << 62))).select(key, "percent", "id", "sh")


def sizes(sh: DataFrame) -> DataFrame:
    """(id, n)"""
    return sh.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
