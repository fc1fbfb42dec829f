"""All pairs of documents above a resemblance, with little on disk.

Shingles are made again from written texts whenever they are needed, and never stored. One of
each class of equal texts takes part; classes are put back at the end. Only the heads of ordered
sets are shuffled, packed, 4 bytes for a shingle. The order is by counts in a table of hashed shingles:
any order that is the same everywhere loses no pair, a good one makes few candidates.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Callable, Iterator
from math import ceil

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window as W, functions as F

from neardup.operators.similarity import expand_pairs, pair_diff
from neardup.session import persist_table, release

#: Cells of the table of counts, and cells of it in a row.
CELLS, CHUNK = 1 << 22, 1 << 16
#: Head shingles a part should have.
PART = 3_000_000
#: Pairs that wait before repeated ones are taken out.
FLUSH = 1 << 22
#: Bits of a set's parities, at least.
BITS = 1024


def mixed(h: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values over all bits."""
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def shingle_sets(texts: pa.Array, alpha: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, 64-bit hash) of the distinct shingles of texts whose words have single spaces between them; by row, then hash."""
    lists = pc.split_pattern(texts, " ")
    words = lists.flatten().dictionary_encode()
    each = np.array([int.from_bytes(hashlib.blake2b(w.encode(), digest_size=8).digest(), "little") for w in words.dictionary.to_pylist()], np.uint64)
    h = each[words.indices.to_numpy(zero_copy_only=False)]
    row = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy(zero_copy_only=False))
    n = max(0, len(h) - alpha + 1)
    out = h[:n].copy()
    for k in range(1, alpha):
        out = out * np.uint64(0x9E3779B97F4A7C15) + h[k : k + n]
    whole = row[:n] == row[alpha - 1 : alpha - 1 + n]
    out, row = mixed(out[whole]), row[:n][whole]
    order = np.lexsort((out, row))
    out, row = out[order], row[order]
    first = np.ones(len(out), bool)
    first[1:] = (out[1:] != out[:-1]) | (row[1:] != row[:-1])
    return row[first], out[first]


def cell_levels(texts: DataFrame, alpha: int, sets: Callable | None = None, column: str = "t") -> tuple[np.ndarray, int]:
    """(a byte for each cell that grows with the logarithm of its count, 1 for a count of 1; number of shingles). ``sets`` makes (row, value) of ``column`` in another way than from words."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(CELLS, np.uint32)
        for b in batches:
            cells = ((sets(b) if sets else shingle_sets(b.column("t"), alpha))[1] & np.uint64(CELLS - 1)).astype(np.int64)
            seen += np.bincount(cells, minlength=CELLS).astype(np.uint32)
        for k in range(0, CELLS, CHUNK) if seen.any() else ():
            yield pa.RecordBatch.from_pydict({"chunk": pa.array([k // CHUNK], pa.int32()), "n": pa.array([zlib.compress(seen[k : k + CHUNK].tobytes(), 1)], pa.binary())})

    def add(group: pa.Table) -> pa.Table:
        total = np.zeros(CHUNK, np.int64)
        for x in group.column("n").to_pylist():
            total += np.frombuffer(zlib.decompress(x), np.uint32)
        level = np.minimum(255, np.ceil(8 * np.log2(np.maximum(total, 1))) + (total > 0)).astype(np.uint8)
        return pa.table({"chunk": group.column("chunk")[:1], "level": pa.array([level.tobytes()], pa.binary()), "total": pa.array([int(total.sum())], pa.int64())})

    rows = texts.select(column).mapInArrow(count, "chunk int, n binary").groupBy("chunk").applyInArrow(add, "chunk int, level binary, total long").collect()  # CELLS bytes
    levels = np.zeros(CELLS, np.uint8)
    for r in rows:
        levels[r["chunk"] * CHUNK : (r["chunk"] + 1) * CHUNK] = np.frombuffer(r["level"], np.uint8)
    return levels, sum(r["total"] for r in rows)


def head_pairs(h: np.ndarray, id_: np.ndarray, n: np.ndarray, rest: np.ndarray, t: float) -> tuple[np.ndarray, np.ndarray]:
    """(id_a, id_b), distinct, of head shingles ``h`` that meet: sizes ``n`` and the shingles behind (``rest``) let the pair reach ``t``."""
    ids, at = np.unique(id_, return_inverse=True)
    order = np.lexsort((at, h))
    h, at, n, rest = h[order], at[order].astype(np.int64), n[order].astype(np.int64), rest[order].astype(np.int64)
    left = np.flatnonzero(h[1:] == h[:-1])
    held, waiting, some = np.empty(0, np.int64), [], 0
    step = 1
    while len(left):
        right = left + step
        # What the two sets share is this shingle and at most the fewer behind it, if it is the first they share.
        fits = (1 + np.minimum(rest[left], rest[right])) * (1 + t) >= t * (n[left] + n[right]) - 1e-6
        fits &= at[left] != at[right]
        a, b = at[left[fits]], at[right[fits]]
        waiting.append(a << 32 | b)
        some += len(a)
        if some > FLUSH:
            held, waiting, some = np.unique(np.concatenate([held, *waiting])), [], 0
        step += 1
        left = left[left + step < len(h)]
        left = left[h[left] == h[left + step]]
    codes = np.unique(np.concatenate([held, *waiting]))
    return ids[codes >> 32], ids[codes & 0xFFFFFFFF]


def candidates(texts: DataFrame, t: float, alpha: int, levels: np.ndarray, parts: int) -> DataFrame:
    """(id_a, id_b) of (id, t): pairs whose heads meet and that can reach ``t``."""
    shared = texts.sparkSession.sparkContext.broadcast(levels)

    def heads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        levels = shared.value
        for b in batches:
            row, h = shingle_sets(b.column("t"), alpha)
            if not len(h):
                continue
            level = levels[(h & np.uint64(CELLS - 1)).astype(np.int64)]
            order = np.lexsort((h, level, row))
            row, h, level = row[order], h[order], level[order]
            size = np.bincount(row, minlength=b.num_rows)
            n = size[row]
            place = np.arange(len(h)) - (np.cumsum(size) - size)[row] + 1
            # A count of 1 in a cell: no other document has the shingle.
            keep = (place <= n - np.ceil(t * n - 1e-9) + 1) & (level > 1)
            row, h, n, rest = row[keep], h[keep], n[keep], (n - place)[keep]
            ids = b.column("id").to_numpy()[row]
            part = (h >> np.uint64(32)) % np.uint64(parts)
            order = np.argsort(part, kind="stable")
            part, h, ids, n, rest = part[order], (h[order] & np.uint64(0xFFFFFFFF)).astype(np.uint32), ids[order], n[order], rest[order]
            begin = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.empty(0, np.int64)
            cuts = list(zip(begin, np.r_[begin[1:], len(part)]))
            pack = lambda x, kind: pa.array([x[i:j].astype(kind).tobytes() for i, j in cuts], pa.binary())
            yield pa.RecordBatch.from_pydict({"part": pa.array(part[begin].astype(np.int64)), "h": pack(h, np.uint32), "id": pack(ids, np.int64), "n": pack(n, np.int32), "rest": pack(rest, np.int32)})

    def meet(group: pa.Table) -> pa.Table:
        whole = lambda c, kind: np.frombuffer(b"".join(group.column(c).to_pylist()), kind)
        a, b = head_pairs(whole("h", np.uint32), whole("id", np.int64), whole("n", np.int32), whole("rest", np.int32), t)
        return pa.table({"id_a": pa.array(a, pa.int64()), "id_b": pa.array(b, pa.int64())})

    packed = texts.select("id", "t").mapInArrow(heads, "part long, h binary, id binary, n binary, rest binary")
    return packed.groupBy("part").applyInArrow(meet, "id_a long, id_b long").distinct()


def parities(row: np.ndarray, h: np.ndarray, rows: int) -> list[bytes]:
    """For each row whether an odd number of its shingles fall to each bit; a power of two of bits, BITS at least and four or more a shingle."""
    size = np.bincount(row, minlength=rows)
    width = np.maximum(BITS, 1 << np.ceil(np.log2(np.maximum(4 * size, 1))).astype(np.int64))
    begin = np.cumsum(width) - width
    odd = np.bincount(begin[row] + (h & (width[row] - 1).astype(np.uint64)).astype(np.int64), minlength=int(width.sum())) & 1
    bits = np.packbits(odd.astype(np.uint8))
    return [bits[b : b + w].tobytes() for b, w in zip(begin // 8, width // 8)]


def apart(x: bytes, y: bytes) -> int:
    """How many parities differ; the longer side is folded to the length of the shorter."""
    a, b = sorted((np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)), key=len)
    while len(b) > len(a):
        b = b[: len(b) // 2] ^ b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum(dtype=np.int64))


def likely(pairs: DataFrame, texts: DataFrame, t: float, alpha: int) -> DataFrame:
    """``pairs`` without those whose parities differ more often than the sets may: two sets differ in at least as many shingles. Loses none that reach ``t``."""

    def marks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(0, b.num_rows, 1024):
                part = b.slice(k, 1024)
                row, h = shingle_sets(part.column("t"), alpha)
                yield pa.RecordBatch.from_pydict({"id": part.column("id"), "n": pa.array(np.bincount(row, minlength=part.num_rows)), "bits": pa.array(parities(row, h, part.num_rows), pa.binary())})

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            differ = np.array([apart(x.as_py(), y.as_py()) for x, y in zip(b.column("x"), b.column("y"))], np.int64)
            fits = pa.array(differ * (1 + t) <= (1 - t) * b.column("n").to_numpy() + 1e-6)
            yield pa.RecordBatch.from_pydict({"id_a": b.column("id_a").filter(fits), "id_b": b.column("id_b").filter(fits)})

    marked = of_pairs(texts, pairs).mapInArrow(marks, "id long, n long, bits binary")
    a, b = marked.select(F.col("id").alias("id_a"), F.col("n").alias("m"), F.col("bits").alias("x")), marked.select(F.col("id").alias("id_b"), "n", F.col("bits").alias("y"))
    return pairs.join(a, "id_a").join(b, "id_b").select("id_a", "id_b", (F.col("m") + F.col("n")).alias("n"), "x", "y").mapInArrow(check, "id_a long, id_b long")


def of_pairs(texts: DataFrame, pairs: DataFrame) -> DataFrame:
    return texts.join(pairs.select(F.col("id_a").alias("id")).union(pairs.select("id_b")).distinct(), "id", "left_semi")


def verified(pairs: DataFrame, texts: DataFrame, t: float, alpha: int) -> DataFrame:
    """(id_a, id_b, score) of pairs that reach ``t``, on whole sets made from the texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            m = b.num_rows
            (i, x), (j, y) = shingle_sets(b.column("x"), alpha), shingle_sets(b.column("y"), alpha)
            row, h = np.r_[i, j], np.r_[x, y]
            order = np.lexsort((h, row))
            row, h = row[order], h[order]
            both = np.bincount(row[1:][(h[1:] == h[:-1]) & (row[1:] == row[:-1])], minlength=m)
            score = both / np.maximum(1, np.bincount(row, minlength=m) - both)
            good = pa.array(score >= t)
            yield pa.RecordBatch.from_pydict({"id_a": b.column("id_a").filter(good), "id_b": b.column("id_b").filter(good), "score": pa.array(score[score >= t])})

    some = of_pairs(texts, pairs)
    a, b = some.select(F.col("id").alias("id_a"), F.col("t").alias("x")), some.select(F.col("id").alias("id_b"), F.col("t").alias("y"))
    return pairs.join(a, "id_a").join(b, "id_b").select("id_a", "id_b", "x", "y").mapInArrow(run, "id_a long, id_b long, score double")


def near_classes(docs: DataFrame, t: float, alpha: int = 2) -> tuple[DataFrame, DataFrame, DataFrame]:
    """((id_a, id_b, score) of classes of equal texts that reach ``t``, (id, rep) of all documents with shingles, their (id, t, d) with words joined), all written; from (id, tokens)."""
    if not 0 < t <= 1:
        raise ValueError("resemblance above 0, up to 1")
    spark = docs.sparkSession
    text = docs.filter(F.size("tokens") >= alpha).select("id", F.array_join("tokens", " ").alias("t"))
    texts = persist_table(text.withColumn("d", F.md5("t")), "texts", compression="zstd")
    own = texts.groupBy("d").agg(F.min("id").alias("rep"))
    members = persist_table(texts.select("id", "d").join(own, "d").select("id", "rep"), "members")
    reps = texts.join(members.filter("id = rep").select("id"), "id", "left_semi").select("id", "t")
    levels, total = cell_levels(texts, alpha)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), ceil(total * (1 - t) / PART))
    met = persist_table(candidates(reps, t, alpha, levels, parts), "candidates")
    release(spark)
    found = persist_table(likely(met, texts.select("id", "t"), t, alpha), "candidates")
    release(spark)
    scored = persist_table(verified(found, texts.select("id", "t"), t, alpha), "near")
    release(spark)
    return scored, members, texts


def near_pairs(docs: DataFrame, t: float, alpha: int = 2) -> DataFrame:
    """(id_a, id_b, score): all pairs of (id, tokens) with resemblance of at least ``t``. Loses none."""
    scored, members, _ = near_classes(docs, t, alpha)
    return expand_pairs(scored, members)


def near_links(docs: DataFrame, t: float, alpha: int = 2) -> DataFrame:
    """(id_a, id_b) of (id, tokens) that connect the same documents as :func:`near_pairs`: pairs of classes, and each class's first with its others."""
    scored, members, _ = near_classes(docs, t, alpha)
    return scored.select("id_a", "id_b").union(members.filter("id <> rep").select(F.col("rep").alias("id_a"), F.col("id").alias("id_b")))


def pairs_by(docs: DataFrame, kinds: DataFrame, kind: str, t: float, alpha: int = 2) -> DataFrame:
    """(``kind``, pairs): how many pairs :func:`near_pairs` has by the ``kind`` of their smaller id, from (id, tokens) and (id, ``kind``). No pair of members is made.

    Of two classes that are a pair, and inside a class, the smaller id of as many pairs is a member as there are members behind it.
    """
    scored, members, _ = near_classes(docs, t, alpha)
    marked = persist_table(members.join(kinds.select("id", kind), "id"), "members")
    count = marked.groupBy("rep").agg(F.count(F.lit(1)).alias("n"))
    behind = W.partitionBy("rep").orderBy(F.desc("id")).rowsBetween(W.unboundedPreceding, -1)
    several = marked.join(count.filter("n > 1").select("rep"), "rep")
    same = several.select(kind, F.count(F.lit(1)).over(behind).alias("pairs"))
    # Two classes of one document each are a pair of their own; the other pairs of classes meet by members in one order.
    one = count.filter("n = 1").select("rep")
    links = scored.select("id_a", "id_b").join(one.select(F.col("rep").alias("id_a"), F.lit(True).alias("one_a")), "id_a", "left").join(one.select(F.col("rep").alias("id_b"), F.lit(True).alias("one_b")), "id_b", "left")
    links = persist_table(links.select("id_a", "id_b", F.coalesce(F.col("one_a") & F.col("one_b"), F.lit(False)).alias("single")), "links")
    single = links.filter("single").select(F.least("id_a", "id_b").alias("id")).join(marked, "id").select(kind, F.lit(1).cast("long").alias("pairs"))
    sides = links.filter("not single").select(F.col("id_a").alias("rep"), F.concat_ws("-", "id_a", "id_b").alias("link"), F.lit(0).alias("side")).union(links.filter("not single").select("id_b", F.concat_ws("-", "id_a", "id_b"), F.lit(1)))
    order = W.partitionBy("link").orderBy(F.desc("id")).rowsBetween(W.unboundedPreceding, -1)
    other = lambda k: F.coalesce(F.sum((F.col("side") == k).cast("long")).over(order), F.lit(0))
    across = sides.join(marked, "rep").withColumns({"zero": other(0), "one": other(1)}).select(kind, F.when(F.col("side") == 0, F.col("one")).otherwise(F.col("zero")).alias("pairs"))
    return same.union(single).union(across).groupBy(kind).agg(F.sum("pairs").alias("pairs")).filter("pairs > 0")


def near_diff(docs: DataFrame, t: float, alpha: int = 2) -> DataFrame:
    """(id_a, id_b, only_a, only_b, both) of all pairs of (id, tokens) with resemblance of at least ``t``; words are compared once for two classes of equal texts."""
    scored, members, texts = near_classes(docs, t, alpha)
    diff = pair_diff(scored.select("id_a", "id_b"), texts.select("id", F.split("t", " ").alias("tokens")))
    a, b = members.select(F.col("rep").alias("id_a"), F.col("id").alias("x")), members.select(F.col("rep").alias("id_b"), F.col("id").alias("y"))
    ordered = F.col("x") < F.col("y")
    pick = lambda p, q: F.when(ordered, F.col(p)).otherwise(F.col(q))
    across = diff.join(a, "id_a").join(b, "id_b").select(F.least("x", "y").alias("id_a"), F.greatest("x", "y").alias("id_b"), pick("only_a", "only_b").alias("only_a"), pick("only_b", "only_a").alias("only_b"), "both")
    several = members.groupBy("rep").count().filter("count > 1").select(F.col("rep").alias("id"))
    words = texts.join(several, "id", "left_semi").select(F.col("id").alias("group_id"), F.size(F.array_distinct(F.split("t", " "))).alias("both"))
    groups = members.select("id", F.col("rep").alias("group_id")).join(words, "group_id")
    x, y = groups.select("group_id", F.col("id").alias("id_a"), "both"), groups.select("group_id", F.col("id").alias("id_b"))
    none = F.array().cast("array<string>")
    same = x.join(y, "group_id").filter("id_a < id_b").select("id_a", "id_b", none.alias("only_a"), none.alias("only_b"), "both")
    return across.unionByName(same)
