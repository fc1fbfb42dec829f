"""Groups of near copies: SimHash with a bit-sliced comparison, then exact resemblance.

This is the stage rule of five words and similarity 0.8. A text is the set of hashes of its
shingles of ``words`` words (a shorter text: itself); texts with equal sets are one class with
one fingerprint. Classes are linked from a resemblance of ``least`` on:

* Each set is put in one order of all shingles; two sets that can reach ``least`` meet in
  their first n - ceil(least n) + 1. Shingles found often come last in that order, which
  decides how many meet, never which pairs do.
* Of the classes that meet in a shingle, the one that has it first is its hub. Each class is
  held against its hubs; what this links is one group. So the rows stay linear in a large
  group of copies around one text.
* What meets under a hub is a block, once, however many shingles brought it there. Blocks
  with classes of different groups are compared by their fingerprints' bit planes. Classes with
  a partner of another group within ``radius`` go on with their sets, and an inverted index inside
  the block counts what two sets share. Large blocks are cut, and pairs of parts compared; two
  parts of one group never are.

Sets are about twice as large as the texts they come from and do not compress, so they are never
written for all rows: only the heads are, and the sets of what goes on are made again from the texts.

Every link is exact. The fingerprints' radius is wide: at resemblance 0.8 two fingerprints differ
in 9.7 bits on average with a deviation of 2.9, so that about one in 10^5 such pairs is beyond it.
Sets of fewer than ``SMALL`` shingles are never judged by their fingerprints.

Texts without words are one class. Null texts count as empty. Repeated rows and rows with the
same id are compared each; an empty table gives no rows. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, functions as F

from neardup.llm.common import run_starts, small_batches, text_slices
from neardup.llm.simhash import TO_LOWER, bit_sliced_hits, components, keep_first, majority, whole_keys
from neardup.session import checked_broadcast, persist_table, release

WORDS = 5
LEAST = 0.8
#: Differing bits up to which fingerprints count as candidates, and sets too small for that.
RADIUS, SMALL = 22, 40
#: Shingles in more heads than this come late in the order, the most frequent last; at most LATE of them.
OFTEN, LATE = 32, 100_000
#: Bytes of text whose sets are made at once.
SLICE = 2 << 20
#: Classes and shingles that a part of a block should have at most.
PART, PART_SHINGLES = 2048, 1 << 20


def shingle_set(text: bytes, words: int = WORDS, seed: int = 42) -> np.ndarray:
    """Sorted distinct hashes of the shingles."""
    tokens = text.translate(TO_LOWER).split()
    if not tokens:
        return np.empty(0, np.int64)
    line = b" ".join(tokens)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    first = min(words, len(tokens))
    starts = np.r_[0, ends[: len(tokens) - first] + 1]
    digest = xxhash.xxh64_intdigest
    hashes = (digest(line[a:b], seed) for a, b in zip(starts.tolist(), ends[first - 1 :].tolist()))
    return np.unique(np.fromiter(hashes, np.uint64, len(starts)).view(np.int64))


def class_of(shingles: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(shingles.tobytes())


def longs(values: list[int]) -> pa.Array:
    """Unsigned hashes as signed longs."""
    return pa.array(np.array(values, np.uint64).view(np.int64))


def lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.r_[0, np.cumsum([len(x) for x in arrays])].astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(arrays)))


def head_size(n: int, least: float) -> int:
    return n - ceil(least * n - 1e-9) + 1


def print_table(rows: DataFrame, words: int, least: float) -> DataFrame:
    """(row, cls, fp, n, head) from (row, text): a hash of the shingle set, its fingerprint, its size and its head by hash alone, for every row."""
    kind = rows.schema["row"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, texts in text_slices(batch.column(1), SLICE):
                sets = [shingle_set(t, words) for t in texts]
                fps = longs([majority(s.view(np.uint64)) for s in sets])
                head = lists([s[: head_size(len(s), least)] if len(s) else s for s in sets])
                sizes = pa.array([len(s) for s in sets], pa.int32())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(texts)), longs([class_of(s) for s in sets]), fps, sizes, head], ["row", "cls", "fp", "n", "head"])

    return rows.select("row", "text").mapInArrow(run, f"row {kind}, cls long, fp long, n int, head array<long>")


def frequent_heads(prints: DataFrame) -> list[int]:
    """Shingles in more than OFTEN heads, the most frequent first; heads by hash alone. Counts are added up inside a batch first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values, counts = np.unique(batch.column(0).flatten().to_numpy(), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(values, pa.int64()), pa.array(counts, pa.int64())], ["sh", "n"])

    often = prints.select("head").mapInArrow(run, "sh long, n long").groupBy("sh").agg(F.sum("n").alias("df")).filter(F.col("df") > OFTEN)
    return [r.sh for r in often.orderBy(F.desc("df"), "sh").limit(LATE).collect()]


def heads(rows: DataFrame, words: int, least: float, late: dict[int, int]) -> DataFrame:
    """(sh, pos, cls): the first n - ceil(least n) + 1 of each set of n; ``late`` shingles come last, by their number.

    The sets are made from the texts again. Equal texts of a slice count once.
    """
    keys = np.array(sorted(late), np.int64)
    held = rows.sparkSession.sparkContext.broadcast((keys, np.array([late[k] for k in keys.tolist()], np.int64)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, numbers = held.value
        for batch in batches:
            for _, texts in text_slices(batch.column(0), SLICE):
                out = []
                for cls, shs in {class_of(s): s for s in (shingle_set(t, words) for t in set(texts)) if len(s)}.items():
                    late = np.zeros(len(shs), np.int64)
                    if len(keys):
                        spot = np.minimum(np.searchsorted(keys, shs), len(keys) - 1)
                        late = np.where(keys[spot] == shs, numbers[spot], 0)
                    order = np.argsort(late, kind="stable")[: head_size(len(shs), least)]  # the set is sorted
                    out.append((shs[order], np.arange(len(order), dtype=np.int32), np.full(len(order), cls, np.uint64).view(np.int64)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out)], ["sh", "pos", "cls"])

    return rows.select("text").mapInArrow(run, "sh long, pos int, cls long")


def under_hubs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(hub, cls) from (sh, cls) sorted by shingle and place: the first class of a shingle is the hub of its others. Nothing is kept of a shingle but its hub."""
    last, hub = None, 0
    for batch in batches:
        sh, cls = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        if not len(sh):
            continue
        first = np.r_[last is None or sh[0] != last, sh[1:] != sh[:-1]]
        own = np.maximum.accumulate(np.where(first, np.arange(len(sh)), -1))
        hubs = np.where(own < 0, hub, cls[own])
        last, hub = sh[-1], hubs[-1]
        pairs = np.unique(np.stack([hubs, cls], 1)[hubs != cls], axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, 0])), pa.array(np.ascontiguousarray(pairs[:, 1]))], ["hub", "cls"])


def members(rows: DataFrame, prints: DataFrame, words: int, least: float) -> DataFrame:
    """(hub, hub_n, hub_fp, cls, n, fp): the classes that meet under each hub, the hub not among them."""
    late = frequent_heads(prints)
    own = heads(rows, words, least, {sh: len(late) - i for i, sh in enumerate(late)})
    # The class that has a shingle first has the fewest rarer ones, so it is what the others are copies of, if any is.
    # The heads are dealt out once; only what meets under a hub is written.
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    met = own.repartition(n, "sh").sortWithinPartitions("sh", "pos", "cls").select("sh", "cls").mapInArrow(under_hubs, "hub long, cls long").distinct()
    met = persist_table(met, "met")
    kinds = persist_table(prints.groupBy("cls").agg(F.first("fp").alias("fp"), F.first("n").alias("n")), "class-prints")
    return persist_table(met.join(kinds, "cls").join(kinds.toDF("hub", "hub_fp", "hub_n"), "hub"), "members")


def reachable(n: Column, m: Column, least: float) -> Column:
    """Whether sets of these sizes can reach ``least``."""
    return F.least(n, m) >= least * F.greatest(n, m) - 1e-9


def class_sets(rows: DataFrame, prints: DataFrame, asked: DataFrame, words: int) -> DataFrame:
    """(cls, sh) of the classes ``asked`` (a written table), as a written table: their sets, made again from one text each.

    Rows that share an id may bring a class more than once, which does no harm.
    """
    ones = prints.select("row", "cls").join(checked_broadcast(asked), "cls", "left_semi").groupBy("cls").agg(F.min("row").alias("one"))
    ones = persist_table(ones.select("one"), "asked-rows")
    own = rows.select("row", "text", F.xxhash64("text").alias("h"))
    texts = own.join(checked_broadcast(ones), F.col("row").eqNullSafe(F.col("one")), "left_semi").dropDuplicates(["row", "h"]).select("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, part in text_slices(batch.column(0), SLICE):
                sets = [shingle_set(t, words) for t in part]
                yield pa.RecordBatch.from_arrays([longs([class_of(s) for s in sets]), lists(sets)], ["cls", "sh"])

    return persist_table(texts.mapInArrow(run, "cls long, sh array<long>").join(checked_broadcast(asked), "cls", "left_semi"), "asked-sets")


#: Parts into which the members of a large hub are dealt, by their number.
STAR = 4096


def star_links(pairs: DataFrame, rows: DataFrame, prints: DataFrame, words: int, least: float) -> DataFrame:
    """(a, b): the pairs (hub, cls) whose whole sets reach ``least``, as a written table.

    Members travel with their sets to their hub's; a large hub's members are in several parts, each with the hub's set.
    """
    asked = persist_table(pairs.select("cls").union(pairs.select("hub")).distinct(), "asked")
    own = class_sets(rows, prints, asked, words)
    parts = persist_table(pairs.groupBy("hub").agg(F.ceil(F.count(F.lit(1)) / STAR).alias("parts")), "star-parts")
    spokes = pairs.join(parts, "hub").select("hub", F.pmod(F.xxhash64("cls"), F.col("parts")).alias("part"), "cls")
    centres = parts.select("hub", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.col("hub").alias("cls"))
    placed = centres.unionByName(spokes).join(own, "cls").withColumn("spoke", F.col("hub") != F.col("cls"))
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centre = np.empty(0, np.int64)
        for batch in batches:
            values, sizes = batch.column(4).flatten().to_numpy(), batch.column(4).value_lengths().to_numpy().astype(np.int64)
            hub, cls, spoke = batch.column(0).to_numpy(), batch.column(3).to_numpy(), batch.column(2).to_numpy(zero_copy_only=False)
            end, good = np.cumsum(sizes), np.zeros(len(sizes), bool)
            for i in range(len(sizes)):
                mine = values[end[i] - sizes[i] : end[i]]
                if not spoke[i]:
                    centre = mine.copy()  # sorted, before its members
                    continue
                at = np.minimum(np.searchsorted(centre, mine), len(centre) - 1)
                shared = int((centre[at] == mine).sum())
                good[i] = shared / (len(centre) + len(mine) - shared) >= least
            yield pa.RecordBatch.from_arrays([pa.array(hub[good]), pa.array(cls[good])], ["a", "b"])

    dealt_out = placed.select("hub", "part", "spoke", "cls", "sh").repartition(n, "hub", "part").sortWithinPartitions("hub", "part", "spoke")
    return persist_table(dealt_out.mapInArrow(run, "a long, b long"), "links")


def block_parts(rows: DataFrame) -> DataFrame:
    """``rows`` (hub, cls, n, component, ...) with (i, j): the pairs of parts in which a row is compared, a row for each.

    Parts are dealt by a hash of the class. Rows of the block's largest group are in parts of
    their own, which meet the other parts only. Blocks of one group are left out.
    """
    groups = rows.groupBy("hub", "component").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("n"))
    largest = F.max(F.struct("c", "component", "n"))
    hubs = groups.groupBy("hub").agg(F.sum("c").alias("c"), F.sum("n").alias("n"), largest.alias("main")).filter("main.c < c")
    parts = lambda c, n: F.greatest(F.ceil(c / PART), F.ceil(n / PART_SHINGLES))
    whole = parts(F.col("c"), F.col("n")) <= 1
    shape = hubs.select(
        "hub", F.col("main.component").alias("main"), F.when(whole, 1).otherwise(parts(F.col("c") - F.col("main.c"), F.col("n") - F.col("main.n"))).alias("others"),
        F.when(whole, 0).otherwise(parts(F.col("main.c"), F.col("main.n"))).alias("mains"),
    )
    placed = rows.join(persist_table(shape, "block-shapes"), "hub")
    is_main = (F.col("component") == F.col("main")) & (F.col("mains") > 0)
    part = F.when(is_main, F.col("others") + F.pmod(F.xxhash64("cls"), F.greatest("mains", F.lit(1)))).otherwise(F.pmod(F.xxhash64("cls"), F.col("others")))
    placed = placed.withColumn("part", part).withColumn("partner", F.explode(F.sequence(F.lit(0).cast("long"), F.when(is_main, F.col("others")).otherwise(F.col("others") + F.col("mains")) - 1)))
    return placed.withColumn("i", F.least("part", "partner")).withColumn("j", F.greatest("part", "partner")).drop("main", "others", "mains", "part", "partner")


def dealt(blocks: DataFrame) -> DataFrame:
    n = int(blocks.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return blocks.repartition(n, "hub", "i", "j").sortWithinPartitions("hub", "i", "j")


def with_partners(blocks: DataFrame, radius: int, least: float) -> DataFrame:
    """(hub, cls): the classes that have one of another group within ``radius``, by bit planes, of a size that can reach ``least``; small sets always."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in whole_keys(batches, 3):
            hub, i, j, cls, fp, n, group = (c.to_numpy() for c in part.columns)
            starts = np.flatnonzero(np.r_[True, (hub[1:] != hub[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
            keep = n < SMALL
            for left, right in bit_sliced_hits(fp.view(np.uint64), starts, radius):
                few, many = np.minimum(n[left], n[right]), np.maximum(n[left], n[right])
                other = (group[left] != group[right]) & (few >= least * many - 1e-9)
                keep[left[other]] = keep[right[other]] = True
            yield pa.RecordBatch.from_arrays([pa.array(hub[keep]), pa.array(cls[keep])], ["hub", "cls"])

    return dealt(blocks.select("hub", "i", "j", "cls", "fp", "n", "component")).mapInArrow(run, "hub long, cls long").distinct()


def links_inside(cls: np.ndarray, group: np.ndarray, values: np.ndarray, sizes: np.ndarray, least: float) -> Iterator[tuple[int, int]]:
    """Links between different groups of one block that connect all it links; sets are in ``values``, one behind the other."""
    owner, begin = np.repeat(np.arange(len(cls)), sizes), np.cumsum(sizes) - sizes
    order = np.argsort(values, kind="stable")
    starts = run_starts(values[order])
    lists = owner[order]  # postings of each shingle
    lengths = np.diff(np.r_[starts, len(values)])
    run_of = np.empty(len(values), np.int64)
    run_of[order] = np.repeat(np.arange(len(starts)), lengths)
    kinds, label = np.unique(group, return_inverse=True)
    most = np.bincount(label).argmax() if len(label) else 0
    for q in np.flatnonzero(label != most):
        runs = run_of[begin[q] : begin[q] + sizes[q]]
        n = lengths[runs]
        at = np.repeat(starts[runs] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        shared = np.bincount(lists[at], minlength=len(cls))
        for k in np.flatnonzero(shared / (sizes[q] + sizes - shared) >= least):
            if label[k] != label[q]:
                label[label == label[k]] = label[q]
                yield int(cls[q]), int(cls[k])


def exact_links(blocks: DataFrame, least: float) -> DataFrame:
    """(a, b): links between different groups, by the sets in ``blocks``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in whole_keys(batches, 3):
            hub, i, j, cls, group = (c.to_numpy() for c in part.columns[:5])
            sh = part.column(5).combine_chunks()
            values, sizes = sh.flatten().to_numpy(), sh.value_lengths().to_numpy().astype(np.int64)
            offset = np.r_[0, np.cumsum(sizes)]
            starts = np.flatnonzero(np.r_[True, (hub[1:] != hub[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])])
            links = [x for a, b in zip(starts, np.r_[starts[1:], len(hub)]) for x in links_inside(cls[a:b], group[a:b], values[offset[a] : offset[b]], sizes[a:b], least)]
            a, b = zip(*links) if links else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return dealt(blocks.select("hub", "i", "j", "cls", "component", "sh")).mapInArrow(run, "a long, b long").distinct()


def linked_groups(texts: DataFrame, prints: DataFrame, nodes: DataFrame, words: int = WORDS, least: float = LEAST, radius: int = RADIUS) -> DataFrame:
    """(node, component) of the classes ``nodes`` under all links of at least ``least``."""
    spark = prints.sparkSession
    met = members(texts, prints, words, least)
    release(spark)  # what the written tables were made from
    near = (F.bit_count(F.col("fp").bitwiseXOR(F.col("hub_fp"))) <= radius) | (F.least("n", "hub_n") < SMALL)
    stars = persist_table(met.filter(near & reachable(F.col("n"), F.col("hub_n"), least)).select("hub", "cls"), "stars")
    edges = star_links(stars, texts, prints, words, least)
    release(spark)
    groups = persist_table(components(nodes, edges), "groups")
    # A block of a hub and one class has been decided.
    several = met.groupBy("hub").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("hub")
    rows = met.select("hub", "cls", "n", "fp").join(several, "hub").join(groups.withColumnRenamed("node", "cls"), "cls")
    rows = persist_table(rows, "block-rows")
    left = persist_table(with_partners(block_parts(rows), radius, least), "near-rows")
    if left.isEmpty():
        return groups
    release(spark)
    asked = class_sets(texts, prints, persist_table(left.select("cls").distinct(), "asked"), words)
    blocks = block_parts(rows.drop("fp").join(left, ["hub", "cls"])).join(asked, "cls")
    links = persist_table(exact_links(blocks, least), "links")
    release(spark)
    return components(nodes, edges.union(links))


def near_copies(rows: DataFrame, least: float = LEAST, words: int = WORDS) -> DataFrame:
    """(row, component_id) from (row, text): the smallest row that links reach. ``rows`` is read several times."""
    small_batches(rows.sparkSession)
    prints = persist_table(print_table(rows, words, least), "prints")
    classes = persist_table(prints.groupBy("cls").agg(F.min("row").alias("low")), "classes")
    groups = linked_groups(rows, prints, classes.select(F.col("cls").alias("node")), words, least)
    lows = classes.join(groups.withColumnRenamed("node", "cls"), "cls")
    ids = lows.select("cls", "component").join(lows.groupBy("component").agg(F.min("low").alias("component_id")), "component")
    return prints.select("row", "cls").join(ids, "cls").select("row", "component_id")


def keep_representatives(docs: DataFrame, least: float = LEAST, words: int = WORDS, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each group of near copies, chosen as in :func:`simhash.keep_first`."""
    return keep_first(docs, lambda rows: near_copies(rows, least, words), text, key)
