"""Near-duplicates by SimHash with a bit-sliced comparison.

A fingerprint has bit b set if more than half of the text's shingle hashes have it.
Equal fingerprints are one class. Classes are compared as follows:

* The bits are cut into ``radius + 2`` bands. Fingerprints within the radius agree on at
  least two bands, so every pair of bands is a key and pairs meet under one at least.
  Keys with one fingerprint are dropped. A key with many fingerprints is cut again the
  same way by its other bits, which loses no pair either.
* The fingerprints of a key form a block. Its bit planes are stored vertically, one bit a
  fingerprint. One fingerprint is held against 64 at a time: each plane's differences are
  added to carry-save counters, and a word is abandoned once all its lanes exceed the radius.
* A block gives the edges of a spanning forest of its links, never all pairs.

Components of the edges come from repeated minimum labels with pointer jumping.

Texts without words have fingerprint zero and are linked like any other. Null texts count
as empty. Rows with the same id are compared each and answer each; a null id counts as
larger than any other and stays null. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, functions as F

from neardup.llm.common import LOWER, UPPER, run_starts, text_slices
from neardup.session import persist_table

BITS = 64
#: Fingerprints a key may have before it is cut again.
BLOCK = 512
#: (fingerprint, word) comparisons that are made at once.
LANES = 1 << 18
#: Words whose near lanes are listed at once.
PORTION = 1 << 14
#: Values of the bits from the highest down.
BIT_VALUES = np.left_shift(np.uint64(1), np.arange(BITS - 1, -1, -1, dtype=np.uint64))
TO_LOWER = bytes.maketrans(UPPER.encode(), LOWER.encode())


def majority(hashes: list[int] | np.ndarray) -> np.uint64:
    """The bits that more than half of the hashes have."""
    ones = np.zeros(BITS, np.int64)
    for k in range(0, len(hashes), 1 << 16):
        part = np.asarray(hashes[k : k + (1 << 16)]).astype(">u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return BIT_VALUES[2 * ones > len(hashes)].sum(dtype=np.uint64)


def fingerprints(texts: list[bytes], words: int = 3, seed: int = 42) -> np.ndarray:
    """SimHash of each text over shingles of ``words`` words, repeats included."""
    out = np.zeros(len(texts), np.uint64)
    digest = xxhash.xxh64_intdigest
    for i, t in enumerate(texts):
        tokens = t.translate(TO_LOWER).split()
        if not tokens:
            continue
        if len(tokens) <= words:
            hashes = [digest(b" ".join(tokens), seed)]
        else:
            line = b" ".join(tokens)
            ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
            starts = np.r_[0, ends[:-words] + 1]
            hashes = [digest(line[a:b], seed) for a, b in zip(starts.tolist(), ends[words - 1 :].tolist())]
        out[i] = majority(np.array(hashes, np.uint64))
    return out


def fingerprint_table(docs: DataFrame, words: int = 3, seed: int = 42, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, fp) for every row; fp holds the 64 bits as a signed long."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, texts in text_slices(batch.column(1), 8 << 20):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(texts)), pa.array(fingerprints(texts, words, seed).view(np.int64), pa.int64())], ["k", "fp"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, fp long").withColumnRenamed("k", key)


def bands(first: int, width: int, n: int) -> list[tuple[int, int]]:
    """(lowest bit, number of bits) of n bands of nearly equal width."""
    cuts = [first + round(i * width / n) for i in range(n + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:])]


def masks_of(free: list[tuple[int, int]], radius: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """For each pair of bands: its bit mask and the bands that stay free."""
    return [(sum(((1 << w) - 1) << a for a, w in two), [b for b in free if b not in two]) for two in combinations(free, 2)]


def first_masks(radius: int) -> list[tuple[int, list[tuple[int, int]]]]:
    return masks_of(bands(0, BITS, radius + 2), radius)


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def keyed(fps: DataFrame, masks: list[int], *more: Column) -> DataFrame:
    """A row for each mask: (the columns of ``fps``, m: number of the mask, v: the masked bits)."""
    pairs = F.array(*[F.struct(F.lit(i).alias("m"), F.col("fp").bitwiseAND(F.lit(signed(x))).alias("v")) for i, x in enumerate(masks)])
    return fps.select("*", F.inline(pairs))


def bit_sliced_hits(fps: np.ndarray, starts: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (i, j), i < j, within the radius inside the blocks that begin at ``starts``, in portions."""
    sizes = np.diff(np.r_[starts, len(fps)])
    block = np.repeat(np.arange(len(starts)), sizes)
    lane = np.arange(len(fps)) - starts[block]
    n_words = -(-sizes // 64)
    base = np.r_[0, np.cumsum(n_words)]
    # Bit planes: plane b of word w holds bit b of its 64 fingerprints.
    planes = np.zeros((BITS, base[-1]), np.uint64)
    bit = np.uint64(1) << (lane % 64).astype(np.uint64)
    word = base[block] + lane // 64
    for b in range(BITS):
        on = (fps >> np.uint64(b)) & np.uint64(1) == 1
        np.bitwise_or.at(planes[b], word[on], bit[on])
    alive_lanes = np.zeros(base[-1], np.uint64)
    np.bitwise_or.at(alive_lanes, word, bit)
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    # Each fingerprint meets the words of its block from its own on.
    todo = n_words[block] - lane // 64
    upto = np.cumsum(todo)
    begin = 0
    while begin < len(fps):
        end = max(begin + 1, int(np.searchsorted(upto, (upto[begin - 1] if begin else 0) + LANES, "right")))
        n = todo[begin:end]
        query = np.repeat(np.arange(begin, end), n)
        w = word[query] + np.arange(len(query)) - np.repeat(np.cumsum(n) - n, n)
        counters = [np.zeros(len(query), np.uint64) for _ in range(max(1, radius.bit_length()))]
        over = ~alive_lanes[w]
        for b in range(BITS):
            carry = planes[b][w] ^ np.where((fps[query] >> np.uint64(b)) & np.uint64(1) == 1, full, np.uint64(0))
            carry &= ~over
            for k, c in enumerate(counters):
                counters[k], carry = c ^ carry, c & carry
            # A lane is over if it left the counters or its count exceeds the radius.
            over |= carry | above(counters, radius)
            if b % 8 == 7 and (done := over == full).any():
                query, w, over, counters = query[~done], w[~done], over[~done], [c[~done] for c in counters]
                if not len(query):
                    break
        near = np.ascontiguousarray(~over)
        found = np.flatnonzero(near)
        for some in np.split(found, range(PORTION, len(found), PORTION)):
            row, bit_at = np.nonzero(np.unpackbits(near[some].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
            left = query[some][row]
            right = starts[block[left]] + 64 * (w[some][row] - base[block[left]]) + bit_at
            yield left[right > left], right[right > left]
        begin = end


def bit_sliced_links(fps: np.ndarray, starts: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """All pairs of :func:`bit_sliced_hits`."""
    parts = [(np.empty(0, np.int64), np.empty(0, np.int64)), *bit_sliced_hits(fps, starts, radius)]
    left, right = (np.concatenate(x) for x in zip(*parts))
    return left, right


def above(counters: list[np.ndarray], radius: int) -> np.ndarray:
    """Lanes whose binary counter is larger than the radius, from the highest bit down."""
    more, equal = np.zeros_like(counters[0]), ~np.zeros_like(counters[0])
    for k in reversed(range(len(counters))):
        if radius >> k & 1:
            equal = equal & counters[k]
        else:
            more = more | (equal & counters[k])
            equal = equal & ~counters[k]
    return more


def forest(n: int, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges (member, smallest member) of the components of index pairs."""
    label = np.arange(n)
    while len(left):
        low = np.minimum(label[left], label[right])
        before = label.copy()
        np.minimum.at(label, label[left], low)
        np.minimum.at(label, label[right], low)
        np.minimum.at(label, left, low)
        np.minimum.at(label, right, low)
        label = label[label]
        if (label == before).all():
            break
    at = np.flatnonzero(label != np.arange(n))
    return at, label[at]


def whole_keys(batches: Iterator[pa.RecordBatch], n: int) -> Iterator[pa.Table]:
    """Rows sorted by their first ``n`` columns (longs) in tables that hold all rows of each key."""
    rest = None  # the last key may go on in the next batch
    for batch in batches:
        new = pa.Table.from_batches([batch])
        rest = new if rest is None or not rest.num_rows else pa.concat_tables([rest, new]).combine_chunks()
        if not rest.num_rows:
            continue
        same = np.ones(rest.num_rows, bool)
        for c in rest.columns[:n]:
            c = c.to_numpy()
            same &= c == c[-1]
        cut = 0 if same.all() else len(same) - int(np.argmin(same[::-1]))
        if cut:
            yield rest.slice(0, cut)
            rest = rest.slice(cut)
    if rest is not None and rest.num_rows:
        yield rest


def block_edges(blocks: DataFrame, radius: int) -> DataFrame:
    """(a, b) edges from rows (m, p, v, fp); all rows of a key are in one partition and sorted by it."""

    def edges(m: np.ndarray, p: np.ndarray, v: np.ndarray, fps: np.ndarray) -> pa.RecordBatch:
        starts = np.flatnonzero(np.r_[True, (m[1:] != m[:-1]) | (p[1:] != p[:-1]) | (v[1:] != v[:-1])])
        at, to = forest(len(fps), *bit_sliced_links(fps.view(np.uint64), starts, radius))
        return pa.RecordBatch.from_arrays([pa.array(fps[at], pa.int64()), pa.array(fps[to], pa.int64())], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in whole_keys(batches, 3):
            yield edges(*[c.to_numpy() for c in part.columns])

    return blocks.select("m", "p", "v", "fp").mapInArrow(run, "a long, b long")


def fingerprint_edges(classes: DataFrame, radius: int = 2, block: int = BLOCK) -> DataFrame:
    """Edges that connect all distinct fingerprints within ``radius`` bits of each other."""
    top = first_masks(radius)
    masks = [m for m, _ in top]
    rows = keyed(classes.select("fp"), masks).withColumn("p", F.lit(0).cast("long"))
    sizes = rows.groupBy("m", "p", "v").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
    sizes = persist_table(sizes, "block-sizes")
    rows = rows.join(sizes, ["m", "p", "v"])
    small = rows.filter(F.col("n") <= block).select("m", "p", "v", "fp")
    parts = [small]
    large = rows.filter(F.col("n") > block)
    if not sizes.filter(F.col("n") > block).isEmpty():
        # Cut each large key by pairs of bands of its free bits: within the radius two agree again.
        for i, (mask, free) in enumerate(top):
            sub = [m for a, w in [(0, 0)] for m, _ in masks_of(sub_bands(free, radius + 2), radius)]
            cut = keyed(large.filter(F.col("m") == i).select("fp", F.col("v").alias("p")), sub)
            parts.append(cut.select((F.col("m") + 1000 * (i + 1)).alias("m"), "p", "v", "fp"))
    blocks = reduce(DataFrame.unionByName, parts)
    n = int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return block_edges(blocks.repartition(n, "m", "p", "v").sortWithinPartitions("m", "p", "v"), radius).distinct()


def sub_bands(free: list[tuple[int, int]], n: int) -> list[tuple[int, int]]:
    """The free bands, each cut in two if there are too few."""
    while len(free) < n:
        free = [x for a, w in free for x in ((a, w // 2), (a + w // 2, w - w // 2))]
    return free


def components(nodes: DataFrame, edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node that edges (a, b) reach. ``nodes`` has one column, node.

    Minimum labels of neighbours, then pointer jumping; each round is written to the shared folder.
    """
    both = persist_table(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).filter("a <> b").distinct(), "edges")
    if both.isEmpty():
        return nodes.select("node", F.col("node").alias("component"))
    labels = persist_table(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("component")), "labels")
    for _ in range(rounds):
        heard = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("heard"))
        step = labels.join(heard, "node").select("node", F.col("component").alias("old"), F.least("component", "heard").alias("near"))
        # The label of the label; hooks of old roots come along as they are nodes too.
        jump = labels.select(F.col("node").alias("near"), F.col("component").alias("far"))
        hooks = step.groupBy(F.col("old").alias("near")).agg(F.min("near").alias("hook"))
        new = persist_table(
            step.join(jump, "near", "left").join(hooks, "near", "left").select("node", "old", F.least("near", F.coalesce("far", "near"), F.coalesce("hook", "near")).alias("component")),
            "labels",
        )
        labels = new.select("node", "component")
        if new.filter("old <> component").isEmpty():
            break
    else:
        raise RuntimeError(f"no end after {rounds} rounds")
    return nodes.join(labels, "node", "left").select("node", F.coalesce("component", "node").alias("component"))


def near_duplicates(docs: DataFrame, radius: int = 2, words: int = 3, seed: int = 42, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, fingerprint, component_id): the smallest id that links within ``radius`` bits reach."""
    prints = persist_table(fingerprint_table(docs, words, seed, text, key), "fingerprints")
    classes = persist_table(prints.groupBy("fp").agg(F.min(key).alias("low")), "classes")
    edges = fingerprint_edges(classes, radius)
    comp = components(classes.select(F.col("fp").alias("node")), edges)
    lows = classes.join(comp, classes.fp == comp.node).select("fp", "component", "low")
    best = lows.groupBy("component").agg(F.min("low").alias("component_id"))
    ids = lows.select("fp", "component").join(best, "component").select("fp", "component_id")
    return prints.join(ids, "fp").select(key, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, find: Callable[[DataFrame], DataFrame], text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each component that ``find`` makes, (row, component_id) from (row, text): that of the smallest id (null ids last), then of the smallest text hash."""
    names = ["no_id", "id", "text_hash"]
    # The row travels as one struct, so that no name of its columns can clash.
    own = docs.select(F.struct(*docs.columns).alias("all"), F.col(key).isNull().alias("no_id"), F.col(key).alias("id"), F.xxhash64(text).alias("text_hash"))
    found = persist_table(find(own.select(F.struct(*names).alias("row"), F.col("all")[text].alias("text"))), "components")
    others = found.filter(~F.col("row").eqNullSafe(F.col("component_id"))).select("row").distinct().select("row.*")
    cond = reduce(Column.__and__, [own[c].eqNullSafe(others[c]) for c in names])
    kept = own.join(others.hint("merge"), cond, "left_anti")
    if not found.groupBy("row").count().filter("count > 1").isEmpty():  # the same row twice
        kept = kept.dropDuplicates(names)
    return kept.select("all.*")


def keep_representatives(docs: DataFrame, radius: int = 2, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each component of :func:`near_duplicates`."""
    return keep_first(docs, lambda rows: near_duplicates(rows, radius, key="row"), text, key)


def keep_similar(docs: DataFrame, words: int = 5, least: float = 0.8, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each group of near copies: fingerprints find them, resemblance of at least ``least`` links them (:mod:`near_copies`)."""
    from neardup.llm.near_copies import keep_representatives

    return keep_representatives(docs, least, words, text, key)
