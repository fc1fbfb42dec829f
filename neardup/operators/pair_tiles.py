"""Counts over all pairs of documents, and pairs above a low resemblance, with only tiles on disk.

A tile is one row: documents with the sizes of their sets, and each value once with the documents that
have it. One of each class of equal documents is in a tile, with a weight. A task gets two tiles by a Cartesian
product, makes the matrix of what their sets share, and keeps counts or the few pairs that are wanted.
Values of one document alone count in sizes and are left out.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from math import ceil

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from neardup.operators.near_join import CELLS, cell_levels, shingle_sets
from neardup.operators.shingle import shingle_array
from neardup.operators.similarity import expand_pairs
from neardup.session import discard, persist_table, release

#: Documents and values that a tile has at most, unless one document has more values.
ROWS, VALUES = 2048, 1 << 19
#: Values of many documents that are multiplied as a matrix.
COMMON = 512
#: Documents that are cut into values at once, and entries of lists that are looked at together.
SLICE, SPREAD = 512, 1 << 21
#: Pairs of documents that leave a task at once.
BATCH = 1 << 18
#: Tiles are read in so many parts at least, and in one for so many tiles.
PARTS, PER_PART = 12, 4
#: Tiles that a task keeps ready.
HELD = 6
KINDS = {"id": np.int64, "size": np.int64, "c": np.int64, "v": np.uint64, "l": np.int32, "o": np.uint16, "head": np.uint8, "words": np.uint32, "n_words": np.int64, "m": np.uint32, "n": np.int32, "key": np.int64, "members": np.int64}

Sets = Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray]]


class Tile:
    """Documents ``id`` with sizes of sets and weights ``c``; sorted values ``v``, how many documents have each (``l``), and which (``o``)."""

    def __init__(self, row: dict):
        for name, kind in KINDS.items():
            setattr(self, name, np.frombuffer(row[name], kind) if row.get(name) is not None else None)
        self.many, self.often = None, None

    def part(self, rows: np.ndarray, keep: np.ndarray | None = None) -> Tile:
        """The tile with ``rows`` alone, and with the entries of lists in ``keep``."""
        out = Tile({})
        place = np.full(len(self.id), -1)
        place[rows] = np.arange(len(rows))
        o, at = place[self.o], np.repeat(np.arange(len(self.v)), self.l)
        good = o >= 0 if keep is None else (o >= 0) & keep
        n = np.bincount(at[good], minlength=len(self.v))
        out.id, out.size, out.c = self.id[rows], self.size[rows], self.c[rows]
        out.v, out.l, out.o = self.v[n > 0], n[n > 0], o[good]
        return out

    def common(self, values: np.ndarray) -> None:
        """Sets ``values`` apart as a matrix."""
        at = np.minimum(np.searchsorted(values, self.v), max(0, len(values) - 1))
        self.often = values[at] == self.v if len(values) else np.zeros(len(self.v), bool)
        entries = np.repeat(self.often, self.l)
        self.many = np.zeros((len(self.id), max(1, len(values))), np.float32)
        self.many[self.o[entries], np.repeat(at, self.l)[entries]] = 1


def shared(x: Tile, y: Tile, values: np.ndarray) -> np.ndarray:
    """Matrix of how many values the sets of two tiles share; exact, as counts of common ones are small whole numbers."""
    for tile in (x, y):
        if tile.many is None:
            tile.common(values)
    both, m = (x.many @ y.many.T).astype(np.int32), len(y.id)
    if not len(y.v):
        return both
    at = np.minimum(np.searchsorted(y.v, x.v), len(y.v) - 1)
    hit = (y.v[at] == x.v) & ~x.often
    own, run = x.o[np.repeat(hit, x.l)].astype(np.int64) * m, np.repeat(at[hit], x.l[hit])
    n, start, lists = y.l[run].astype(np.int64), np.cumsum(y.l, dtype=np.int64) - y.l, y.o.astype(np.int64)
    upto = np.cumsum(n)
    cuts = np.unique(np.r_[0, np.searchsorted(upto, np.arange(SPREAD, upto[-1] if len(upto) else 0, SPREAD)), len(n)])
    flat = both.reshape(-1)
    for i, j in zip(cuts[:-1], cuts[1:]):
        k = n[i:j]
        place = np.repeat(start[run[i:j]] - (np.cumsum(k) - k), k) + np.arange(k.sum())
        flat += np.bincount(np.repeat(own[i:j], k) + lists[place], minlength=len(flat)).astype(np.int32)
    return both


def of_texts(alpha: int) -> Sets:
    return lambda b: shingle_sets(b.column("t"), alpha)


def of_lists(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """(row, value) of lists ``s`` of distinct values of 0 or above."""
    s = b.column("s")
    return np.repeat(np.arange(len(s)), s.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)), s.flatten().to_numpy(zero_copy_only=False).astype(np.uint64)


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(words of each text, 32 bits for each word in order)"""
    lists = pc.split_pattern(texts, " ")
    words = lists.flatten().dictionary_encode()
    each = np.array([zlib.crc32(w.encode()) for w in words.dictionary.to_pylist()], np.uint32)
    return lists.value_lengths().to_numpy(zero_copy_only=False), each[words.indices.to_numpy(zero_copy_only=False)]


def packed(docs: DataFrame, sets: Sets, levels: np.ndarray, with_words: bool = False, copies: bool = False, made_of: Callable[[DataFrame], DataFrame] | None = None, with_members: bool = False) -> DataFrame:
    """Written tiles (tile, lo, hi and columns of KINDS) of (id, c, order and what ``sets`` reads), by ``order``; lo and hi are the smallest and the largest set. With members: also of key and the list of ``c`` members.

    Values that no other document has are left out, with ``copies`` those of one document without copies. ``made_of``
    adds columns behind the shuffle.
    """
    spark, cols = docs.sparkSession, ["id", "size", "c", "v", "l", "o"] + ["n_words", "words"] * with_words + ["key", "members"] * with_members
    table = spark.sparkContext.broadcast(levels)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once = table.value <= 1
        held: dict[str, list] = {c: [] for c in ("id", "size", "c", "h", "row", "n_words", "words", "key", "members")}
        rows = values = 0

        def out() -> pa.RecordBatch:
            got = {c: np.concatenate(x) for c, x in held.items() if x}
            order = np.argsort(got["h"], kind="stable")
            h = got["h"][order]
            first = np.flatnonzero(np.r_[True, h[1:] != h[:-1]]) if len(h) else np.empty(0, np.int64)
            got |= {"v": h[first], "l": np.diff(np.r_[first, len(h)]), "o": got["row"][order]}
            return pa.RecordBatch.from_pydict({"lo": pa.array([int(got["size"].min())]), "hi": pa.array([int(got["size"].max())])} | {c: pa.array([got[c].astype(KINDS[c]).tobytes()], pa.binary()) for c in cols})

        for whole in batches:
            for k in range(0, whole.num_rows, SLICE):
                b = whole.slice(k, SLICE)
                row, h = sets(b)
                size = np.bincount(row, minlength=b.num_rows)
                ids, c = b.column("id").to_numpy(), b.column("c").to_numpy()
                keep = ~once[(h & np.uint64(CELLS - 1)).astype(np.int64)] | (copies & (c[row] > 1))
                row, h = row[keep], h[keep]
                n = np.bincount(row, minlength=b.num_rows)
                end = np.cumsum(n)
                n_words, words = word_hashes(b.column("t")) if with_words else (None, None)
                word_end = np.cumsum(n_words) if with_words else None
                key, members = (b.column("key").to_numpy(), b.column("members").flatten().to_numpy(zero_copy_only=False)) if with_members else (None, None)
                member_end = np.cumsum(c)
                for i in range(b.num_rows):
                    if rows and (rows == ROWS or values + n[i] > VALUES):
                        yield out()
                        held, rows, values = {c: [] for c in held}, 0, 0
                    held["id"].append(ids[i : i + 1])
                    held["size"].append(size[i : i + 1])
                    held["c"].append(c[i : i + 1])
                    held["h"].append(h[end[i] - n[i] : end[i]])
                    held["row"].append(np.full(n[i], rows))
                    if with_words:
                        held["n_words"].append(n_words[i : i + 1])
                        held["words"].append(words[word_end[i] - n_words[i] : word_end[i]])
                    if with_members:
                        held["key"].append(key[i : i + 1])
                        held["members"].append(members[member_end[i] - c[i] : member_end[i]])
                    rows, values = rows + 1, values + int(n[i])
        if rows:
            yield out()

    parts = max(PARTS, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = docs.repartitionByRange(parts, "order", "id").sortWithinPartitions("order", "id")
    made = (dealt if made_of is None else made_of(dealt)).mapInArrow(cut, "lo long, hi long, " + ", ".join(f"{c} binary" for c in cols)).withColumn("tile", F.monotonically_increasing_id())
    tiles = persist_table(made, "tiles")
    release(spark)
    return tiles


def common_values(tiles: DataFrame) -> np.ndarray:
    """Up to COMMON values that many documents have, sorted. Which ones they are decides on the work, not on the result."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for v, n in zip(b.column("v").to_pylist(), b.column("l").to_pylist()):
                v, n = np.frombuffer(v, np.int64), np.frombuffer(n, np.int32)
                top = np.argsort(-n, kind="stable")[: 2 * COMMON]
                yield pa.RecordBatch.from_pydict({"v": v[top], "n": n[top].astype(np.int64)})

    most = tiles.select("v", "l").mapInArrow(count, "v long, n long").groupBy("v").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "v").limit(COMMON)
    return np.sort(np.array([r["v"] for r in most.collect()], np.int64).astype(np.uint64))  # COMMON rows


def each_pair(tiles: DataFrame, run: Callable[[Tile, Tile, bool], Iterator[dict] | None], done: Callable[[], dict] | None, schema: str, t: float = 0.0) -> DataFrame:
    """What ``run`` gives for its pairs of tiles, each two, and each with itself (then with True), and ``done`` of every task behind them. Pairs of tiles whose sizes cannot reach ``t`` are left out."""
    count = tiles.count()
    parts = max(1, min(count, max(PARTS, -(-count // PER_PART))))
    cols = [c for c in tiles.columns if c in KINDS]
    side = lambda k: tiles.coalesce(parts).select(*[F.col(c).alias(f"{c}_{k}") for c in tiles.columns])
    # Of (x, y) and (y, x) one is taken, so that tasks have the same number of each.
    once = "(tile_a = tile_b or (pmod(tile_a + tile_b, 2) = 0) = (tile_a < tile_b))"
    sized = f"hi_a >= {t!r} * lo_b - 1e-6 and hi_b >= {t!r} * lo_a - 1e-6"

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, Tile] = {}
        for b in batches:
            for r in range(b.num_rows):
                two = []
                for k in "ab":
                    tile = b.column(f"tile_{k}")[r].as_py()
                    one = held.pop(tile, None) or Tile({c: b.column(f"{c}_{k}")[r].as_py() for c in cols})
                    one.tile, held[tile] = tile, one  # the last ones used stand last
                    two.append(one)
                while len(held) > HELD:
                    del held[next(iter(held))]
                for out in run(*two, two[0] is two[1]) or ():
                    yield pa.RecordBatch.from_pydict(out)
        if done is not None:
            yield pa.RecordBatch.from_pydict(done())

    tiles.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    return side("a").crossJoin(side("b")).filter(f"{once} and {sized}").mapInArrow(score, schema)


def upper(x: np.ndarray, inside: bool) -> np.ndarray:
    """``x`` with pairs of a tile with itself taken once."""
    return np.triu(x, 1) if inside else x


def classes_of(docs: DataFrame, *by: str) -> DataFrame:
    """(id of the first, c: how many) of each class of equal columns ``by``."""
    return docs.groupBy(*by).agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("c")).select("id", "c")


def ordered_texts(texts: DataFrame, classes: DataFrame) -> DataFrame:
    """Written (id, c, t, order) of classes (id, c); the order is that of their numbers of words."""
    return persist_table(texts.join(classes, "id").select("id", "c", "t", F.size(F.split("t", " ")).alias("order")), "class-texts", compression="zstd")


# Areas


def places(tiles: DataFrame) -> DataFrame:
    """(id, tile, row) of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for tile, ids in zip(b.column("tile").to_pylist(), b.column("id").to_pylist()):
                ids = np.frombuffer(ids, np.int64)
                yield pa.RecordBatch.from_pydict({"id": ids, "tile": np.full(len(ids), tile), "row": np.arange(len(ids), dtype=np.int32)})

    return tiles.select("tile", "id").mapInArrow(run, "id long, tile long, row int")


def asked_rows(tiles: DataFrame, pairs: DataFrame):
    """Broadcast rows of ``pairs`` by their two tiles, packed. What goes through the driver is four bytes a pair."""
    at = persist_table(places(tiles), "places")
    ends = pairs.join(at.select(F.col("id").alias("id_a"), F.col("tile").alias("i"), F.col("row").alias("p")), "id_a").join(at.select(F.col("id").alias("id_b"), F.col("tile").alias("j"), F.col("row").alias("q")), "id_b")

    def pack(group: pa.Table) -> pa.Table:
        rows = lambda c: pa.array([group.column(c).to_numpy().astype(np.uint16).tobytes()], pa.binary())
        return pa.table({"i": group.column("i")[:1], "j": group.column("j")[:1], "p": rows("p"), "q": rows("q")})

    lists = ends.select("i", "j", "p", "q").groupBy("i", "j").applyInArrow(pack, "i long, j long, p binary, q binary").collect()
    return tiles.sparkSession.sparkContext.broadcast({(r["i"], r["j"]): (bytes(r["p"]), bytes(r["q"])) for r in lists})


def scores_of(tiles: DataFrame, values: np.ndarray, pairs: DataFrame) -> DataFrame:
    """(score, n) of given pairs of classes, by weight."""
    asked = asked_rows(tiles, pairs)
    found: dict[float, int] = {}

    def run(x: Tile, y: Tile, inside: bool) -> None:
        for (a, b), (s, u) in {(x.tile, y.tile): (x, y), (y.tile, x.tile): (y, x)}.items():
            p, q = (np.frombuffer(z, np.uint16) for z in asked.value.get((a, b), (b"", b"")))
            if not len(p):
                continue
            (p, at_p), (q, at_q) = np.unique(p, return_inverse=True), np.unique(q, return_inverse=True)
            left, right = s.part(p), u.part(q)
            both = shared(left, right, values)[at_p, at_q]
            score = both / np.maximum(1, left.size[at_p] + right.size[at_q] - both)
            kinds, k = np.unique(score, return_inverse=True)
            for z, n in zip(kinds.tolist(), np.bincount(k, left.c[at_p] * right.c[at_q]).astype(np.int64).tolist()):
                found[z] = found.get(z, 0) + n

    def done() -> dict:
        return {"score": pa.array(list(found), pa.float64()), "n": pa.array(list(found.values()), pa.int64())}

    return each_pair(tiles, run, done, "score double, n long").groupBy("score").agg(F.sum("n").alias("n"))


def counts_at(tiles: DataFrame, values: np.ndarray, levels: np.ndarray) -> DataFrame:
    """(k, n): how many pairs score ``levels[k // 2]`` (even ``k``) or between that and the next level (odd ``k``); those below the first are left out, and those that share nothing."""
    least, counts = float(levels[0]), np.zeros(2 * len(levels), np.int64)

    def run(x: Tile, y: Tile, inside: bool) -> None:
        both = shared(x, y, values)
        sizes = x.size[:, None] + y.size[None, :]
        i, j = np.nonzero(upper((both > 0) & (both * (1 + least) >= least * sizes - 1e-6), inside))
        both = both[i, j]
        score = both / (sizes[i, j] - both)
        k = np.searchsorted(levels, score, "right") - 1
        good = k >= 0
        k, score, weight = k[good], score[good], (x.c[i] * y.c[j])[good]
        counts[:] += np.bincount(2 * k + (levels[k] != score), weight, len(counts)).astype(np.int64)

    def done() -> dict:
        k = np.flatnonzero(counts)
        return {"k": k, "n": counts[k]}

    return each_pair(tiles, run, done, "k long, n long", least).groupBy("k").agg(F.sum("n").alias("n"))


def area_histogram(words: DataFrame, near: DataFrame, members: DataFrame, alpha: int = 2) -> DataFrame:
    """(score, pos, neg) that has the area under the ROC curve of all pairs of (id, tokens) against a standard: pairs ``near`` of its classes, and its ``members`` (id, rep).

    Scores of the standard's pairs are exact, and how many others are equal, between two of them, or below all. A level stands for the pairs behind it.
    """
    spark = words.sparkSession
    texts = persist_table(words.select("id", F.array_join("tokens", " ").alias("t")).withColumn("d", F.md5("t")), "texts", compression="zstd")
    # A class is equal in words and in the standard.
    keyed = texts.select("id", "d").join(members, "id", "left")
    classes = persist_table(keyed.groupBy("d", "rep").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("c")), "classes")
    own = classes.filter("rep is not null").select("id", "rep")
    pairs = persist_table(expand_pairs(near, own).select("id_a", "id_b"), "gold")
    docs = ordered_texts(texts.select("id", "t"), classes.select("id", "c"))
    levels, _ = cell_levels(docs, alpha)
    tiles = packed(docs, of_texts(alpha), levels)
    values = common_values(tiles)
    # Pairs inside a class score 1, or 0 if they have no shingle.
    same = docs.filter("c > 1").join(own, "id", "left").select((F.size(F.split("t", " ")) >= alpha).cast("double").alias("score"), F.expr("c * (c - 1) div 2").alias("n"), F.col("rep").isNotNull().alias("gold"))
    same = persist_table(same.groupBy("score", "gold").agg(F.sum("n").alias("n")), "same")
    pos = persist_table(scores_of(tiles, values, pairs).union(same.filter("gold").select("score", "n")).groupBy("score").agg(F.sum("n").alias("pos")), "pos")
    at = np.array(sorted(r["score"] for r in pos.select("score").collect()))  # a row for each score of the standard
    n = classes.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n")).first()["n"]  # one row
    if not len(at):
        return spark.createDataFrame([(0.0, 0, n * (n - 1) // 2)], "score double, pos long, neg long")
    top = same.filter("score > 0").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]  # one row
    counted = {r["k"]: r["n"] for r in counts_at(tiles, values, at).collect()}
    k = 2 * len(at) - 2 if at[-1] == 1 else 2 * len(at) - 1
    counted[k] = counted.get(k, 0) + top
    gold = {r["score"]: r["pos"] for r in pos.collect()}
    rest, between = n * (n - 1) // 2 - sum(counted.values()), np.r_[(at[1:] + at[:-1]) / 2, (at[-1] + 2) / 2]
    pairs_at: dict[float, int] = {0.0: rest}
    for i, s in enumerate(at.tolist()):
        pairs_at[s] = pairs_at.get(s, 0) + counted.get(2 * i, 0)
        if 2 * i + 1 in counted:
            pairs_at[float(between[i])] = counted[2 * i + 1]
    return spark.createDataFrame([(s, gold.get(s, 0), m - gold.get(s, 0)) for s, m in pairs_at.items()], "score double, pos long, neg long")


# Work


def with_heads(tiles: DataFrame, t: float) -> DataFrame:
    """Written ``tiles`` with ``head``: which entries are of values of several documents and among the first that sets of resemblance ``t`` must meet in, rare ones first.

    Values are counted by tile and part of the values, packed.
    """
    parts, spark = int(tiles.sparkSession.conf.get("spark.sql.shuffle.partitions")), tiles.sparkSession

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                x = Tile({c: b.column(c)[r].as_py() for c in ("c", "v", "l", "o")})
                df = np.bincount(np.repeat(np.arange(len(x.v)), x.l), x.c[x.o], len(x.v)).astype(np.int32)
                part = (x.v % np.uint64(parts)).astype(np.int64)
                for k in np.unique(part):
                    yield pa.RecordBatch.from_pydict({"part": [int(k)], "tile": [b.column("tile")[r].as_py()], "v": pa.array([x.v[part == k].tobytes()], pa.binary()), "df": pa.array([df[part == k].tobytes()], pa.binary())})

    def add(group: pa.Table) -> pa.Table:
        lists = [np.frombuffer(x, np.uint64) for x in group.column("v").to_pylist()]
        values, at = np.unique(np.concatenate(lists), return_inverse=True)
        df = np.bincount(at, np.concatenate([np.frombuffer(x, np.int32) for x in group.column("df").to_pylist()]), len(values)).astype(np.int32)
        return pa.table({"tile": group.column("tile"), "part": group.column("part"), "df": pa.array([x.tobytes() for x in np.split(df[at], np.cumsum([len(x) for x in lists])[:-1])], pa.binary())})

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                row = {c: b.column(c)[r].as_py() for c in b.schema.names}
                x = Tile(row)
                part, df = (x.v % np.uint64(parts)).astype(np.int64), np.ones(len(x.v), np.int64)
                for y in row["s"] or []:
                    df[part == y["part"]] = np.frombuffer(y["df"], np.int32)
                at = np.repeat(np.arange(len(x.v)), x.l)
                order = np.lexsort((x.v[at], df[at], x.o))
                n = np.bincount(x.o, minlength=len(x.id))
                # Values that were left out are of one document and come first.
                rank = np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n) + 1 + np.repeat(x.size - n, n)
                head = np.zeros(len(at), np.uint8)
                head[order] = rank <= np.repeat(x.size - np.ceil(t * x.size - 1e-9) + 1, n)
                head &= (df[at] > 1).astype(np.uint8)
                yield pa.RecordBatch.from_pydict({"lo": [row["lo"]], "hi": [row["hi"]]} | {c: pa.array([row[c]], pa.binary()) for c in ("id", "size", "c", "v", "l", "o")} | {"head": pa.array([head.tobytes()], pa.binary()), "tile": [row["tile"]]})

    counted = tiles.select("tile", "c", "v", "l", "o").mapInArrow(own, "part long, tile long, v binary, df binary").groupBy("part").applyInArrow(add, "tile long, part long, df binary")
    counted = persist_table(counted, "value-counts", compression="zstd")
    release(spark)
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    joined = tiles.join(counted.groupBy("tile").agg(F.collect_list(F.struct("part", "df")).alias("s")), "tile", "left")
    out = persist_table(joined.mapInArrow(mark, "lo long, hi long, id binary, size binary, c binary, v binary, l binary, o binary, head binary, tile long"), "tiles", compression="zstd")
    release(spark)
    discard(tiles, counted)
    return out


def work_counts(words: DataFrame, t: float, alpha: int = 2) -> DataFrame:
    """(step, pairs): how many pairs of (id, tokens) share a shingle, meet in heads as in :func:`neardup.operators.similarity.prefix_candidates`, and reach ``t``. No pair is made."""
    texts = persist_table(words.select("id", F.array_join("tokens", " ").alias("t")).withColumn("d", F.md5("t")), "texts", compression="zstd")
    docs = ordered_texts(texts.select("id", "t"), classes_of(texts, "d"))
    discard(texts)
    release(words.sparkSession)
    lists = lambda x: x.select("id", "c", F.coalesce(shingle_array(F.split("t", " "), alpha), F.array().cast("array<long>")).alias("s"))
    levels, _ = cell_levels(lists(docs), alpha, of_lists, "s")
    tiles = with_heads(packed(docs, of_lists, levels, copies=True, made_of=lists), t)
    values = common_values(tiles)
    counts = {"sharing": 0, "prefix_candidates": 0, "accepted": 0}

    def head(x: Tile) -> Tile:
        if not hasattr(x, "heads"):
            x.heads = x.part(np.arange(len(x.id)), x.head > 0)
        return x.heads

    def run(x: Tile, y: Tile, inside: bool) -> None:
        both, n, m = shared(x, y, values), x.size[:, None], y.size[None, :]
        meet = (shared(head(x), head(y), values) > 0) & (n >= t * m - 1e-9) & (m >= t * n - 1e-9)
        near = (both * (1 + t) >= t * (n + m) - 1e-6) & (both > 0)
        i, j = np.nonzero(near)
        near[i, j] = both[i, j] / (x.size[i] + y.size[j] - both[i, j]) >= t
        single = (x.c == 1).all() and (y.c == 1).all()
        for step, good in (("sharing", both > 0), ("prefix_candidates", meet), ("accepted", near)):
            good = upper(good, inside)
            counts[step] += int(np.count_nonzero(good)) if single else int(x.c.astype(np.float64) @ (good.astype(np.float64) @ y.c))

    def done() -> dict:
        return {"step": list(counts), "pairs": list(counts.values())}

    # Copies share all their shingles, and so heads.
    same = docs.filter((F.col("c") > 1) & (F.size(F.split("t", " ")) >= alpha)).select(F.explode(F.array(*map(F.lit, counts))).alias("step"), F.expr("c * (c - 1) div 2").alias("pairs"))
    return each_pair(tiles, run, done, "step string, pairs long").union(same).groupBy("step").agg(F.sum("pairs").alias("pairs"))


# Near texts


def edit_candidates(docs: DataFrame, least: float, t: float, alpha: int = 2) -> DataFrame:
    """(id_a, id_b): pairs of written (id, c, t, order), distinct texts, with a resemblance of at least ``least`` and words in common enough for a word edit similarity of ``t``. Written; loses none of these.

    Two lists of words at most (1 - t) of the longer one's words apart share at least t of its words, repeats counted.
    """
    levels, _ = cell_levels(docs, alpha)
    tiles = packed(docs, of_texts(alpha), levels, with_words=True)
    values = common_values(tiles)
    found: list[tuple[np.ndarray, np.ndarray]] = []

    def bag(x: Tile, i: int) -> np.ndarray:
        """The words of a document, the k-th occurrence of one as a value of its own; sorted."""
        if not hasattr(x, "bags"):
            x.bags, x.end = {}, np.cumsum(x.n_words)
        if i not in x.bags:
            w = np.sort(x.words[x.end[i] - x.n_words[i] : x.end[i]]).astype(np.uint64)
            first = np.flatnonzero(np.r_[True, w[1:] != w[:-1]])
            x.bags[i] = w << np.uint64(32) | (np.arange(len(w)) - np.repeat(first, np.diff(np.r_[first, len(w)]))).astype(np.uint64)
        return x.bags[i]

    def run(x: Tile, y: Tile, inside: bool) -> None:
        both, sizes = shared(x, y, values), x.size[:, None] + y.size[None, :]
        n, m = x.n_words[:, None], y.n_words[None, :]
        good = (both / np.maximum(1, sizes - both) >= least) & (np.minimum(n, m) >= t * np.maximum(n, m) - 1e-9)
        i, j = np.nonzero(upper(good, inside))
        keep = np.zeros(len(i), bool)
        for k, (p, q) in enumerate(zip(i.tolist(), j.tolist())):
            a, b = bag(x, p), bag(y, q)
            at = np.minimum(np.searchsorted(b, a), len(b) - 1)
            keep[k] = np.count_nonzero(b[at] == a) >= t * max(len(a), len(b)) - 1e-9
        found.append((x.id[i[keep]], y.id[j[keep]]))

    def done() -> dict:
        a, b = (np.concatenate([np.empty(0, np.int64), *z]) for z in (zip(*found) if found else ((), ())))
        return {"id_a": np.minimum(a, b), "id_b": np.maximum(a, b)}

    return persist_table(each_pair(tiles, run, done, "id_a long, id_b long", least), "candidates")


# Pairs of documents


def runs(start: np.ndarray, n: np.ndarray) -> np.ndarray:
    """``n`` places from each ``start`` on."""
    return np.repeat(start - (np.cumsum(n) - n), n) + np.arange(n.sum())


def member_pairs(x: Tile, y: Tile, i: np.ndarray, j: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids of all members of classes ``i`` with those of ``j``, about BATCH at once."""
    first_x, first_y = np.cumsum(x.c) - x.c, np.cumsum(y.c) - y.c
    for k in range(0, len(i), BATCH):
        n = x.c[i[k : k + BATCH]]
        a, other = x.members[runs(first_x[i[k : k + BATCH]], n)], np.repeat(j[k : k + BATCH], n)
        n = y.c[other]
        upto = np.cumsum(n)
        cuts = np.unique(np.r_[0, np.searchsorted(upto, np.arange(BATCH, upto[-1] if len(upto) else 0, BATCH)), len(n)])
        for p, q in zip(cuts[:-1], cuts[1:]):
            yield np.repeat(a[p:q], n[p:q]), y.members[runs(first_y[other[p:q]], n[p:q])]


def resembling(docs: DataFrame, least: float, alpha: int = 2) -> DataFrame:
    """(id_a, id_b) of (id, key, t): pairs whose words ``t`` reach a resemblance of ``least``, above 0, and whose keys are different or 0.

    A class is equal in words and key. Its members are in the tile, so that their pairs are made where two tiles are compared.
    """
    if not 0 < least <= 1:
        raise ValueError("resemblance above 0, up to 1")
    spark = docs.sparkSession
    texts = persist_table(docs.filter(F.size(F.split("t", " ")) >= alpha).select("id", "key", "t", F.md5("t").alias("d")), "texts", compression="zstd")
    classes = persist_table(texts.groupBy("d", "key").agg(F.min("id").alias("id"), F.sort_array(F.collect_list("id")).alias("members")).select("id", "members", F.size("members").cast("long").alias("c")), "classes")
    firsts = texts.select("id", "key", "t").join(classes, "id").select("id", "c", "key", "members", "t", F.size(F.split("t", " ")).alias("order"))
    firsts = persist_table(firsts, "class-texts", compression="zstd")
    release(spark)
    discard(texts, classes)
    levels, _ = cell_levels(firsts, alpha)
    tiles = packed(firsts, of_texts(alpha), levels, with_members=True)
    discard(firsts)
    values = common_values(tiles)

    def run(x: Tile, y: Tile, inside: bool) -> Iterator[dict]:
        both = shared(x, y, values)
        # Few pairs have what the smallest sets would need.
        need = max(1, ceil(least * (int(x.size.min()) + int(y.size.min())) / (1 + least) - 1e-6))
        i, j = np.divmod(np.flatnonzero(both.reshape(-1) >= need), len(y.id))
        common = both[i, j]
        good = (common / (x.size[i] + y.size[j] - common) >= least) & ((x.key[i] != y.key[j]) | (x.key[i] == 0))
        if inside:
            good &= i < j
        found = [member_pairs(x, y, i[good], j[good])]
        if inside:  # members of one class
            own = np.flatnonzero((x.c > 1) & (x.key == 0))
            found.append(((a[a < b], b[a < b]) for a, b in member_pairs(x, x, own, own)))
        for some in found:
            for a, b in some:
                yield {"id_a": np.minimum(a, b), "id_b": np.maximum(a, b)}

    return each_pair(tiles, run, None, "id_a long, id_b long", least)
