"""Scores of all pairs of pages under many filters at once, with only tiles on disk.

A filter drops blocks of fewer than some words, and then frequent shingles. A page's shingles are in its tile once,
each with a bit for every least size of a block under which the page has it; the bits are cleared where a cutoff drops the
shingle. Two tiles give what their sets share for one least size after the other: only what changes is counted
again. Counts by score, or the pairs that reach a threshold, leave a task.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from math import ceil

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from neardup.operators import pair_tiles as P
from neardup.operators.near_join import mixed
from neardup.operators.pair_tiles import Tile
from neardup.session import checked_broadcast, discard, persist_table, release

#: Documents and values that a tile has at most, unless one document has more values.
ROWS, VALUES = 1024, 1 << 20
#: Documents that are cut into shingles at once, and values that a part of the count of frequencies should have.
SLICE, PART = 256, 1 << 20
#: Entries of lists that are looked at together.
SPREAD = 1 << 20
STEP = 0.05
TILE = "dev boolean, lo long, hi long, id binary, v binary, l binary, o binary, m binary, n binary, tile long"


def masked_shingles(blocks: pa.Array, leasts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, hash, bits) of the distinct shingles of two words of lists of blocks, whose words have single spaces between them; bit k: it is there if only blocks of ``leasts[k]`` words stay. By row, then hash."""
    doc = np.repeat(np.arange(len(blocks)), blocks.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    lists = pc.split_pattern(blocks.flatten(), " ")
    size = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    words = lists.flatten().dictionary_encode()
    each = np.array([int.from_bytes(hashlib.blake2b(w.encode(), digest_size=8).digest(), "little") for w in words.dictionary.to_pylist()], np.uint64)
    h = each[words.indices.to_numpy(zero_copy_only=False)]
    bits = ((size[:, None] >= leasts[None, :]) << np.arange(len(leasts))).sum(1).astype(np.uint32)
    block = np.repeat(np.arange(len(size)), size)
    inner = np.flatnonzero(block[1:] == block[:-1])
    found = [(doc[block[inner]], h[inner], h[inner + 1], bits[block[inner]])]
    end = np.cumsum(size)
    for k, least in enumerate(leasts):  # over the borders of the blocks that stay
        own = np.flatnonzero(size >= least)
        a, b = own[:-1][doc[own[:-1]] == doc[own[1:]]], own[1:][doc[own[:-1]] == doc[own[1:]]]
        found.append((doc[a], h[end[a] - 1], h[end[b] - size[b]], np.full(len(a), 1 << k, np.uint32)))
    row, x, y, bits = map(np.concatenate, zip(*found))
    v = mixed(x * np.uint64(0x9E3779B97F4A7C15) + y)
    order = np.lexsort((v, row))
    row, v, bits = row[order], v[order], bits[order]
    keep = bits > 0
    row, v, bits = row[keep], v[keep], bits[keep]
    first = np.flatnonzero(np.r_[True, (v[1:] != v[:-1]) | (row[1:] != row[:-1])]) if len(v) else np.empty(0, np.int64)
    return row[first], v[first], np.bitwise_or.reduceat(bits, first) if len(v) else bits


def sizes_of(o: np.ndarray, masks: np.ndarray, rows: int, leasts: int) -> np.ndarray:
    """Sizes of sets by filter, least size and document."""
    return np.stack([np.stack([np.bincount(o[(m >> np.uint32(k)) & np.uint32(1) > 0], minlength=rows) for k in range(leasts)]) for m in masks]).astype(np.int32)


def packed(docs: DataFrame, leasts: list[int]) -> DataFrame:
    """Written tiles of (id, dev, s: blocks as texts), of one side each; nothing is dropped yet."""
    spark, steps = docs.sparkSession, np.array(leasts)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {c: [] for c in ("id", "v", "o", "m")}
        side, rows, values = None, 0, 0

        def out() -> pa.RecordBatch:
            got = {c: np.concatenate(x) for c, x in held.items()}
            order = np.argsort(got["v"], kind="stable")
            v = got["v"][order]
            first = np.flatnonzero(np.r_[True, v[1:] != v[:-1]]) if len(v) else np.empty(0, np.int64)
            n = sizes_of(got["o"], got["m"][None], rows, len(steps))
            got |= {"v": v[first], "l": np.diff(np.r_[first, len(v)]), "o": got["o"][order], "m": got["m"][order], "n": n.reshape(-1)}
            return pa.RecordBatch.from_pydict({"dev": [side], "lo": [int(n.min())], "hi": [int(n.max())]} | {c: pa.array([got[c].astype(P.KINDS[c]).tobytes()], pa.binary()) for c in ("id", "v", "l", "o", "m", "n")})

        for whole in batches:
            for k in range(0, whole.num_rows, SLICE):
                b = whole.slice(k, SLICE)
                row, v, m = masked_shingles(b.column("s"), steps)
                n = np.bincount(row, minlength=b.num_rows)
                end, ids, dev = np.cumsum(n), b.column("id").to_numpy(), b.column("dev").to_pylist()
                for i in range(b.num_rows):
                    if rows and (rows == ROWS or values + n[i] > VALUES or dev[i] != side):
                        yield out()
                        held, rows, values = {c: [] for c in held}, 0, 0
                    side, mine = dev[i], slice(end[i] - n[i], end[i])
                    for c, x in (("id", ids[i : i + 1]), ("v", v[mine]), ("m", m[mine]), ("o", np.full(n[i], rows))):
                        held[c].append(x)
                    rows, values = rows + 1, values + int(n[i])
        if rows:
            yield out()

    parts = max(P.PARTS, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = docs.select("id", "dev", "s").repartition(parts, "id").sortWithinPartitions("dev", "id")
    made = dealt.mapInArrow(cut, TILE.removesuffix(", tile long")).withColumn("tile", F.monotonically_increasing_id())
    tiles = persist_table(made, "tiles", compression="zstd")
    release(spark)
    return tiles


def without_frequent(tiles: DataFrame, leasts: list[int], cuts: list[float], min_df: int) -> tuple[DataFrame, list[int]]:
    """(written tiles with bits for each distinct filter, which of these each of ``cuts`` is): the most frequent ``cuts`` percent of the shingles are dropped, whole levels of frequency that fit, none of fewer than ``min_df`` pages.

    Frequencies are of the pages of both sides, for each least size of a block.
    """
    spark, count = tiles.sparkSession, len(leasts)
    total = tiles.select(F.sum(F.length("m") / 4).alias("n")).first()["n"] or 0  # one row
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), ceil(total / PART))

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                x = Tile({c: b.column(c)[r].as_py() for c in ("v", "l", "m")})
                v = np.repeat(x.v, x.l)
                part = (v >> np.uint64(40)) % np.uint64(parts)
                order = np.argsort(part, kind="stable")
                part, v, m = part[order], v[order], x.m[order]
                cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.empty(0, np.int64)
                for i, j in zip(cut, np.r_[cut[1:], len(part)]):
                    yield pa.RecordBatch.from_pydict({"part": [int(part[i])], "tile": [b.column("tile")[r].as_py()], "v": pa.array([v[i:j].tobytes()], pa.binary()), "m": pa.array([m[i:j].tobytes()], pa.binary())})

    def add(group: pa.Table) -> pa.Table:
        lists = [np.frombuffer(x, np.uint64) for x in group.column("v").to_pylist()]
        v, m = np.concatenate(lists), np.frombuffer(b"".join(group.column("m").to_pylist()), np.uint32)
        order = np.argsort(v, kind="stable")
        m = m[order]
        first = np.flatnonzero(np.r_[True, v[order][1:] != v[order][:-1]])
        values, heavy = v[order][first], np.diff(np.r_[first, len(v)]) >= min_df
        df, hist = np.zeros((count, int(heavy.sum())), np.int32), []
        for k in range(count):
            f = np.add.reduceat((m >> np.uint32(k)) & np.uint32(1), first, dtype=np.int32)
            df[k] = f[heavy]
            n = np.bincount(f)
            hist += [(k, i, int(n[i])) for i in np.flatnonzero(n).tolist() if i]
        values, some = values[heavy], []
        for x in lists:
            x = np.unique(x)
            at = np.minimum(np.searchsorted(values, x), max(0, len(values) - 1))
            at = at[values[at] == x] if len(values) else np.empty(0, np.int64)
            some.append((values[at].tobytes(), zlib.compress(np.diff(df[:, at], axis=0, prepend=0).astype(np.int32).tobytes(), 1)))
        empty = [None] * len(hist)
        return pa.table({
            "tile": pa.array([*group.column("tile").to_pylist(), *empty], pa.int64()), "v": pa.array([*(x[0] for x in some), *empty], pa.binary()), "df": pa.array([*(x[1] for x in some), *empty], pa.binary()),
            "k": pa.array([None] * len(some) + [x[0] for x in hist], pa.int32()), "f": pa.array([None] * len(some) + [x[1] for x in hist], pa.int64()), "types": pa.array([None] * len(some) + [x[2] for x in hist], pa.int64()),
        })

    counted = tiles.select("tile", "v", "l", "m").mapInArrow(own, "part long, tile long, v binary, m binary").groupBy("part").applyInArrow(add, "tile long, v binary, df binary, k int, f long, types long")
    counted = persist_table(counted, "frequencies")
    release(spark)
    spread: list[dict[int, int]] = [{} for _ in leasts]
    for r in counted.filter("tile is null").groupBy("k", "f").agg(F.sum("types").alias("n")).collect():  # a row for each frequency that occurs
        spread[r["k"]][r["f"]] = r["n"]

    def level(hist: dict[int, int], percent: float) -> int:
        f = np.array(sorted(hist, reverse=True), np.int64)
        upto = np.cumsum([hist[x] for x in f.tolist()])
        fits = f[upto <= percent / 100 * upto[-1]] if len(f) else f
        return max(int(fits.min()), min_df) if len(fits) else 1 << 62

    kinds = [tuple(level(h, p) for h in spread) for p in cuts]
    filters = sorted(set(kinds), reverse=True)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                row = {c: b.column(c)[r].as_py() for c in b.schema.names}
                x, gone = Tile(row), np.zeros((len(filters), len(row["v"]) // 8), np.uint32)
                for y in row["s"] or []:
                    v = np.frombuffer(y["v"], np.uint64)
                    df = np.cumsum(np.frombuffer(zlib.decompress(y["df"]), np.int32).reshape(count, len(v)), axis=0)
                    for i, levels in enumerate(filters):
                        over = (df >= np.array(levels)[:, None]).astype(np.uint32)
                        gone[i, np.searchsorted(x.v, v)] = (over << np.arange(count, dtype=np.uint32)[:, None]).sum(0).astype(np.uint32)
                m = np.stack([x.m & ~np.repeat(g, x.l) for g in gone])
                n = sizes_of(x.o, m, len(x.id), count)
                yield pa.RecordBatch.from_pydict({"dev": [row["dev"]], "lo": [int(n.min())], "hi": [int(n.max())]} | {c: pa.array([row[c]], pa.binary()) for c in ("id", "v", "l", "o")} | {"m": pa.array([m.tobytes()], pa.binary()), "n": pa.array([n.tobytes()], pa.binary()), "tile": [row["tile"]]})

    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    lists = persist_table(counted.filter("tile is not null").groupBy("tile").agg(F.collect_list(F.struct("v", "df")).alias("s")), "frequencies")
    discard(counted)
    joined = tiles.join(checked_broadcast(lists), "tile", "left")
    out = persist_table(joined.mapInArrow(mark, TILE), "tiles", compression="zstd")
    release(spark)
    discard(tiles, lists)
    return out, [filters.index(x) for x in kinds]


def bit(m: np.ndarray, k: int) -> np.ndarray:
    return (m >> np.uint32(k)) & np.uint32(1) > 0


def often_of(x: Tile, values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(which values are among ``values``, their entries, the places of these in ``values``)"""
    if x.often is None:
        at = np.minimum(np.searchsorted(values, x.v), max(0, len(values) - 1))
        x.often = values[at] == x.v if len(values) else np.zeros(len(x.v), bool)
        x.entries = np.flatnonzero(np.repeat(x.often, x.l))
        x.places = np.repeat(at, x.l)[x.entries]
    return x.often, x.entries, x.places


def shared_by_least(x: Tile, y: Tile, i: int, count: int, values: np.ndarray) -> Iterator[np.ndarray]:
    """For each least size the matrix of how many values the sets of two tiles share under filter ``i``; exact. The same array each time."""
    m, cells, mx, my = len(y.id), len(x.id) * len(y.id), x.m.reshape(-1, len(x.o))[i], y.m.reshape(-1, len(y.o))[i]
    change = np.zeros((count, cells), np.int32)
    (often, own_x, at_x), (_, own_y, at_y) = often_of(x, values), often_of(y, values)
    if len(y.v):
        at = np.minimum(np.searchsorted(y.v, x.v), len(y.v) - 1)
        hit = np.flatnonzero(np.repeat((y.v[at] == x.v) & ~often, x.l) & (mx > 0))
        own, run = x.o[hit].astype(np.int64) * m, np.repeat(at, x.l)[hit]
        n, start = y.l[run].astype(np.int64), (np.cumsum(y.l, dtype=np.int64) - y.l)[run]
        upto = np.cumsum(n)
        cuts = np.unique(np.r_[0, np.searchsorted(upto, np.arange(SPREAD, upto[-1] if len(upto) else 0, SPREAD)), len(n)])
        for a, b in zip(cuts[:-1], cuts[1:]):
            k = n[a:b]
            place = np.repeat(start[a:b] - (np.cumsum(k) - k), k) + np.arange(k.sum())
            both = np.repeat(mx[hit[a:b]], k) & my[place]
            cell = np.repeat(own[a:b], k) + y.o[place]
            # A bit that is not like the one before: from here on it counts, or no longer.
            turns = both ^ (both << np.uint32(1))
            for least in range(count):
                turn = np.flatnonzero(bit(turns, least))
                if len(turn):
                    sign = np.where(bit(both[turn], least), 1, -1)
                    if len(turn) > cells >> 6:
                        change[least] += np.bincount(cell[turn], sign, cells).astype(np.int32)
                    else:
                        np.add.at(change[least], cell[turn], sign)
    rare, dense, last = np.zeros(cells, np.int32), None, None
    for least in range(count):
        rare += change[least]
        now = bit(mx[own_x], least), bit(my[own_y], least)
        if last is None or any((p != q).any() for p, q in zip(now, last)):
            if now[0].any() and now[1].any():
                left, right = (np.zeros((len(z.id), len(values)), np.float32) for z in (x, y))
                left[x.o[own_x[now[0]]], at_x[now[0]]] = 1
                right[y.o[own_y[now[1]]], at_y[now[1]]] = 1
                dense = (left @ right.T).astype(np.int32)
            else:
                dense = None
        last = now
        both = rare.reshape(-1, m)
        yield both if dense is None else both + dense


def counts_by_step(tiles: DataFrame, filters: int, leasts: int, pairs: DataFrame) -> DataFrame:
    """(i, k, bin, n, c) by filter, least size and step of STEP of the score: how many pairs of the tiles' documents, and how many of ``pairs``. Pairs below the first step are counted if they are of ``pairs``.

    What goes through the driver is four bytes for each of ``pairs``.
    """
    values, asked = P.common_values(tiles), P.asked_rows(tiles, pairs)
    tops = int(round(1 / STEP)) + 1
    counts = np.zeros((2, filters, leasts, tops), np.int64)

    def steps(both: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        return np.bincount(np.floor(both / np.maximum(1, sizes - both) / STEP + 1e-9).astype(np.int64), minlength=tops)

    def run(x: Tile, y: Tile, inside: bool) -> None:
        mine = [z for (a, b), flip in {(x.tile, y.tile): False, (y.tile, x.tile): x.tile != y.tile}.items() if (z := asked.value.get((a, b))) and (z := (z[1], z[0]) if flip else z)]
        p, q = (np.concatenate([np.frombuffer(z[s], np.uint16) for z in mine]) if mine else np.empty(0, np.uint16) for s in (0, 1))
        for i in range(filters):
            a, b = (z.n.reshape(filters, leasts, -1)[i] for z in (x, y))
            for k, both in enumerate(shared_by_least(x, y, i, leasts, values)):
                sizes = a[k][:, None] + b[k][None, :]
                good = np.flatnonzero(P.upper(both * (1 + STEP) >= STEP * sizes - 1e-6, inside) & (both > 0))
                counts[0, i, k] += steps(both.reshape(-1)[good], sizes.reshape(-1)[good])
                if len(p):
                    counts[1, i, k] += steps(both[p, q], sizes[p, q])

    def done() -> dict:
        i, k, b = np.nonzero(counts.any(0))
        return {"i": i, "k": k, "bin": b, "n": counts[0, i, k, b], "c": counts[1, i, k, b]}

    return P.each_pair(tiles, run, done, "i long, k long, bin long, n long, c long").groupBy("i", "k", "bin").agg(F.sum("n").alias("n"), F.sum("c").alias("c"))


def reaching(tiles: DataFrame, filters: int, leasts: int, asked: list[tuple[str, int, int, float]]) -> DataFrame:
    """(system, id_a, id_b, score): pairs of the tiles' documents that reach a threshold, for each (system, filter, place of the least size, threshold)."""
    values, found = P.common_values(tiles), []
    kinds = sorted({x[1:3] for x in asked})

    def under(x: Tile, i: int, k: int) -> Tile:
        if not hasattr(x, "under"):
            x.under = {}
        if (i, k) not in x.under:
            x.size = x.n.reshape(filters, leasts, -1)[i, k].astype(np.int64)
            x.c = np.ones(len(x.id), np.int64)
            x.under[i, k] = x.part(np.arange(len(x.id)), bit(x.m.reshape(filters, -1)[i], k))
        return x.under[i, k]

    def run(x: Tile, y: Tile, inside: bool) -> None:
        for i, k in kinds:
            mine = [(s, x[3]) for s, x in enumerate(asked) if x[1:3] == (i, k)]
            least, a, b = min(t for _, t in mine), under(x, i, k), under(y, i, k)
            both, sizes = P.shared(a, b, values), a.size[:, None] + b.size[None, :]
            p, q = np.nonzero(P.upper((both * (1 + least) >= least * sizes - 1e-6) & (both > 0), inside))
            score = both[p, q] / (sizes[p, q] - both[p, q])
            for s, t in mine:
                good = score >= t
                found.append((np.full(int(good.sum()), s), a.id[p[good]], b.id[q[good]], score[good]))

    def done() -> dict:
        s, a, b, score = map(np.concatenate, zip((np.empty(0, np.int64),) * 3 + (np.empty(0),), *found))
        return {"system": pa.array([asked[i][0] for i in s.tolist()], pa.string()), "id_a": np.minimum(a, b), "id_b": np.maximum(a, b), "score": score}

    return P.each_pair(tiles, run, done, "system string, id_a long, id_b long, score double")
