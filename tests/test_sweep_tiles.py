"""Filters and thresholds from tiles against sets that are made for every setting."""

import itertools
import random
from collections import Counter

import pytest

from neardup.operators import cluster as C, evaluate as E, pair_tiles as P, sweep_tiles as R

LEASTS, CUTS, MIN_DF = [1, 2, 3, 5], [0.0, 1.0, 5.0, 10.0, 40.0], 3


@pytest.fixture(params=[(7, 400, 2, 50), (1024, 1 << 20, 512, 1 << 20)])
def tiles_of(request, monkeypatch):
    rows, values, common, spread = request.param
    for module, name, x in ((R, "ROWS", rows), (R, "VALUES", values), (R, "SPREAD", spread), (P, "SPREAD", spread), (P, "COMMON", common)):
        monkeypatch.setattr(module, name, x)


def pages(seed: int, n: int = 36) -> list[tuple[int, bool, list[str]]]:
    """Blocks of one to eight words, with chrome that many pages have, near copies, and pages without a word."""
    rng = random.Random(seed)
    some = lambda k: " ".join(rng.choice("abcdefghij") * rng.randint(1, 2) for _ in range(k))
    out = []
    for i in range(n):
        own = [some(rng.randint(1, 8)) for _ in range(rng.randint(0, 5))]
        copy = [b if rng.random() > 0.2 else some(3) for b in own]
        for k, blocks in enumerate((own, copy)):
            out.append((2 * i + k, i % 3 > 0, ["menu home news", *blocks, "terms"] if i % 5 else blocks))
    return [*out, (500, True, []), (501, True, ["one"])]


def filtered(docs: list[tuple], least: int, percent: float) -> dict[int, set]:
    sets = {}
    for i, _, blocks in docs:
        w = " ".join(b for b in blocks if len(b.split()) >= least).split()
        sets[i] = set(zip(w, w[1:]))
    df = Counter(x for s in sets.values() for x in s)
    levels = [f for f in set(df.values()) if sum(1 for n in df.values() if n >= f) <= percent / 100 * len(df)]
    level = max(min(levels), MIN_DF) if levels else 1 << 62
    return {i: {x for x in s if df[x] < level} for i, s in sets.items()}


def scores(sets: dict[int, set], ids: list[int]) -> dict[tuple[int, int], float]:
    return {(a, b): len(sets[a] & sets[b]) / max(1, len(sets[a] | sets[b])) for a, b in itertools.combinations(sorted(ids), 2)}


def test_every_setting_equals_sets(spark, tiles_of):
    docs = pages(5)
    dev, gold = [i for i, d, _ in docs if d], [(i, i + 1) for i, d, _ in docs if d and i % 2 == 0 and i < 70]
    tiles, kinds = R.without_frequent(R.packed(spark.createDataFrame(docs, "id long, dev boolean, s array<string>"), LEASTS), LEASTS, CUTS, MIN_DF)
    assert len(set(kinds)) > 2  # cutoffs that differ
    pairs = spark.createDataFrame(gold, "id_a long, id_b long")
    got = {(r.i, r.k, r.bin): (r.n, r.c) for r in R.counts_by_step(tiles.filter("dev"), len(set(kinds)), len(LEASTS), pairs).collect()}
    for (k, least), (cut, i) in itertools.product(enumerate(LEASTS), zip(CUTS, kinds)):
        found = scores(filtered(docs, least, cut), dev)
        bins = {p: int(x / R.STEP + 1e-9) for p, x in found.items()}
        n, c = Counter(bins.values()), Counter(bins[p] for p in gold)
        for b in range(1, 21):
            assert got.get((i, k, b), (0, 0)) == (n[b], c[b]), (least, cut, b)
        assert got.get((i, k, 0), (0, 0))[1] == c[0]
    asked = [("x", kinds[2], 1, 0.3), ("y", kinds[2], 1, 0.6), ("z", kinds[0], 3, 0.5)]
    rows = {(r.system, r.id_a, r.id_b): r.score for r in R.reaching(tiles.filter("not dev"), len(set(kinds)), len(LEASTS), asked).collect()}
    rest = [i for i, d, _ in docs if not d]
    want = {}
    for name, cut, k, t in (("x", CUTS[2], 1, 0.3), ("y", CUTS[2], 1, 0.6), ("z", CUTS[0], 3, 0.5)):
        want |= {(name, *p): x for p, x in scores(filtered(docs, LEASTS[k], cut), rest).items() if x >= t and x > 0}
    assert rows == want and len(want) > 3


def test_figures_of_several_systems(spark):
    """The same as of each system alone."""
    ids = spark.createDataFrame([(i,) for i in range(8)], "id long")
    gold = spark.createDataFrame([(0, 1), (1, 2), (4, 5)], "id_a long, id_b long")
    found = {"a": [(0, 1, 0.9), (4, 5, 0.8), (6, 7, 0.7)], "b": [(0, 1, 0.9), (1, 2, 0.9), (4, 5, 0.9)], "none": []}
    truth, systems = C.closure(gold, ids), spark.createDataFrame([(k,) for k in found], "system string")
    parts = {k: spark.createDataFrame(x, "id_a long, id_b long, score double") for k, x in found.items()}
    accepted = spark.createDataFrame([(k, *r) for k, x in found.items() for r in x], "system string, id_a long, id_b long, score double")
    out = spark.createDataFrame([(k, r.id, r.cluster_id) for k, x in parts.items() for r in C.closure(x, ids).collect()], "system string, id long, cluster_id long")
    got = {r.system: r for r in E.prf_by(accepted, gold, out, truth, systems).collect()}
    for k, x in parts.items():
        pair, cluster = E.pair_prf(x, gold, 0.5).first(), E.b_cubed(C.closure(x, ids), truth).first()
        assert tuple(got[k])[1:4] == (pair.p, pair.r, pair.f)
        assert tuple(got[k])[4:] == pytest.approx((cluster.p, cluster.r, cluster.f))
