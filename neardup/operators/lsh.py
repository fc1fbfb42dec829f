"""Locality-sensitive signatures."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, functions as F

from neardup.operators.similarity import verify

PRIME = (1 << 31) - 1


def digest(x: str) -> str:
    return hashlib.md5(x.encode()).hexdigest()


def sign_bits(v: Column, planes: list[list[int]]) -> Column:
    """The signs of a vector's products with planes of +-1, as the bits of a long (up to 64)."""
    dot = lambda p: F.aggregate(F.zip_with(v, F.array(*[F.lit(float(x)) for x in p]), lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, z: s + z)
    bits = [F.when(F.round(dot(p), 6) > 0, F.lit((1 << i) - (1 << 64) if i == 63 else 1 << i)).otherwise(F.lit(0)).cast("long") for i, p in enumerate(planes)]
    out = bits[0]
    for b in bits[1:]:
        out = out.bitwiseOR(b)
    return out


def constants(seed: int, i: int) -> tuple[int, int]:
    """Multiplier and offset of hash i, from MD5 of the seed, so that any engine makes the same."""
    d = hashlib.md5(f"{seed}:{i}".encode()).hexdigest()
    return int(d[:7], 16) % (PRIME - 1) + 1, int(d[8:15], 16) % PRIME


def minhash(sh: DataFrame, n: int = 64, seed: int = 42) -> DataFrame:
    """(id, sig): the minima of n linear hashes. One aggregation with map-side minima."""
    x = F.pmod("sh", F.lit(PRIME))
    minima = [F.min(F.pmod(F.lit(a) * x + F.lit(b), F.lit(PRIME))).alias(f"h{i}") for i, (a, b) in enumerate(constants(seed, i) for i in range(n))]
    return sh.groupBy("id").agg(*minima).select("id", F.array(*[f"h{i}" for i in range(n)]).alias("sig"))


def minhash_estimate(sig: DataFrame, pairs: DataFrame) -> DataFrame:
    """(id_a, id_b, estimate): share of equal positions."""
    a, b = sig.select(F.col("id").alias("id_a"), F.col("sig").alias("a")), sig.select(F.col("id").alias("id_b"), F.col("sig").alias("b"))
    same = F.size(F.filter(F.zip_with("a", "b", lambda x, y: x == y), lambda e: e))
    return pairs.join(a, "id_a").join(b, "id_b").select("id_a", "id_b", (same / F.size("a")).alias("estimate"))


def band_keys(bands: int, rows: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda k: F.struct(k.alias("band"), F.md5(F.array_join(F.transform(F.slice("sig", k * rows + 1, rows), lambda x: x.cast("string")), ",")).alias("key")))


def band_candidates(sig: DataFrame, bands: int = 16, rows: int = 4) -> DataFrame:
    """(id_a, id_b): documents that agree on all rows of a band."""
    k = sig.select("id", F.inline(band_keys(bands, rows)))
    a, b = k.withColumnRenamed("id", "id_a"), k.withColumnRenamed("id", "id_b")
    return a.join(b, ["band", "key"]).filter("id_a < id_b").select("id_a", "id_b").distinct()


def lsh_pairs(sig: DataFrame, sh: DataFrame, t: float, bands: int = 16, rows: int = 4) -> DataFrame:
    """Candidates of the bands with their exact scores, those of at least ``t``."""
    return verify(band_candidates(sig, bands, rows), sh, t)


def simhash(weights: DataFrame, bits: int = 60) -> DataFrame:
    """(id, bits): sign of the sum of weights times +-1, from the bits of the term's MD5. (id, term, w)"""
    h = F.conv(F.substring(F.md5("term"), 1, 15), 16, 10).cast("long")
    one = lambda i: F.when(F.shiftright(h, i).bitwiseAND(F.lit(1)) == 1, F.col("w")).otherwise(-F.col("w"))
    sums = weights.groupBy("id").agg(*[F.round(F.sum(one(i)), 6).alias(f"b{i}") for i in range(bits)])
    word = sum((F.when(F.col(f"b{i}") > 0, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i in range(bits)), F.lit(0).cast("long"))
    return sums.select("id", word.alias("bits"))


def simhash_estimate(sig: DataFrame, pairs: DataFrame, bits: int = 60) -> DataFrame:
    """(id_a, id_b, agreement, cosine): share of equal bits and the cosine of the angle that it means."""
    a, b = sig.select(F.col("id").alias("id_a"), F.col("bits").alias("a")), sig.select(F.col("id").alias("id_b"), F.col("bits").alias("b"))
    agree = 1 - F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) / F.lit(bits)
    return pairs.join(a, "id_a").join(b, "id_b").select("id_a", "id_b", agree.alias("agreement"), F.cos(F.lit(3.141592653589793) * (1 - agree)).alias("cosine"))


def fingerprint(sh: DataFrame, k: int = 8) -> DataFrame:
    """(id, print): digest of the k smallest shingles."""
    low = F.slice(F.array_sort(F.collect_set("sh")), 1, k)
    return sh.groupBy("id").agg(F.md5(F.array_join(F.transform(low, lambda x: x.cast("string")), ",")).alias("print"))


def collision_curve(sig: DataFrame, scored: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, pairs, mean_score, mean_estimate): how often positions collide against resemblance."""
    est = minhash_estimate(sig, scored.select("id_a", "id_b")).join(scored, ["id_a", "id_b"])
    return est.groupBy(F.least(F.lit(bins - 1), F.floor(F.col("score") * bins)).alias("bin")).agg(F.count(F.lit(1)).alias("pairs"), F.avg("score").alias("mean_score"), F.avg("estimate").alias("mean_estimate"))
