"""Language of each word by a linear-chain conditional random field, and of a text by its words.

A word's features are its affixes, its letter n-grams and the word itself (its lexicon
entry), hashed to a table. Scores of a word type are made once a worker; transitions
between languages are learned with them, so that code-switched text is labelled piece by
piece by forward-backward. The chain is trained on spliced sequences: stretches of
documents of different languages, of which each word's label is known.

The language of a text comes from a log-linear head over what forward-backward says:
the languages' shares in the whole text, in its first words and in its last. The head has
the same weights for every language and is learned on the same documents.

The model is fitted on the driver from a bounded sample (``sample`` documents of each
language, chosen by a hash of the id, about, of at most SAMPLE_BYTES each); prediction reads
every whole text. Texts that are null or have no letter (in the sense of Unicode: ² and ½ are
numbers) get ``und`` with score 1. Null languages are not learned from.
Repeated rows are predicted each; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain as joined

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.functions import chain
from neardup.functions.optim import minimise
from neardup.llm.common import held_out, small_batches, text_slices

TABLE_BITS = 17
TABLE = 1 << TABLE_BITS
MIX, STEP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0x100000001B3)
EDGE = 10  # words that count as first or last
SAMPLE = 100
SAMPLE_BYTES = 1 << 18  # longer documents are not learned from
CACHE_WORDS = 300_000


def word_features(cores: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(number of the word, hashed feature) of all features of lower-case runs of letters, at once.

    The word itself, prefixes and suffixes of 1 to 4 letters, 2-grams and 3-grams with its ends marked.
    """
    sizes = np.fromiter(map(len, cores), np.int64, len(cores)) + 2
    points = np.frombuffer("".join(f"<{c}>" for c in cores).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    starts = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(cores)), sizes)
    slot = lambda code, kind: ((code + np.uint64(kind)) * MIX >> np.uint64(64 - TABLE_BITS)).astype(np.int64)
    owners, codes = [np.arange(len(cores))], []
    place = np.arange(len(points)) - np.repeat(starts, sizes)
    value = np.power(STEP, np.arange(int(sizes.max(initial=1)), dtype=np.uint64))[place] * points
    codes.append(slot(np.add.reduceat(value, starts) if len(cores) else value, 1))
    grams = points
    for n in (2, 3):
        grams = grams[:-1] * STEP + points[n - 1 :]
        whole = owner[: len(grams)] == owner[n - 1 :]
        owners.append(owner[: len(grams)][whole])
        codes.append(slot(grams[whole], 10 + n))
    for n in (1, 2, 3, 4):
        long = np.flatnonzero(sizes >= n + 2)
        for kind, at in ((20, starts[long] + 1), (30, starts[long] + sizes[long] - 1 - n)):
            code = np.zeros(len(long), np.uint64)
            for i in range(n):
                code = code * STEP + points[at + i]
            owners.append(long)
            codes.append(slot(code, kind + n))
    return np.concatenate(owners), np.concatenate(codes)


def core_of(word: bytes) -> str:
    """The letters of a word, in lower case."""
    return "".join(filter(str.isalpha, word.decode("utf-8", "replace"))).lower()


class WordScores(dict):
    """word -> row of ``rows``: its score for each language. Row 0 is for words without letters."""

    def __init__(self, weights: np.ndarray):
        super().__init__()
        self.weights = weights
        self.rows = np.zeros((1024, weights.shape[1]), np.float32)
        self.used = 1

    def forget(self) -> None:
        self.clear()
        self.used = 1

    def learn(self, words: set[bytes]) -> None:
        """Scores words that are new."""
        new = list(words)
        cores = [core_of(w) for w in new]
        real = [i for i, c in enumerate(cores) if c]
        while self.used + len(real) > len(self.rows):
            self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
        if real:
            owner, code = word_features([cores[i] for i in real])
            for c in range(self.weights.shape[1]):
                self.rows[self.used : self.used + len(real), c] = np.bincount(owner, self.weights[code, c], len(real))
        self.update((w, 0) for w, c in zip(new, cores) if not c)
        self.update(zip((new[i] for i in real), range(self.used, self.used + len(real))))
        self.used += len(real)


def chain_scores(words: list[list[bytes]], scores: WordScores) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(score of each position and language, lengths, which positions have letters)."""
    if len(scores) > CACHE_WORDS:
        scores.forget()
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    flat = list(joined.from_iterable(words))
    scores.learn(set(flat) - scores.keys())
    at = np.fromiter(map(scores.__getitem__, flat), np.int64, len(flat))
    return scores.rows[at].astype(np.float64), lengths, at > 0


def head_features(marginals: np.ndarray, lettered: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """((texts, languages, features), texts that have letters)."""
    n, k = len(lengths), marginals.shape[1]
    doc = np.repeat(np.arange(n), lengths)[lettered]
    m = marginals[lettered]
    count = np.bincount(doc, minlength=n)
    place = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
    parts = [np.ones(len(doc), bool), place < EDGE, place < 3 * EDGE, place >= count[doc] - EDGE]
    out = np.zeros((n, k, 2 * len(parts)))
    for i, own in enumerate(parts):
        total = np.zeros((n, k))
        for c in range(k):
            total[:, c] = np.bincount(doc[own], m[own, c], n)
        share = total / np.maximum(total.sum(1, keepdims=True), 1e-12)
        out[:, :, 2 * i], out[:, :, 2 * i + 1] = share, np.log(share + 0.02)
    return out, count > 0


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def splice(words: list[list[bytes]], labels: list[int], rng: np.random.Generator) -> tuple[list[list[bytes]], list[np.ndarray]]:
    """Sequences with known labels: half of the documents as they are, half cut into stretches and mixed."""
    order = rng.permutation(len(words))
    half = len(order) // 2
    seqs = [words[i] for i in order[:half]]
    tags = [np.full(len(words[i]), labels[i]) for i in order[:half]]
    stretches = []
    for i in order[half:]:
        at = 0
        while at < len(words[i]):
            n = int(rng.integers(5, 80))
            stretches.append((words[i][at : at + n], labels[i]))
            at += n
    mixed = rng.permutation(len(stretches))
    for a in range(0, len(mixed), 4):
        own = [stretches[j] for j in mixed[a : a + 4]]
        seqs.append([w for s, _ in own for w in s])
        tags.append(np.concatenate([np.full(len(s), y) for s, y in own]))
    return seqs, tags


def fit(texts: list[str], langs: list[str], steps: int = 25, l2: float = 0.05, seed: int = 7) -> dict:
    """The model: languages, feature weights, transitions, start and end weights, head."""
    names = sorted(set(langs))
    k = len(names)
    words = [t.encode().split() for t in texts]
    labels = [names.index(x) for x in langs]
    if k < 2:
        return {"names": names or ["und"], "weights": np.zeros((TABLE, max(k, 1)), np.float32), "transition": np.zeros((max(k, 1),) * 2), "start": np.zeros(max(k, 1)), "end": np.zeros(max(k, 1)), "head": np.ones(8)}
    seqs, tags = splice(words, labels, np.random.default_rng(seed))
    gold = np.concatenate(tags)
    lengths = np.array([len(s) for s in seqs])
    kinds: dict[str, int] = {"": 0}
    at = np.fromiter((kinds.setdefault(core_of(w), len(kinds)) for s in seqs for w in s), np.int64, len(gold))
    owner, codes = word_features([c for c in kinds if c])
    owner, n_kinds = owner + 1, len(kinds)  # kind 0 has no letters
    used, columns = np.unique(codes, return_inverse=True)
    onehot = np.zeros((len(gold), k))
    onehot[np.arange(len(gold)), gold] = 1
    first = (np.cumsum(lengths) - lengths)[lengths > 0]
    last = (np.cumsum(lengths) - 1)[lengths > 0]
    inner = np.setdiff1d(np.arange(len(gold)), first)
    seen_moves = np.zeros((k, k))
    np.add.at(seen_moves, (gold[inner - 1], gold[inner]), 1)
    seen_first, seen_last = np.bincount(gold[first], minlength=k), np.bincount(gold[last], minlength=k)
    n = len(gold)

    def parts(x: np.ndarray) -> tuple[np.ndarray, ...]:
        w = x[: len(used) * k].reshape(len(used), k)
        rest = x[len(used) * k :]
        return w, rest[: k * k].reshape(k, k), rest[k * k : k * k + k], rest[k * k + k :]

    def per_kind(values: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(owner, values[columns, c], n_kinds) for c in range(k)], 1)

    def loss(x: np.ndarray) -> tuple[float, np.ndarray]:
        w, transition, start, end = parts(x)
        scores = per_kind(w)[at]
        got = chain.infer(scores, lengths, transition, start, end)
        value = got.log_z.sum() - (scores * onehot).sum() - (transition * seen_moves).sum() - start @ seen_first - end @ seen_last
        gap = got.marginals - onehot
        by_kind = np.stack([np.bincount(at, gap[:, c], n_kinds) for c in range(k)], 1)
        by_feature = np.stack([np.bincount(columns, by_kind[owner, c], len(used)) for c in range(k)], 1)
        grad = np.concatenate([by_feature.reshape(-1), (got.transitions - seen_moves).reshape(-1), got.marginals[first].sum(0) - seen_first, got.marginals[last].sum(0) - seen_last])
        return (value + l2 * (x @ x)) / n, (grad + 2 * l2 * x) / n

    w, transition, start, end = parts(minimise(loss, np.zeros(len(used) * k + k * k + 2 * k), steps))
    weights = np.zeros((TABLE, k), np.float32)
    weights[used] = w
    model = {"names": names, "weights": weights, "transition": transition, "start": start, "end": end}
    scores, lengths, lettered = chain_scores(words, WordScores(weights))
    x, has = head_features(chain.infer(scores, lengths, transition, start, end).marginals, lettered, lengths)
    x, y = x[has], np.array(labels)[has]

    def head_loss(h: np.ndarray) -> tuple[float, np.ndarray]:
        p = softmax(x @ h)
        gap = p.copy()
        gap[np.arange(len(y)), y] -= 1
        value = -np.log(np.maximum(p[np.arange(len(y)), y], 1e-300)).sum()
        return (value + 0.1 * h @ h) / max(len(y), 1), (np.einsum("nk,nkf->f", gap, x) + 0.2 * h) / max(len(y), 1)

    return model | {"head": minimise(head_loss, np.ones(x.shape[2]), 100)}


def label_words(text: str, model: dict) -> list[tuple[str, str, float]]:
    """(word, language, marginal) of every word of a text."""
    words = [text.encode().split()]
    scores, lengths, lettered = chain_scores(words, WordScores(model["weights"]))
    m = chain.infer(scores, lengths, model["transition"], model["start"], model["end"]).marginals
    return [(w.decode(), model["names"][int(p.argmax())] if ok else "und", float(p.max())) for w, p, ok in zip(words[0], m, lettered)]


def predict(texts: list[bytes], model: dict, scores: WordScores) -> tuple[list[str], np.ndarray]:
    """Language and score of each text."""
    out, sure = ["und"] * len(texts), np.ones(len(texts))
    words = [t.split() for t in texts]
    values, lengths, lettered = chain_scores(words, scores)
    m = chain.infer(values, lengths, model["transition"], model["start"], model["end"]).marginals
    x, has = head_features(m, lettered, lengths)
    p = softmax(x @ model["head"])
    for i in np.flatnonzero(has):
        out[i], sure[i] = model["names"][int(p[i].argmax())], p[i].max()
    return out, sure


def training_rows(docs: DataFrame, sample: int, text: str = "text", lang: str = "lang", key: str = "doc_id") -> list:
    """About ``sample`` whole documents of each language that are not held out, by a hash of the id; none of more than SAMPLE_BYTES."""
    known = docs.filter(~held_out(F.col(key)) & F.col(lang).isNotNull() & (F.octet_length(text) <= SAMPLE_BYTES)).select(F.col(key).alias("k"), F.col(text).alias("t"), F.col(lang).alias("l"))
    share = known.groupBy("l").agg((F.lit(float(sample)) / F.count(F.lit(1))).alias("share"))  # a row for each language
    dice = F.pmod(F.xxhash64("k", F.lit("lang")), F.lit(1 << 20)) / float(1 << 20)
    return known.join(F.broadcast(share), "l").filter(dice < F.col("share")).select("k", "t", "l").collect()


def train(docs: DataFrame, sample: int = SAMPLE, **columns: str) -> dict:
    rows = sorted(training_rows(docs, sample, **columns), key=lambda r: (r.k is None, r.k, r.t))
    return fit([r.t for r in rows], [r.l for r in rows])


def identify(docs: DataFrame, model: dict, text: str = "text", key: str = "doc_id") -> DataFrame:
    """``docs``' keys with held_out, lang_pred and score."""
    kind = docs.schema[key].dataType.simpleString()
    return attach(docs.select(F.col(key).alias("k"), F.col(text).alias("t"), held_out(F.col(key)).alias("held_out")), model, "t", f"k {kind}, t string, held_out boolean").drop("t").withColumnRenamed("k", key)


def attach(docs: DataFrame, model: dict, text: str, schema: str) -> DataFrame:
    """``docs`` (with columns as in ``schema``) and lang_pred and score behind them."""
    small_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)
    place = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = WordScores(held.value["weights"])
        for batch in batches:
            for first, texts in text_slices(batch.column(place), 1 << 20):
                lang, score = predict(texts, held.value, scores)
                part = batch.slice(first, len(texts))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(lang, pa.string()), pa.array(score, pa.float64())], [*part.schema.names, "lang_pred", "score"])

    return docs.mapInArrow(run, f"{schema}, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: dict, least: float = 0.4, text: str = "text") -> DataFrame:
    """The rows whose language is known with a score of at least ``least``; columns as before."""
    names = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    schema = ", ".join(f"{names[f.name]} {f.dataType.simpleString()}" for f in docs.schema)
    found = attach(docs.select(*[F.col(f"`{c}`").alias(n) for c, n in names.items()]), model, names[text], schema)
    good = found.filter((F.col("lang_pred") != "und") & (F.col("score") >= least))
    return good.select(*[F.col(n).alias(c) for c, n in names.items()])
