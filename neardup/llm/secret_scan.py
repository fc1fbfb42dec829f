"""Secret scans: candidates by pattern, false positives removed by a random forest.

Candidates are values behind a name with a word like password or token in it, and long
strings with a digit, a known head or high entropy. A value ends at its delimiter (white
space, a quote, comma or semicolon; in quotes at the same quote or white space), however long.
A private key block is one candidate. Features of a candidate: its length, shares of and
transitions between character classes, entropy, how much of it dictionary words cover, whether
it is part of a path, address or mail, and what the neighbouring words are. No feature knows a
format. The forest is trained from labelled findings (:mod:`secret_findings`): values of many
formats with their verdict, set into contexts taken from a bounded sample of the documents
(``sample`` of them, by a hash of the id, of at most SAMPLE_BYTES each), from a fixed seed. The
dictionary is not sampled: of all documents, the words of ASCII letters that several have, and one
in RARE of them at least. So it has at most RARE words for each distinct word of a mean document,
however many documents there are.

A row for each candidate with its place in the whole text (code points from 0). Null and
empty texts have none, nor has an empty table. Repeated rows and rows with the same id are
scanned each. Other columns are not read.
"""

from __future__ import annotations

import re
import string
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from math import log2

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from neardup.llm.common import text_slices
from neardup.llm.secret_findings import labelled_findings
from neardup.session import persist_table

KEYWORD = r"(?:password|passwd|passphrase|pwd|secret|token|api[_-]?key|access[_-]?key|auth|credential|private[_-]?key)"
#: A whole name and what stands between it and its value. Possessive and from the start of the name, so linear.
NAME = re.compile(r"(?<![\w-])[\w-]++(?=([\"']?\s*+(?:=>|:=|=|:)\s*+))")
#: The keyword as a part of a name: DB_PASSWORD, accessToken, tokens, but not author.
PART = re.compile(rf"(?i:{KEYWORD})(?=[sS]?(?:$|[^A-Za-z])|[A-Z][a-z])")
VALUE = re.compile(r"[\"']?([^\s\"',;]{6,})")
QUOTED = re.compile(r"\"([^\s\"]{6,})\"|'([^\s']{6,})'")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_\-@.=]{12,}")
DIGIT = re.compile(r"[0-9]")
#: Words as the dictionary counts them and as candidates are looked up in it.
WORD = re.compile(rb"[a-z]{3,}")
KEYWORDS = re.compile(rf"(?i){KEYWORD}")
HARMLESS = re.compile(r"(?i)\b(?:commit|version|sha|md5|checksum|uuid|isbn|doi|example|dummy|placeholder|sample|test|phone|tel|fax|license|section)\b")
LAST_WORD = re.compile(r"([A-Za-z]*)[^A-Za-z]*$")
KEY_BLOCK = re.compile(r"-----BEGIN (?:[A-Z0-9]+ ){0,3}PRIVATE KEY-----")
LEAST = 12
#: A dictionary word is in one of so many documents at least.
RARE = 20_000
#: Share of the entropy of random letters from which a string without a digit is a candidate.
RANDOM = 0.85
SAMPLE = 500
SAMPLE_BYTES = 1 << 17  # longer documents give no contexts
#: Words that labelled rows are made of, from the whole dictionary.
NEGATIVES = 5000
NAMES = (
    "length", "digits", "lowers", "uppers", "others", "hex_share", "changes", "case_changes", "digit_changes", "entropy", "entropy_share", "repeats", "coverage", "longest_word",
    "in_path", "has_at", "has_dot", "slashes", "dashes", "groups_of_uuid", "keyword_before", "assigned", "quoted", "harmless_near", "keyword_after", "word_before", "capital_after",
)
#: Openings of well-known key formats (public prefixes).
HEADS = ("AKIA", "ASIA", "ghp_", "gho_", "github_pat_", "glpat-", "sk_live_", "sk_test_", "rk_live_", "xoxb-", "xoxp-", "AIza", "ya29.", "eyJ", "SG.", "npm_", "hf_")


def assigned(text: str) -> list[tuple[int, int]]:
    """(start, stop) of the values behind names with a keyword, in order and without overlaps."""
    found, end = [], 0
    for m in NAME.finditer(text):
        if m.start() < end or not PART.search(m.group()):
            continue
        v = QUOTED.match(text, m.end(1)) or VALUE.match(text, m.end(1))
        if v:
            found.append(v.span(v.lastindex))
            end = v.end()
    return found


def key_blocks(text: str) -> list[tuple[int, int]]:
    """(start, stop) of private key blocks, from their first line to the end of their last; to the end of the text if it is cut off."""
    found, end = [], 0
    for m in KEY_BLOCK.finditer(text) if "PRIVATE KEY-----" in text else ():
        if m.start() < end:
            continue
        last = text.find("-----END ", m.end())
        stop = text.find("-----", last + 9) + 5 if last >= 0 else len(text)
        end = stop if stop > m.end() else len(text)
        found.append((m.start(), end))
    return found


def looks_random(s: str) -> bool:
    """Characters nearly as mixed as in a string of random letters."""
    n = len(s)
    return -sum(c / n * log2(c / n) for c in Counter(s).values()) >= RANDOM * log2(min(n, 26))


def candidates(text: str) -> list[tuple[int, int, bool]]:
    """(start, stop, behind a keyword) of each candidate, without overlaps, in order."""
    taken, blocks = assigned(text), key_blocks(text)
    if blocks:
        taken = sorted([*(x for x in taken if not any(a < x[1] and x[0] < b for a, b in blocks)), *blocks])
    found = dict.fromkeys(taken, True) | dict.fromkeys(blocks, False)
    for m in CANDIDATE.finditer(text):
        a, b = m.span()
        while b > a and text[b - 1] in ".=-":
            b -= 1
        eq = text.rfind("=", a, b)
        if 0 <= eq < b - 1:
            a = eq + 1
        near = bisect_left(taken, (b,))  # assigned values do not overlap, so only the last that begins before b can meet it
        if b - a < LEAST or near and taken[near - 1][1] > a:
            continue
        if DIGIT.search(text, a, b) or text.startswith(HEADS, a) or looks_random(text[a:b]):
            found[a, b] = False
    return sorted((a, b, k) for (a, b), k in found.items())


class Dictionary:
    """A set of words by sorted 64-bit hashes, 8 bytes a word."""

    def __init__(self, hashes: np.ndarray) -> None:
        self.hashes = np.sort(hashes)

    def __contains__(self, word: str) -> bool:
        h = np.uint64(xxhash.xxh64_intdigest(word.encode(), 42)).view(np.int64)
        at = int(np.searchsorted(self.hashes, h))
        return at < len(self.hashes) and bool(self.hashes[at] == h)


def features(text: str, a: int, b: int, assigned: bool, words: Dictionary | frozenset[str]) -> list[float]:
    s = text[a:b]
    n = len(s)
    kinds = [0 if c.isdigit() else 1 if c.islower() else 2 if c.isupper() else 3 for c in s]
    share = [kinds.count(k) / n for k in range(4)]
    pairs = list(zip(kinds, kinds[1:]))
    counts = Counter(s)
    entropy = -sum(c / n * np.log2(c / n) for c in counts.values())
    covered, longest = 0, 0
    for m in re.finditer(r"[A-Za-z]{3,}", s):
        w = m.group().lower()
        if w in words:
            covered += len(w)
            longest = max(longest, len(w))
    before, after = text[max(0, a - 40) : a], text[b : b + 40]
    return [
        min(n, 200), *share, sum(c in string.hexdigits for c in s) / n, sum(x != y for x, y in pairs) / max(1, n - 1),
        sum({x, y} == {1, 2} for x, y in pairs) / max(1, n - 1), sum((x == 0) != (y == 0) for x, y in pairs) / max(1, n - 1),
        entropy, entropy / max(1.0, np.log2(n)), max(counts.values()) / n, covered / n, longest,
        float(bool(re.search(r"(?:://|www\.|/)\S*$", before)) or "/" in s and "." in s), float("@" in s), s.count(".") / n, s.count("/") / n, s.count("-") / n,
        float(bool(re.fullmatch(r"[0-9a-fA-F]{8}-(?:[0-9a-fA-F]{4}-){3}[0-9a-fA-F]{12}", s))), float(bool(KEYWORDS.search(before[-24:]))), float(assigned), float(before[-1:] in ("'", '"')),
        float(bool(HARMLESS.search(before[-24:])) or bool(HARMLESS.search(s))), float(bool(KEYWORDS.search(after[:16]))), float(LAST_WORD.search(before).group(1).lower() in words), float(after.lstrip()[:1].isupper()),
    ]


def grow_tree(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int, least: int = 3) -> list[tuple[int, float, int, int, float]]:
    """Nodes (feature, cut, left, right, share of 1) of a tree split by Gini impurity; feature -1: leaf."""
    nodes: list = []
    stack = [(np.arange(len(y)), 0, None)]
    while stack:
        rows, level, link = stack.pop()
        here = len(nodes)
        if link:
            nodes[link[0]][2 + link[1]] = here
        mean = float(y[rows].mean())
        nodes.append([-1, 0.0, 0, 0, mean])
        if level >= depth or len(rows) < 2 * least or mean in (0.0, 1.0):
            continue
        best = (np.inf, -1, 0.0)
        for f in rng.choice(x.shape[1], int(np.sqrt(x.shape[1])) + 2, replace=False):
            order = np.argsort(x[rows, f], kind="stable")
            v, ones = x[rows[order], f], np.cumsum(y[rows[order]])
            n = np.arange(1, len(rows) + 1)
            ok = np.flatnonzero((v[1:] > v[:-1]) & (n[:-1] >= least) & (len(rows) - n[:-1] >= least))
            if not len(ok):
                continue
            a, na, nb = ones[ok], n[ok], len(rows) - n[ok]
            b = ones[-1] - a
            cost = a * (1 - a / na) + b * (1 - b / nb)
            k = int(cost.argmin())
            if cost[k] < best[0]:
                best = (float(cost[k]), int(f), float((v[ok[k]] + v[ok[k] + 1]) / 2))
        if best[1] >= 0:
            nodes[here][:2] = best[1], best[2]
            low = x[rows, best[1]] <= best[2]
            stack += [(rows[~low], level + 1, (here, 1)), (rows[low], level + 1, (here, 0))]
    return [tuple(n) for n in nodes]


def grow_forest(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 10, seed: int = 5) -> list[np.ndarray]:
    rng = np.random.default_rng(seed)
    forest = []
    for _ in range(trees):
        rows = rng.integers(0, len(y), len(y))
        forest.append(np.array(grow_tree(x[rows], y[rows], rng, depth)))
    return forest


def forest_score(forest: list[np.ndarray], x: np.ndarray) -> np.ndarray:
    """Mean share of 1 in the leaves that the rows reach."""
    total = np.zeros(len(x))
    for tree in forest:
        at = np.zeros(len(x), np.int64)
        while (inner := tree[at, 0] >= 0).any():
            f = tree[at, 0].astype(np.int64)
            low = x[np.arange(len(x)), np.maximum(f, 0)] <= tree[at, 1]
            at = np.where(inner, np.where(low, tree[at, 2], tree[at, 3]).astype(np.int64), at)
        total += tree[at, 4]
    return total / max(1, len(forest))


def fit(contexts: list[str], findings: list[tuple[str, int, int, int]] | None = None, words: Dictionary | None = None) -> dict:
    """Forest and dictionary from labelled findings; findings and ``words`` are made from ``contexts`` if not given."""
    findings = labelled_findings(contexts) if findings is None else findings
    if words is None:
        words = frozenset(w.decode() for w, n in Counter(w for t in contexts for w in set(WORD.findall(t.encode().lower()))).items() if n >= 2)
    x = np.array([features(t, a, b, (a, b) in assigned(t), words) for t, a, b, _ in findings])
    return {"words": words, "forest": grow_forest(x, np.array([v for *_, v in findings], float))}


def evaluate(contexts: list[str], every: int = 3, words: Dictionary | None = None) -> dict[str, float]:
    """Precision, recall and number of findings of formats that the forest has not seen: each format is left out once, in ``every`` rounds."""
    right = said = truth = n = 0
    for k in range(every):
        model = fit(contexts, labelled_findings(contexts, formats=lambda i: i % every != k), words)
        rows = labelled_findings(contexts, seed=12, formats=lambda i: i % every == k)
        x = np.array([features(t, a, b, (a, b) in assigned(t), model["words"]) for t, a, b, _ in rows])
        y, p = np.array([v for *_, v in rows]) == 1, forest_score(model["forest"], x) >= 0.5
        right, said, truth, n = right + int((p & y).sum()), said + int(p.sum()), truth + int(y.sum()), n + len(y)
    return {"precision": right / max(said, 1), "recall": right / max(truth, 1), "findings": n}


def shared_words(docs: DataFrame, text: str = "text") -> DataFrame:
    """(word) of at least two and one in RARE of all documents, as a written table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, texts in text_slices(batch.column(0), 8 << 20):
                n = Counter()
                for t in texts:
                    n.update(set(WORD.findall(t.lower())))
                yield pa.RecordBatch.from_arrays([pa.array([w.decode() for w in n], pa.string()), pa.array(list(n.values()), pa.int64())], ["word", "n"])

    counts = docs.select(text).mapInArrow(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    least = F.broadcast(docs.agg((F.count(F.lit(1)) / RARE).alias("least")))  # one row
    return persist_table(counts.crossJoin(least).filter((F.col("n") >= 2) & (F.col("n") >= F.col("least"))).select("word"), "dictionary")


def train(docs: DataFrame, sample: int = SAMPLE, text: str = "text", key: str = "doc_id") -> dict:
    """The model; contexts come from about ``sample`` whole documents, chosen by a hash of the id, the dictionary from all.

    The driver gets 8 bytes a word of the dictionary, which is bounded, and NEGATIVES words, chosen by a hash, for labelled rows.
    """
    known = docs.filter(F.octet_length(text) <= SAMPLE_BYTES)
    dice = F.pmod(F.xxhash64(F.col(key), F.lit("secrets")), F.lit(1 << 30)) / float(1 << 30)
    chosen = known.filter(dice < sample / max(1, known.count())).select(F.col(text).alias("t"))
    contexts = sorted(r.t for r in chosen.collect())
    words = shared_words(docs, text)
    some = words.filter(F.length("word").between(4, 12)).orderBy(F.xxhash64("word", F.lit("negatives")), "word").limit(NEGATIVES)
    findings = labelled_findings(contexts, [r.word for r in some.collect()])
    hashes = words.select(F.xxhash64("word").alias("h")).toArrow().column("h").to_numpy()
    return fit(contexts, findings, Dictionary(hashes))


def scan(docs: DataFrame, model: dict, least: float = 0.5, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, start, stop, after_keyword, score, is_secret) for each candidate of every whole text."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[key].dataType.simpleString()
    columns = ["k", "start", "stop", "after_keyword", "score", "is_secret"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for batch in batches:
            for first, texts in text_slices(batch.column(1), 8 << 20):
                rows, found = [], []
                for i, t in enumerate(texts):
                    s = t.decode("utf-8", "replace")
                    for a, b, k in candidates(s):
                        rows.append((first + i, a, b, k))
                        found.append(features(s, a, b, k, m["words"]))
                if not rows:
                    continue
                score = forest_score(m["forest"], np.array(found))
                at, start, stop, behind = zip(*rows)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at)), pa.array(start, pa.int64()), pa.array(stop, pa.int64()), pa.array(behind), pa.array(score), pa.array(score >= least)], columns)

    out = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, start long, stop long, after_keyword boolean, score double, is_secret boolean")
    return out.withColumnRenamed("k", key)
