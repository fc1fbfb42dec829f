"""Quality rules from repetition: what share of a text lies inside repeated n-grams and lines.

Words get a 64-bit value each; the value of a window of n words is a rolling polynomial
over them, made for all windows of a slice of texts at once in numpy. A window can only
repeat if both windows of n - 1 words in it do, so longer lengths look at few windows.

A text fails the base rules if it has too few words or too many of them lie in repeated
8-word windows; the method's own verdict holds the shares against ``LIMITS``. Null texts
count as empty: no word, base_failed. Repeated rows are judged each; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from neardup.llm.common import run_starts, text_slices

#: Published limits for web text: share of characters in the most frequent n-gram (2 to 4),
#: in any repeated n-gram (5 to 10), share of repeated lines and of characters in them; symbols a word.
LIMITS = {"top_2": 0.20, "top_3": 0.18, "top_4": 0.16, "dup_5": 0.15, "dup_6": 0.14, "dup_7": 0.13, "dup_8": 0.12, "dup_9": 0.11, "dup_10": 0.10, "lines": 0.30, "line_chars": 0.20, "symbols": 0.10}
TOP, COVER, LONGEST = (2, 3, 4), (5, 6, 7, 8, 9, 10), 10
BASE = np.uint64(0x9E3779B97F4A7C15)
SYMBOLS = b"#*$%&|<>"
SHARES = [f"top_{n}" for n in TOP] + [f"dup_{n}" for n in COVER]
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


class WordValues(dict):
    """word -> 64-bit value; forgets all when it grows too large, which changes no value."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        v = self[word] = xxhash.xxh64_intdigest(word, 7)
        return v


def rolling_values(values: np.ndarray, n: int, shorter: np.ndarray | None = None) -> np.ndarray:
    """Polynomial value of every window of n words, from that of n - 1."""
    if shorter is None:
        shorter = values
        for k in range(2, n):
            shorter = rolling_values(values, k, shorter)
        if n == 1:
            return values
    m = max(0, len(values) - n + 1)
    return shorter[:m] * BASE + values[len(values) - m :]


def measure(texts: list[bytes], seen: WordValues) -> dict[str, np.ndarray]:
    """Counts and shares of each text."""
    n_texts = len(texts)
    joined = b"\n".join(texts) + b"\n"
    raw = np.frombuffer(joined, np.uint8)
    ends = np.cumsum([len(t) + 1 for t in texts])
    white = (raw == 32) | ((raw >= 9) & (raw <= 13))
    heads = (raw & 0xC0) != 0x80  # first bytes of code points
    symbol = np.isin(raw, np.frombuffer(SYMBOLS, np.uint8))
    starts_at = np.r_[0, ends[:-1]]
    per_text = lambda mask: np.add.reduceat(mask.astype(np.int64), starts_at)
    word_start = ~white & np.r_[True, white[:-1]]
    doc = np.searchsorted(ends, np.flatnonzero(word_start), "right")
    values = np.fromiter(map(seen.__getitem__, joined.split()), np.uint64, len(doc))
    points = np.cumsum(heads & ~white)
    stop = np.flatnonzero(~white & np.r_[white[1:], True])
    chars = np.diff(np.r_[0, points[stop]])  # code points of each word
    upto = np.r_[0, np.cumsum(chars)]
    out = {"n_words": np.bincount(doc, minlength=n_texts), "word_chars": per_text(heads & ~white), "n_symbols": per_text(symbol)}
    total = np.maximum(out["word_chars"], 1)
    salt = np.array([xxhash.xxh64_intdigest(b"%d" % i, 11) for i in range(n_texts)], np.uint64)[doc] if len(doc) else np.empty(0, np.uint64)
    window, repeated = values, np.ones(len(values), bool)
    for n in range(2, LONGEST + 1):
        window = rolling_values(values, n, window)
        m = len(window)
        maybe = np.flatnonzero(repeated[:m] & repeated[1 : m + 1] & (doc[:m] == doc[n - 1 :])) if m else np.empty(0, np.int64)
        keys = window[maybe] ^ salt[maybe]
        order = np.argsort(keys, kind="stable")
        first = run_starts(keys[order])
        sizes = np.diff(np.r_[first, len(keys)])
        repeated = np.zeros(len(values), bool)
        repeated[maybe[order[np.repeat(sizes > 1, sizes)]]] = True
        if n in TOP:
            one = maybe[order[first[sizes > 1]]] if len(first) else np.empty(0, np.int64)
            most = np.zeros(n_texts, np.int64)
            np.maximum.at(most, doc[one], (upto[one + n] - upto[one]) * sizes[sizes > 1])
            out[f"top_{n}"] = most / total
        if n in COVER:
            edge = np.zeros(len(values) + 1, np.int64)
            at = np.flatnonzero(repeated)
            np.add.at(edge, at, 1)
            np.add.at(edge, at + n, -1)
            inside = np.cumsum(edge[:-1]) > 0
            out[f"dup_{n}"] = np.bincount(doc[inside], chars[inside], n_texts) / total
            if n == 8:
                out["n_repeat_words"] = np.bincount(doc[inside], minlength=n_texts)
    dup_lines, dup_chars, lines = np.zeros(n_texts, np.int64), np.zeros(n_texts), np.zeros(n_texts, np.int64)
    for i, t in enumerate(texts):
        known = set()
        for line in t.split(b"\n"):
            if line in known:
                dup_lines[i] += 1
                dup_chars[i] += len(line.decode("utf-8", "replace"))
            elif line.strip(b" \t\n\r\x0b\x0c"):
                known.add(line)
            else:
                continue
            lines[i] += 1
    out |= {"n_dup_lines": dup_lines, "lines": dup_lines / np.maximum(lines, 1), "line_chars": dup_chars / np.maximum(per_text(heads) - 1, 1)}
    out["symbols"] = out["n_symbols"] / np.maximum(out["n_words"], 1)
    return out


def repetition_quality(docs: DataFrame, limits: dict[str, float] = LIMITS, min_words: int = 20, repeat_percent: int = 30, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Counts, shares and verdict for every whole text."""
    kind = docs.schema[key].dataType.simpleString()
    shares = [*SHARES, "lines", "line_chars", "symbols"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = WordValues()
        for batch in batches:
            for first, texts in text_slices(batch.column(1)):
                m = measure(texts, seen)
                base = (m["n_words"] < min_words) | (100 * m["n_repeat_words"] > repeat_percent * m["n_words"])
                kept = ~base
                for k, most in limits.items():
                    kept &= m[k] <= most
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(first, len(texts)), *(pa.array(m[c], pa.int64()) for c in COUNTS), *(pa.array(m[c], pa.float64()) for c in shares), pa.array(base), pa.array(kept)],
                    ["k", *COUNTS, *shares, "base_failed", "kept"],
                )

    schema = f"k {kind}, " + ", ".join(f"{c} long" for c in COUNTS) + ", " + ", ".join(f"`{c}` double" for c in shares) + ", base_failed boolean, kept boolean"
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, schema).withColumnRenamed("k", key)
