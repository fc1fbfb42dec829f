"""Token counts from compiled finite-state transducers.

Two deterministic transducers make a count:

* The *boundary transducer* reads classes of code points and emits where pieces start.
  A text is cut into chunks of equal length; for every chunk the map from each entry
  state to its exit state is computed for all chunks at once, the maps are composed by
  a parallel prefix scan, and with each chunk's entry state known the marks are emitted.
* The *piece transducer* reads the bytes of a piece. Its state says which bytes at the end may
  still become part of a longer token, and the last token of each prefix that ends among them. A
  transition carries the change of the number of tokens that the byte brings. Transitions are
  compiled when they are first taken and then kept as a table by state and byte; the counts along
  a path add up to those of the piece.

Null texts count as empty. Empty texts have no token. Repeated rows are counted each;
other columns are not read.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

# Classes of code points. STMD to LL are letters that may end a contraction.
OTHER, LETTER, NUMBER, BLANK, SPACE, APOSTROPHE, STMD, R, V, E, LL, END = range(12)
# States of the boundary transducer.
START, IN_LETTERS, IN_NUMBERS, IN_OTHERS, ONE_BLANK, ONE_SPACE, MORE_BLANK, MORE_SPACE, QUOTE, QUOTE_R, QUOTE_V, QUOTE_L = range(12)
HERE, BEFORE = 1, 2  # a piece starts at this code point; at the one before
CHUNK = 256
CACHE_PIECES = 400_000
MOST_STATES = 300_000  # then the transducer is compiled anew
NEVER = 1 << 30  # the rank of what does not merge
LETTERS = {LETTER, STMD, R, V, E, LL}


def boundary_tables() -> tuple[np.ndarray, np.ndarray]:
    """Next state and emitted marks by state and class."""
    nxt, out = np.zeros((12, 12), np.uint8), np.zeros((12, 12), np.uint8)

    def begin(c: int) -> tuple[int, int]:
        if c in LETTERS:
            return IN_LETTERS, HERE
        return {NUMBER: (IN_NUMBERS, HERE), BLANK: (ONE_BLANK, HERE), SPACE: (ONE_SPACE, HERE), APOSTROPHE: (QUOTE, HERE), OTHER: (IN_OTHERS, HERE), END: (START, 0)}[c]

    def joined(c: int) -> int:
        return IN_LETTERS if c in LETTERS else IN_NUMBERS if c == NUMBER else IN_OTHERS

    for c in range(12):
        white, step = c in (BLANK, SPACE), {}
        step[START] = begin(c)
        step[IN_LETTERS] = (IN_LETTERS, 0) if c in LETTERS else begin(c)
        step[IN_NUMBERS] = (IN_NUMBERS, 0) if c == NUMBER else begin(c)
        step[IN_OTHERS] = (IN_OTHERS, 0) if c in (OTHER, APOSTROPHE) else begin(c)
        more = (MORE_BLANK if c == BLANK else MORE_SPACE, 0)
        for one, many, blank in ((ONE_BLANK, MORE_BLANK, True), (ONE_SPACE, MORE_SPACE, False)):
            after = more if white else (START, 0) if c == END else (joined(c), 0) if blank else begin(c)
            step[one] = after
            step[many] = after if white or c == END else (after[0], after[1] | BEFORE)
        step[QUOTE] = {STMD: (START, 0), R: (QUOTE_R, 0), V: (QUOTE_V, 0), LL: (QUOTE_L, 0), OTHER: (IN_OTHERS, 0), APOSTROPHE: (IN_OTHERS, 0)}.get(c) or begin(c)
        for state, last in ((QUOTE_R, E), (QUOTE_V, E), (QUOTE_L, LL)):
            s, o = step[IN_LETTERS]
            step[state] = (START, 0) if c == last else (s, o | BEFORE)
        for s, (n, o) in step.items():
            nxt[s, c], out[s, c] = n, o
    return nxt, out


def scan_maps(maps: np.ndarray) -> np.ndarray:
    """Inclusive prefix composition: row i maps an entry state of chunk 0 to the exit state of chunk i."""
    maps, step = maps.copy(), 1
    while step < len(maps):
        maps[step:] = np.take_along_axis(maps[step:], maps[:-step].astype(np.intp), 1)
        step *= 2
    return maps


def boundary_marks(classes: np.ndarray, chunk: int = CHUNK) -> np.ndarray:
    """Marks for a sequence of classes that starts in START."""
    nxt, out = (t.reshape(-1) for t in boundary_tables())
    n = len(classes)
    rows = -(-n // chunk)
    grid = np.full(rows * chunk, END, np.uint8)
    grid[:n] = classes
    steps = np.ascontiguousarray(grid.reshape(rows, chunk).T)
    maps = np.repeat(np.arange(12, dtype=np.uint8)[:, None], rows, 1)
    for c in steps:
        maps = nxt[maps.astype(np.uint8) * np.uint8(12) + c]
    state = np.r_[np.uint8(START), scan_maps(np.ascontiguousarray(maps.T))[:-1, START]]
    marks = np.empty_like(steps)
    for j, c in enumerate(steps):
        at = state * np.uint8(12) + c
        marks[j] = out[at]
        state = nxt[at]
    return marks.T.reshape(-1)[:n]


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins of byte-level vocabularies: printable bytes stand for themselves, the others follow from 256."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def load_model(path: str) -> dict:
    """What a byte-level BPE file says: token bytes, ranked merges, added strings. Files with other rules are refused."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    check_rules(spec)
    back = byte_alphabet()
    as_bytes = lambda s: bytes(back[c] for c in s)
    vocab = {as_bytes(s): i for s, i in spec["model"]["vocab"].items() if all(c in back for c in s)}
    pairs = [[as_bytes(x) for x in (m if isinstance(m, list) else m.split(" "))] for m in spec["model"]["merges"]]
    if max(vocab.values()) >= 1 << 16:
        raise ValueError("ids of more than 16 bits are not supported")
    return {"vocab": vocab, "merges": [(vocab[a], vocab[b]) for a, b in pairs], "made": [vocab[a + b] for a, b in pairs], "added": [t["content"] for t in spec["added_tokens"]]}


def check_rules(spec: dict) -> None:
    """Raises if a tokenizer file asks for rules that the transducers here are not compiled for."""
    model, before = spec["model"], spec.get("pre_tokenizer") or {}
    parts = before.get("pretokenizers") or [before]
    odd = [k for k in ("dropout", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges") if model.get(k)]
    odd += ["normalizer"] if spec.get("normalizer") else []
    odd += [] if [p.get("type") for p in parts] == ["ByteLevel"] and not parts[0].get("add_prefix_space") and parts[0].get("use_regex", True) else ["pre_tokenizer"]
    odd += [f"flags of {t['content']}" for t in spec["added_tokens"] if any(t.get(k) for k in ("single_word", "lstrip", "rstrip"))]
    if model.get("type", "BPE") != "BPE" or odd:
        raise ValueError(f"not supported in a tokenizer file: {', '.join(odd) or model['type']}")


class PieceTransducer:
    """The deterministic piece transducer, compiled from ranked merges as far as it has been needed.

    A prefix of a piece ends in exactly one last token: the longest vocabulary entry that
    stays apart from the last token of what is before it. ``live`` of a state lists the places
    from which a token may still go on: (bytes back, last token there, count there against here).
    """

    def __init__(self, model: dict):
        self.vocab, self.made = model["vocab"], model["made"]
        self.ranks = {a << 16 | b: rank for rank, (a, b) in enumerate(model["merges"])}
        self.begins = {b[:i] for b in self.vocab for i in range(len(b))}  # what a token may begin with
        self.single = [self.vocab[bytes([i])] for i in range(256)]
        self.text = {i: b for b, i in self.vocab.items()}
        self.forget()

    def forget(self) -> None:
        """Back to the start state alone; changes no count."""
        self.pairs: dict[tuple[int, int], bool] = {}
        self.numbers: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.next: list[dict[int, tuple[int, int]]] = []  # by state: byte -> (next state, emitted change)
        self.state((b"", ((0, -1, 0),)))

    def state(self, key: tuple) -> int:
        n = self.numbers.setdefault(key, len(self.states))
        if n == len(self.states):
            self.states.append(key)
            self.next.append({})
        return n

    def merged(self, text: bytes) -> list[int]:
        """The tokens of a byte string by ranked merges, the lowest rank and then the leftmost first."""
        ids, rank_of, made = [self.single[b] for b in text], self.ranks.get, self.made
        ranks = [rank_of(a << 16 | b, NEVER) for a, b in zip(ids, ids[1:])]
        while ranks and (low := min(ranks)) != NEVER:
            i = ranks.index(low)
            ids[i] = made[low]
            del ids[i + 1], ranks[i]
            if i < len(ranks):
                ranks[i] = rank_of(ids[i] << 16 | ids[i + 1], NEVER)
            if i:
                ranks[i - 1] = rank_of(ids[i - 1] << 16 | ids[i], NEVER)
        return ids

    def apart(self, a: int, b: int) -> bool:
        """Whether tokens a, b stay as they are when a stands right before b; a < 0: start of the piece."""
        if (a, b) not in self.pairs:
            self.pairs[a, b] = self.merged(self.text[b]) == [b] if a < 0 else self.merged(self.text[a] + self.text[b]) == [a, b]
        return self.pairs[a, b]

    def compile(self, state: int, byte: int) -> tuple[int, int]:
        """Makes the transition of a state under a byte."""
        tail, live = self.states[state]
        text = tail + bytes([byte])
        for back, last, count in live:  # longest token first
            token = self.vocab.get(text[len(tail) - back :])
            if token is not None and self.apart(last, token):
                change = count + 1
                break
        else:
            raise ValueError("the vocabulary lacks single bytes")
        on = [(back + 1, last, count - change) for back, last, count in live if text[len(tail) - back :] in self.begins]
        far = on[0][0] if on else 0
        self.next[state][byte] = way = self.state((text[len(text) - far :], (*on, (0, token, 0)))), change
        return way

    def count(self, piece: bytes) -> int:
        state = total = 0
        for byte in piece:
            way = self.next[state].get(byte) or self.compile(state, byte)
            state = way[0]
            total += way[1]
            if len(self.states) > MOST_STATES:
                here = self.states[state]
                self.forget()
                state = self.state(here)
        return total


class PieceCounts(dict):
    """piece -> number of tokens, run through the transducer when first asked for."""

    def __init__(self, model: dict):
        super().__init__()
        self.transducer = PieceTransducer(model)

    def __missing__(self, piece: str) -> int:
        n = self.transducer.count(piece.encode("utf-8", "surrogatepass"))
        if len(piece) <= 64:
            if len(self) >= CACHE_PIECES:
                self.clear()
            self[piece] = n
        return n


class Classes:
    """Class of every code point, by the Unicode tables that the pattern's library has."""

    def __init__(self):
        import regex

        self.patterns = [(LETTER, regex.compile(r"\p{L}")), (NUMBER, regex.compile(r"\p{N}")), (SPACE, regex.compile(r"\s"))]
        self.table = np.full(0x110000, 255, np.uint8)
        for chars, kind in ((" ", BLANK), ("'", APOSTROPHE), ("stmd", STMD), ("r", R), ("v", V), ("e", E), ("l", LL)):
            for c in chars:
                self.table[ord(c)] = kind

    def of(self, points: np.ndarray) -> np.ndarray:
        got = self.table[points]
        if (got == 255).any():
            for p in np.unique(points[got == 255]):
                self.table[p] = next((k for k, r in self.patterns if r.match(chr(p))), OTHER)
            got = self.table[points]
        return got


_here: dict = {}


def counter(key: str, model: dict) -> tuple[PieceCounts, Classes]:
    """The compiled transducers of this worker process; kept between tasks."""
    if key not in _here:
        _here.clear()
        _here[key] = PieceCounts(model), Classes()
    return _here[key]


def count_texts(texts: list[str], pieces: PieceCounts, classes: Classes, added: list[str]) -> np.ndarray:
    """Tokens of each text. Added strings count one each and end a piece."""
    totals = np.zeros(len(texts), np.int64)
    segments, owner = [], []
    for i, t in enumerate(texts):
        parts = [t]
        for a in added:
            parts = [x for p in parts for x in p.split(a)]
        totals[i] = len(parts) - 1
        segments += parts
        owner += [i] * len(parts)
    joined = "\0".join(segments) + "\0"
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    kinds = classes.of(points)
    ends = np.cumsum([len(s) + 1 for s in segments]) - 1
    kinds[ends] = END
    marks = boundary_marks(kinds)
    starts = (marks & HERE).astype(bool)
    starts[:-1] |= (marks[1:] & BEFORE).astype(bool)
    starts[ends] = True  # the separators, left out below
    at = np.flatnonzero(starts)
    to = np.r_[at[1:], len(points)]
    keep = kinds[at] != END
    at, to = at[keep], to[keep]
    counts = np.fromiter(map(pieces.__getitem__, [joined[a:b] for a, b in zip(at.tolist(), to.tolist())]), np.int64, len(at))
    segment = np.searchsorted(ends, at)
    np.add.at(totals, np.asarray(owner, np.int64)[segment], counts)
    return totals


def token_counts(docs: DataFrame, tokenizer: str, limit: int = 1024, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Bytes and tokens of every whole text; ``over_limit`` says whether there are more than ``limit`` tokens."""
    spark: SparkSession = docs.sparkSession
    model = spark.sparkContext.broadcast(load_model(tokenizer))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces, classes = counter(tokenizer, model.value)
        for batch in batches:
            n_bytes, n_tokens = [], []
            for rows in slices(batch.column(1)):
                n_bytes += [len(b) for b in rows]
                n_tokens.append(count_texts([b.decode("utf-8", "replace") for b in rows], pieces, classes, model.value["added"]))
            tokens = np.concatenate(n_tokens) if n_tokens else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_bytes, pa.int64()), pa.array(tokens, pa.int64()), pa.array(tokens > limit, pa.bool_())], ["k", "n_bytes", "n_tokens", "over_limit"])

    from neardup.llm.common import text_slices

    slices = lambda column: (rows for _, rows in text_slices(column, 1 << 20))
    kind = docs.schema[key].dataType.simpleString()
    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(run, f"k {kind}, n_bytes long, n_tokens long, over_limit boolean").withColumnRenamed("k", key)
