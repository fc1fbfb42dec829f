"""Toxicity from a weighted finite-state pattern grammar.

Lexical transducers read the letters of a word and emit one symbol: insult, threat, target
(whom one speaks to), negation or reported speech. Three clause transducers are composed into
one grammar over these symbols: the first marks an insult or threat that stands within ``SCOPE``
words behind a negation, the second one behind a word of reported speech, the third one in a
clause that speaks to somebody. The third guesses that at the start of the clause, and only the
path whose guess comes true reaches the end (a sentence mark or line end). A path emits a pattern
for each insult or threat: its kind and its contexts.

The weight of a pattern is learned for that pattern, so a word that is negated, reported or not
aimed at anyone weighs by what was learned for that context, not by itself. A text's score is
log-linear in the weights of the paths of its clauses.

Insult stems and all weights are learned on labelled rows that are not held out, from a
bounded sample (``sample`` rows of each label, by a hash of the id, of at most SAMPLE_BYTES each).
A stem's evidence is the number of different neighbourhoods it has in toxic texts, as copies of a
text prove nothing new. Empty and null texts match no pattern and get the score of that. Repeated
labels count once, as toxic if any says so. Rows that share an id are scored each. An empty table
gives no rows, and without labels nothing is toxic. Other columns are not read.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from neardup.functions.optim import minimise
from neardup.llm.common import held_out, text_slices

WORD, INSULT, THREAT, TARGET, NEGATION, REPORT, BREAK = range(7)
PIECES = re.compile(r"n['’]t\b|[^\W\d_]+|[.!?;:\n]")
NOT = re.compile(r"(?=n['’]t\b)")
SAMPLE = 1500
SAMPLE_BYTES = 1 << 17
#: Words up to which a negation reaches.
SCOPE = 3
# Fixed word lists of four languages.
TARGETS = "you your yours yourself dich dir dein deine euch euer tu te toi ton vous votre tú ti usted ustedes vosotros"
NEGATIONS = "not no never none neither nor n't n’t nicht kein keine keiner nie niemals pas jamais aucun nunca jamás ningún ninguna"
REPORTS = "said says say wrote writes called calls quoted sagte sagt schrieb nannte zitierte disait écrit écrivait appelé dijo dice escribió llamó"
THREATS = "kill kills killing destroy hurt burn shoot stab töten umbringen vernichten tuer détruire brûler matar destruir quemar"

#: A hit, its kind and its contexts; the clause transducers fill in one context each.
Hit = tuple[int, bool, bool, bool]
PATTERNS: list[Hit] = [(kind, *contexts) for kind in (INSULT, THREAT) for contexts in product((False, True), repeat=3)]
#: For each pattern how often it was matched and whether at all; then the share of words that are hits.
FEATURES = 2 * len(PATTERNS) + 1


def pieces_of(text: str) -> list[str]:
    """Words and clause ends in lower case; n't is a word of its own."""
    text = text.lower()
    return PIECES.findall(NOT.sub(" ", text) if "n't" in text or "n’t" in text else text)


def stem_evidence(texts: list[str], toxic: np.ndarray, lengths: tuple[int, ...] = (4, 5, 6, 7, 8)) -> tuple[dict, dict, dict]:
    """Candidate stems ("lo..." as a prefix, "=word" as a whole word): neighbourhoods in toxic texts, texts, occurrences in others."""
    around: dict[str, set] = defaultdict(set)
    inside: dict[str, set] = defaultdict(set)
    other: dict[str, int] = defaultdict(int)
    for i in np.flatnonzero(toxic):
        words = [w for w in pieces_of(texts[i]) if w[0].isalpha()]
        for j, w in enumerate(words):
            place = (words[j - 1] if j else "", words[j + 1] if j + 1 < len(words) else "")
            for s in ["=" + w, *(w[:n] for n in lengths if len(w) >= n)]:
                around[s].add(place)
                inside[s].add(int(i))
    words = Counter(w for i in np.flatnonzero(~toxic) for w in pieces_of(texts[i]))
    for w, n in words.items():
        for s in ["=" + w, *(w[:k] for k in lengths if len(w) >= k)]:
            if s in around:
                other[s] += n
    return around, inside, other


def learn_stems(texts: list[str], toxic: np.ndarray, least: int = 4, purity: float = 0.97, most: int = 400) -> list[str]:
    """Stems, chosen greedily by the toxic texts that they newly explain."""
    around, inside, other = stem_evidence(texts, toxic)
    ratio = toxic.sum() / max(1, (~toxic).sum())
    good = {s: len(p) for s, p in around.items() if len(p) >= least and len(inside[s]) >= least and len(p) / (len(p) + other.get(s, 0) * ratio + 0.05) >= purity}
    left, chosen = {s: set(inside[s]) for s in good}, []
    open_texts = set(map(int, np.flatnonzero(toxic)))
    while left and len(chosen) < most:
        # Most neighbourhoods first; of equal ones the shorter stem.
        best = max(left, key=lambda s: (min(good[s], len(left[s] & open_texts) * 50), good[s], -len(s), s))
        if not left[best] & open_texts:
            break
        # A longer form of it that loses next to nothing but is found less in other texts.
        finer = [s for s in left if s.lstrip("=").startswith(best) and good[s] >= 0.97 * good[best] and other.get(s, 0) < other.get(best, 0)]
        if finer:
            left.pop(best)
            best = min(finer, key=lambda s: (other.get(s, 0), -good[s], s))
        chosen.append(best)
        open_texts -= left.pop(best)
    # Further stems that are as pure, even if the texts are explained already.
    more = [s for s in sorted(left, key=lambda s: -good[s]) if good[s] >= 4 * least and not other.get(s)]
    for s in more:
        if not covered(s, chosen):
            chosen.append(s)
    return sorted(chosen[:most])


def covered(stem: str, chosen: list[str]) -> bool:
    bare = stem.removeprefix("=")
    return any((bare == c[1:] if c[0] == "=" else bare.startswith(c)) for c in chosen)


class Lexicon(dict):
    """word -> symbol, by the lexical transducers; compiled to a prefix tree."""

    def __init__(self, stems: list[str]):
        super().__init__()
        self.fixed = {w: k for k, ws in ((THREAT, THREATS), (TARGET, TARGETS), (NEGATION, NEGATIONS), (REPORT, REPORTS)) for w in ws.split()}
        self.next: list[dict[str, int]] = [{}]
        self.accept: dict[int, str] = {}  # state -> "any" (all that goes on) or "end"
        for s in stems:
            state = 0
            for c in s.removeprefix("="):
                if c not in self.next[state]:
                    self.next[state][c] = len(self.next)
                    self.next.append({})
                state = self.next[state][c]
            if self.accept.get(state) != "any":
                self.accept[state] = "end" if s[0] == "=" else "any"
        self.update({c: BREAK for c in ".!?;:\n"})
        self.room = 300_000

    def __missing__(self, word: str) -> int:
        state, symbol = 0, self.fixed.get(word, WORD)
        for i, c in enumerate(word):
            state = self.next[state].get(c, -1)
            if state < 0:
                break
            how = self.accept.get(state)
            if how == "any" or how == "end" and i == len(word) - 1:
                symbol = INSULT
                break
        if len(self) < self.room:
            self[word] = symbol
        return symbol


@dataclass
class Transducer:
    """States are 0, 1, ...; ``arcs`` has (what is emitted, next state) by state and symbol. Each arc reads one symbol and emits one; it may have several ways to go on, or none."""

    arcs: list[dict]
    starts: frozenset[int]
    finals: frozenset[int]

    def compose(self, other: Transducer) -> Transducer:
        """Reads what this reads; what this emits is read by ``other``. Only pairs of states that can be reached are made."""
        number, arcs, todo = {}, [], []

        def state(pair: tuple[int, int]) -> int:
            if pair not in number:
                number[pair] = len(arcs)
                arcs.append({})
                todo.append(pair)
            return number[pair]

        starts = frozenset(state(pair) for pair in product(sorted(self.starts), sorted(other.starts)))
        while todo:
            x, y = todo.pop()
            for symbol, ways in self.arcs[x].items():
                arcs[number[x, y]][symbol] = [(out, state((to, then))) for middle, to in ways for out, then in other.arcs[y].get(middle, ())]
        finals = frozenset(n for (x, y), n in number.items() if x in self.finals and y in other.finals)
        return Transducer(arcs, starts, finals)

    def run(self, symbols: list) -> list:
        """What the accepted path emits, clause by clause; at the end of a clause a path starts anew or stops."""
        out: list = []
        live = {s: [] for s in self.starts}
        for symbol in [*symbols, BREAK]:
            live = {to: [*path, emitted] for state, path in live.items() for emitted, to in self.arcs[state].get(symbol, ())}
            if symbol == BREAK:
                out += next((path for state, path in live.items() if state in self.finals), [])
                live = {s: [] for s in self.starts}
        return out


def clause_machine(n: int, step, finals: set[int], alphabet: list, starts: tuple[int, ...] = (0,)) -> Transducer:
    """From ``step(state, symbol)``, which gives (emitted, next state) or None."""
    return Transducer([{a: [way] if (way := step(s, a)) else [] for a in alphabet} for s in range(n)], frozenset(starts), frozenset(finals))


def grammar() -> Transducer:
    """Negation, reported speech and target, composed."""
    plain = [WORD, TARGET, NEGATION, REPORT, BREAK]
    unmarked = [(kind, False, False, False) for kind in (INSULT, THREAT)]
    negated = [(kind, n, False, False) for kind in (INSULT, THREAT) for n in (False, True)]
    reported = [(kind, n, r, False) for kind in (INSULT, THREAT) for n, r in product((False, True), repeat=2)]

    def negation(state: int, a):  # the state is how many words the negation still reaches
        if isinstance(a, tuple):
            return (a[0], state > 0, False, False), max(0, state - 1)
        return a, SCOPE if a == NEGATION else 0 if a == BREAK else max(0, state - 1)

    def report(state: int, a):  # 1: somebody's words
        if isinstance(a, tuple):
            return (*a[:2], state > 0, False), state
        return a, 1 if a == REPORT else 0 if a == BREAK else state

    def target(state: int, a):  # 0: nobody is spoken to, 1: somebody will be, 2: somebody was
        if isinstance(a, tuple):
            return (*a[:3], state > 0), state
        if a == TARGET:
            return (a, 2) if state else None
        return a, state

    parts = clause_machine(SCOPE + 1, negation, set(range(SCOPE + 1)), plain + unmarked), clause_machine(2, report, {0, 1}, plain + negated), clause_machine(3, target, {0, 2}, plain + reported, (0, 1))
    return parts[0].compose(parts[1]).compose(parts[2])


GRAMMAR = grammar()


def clause_patterns(symbols: list[int], n_words: int) -> np.ndarray:
    """Features of the patterns that the grammar's paths emit for the symbols of a text."""
    found = Counter(x for x in GRAMMAR.run([(s, False, False, False) if s in (INSULT, THREAT) else s for s in symbols]) if isinstance(x, tuple))
    n = np.array([found[p] for p in PATTERNS], float)
    return np.r_[np.log1p(n), n > 0, min(1.0, 20 * n.sum() / max(1, n_words))]


def text_features(text: str, lexicon: Lexicon) -> np.ndarray:
    pieces = pieces_of(text)
    symbols = list(map(lexicon.__getitem__, pieces))
    if INSULT not in symbols and THREAT not in symbols:
        return np.zeros(FEATURES)
    return clause_patterns(symbols, len(pieces))


def fit(texts: list[str], toxic: list[int], l2: float = 1e-3) -> dict:
    y = np.array(toxic, bool)
    if not len(y) or y.all() or not y.any():
        return {"stems": [], "weights": np.zeros(FEATURES), "bias": 4.0 if len(y) and y.all() else -4.0}
    stems = learn_stems(texts, y)
    lexicon = Lexicon(stems)
    x = np.array([text_features(t, lexicon) for t in texts])
    x = np.c_[x, np.ones(len(x))]

    def loss(w: np.ndarray) -> tuple[float, np.ndarray]:
        z = x @ w
        p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
        return float((np.logaddexp(0, z) - y * z).mean() + l2 * w @ w), x.T @ (p - y) / len(y) + 2 * l2 * w

    w = minimise(loss, np.zeros(x.shape[1]), 200)
    return {"stems": stems, "weights": w[:-1], "bias": float(w[-1])}


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, text: str = "text", key: str = "doc_id", label: str = "toxic") -> dict:
    """The model from at most about ``sample`` rows of each label."""
    known = labels.filter(~held_out(F.col(key)) & F.col(key).isNotNull() & F.col(label).isNotNull()).groupBy(F.col(key).alias("k")).agg(F.max(label).alias("y"))
    counts = {r["y"]: r["count"] for r in known.groupBy("y").count().collect()}  # two rows
    dice = F.pmod(F.xxhash64("k", F.lit("toxic")), F.lit(1 << 20)) / float(1 << 20)
    share = F.create_map(*[F.lit(x) for y, n in counts.items() for x in (y, sample / n)]) if counts else None
    if share is None:
        return fit([], [])
    chosen = known.filter(dice < F.element_at(share, F.col("y")))
    short = docs.filter(F.coalesce(F.octet_length(text), F.lit(0)) <= SAMPLE_BYTES)
    rows = short.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen), "k").select("k", F.coalesce("t", F.lit("")).alias("t"), "y").collect()
    rows = sorted(rows, key=lambda r: (r.k, r.t))
    return fit([r.t for r in rows], [int(r.y > 0) for r in rows])


def score_toxicity(docs: DataFrame, model: dict, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, held_out, score, predicted) for every whole text."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        lexicon = Lexicon(m["stems"])
        for batch in batches:
            for first, texts in text_slices(batch.column(1), 8 << 20):
                x = np.array([text_features(t.decode("utf-8", "replace"), lexicon) for t in texts])
                score = 1 / (1 + np.exp(-(x @ m["weights"] + m["bias"])))
                part = batch.slice(first, len(texts))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(score), pa.array((score >= 0.5).astype(np.int32))], ["k", "held_out", "score", "predicted"])

    slim = docs.select(F.col(key).alias("k"), F.col(text).alias("t"), held_out(F.col(key)).alias("held_out"))
    return slim.mapInArrow(run, f"k {kind}, held_out boolean, score double, predicted int").withColumnRenamed("k", key)
