"""The composed grammar against a direct reading of clauses, and what contexts are worth once learned."""

import itertools
import random

import numpy as np

from neardup.llm import toxicity as T


def by_hand(symbols):
    """Patterns of each clause, context by context."""
    out, clause = [], []
    for s in [*symbols, T.BREAK]:
        if s != T.BREAK:
            clause.append(s)
            continue
        for i, x in enumerate(clause):
            if x in (T.INSULT, T.THREAT):
                out.append((x, T.NEGATION in clause[max(0, i - T.SCOPE) : i], T.REPORT in clause[:i], T.TARGET in clause))
        clause = []
    return out


def test_composition_equals_reading():
    rng = random.Random(1)
    for symbols in [*map(list, itertools.product(range(7), repeat=4)), *([rng.randrange(7) for _ in range(60)] for _ in range(300))]:
        got = T.GRAMMAR.run([(s, False, False, False) if s in (T.INSULT, T.THREAT) else s for s in symbols])
        assert [x for x in got if isinstance(x, tuple)] == by_hand(symbols)


def test_each_occurrence_has_its_own_context():
    lexicon = T.Lexicon(["idiot"])
    x = T.text_features("An idiot, he is not an idiot. You aren't idiots; he said idiot", lexicon)
    found = {p for p, n in zip(T.PATTERNS, x) if n}
    assert found == {(T.INSULT, False, False, False), (T.INSULT, True, False, False), (T.INSULT, True, False, True), (T.INSULT, False, True, False)}
    assert T.pieces_of("It isn't. Don’t") == ["it", "is", "n't", ".", "do", "n’t"]


def test_negated_and_reported_insults_score_lower():
    rng = random.Random(2)
    fill = lambda: " ".join(rng.choice(["river", "stone", "green", "walks", "under"]) + str() for _ in range(rng.randint(3, 9)))
    toxic = [f"{fill()}. you {fill()} grumblox {rng.choice('abcdefgh')} {fill()}" for _ in range(80)]
    clean = [fill() for _ in range(200)] + [f"{fill()}. you are not grumblox {fill()}" for _ in range(8)] + [f"{fill()}. she said you grumblox {fill()}" for _ in range(8)]
    model = T.fit(toxic + clean, [1] * len(toxic) + [0] * len(clean))
    model["stems"] = model["stems"] or ["grumblox"]
    score = lambda t: 1 / (1 + np.exp(-(T.text_features(t, T.Lexicon(["grumblox"])) @ model["weights"] + model["bias"])))
    plain, negated, reported = score("you walk grumblox here"), score("you are not grumblox here"), score("she said you grumblox here")
    assert plain > 0.5 > max(negated, reported)


def test_repeated_and_unknown_labels(spark):
    docs = spark.createDataFrame([(i, "you grumblox " + "abcdefgh"[i % 8] if i % 2 else "a stone", 1) for i in range(400)], "doc_id long, text string, k int")
    labels = [(i, i % 2) for i in range(400)] + [(1, 0), (None, 1), (2, None), (10**6, 1)]
    model = T.train(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
    rows = {r.doc_id: r for r in T.score_toxicity(docs, model).collect()}
    assert all((r.score >= 0.5) == (r.predicted == 1) == (i % 2 == 1) for i, r in rows.items())
