"""The near-copy stage of the pipeline against brute force."""

import random

import corpus_pipeline


def shingle_sets(t):
    w = t.lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute_force(rows, least=0.8):
    """Ids that stay: the smallest of each component."""
    top = {i: i for i, _ in rows}

    def root(i):
        return i if top[i] == i else root(top[i])

    sets = [(i, shingle_sets(t or "")) for i, t in rows]
    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a == b or len(a & b) / len(a | b) >= least:
                x, y = sorted((root(i), root(j)))
                top[y] = x
    return sorted(i for i in top if root(i) == i)


def test_stage_keeps_one_of_near_copies(spark):
    rng = random.Random(3)
    word = lambda: f"w{rng.randrange(5000)}"
    texts = [None, "", " \n", "one two three", "One two three", "one two four"]
    for n in (12, 60, 300):
        for _ in range(3):
            base = [word() for _ in range(n)]
            texts.append(" ".join(base))
            for changed in (1, 1, 2, 3, 5, 8):
                copy = list(base)
                for _ in range(changed):
                    copy[rng.randrange(n)] = word()
                texts.append(" ".join(copy))
    # A chain of small steps, a large group around one text, and a passage that unrelated texts share.
    step = [word() for _ in range(80)]
    for i in range(12):
        texts.append(" ".join(step))
        step[5 * i] = word()
    base, passage = [word() for _ in range(100)], [word() for _ in range(30)]
    texts += [" ".join(base[:k] + [word()] + base[k + 1 :]) for k in range(60)]
    texts += [" ".join(passage + [word() for _ in range(40)]) for _ in range(60)]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(r.doc_id for r in corpus_pipeline.near_copies(spark, docs, "").collect())
    assert got == brute_force(rows) and len(got) < len(rows) - 60


def test_rows_that_share_an_id(spark):
    """Repeated rows, and texts of one id that differ, are compared each."""
    from neardup.llm.near_copies import near_copies

    base = [f"v{i}" for i in range(120)]
    close = " ".join(base[:60] + ["other"] + base[61:])
    apart = " ".join(f"u{i}" for i in range(120))
    rows = [(1, " ".join(base))] * 5 + [(1, apart), (2, close), (None, close), (3, apart), (4, None), (5, "")]
    got = near_copies(spark.createDataFrame(rows, "row long, text string")).collect()
    assert len(got) == len(rows)
    group = {(r.row, r.component_id) for r in got}
    assert {(2, 1), (None, 1), (3, 1), (4, 4), (5, 4)} <= group
