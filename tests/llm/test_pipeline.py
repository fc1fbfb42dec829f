"""The pipeline's stages, one behind the other, against plain code; hard rows, clashing names and empty tables."""

import random
import re

import pytest

import corpus_pipeline

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SHARED = "this very line is found in many of the documents and goes"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row int, taken string, n_lines int, id long, sh string, text_hash int"
WORDS = {"en": "the cat and a house are of this old town while it was not there", "de": "der hund und das haus sind von dieser alten stadt aber nicht immer da"}


def texts():
    rng = random.Random(9)

    def prose(lang, n):
        own = WORDS[lang].split()
        return " ".join(rng.choice(own) + rng.choice(["", "", str(rng.randrange(9))]) for _ in range(n))

    item = " ".join(f"item{i}" for i in range(14))
    out = []
    for k in range(60):
        lang = "en" if k % 2 else "de"
        t = prose(lang, rng.randint(20, 60))
        if k % 3 == 0:
            t += f"\n  {SHARED.upper() if k % 2 else SHARED} \n" + prose(lang, 12)
        if k % 10 == 4:
            t += " " + item + " " + prose(lang, 5)
        out.append((t, lang))
        if k % 7 == 0:  # a near copy: a word at the end is another one
            out.append((t + " x", lang))
    out += [(out[5][0], "en"), (None, "en"), ("", None), (" \n\t", "de"), ("12 ² ½ 34", "de"), (prose("en", 20_000), "en"), (prose("de", 40), None)]
    return item, out


@pytest.fixture(scope="module")
def made(spark, tmp_path_factory):
    item, rows = texts()
    sf = str(tmp_path_factory.mktemp("sf"))
    table = [(i, t, lang, f"s{i % 3}" if i % 11 else None, len(t or ""), i, "x", i, 1, "y", 2) for i, (t, lang) in enumerate(rows)]
    table += [table[8], (None, "the cat and a house are of this old town in spring", "en", "s1", 1, 0, "x", 0, 1, "y", 2)]
    spark.createDataFrame(table, SCHEMA).write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([(1, item), (1, "other words here"), (None, None)], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    spark.createDataFrame([(i, i % 2, 0) for i in range(0, 50, 3)], "doc_id long, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    return sf


def without_shared(rows):
    keys = {}
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(LOWER)
    for r in rows:
        for line in (r["text"] or "").split("\n"):
            if len(key(line)) >= 40:
                keys.setdefault(key(line), set()).add(-1 if r["doc_id"] is None else r["doc_id"])
    shared = {k: max(v) for k, v in keys.items() if len(v) >= 5}
    out = []
    for r in rows:
        own = -1 if r["doc_id"] is None else r["doc_id"]
        stay = [line for line in (r["text"] or "").split("\n") if shared.get(key(line), own) == own]
        out.append(r | {"text": "\n".join(stay), "n_chars": len("\n".join(stay))})
    return out


def one_of_each(rows):
    sets = []
    for r in rows:
        w = (r["text"] or "").translate(LOWER).split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    top = list(range(len(rows)))

    def root(i):
        return i if top[i] == i else root(top[i])

    order = lambda i: (rows[i]["doc_id"] is None, rows[i]["doc_id"] or 0)
    for i, a in enumerate(sets):
        for j in range(i):
            if a == sets[j] or len(a & sets[j]) / len(a | sets[j]) >= 0.8:
                x, y = sorted((root(i), root(j)), key=order)
                top[y] = x
    return [rows[i] for i in range(len(rows)) if root(i) == i]


def uncontaminated(rows, item):
    need = item.split()
    windows = {tuple(need[i : i + 10]) for i in range(len(need) - 9)} | {("other", "words", "here")}

    def hit(text):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(LOWER))
        return any(tuple(w[i : i + n]) in windows for n in (3, 10) for i in range(len(w) - n + 1))

    return [r for r in rows if not hit(r["text"])]


def same(got, want):
    order = lambda r: (r["doc_id"] is None, r["doc_id"] or 0, r["text"] or "")
    assert sorted(got, key=order) == sorted(want, key=order)


def test_stages_against_plain_code(spark, made):
    item, _ = texts()
    docs = spark.read.parquet(f"{made}/documents.parquet")
    names, rows = docs.columns, [r.asDict() for r in docs.collect()]
    plain = {"line_dedup": without_shared, "simhash_dedup": one_of_each, "decontamination": lambda x: uncontaminated(x, item)}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, made)
        got = [r.asDict() for r in out.collect()]
        if name == "language_id":
            has_letters = [r for r in rows if any(c.isalpha() for c in r["text"] or "")]
            assert all(r in has_letters for r in got) and len(got) >= 0.95 * len(has_letters)
        elif name == "mixing":
            assert out.columns == [c for c in names if c != "taken"] + ["taken"]
            assert all(0 < r["taken"] <= 2 * len(r["text"].split()) for r in got) and {r["doc_id"] for r in got} <= {r["doc_id"] for r in rows}
            total = sum(len(r["text"].split()) for r in rows)
            assert abs(sum(r["taken"] for r in got) - 1.5 * total) <= 4
            break
        else:
            same(got, plain[name](rows))
            assert len(got) < len(rows) or name == "line_dedup"
        assert out.columns == names
        docs, rows = spark.createDataFrame([tuple(r[c] for c in names) for r in got], out.schema), got


def test_whole_run_and_empty_table(spark, made, tmp_path):
    assert corpus_pipeline.run(spark, made).filter("taken > 0").count() > 20
    for name in ("benchmark", "labels", "documents"):
        spark.read.parquet(f"{made}/{name}.parquet").limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
