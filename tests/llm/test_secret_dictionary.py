"""The dictionary of the secret scan is counted over all documents."""

from neardup.llm import secret_scan


def test_dictionary_of_all_documents(spark):
    letters = "bcdfghjklm"
    name = lambda i: "word" + "".join(letters[int(c)] for c in f"{i:04d}")
    # Each word is in two documents far apart; "once" words in one only.
    rows = [(i, f"{name(i % 1000)} Once{name(i)}") for i in range(2000)]
    model = secret_scan.train(spark.createDataFrame(rows, "doc_id long, text string"))
    assert all(name(i) in model["words"] for i in range(1000))
    assert not any("once" + name(i) in model["words"] for i in range(2000))


def test_negative_words_come_from_all_of_it():
    words = [f"{a}{b}{c}zz" for a in "abcdefghij" for b in "klmnopqrst" for c in "uvwxyzabcd"]
    text = " ".join(t for t, *_ in secret_scan.labelled_findings([" ".join(w.upper() for w in words)], words)).lower()
    assert any(w in text for w in words[-100:])
