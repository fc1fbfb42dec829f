"""Labelled findings for the secret scan: formats of secrets and of what looks like them, with their verdict.

No table of the corpus labels findings, so rows are drawn from these formats. A format is what
stands in front, the value and what stands behind; ``{...}`` is drawn anew for every row:
``{62:36}`` 36 characters of an alphabet, ``{16:14-43}`` 14 to 43, ``{word}`` a dictionary word
({Word}, {WORD}: with capitals), ``{key}`` a name for a secret, ``{is}`` an assignment, ``{byte}`` a
number below 256. The value is what is between the bars.
"""

from __future__ import annotations

import re
import string
from collections.abc import Callable

import numpy as np

# Fixed values.
ALPHABETS = {"10": string.digits, "16": "0123456789abcdef", "32": string.ascii_uppercase + "234567", "52": string.ascii_letters, "62": string.ascii_letters + string.digits, "67": string.ascii_letters + string.digits + "!@#%_", "64": string.ascii_letters + string.digits + "+/"}
KEYS = ["password", "passwd", "token", "secret", "api_key", "auth"]
SIGNS = ["=", " = ", ": ", ' = "', '="']
SECRET = [
    "|AKIA{32:16}|", "|ghp_{62:36}|", "|sk_live_{62:24}|", "|AIza{62:35}|", "|eyJ{62:17}.{62:40}.{62:40}|", "|glpat-{62:20}|", "|hf_{62:34}|", "|{52:16-43}|", "|{64:40}|",
    "{key}{is}|{16:14-43}|", "{key}{is}|{62:12-43}|", "{key}{is}|{67:10-23}|", "{key}{is}|{64:40}=|", "DB_{key}{is}|{67:8-23}|", "client_{key}{is}|{62:16-31}|", "app-{key}{is}|{52:14-30}|", "Authorization: Bearer |{62:40}|",
    "|-----BEGIN RSA PRIVATE KEY-----\n{64:64}\n{64:64}\n{64:30}\n-----END RSA PRIVATE KEY-----|",
]
HARMLESS = [
    "|{10:12-18}|", "|{word}.{10:2}@mail{10:1}.example.com|", "|{byte}.{byte}.{byte}.{byte}|", "phone |{10:3}-{10:3}-{10:4}|", "commit |{16:40}|", "sha256 |{16:64}|", "checksum: |{16:32}|",
    "|{16:8}-{16:4}-{16:4}-{16:4}-{16:12}|", "https://www.example.org/|{word}/{word}-{10:6}.html|", "https://www.example.org/|{word}/{word}/{word}.html|", "/usr/lib/|{word}/{word}-{10:1}.{10:2}/{word}.so|",
    "|{word}_{word}_{10:2}|", "|{word}_{word}_{word}|", "|{Word}{Word}{Word}|", "|{word}{word}|", "|{WORD}{WORD}|", "{key}{is}|{word}|", "{key}{is}|your_{key}_here|", "{key}{is}|changeme{10:3}|", "{key}{is}|xxxxxxxxxxxx|",
    "{key}{is}|example-{key}|", "{key}{is}|000000000000|", "{key}{is}|AKIAEXAMPLE{word}|", "the {key} |{word}{10:2}{word}|", "|20{10:2}-{10:2}-{10:2}T{10:2}.{10:2}|", "version |{10:1}.{10:2}.{10:3}-{word}|",
]


def labelled_findings(contexts: list[str], dictionary: list[str] | None = None, n: int = 1800, seed: int = 11, formats: Callable[[int], bool] = lambda i: True) -> list[tuple[str, int, int, int]]:
    """(text, start, stop, verdict) in given contexts, secrets and others by turns; ``formats`` chooses by number. Words are drawn from ``dictionary``, else from the contexts."""
    rng = np.random.default_rng(seed)
    dictionary = dictionary or [w for t in contexts for w in re.findall(r"[A-Za-z]{4,12}", t)] or ["word", "text", "data"]
    split = [t.split() or ["text"] for t in contexts] or [["text"]]
    any_of = lambda x: x[int(rng.integers(len(x)))]

    def drawn(m: re.Match) -> str:
        name, _, size = m.group(1).partition(":")
        if size:
            low, _, high = size.partition("-")
            return "".join(any_of(ALPHABETS[name]) for _ in range(int(rng.integers(int(low), int(high or low) + 1))))
        word = any_of(dictionary)
        return {"word": word.lower(), "Word": word.title(), "WORD": word.upper(), "key": any_of(KEYS), "is": any_of(SIGNS), "byte": str(int(rng.integers(1, 256)))}[name]

    kinds = [[f for i, f in enumerate(of) if formats(i)] for of in (HARMLESS, SECRET)]
    out = []
    for i in range(n):
        verdict = i % 2
        front, value, back = re.sub(r"\{([^}]*)\}", drawn, kinds[verdict][i // 2 % len(kinds[verdict])]).split("|")
        around = any_of(split)
        at = int(rng.integers(0, len(around)))
        left = " ".join(around[max(0, at - 6) : at]) + " " + front
        out.append((left + value + back + ('" ' if front.endswith('"') else " ") + " ".join(around[at : at + 6]), len(left), len(left) + len(value), verdict))
    return out
