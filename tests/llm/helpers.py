"""A small corpus with every awkward case, and brute-force answers."""

from __future__ import annotations

import random
import re

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall(text or "")


def lower(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def sentence(r, n, vocabulary):
    return " ".join(r.choice(vocabulary) for _ in range(n)).capitalize() + "."


def corpus(seed=1, n=60):
    """(doc_id, text) with nulls, empties, copies, near copies, shared passages, repeated rows and a very long text."""
    r = random.Random(seed)
    vocabulary = ["the", "of", "and", "a"] * 6 + ["".join(r.choice("abcdefghilmnorstu") for _ in range(r.randint(2, 8))) for _ in range(400)]
    passage = sentence(r, 45, vocabulary)
    rows = [(0, None), (1, ""), (2, "  \n\t "), (3, "one two"), (4, "one two"), (5, "word " * 120), (6, "x " + "word " * 90 + "y")]
    for i in range(7, n):
        kind = i % 6
        text = "\n".join(sentence(r, r.randint(6, 25), vocabulary) for _ in range(r.randint(2, 8)))
        if kind == 1:
            text = rows[-1][1] or text
        elif kind == 2 and rows[-1][1]:
            w = rows[-1][1].split(" ")
            w[len(w) // 2] = "changed"
            text = " ".join(w)
        elif kind == 3:
            text = text + "\n" + passage
        elif kind == 4:
            text = passage + "\n" + text
        rows.append((i, text))
    rows.append((n, "\n".join(sentence(r, 20, vocabulary) for _ in range(400))))
    rows.append(rows[10])
    rows.append(rows[0])
    rows.append((n + 1, "Éa ß “quoted” 123 it's <|endoftext|> ½ ＡＢ ​ end"))
    return rows


def documents(spark, rows=None):
    """With the columns of documents, and more whose names operators use inside."""
    rows = corpus() if rows is None else rows
    full = [(i, t, "en" if i is None or i % 3 else None, f"src{i or 0 % 3}", len(t or ""), 1, "z", b"k") for i, t in rows]
    return spark.createDataFrame(full, "doc_id long, text string, lang string, source string, n_chars long, score int, rest string, bucket binary")
