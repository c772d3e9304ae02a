"""Fixtures of documents with every awkward case, and plain reference versions."""

import re

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, node string, added int, row int, key string, n_lines int"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def prose(seed: int, n: int) -> str:
    x, out = seed * 7919 + 13, []
    for i in range(n):
        x = (x * 1103515245 + 12345) % (1 << 31)
        out.append("w" + str(x % 5000) + ("." if i % 11 == 10 else ""))
    return " ".join(out)


def corpus() -> list[tuple]:
    base = [prose(s, 60 + 7 * s) for s in range(12)]
    texts = [*base, base[0], base[0], base[1].replace("w", "W", 4) + " tail", base[2] + " one two", None, "", " \n\t ", "short text", "short text", "x" * 5000, prose(99, 9000)]
    texts += ["a b c d e f g h " * 6, "line one here\nline two here\nline three here\nline four", "intro\nline one here\nline two here\nline three here\nother end", "line one here\nline two here\n\nline three here"]
    texts += ["mail bob.x@mail7.example.com or +1 (377) 555-0271, 10.0.0.1 and 4111 1111 1111 1111 ok é😀 z@b.co", "999.1.1.1 1.2.3.4.5 +1 2 a@b c@d.e@f.g 4111111111111112", "«ÄÖ ßüé» naïve 😀😀 日本語 ﬁ"]
    rows = [(i, t) for i, t in enumerate(texts)]
    rows += [(3, texts[3]), (None, base[4]), (None, None)]
    return [(i, t, "en", "s", len(t or ""), "n", 1, 2, "k", 3) for i, t in rows]


def docs(spark, rows=None):
    return spark.createDataFrame(corpus() if rows is None else rows, SCHEMA)
