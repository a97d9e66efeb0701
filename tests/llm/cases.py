"""Small documents with every awkward case, and what they should give by plain Python."""

import re
from collections import Counter

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string, shard string, n string, rest string, length string, kept string, spans string"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def text(seed, n, step=7):
    """Pseudo-random words, never periodic."""
    out, x = [], seed * 2654435761 % 2**32 + 1
    for _ in range(n):
        x = (x * 1103515245 + 12345) % 2**31
        out.append(WORDS[x // 7 % len(WORDS)] + str(x // 1009 % 50))
    return " ".join(out)


def documents():
    """(doc_id, text, lang, source) with nulls, empties, ties, repeats, long texts and near copies."""
    base, passage = text(1, 300), text(77, 90)
    rows = [
        (0, base, "en", "a"), (1, base, "en", "a"), (1, base, "en", "a"), (2, base + " tail", "en", "b"), (3, base.replace("alpha", "ALPHA"), None, None),
        (4, None, "en", "a"), (5, "", "fr", "b"), (6, " \n\t ", "fr", None), (None, text(9, 80), "de", "c"), (None, None, None, None),
        (7, "One two three", "en", "a"), (8, "one TWO three", "en", "a"), (9, "x", "en", ""), (10, text(2, 20_000), "en", "a"), (11, "é ü ß # * \\ < > " * 40, "de", "c"),
        (12, text(3, 200) + "\n" + passage + "\n" + text(4, 200), "en", "b"), (13, text(5, 150) + "\n" + passage + "\n" + text(6, 50), "fr", "c"), (14, "same line\n" * 60, "en", "a"), (15, "der " * 400, "de", "c"), (15, text(8, 120), "de", "c"),
    ]
    for k in range(12):  # a group of near copies: each differs from the base in a few words
        w = text(20, 200).split()
        for j in range(k % 4 + 1):
            w[(k * 13 + j * 5) % len(w)] = f"edit{k}x{j}"
        rows.append((100 + k, " ".join(w), "en", "d"))
    return rows


def frame(spark, rows=None):
    rows = documents() if rows is None else rows
    return spark.createDataFrame([(*r, len(r[1] or ""), "s", "h", "n", "r", "l", "k", "p") for r in rows], SCHEMA)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def shingles(t):
    w = words("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def roots(nodes, pairs):
    up = {n: n for n in nodes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def covered(texts, length):
    """Per text the bytes that lie in a string of ``length`` bytes that starts anywhere else too."""
    seen = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    out = []
    for t in texts:
        c = bytearray(len(t))
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                c[i : i + length] = b"\1" * length
        out.append(c)
    return out


def runs(marks):
    return sum(1 for i, x in enumerate(marks) if x and (i == 0 or not marks[i - 1]))
