"""Small tables with odd rows, and brute-force versions of the operators."""

from __future__ import annotations

import re

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts, start=1):
    """Rows ``(doc_id, text)``; a pair gives its own id."""
    rows = []
    for i, t in enumerate(texts):
        k, t = t if isinstance(t, tuple) else (start + i, t)
        rows.append((k, t, "en", "src0", None if t is None else len(t)))
    return spark.createDataFrame(rows, DOCS).repartition(3, "doc_id")


ODD = [None, "", "   \n\t ", "one", "word " * 3, "a b c d e", "x" * 5000, "y z " * 3000, "é ü 日本語 🙂 text here", "tie tie tie tie tie tie"]


def components(texts: dict[int, str | None], percent: int = 80) -> dict[int, tuple[int, int]]:
    """``doc_id -> (shingles, component)`` by comparing all pairs."""
    sets = {}
    for k, t in texts.items():
        w = WORDS.findall((t or "").translate(LOWER))
        sets[k] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {k: k for k in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[:i]:
            if sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {k: (len(sets[k]), find(k)) for k in sets}


def deleted_lines(texts: list[tuple[int, str]], least: int = 50) -> dict[int, set[int]]:
    """Line numbers that lie in a run which stands earlier, by trying all runs."""
    parsed = {k: [(i, " ".join(w)) for i, line in enumerate(t.split("\n")) if (w := [x.decode() for x in line.encode().split()])] for k, t in texts}
    runs: dict[tuple, tuple[int, int]] = {}
    out: dict[int, set[int]] = {k: set() for k, _ in texts}
    for k in sorted(parsed):
        lines = parsed[k]
        for a in range(len(lines)):
            words = 0
            for b in range(a, len(lines)):
                words += len(lines[b][1].split())
                if words >= least:
                    body = tuple(x for _, x in lines[a : b + 1])
                    first = runs.setdefault(body, (k, a))
                    if first < (k, a):
                        out[k] |= set(range(lines[a][0], lines[b][0] + 1))
    return out
