"""Small corpora and plain versions of the operators."""

from __future__ import annotations

import random
import re

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def lower(text: str) -> str:
    return re.sub("[A-Z]", lambda m: m[0].lower(), text)


def alnum(text: str | None) -> list[str]:
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))


def spaced(text: str | None) -> list[str]:
    return re.findall(r"[^\x20\x09-\x0D]+", lower(text or ""))


def frame(spark, texts, extra: bool = True):
    """Documents 0.. with columns of documents and, in ``extra``, names that operators use themselves."""
    rows = [(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS)
    if extra:
        from pyspark.sql import functions as F

        df = df.withColumns({"n_words": F.lit("x"), "hits": F.lit(1), "shard": F.lit("y"), "key": F.lit(0), "component": F.lit(2), "mark": F.lit("m"), "label": F.lit(3), "features": F.lit(4), "line": F.lit(5)})
    return df


def empty(spark):
    return spark.createDataFrame([], DOCS)


def shingles(text: str | None, width: int) -> set[tuple[str, ...]]:
    w = spaced(text)
    return {tuple(w)} if 0 < len(w) < width else {tuple(w[k : k + width]) for k in range(len(w) - width + 1)}


def components(n: int, links) -> list[int]:
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(x) for x in range(n)]


def jaccard_components(texts, width: int, num: int, den: int) -> list[int]:
    sets = [shingles(t, width) for t in texts]
    links = [(a, b) for a in range(len(sets)) for b in range(a) if sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b])]
    return components(len(texts), links)


def corpus(seed: int, n: int, words: int = 60) -> list[str]:
    """Texts with exact copies, a large group of near copies, shared passages and oddities."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(1, 4)))
    line = lambda k: " ".join(word() for _ in range(k))
    base = line(words)
    passage = line(words // 2)
    out: list[str | None] = [None, "", "  \n\t ", "Ab", "ab", "é Ü\u00a0x", "One two", "!!! ???"]
    for _ in range(n):
        kind = r.random()
        if kind < 0.35:
            w = base.split()
            for _ in range(r.randint(0, 4)):
                w[r.randrange(len(w))] = word()
            out.append(" ".join(w))
        elif kind < 0.5:
            out.append(f"{line(words)}\n{passage}\n{line(5)}")
        elif kind < 0.6:
            out.append(base.upper())
        elif kind < 0.7:
            out.append(r.choice(out))
        else:
            out.append("\n".join(line(r.randint(1, 12)) for _ in range(r.randint(1, 6))))
    return out
