"""Small awkward tables and brute-force versions of the text rules."""

from __future__ import annotations

import re
from collections import Counter

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(60_000))

TEXTS = [
    "", " \t\n ", None, "one", "one two three", "The quick brown fox jumps over the lazy dog near the river bank today while many birds sing loudly above all.",
    "The quick brown fox jumps over the lazy dog near the river bank today while many birds sing loudly above all.",
    "same same same same same same same same same same same same same same same same same same same same same same same same",
    "a b c d e f g h i j k l m n o p q r s t u\na b c d e f g h i j k l m n o p q r s t u\nlast line",
    "tab\tand\x0bvertical\x0cfeed\r\nnew\x1cseparator\u00a0nbsp \u2003em 字字 🙂 ünï", "#*$%&|<> #a *b $c", "x\n\nx\n\nx\n y \n y ", LONG, "ABC abc Abc aBC " * 10, "\x00nul inside \x00 words",
]


def documents(spark, texts=None, extra: bool = False):
    """doc_id, text, lang, source, n_chars; ids with a null and a repeated row; optionally clashing names."""
    texts = TEXTS if texts is None else texts
    rows = [(i, t, "en" if i % 3 else None, f"s{i % 4}" if i % 5 else None, len(t or "")) for i, t in enumerate(texts)]
    if rows:
        rows += [rows[min(5, len(rows) - 1)], (None, "a row without an id and some words", "en", "s1", 10)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    if extra:
        for name in ("size", "score", "n", "token", "component", "kept", "vec", "target", "family", "rule", "copies", "a", "b", "rep", "label", "toxic"):
            df = df.withColumn(name, df["n_chars"])
    return df


def lower(text: str) -> str:
    return re.sub("[A-Z]", lambda m: chr(ord(m[0]) + 32), text or "")


def shingles(text: str | None, k: int) -> frozenset:
    words = WORD.findall(lower(text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) if len(words) >= k else frozenset([tuple(words)])


def covered(words: list[str], n: int) -> list[bool]:
    """Which words lie in an n-word run that occurs twice or more."""
    runs = [tuple(words[i : i + n]) for i in range(len(words) - n + 1)]
    often = Counter(runs)
    out = [False] * len(words)
    for i, r in enumerate(runs):
        if often[r] > 1:
            out[i : i + n] = [True] * n
    return out


def rule_counts(text: str | None, lengths) -> dict[str, int]:
    text = text or ""
    words = WORD.findall(text)
    seen, dup, dup_chars = set(), 0, 0
    for line in text.split("\n"):
        own = WORD.findall(line)
        if own and line in seen:
            dup += 1
            dup_chars += sum(map(len, own))
        if own:
            seen.add(line)
    out = {"n_words": len(words), "word_chars": sum(map(len, words)), "n_symbols": sum(c in "#*$%&|<>" for c in text), "n_dup_lines": dup, "n_repeat_words": sum(covered(words, 8)), "dup_line_chars": dup_chars}
    for n in lengths:
        out[f"cover_{n}"] = sum(len(w) for w, c in zip(words, covered(words, n), strict=True) if c)
    return out
