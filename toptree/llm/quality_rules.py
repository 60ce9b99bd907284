"""Quality rules by repetition coverage.

Per text, hashes of all word runs of several lengths are compared in numpy; the characters of
words that lie inside a run found twice or more (its first occurrence included) are its
coverage at that length. Characters of lines equal to an earlier line count too. A text is kept
unless the base rule or a coverage limit rejects it.

A run of n + 1 words that repeats starts with a run of n words that repeats, so each length
only looks at the starts left by the one before it, and clean texts cost one sort.

Nulls and texts without words: no words, all counts 0, rejected by the base rule. A null doc_id
is carried. Repeated rows are judged each for itself; columns other than doc_id and text are
not read. An empty table gives none. A text of any length is judged whole: it is split to words
in pieces (see textnp) and then takes about 8 bytes a byte and 180 bytes a word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from toptree.llm import textnp

#: Most characters, in per cent of all word characters, inside repeated runs of so many words.
COVER_LIMITS = {2: 45, 3: 40, 4: 37, 5: 35, 6: 34, 7: 33, 8: 32, 9: 31, 10: 30}
#: Most characters, in per cent of all word characters, of lines that repeat an earlier line.
LINE_LIMIT = 25
#: The base rule: fewest words, window length, and most words (per cent) in repeated windows.
LEAST_WORDS, BASE_WINDOW, BASE_LIMIT = 20, 8, 30

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_NEWLINE = np.zeros(256, bool)
_NEWLINE[10] = True

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "dup_line_chars")


def _repeated(keys: np.ndarray) -> np.ndarray:
    """Which keys occur twice or more."""
    ordered = np.sort(keys)
    twice = ordered[1:][ordered[1:] == ordered[:-1]]
    if not len(twice):
        return np.zeros(len(keys), bool)
    twice = np.unique(twice)
    at = np.minimum(np.searchsorted(twice, keys), len(twice) - 1)
    return twice[at] == keys


def _per_text(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    total = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=total[1:])
    return total[first[1:]] - total[first[:-1]]


def measures(data: np.ndarray, offsets: np.ndarray, lengths: tuple[int, ...]) -> dict[str, np.ndarray]:
    """All counts of a block of texts, and cover_<n> for each length n."""
    words = textnp.split_words(data, offsets)
    narrow = np.int32 if len(data) < 1 << 31 else np.int64
    points = np.zeros(len(data) + 1, narrow)  # code points before each byte
    np.cumsum((data & 0xC0) != 0x80, out=points[1:])
    chars = (points[words.end] - points[words.start]).astype(np.int64)
    del points
    symbols = np.searchsorted(np.flatnonzero(_SYMBOL[data]), offsets)
    out = {"n_words": words.counts, "word_chars": _per_text(chars, words.first), "n_symbols": np.diff(symbols)}

    lines = textnp.split_words(data, offsets, _NEWLINE)
    with_word = np.searchsorted(words.start, lines.end) > np.searchsorted(words.start, lines.start)
    keys = textnp.mix(lines.hash ^ (lines.owner.astype(np.uint64) << np.uint64(32)))
    order = np.argsort(keys, kind="stable")
    again = np.zeros(len(keys), bool)
    again[order[1:]] = keys[order[1:]] == keys[order[:-1]]
    again &= with_word
    inside = np.zeros(len(chars) + 1, np.int64)
    np.cumsum(chars, out=inside[1:])
    at = np.searchsorted(words.start, lines.start), np.searchsorted(words.start, lines.end)
    out["n_dup_lines"] = _per_text(again, lines.first)
    out["dup_line_chars"] = _per_text(np.where(again, inside[at[1]] - inside[at[0]], 0), lines.first)

    owner = words.owner.astype(np.uint64)
    candidates = None  # starts that repeat at the length before
    for n in sorted({*lengths, BASE_WINDOW}):
        hashes, starts = textnp.windows(words, n)
        if candidates is not None:
            keep = candidates[starts]
            hashes, starts = hashes[keep], starts[keep]
        found = starts[_repeated(textnp.mix(hashes ^ (owner[starts] << np.uint64(32))))]
        candidates = np.zeros(len(chars), bool)
        candidates[found] = True
        edges = np.zeros(len(chars) + 1, np.int64)
        np.add.at(edges, found, 1)
        np.add.at(edges, found + n, -1)
        covered = np.cumsum(edges[:-1]) > 0
        if n == BASE_WINDOW:
            out["n_repeat_words"] = _per_text(covered, words.first)
        if n in lengths:
            out[f"cover_{n}"] = _per_text(np.where(covered, chars, 0), words.first)
    return out


def _failed(x) -> np.ndarray | Column:
    """The base rule, over arrays or columns by name."""
    return (x["n_words"] < LEAST_WORDS) | (x["n_repeat_words"] * 100 > x["n_words"] * BASE_LIMIT)


def _over(x, limits: dict[int, int], line_limit: int) -> np.ndarray | Column:
    """Whether some coverage passes its limit, over arrays or columns by name."""
    over = x["dup_line_chars"] * 100 > x["word_chars"] * line_limit
    for n, limit in limits.items():
        over = over | (x[f"cover_{n}"] * 100 > x["word_chars"] * limit)
    return over


def repetition_coverage(docs: DataFrame, lengths: tuple[int, ...] = tuple(COVER_LIMITS)) -> DataFrame:
    """doc_id and the counts of each text: COUNTS and ``cover_<n>`` for each run length."""
    names = [*COUNTS, *(f"cover_{n}" for n in lengths)]
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in textnp.blocks(batch.column("text")):
                got = measures(data, offsets, lengths)
                ids = batch.column("doc_id").slice(rows.start, rows.stop - rows.start)
                yield pa.RecordBatch.from_arrays([ids, *(pa.array(got[x], pa.int64()) for x in names)], ["doc_id", *names])

    schema = f"doc_id {kind}, " + ", ".join(f"{x} long" for x in names)
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def judge(docs: DataFrame, limits: dict[int, int] | None = None, line_limit: int = LINE_LIMIT) -> DataFrame:
    """The counts with ``base_failed`` and ``kept``."""
    limits = limits or COVER_LIMITS
    counts = repetition_coverage(docs, tuple(limits))
    failed = _failed(counts)
    return counts.withColumn("base_failed", failed).withColumn("kept", ~failed & ~_over(counts, limits, line_limit))


def keep(docs: DataFrame, limits: dict[int, int] | None = None, line_limit: int = LINE_LIMIT) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns.

    Only texts go to Python and only verdicts come back: one pass, no join, no shuffle.
    """
    limits = limits or COVER_LIMITS

    @F.arrow_udf("boolean")
    def kept(text: pa.Array) -> pa.Array:
        verdicts = [np.zeros(0, bool)]
        for _, data, offsets in textnp.blocks(text):
            x = measures(data, offsets, tuple(limits))
            verdicts.append(~(_failed(x) | _over(x, limits, line_limit)))
        return pa.array(np.concatenate(verdicts))

    return docs.where(kept(docs["text"]))


def _cover_sql(n: int) -> str:
    return f"""runs_{n} AS (SELECT doc_id, i, array_to_string(ws[i:i + {n - 1}], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {n} + 2)) AS i FROM w)),
found_{n} AS (SELECT DISTINCT doc_id, i + unnest(range(0, {n})) AS j FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM runs_{n}) WHERE c > 1),
cover_{n} AS (SELECT doc_id, sum(length(ws[j]))::BIGINT AS chars, count(*) AS words FROM found_{n} JOIN w USING (doc_id) GROUP BY doc_id)"""


#: The judgement as SQL, for tables whose doc_ids are distinct and not null.
JUDGE_SQL = rf"""
WITH w AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
lines AS (SELECT doc_id, line, row_number() OVER (PARTITION BY doc_id, line ORDER BY k) AS nth FROM (
  SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(0, len(string_split(text, chr(10))))) AS k FROM w) WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
dup AS (SELECT doc_id, count(*) AS n, sum(length(regexp_replace(line, '[\x20\x09-\x0D]', '', 'g')))::BIGINT AS chars FROM lines WHERE nth > 1 GROUP BY doc_id),
{", ".join(map(_cover_sql, COVER_LIMITS))},
counts AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars,
  length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines,
  coalesce(cover_{BASE_WINDOW}.words, 0)::BIGINT AS n_repeat_words, coalesce(dup.chars, 0)::BIGINT AS dup_line_chars,
  {", ".join(f"coalesce(cover_{n}.chars, 0)::BIGINT AS cover_{n}" for n in COVER_LIMITS)}
  FROM w LEFT JOIN dup ON dup.doc_id = w.doc_id {" ".join(f"LEFT JOIN cover_{n} ON cover_{n}.doc_id = w.doc_id" for n in COVER_LIMITS)}),
base AS (SELECT *, n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {BASE_LIMIT} * n_words AS base_failed FROM counts)
SELECT *, NOT base_failed AND NOT (100 * dup_line_chars > {LINE_LIMIT} * word_chars
  {" ".join(f"OR 100 * cover_{n} > {p} * word_chars" for n, p in COVER_LIMITS.items())}) AS kept FROM base
"""
