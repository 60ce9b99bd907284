"""Quality by ordinal cumulative-link regression over hashed text.

Grades 0..K share one weight vector; grade thresholds are ordered by construction (the first
is free, each next one adds a positive gap). P(grade > k) is the logistic function of the
text's weighted features less threshold k, so one model gives the expected grade and every
tail probability. The number of grades is the largest label and one, unless it is given; a label
outside the grades is an error. With two grades it is a logistic regression with one threshold.

Features: hashed lower-cased words, the character classes of each word (lower, upper, digit,
sentence marks, symbols, ...), pairs of such classes, and whether a word equals the one before
or the one but one before. Values are 1 + log(count) scaled to length 1. An empty or null text
has no features and gets the thresholds alone; without labels every probability is 0.5. Rows are
scored each for itself, repeated rows alike; null ids are carried, columns other than doc_id and
text are not read, an empty table gives none. A long text is split to words in pieces (see textnp).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import linear, textnp

BITS = 18

_CLASS = np.full(256, 32, np.uint8)
_CLASS[[*range(97, 123), *range(128, 256)]] = 1
_CLASS[65:91] = 2
_CLASS[48:58] = 4
_CLASS[list(b".,;:'\"?-()")] = 8
_CLASS[list(b"#*$%&<>")] = 16
_CLASS[ord("!")] = 64
_CLASS[ord("|")] = 128


@dataclass(frozen=True)
class Rates:
    """Parameters of the fit: step size (shrunk per coordinate), ridge term, passes, most labelled rows;
    grades (None: as many as the labels have)."""

    step: float = 0.5
    ridge: float = 1e-6
    epochs: int = 4
    most_rows: int = 16_000
    grades: int | None = None


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    plain = textnp.split_words(data, offsets, lower=True)
    n, owner = len(plain.hash), plain.owner
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.float32)
    edges = np.empty(2 * n, np.int64)
    edges[0::2], edges[1::2] = plain.start, plain.end
    shape = np.bitwise_or.reduceat(np.append(_CLASS[data], np.uint8(0)), edges)[0::2].astype(np.uint64)
    mask = np.uint64((1 << BITS) - 1)
    parts = [(owner, plain.hash & mask), (owner, textnp.mix(shape + np.uint64(1 << 40)) & mask)]
    for gap in (1, 2):
        at = np.flatnonzero(owner[:-gap] == owner[gap:])
        same = (plain.hash[at] == plain.hash[at + gap]).astype(np.uint64)
        parts.append((owner[at], textnp.mix(same + np.uint64((gap + 2) << 40)) & mask))
        if gap == 1:
            parts.append((owner[at], textnp.mix(shape[at] << np.uint64(8) | shape[at + 1] | np.uint64(2 << 40)) & mask))
    key, count = np.unique(np.concatenate([p[0] for p in parts]) << BITS | np.concatenate([p[1] for p in parts]).astype(np.int64), return_counts=True)
    value, of = 1 + np.log(count), key >> BITS
    length = np.sqrt(np.bincount(of, value * value))
    return of, key & ((1 << BITS) - 1), (value / length[of]).astype(np.float32)


def cumulative_link(rates: Rates):
    """A learner of grades 0..grades-1; returns weights and ordered thresholds."""

    def learn(xs: list, ys: np.ndarray, epochs: int) -> dict[str, np.ndarray]:
        size, k = 1 << BITS, rates.grades - 1
        w, seen = np.zeros(size), np.full(size, 1e-8)
        raw, raw_seen = np.zeros(k), np.full(k, 1e-8)  # first threshold, then logs of gaps
        for _ in range(epochs):
            for (slot, value), y in zip(xs, ys, strict=True):
                gaps = np.exp(raw[1:])
                cuts = raw[0] + np.concatenate([[0.0], np.cumsum(gaps)])
                eta = float(w[slot] @ value)
                above = 1 / (1 + np.exp(-np.clip(eta - cuts, -35, 35)))  # P(grade > j)
                y = int(y)
                upper, lower = (1.0 if y == 0 else above[y - 1]), (0.0 if y == k else above[y])
                p = max(upper - lower, 1e-9)
                d_cut = np.zeros(k)  # of -log p by each threshold
                if y > 0:
                    d_cut[y - 1] += upper * (1 - upper) / p
                if y < k:
                    d_cut[y] -= lower * (1 - lower) / p
                g = -d_cut.sum() * value + rates.ridge * w[slot]
                seen[slot] += g * g
                w[slot] -= rates.step * g / np.sqrt(seen[slot])
                g_raw = np.array([d_cut[j:].sum() * (1.0 if j == 0 else gaps[j - 1]) for j in range(k)])
                raw_seen += g_raw * g_raw
                raw -= 0.1 * rates.step * g_raw / np.sqrt(raw_seen)
        return {"weight": w.astype(np.float32), "cuts": raw[0] + np.concatenate([[0.0], np.cumsum(np.exp(raw[1:]))])}

    return learn


def fit(docs: DataFrame, labels: DataFrame, rates: Rates = Rates(), column: str = "quality") -> tuple[np.ndarray, np.ndarray]:
    """(weights, thresholds); 2**BITS floats and grades - 1 of them, whatever the input."""
    least, most = labels.where("doc_id IS NOT NULL").agg(F.min(column), F.max(column)).first()
    grades = rates.grades or max(2, int(most or 0) + 1)
    if least is not None and (least < 0 or most >= grades):
        raise ValueError(f"grades go from 0 to {grades - 1}, labels from {least} to {most}")
    rates = replace(rates, grades=grades)
    sample = linear.labelled_sample(docs, labels, column, rates.most_rows, 12)
    got = linear.fit(sample, features, cumulative_link(rates), rates.epochs)
    if not got:
        return np.zeros(1 << BITS, np.float32), np.zeros(rates.grades - 1)
    return np.frombuffer(got["weight"], np.float32), np.frombuffer(got["cuts"], np.float64)


def _tails(data: np.ndarray, offsets: np.ndarray, weight: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    n = len(offsets) - 1
    owner, slot, value = features(data, offsets)
    eta = linear.sums_by_owner(owner, weight[slot] * value.astype(np.float64), n)
    return 1 / (1 + np.exp(-np.clip(eta[:, None] - cuts[None, :], -35, 35)))


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """doc_id, expected_grade and tail_<k> = P(grade >= k) for k from 1."""
    sent = docs.sparkSession.sparkContext.broadcast((model[0].copy(), model[1].copy()))
    kind = docs.schema["doc_id"].dataType.simpleString()
    names = ["doc_id", "expected_grade", *(f"tail_{j + 1}" for j in range(len(model[1])))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in textnp.blocks(batch.column("text")):
                tails = _tails(data, offsets, *sent.value)
                ids = batch.column("doc_id").slice(rows.start, rows.stop - rows.start)
                yield pa.RecordBatch.from_arrays([ids, pa.array(tails.sum(1)), *(pa.array(np.ascontiguousarray(t)) for t in tails.T)], names)

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{x} double" for x in names[1:]))


def keep(docs: DataFrame, model: tuple[np.ndarray, np.ndarray], grade: int = 1, least: float = 0.5) -> DataFrame:
    """The rows with P(grade >= ``grade``) of ``least`` or more, with all their columns.

    Only texts go to Python and only verdicts come back: one pass, no join, no shuffle.
    """
    sent = docs.sparkSession.sparkContext.broadcast((model[0].copy(), model[1].copy()))

    @F.arrow_udf("boolean")
    def good(text: pa.Array) -> pa.Array:
        found = [_tails(data, offsets, *sent.value)[:, grade - 1] >= least for _, data, offsets in textnp.blocks(text)]
        return pa.array(np.concatenate([np.zeros(0, bool), *found]))

    return docs.where(good(docs["text"]))
