"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

A text's features are the distinct slots of its lower-cased words, word pairs, and pairs with
one word between. Each coordinate has its own rate, and the L1 term keeps the weights of
ordinary words at exactly 0, so the model that travels to the executors is a short list of
(slot, weight). The score is the logistic function of the sum of the weights present and a
bias; a null text counts as empty and gets the bias alone. Rows are scored each for itself in
one pass over the table; repeated rows give repeated results, null ids are carried, columns other
than doc_id and text are not read, an empty table gives none. Labels, language, source and id
are never inputs of a score. Labels above 0 count as 1. Without any label the score is 0.5
everywhere. A long text is split to words in pieces (see textnp) and takes about 60 bytes a word.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import linear, textnp

BITS = 20


@dataclass(frozen=True)
class Rates:
    """Parameters of the learner: per-coordinate rate alpha / (beta + sqrt(sum of squares)), L1 and L2."""

    alpha: float = 1.0
    beta: float = 1.0
    l1: float = 8.0
    l2: float = 0.5
    epochs: int = 4
    most_rows: int = 16_000


def slots(words: textnp.Words) -> tuple[np.ndarray, np.ndarray]:
    """(owner, slot) of every word, pair and skip pair; with repetitions, in no order."""
    owner = words.owner
    mask = np.uint64((1 << BITS) - 1)
    parts = [(owner, words.hash & mask)]
    for gaps, salt in (((0, 1), 0x1B), ((0, 2), 0x2B)):
        h, at = textnp.grams(words, gaps, salt)
        parts.append((owner[at], h & mask))
    return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]).astype(np.int64)


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    owner, slot = slots(textnp.split_words(data, offsets, textnp.NOT_ALNUM, lower=True))
    key = np.unique(owner << BITS | slot)
    return key >> BITS, key & ((1 << BITS) - 1), np.ones(len(key), np.float32)


def ftrl(rates: Rates):
    """A learner of 0/1 labels; the last slot is the bias, which L1 leaves alone."""

    def learn(xs: list, ys: np.ndarray, epochs: int) -> dict[str, np.ndarray]:
        z, n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)
        bias = 1 << BITS

        def weights(i: np.ndarray) -> np.ndarray:
            zi = z[i]
            short = np.where(i == bias, 0.0, rates.l1)
            w = -(zi - np.sign(zi) * short) / ((rates.beta + np.sqrt(n[i])) / rates.alpha + rates.l2)
            return np.where(np.abs(zi) <= short, 0.0, w)

        for _ in range(epochs):
            for (slot, _), y in zip(xs, ys, strict=True):
                i = np.append(slot.astype(np.int64), bias)
                w = weights(i)
                g = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - (1.0 if y > 0 else 0.0)
                step = (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / rates.alpha
                z[i] += g - step * w
                n[i] += g * g
        i = np.flatnonzero(n)
        w = weights(i)
        i, w = i[w != 0], w[w != 0]
        return {"slot": i.astype(np.int64), "weight": w}

    return learn


def fit(docs: DataFrame, labels: DataFrame, rates: Rates = Rates()) -> tuple[np.ndarray, np.ndarray]:
    """(slots, weights) that are not 0; at most 2**BITS + 1 of them, whatever the input."""
    sample = linear.labelled_sample(docs, labels, "toxic", rates.most_rows, 11)
    got = linear.fit(sample, features, ftrl(rates), rates.epochs)
    return np.frombuffer(got.get("slot", b""), np.int64), np.frombuffer(got.get("weight", b""), np.float64)


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """doc_id and score (0 to 1) of every row."""
    sent = docs.sparkSession.sparkContext.broadcast((model[0].copy(), model[1].copy()))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slot, weight = sent.value
        table = np.zeros((1 << BITS) + 1)
        table[slot] = weight
        used = table != 0
        for batch in batches:
            for rows, data, offsets in textnp.blocks(batch.column("text")):
                owner, found = slots(textnp.split_words(data, offsets, textnp.NOT_ALNUM, lower=True))
                hit = used[found]
                key = np.unique(owner[hit] << BITS | found[hit])
                n = rows.stop - rows.start
                total = linear.sums_by_owner(key >> BITS, table[key & ((1 << BITS) - 1)], n) + table[1 << BITS]
                ids = batch.column("doc_id").slice(rows.start, n)
                yield pa.RecordBatch.from_arrays([ids, pa.array(1 / (1 + np.exp(-np.clip(total, -35, 35))))], ["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")


def held_out(doc_id) -> F.Column:
    """The fold that learning never sees: crc32 of the id as text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))
