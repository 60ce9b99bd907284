"""Cost-balanced packing of documents into sequences of a fixed number of tokens.

A document's ids end with a separator. Ids are cut into full sequences and a rest; the rests of
a group of documents are then packed: by falling length, each goes to the sequence of lowest
estimated cost that still has room, where a piece of n tokens costs LINEAR * n + SQUARE * n**2
(attention stays within a piece). A group opens just as many sequences as its tokens need, so
padding stays below one sequence a group; when no sequence has room for a whole rest, the rest
is cut over the cheapest ones with room. Sequences are padded to the full size except where
their length is a power of two.

A group is a run of documents of one input partition (GROUP_TOKENS tokens or so), so texts are
tokenised where they lie: no shuffle, no hot key, bounded memory. A sequence id is the
partition's number and a counter; a retried task makes the same ids.

Null and empty texts are the separator alone. Repeated rows are packed each for itself, null
ids are carried; columns other than doc_id and text are not read; an empty table gives none.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import tokens

SIZE, GROUP_TOKENS, GROUP_DOCS = 1024, 4_000_000, 16_384
#: Cost of a token, and of a pair of tokens in one piece, in units of a token's linear work.
LINEAR, SQUARE = 1.0, 1 / 1024

COLUMNS = "start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def assign(lengths: np.ndarray, size: int = SIZE) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of every piece of documents of these lengths."""
    pieces: list[tuple[int, int, int, int, int]] = []
    n = 0
    for d, length in enumerate(lengths):
        for s in range(0, int(length) - size + 1, size):
            pieces.append((d, s, size, n, 0))
            n += 1
    rest = lengths % size
    open_ = -(-int(rest.sum()) // size)
    room = np.full(open_, size, np.int64)
    cost = np.zeros(open_)
    for d in np.argsort(-rest, kind="stable"):
        left, start = int(rest[d]), int(lengths[d] - rest[d])
        while left:
            fits = room >= left
            if not fits.any():
                fits = room > 0
            s = int(np.argmin(np.where(fits, cost, np.inf)))
            take = min(left, int(room[s]))
            pieces.append((int(d), start, take, n + s, size - int(room[s])))
            room[s] -= take
            cost[s] += LINEAR * take + SQUARE * take * take
            left, start = left - take, start + take
    return pieces


def pack(docs: DataFrame, tokenizer: str | None = None, size: int = SIZE, separator: int = 0) -> DataFrame:
    """One row per piece: doc_id, its place in the document and in its sequence, and a digest of its ids."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = tokens.encoder(tokenizer or tokens.public_path())
        context = TaskContext.get()
        first = (context.partitionId() if context else 0) << 33
        ids, owners, total = [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal first, ids, owners, total
            lengths = np.array([len(x) for x in ids], np.int64)
            pieces = assign(lengths, size)
            d, start, length, seq, offset = (np.array(x, np.int64) for x in zip(*pieces, strict=True))
            crc = [zlib.crc32(ids[i][s : s + n].astype("<u4").tobytes()) for i, s, n, _, _ in pieces]
            out = [pa.concat_arrays(owners).take(pa.array(d)), *map(pa.array, (start, length)), pa.array(crc, pa.int64()), *map(pa.array, (lengths[d], seq + first, offset))]
            first, ids, owners, total = first + int(seq.max()) + 1, [], [], 0
            return pa.RecordBatch.from_arrays(out, ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

        for batch in batches:
            texts = batch.column("text").cast(pa.binary())
            for i, text in enumerate(texts):
                own = encode((text.as_py() or b"").decode("utf-8", "replace"))
                ids.append(np.append(own, np.uint32(separator)))
                owners.append(batch.column("doc_id").slice(i, 1))
                total += len(ids[-1])
                if total >= GROUP_TOKENS or len(ids) >= GROUP_DOCS:
                    yield flush()
        if ids:
            yield flush()

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, {COLUMNS}")


def sequences(pieces: DataFrame, size: int = SIZE) -> DataFrame:
    """Per sequence: tokens, pieces, padding, and estimated cost."""
    length = F.col("length").cast("double")
    rows = pieces.groupBy("sequence_id").agg(F.sum("length").alias("tokens"), F.count("*").alias("pieces"), F.sum(LINEAR * length + SQUARE * length * length).alias("cost"))
    exact = F.bit_count(F.col("tokens")) == 1
    return rows.withColumn("padding", F.when(exact, 0).otherwise(size - F.col("tokens")).cast("long"))


def balance(pieces: DataFrame, size: int = SIZE) -> DataFrame:
    """Sequences, share of padding, and the spread of cost over sequences (deviation / mean)."""
    rows = sequences(pieces, size)
    return rows.agg(
        F.count("*").alias("sequences"), (F.sum("padding") / F.sum(F.col("tokens") + F.col("padding"))).alias("padding_share"),
        (F.stddev_pop("cost") / F.avg("cost")).alias("cost_spread"), F.max("cost").alias("most_cost"),
    )
