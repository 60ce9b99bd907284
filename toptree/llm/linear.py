"""Linear models over hashed text features, trained online on a bounded sample of labelled rows.

Features of a text are slots of a fixed table (2**bits), found by hashing; see textnp. The sample
is the labelled documents with the smallest hash of their id, at most ``most_rows`` of them and
at most MOST_FEATURES features in all (documented bounds of the fit, the only things here that
are bounded). The task that learns keeps them in a file of its own, which is gone when it ends, and
reads them from there, so its memory is that of a batch of rows and not of the sample. Of rows that share an id, the one with the smallest digest of its features is
learned; a task passes a row of an id on only if its digest is below those before it, so repeated
rows cannot swell the fit. Rows are hashed to features in parallel and learned in one task in the
order of the id's hash, so a lost executor or a second run gives the same weights.
"""

from __future__ import annotations

import hashlib
import mmap
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import storage, textnp

#: Features (8 bytes each) that the fit learns at most; documents beyond, in the order of their hash, are not learned.
MOST_FEATURES = 1 << 26

#: (bytes of a block of texts, their offsets) -> (owner of each feature, slot, value); owners ascending.
Features = Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]


def labelled_sample(docs: DataFrame, labels: DataFrame, column: str, most_rows: int, seed: int) -> DataFrame:
    """(h, y, text) of the rows of at most ``most_rows`` labelled documents.

    A document with several labels takes the largest; null labels and ids are left out.
    """
    label = (
        labels.where(F.col("doc_id").isNotNull() & F.col(column).isNotNull())
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max(F.col(column)).cast("int").alias("y"))
        .withColumn("h", F.xxhash64("doc_id", F.lit(seed)))
    )
    chosen = storage.written(label.orderBy("h", "doc_id").limit(most_rows))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.join(F.broadcast(chosen), "doc_id").select("h", "y", "text")


def hashed_rows(sample: DataFrame, features: Features) -> DataFrame:
    """h, y, digest, slots, vals of the sample's rows, but for rows of an id that a row before has beaten."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        least: dict[int, int] = {}
        for batch in batches:
            h, y = batch.column("h").to_pylist(), batch.column("y").to_pylist()
            for rows, data, offsets in textnp.blocks(batch.column("text")):
                owner, slot, value = features(data, offsets)
                cuts = np.searchsorted(owner, np.arange(rows.stop - rows.start + 1))
                out = []
                for i, a, b in zip(range(rows.start, rows.stop), cuts[:-1], cuts[1:], strict=True):
                    slots, vals = slot[a:b].astype(np.int32).tobytes(), value[a:b].astype(np.float32).tobytes()
                    digest = int.from_bytes(hashlib.blake2b(slots + vals, digest_size=8).digest(), "little", signed=True)
                    if h[i] not in least or digest < least[h[i]]:
                        least[h[i]] = digest
                        out.append((h[i], y[i], digest, slots, vals))
                yield pa.RecordBatch.from_arrays([pa.array([x[j] for x in out], t) for j, t in enumerate((pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary()))], ["h", "y", "digest", "slots", "vals"])

    return sample.mapInArrow(run, "h long, y int, digest long, slots binary, vals binary")


def fit(sample: DataFrame, features: Features, learn: Callable, epochs: int) -> dict[str, np.ndarray]:
    """What ``learn(list of (slots, values), labels, epochs)`` returns, run in one task."""

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ends, ys, held, last = [0], [], 0, None
        with tempfile.TemporaryFile() as file:  # per row its slots, then its values
            for batch in batches:
                for k, (h, y) in enumerate(zip(batch.column("h").to_pylist(), batch.column("y").to_pylist(), strict=True)):
                    if h == last:  # an id's other rows have larger digests
                        continue
                    slots, vals = batch.column("slots")[k].as_buffer(), batch.column("vals")[k].as_buffer()
                    last, held = h, held + vals.size // 4
                    if held > MOST_FEATURES:
                        break
                    file.write(slots)
                    file.write(vals)
                    ends.append(ends[-1] + slots.size + vals.size)
                    ys.append(y)
                del batch
            file.flush()
            data = mmap.mmap(file.fileno(), ends[-1], access=mmap.ACCESS_READ) if ends[-1] else b""
            xs = [(np.frombuffer(data, np.int32, (b - a) // 8, a), np.frombuffer(data, np.float32, (b - a) // 8, (a + b) // 2)) if b > a else (np.zeros(0, np.int32), np.zeros(0, np.float32)) for a, b in zip(ends[:-1], ends[1:], strict=True)]
            model = learn(xs, np.array(ys, np.int64), epochs)
        yield pa.RecordBatch.from_arrays([pa.array(list(model)), pa.array([x.tobytes() for x in model.values()], pa.binary())], ["name", "data"])

    rows = hashed_rows(sample, features).repartition(1).sortWithinPartitions("h", "digest")
    return {r["name"]: bytes(r["data"]) for r in rows.mapInArrow(train, "name string, data binary").collect()}


def sums_by_owner(owner: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    return np.bincount(owner, values, n) if len(owner) else np.zeros(n)
