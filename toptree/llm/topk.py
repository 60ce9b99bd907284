"""Exact top-k inner products by block-at-a-time pruning.

Each component x of a vector becomes the integer floor(scale * x). Vectors in order of id are cut
into blocks of BLOCK (fewer where they are very long), a block being a row of a table with its
vectors (the forward index) and the largest and smallest value of each component. A query's bound
on a block is the sum, over components, of its value times the maximum (or, where negative, the
minimum).

1. Each query is scored against its own block first; its k-th score there is a floor that all
   tasks share.
2. Batches of queries meet chunks of block maxima; a (batch, block) pair goes on only if the bound
   of some query of the batch reaches that query's floor.
3. What is left meets the blocks' vectors, a tile (batch, chunk) in a task: a query takes the
   tile's blocks by falling bound and scores them until the next bound lies below its k-th score;
   equal bounds are still scored, since a tie with a smaller id wins. The tiles' k best per query
   are merged last.

The stated query set meets all rows in tiles, so a task holds a batch and a chunk of about
MOST_CELLS numbers each, whatever the table; maxima are 1/32 of the vectors. ``pruning`` tells how
much was left out. Vectors without any structure in the order of their ids leave bounds far above
true scores, and then nothing can be pruned; the answer is the same.

Vectors that are null or hold null or non-finite components take no part, nor do null ids.
Vectors of different lengths are compared as if padded with 0. Rows with one id count once,
with the smallest vector. Fewer than k candidates give fewer rows; ties go to the smaller id.
Columns other than the id and the vector are not read; an empty table gives none. Sums are exact;
beyond 64 bits they stop at the largest long.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from toptree.llm import storage

#: Vectors of a block, queries of a batch, blocks of a chunk; numbers that a block, batch or chunk holds at most (a chunk: about).
BLOCK, BATCH, CHUNK, MOST_CELLS = 64, 4096, 256, 1 << 20
_SAFE = 2**53


def quantised(x: Column, scale: int = 256) -> Column:
    """floor(scale * component) as longs; null where the vector takes no part."""
    whole = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c.cast("double")) < float("inf")))
    return F.when(whole, F.transform(x, lambda c: F.floor(c.cast("double") * scale).cast("long")))


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((ids, -scores), axis=1)[:, :k]
    return np.take_along_axis(scores, order, 1), np.take_along_axis(ids, order, 1)


def bounds_of(queries: np.ndarray, top: np.ndarray, low: np.ndarray) -> np.ndarray:
    """(queries, blocks): what a query can score in a block at most."""
    return np.maximum(queries, 0) @ top.T + np.minimum(queries, 0) @ low.T


def search_cell(queries: np.ndarray, query_ids: np.ndarray, vectors: np.ndarray, ids: np.ndarray, starts: np.ndarray, k: int, floor: np.ndarray | None = None, scored: np.ndarray | None = None):
    """(scores, ids) of shape (queries, k): each query's best in these blocks, -inf and -1 as filling.

    Block i is ``vectors[starts[i] : starts[i + 1]]``. Blocks whose bound is below a query's
    ``floor`` are left out. ``scored`` counts the blocks that each query is scored against.
    """
    top, low = np.maximum.reduceat(vectors, starts[:-1], axis=0), np.minimum.reduceat(vectors, starts[:-1], axis=0)
    bounds = bounds_of(queries, top, low)
    order = np.argsort(-bounds, axis=1, kind="stable")
    floor = np.full(len(queries), -np.inf) if floor is None else floor
    scores = np.full((len(queries), k), -np.inf)
    found = np.full((len(queries), k), -1, np.int64)
    live = np.arange(len(queries))
    for turn in range(len(starts) - 1):
        block = order[live, turn]
        go = bounds[live, block] >= np.maximum(scores[live, k - 1], floor[live])  # bounds fall, so a query that stops is done
        live, block = live[go], block[go]
        if not len(live):
            break
        if scored is not None:
            scored[live] += 1
        by = np.argsort(block, kind="stable")
        for part in np.split(by, np.flatnonzero(np.diff(block[by])) + 1):
            q, own = live[part], slice(starts[block[part[0]]], starts[block[part[0]] + 1])
            got = queries[q] @ vectors[own].T
            got = np.where(ids[own][None, :] == query_ids[q][:, None], -np.inf, got)
            both = np.concatenate([scores[q], got], axis=1), np.concatenate([found[q], np.broadcast_to(ids[own], got.shape)], axis=1)
            scores[q], found[q] = _best(*both, k)
    return scores, found


def _exact_cell(queries, query_ids, vectors, ids, k):
    """The same by Python integers, for components too large for exact floating sums."""
    out = []
    for q, own in zip(queries.astype(object), query_ids, strict=True):
        all_ = sorted((-int((q * v).sum()), int(i)) for v, i in zip(vectors.astype(object), ids, strict=True) if i != own)[:k]
        out.append([(max(min(-s, 2**63 - 1), -(2**63)), i) for s, i in all_])
    return out


def _matrix(data: bytes, width: int, to: int) -> np.ndarray:
    """Rows of longs, padded with 0 to ``to`` columns."""
    x = np.frombuffer(data, np.int64).reshape(-1, width) if width else np.zeros((len(data) // 8, 0), np.int64)
    return x if width == to else np.pad(x, ((0, 0), (0, to - width)))


def _largest(x: np.ndarray) -> int:
    return max(int(x.max(initial=0)), -int(x.min(initial=0)))


def _safe(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether sums of products are exact as floating point numbers."""
    return _largest(a) * _largest(b) * max(a.shape[1], 1) < _SAFE


_PACKED = "nth long, ids binary, width int, vectors binary, top binary, low binary, floors binary"


def _packed(rows: DataFrame, most: int, k: int) -> DataFrame:
    """Rows (vec_id, q, is_query) in order of id, packed ``most`` to a row; ``floors`` of its queries, -inf for other rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        nth = (context.partitionId() if context else 0) << 33
        ids: list[int] = []
        held: list[np.ndarray] = []
        asked: list[bool] = []

        def flush() -> pa.RecordBatch:
            nonlocal nth, ids, held, asked
            width = max(map(len, held))
            x = np.zeros((len(held), width), np.int64)
            for i, v in enumerate(held):
                x[i, : len(v)] = v
            own, floors = np.array(ids, np.int64), np.full(len(ids), -np.inf)
            at = np.flatnonzero(asked)
            if len(at) and len(ids) > k and _safe(x, x):
                scores = x[at].astype(float) @ x.T.astype(float)
                scores[np.arange(len(at)), at] = -np.inf
                floors[at] = np.sort(scores, axis=1)[:, -k]
            top, low = x.max(axis=0), x.min(axis=0)
            row = [nth, own.tobytes(), width, x.tobytes(), top.tobytes(), low.tobytes(), floors.tobytes()]
            nth, ids, held, asked = nth + 1, [], [], []
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, (pa.int64(), pa.binary(), pa.int32(), *[pa.binary()] * 4), strict=True)], ["nth", "ids", "width", "vectors", "top", "low", "floors"])

        for batch in batches:
            lists = batch.column("q")
            flat, at = np.asarray(lists.values, np.int64), np.asarray(lists.offsets)
            for i, (one, ask) in enumerate(zip(batch.column("vec_id").to_pylist(), batch.column("is_query").to_pylist(), strict=True)):
                v = flat[at[i] : at[i + 1]]
                if held and (len(held) == most or max(max(map(len, held)), len(v)) * (len(held) + 1) > MOST_CELLS):
                    yield flush()
                ids.append(one)
                held.append(v)
                asked.append(bool(ask))
        if held:
            yield flush()

    return storage.written(rows.repartitionByRange("vec_id").sortWithinPartitions("vec_id").select("vec_id", "q", "is_query").mapInArrow(run, _PACKED))


def _batches(blocks: DataFrame, rows: DataFrame) -> DataFrame:
    """The queries with the floors that their blocks gave them, packed BATCH to a row."""

    def floors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = np.concatenate([np.zeros(0, np.int64), *(np.frombuffer(x, np.int64) for x in batch.column("ids").to_pylist())])
            found = np.concatenate([np.zeros(0), *(np.frombuffer(x, np.float64) for x in batch.column("floors").to_pylist())])
            at = found > -np.inf
            yield pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(found[at])], ["vec_id", "floor"])

    known = blocks.select("ids", "floors").mapInArrow(floors, "vec_id long, floor double")
    asked = rows.where("is_query").join(known, "vec_id", "left").select("vec_id", "q", F.coalesce("floor", F.lit(float("-inf"))).alias("floor"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        nth = (context.partitionId() if context else 0) << 33
        held: list[tuple[int, np.ndarray, float]] = []
        width = 0

        def flush() -> pa.RecordBatch:
            nonlocal nth, held, width
            m = np.zeros((len(held), width), np.int64)
            for i, (_, v, _f) in enumerate(held):
                m[i, : len(v)] = v
            row = [nth, np.array([x[0] for x in held], np.int64).tobytes(), width, m.tobytes(), np.array([x[2] for x in held]).tobytes()]
            nth, held, width = nth + 1, [], 0
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, (pa.int64(), pa.binary(), pa.int32(), pa.binary(), pa.binary()), strict=True)], ["batch", "q_ids", "q_width", "queries", "q_floors"])

        for batch in batches:
            lists = batch.column("q")
            flat, at = np.asarray(lists.values, np.int64), np.asarray(lists.offsets)
            for i, (one, floor) in enumerate(zip(batch.column("vec_id").to_pylist(), batch.column("floor").to_pylist(), strict=True)):
                v = flat[at[i] : at[i + 1]]
                if held and (len(held) == BATCH or max(len(v), width) * (len(held) + 1) > MOST_CELLS):
                    yield flush()
                held.append((one, v, floor))
                width = max(len(v), width)
        if held:
            yield flush()

    return storage.written(asked.repartitionByRange("vec_id").sortWithinPartitions("vec_id").mapInArrow(run, "batch long, q_ids binary, q_width int, queries binary, q_floors binary"))


def _open_pairs(batches: DataFrame, blocks: DataFrame, chunks: int) -> DataFrame:
    """(batch, chunk, nth) of blocks in which some query of the batch may reach its floor."""
    maxima = blocks.groupBy("chunk").agg(F.collect_list(F.struct("nth", "width", "top", "low")).alias("maxima"))
    tiles = batches.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1)))).join(maxima, "chunk")

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in rows:
            for i in range(batch.num_rows):
                r = {c: batch.column(c)[i].as_py() for c in batch.schema.names}
                width = max([r["q_width"], *(m["width"] for m in r["maxima"])])
                q, floors = _matrix(r["queries"], r["q_width"], width), np.frombuffer(r["q_floors"])
                top, low = (np.concatenate([_matrix(m[c], m["width"], width) if m["width"] else np.zeros((1, width), np.int64) for m in r["maxima"]]) for c in ("top", "low"))
                go = np.ones(len(top), bool)
                if _safe(q, top) and _safe(q, low):
                    go = (bounds_of(q.astype(float), top.astype(float), low.astype(float)) >= floors[:, None]).any(axis=0)
                nth = np.array([m["nth"] for m in r["maxima"]], np.int64)[go]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(nth), r["batch"])), pa.array(np.full(len(nth), r["chunk"], np.int32)), pa.array(nth)], ["batch", "chunk", "nth"])

    return storage.written(tiles.mapInArrow(run, "batch long, chunk int, nth long"))


_TILE = ["batch", "chunk", "kind", "nth", "ids", "width", "vectors", "floors"]


def _hits(batches: DataFrame, blocks: DataFrame, open_: DataFrame, k: int) -> DataFrame:
    """query_id, vec_id, score of each tile's best; with a null vec_id, how many of the tile's blocks the query was scored against."""
    few = open_.select("batch", "chunk").distinct()
    asked = batches.join(few, "batch").select("batch", "chunk", F.lit(0).alias("kind"), F.lit(0).cast("long").alias("nth"), F.col("q_ids").alias("ids"), F.col("q_width").alias("width"), F.col("queries").alias("vectors"), F.col("q_floors").alias("floors"))
    data = blocks.drop("chunk").join(open_, "nth").select("batch", "chunk", F.lit(1).alias("kind"), "nth", "ids", "width", "vectors", F.lit(None).cast("binary").alias("floors"))
    rows = asked.unionAll(data).repartition("batch", "chunk").sortWithinPartitions("batch", "chunk", "kind", "nth")

    def searched(tile: list[dict]) -> pa.RecordBatch:
        head, parts = tile[0], tile[1:]
        width = max(x["width"] for x in tile)
        q, q_ids, floors = _matrix(head["vectors"], head["width"], width), np.frombuffer(head["ids"], np.int64), np.frombuffer(head["floors"])
        own = [np.frombuffer(x["ids"], np.int64) for x in parts]
        x = np.concatenate([_matrix(p["vectors"], p["width"], width) if p["width"] else np.zeros((len(i), width), np.int64) for p, i in zip(parts, own, strict=True)])
        ids, starts = np.concatenate(own), np.cumsum([0, *map(len, own)])
        if head["width"] == 0:
            q = np.zeros((len(q_ids), width), np.int64)
        scored = np.zeros(len(q_ids), np.int64)
        if _safe(q, x):
            scores, found = search_cell(q.astype(float), q_ids, x.astype(float), ids, starts, k, floors, scored)
            real = np.isfinite(scores)
            out = np.repeat(q_ids, real.sum(1)), found[real], scores[real].astype(np.int64)
        else:
            flat = [(int(a), i, s) for a, hits in zip(q_ids, _exact_cell(q, q_ids, x, ids, k), strict=True) for s, i in hits]
            out = tuple(np.array(c, np.int64) for c in zip(*flat, strict=True)) if flat else (np.zeros(0, np.int64),) * 3
            scored += len(parts)
        none = pa.nulls(len(q_ids), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate([out[0], q_ids])), pa.concat_arrays([pa.array(out[1]), none]), pa.array(np.concatenate([out[2], scored]))], ["query_id", "vec_id", "score"])

    def run(rows_: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile: list[dict] = []
        for batch in rows_:
            for r in batch.to_pylist():
                if tile and (tile[0]["batch"], tile[0]["chunk"]) != (r["batch"], r["chunk"]):
                    yield searched(tile)
                    tile = []
                tile.append(r)
        if tile:
            yield searched(tile)

    return rows.select(*_TILE).mapInArrow(run, "query_id long, vec_id long, score long")


def _searched(vectors: DataFrame, queries: Column, k: int, scale: int, id_: str, vector: str) -> tuple[DataFrame, int]:
    rows = vectors.select(F.col(id_).cast("long").alias("vec_id"), quantised(F.col(vector), scale).alias("q"))
    rows = rows.where("vec_id IS NOT NULL AND q IS NOT NULL").groupBy("vec_id").agg(F.min("q").alias("q"))
    rows = storage.written(rows.withColumn("is_query", F.coalesce(queries, F.lit(False))))
    blocks = _packed(rows, BLOCK, k)
    n, cells = blocks.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("vectors")), F.lit(0))).first()
    chunks = max(1, -(-n // CHUNK), -(-cells // (8 * MOST_CELLS)), min(n, 2 * vectors.sparkSession.sparkContext.defaultParallelism))
    blocks = blocks.withColumn("chunk", F.pmod(F.xxhash64("nth"), F.lit(chunks)).cast("int"))
    batches = _batches(blocks, rows)
    return _hits(batches, blocks, _open_pairs(batches, blocks, chunks), k), n


def top_k(vectors: DataFrame, queries: Column, k: int = 5, scale: int = 256, id_: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query row's k best among all other rows.

    ``queries`` marks the query rows (a boolean over the id column, named vec_id here).
    """
    hits, _ = _searched(vectors, queries, k, scale, id_, vector)
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("vec_id"))
    ranked = hits.where("vec_id IS NOT NULL").withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


def pruning(vectors: DataFrame, queries: Column, k: int = 5, scale: int = 256, id_: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """query_id, scored (blocks that the query was scored against, its own not counted twice) and blocks (all)."""
    hits, n = _searched(vectors, queries, k, scale, id_, vector)
    return hits.where("vec_id IS NULL").groupBy("query_id").agg(F.sum("score").alias("scored"), F.lit(n).cast("long").alias("blocks"))


TOP_K_SQL = """
WITH q AS (
  SELECT vec_id, min(list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT)) AS v
  FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 GROUP BY vec_id),
scored AS (
  SELECT a.vec_id AS query_id, b.vec_id, list_sum(list_transform(list_zip(a.v, b.v), lambda z: z[1] * z[2]))::BIGINT AS score
  FROM q a JOIN q b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id),
ranked AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM scored)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 5
"""
