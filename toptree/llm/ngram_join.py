"""N-gram Jaccard join by a count-vector R-tree.

A document's set is the hashes (64 bits) of its distinct k-word runs, words being runs of
anything but ASCII white space, A-Z lower-cased. Two documents link when
den * |intersection| >= num * |union|; ``components`` are what links reach.

1. Equal sets become one: the smallest id stands for all, whatever their number.
2. Tokens are ordered by how common they are (a count over all documents, kept in a table of
   fixed size) and then by hash. Two sets that link share a token among the first
   n - ceil(n * num / den) + 1 of either, so these tokens deal the sets to blocks, losing no
   link; passages that many documents share come last and make no blocks.
3. In each block one member is the anchor; the others are tried against it. Bounds on count
   vectors (see count_tree) drop most pairs, the rest is verified on the whole sets. Large
   groups of copies collapse here in as many trials as they have members.
4. Blocks that still hold several components make families. Those of one smallest component are
   searched as one where that is less work (the many blocks of one group of copies hold the same
   members), else each block by itself (a long text shares a token with many that have nothing
   else in common). The count vectors of a family's members go in tiles of bounded size through the R-tree; members of pairs of
   different components whose bound reaches the threshold then meet in the same tiles as whole
   sets, where these pairs are verified. So every pair that could join two components has been
   ruled out or verified.

Texts travel only for verification: keyed by anchor, with busy anchors dealt to several tasks
and one anchor's set held at a time; or keyed by tile.

Tokens, texts and families with very many rows: minima are pre-aggregated; where rows meet their
key's row of a table, adaptive execution splits large partitions (tokens, texts: nothing that
needs the partitioning follows the join), or rows are dealt to several tasks (families and
anchors, see storage.attached).
Tables that a later step no longer needs are deleted.

Null, empty and wordless texts have empty sets and link with nothing; texts of fewer than k
words have one run. Rows of one doc_id are one document, with the largest of its sets; a null
doc_id links with nothing and has a null component. Columns other than doc_id and text are not
read. Texts of any length are read whole (see textnp). An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import storage, textnp
from toptree.llm.components import components
from toptree.llm.count_tree import CountTree

#: Tokens per group of a count vector (the number of groups is a power of two, 16 at least).
PER_GROUP = 4
#: A count of so many or more is stored as this and taken for any number.
FULL = 255
#: Counters of the table of common tokens, counters per row of it.
COUNTERS, STRIP = 1 << 20, 1 << 14
#: A token is common when its counter is over so many times the mean counter (and 32).
COMMON = 4
#: Members tried against one anchor in one task; most and least members of a family on each side of
#: a tile, and chunks that a family is cut into where these allow it.
PER_ANCHOR, PER_TILE, LEAST_TILE, CHUNKS = 128, 1024, 128, 16

#: Rows that travel to Python at once, with their texts.
ROWS_AT_ONCE = 1_000
#: What a family costs besides the comparison of its members, in pairs.
OWN = 10_000

_U = np.uint64


@dataclass(frozen=True)
class Threshold:
    words: int = 5
    num: int = 80
    den: int = 100

    def prefix(self, n: int) -> int:
        return n + 1 + (-n * self.num // self.den)


def _vector(h: np.ndarray) -> bytes:
    """Counts of the tokens by their leading bits; a larger set has more groups, so that bounds stay tight."""
    bits = max(4, int(np.ceil(np.log2(max(len(h), 1) / PER_GROUP))))
    return np.minimum(np.bincount((h >> _U(64 - bits)).astype(np.int64), minlength=1 << bits), FULL).astype(np.uint8).tobytes()


def _folded(vector: bytes, groups: int) -> np.ndarray:
    """The count vector over fewer groups."""
    x = np.frombuffer(vector, np.uint8)
    if x.max(initial=0) == FULL:
        x = np.where(x == FULL, 1 << 40, x)
    return x.reshape(groups, -1).sum(1, dtype=np.int64)


def _shared_at_most(x: bytes, y: bytes) -> int:
    groups = min(len(x), len(y))
    return int(np.minimum(_folded(x, groups), _folded(y, groups)).sum(dtype=np.int64))


def _digest(h: np.ndarray) -> tuple[int, int]:
    a = textnp.mix(h ^ _U(0xA5A5A5A5A5A5A5A5)).sum(dtype=_U)
    b = np.bitwise_xor.reduce(textnp.mix(h + _U(0x1234567)), initial=_U(0))
    return int(a.astype(np.int64)), int(b.astype(np.int64))


def _sets(column: pa.Array, words: int) -> Iterator[np.ndarray]:
    for _, data, offsets in textnp.blocks(column):
        yield from textnp.shingle_sets(textnp.split_words(data, offsets, lower=True), words)


def _blocks_of_sets(column: pa.Array, words: int) -> Iterator[tuple[slice, list[np.ndarray]]]:
    """(rows, their sets) of a block of texts after another, so that no batch's sets are held at once."""
    for rows, data, offsets in textnp.blocks(column):
        yield rows, list(textnp.shingle_sets(textnp.split_words(data, offsets, lower=True), words))


def _first_pass(docs: DataFrame, words: int) -> DataFrame:
    """Rows of sets (strip null) and rows of counters (strip and counts set), from one reading."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n", "sig_a", "sig_b", "vec", "strip", "counts"]
        counters = np.zeros(COUNTERS, np.uint32)
        pending, held = [], 0

        def count() -> None:
            nonlocal counters, pending, held
            if pending:
                counters += np.bincount((np.concatenate(pending) & _U(COUNTERS - 1)).astype(np.int64), minlength=COUNTERS).astype(np.uint32)
            pending, held = [], 0

        for batch in batches:
            for at, sets in _blocks_of_sets(batch.column("text"), words):
                n = at.stop - at.start
                ns, sigs, vecs = [len(h) for h in sets], [_digest(h) for h in sets], [_vector(h) for h in sets]
                pending += sets
                held += sum(ns)
                if held > COUNTERS:
                    count()
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(at.start, n), pa.array(ns, pa.int64()), pa.array([s[0] for s in sigs], pa.int64()), pa.array([s[1] for s in sigs], pa.int64()), pa.array(vecs, pa.binary()), pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names)
        count()
        strips = [(i, zlib.compress(part.tobytes(), 1)) for i, part in enumerate(np.split(counters, COUNTERS // STRIP)) if part.any()]
        m = len(strips)
        yield pa.RecordBatch.from_arrays([pa.nulls(m, pa.int64()), *(pa.nulls(m, pa.int64()) for _ in range(3)), pa.nulls(m, pa.binary()), pa.array([s[0] for s in strips], pa.int32()), pa.array([s[1] for s in strips], pa.binary())], names)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(run, "doc_id long, n long, sig_a long, sig_b long, vec binary, strip int, counts binary")


def _common_levels(first: DataFrame) -> np.ndarray:
    """How common each counter's tokens are: 0, or the power of two over the limit (a byte each)."""

    def add(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total: dict[int, np.ndarray] = {}
        for frame in frames:
            for strip, counts in zip(frame["strip"], frame["counts"], strict=True):
                part = np.frombuffer(zlib.decompress(counts), np.uint32).astype(np.uint64)
                total[strip] = total[strip] + part if strip in total else part
        yield pd.DataFrame({"strip": list(total), "counts": [x.tobytes() for x in total.values()]})

    strips = first.where("strip IS NOT NULL").select("strip", "counts")
    # one row a task and strip: added up in two steps, so no task reads all tasks' rows of a strip
    part = strips.withColumn("part", F.pmod(F.xxhash64("counts"), F.lit(16)))
    once = part.repartition("strip", "part").drop("part").mapInPandas(add, "strip int, counts binary")
    packed = once.withColumn("counts", F.col("counts"))

    def add_wide(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total: dict[int, np.ndarray] = {}
        for frame in frames:
            for strip, counts in zip(frame["strip"], frame["counts"], strict=True):
                part_ = np.frombuffer(counts, np.uint64)
                total[strip] = total[strip] + part_ if strip in total else part_
        yield pd.DataFrame({"strip": list(total), "counts": [x.tobytes() for x in total.values()]})

    counters = np.zeros(COUNTERS, np.uint64)
    for row in packed.repartition("strip").mapInPandas(add_wide, "strip int, counts binary").collect():  # COUNTERS numbers, always
        counters[row["strip"] * STRIP : (row["strip"] + 1) * STRIP] = np.frombuffer(row["counts"], np.uint64)
    limit = max(32.0, COMMON * counters.mean())
    return np.where(counters > limit, 1 + np.floor(np.log2(np.maximum(counters / limit, 1))), 0).astype(np.uint8)


def _prefix_rows(docs: DataFrame, levels: np.ndarray, by: Threshold) -> DataFrame:
    sent = docs.sparkSession.sparkContext.broadcast(levels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level = sent.value
        for batch in batches:
            for at, sets in _blocks_of_sets(batch.column("text"), by.words):
                tokens, counts = [np.zeros(0, _U)], []
                for h in sets:
                    p = by.prefix(len(h)) if len(h) else 0
                    common = level[(h & _U(COUNTERS - 1)).astype(np.int64)]
                    if common.any():
                        h = h[np.argsort(common, kind="stable")]
                    tokens.append(h[:p])
                    counts.append(p)
                ids = batch.column("doc_id").slice(at.start, len(sets)).to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tokens).view(np.int64)), pa.array(np.repeat(ids, counts).astype(np.int64))], ["token", "doc_id"])

    return docs.select("doc_id", "text").mapInArrow(run, "token long, doc_id long")


def _bounded(pairs: DataFrame, sets: DataFrame, by: Threshold) -> DataFrame:
    """Pairs (a, b) whose sizes and count vectors allow a link, with both digests."""
    side = lambda x: sets.select(F.col("doc_id").alias(x), F.col("n").alias(f"n_{x}"), F.col("sig_a").alias(f"sig_{x}"), F.col("vec").alias(f"vec_{x}")).hint("merge")  # noqa: E731  vectors: never broadcast
    rows = pairs.join(side("a"), "a").join(side("b"), "b")
    rows = rows.where((F.col("n_a") * by.den >= F.col("n_b") * by.num) & (F.col("n_b") * by.den >= F.col("n_a") * by.num))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            most = np.array([_shared_at_most(x, y) for x, y in zip(batch.column("vec_a").to_pylist(), batch.column("vec_b").to_pylist(), strict=True)], np.int64)
            n = np.asarray(batch.column("n_a")) + np.asarray(batch.column("n_b"))
            ok = (by.num + by.den) * most >= by.num * n
            yield batch.filter(pa.array(ok)).select(["a", "b", "sig_a", "sig_b"])

    return rows.mapInArrow(run, "a long, b long, sig_a long, sig_b long")


def _verified(docs: DataFrame, pairs: DataFrame, by: Threshold) -> DataFrame:
    """The pairs (a, b, sig_a, sig_b) that link; sets are made from whole texts, one anchor (b) at a time."""
    shares = storage.written(pairs.groupBy("b").agg(F.count("*").alias("n")).withColumn("shares", F.ceil(F.col("n") / PER_ANCHOR).cast("int")))
    dealt = storage.attached(pairs, shares, "b", "n").withColumn("share", F.pmod(F.xxhash64("a"), F.col("shares")).cast("int"))
    asked = dealt.select(F.col("a").alias("doc_id"), "b", "share", F.col("sig_a").alias("sig"), F.lit(1).alias("kind"))
    anchors = pairs.select("b", "sig_b").distinct().join(shares, "b").select(F.col("b").alias("doc_id"), "b", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("share"), F.col("sig_b").alias("sig"), F.lit(0).alias("kind"))
    asked = storage.written(asked.unionAll(anchors))
    rows = storage.attached(docs, asked, "doc_id")
    rows = rows.repartition("b", "share").sortWithinPartitions("b", "share", "kind", "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place, anchor = None, np.zeros(0, _U)
        for batch in batches:
            found_a, found_b = [], []
            columns = [batch.column(c).to_pylist() for c in ("doc_id", "b", "share", "sig", "kind")]
            for doc, b, share, sig, kind, h in zip(*columns, _sets(batch.column("text"), by.words), strict=True):
                if _digest(h)[0] != sig:  # another text under the same id
                    continue
                if kind == 0:
                    place, anchor = (b, share), h
                elif place == (b, share) and len(anchor) and _links(h, anchor, by):
                    found_a.append(doc)
                    found_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(found_a, pa.int64()), pa.array(found_b, pa.int64())], ["a", "b"])

    links = storage.written(rows.select("doc_id", "b", "share", "sig", "kind", "text").mapInArrow(run, "a long, b long"))
    storage.discard(shares, asked)
    return links


def _links(x: np.ndarray, y: np.ndarray, by: Threshold) -> bool:
    at = np.minimum(np.searchsorted(y, x), len(y) - 1)
    inter = int((y[at] == x).sum())
    return by.den * inter >= by.num * (len(x) + len(y) - inter)


def _tiles(members: DataFrame) -> DataFrame:
    """doc_id, component, family, i, j, main: the tiles of each member (doc_id, component, family, least) of a family.

    The family's least component is its main part, of which no pair need be compared. With cm
    chunks of main members and cr of others, tile (i, j) holds main chunk i and other chunk j
    (i >= 0), tile (-1 - k, j) the other chunks k < j.
    """
    tile = F.least(F.lit(PER_TILE), F.greatest(F.lit(LEAST_TILE), F.ceil(F.count("*") / CHUNKS)))
    chunks = lambda c: F.greatest(F.lit(1), F.ceil(c / tile)).cast("int")
    main = F.col("component") == F.col("least")
    counts = storage.written(members.groupBy("family").agg(F.count("*").alias("n"), chunks(F.count_if(main)).alias("cm"), chunks(F.count_if(~main)).alias("cr")))
    rows = storage.attached(members, counts, "family", "n").withColumn("main", main)
    chunk = F.pmod(F.xxhash64("doc_id"), F.when(F.col("main"), F.col("cm")).otherwise(F.col("cr"))).cast("int")
    rows = rows.withColumn("chunk", chunk)
    at = lambda i, j: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))
    of_main = F.transform(F.sequence(F.lit(0), F.col("cr") - 1), lambda j: at(F.col("chunk"), j))
    with_main = F.transform(F.sequence(F.lit(0), F.col("cm") - 1), lambda i: at(i, F.col("chunk")))
    others = F.filter(F.sequence(F.lit(0), F.col("cr") - 1), lambda k: k != F.col("chunk"))
    with_others = F.transform(others, lambda k: at(-1 - F.least(k, F.col("chunk")), F.greatest(k, F.col("chunk"))))
    rows = rows.withColumn("tile", F.explode(F.when(F.col("main"), of_main).otherwise(F.concat(with_main, with_others))))
    return rows.select("doc_id", "component", "family", "tile.i", "tile.j", "main")


def _families(placed: DataFrame) -> DataFrame:
    """doc_id, component, family, least of the members of blocks (token, doc_id, component) that hold several components.

    Searching a family of n members takes n * n + OWN; blocks of one least component are one family
    if that takes no longer than block by block.
    """
    mixed = placed.groupBy("token").agg(F.min("component").alias("least"), F.max("component").alias("high"), F.count("*").alias("rows")).where("least < high").drop("high")
    members = storage.written(placed.join(mixed.drop("rows"), "token").select("doc_id", "component", F.col("least").alias("family"), "least").distinct())
    square = lambda c: F.col(c).cast("double") * F.col(c) + OWN
    together = storage.written(members.groupBy("least").agg(F.count("*").alias("all")).where(F.col("all") > PER_TILE))
    if not together.isEmpty():  # families of one tile are never worth a split
        blocks = storage.written(storage.only_ids(mixed, together.select("least"), "least"))
        apart = blocks.groupBy("least").agg(F.sum(square("rows")).alias("apart"), F.count("*").alias("n"))
        split = storage.written(apart.join(together, "least").where(F.col("apart") < square("all")).select("least", "n"))
        if not split.isEmpty():
            alone = storage.attached(blocks, split, "least", "n").select("token", "least")
            own = placed.join(alone, "token").select("doc_id", "component", F.xxhash64("least", "token").alias("family"), "least")
            whole = members
            members = storage.written(storage.without(whole, split.select("least"), "least").unionByName(own.distinct()))
            storage.discard(whole)
        storage.discard(blocks, split)
    storage.discard(together)
    return members


#: Columns of a tile's rows.
_TILE = ["family", "i", "j", "doc_id", "component", "main", "sig"]
_TILE_SCHEMA = "family long, i int, j int, doc_id long, component long, main boolean, sig long"


def _by_tile(batches: Iterator[pa.RecordBatch], last: str, value_of) -> Iterator[tuple[list[tuple], list]]:
    """(rows, values) of one tile after another, from batches sorted by tile."""
    tile: list[tuple] = []
    values: list = []
    for batch in batches:
        for row, value in zip(zip(*(batch.column(c).to_pylist() for c in _TILE), strict=True), value_of(batch.column(last)), strict=True):
            if tile and tile[0][:3] != row[:3]:
                yield tile, values
                tile, values = [], []
            tile.append(row)
            values.append(value)
    if tile:
        yield tile, values


def _candidates(tile: list[tuple], sizes: list[int], vectors: list[bytes], by: Threshold) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of a tile's rows of different components that the R-tree does not rule out.

    Tiles of later main chunks leave pairs without a main member to the first.
    """
    same, main = np.array([t[4] for t in tile], np.int64), np.array([t[5] for t in tile], bool)
    if len(set(same.tolist())) < 2:
        return
    for part in _by_size(sizes, by):
        groups = min(len(vectors[k]) for k in part)
        points = np.stack([_folded(vectors[k], groups) for k in part])
        at = np.array(part)
        for x, y in CountTree(points, np.array(sizes, np.int64)[at]).join(by.num, by.den, same[at]):
            x, y = at[x], at[y]
            if tile[0][1] > 0:
                one = main[x] | main[y]
                x, y = x[one], y[one]
            yield x, y


def _tile_links(docs: DataFrame, members: DataFrame, reps: DataFrame, by: Threshold, work: dict | None = None) -> DataFrame:
    """Links between different components of the same family, enough to connect all that link.

    members: doc_id, component, family, least. First the count vectors go through the tiles; only
    members of pairs that they leave open come back as texts.
    """
    placed = storage.written(_tiles(members))
    rows = placed.join(reps.select("doc_id", "n", "vec", F.col("sig_a").alias("sig")).hint("merge"), "doc_id")
    rows = rows.repartition("family", "i", "j").sortWithinPartitions("family", "i", "j", "doc_id")

    def still_open(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # n is packed before the vector, so that a row has one value
        kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.bool_(), pa.int64())
        found: list[tuple] = []
        for tile, values in _by_tile(batches, "packed", lambda c: c.to_pylist()):
            sizes = [int.from_bytes(v[:8], "big") for v in values]
            marked = np.zeros(len(tile), bool)
            for x, y in _candidates(tile, sizes, [v[8:] for v in values], by):
                marked[x] = True
                marked[y] = True
            found += [tile[k] for k in np.flatnonzero(marked)]
            if len(found) >= PER_TILE:
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in found], t) for c, t in enumerate(kinds)], _TILE)
                found = []
        yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in found], t) for c, t in enumerate(kinds)], _TILE)

    packed = F.concat(F.unhex(F.lpad(F.hex("n"), 16, "0")), F.col("vec")).alias("packed")
    open_ = storage.written(rows.select(*_TILE, packed).mapInArrow(still_open, _TILE_SCHEMA))

    def verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows_, sets_ in _by_tile(batches, "text", lambda c: _sets(c, by.words)):
            own = [k for k, h in enumerate(sets_) if _digest(h)[0] == rows_[k][6]]  # not another text under the same id
            tile, sets = [rows_[k] for k in own], [sets_[k] for k in own]
            vectors = [_vector(h) for h in sets]
            head: dict[int, int] = {}

            def find(x: int, head: dict[int, int] = head) -> int:
                while head.setdefault(x, x) != x:
                    head[x] = x = head[head[x]]
                return x

            a, b = [], []
            for i, j in _candidates(tile, [len(h) for h in sets], vectors, by):
                for x, y in zip(i.tolist(), j.tolist(), strict=True):
                    p, q = find(tile[x][4]), find(tile[y][4])
                    if p != q and _shared_at_most(vectors[x], vectors[y]) * (by.num + by.den) >= by.num * (len(sets[x]) + len(sets[y])) and _links(sets[x], sets[y], by):
                        head[max(p, q)] = min(p, q)
                        a.append(max(tile[x][3], tile[y][3]))
                        b.append(min(tile[x][3], tile[y][3]))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    texts = storage.attached(docs, open_, "doc_id")
    texts = texts.repartition("family", "i", "j").sortWithinPartitions("family", "i", "j", "doc_id")
    links = storage.written(texts.select(*_TILE, "text").mapInArrow(verified, "a long, b long"))
    if work is not None:
        work["rows in tiles"], work["rows of pairs that the tree leaves open"], work["links found in tiles"] = placed.count(), open_.count(), links.count()
    storage.discard(placed, open_)
    return links


def _by_size(sizes: list[int], by: Threshold) -> list[list[int]]:
    """Members by classes of size as wide as sizes of linking sets can differ, each with the next class."""
    width = float(np.log(by.den / by.num)) * 1.000001 or 1.0  # a little wider, for rounding
    classes: dict[int, list[int]] = {}
    for k, n in enumerate(sizes):
        classes.setdefault(int(np.log(n) // width), []).append(k)
    return [members + classes.get(c + 1, []) for c, members in sorted(classes.items()) if len(members) + len(classes.get(c + 1, [])) > 1]


def join(docs: DataFrame, by: Threshold = Threshold(), work: dict | None = None) -> DataFrame:
    """doc_id, n_shingles and component_id of every document.

    ``work``, if given, gets the number of rows and pairs that each step passed on.
    """
    with storage.rows_at_once(docs.sparkSession, ROWS_AT_ONCE):  # what is returned has no step in Python
        return _join(docs, by, work)


def _join(docs: DataFrame, by: Threshold, work: dict | None) -> DataFrame:
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    first = storage.written(_first_pass(docs, by.words))
    levels = _common_levels(first)
    sets = first.where("strip IS NULL").drop("strip", "counts")
    nameless = storage.written(sets.where("doc_id IS NULL").select("doc_id", F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id")))
    sets = storage.written(sets.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max(F.struct("n", "sig_a", "sig_b", "vec")).alias("s")).select("doc_id", "s.*"))
    kinds = storage.written(sets.where("n > 0").groupBy("n", "sig_a", "sig_b").agg(F.min("doc_id").alias("rep")))
    reps = storage.written(storage.only_ids(sets, kinds.select(F.col("rep").alias("doc_id")), "doc_id"))

    prefixes = storage.written(_prefix_rows(storage.only_ids(docs, reps.select("doc_id"), "doc_id"), levels, by))
    blocks = prefixes.groupBy("token").agg(F.min("doc_id").alias("b"), F.max("doc_id").alias("last")).where("b < last").drop("last")
    shared = storage.written(prefixes.join(blocks, "token"))

    tried = storage.written(shared.where("doc_id <> b").select(F.col("doc_id").alias("a"), "b").distinct())
    bounded = storage.written(_bounded(tried, reps, by))
    links = _verified(docs, bounded, by)
    found = components(links)
    if work is not None:
        work |= {"documents": sets.count(), "different sets": kinds.count(), "blocks": shared.select("token").distinct().count(), "trials against anchors": tried.count(), "trials that bounds leave open": bounded.count(), "links with anchors": links.count()}
    storage.discard(first, prefixes, tried, bounded)

    placed = shared.select("token", "doc_id").join(found, F.col("doc_id") == F.col("id"), "left").select("token", "doc_id", F.coalesce("component", "doc_id").alias("component"))
    placed = storage.written(placed)
    members = _families(placed)
    if work is not None:
        work["members of blocks of several components"] = members.count()
    late = _tile_links(docs, members, reps, by, work)
    if not late.isEmpty():
        found = components(found.select(F.col("id").alias("a"), F.col("component").alias("b")).unionAll(late))
    storage.discard(shared, placed, members, reps)

    whole = kinds.join(found, F.col("rep") == F.col("id"), "left").select("n", "sig_a", "sig_b", F.coalesce("component", "rep").alias("component_id"))
    rows = sets.where("n > 0").drop("vec").join(whole, ["n", "sig_a", "sig_b"]).select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    alone = sets.where("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return rows.unionAll(alone).unionAll(nameless)


def keep_one(docs: DataFrame, by: Threshold = Threshold()) -> DataFrame:
    """The rows of ``docs`` but those linked to a document of smaller id, with all their columns.

    Rows without an id stay; of rows that share an id and a text, one stays.
    """
    found = join(docs, by)
    gone = storage.written(found.where("doc_id <> component_id").select("doc_id"))
    few = gone.limit(storage.BROADCAST_IDS + 1).count() <= storage.BROADCAST_IDS
    rows = docs.join(F.broadcast(gone) if few else gone, "doc_id", "left_anti").select(*docs.columns)
    total, ids, nulls = docs.agg(F.count("*"), F.count_distinct("doc_id"), F.count_if(F.col("doc_id").isNull())).first()
    if total - nulls > ids:
        named = rows.where("doc_id IS NOT NULL").dropDuplicates(["doc_id", "text"])
        rows = named.unionByName(rows.where("doc_id IS NULL"))
    return rows


def join_sql(words: int, num: int, den: int) -> str:
    """The same by all pairs that share a run, for small tables whose doc_ids are distinct and not null."""
    return rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
runs AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + {words - 1}], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - {words} + 2, 2))) AS i FROM w WHERE len(ws) > 0)),
sizes AS (SELECT w.doc_id, count(g) AS n FROM w LEFT JOIN runs USING (doc_id) GROUP BY w.doc_id),
links AS (SELECT x.doc_id AS a, y.doc_id AS b FROM runs x JOIN runs y ON x.g = y.g AND x.doc_id <> y.doc_id JOIN sizes sx ON sx.doc_id = x.doc_id JOIN sizes sy ON sy.doc_id = y.doc_id
  GROUP BY 1, 2 HAVING {den} * count(*) >= {num} * (any_value(sx.n) + any_value(sy.n) - count(*))),
reach(doc_id, root) AS (SELECT doc_id, doc_id FROM w UNION SELECT links.b, reach.root FROM reach JOIN links ON links.a = reach.doc_id)
SELECT doc_id, any_value(n)::BIGINT AS n_shingles, min(root) AS component_id FROM reach JOIN sizes USING (doc_id) GROUP BY doc_id
"""
