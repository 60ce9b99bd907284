"""URL filters by a cascade of Bloom filters.

Level 1 encodes the listed keys; level 2 those keys of the corpus's complete key universe that
level 1 takes for listed; level 3 the listed keys that level 2 takes for such errors; and so on
until a level errs on nothing. Over that universe the answer is exact, and looking keys up
needs no join: the cascade is a few bytes per listed key, whatever the corpus.

A url's keys are each host suffix at a label limit joined with each path prefix that is as long
as some rule's path. Rules apply to a host and all its subdomains when the path starts with the
rule's; the longest fitting rule decides. Without one, a url is blocked if a suffix of its host
is on the host list, else allowed. Suffixes of more labels than any listed key has cannot be
listed and are not made, so a url costs time in proportion to its length.

The list of hosts is a table (or a few names); it is hashed where it lies, and its hashes (16
bytes a host, MOST_LISTED hosts at most) build the filters on the driver. Urls are read twice:
once for the keys that the first levels hold (the listed ones and as many errors), once to judge.

A null url or one without ``://`` has empty host and path, no keys, no rule, and is allowed.
Null page_ids are carried, repeated rows judged each for itself; urls may be of any length;
columns other than page_id and url are not read. An empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.llm import textnp

#: Fixed values: (verdict, host, path) of the rules; sites listed as unwanted under any of the endings.
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
BLOCKED_SITES = ("spam-farm", "adult-x", "casino-win", "cheap-pills", "free-bets", "ads-track")
ENDINGS = ("example.com", "example.net", "example.org")
BLOCKED_HOSTS = tuple(f"{site}.{ending}" for site in BLOCKED_SITES for ending in ENDINGS)
#: Most keys of a list; their hashes are held by the driver while it builds the filters.
MOST_LISTED = 1 << 24

_U = np.uint64


@dataclass(frozen=True)
class Bloom:
    bits: np.ndarray  # bytes of eight
    size: int
    probes: int

    @staticmethod
    def of(keys: np.ndarray, rate: float, level: int) -> Bloom:
        """keys: an (n, 2) array of 64-bit hashes."""
        per_key = max(1.0, -np.log(rate) / np.log(2) ** 2)
        size = max(64, int(np.ceil(len(keys) * per_key)))
        made = Bloom(np.zeros(-(-size // 8), np.uint8), size, max(1, round(per_key * np.log(2))))
        for at in made._places(keys, level):
            np.bitwise_or.at(made.bits, at >> 3, np.uint8(1) << (at & 7).astype(np.uint8))
        return made

    def _places(self, keys: np.ndarray, level: int) -> Iterator[np.ndarray]:
        a, b = textnp.mix(keys[:, 0] + _U(level * 0x9E37)), textnp.mix(keys[:, 1] ^ _U(level + 1)) | _U(1)
        for j in range(self.probes):
            yield ((a + _U(j) * b) % _U(self.size)).astype(np.int64)

    def has(self, keys: np.ndarray, level: int) -> np.ndarray:
        out = np.ones(len(keys), bool)
        for at in self._places(keys, level):
            out &= (self.bits[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool)
        return out


@dataclass
class Cascade:
    """Levels of filters; ``has`` is exact for every key of the universe it was built over."""

    levels: list[Bloom] = field(default_factory=list)

    def has(self, keys: np.ndarray) -> np.ndarray:
        open_, answer = np.arange(len(keys)), np.zeros(len(keys), bool)
        for level, bloom in enumerate(self.levels):
            inside = bloom.has(keys[open_], level)
            answer[open_[~inside]] = level % 2 == 1
            open_ = open_[inside]
        answer[open_] = len(self.levels) % 2 == 1
        return answer

    @staticmethod
    def first(listed: np.ndarray, universe: int) -> Bloom:
        """Level 1, at a rate that leaves about as many errors as there are listed keys."""
        return Bloom.of(listed, min(0.5, max(1e-12, len(listed) * 0.7 / max(universe, 1))), 0)

    @staticmethod
    def build(listed: np.ndarray, errors_of, universe: int) -> Cascade:
        """listed: (n, 2) hashes. errors_of(bloom) -> hashes of unlisted universe keys inside level 1.

        ``universe`` is a bound on the number of its keys. A later level errs on half of what it
        must tell apart.
        """
        if not len(listed):
            return Cascade()
        levels = [Cascade.first(listed, universe)]
        inside, outside = listed, errors_of(levels[0])
        while len(outside):  # outside: what the last level wrongly holds
            levels.append(Bloom.of(outside, 0.5, len(levels)))
            wrong = inside[levels[-1].has(inside, len(levels) - 1)]
            inside, outside = outside, wrong
        return Cascade(levels)


def host(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(F.substr(url, F.instr(url, "://") + 3), "/", 1)).otherwise(F.lit(""))
    name = F.substring_index(F.substring_index(rest, "?", 1), "#", 1)
    return F.translate(F.coalesce(name, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path(url: Column, host_: Column) -> Column:
    rest = F.substr(url, F.instr(url, "://") + 3 + F.length(host_))
    return F.coalesce(F.when(F.instr(url, "://") > 0, F.substring_index(F.substring_index(rest, "?", 1), "#", 1)), F.lit(""))


def _hash_pairs(keys: Column) -> Column:
    return F.transform(keys, lambda k: F.array(F.xxhash64(k), F.xxhash64(k, F.lit(1))))


def _suffixes(host_: Column, depth: int) -> Column:
    """Suffixes of at most ``depth`` labels, the longest first."""
    labels = F.split(host_, r"\.")
    first = F.greatest(F.lit(1), F.size(labels) - F.lit(depth - 1))
    return F.when((host_ == "") | F.lit(depth < 1), F.array().cast("array<string>")).otherwise(
        F.transform(F.sequence(first, F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    )


def with_keys(pages: DataFrame, rules: Iterable[tuple[str, str, str]], depth: int) -> DataFrame:
    """page_id, host, path, keys (candidate rules, longest first), host_keys (suffixes of ``depth`` labels at most)."""
    rules = tuple(rules)
    lengths = sorted({len(r[2]) for r in rules}, reverse=True)
    rows = pages.select("page_id", "url").withColumn("host", host(F.col("url"))).withColumn("path", path(F.col("url"), F.col("host"))).drop("url")
    rows = rows.withColumn("host_keys", _suffixes(F.col("host"), depth))
    rows = rows.withColumn("rule_hosts", _suffixes(F.col("host"), max((r[1].count(".") + 1 for r in rules), default=0)))
    none = F.array().cast("array<string>")

    def cut_to(n: int) -> Column:
        start = F.substring(F.col("path"), 1, n)
        return F.when(F.length("path") >= n, F.transform("rule_hosts", lambda h: F.concat(h, start))).otherwise(none)

    keys = F.concat(*map(cut_to, lengths)) if lengths else none
    longest = F.array_sort(F.transform(keys, lambda k: F.struct((-F.length(k)).alias("n"), (-F.length(F.substring_index(k, "/", 1))).alias("h"), k.alias("k"))))
    return rows.withColumn("keys", F.transform(longest, lambda x: x["k"])).drop("rule_hosts")


def _hashes(keys: DataFrame) -> np.ndarray:
    """(n, 2) hashes of the distinct strings in column ``k``."""
    found = keys.select(F.xxhash64("k").alias("a"), F.xxhash64("k", F.lit(1)).alias("b")).distinct().toArrow()
    return np.stack([found.column(i).to_numpy().astype(np.int64) for i in (0, 1)], axis=1).astype(_U) if found.num_rows else np.zeros((0, 2), _U)


def _listed(spark: SparkSession, hosts: Iterable[str] | DataFrame) -> tuple[np.ndarray, int]:
    """(hashes, most labels) of a list of hosts: names, or a table with a column ``host``."""
    table = hosts.select(F.col("host").alias("k")) if isinstance(hosts, DataFrame) else spark.createDataFrame([(h,) for h in hosts], "k string")
    table = table.select(F.translate("k", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz").alias("k")).where("k <> ''")
    n, depth = table.agg(F.count("*"), F.coalesce(F.max(F.size(F.split("k", r"\."))), F.lit(0))).first()
    if n > MOST_LISTED:
        raise ValueError(f"{n} hosts are listed; a list may have {MOST_LISTED}")
    return _hashes(table), depth


def _pairs(lists: pa.ListArray) -> np.ndarray:
    inner = lists.flatten()
    return np.asarray(inner.flatten(), np.int64).astype(_U).reshape(-1, 2) if len(inner) else np.zeros((0, 2), _U)


def _without(keys: np.ndarray, known: np.ndarray) -> np.ndarray:
    """The distinct rows of ``keys`` that are not among ``known``."""
    as_one = lambda x: np.ascontiguousarray(x).view([("a", _U), ("b", _U)]).ravel()
    return np.setdiff1d(as_one(keys), as_one(known)).view(_U).reshape(-1, 2)


def cascades(hashed: DataFrame, listed: list[tuple[str, np.ndarray]], universe: list[int]) -> list[Cascade]:
    """A cascade for each (column of ``hashed``, listed hashes), from one reading.

    The columns hold each row's hash pairs; ``universe`` bounds the number of distinct ones.
    """
    firsts = [Cascade.first(keys, n) if len(keys) else None for (_, keys), n in zip(listed, universe, strict=True)]
    columns = [c for c, _ in listed]
    sent = hashed.sparkSession.sparkContext.broadcast(firsts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, (column, bloom) in enumerate(zip(columns, sent.value, strict=True)):
                if bloom is not None:
                    keys = _pairs(batch.column(column))
                    keys = np.unique(keys[bloom.has(keys, 0)], axis=0).view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), i, np.int32)), pa.array(keys[:, 0]), pa.array(keys[:, 1])], ["nth", "a", "b"])

    # listed keys and level 1's errors, about as many again
    held = hashed.select(*dict.fromkeys(columns)).mapInArrow(run, "nth int, a long, b long").distinct().toArrow()
    nth, keys = held.column(0).to_numpy(), np.stack([held.column(i).to_numpy().astype(np.int64) for i in (1, 2)], axis=1).astype(_U)
    return [Cascade.build(own, lambda _, i=i, own=own: _without(keys[nth == i], own), n) for i, ((_, own), n) in enumerate(zip(listed, universe, strict=True))]


def judge(pages: DataFrame, rules: Iterable[tuple[str, str, str]] = RULES, blocked_hosts: Iterable[str] | DataFrame = BLOCKED_HOSTS) -> DataFrame:
    """page_id, host, path, rule (null if none fits) and verdict of every page.

    ``blocked_hosts``: names, or a table with a column ``host``.
    """
    spark, rules = pages.sparkSession, tuple(rules)
    hosts, depth = _listed(spark, blocked_hosts)
    every, blocking_ = (_hashes(spark.createDataFrame([(h + p,) for v, h, p in rules if v in kinds], "k string")) for kinds in (("allow", "block"), ("block",)))
    rows = with_keys(pages, rules, depth)
    ready = rows.select("page_id", "host", "path", "keys", _hash_pairs(F.col("keys")).alias("key_hashes"), _hash_pairs(F.col("host_keys")).alias("host_hashes"))
    n = pages.count()  # of the files' own counts, where they have them
    per_page = max((r[1].count(".") + 1 for r in rules), default=0) * len({len(r[2]) for r in rules})
    made = cascades(ready, [("key_hashes", every), ("key_hashes", blocking_), ("host_hashes", hosts)], [n * per_page, n * per_page, n * depth])
    sent = spark.sparkContext.broadcast(made)

    def first_of(lists: pa.ListArray, hit: np.ndarray) -> np.ndarray:
        """Place of the first hit in each list, or -1."""
        at = np.asarray(lists.offsets, np.int64)
        n = np.diff(at)
        out = np.full(len(n), -1)
        found = np.flatnonzero(hit)[::-1]
        owner = np.repeat(np.arange(len(n)), n)
        out[owner[found]] = (found + at[0] - at[:-1][owner[found]])
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        any_rule, blocking, bad_hosts = sent.value
        for batch in batches:
            lists = batch.column("key_hashes")
            keys, host_lists = _pairs(lists), batch.column("host_hashes")
            nth = first_of(lists, any_rule.has(keys))
            start = np.asarray(lists.offsets, np.int64)[:-1] - np.asarray(lists.offsets, np.int64)[0]
            ruled = nth >= 0
            bad = first_of(host_lists, bad_hosts.has(_pairs(host_lists))) >= 0
            bad[ruled] = blocking.has(keys[start[ruled] + nth[ruled]])
            kept = [batch.column(x) for x in ("page_id", "host", "path")]
            rule = pa.array([k[i] if i >= 0 else None for k, i in zip(batch.column("keys").to_pylist(), nth, strict=True)], pa.string())
            yield pa.RecordBatch.from_arrays([*kept, rule, pa.array(np.where(bad, "block", "allow"), pa.string())], ["page_id", "host", "path", "rule", "verdict"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return ready.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string")


JUDGE_SQL = rf"""
WITH parts AS (
  SELECT page_id,
    CASE WHEN contains(url, '://') THEN translate(regexp_extract(substr(url, instr(url, '://') + 3), '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
    CASE WHEN contains(url, '://') THEN regexp_extract(substr(url, instr(url, '://') + 3), '^[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM pages),
rules(verdict, rhost, rpath) AS (VALUES {", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)}),
fitting AS (
  SELECT page_id, host, path, rhost || rpath AS rule, verdict,
    row_number() OVER (PARTITION BY page_id, host, path ORDER BY length(rhost || rpath) DESC, length(rhost) DESC) AS nth
  FROM parts JOIN rules ON (host = rhost OR host LIKE '%.' || rhost) AND starts_with(path, rpath)),
listed(bhost) AS (VALUES {", ".join(f"('{h}')" for h in BLOCKED_HOSTS)})
SELECT p.page_id, p.host, p.path, f.rule,
  coalesce(f.verdict, CASE WHEN EXISTS (SELECT 1 FROM listed WHERE p.host = bhost OR p.host LIKE '%.' || bhost) THEN 'block' ELSE 'allow' END) AS verdict
FROM parts p LEFT JOIN fitting f ON f.nth = 1 AND f.page_id IS NOT DISTINCT FROM p.page_id AND f.host = p.host AND f.path = p.path
"""
