"""URL rules by a cascade of Bloom filters: exact membership over a known universe, without joins.

Level 0 encodes the listed keys; level 1 the keys of the universe that level 0 takes for listed; level
2 the listed keys that level 1 takes for unlisted, and so on until no key is mistaken.  The universe is
every key that any url of the corpus can ask for, so the answer is exact for the whole corpus.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearkeys import scratch

MAX_LEVEL_BYTES = 64 << 20
_host = re.compile(r"^.*?://([^/?#]*)([^?#]*)", re.S)
_upper = {c: c + 32 for c in range(65, 91)}


class Level:
    """One Bloom filter; positions by double hashing of a 128-bit digest salted with the level."""

    def __init__(self, number: int, count: int, rate: float):
        self.number = number
        self.bits = 64 * max(1, math.ceil(count * -math.log(rate) / math.log(2) ** 2 / 64))
        if self.bits // 8 > MAX_LEVEL_BYTES:
            raise ValueError(f"a level of {self.bits // 8} bytes is over the bound of {MAX_LEVEL_BYTES}; split the list")
        self.hashes = max(1, round(-math.log2(rate)))
        self.words = np.zeros(self.bits // 64, np.uint64)

    def positions(self, keys: list[str]) -> np.ndarray:
        raw = b"".join([xxhash.xxh3_128_digest(k, self.number) for k in keys])
        pair = np.frombuffer(raw, np.uint64).reshape(-1, 2)
        return (pair[:, :1] + np.arange(self.hashes, dtype=np.uint64) * (pair[:, 1:] | np.uint64(1))) % np.uint64(self.bits)

    def __contains__(self, key: str) -> bool:
        return bool(self.holds([key])[0])

    def holds(self, keys: list[str]) -> np.ndarray:
        if not keys:
            return np.zeros(0, bool)
        at = self.positions(keys)
        return ((self.words[at >> np.uint64(6)] >> (at & np.uint64(63))) & np.uint64(1)).all(axis=1)


class Cascade:
    """Levels in order; :meth:`holds` is exact for every key of the universe it was built for."""

    def __init__(self, levels: list[Level]):
        self.levels = levels

    def holds(self, keys: list[str]) -> np.ndarray:
        out = np.full(len(keys), len(self.levels) % 2 == 1)
        open_ = np.arange(len(keys))
        for i, level in enumerate(self.levels):
            yes = level.holds([keys[j] for j in open_])
            out[open_[~yes]] = i % 2 == 1
            open_ = open_[yes]
        return out


def _passing(keys: DataFrame, level: Level) -> DataFrame:
    def run(batches):
        for batch in batches:
            values = batch.column("key").to_pylist()
            yield batch.filter(pa.array(level.holds(values), pa.bool_()))

    return keys.mapInArrow(run, "key string")


def _fill(keys: DataFrame, level: Level) -> Level:
    """Set the bits of all keys: partial words per task, OR-ed by Spark; the level's bounded words return."""

    def run(batches):
        words = np.zeros(len(level.words), np.uint64)
        for batch in batches:
            values = batch.column("key").to_pylist()
            if values:
                at = level.positions(values).ravel()
                np.bitwise_or.at(words, at >> np.uint64(6), np.uint64(1) << (at & np.uint64(63)))
        at = np.flatnonzero(words)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(words[at].view(np.int64), pa.int64())], ["at", "word"])

    got = keys.mapInArrow(run, "at long, word long").groupBy("at").agg(F.bit_or("word").alias("word")).toArrow()
    level.words[got.column("at").to_numpy()] = got.column("word").to_numpy().view(np.uint64)
    return level


def build_cascade(listed: DataFrame, universe: DataFrame, *, first_rate: float = 1e-3, rate: float = 0.5, max_levels: int = 60) -> Cascade:
    """Cascade for the keys (column ``key``) of ``listed`` against those of ``universe``.

    Null keys are ignored, repeated keys count once, an empty list gives a cascade that holds nothing.
    """
    spark = listed.sparkSession
    listed = scratch.table(listed.select("key").filter("key is not null").distinct(), "listed")
    inside, outside, levels = listed, None, []
    while len(levels) < max_levels:
        n = inside.count()
        if n == 0 and levels:
            break
        level = _fill(inside, Level(len(levels), n, first_rate if not levels else rate))
        levels.append(level)
        if outside is None:
            passed = _passing(universe.select("key").filter("key is not null"), level).distinct()
            other = passed.join(listed, "key", "left_anti")
        else:
            other = _passing(outside, level)
        wrong = scratch.table(other, "mistaken")
        if outside is not None and outside is not listed:
            scratch.drop(outside)
        inside, outside = wrong, inside
    else:
        raise RuntimeError("the cascade does not end; two keys share a digest")
    _ = spark
    return Cascade(levels)


def split_url(url: str | None) -> tuple[str, str]:
    """Lower-cased host and path of a url; both empty without ``://`` or for null."""
    m = _host.match(url or "")
    return (m[1].translate(_upper), m[2]) if m else ("", "")


def _keys(host: str, path: str, lengths: list[int], labels: int) -> list[str]:
    """Keys that a url asks for, longest first: host suffixes with path prefixes of the rules' lengths."""
    parts = host.split(".")
    hosts = [".".join(parts[i:]) for i in range(max(0, len(parts) - labels), len(parts))]
    keys = [(h, path[:n]) for h in hosts for n in lengths if n <= len(path)]
    keys.sort(key=lambda k: (-len(k[0]) - len(k[1]), -len(k[0])))
    return [h + "\0" + p for h, p in keys]


def judge_urls(
    pages: DataFrame, rules: DataFrame, *, id_col: str = "page_id", url_col: str = "url", otherwise: str = "allow"
) -> DataFrame:
    """``(page_id, host, path, rule, verdict)`` per row; the longest fitting rule wins, else ``otherwise``.

    ``rules`` has columns host, path (starting with ``/``) and verdict (allow or block); its length is
    bounded by the size check of a filter level.  A rule fits its host and subdomains if the url's path
    starts with the rule's; of two equally long rules the one with the longer host wins.  Null urls and urls
    without ``://`` have empty host and path, no rule and the default verdict; long urls are taken whole; null
    ids and repeated rows stay; an empty table gives an empty result; other columns are not read.
    """
    rules = rules.select(F.translate("host", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz").alias("host"), "path", "verdict").filter("host is not null and path is not null")
    shape = rules.agg(F.sort_array(F.collect_set(F.length("path"))).alias("lengths"), F.max(F.size(F.split("host", r"\."))).alias("labels")).first()
    lengths, labels = list(shape["lengths"] or []), shape["labels"] or 0
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"))

    def ask(batches):
        for batch in batches:
            keys = {k for u in batch.column("url").to_pylist() for k in _keys(*split_url(u), lengths, labels)}
            yield pa.RecordBatch.from_arrays([pa.array(list(keys), pa.string())], ["key"])

    universe = rows.mapInArrow(ask, "key string")
    keyed = rules.select(F.concat_ws("\0", "host", "path").alias("key"), "verdict")
    listed = build_cascade(keyed, universe)
    blocked = build_cascade(keyed.filter("verdict = 'block'"), keyed)

    def run(batches):
        for batch in batches:
            split = [split_url(u) for u in batch.column("url").to_pylist()]
            keys = [_keys(h, p, lengths, labels) for h, p in split]
            flat = [k for ks in keys for k in ks]
            holds = listed.holds(flat).tolist()
            found, at = [], 0
            for ks in keys:
                found.append(next((k for k, yes in zip(ks, holds[at : at + len(ks)]) if yes), None))
                at += len(ks)
            own = [k for k in found if k is not None]
            block = dict(zip(own, blocked.holds(own).tolist()))
            verdict = [otherwise if k is None else "block" if block[k] else "allow" for k in found]
            rule = [None if k is None else k.replace("\0", "") for k in found]
            cols = [batch.column("page_id"), *(pa.array(c, pa.string()) for c in ([s[0] for s in split], [s[1] for s in split], rule, verdict))]
            yield pa.RecordBatch.from_arrays(cols, ["page_id", "host", "path", "rule", "verdict"])

    kind = rows.schema["page_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string")


def rule_table(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """Rules given as (verdict, host, path)."""
    return spark.createDataFrame([(h, p, v) for v, h, p in rules], "host string, path string, verdict string")
