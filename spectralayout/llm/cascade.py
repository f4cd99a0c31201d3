"""URL filter by a cascade of Bloom filters.

The first level encodes the listed keys; the unlisted keys of the universe that
it lets through are the second level's, the listed ones among those that the
second lets through the third's, and so on until none is left. Over that
universe the answer is exact: the first level that says no decides.

The universe is dealt into shards by key hash and each shard has its own
cascade, built in one task from that shard's keys only; its memory is bounded by
``SHARD_KEYS``. Shards are broadcast while all their bits fit ``BROADCAST_BYTES``;
beyond that, URLs are dealt by the same hash to their shard.

Keys are 128-bit hashes. Null or malformed URLs have an empty host and path.
Repeated rows are judged one by one; extra columns are ignored; an empty table
gives an empty result; keys outside the universe may be answered wrongly, as in
any Bloom filter.
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import materialize

SHARD_KEYS = 4_000_000
BROADCAST_BYTES = 64 << 20
_U = np.uint64
_ALL = 0xFFFFFFFFFFFFFFFF


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str

    @property
    def text(self) -> str:
        return self.host + self.path


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, with A-Z as a-z."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.coalesce(F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), upper, upper.lower()), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def matching_rule(host: Column, path: Column, rules: list[Rule]) -> Column:
    """The text of the longest rule that fits (ties by text), null if none does. ``rules`` is a setting, not data."""
    out = F.lit(None).cast("string")
    for r in sorted(rules, key=lambda r: (len(r.text), r.text)):
        out = F.when(((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path), F.lit(r.text)).otherwise(out)
    return out


# ---- one shard's cascade -------------------------------------------------


def _positions(a: np.ndarray, b: np.ndarray, level: int, bits: int, hashes: int) -> np.ndarray:
    step = (b + _U(level * 0x9E3779B97F4A7C15 & _ALL)) | _U(1)
    start = a ^ _U((level + 1) * 0xBF58476D1CE4E5B9 & _ALL)
    x = start[:, None] + np.arange(hashes, dtype=np.uint64) * step[:, None]
    x ^= x >> _U(31)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(29)
    return (x % _U(bits)).astype(np.int64)


def _passes(filt: tuple[int, int, bytes], level: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    bits, hashes, raw = filt
    own = np.frombuffer(raw, np.uint8)
    at = _positions(a, b, level, bits, hashes)
    return ((own[at >> 3] >> (at & 7).astype(np.uint8)) & 1).all(1)


def build(a: np.ndarray, b: np.ndarray, listed: np.ndarray) -> list[tuple[int, int, bytes]]:
    """Levels for the distinct keys (a, b); ``listed`` tells which are in the list."""
    inside, outside, levels = (a[listed], b[listed]), (a[~listed], b[~listed]), []
    while len(inside[0]):
        n = len(inside[0])
        # the first level's rate is chosen for the least total, later ones halve
        rate = 0.5 if levels else min(0.5, max(1e-4, n * 0.7 / max(len(outside[0]), 1)))
        hashes = max(1, round(-np.log2(rate)))
        bits = max(64, int(np.ceil(n * hashes / np.log(2) / 64)) * 64)
        flags = np.zeros(bits, bool)
        flags[_positions(*inside, len(levels), bits, hashes).ravel()] = True
        levels.append((bits, hashes, np.packbits(flags, bitorder="little").tobytes()))
        through = _passes(levels[-1], len(levels) - 1, *outside)
        inside, outside = (outside[0][through], outside[1][through]), inside
        if len(levels) > 200:
            raise ValueError("two keys share their 128 bits")
    return levels


def member(levels: list[tuple[int, int, bytes]], a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Level by level: the first that says no decides, an odd one for 'not listed'."""
    out = np.zeros(len(a), bool)
    open_ = np.arange(len(a))
    for i, f in enumerate(levels):
        ok = _passes(f, i, a[open_], b[open_])
        out[open_[~ok]] = i % 2 == 1
        open_ = open_[ok]
    out[open_] = len(levels) % 2 == 1
    return out


def _ab(batch: pa.RecordBatch):
    return (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False).view(np.uint64) for c in ("__a", "__b"))


def _build_shards(batches):
    held: dict[int, list] = {}
    for batch in batches:
        if batch.num_rows:
            shard = batch.column(batch.schema.get_field_index("shard")).to_numpy()
            a, b = _ab(batch)
            own = batch.column(batch.schema.get_field_index("listed")).to_numpy(zero_copy_only=False).astype(bool)
            for s in np.unique(shard).tolist():
                held.setdefault(s, []).append((a[shard == s], b[shard == s], own[shard == s]))
    rows = [(s, pickle.dumps(build(*(np.concatenate([p[i] for p in held[s]]) for i in range(3))))) for s in sorted(held)]
    yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary())], names=["shard", "levels"])


class BloomCascade:
    """An exact list of keys over a stated universe."""

    def __init__(self, table: DataFrame, shards: int):
        self.table, self.shards = table, shards
        self.bytes = table.agg(F.sum(F.octet_length("levels"))).first()[0] or 0

    @staticmethod
    def key(*cols) -> list[Column]:
        return [F.xxhash64(F.lit(7), *cols).alias("__a"), F.xxhash64(F.lit(1_000_003), *cols).alias("__b")]

    @classmethod
    def fit(cls, universe: DataFrame, key_cols: list[str], listed: Column, shard_keys: int = SHARD_KEYS) -> BloomCascade:
        """``universe`` has a row for each occurrence of a key; ``listed`` must be a function of the key."""
        keys = universe.select(*cls.key(*key_cols), F.coalesce(listed, F.lit(False)).alias("listed")).groupBy("__a", "__b").agg(F.max("listed").alias("listed"))
        keys = materialize(keys, "url-keys")
        shards = max(8, -(-keys.count() // shard_keys))
        dealt = keys.withColumn("shard", F.pmod(F.col("__a"), F.lit(shards)).cast("int")).repartition(shards, "shard")
        return cls(materialize(dealt.mapInArrow(_build_shards, "shard int, levels binary"), "cascade"), shards)

    def contains(self, df: DataFrame, key_cols: list[str], keep: list[str]) -> DataFrame:
        """``keep`` columns and ``listed``."""
        base = df.select(*keep, *self.key(*key_cols)).withColumn("__shard", F.pmod(F.col("__a"), F.lit(self.shards)).cast("int"))
        schema = ", ".join(f"`{c}` {base.schema[c].dataType.simpleString()}" for c in keep) + ", listed boolean"
        if self.bytes <= BROADCAST_BYTES:
            bc = df.sparkSession.sparkContext.broadcast({r[0]: r[1] for r in self.table.collect()})

            def probe(batches):
                levels = {s: pickle.loads(v) for s, v in bc.value.items()}
                for batch in batches:
                    shard = batch.column(batch.schema.get_field_index("__shard")).to_numpy()
                    a, b = _ab(batch)
                    out = np.zeros(len(shard), bool)
                    for s in np.unique(shard).tolist():
                        own = shard == s
                        out[own] = member(levels.get(s, []), a[own], b[own])
                    yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(c)) for c in keep], pa.array(out)], names=[*keep, "listed"])

            return base.mapInArrow(probe, schema)

        # a shard's URLs are salted, its bits repeated for each salt: no task holds more than a part of a hot shard
        salts = 8
        left = base.withColumn("__salt", F.pmod(F.xxhash64(*[F.col(c) for c in keep]), F.lit(salts)))
        right = self.table.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
        return left.groupBy("__shard", "__salt").cogroup(right.groupBy("shard", "__salt")).applyInArrow(lambda l, r: _cogrouped(l, r, keep), schema)


def _cogrouped(left: pa.Table, right: pa.Table, keep: list[str]) -> pa.Table:
    levels = pickle.loads(right.column("levels")[0].as_py()) if right.num_rows else []
    a, b = (left.column(c).to_numpy().view(np.uint64) for c in ("__a", "__b"))
    return pa.table([*[left.column(c) for c in keep], pa.array(member(levels, a, b))], names=[*keep, "listed"])
