"""Benchmark decontamination by winnowing.

A fingerprint is the least k-gram hash of a sliding window of k-grams. With
5-grams and windows of six, any ten consecutive words have exactly one such
minimum, and equal words have equal minima: every shared span of ten words is
found. Document windows whose fingerprint is one of the benchmark's are extended
to the ten words and compared by a 64-bit hash of all ten. Items of fewer words are one window each
and are looked for at their own length.

The benchmark is read in blocks of proven size; each block's fingerprints are
broadcast and meet every document once, and a document's findings are merged.

Defined results: null or wordless texts have no words and no hits; items without
words are ignored; items without an id count as one unnamed item, a null at the
end of the list; items with equal text are all named; repeated document
rows are judged one by one; kept columns named like a column of the result are
replaced by it; empty tables give empty
results or no hits.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..storage import materialize
from .textkernel import ALNUM, carried, grams, mix, slices, trimmed, utf8, word_hashes

_U = np.uint64
WINDOW = 10
GRAM = 5
#: Text bytes of one broadcast block of the benchmark (its index takes about ten times that).
BLOCK_BYTES = 16 << 20
_MASK = (1 << 22) - 1


def winnow(words: np.ndarray, window: int = WINDOW, gram: int = GRAM) -> np.ndarray:
    """The fingerprint of each run of ``window`` words of one stream."""
    g = grams(words, gram)
    n = len(words) - window + 1
    if n <= 0:
        return g[:0]
    low = g[:n].copy()
    for j in range(1, window - gram + 1):
        np.minimum(low, g[j : j + n], out=low)
    return low


class _Lookup:
    """Exact membership of hashes in a sorted list, behind a bitmap."""

    def __init__(self, keys: np.ndarray):
        self.keys = np.unique(keys)
        self.mask = np.zeros(_MASK + 1, bool)
        self.mask[(self.keys & _U(_MASK)).astype(np.int64)] = True

    def at(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(positions in h, positions in keys) of what is there."""
        near = np.flatnonzero(self.mask[(h & _U(_MASK)).astype(np.int64)])
        if not len(near) or not len(self.keys):
            return near[:0], near[:0]
        i = np.minimum(np.searchsorted(self.keys, h[near]), len(self.keys) - 1)
        hit = self.keys[i] == h[near]
        return near[hit], i[hit]


def _index(items: list[tuple[str, str]]) -> tuple:
    prints, windows, short = [], defaultdict(set), defaultdict(lambda: defaultdict(set))
    for item, text in items:
        data = np.frombuffer(text.encode(), np.uint8)
        words, _ = word_hashes(data, np.array([0, len(data)]), ALNUM)
        if len(words) >= WINDOW:
            prints.append(winnow(words))
            for h in grams(words, WINDOW).tolist():
                windows[h].add(item)
        elif len(words):
            short[len(words)][int(grams(words, len(words))[0])].add(item)
    return np.concatenate([*prints, np.zeros(0, np.uint64)]), dict(windows), {k: dict(v) for k, v in short.items()}


def _search(index_bc, keep: list[str], text: str):
    def run(batches):
        prints, windows, short = index_bc.value
        table = {WINDOW: windows} | short
        prints = _Lookup(prints)
        looks = {k: _Lookup(np.fromiter(v, np.uint64, len(v))) for k, v in table.items()}
        for batch in batches:
            for part in slices(batch, text):
                words, counts = word_hashes(*utf8(part.column(part.schema.get_field_index(text))), ALNUM)
                ends = np.cumsum(counts)
                found: dict[int, list] = defaultdict(list)
                for k, look in looks.items():
                    if not len(look.keys) or len(words) < k:
                        continue
                    if k == WINDOW:
                        at, _ = prints.at(winnow(words))
                        coef = mix(np.arange(k, dtype=np.uint64) + _U(977)) | _U(1)
                        total = np.full(len(at), k * 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF, np.uint64)
                        for j in range(k):  # extend the hit to the whole window
                            total += words[at + j] * coef[j]
                        hit, _ = look.at(mix(total))
                        h, at = mix(total)[hit], at[hit]
                    else:
                        g = grams(words, k)
                        at, _ = look.at(g)
                        h = g[at]
                    doc = np.searchsorted(ends, at, side="right")
                    inside = at + k <= ends[doc] if len(at) else at.astype(bool)
                    for d, i, x in zip(doc[inside].tolist(), at[inside].tolist(), h[inside].tolist(), strict=True):
                        found[d].append((i - int(ends[d] - counts[d]), k, x))
                runs, items = [], []
                for d in range(part.num_rows):
                    own: list[list[int]] = []
                    for i, k, _ in sorted(found.get(d, [])):
                        if own and i <= own[-1][1]:
                            own[-1][1] = max(own[-1][1], i + k)
                        else:
                            own.append([i, i + k])
                    runs.append(own)
                    items.append(sorted({x for _, k, h in found.get(d, []) for x in table[k][h]}, key=lambda x: (x is None, x or "")))
                yield pa.RecordBatch.from_arrays([*[part.column(part.schema.get_field_index(c)) for c in keep], pa.array(counts), pa.array(runs, pa.list_(pa.list_(pa.int64()))), pa.array(items, pa.list_(pa.string()))], names=[*keep, "n_words", "hit_runs", "items"])

    return run


def find_overlaps(docs: DataFrame, benchmark: DataFrame, keep: list[str], text: str = "text", item: str = "item_id", item_text: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``keep`` columns of every document with ``n_words``, ``hit_runs`` (word ranges, end exclusive) and the ``items`` found."""
    keep = [c for c in keep if c.lower() not in ("n_words", "hit_runs", "items")]
    tests = benchmark.select(F.col(item).cast("string").alias("item"), F.col(item_text).cast("string").alias("text")).where("text is not null")
    size = tests.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0
    blocks = max(1, -(-size // block_bytes))
    base, own_text = carried(docs, keep, text)
    if blocks > 1:
        base = materialize(base.withColumn("__row", F.monotonically_increasing_id()), "numbered")  # every pass must see the same numbers
    cols = keep + ["__row"] * (blocks > 1)
    schema = T.StructType([T.StructField(base.schema[c].name, base.schema[c].dataType) for c in cols] + [T.StructField("n_words", T.LongType()), T.StructField("hit_runs", T.ArrayType(T.ArrayType(T.LongType()))), T.StructField("items", T.ArrayType(T.StringType()))])
    passes = []
    for b in range(blocks):
        block = tests if blocks == 1 else tests.where(F.pmod(F.xxhash64("item", "text"), F.lit(blocks)) == b)
        index = docs.sparkSession.sparkContext.broadcast(_index([tuple(r) for r in block.collect()]))
        passes.append(base.mapInArrow(trimmed(_search(index, cols, own_text)), schema))
    if blocks == 1:
        return passes[0]
    found = passes[0]
    for p in passes[1:]:
        found = found.unionByName(p)
    merged = found.groupBy("__row").agg(*[F.first(c).alias(c) for c in keep], F.first("n_words").alias("n_words"), F.array_sort(F.flatten(F.collect_list("hit_runs"))).alias("r"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    step = "aggregate(r, cast(array() as array<array<bigint>>), (a, x) -> case when size(a) > 0 and x[0] <= a[size(a) - 1][1] then concat(slice(a, 1, size(a) - 1), array(array(a[size(a) - 1][0], greatest(a[size(a) - 1][1], x[1])))) else concat(a, array(x)) end)"
    return merged.select(*keep, "n_words", F.expr(step).alias("hit_runs"), "items")


def hit_words(runs="hit_runs"):
    """How many words the runs hold."""
    return F.aggregate(runs, F.lit(0).cast("long"), lambda a, x: a + x[1] - x[0])


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(items).encode()).hexdigest()
