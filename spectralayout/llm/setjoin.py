"""N-gram Jaccard join with vertical partitioning.

Documents become sets of word shingles. One global order ranks shingles by
document frequency (the frequent ones by count, all others before them by hash)
and is cut into fragments. The join runs in four steps, all exact:

1. *Order.* Shingle counts over all texts, as packed hashes dealt by hash
   bucket. Shingles seen at least ``max(32, total / 2**20)`` times are listed
   with their counts: never more than ``2**20`` of them, so the list is
   broadcast with a proven bound.
   The same pass tells each set how many of its shingles no other text has. An
   overlap needs shared shingles, so only sets with enough of them go on.
2. *Candidates.* Each set posts its prefix in that order. In every posting group
   each set first meets one pivot only (linear, not all pairs).
3. *Verification.* A pair's overlap is at most the sum, over hash cells, of the
   lesser count of the two sets; pairs that this rules out go. The sets of the
   others are cut into the order's fragments; each fragment counts its partial
   overlap of a pair and the counts are summed.
4. *Closing.* Verified links give components. Only pairs of sets in different
   components that share a prefix shingle and pass the length and position
   bounds can still link; those are generated by sorted ranges, verified the
   same way, and the components are closed.

Copies of one set are one class throughout (``sig``), never expanded in pairs.

Defined results: null or wordless texts give ``n_shingles`` 0 and are their own
component; rows with a null id return a null component and link nothing; a
repeated id keeps one row per input row; extra columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import star_components
from ..skew import salted_join, shuffle_partitions
from ..storage import materialize
from .textkernel import bounded_batches, mix, shingle_sets, slices, trimmed, utf8

_U = np.uint64
#: Most frequent shingles that the order lists, and the least count of one.
LISTED = 1 << 20
LEAST = 32
#: Rows of one shingle that one cell of the closing step holds.
CELL_ROWS = 20_000
FRAGMENTS = 8
#: Rows that a cell of a hot group holds at least on each side.
CELL_LEAST = 64
#: Text bytes of one slice whose shingles are counted together: a slice makes a row for each bucket, so slices grow with the buckets.
COUNTED_BYTES, MOST_COUNTED_BYTES = 2_000_000, 16_000_000
#: Text bytes whose shingles one counting task holds, at 4 bytes a shingle.
BUCKET_BYTES = 32 << 20
#: Ids of documents that a semi-join may broadcast (8 bytes each).
BROADCAST_IDS = 1 << 20
#: Cells of the per-set counts that bound an overlap before any set is sent.
CELLS = 256
FILTER_BITS = 23
_NAMES = ["bucket", "low", "sizes", "slice", "place", "doc_id", "sig", "n", "cells"]


def _sig(s: np.ndarray) -> int:
    if not len(s):
        return 0
    with np.errstate(over="ignore"):
        return int(mix(np.array([mix(s).sum(dtype=np.uint64) + _U(len(s))], np.uint64)).view(np.int64)[0])


def _order_key(h: np.ndarray, buckets: int) -> np.ndarray:
    """What is counted for a shingle: its bucket and 32 bits. Sharing one only moves a shingle in the order."""
    return ((h >> _U(32)) % _U(buckets)) << _U(32) | (h & _U(0xFFFFFFFF))


def _cells(s: np.ndarray) -> bytes | None:
    n = np.bincount((s >> _U(40)).astype(np.int64) & (CELLS - 1), minlength=CELLS)
    return n.astype(np.uint8).tobytes() if n.max() < 256 else None  # too large a set is never ruled out


_COUNTED = "bucket int, low binary, sizes binary, slice long, place int, doc_id long, sig long, n long, cells binary"


def _narrow(x: np.ndarray) -> np.ndarray:
    """Counts in the fewest bytes that hold the largest of them."""
    return x.astype(np.uint8 if x.max(initial=0) < 256 else np.uint32)


def _widened(raw: bytes, n: int) -> np.ndarray:
    """``n`` counts of 1 or 4 bytes each."""
    return np.frombuffer(raw, np.uint8 if len(raw) == n else np.uint32).astype(np.int64)


def _counts(buckets: int, k: int, slice_bytes: int):
    """Per slice of documents: its shingles by bucket (32 bits each, by document) and a row for each document."""
    def run(batches):
        from pyspark import TaskContext

        slice_id = TaskContext.get().partitionId() << 32
        for batch in batches:
            for part in slices(batch, "text", slice_bytes):
                slice_id += 1
                sets = shingle_sets(*utf8(part.column(1)), k)
                m = part.num_rows
                if any(map(len, sets)):
                    h = np.concatenate(sets)
                    b = ((h >> _U(32)) % _U(buckets)).astype(np.int64)
                    by = np.argsort(b, kind="stable")
                    low = h[by].astype(np.uint32)
                    cut = np.searchsorted(b[by], np.arange(buckets + 1))
                    doc = np.repeat(np.arange(m), [len(s) for s in sets])[by]
                    own = np.flatnonzero(np.diff(cut))
                    r = len(own)
                    sizes = [_narrow(np.bincount(doc[cut[i] : cut[i + 1]], minlength=m)).tobytes() for i in own]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(own.astype(np.int32)), pa.array([low[cut[i] : cut[i + 1]].tobytes() for i in own], pa.binary()), pa.array(sizes, pa.binary()), pa.array(np.full(r, slice_id)), pa.array(np.full(r, m, np.int32)), *[pa.nulls(r, pa.int64())] * 3, pa.nulls(r, pa.binary())],
                        names=_NAMES,
                    )
                yield pa.RecordBatch.from_arrays(
                    [pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary()), pa.nulls(m, pa.binary()), pa.array(np.full(m, slice_id)), pa.array(np.arange(m, dtype=np.int32)), part.column(0).cast(pa.int64()), pa.array([_sig(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([_cells(s) for s in sets], pa.binary())],
                    names=_NAMES,
                )

    return run


_TOLD = "slice long, place int, doc_id long, sig long, n long, cells binary, alone binary, token long, df long"


def _tally(least: int):
    """Counts of each bucket's shingles: the frequent ones, the bucket's total (token -1), and for each slice how many shingles of each document occur once.

    A task holds its bucket's 4 bytes a shingle three times at most (as they came, sorted, and those that occur once).
    """
    def rows(m, **cols):
        kinds = {"slice": pa.int64(), "place": pa.int32(), "doc_id": pa.int64(), "sig": pa.int64(), "n": pa.int64(), "cells": pa.binary(), "alone": pa.binary(), "token": pa.int64(), "df": pa.int64()}
        return pa.RecordBatch.from_arrays([cols.get(k) if k in cols else pa.nulls(m, t) for k, t in kinds.items()], names=list(kinds))

    def run(batches):
        held: dict[int, list] = {}
        for batch in batches:
            own = np.asarray(batch.column(0).is_valid()) if batch.num_rows else np.zeros(0, bool)
            if not own.all():
                rest = batch.filter(pa.array(~own))
                yield rows(rest.num_rows, **{c: rest.column(rest.schema.get_field_index(c)) for c in ("slice", "place", "doc_id", "sig", "n", "cells")})
            if own.any():
                mine = batch.filter(pa.array(own))
                for b, low, sizes, at, m in zip(*(mine.column(i).to_pylist() for i in range(5)), strict=True):
                    held.setdefault(b, []).append((np.frombuffer(low, np.uint32), sizes, at, m))
        for b in list(held):
            parts = held.pop(b)
            all_ = np.concatenate([p[0] for p in parts])
            all_.sort()
            head = np.flatnonzero(np.concatenate([[True], all_[1:] != all_[:-1]]))
            df = np.diff(np.append(head, len(all_)))
            often = df >= least
            token = np.append((np.uint64(b) << _U(32) | all_[head[often]].astype(np.uint64)).view(np.int64), -1)
            yield rows(len(token), token=pa.array(token), df=pa.array(np.append(df[often], len(all_)).astype(np.int64)))
            single = all_[head[df == 1]]
            del all_, head, df
            while parts:
                low, sizes, at, m = parts.pop()
                by = np.argsort(low, kind="stable")
                to = np.minimum(np.searchsorted(single, low[by]), max(len(single) - 1, 0))
                once = np.zeros(len(low) + 1, np.int64)
                once[1 + by] = single[to] == low[by] if len(single) else 0
                edge = np.concatenate([[0], np.cumsum(_widened(sizes, m))])
                alone = _narrow(np.diff(np.cumsum(once)[edge])).tobytes()
                yield rows(1, slice=pa.array([at], pa.int64()), place=pa.array([m], pa.int32()), alone=pa.array([alone], pa.binary()))

    return run


def _summed(batches):
    """Sums each slice's counts over its buckets: (slice, place, alone)."""
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for at, m, raw in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            x = _widened(raw, m)
            total[at] = total[at] + x if at in total else x
    for at, x in total.items():
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), at)), pa.array(np.arange(len(x), dtype=np.int32)), pa.array(x)], names=["slice", "place", "alone"])


class _Order:
    """The global order: rank 0 for unlisted shingles, else the count."""

    def __init__(self, tokens: bytes, df: bytes, buckets: int):
        self.tokens, self.df, self.buckets = np.frombuffer(tokens, np.uint64), np.frombuffer(df, np.int64), buckets
        self.mask = np.zeros(1 << 22, bool)
        self.mask[(self.tokens & _U((1 << 22) - 1)).astype(np.int64)] = True

    def rank(self, h: np.ndarray) -> np.ndarray:
        out = np.zeros(len(h), np.int64)
        if len(self.tokens) and len(h):
            key = _order_key(h, self.buckets)
            near = np.flatnonzero(self.mask[(key & _U((1 << 22) - 1)).astype(np.int64)])
            at = np.minimum(np.searchsorted(self.tokens, key[near]), len(self.tokens) - 1)
            hit = self.tokens[at] == key[near]
            out[near[hit]] = self.df[at[hit]]
        return out


def _only(batch: pa.RecordBatch, filter_bc) -> pa.RecordBatch:
    """The rows whose id the bit filter has (it never misses one); all of them without a filter."""
    if filter_bc is None:
        return batch
    bits = np.frombuffer(filter_bc.value, np.uint64)
    at = mix(batch.column(0).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)) & _U((1 << FILTER_BITS) - 1)
    return batch.filter(pa.array(((bits[(at >> _U(6)).astype(np.int64)] >> (at & _U(63))) & _U(1)).astype(bool)))


def _postings(order_bc, filter_bc, k: int, num: int, den: int):
    def run(batches):
        order = _Order(*order_bc.value)
        seen: set[int] = set()
        for batch in batches:
            for part in slices(_only(batch, filter_bc), "text"):
                tok, sig, size, rest, share = [], [], [], [], []
                sets = shingle_sets(*utf8(part.column(1)), k)
                whole = order.rank(np.concatenate(sets)) if sets else None
                at = 0
                for i, s in zip(part.column(0).to_pylist(), sets, strict=True):
                    n = len(s)
                    rank = whole[at : at + n] if n else None
                    at += n
                    if not n or i is None or (g := _sig(s)) in seen:
                        continue
                    if len(seen) < 200_000:  # fewer repeated postings; the next step removes the others
                        seen.add(g)
                    p = n - -(-num * n // den) + 1
                    tok.append(s[np.lexsort((s, rank))[:p]].view(np.int64))
                    rest.append(n - np.arange(p))
                    sig.append(np.full(p, g, np.int64))
                    size.append(np.full(p, n))
                    share.append(np.full(p, 1_000_000 * np.count_nonzero(rank) // n))
                if tok:
                    cols = [np.concatenate(x) for x in (tok, sig, size, rest, share)]
                    yield pa.RecordBatch.from_arrays([pa.array(cols[0]), pa.array(cols[1]), *[pa.array(x.astype(np.int32)) for x in cols[2:]]], names=["token", "sig", "n", "rest", "share"])

    return run


def _closing(num: int, den: int):
    """Pairs in different components that share a shingle of both prefixes and can still link; rows sorted by (token, cell, n)."""
    def pairs(side, sig, n, rest, comp):
        if len(sig) < 2 or (comp == comp[0]).all():
            return None
        n, rest = n.astype(np.int64), rest.astype(np.int64)
        # overlap needed: num/(num+den) of the two sizes; the shared shingle and what follows it must suffice
        cap = (rest * (num + den)) // num - n
        to = np.searchsorted(n, np.minimum(cap, n * den // num), side="right")
        at = np.arange(len(n))
        out = []
        span = np.maximum(to - at - 1, 0)
        step = 0
        while step < len(n):  # blocks of rows with about a million ranges' entries
            end = max(step + 1, int(np.searchsorted(np.cumsum(span[step:]), 1_000_000, side="right")) + step)
            w = span[step:end]
            i = np.repeat(at[step:end], w)
            j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(w) - w, w)
            ok = (comp[i] != comp[j]) & (cap[j] >= n[i]) & (sig[i] != sig[j])
            if side.min() != side.max():  # a cell of two sides holds the pairs across them only
                ok &= side[i] != side[j]
            i, j = i[ok], j[ok]
            out.append((np.minimum(sig[i], sig[j]), np.maximum(sig[i], sig[j])))
            step = end
        return out

    def run(batches):
        key, held = None, []

        def close():
            if not held:
                return
            for a, b in pairs(*(np.concatenate([h[x] for h in held]) for x in range(5))) or []:
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            t, c, d, s, n, r, comp = (batch.column(batch.schema.get_field_index(x)).to_numpy(zero_copy_only=False) for x in ("token", "cell", "side", "sig", "n", "rest", "comp"))
            head = np.flatnonzero(np.concatenate([[True], (t[1:] != t[:-1]) | (c[1:] != c[:-1])]))
            edge = np.append(head, len(t))
            for x, y in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
                if key != (t[x], c[x]):
                    yield from close()
                    key, held = (t[x], c[x]), []
                held.append((d[x:y], s[x:y], n[x:y], r[x:y], comp[x:y]))
        yield from close()

    return run


def _bounded(num: int, den: int):
    """Pairs whose cell counts leave room for the overlap needed."""
    def run(batches):
        for batch in batches:
            x, y = batch.column(6), batch.column(7)
            na, nb = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            most = np.minimum(na, nb).astype(np.int64)
            both = np.flatnonzero(np.asarray(x.is_valid()) & np.asarray(y.is_valid())) if batch.num_rows else np.zeros(0, int)
            if len(both):
                take = pa.array(both)
                u, v = (np.frombuffer(b"".join(c.take(take).to_pylist()), np.uint8).reshape(-1, CELLS) for c in (x, y))
                most[both] = np.minimum(u, v).sum(1)
            keep = (num + den) * most >= num * (na + nb)
            yield batch.select(["a", "b", "na", "nb", "ra", "rb"]).filter(pa.array(keep))

    return run


def _segments(order_bc, filter_bc, k: int):
    """The sets of the documents that the filter names, cut by fragments of the order."""
    def run(batches):
        order = _Order(*order_bc.value)
        for batch in batches:
            for part in slices(_only(batch, filter_bc), "text"):
                sig, frag, seg = [], [], []
                for s in shingle_sets(*utf8(part.column(1)), k):
                    if not len(s):
                        continue
                    f = np.where(order.rank(s) > 0, FRAGMENTS - 1, (s >> _U(61)).astype(np.int64) % (FRAGMENTS - 1))
                    g = _sig(s)
                    for x in np.unique(f).tolist():
                        sig.append(g)
                        frag.append(x)
                        seg.append(s[f == x].tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(sig, pa.int64()), pa.array(frag, pa.int32()), pa.array(seg, pa.binary())], names=["sig", "frag", "seg"])

    return run


def _filter_words(batches):
    """Places of ids in the filter: (word, bits)."""
    for batch in batches:
        at = mix(batch.column(0).to_numpy().view(np.uint64)) & _U((1 << FILTER_BITS) - 1)
        yield pa.RecordBatch.from_arrays([pa.array((at >> _U(6)).astype(np.int64)), pa.array((_U(1) << (at & _U(63))).view(np.int64))], names=["at", "bits"])


def _partial_overlaps(batches):
    for batch in batches:
        x, y = batch.column(2).to_pylist(), batch.column(3).to_pylist()
        both = [len(np.intersect1d(np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64), assume_unique=True)) for p, q in zip(x, y, strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(both, pa.int64())], names=["a", "b", "part"])


class JaccardJoin:
    """The join over one table; see the module's text. ``num / den`` is the threshold, reached inclusively."""

    def __init__(self, docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, least: int = LEAST, cell_rows: int = CELL_ROWS):
        self.docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        self.spark: SparkSession = docs.sparkSession
        bounded_batches(self.spark)
        self.k, self.num, self.den, self.least, self.cell_rows = k, num, den, least, cell_rows
        self.partitions = shuffle_partitions(self.spark)
        size = self.docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        self.buckets = max(8, self.partitions, -(-size // BUCKET_BYTES))
        self.slice_bytes = min(MOST_COUNTED_BYTES, max(COUNTED_BYTES, self.buckets * 4096))

    def order(self) -> None:
        counted = self.docs.mapInArrow(trimmed(_counts(self.buckets, self.k, self.slice_bytes)), _COUNTED)
        dealt = counted.repartition(self.buckets, F.coalesce("bucket", F.pmod(F.xxhash64("slice", "place"), F.lit(self.buckets)).cast("int")))
        told = materialize(dealt.mapInArrow(trimmed(_tally(self.least)), _TOLD), "order")
        self.members = told.where("sig is not null").select("doc_id", "sig", "n")
        alone = told.where("alone is not null").select("slice", "place", "alone").repartition("slice").mapInArrow(trimmed(_summed), "slice long, place int, alone long")
        # a set with few shared shingles can reach the threshold with none; copies share all of theirs
        own = told.where("n > 0 and doc_id is not null").select("slice", "place", "doc_id", "sig", "n", "cells").join(alone, ["slice", "place"])
        linked = (self.num + self.den) * (F.col("n") - F.col("alone")) >= self.num * (F.col("n") + F.ceil(F.col("n") * self.num / self.den))
        self.nodes = materialize(own.where(linked).groupBy("sig").agg(F.first("n").alias("n"), F.min("doc_id").alias("rep"), F.count("*").alias("rows"), F.first("cells").alias("cells"), F.first("alone").alias("alone")), "sets")
        total = told.where("token = -1").agg(F.sum("df")).first()[0] or 0
        most = max(self.least, -(-total // LISTED))
        listed = told.where((F.col("token") >= 0) & (F.col("df") >= most)).select("token", "df").toArrow()
        tokens, df = listed.column(0).to_numpy().view(np.uint64), listed.column(1).to_numpy()
        by = np.argsort(tokens)
        self.listed = self.spark.sparkContext.broadcast((tokens[by].tobytes(), df[by].tobytes(), self.buckets))

    def candidates(self) -> DataFrame:
        """Pairs of each posting group's sets with its pivot, the set of most frequent content (ties by name)."""
        docs, named = self._named(self.nodes.select("rep"))
        schema = "token long, sig long, n int, rest int, share int"
        posts = docs.mapInArrow(trimmed(_postings(self.listed, named, self.k, self.num, self.den)), schema)
        # an overlap is at most what a set shares with any text
        posts = posts.join(self.nodes.select("sig", (F.col("n") - F.col("alone")).cast("int").alias("shared")), "sig")
        posts = materialize(posts.select("token", "sig", "n", F.least("rest", "shared").alias("rest"), "share"), "postings")
        first = F.min(F.struct((-F.col("share")).alias("share"), "sig", "n", "rest")).alias("first")
        groups = posts.groupBy("token").agg(first, F.min("sig").alias("lo"), F.max("sig").alias("hi"), F.count("*").alias("rows")).where("lo <> hi")
        self.groups = materialize(groups.select("token", "rows", F.col("first.sig").alias("pivot"), F.col("first.n").alias("pn"), F.col("first.rest").alias("pr")), "groups")
        self.live = materialize(salted_join(posts, self.groups.drop("rows"), "token", "sig", counts=self.groups).drop("share"), "live")
        enough = self._can_link("n", "rest", "pn", "pr")
        return self.live.where("sig <> pivot").where(enough).select(F.least("sig", "pivot").alias("a"), F.greatest("sig", "pivot").alias("b")).distinct()

    def _named(self, reps: DataFrame):
        """(documents, filter) that leave texts untouched which no later step needs.

        Up to ``BROADCAST_IDS`` ids go to a semi-join, so that no other text leaves the JVM; beyond, a bit filter of
        fixed size goes to the workers, whose false hits cost time only.
        """
        reps = reps.distinct()
        if reps.count() <= BROADCAST_IDS:
            return self.docs.join(F.broadcast(reps.withColumnRenamed("rep", "doc_id")), "doc_id", "left_semi").select("doc_id", "text"), None
        rows = reps.mapInArrow(trimmed(_filter_words), "at long, bits long").groupBy("at").agg(F.bit_or("bits").alias("bits")).toArrow()
        bits = np.zeros(1 << (FILTER_BITS - 6), np.int64)
        bits[rows.column(0).to_numpy()] = rows.column(1).to_numpy()
        return self.docs, self.spark.sparkContext.broadcast(bits.tobytes())

    def _can_link(self, n: str, rest: str, m: str, more: str):
        """Length and position bounds of two sets that share a prefix shingle."""
        return (self.den * F.least(n, m) >= self.num * F.greatest(n, m)) & ((self.num + self.den) * F.least(rest, more) >= self.num * (F.col(n) + F.col(m)))

    def closing(self, comps: DataFrame) -> DataFrame:
        """Pairs that may still link different components, each group in cells of bounded size.

        A group that holds a large share of all rows is cut into more cells than its size alone asks for, so that its
        pairs are dealt over all tasks.
        """
        mixed = self.live.select("token", "sig", "n", "rest").join(comps, "sig", "left").withColumn("comp", F.coalesce("comp", "sig"))
        mixed = materialize(mixed, "mixed")
        open_ = materialize(mixed.groupBy("token").agg(F.count("*").alias("rows"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi"), "open")
        total = open_.agg(F.sum("rows")).first()[0] or 1
        rows = F.col("rows")
        share = F.least(F.ceil(rows / CELL_LEAST), F.ceil(F.sqrt(rows * (8.0 * self.partitions / total))))
        cells = open_.select("token", F.greatest(F.ceil(rows / self.cell_rows), share).cast("int").alias("s"))
        dealt = salted_join(mixed, cells, "token", "sig", counts=open_).withColumn("side", F.pmod(F.xxhash64("sig"), F.col("s")).cast("int")).withColumn("t", F.explode(F.sequence(F.lit(0), F.col("s") - 1)))
        dealt = dealt.withColumn("cell", F.least("side", "t") * F.col("s") + F.greatest("side", "t")).select("token", "cell", "side", "sig", "n", "rest", "comp")
        return dealt.repartition("token", "cell").sortWithinPartitions("token", "cell", "n", "sig").mapInArrow(trimmed(_closing(self.num, self.den)), "a long, b long").distinct()

    def verified(self, pairs: DataFrame) -> DataFrame:
        """The links among candidate pairs (a, b, both, union). A set in very many pairs (a pivot) is salted."""
        a, b = (self.nodes.select(F.col("sig").alias(x), F.col("n").alias(f"n{x}"), F.col("rep").alias(f"r{x}"), F.col("cells").alias(f"c{x}")) for x in "ab")
        pairs = materialize(pairs, "candidates")
        if pairs.isEmpty():
            return self.spark.createDataFrame([], "a long, b long, both long, union long")
        per_b = pairs.groupBy("b").agg(F.count("*").alias("rows"))
        pairs = salted_join(salted_join(pairs, a, "a", "b"), b, "b", "a", counts=per_b).where(self.den * F.least("na", "nb") >= self.num * F.greatest("na", "nb"))
        pairs = pairs.select("a", "b", "na", "nb", "ra", "rb", "ca", "cb").mapInArrow(trimmed(_bounded(self.num, self.den)), "a long, b long, na long, nb long, ra long, rb long")
        pairs = materialize(pairs, "pairs")
        docs, named = self._named(pairs.select(F.explode(F.array("ra", "rb")).alias("rep")))
        segs = docs.mapInArrow(trimmed(_segments(self.listed, named, self.k)), "sig long, frag int, seg binary").groupBy("sig", "frag").agg(F.first("seg").alias("seg"))
        segs = materialize(segs, "segments")
        own = pairs.select("a", "b", F.explode(F.sequence(F.lit(0), F.lit(FRAGMENTS - 1))).alias("frag"))
        own = own.withColumns({"u": F.xxhash64("a", "frag"), "v": F.xxhash64("b", "frag")})
        own = materialize(own, "parts-of-pairs")
        left = salted_join(own, segs.select(F.xxhash64("sig", "frag").alias("u"), F.col("sig").alias("ua"), F.col("frag").alias("uf"), F.col("seg").alias("x")), "u", "b").where("ua = a and uf = frag")
        joined = salted_join(left, segs.select(F.xxhash64("sig", "frag").alias("v"), F.col("sig").alias("vb"), F.col("frag").alias("vf"), F.col("seg").alias("y")), "v", "a", counts=own.groupBy("v").agg(F.count("*").alias("rows"))).where("vb = b and vf = frag").select("a", "b", "x", "y")
        part = joined.mapInArrow(trimmed(_partial_overlaps), "a long, b long, part long")
        both = part.groupBy("a", "b").agg(F.sum("part").alias("both"))
        links = both.join(pairs.select("a", "b", "na", "nb"), ["a", "b"]).withColumn("union", F.col("na") + F.col("nb") - F.col("both"))
        return materialize(links.where(self.den * F.col("both") >= self.num * F.col("union")).select("a", "b", "both", "union"), "links")

    def run(self) -> DataFrame:
        """(doc_id, n_shingles, component_id, sig) for every row."""
        self.order()
        links = self.verified(self.candidates())
        comps = materialize(star_components(links, "a", "b").withColumnRenamed("vid", "sig"), "classes")
        more = self.verified(self.closing(comps))
        if not more.isEmpty():
            links = links.unionByName(more)
            comps = materialize(star_components(links, "a", "b").withColumnRenamed("vid", "sig"), "classes")
        self.links = links
        known = self.members.where("n > 0 and doc_id is not null")
        # first the least id of each component over its sets, then of each set over its rows: both may hold most of all rows
        sets = materialize(known.groupBy("sig").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows")), "names")
        named = comps.join(sets, "sig")
        least = materialize(named.groupBy("comp").agg(F.min("rep").alias("component_id"), F.count("*").alias("rows")), "least")
        grouped = salted_join(comps, least.select("comp", "component_id"), "comp", "sig", counts=least).select("sig", "component_id")
        ids = materialize(sets.join(grouped, "sig", "left").select("sig", F.coalesce("component_id", "rep").alias("component_id"), "rows"), "component-ids")
        linked = salted_join(known, ids.drop("rows"), "sig", "doc_id", counts=ids).select("doc_id", F.col("n").alias("n_shingles"), "component_id", "sig")
        lone = self.members.where("n = 0 or doc_id is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), "sig")
        return linked.unionByName(lone)


def near_duplicate_components(docs: DataFrame, **options) -> DataFrame:
    """One row per document: its set size and the smallest id that links reach from it."""
    return JaccardJoin(docs, **options).run().select("doc_id", "n_shingles", "component_id")
