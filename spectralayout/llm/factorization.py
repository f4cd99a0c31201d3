"""Toxicity by a factorization machine over hashed terms.

A text's features are its distinct words, hashed into ``2**BITS`` places. The
model is linear weights plus pairwise interactions through latent factors, so
that two terms together can count for more than their sum. Fitted on the driver
from at most ``MOST_ROWS`` labelled rows by AdaGrad with L2 shrinkage. A place
has a weight and factors if it is in at least ``LEAST_DOCS`` of those rows and
tells more than chance, alone or together with another: all pairs of the
``PAIR_TERMS`` most frequent places are tested against what an additive model
expects of them, so that terms which tell nothing alone are learnt too.

Defined results: null and wordless texts have no terms and get the intercept's
score; without labelled rows, or with one class, the score is the smoothed base
rate; repeated rows are scored one by one; extra columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .labelled import training_rows
from .textkernel import ALNUM, bounded_batches, carried, slices, utf8, word_hashes

BITS = 18
FACTORS = 4
MOST_ROWS = 20_000
LEAST_DOCS = 4
#: Most frequent places of the labelled rows whose pairs are tested, all against all.
PAIR_TERMS = 2048


def terms(data: np.ndarray, offs: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(place, document) of each distinct hashed term of each document, by document."""
    words, counts = word_hashes(data, offs, ALNUM)
    doc = np.repeat(np.arange(len(counts)), counts)
    both = np.unique((doc.astype(np.int64) << bits) | (words >> np.uint64(64 - bits)).astype(np.int64))
    return both & ((1 << bits) - 1), both >> bits


@dataclass(frozen=True)
class FactorizationMachine:
    bias: float
    known: np.ndarray  # places with weights, sorted
    linear: np.ndarray
    factors: np.ndarray  # a row for each known place

    def margin(self, place: np.ndarray, doc: np.ndarray, docs: int) -> np.ndarray:
        """Margins from (known index, document) pairs; the interaction term is half of (sum squared minus sum of squares)."""
        out = np.full(docs, self.bias)
        if not len(place):
            return out
        out += np.bincount(doc, self.linear[place], docs)
        for f in range(self.factors.shape[1]):
            v = self.factors[place, f]
            out += 0.5 * (np.bincount(doc, v, docs) ** 2 - np.bincount(doc, v * v, docs))
        return out

    def place(self, places: np.ndarray, doc: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
        index = np.full(1 << bits, -1, np.int32)
        index[self.known] = np.arange(len(self.known), dtype=np.int32)
        at = index[places]
        return at[at >= 0], doc[at >= 0]


def _informative(place: np.ndarray, doc: np.ndarray, y: np.ndarray, bits: int) -> np.ndarray:
    """Places whose share of positive documents differs from the base rate by more than chance among all places would:
    twice the log-likelihood ratio against the base exceeds twice the log of the number of places tested."""
    seen, hit = np.bincount(place, minlength=1 << bits).astype(float), np.bincount(place, y[doc], 1 << bits)
    tested = np.flatnonzero(seen >= LEAST_DOCS)
    n, a, p = seen[tested], hit[tested], y.mean()
    with np.errstate(divide="ignore", invalid="ignore"):
        ratio = np.where(a > 0, a * np.log(a / (n * p)), 0) + np.where(n > a, (n - a) * np.log((n - a) / (n * (1 - p))), 0)
    return tested[ratio > np.log(max(len(tested), 2))]


def _interacting(place: np.ndarray, doc: np.ndarray, y: np.ndarray, p: np.ndarray, bits: int, most: int = PAIR_TERMS) -> np.ndarray:
    """Places of which some pair goes beyond the additive model ``p``, among the ``most`` most frequent places.

    A pair's documents have y - p summing to 0 but for chance when its two terms only add up; a pair counts from the
    size that chance would reach once among all pairs. Neither term needs a rate of its own that differs from the base.
    """
    seen = np.bincount(place, minlength=1 << bits)
    often = np.lexsort((np.arange(len(seen)), -seen))[:most]
    often = np.sort(often[seen[often] >= LEAST_DOCS])
    if len(often) < 2:
        return often[:0]
    at = np.full(1 << bits, -1, np.int64)
    at[often] = np.arange(len(often))
    own = at[place] >= 0
    column, row = at[place[own]], doc[own]
    gap, spread = (np.zeros((len(often), len(often)), np.float32) for _ in range(2))
    r, v = (y - p).astype(np.float32), (p * (1 - p)).astype(np.float32)
    for lo in range(0, len(y), 2048):
        cut = slice(*np.searchsorted(row, [lo, lo + 2048]))
        x = np.zeros((min(2048, len(y) - lo), len(often)), np.float32)
        x[row[cut] - lo, column[cut]] = 1
        gap += x.T @ (x * r[lo : lo + len(x), None])
        spread += x.T @ (x * v[lo : lo + len(x), None])
    beyond = gap**2 > 2 * np.log(len(often) ** 2 / 2 + 2) * (spread + 1)
    np.fill_diagonal(beyond, False)
    return often[beyond.any(1)]


def fit(place: np.ndarray, doc: np.ndarray, y: np.ndarray, factors: int = FACTORS, epochs: int = 40, batch: int = 256, rate: float = 0.2, shrink: float = 1e-4, seed: int = 3, bits: int = BITS) -> FactorizationMachine:
    """The machine over (place, document) pairs sorted by document: an additive fit first, then factors for the places that tell alone or in pairs."""
    n = len(y)
    base = (y.sum() + 0.5) / (n + 1)
    start = float(np.log(base / (1 - base)))
    if n < 10 or y.min() == y.max():
        return FactorizationMachine(start, np.zeros(0, np.int64), np.zeros(0), np.zeros((0, factors)))
    alone = _informative(place, doc, y, bits)
    additive = _descend(alone, place, doc, y, start, 0, epochs, batch, rate, shrink, seed, bits)
    p = 1 / (1 + np.exp(-np.clip(additive.margin(*additive.place(place, doc, bits), n), -30, 30)))
    known = np.union1d(alone, _interacting(place, doc, y, p, bits))
    return _descend(known, place, doc, y, start, factors, epochs, batch, rate, shrink, seed, bits)


def _descend(known: np.ndarray, place: np.ndarray, doc: np.ndarray, y: np.ndarray, start: float, factors: int, epochs: int, batch: int, rate: float, shrink: float, seed: int, bits: int) -> FactorizationMachine:
    """AdaGrad over mini-batches; ``factors`` 0 gives the additive model."""
    n = len(y)
    base = 1 / (1 + np.exp(-start))
    if not len(known):
        return FactorizationMachine(start, known, np.zeros(0), np.zeros((0, factors)))
    place, doc = FactorizationMachine(start, known, np.zeros(len(known)), np.zeros((len(known), factors))).place(place, doc, bits)
    rng = np.random.default_rng(seed)
    w, v = np.zeros(len(known)), rng.normal(0, 0.1, (len(known), factors))
    b, gb, gw, gv = start, 1e-6, np.full(len(known), 1e-6), np.full((len(known), factors), 1e-6)
    edge = np.searchsorted(doc, np.arange(n + 1))
    weight = np.where(y > 0, 0.5 / base, 0.5 / (1 - base)) ** 0.5
    for _ in range(epochs):
        order = rng.permutation(n)
        for at in range(0, n, batch):
            rows = order[at : at + batch]
            size = edge[rows + 1] - edge[rows]
            flat = np.repeat(edge[rows] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
            p, d = place[flat], np.repeat(np.arange(len(rows)), size)
            margin = b + np.bincount(d, w[p], len(rows))
            if factors:
                vp = v[p]
                sums = np.stack([np.bincount(d, vp[:, f], len(rows)) for f in range(factors)], 1)
                margin += 0.5 * ((sums**2).sum(1) - np.bincount(d, (vp * vp).sum(1), len(rows)))
            r = (1 / (1 + np.exp(-np.clip(margin, -30, 30))) - y[rows]) * weight[rows]
            own, inverse = np.unique(p, return_inverse=True)
            g = np.bincount(inverse, r[d], len(own)) / len(rows) + shrink * w[own]
            gw[own] += g * g
            w[own] -= rate * g / np.sqrt(gw[own])
            if factors:
                pull = r[d][:, None] * (sums[d] - vp)
                g = np.stack([np.bincount(inverse, pull[:, f], len(own)) for f in range(factors)], 1) / len(rows) + shrink * v[own]
                gv[own] += g * g
                v[own] -= 0.3 * rate * g / np.sqrt(gv[own] + 1e-8)
            g = r.mean()
            gb += g * g
            b -= rate * g / np.sqrt(gb)
    return FactorizationMachine(float(b), known, w, v)


def _score(model_bc, keep: list[str], text: str):
    def run(batches):
        model = FactorizationMachine(**model_bc.value)
        index = np.full(1 << BITS, -1, np.int64)
        index[model.known] = np.arange(len(model.known))
        for batch in batches:
            for part in slices(batch, text):
                words, counts = word_hashes(*utf8(part.column(part.schema.get_field_index(text))), ALNUM)
                at = index[(words >> np.uint64(64 - BITS)).astype(np.int64)]
                there = np.flatnonzero(at >= 0)
                doc = np.searchsorted(np.cumsum(counts), there, side="right")
                both = np.unique((doc.astype(np.int64) << BITS) | at[there])
                m = model.margin(both & ((1 << BITS) - 1), both >> BITS, part.num_rows)
                yield pa.RecordBatch.from_arrays([*[part.column(part.schema.get_field_index(c)) for c in keep], pa.array(1 / (1 + np.exp(-np.clip(m, -700, 700))))], names=[*keep, "toxic_score"])

    return run


def fit_toxicity(docs: DataFrame, labels: DataFrame, label: str = "toxic", modulus: int = 5, remainder: int = 0, most: int = MOST_ROWS) -> FactorizationMachine:
    def featured(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                place, doc = terms(*utf8(part.column(part.schema.get_field_index("text"))))
                edge = np.searchsorted(doc, np.arange(part.num_rows + 1))
                yield pa.RecordBatch.from_arrays([*[part.column(part.schema.get_field_index(c)) for c in ("id", "copy", "y")], pa.ListArray.from_arrays(pa.array(edge.astype(np.int32)), pa.array(place.astype(np.int32)))], names=["id", "copy", "y", "places"])

    bounded_batches(docs.sparkSession)
    rows = training_rows(docs, labels, label, modulus, remainder, most).mapInArrow(featured, "id long, copy long, y int, places array<int>").toArrow().combine_chunks().sort_by([("id", "ascending"), ("copy", "ascending")])
    if not rows.num_rows:
        return fit(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
    places = rows.column("places").combine_chunks()
    size = np.diff(places.offsets.to_numpy())
    return fit(places.flatten().to_numpy().astype(np.int64), np.repeat(np.arange(rows.num_rows), size), rows.column("y").to_numpy().astype(float))


def score_toxicity(docs: DataFrame, model: FactorizationMachine, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns and ``toxic_score``; a kept column of that name is replaced."""
    keep = [c for c in keep if c.lower() != "toxic_score"]
    base, own_text = carried(docs, keep, text)
    bc = docs.sparkSession.sparkContext.broadcast(vars(model))  # plain values: a broadcast names its classes, and workers need not have the package
    return base.mapInArrow(_score(bc, keep, own_text), T.StructType([T.StructField(c, base.schema[c].dataType) for c in keep] + [T.StructField("toxic_score", T.DoubleType())]))
