"""Quality classifier: a sparse ensemble of rules over text statistics.

Small boosted trees propose rules (every path from the root to a node is a
conjunction of thresholds), an L1-penalised logistic fit over the rules keeps
few of them, and what is kept becomes one Spark column expression over the
statistics. Statistics are functions of the text alone.

Fitting uses at most ``MOST_ROWS`` labelled rows; scoring covers every row.
Defined results: null counts as empty, whose statistics are all zero and which
is scored like any other text; with no labelled rows, or one class only, the
score is the smoothed base rate; extra columns pass through; repeated rows are
scored one by one; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .labelled import training_rows
from .textkernel import SPACED, carried, slices, trimmed, utf8, word_hashes

#: Labelled rows that a fit may use.
MOST_ROWS = 20_000
STATS = ("log_bytes", "log_words", "word_bytes", "long_words", "distinct", "top_word", "repeat_next", "upper", "digit", "mark", "mark_run", "space", "newline", "line_words", "repeat_line", "bar", "beyond_ascii", "word_ends")

_U = np.uint64


def _table(*codes) -> np.ndarray:
    t = np.zeros(256, bool)
    for c in codes:
        t[c] = True
    return t


_UPPER, _DIGIT, _NEWLINE, _BAR, _SPACE, _BEYOND = _table(slice(65, 91)), _table(slice(48, 58)), _table(10), _table(124), _table(32, 9, 13), _table(slice(128, 256))
_MARK = ~(_table(slice(48, 58), slice(65, 91), slice(97, 123), slice(128, 256)) | ~SPACED)


def statistics(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """One row of ``STATS`` for each document."""
    n = len(offs) - 1
    size = np.diff(offs)

    def per(flags):
        return np.diff(np.searchsorted(np.flatnonzero(flags), offs)).astype(float)

    words, counts = word_hashes(data, offs, SPACED)
    mark = _MARK[data]
    inside = SPACED[data]
    first, last = np.zeros(len(data), bool), np.zeros(len(data), bool)  # of each document: words and runs end with it
    first[offs[:-1][size > 0]] = last[offs[1:][size > 0] - 1] = True
    after = (np.append(~inside[1:], True) | last) & inside if len(data) else inside  # last byte of a word
    newline = _NEWLINE[data]
    letters = np.maximum(size - per(~inside), 1)
    w = np.maximum(counts, 1)
    ends = np.cumsum(counts)
    same = np.concatenate([[0], np.cumsum(words[1:] == words[:-1]), [0]]) if len(words) else np.zeros(2)
    out = np.zeros((n, len(STATS)))
    distinct, top, again, long_ = np.zeros(n), np.zeros(n), np.zeros(n), np.zeros(n)
    begins = np.flatnonzero(inside & (np.concatenate([[True], ~inside[:-1]]) | first)) if len(data) else np.zeros(0, np.int64)
    finish = np.flatnonzero(after)
    lengths = finish[: len(begins)] - begins + 1 if len(begins) == len(finish) else np.zeros(0, np.int64)
    big = np.concatenate([[0], np.cumsum(lengths > 14)])
    at_word = np.searchsorted(begins, offs)
    for d in range(n):
        if c := int(counts[d]):
            b = int(ends[d]) - c
            own = np.sort(words[b : b + c])
            new = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1], [True]]))
            distinct[d], top[d] = (len(new) - 1) / c, np.diff(new).max() / c
            again[d] = (same[b + c - 1] - same[b]) / c
            if len(big) > 1:
                long_[d] = (big[at_word[d + 1]] - big[at_word[d]]) / c
    lines = per(newline) + (size > 0)
    raw = data.tobytes()
    repeat = np.zeros(n)
    for d in np.flatnonzero(lines > 1).tolist():
        own = raw[offs[d] : offs[d + 1]].split(b"\n")
        repeat[d] = 1 - len(set(own)) / len(own)
    values = {
        "log_bytes": np.log1p(size), "log_words": np.log1p(counts), "word_bytes": letters / w, "long_words": long_, "distinct": distinct, "top_word": top, "repeat_next": again,
        "upper": per(_UPPER[data]) / letters, "digit": per(_DIGIT[data]) / letters, "mark": per(mark) / letters, "mark_run": per(mark & np.append(mark[1:], False) & ~last if len(data) else mark) / letters, "space": per(_SPACE[data]) / np.maximum(size, 1),
        "newline": per(newline) / w, "line_words": counts / np.maximum(lines, 1), "repeat_line": repeat, "bar": per(_BAR[data]) / w, "beyond_ascii": per(_BEYOND[data]) / letters, "word_ends": per(after & mark) / w,
    }
    for i, s in enumerate(STATS):
        out[:, i] = values[s]
    return out


def _with_statistics(keep: list[str], text: str):
    def run(batches):
        for batch in batches:
            for part in slices(batch, text):
                x = statistics(*utf8(part.column(part.schema.get_field_index(text))))
                yield pa.RecordBatch.from_arrays([*[part.column(part.schema.get_field_index(c)) for c in keep], *[pa.array(x[:, i]) for i in range(len(STATS))]], names=[*keep, *[f"__s_{s}" for s in STATS]])

    return run


def with_statistics(df: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns and a column ``__s_<name>`` for each statistic."""
    base, own = carried(df, keep, text)
    return base.mapInArrow(trimmed(_with_statistics(keep, own)), T.StructType([T.StructField(c, base.schema[c].dataType) for c in keep] + [T.StructField(f"__s_{s}", T.DoubleType()) for s in STATS]))


Rule = tuple[tuple[int, bool, float], ...]  # (statistic, whether at most, threshold) of each condition


def _paths(cuts: list[np.ndarray], binned: np.ndarray, grad: np.ndarray, hess: np.ndarray, rows: np.ndarray, depth: int, path: Rule, least: int) -> list[tuple[Rule, np.ndarray, bool]]:
    """Every path below ``path`` of a regression tree on gradients: (path, its rows, whether it is a leaf)."""
    if depth == 0 or len(rows) < 2 * least:
        return []
    g0, h0 = grad[rows].sum(), hess[rows].sum()
    best, at = 1e-6, None
    for f, c in enumerate(cuts):
        if not len(c):
            continue
        b = binned[rows, f]
        g, h, m = (np.cumsum(np.bincount(b, weights, len(c) + 1))[:-1] for weights in (grad[rows], hess[rows], None))
        gain = g**2 / (h + 1) + (g0 - g) ** 2 / (h0 - h + 1) - g0**2 / (h0 + 1)
        gain[(m < least) | (len(rows) - m < least)] = 0
        if gain.max() > best:
            best, at = gain.max(), (f, int(gain.argmax()))
    if at is None:
        return []
    f, i = at
    low = binned[rows, f] <= i
    out = []
    for side, at_most in ((rows[low], True), (rows[~low], False)):
        own = (*path, (f, at_most, float(cuts[f][i])))
        below = _paths(cuts, binned, grad, hess, side, depth - 1, own, least)
        out += [(own, side, not below), *below]
    return out


def _holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    ok = np.ones(len(x), bool)
    for f, at_most, c in rule:
        ok &= x[:, f] <= c if at_most else x[:, f] > c
    return ok


def _lasso(a: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Accelerated proximal gradient for the L1-penalised logistic loss; the intercept is free."""
    n, m = a.shape
    step = 4.0 / (np.linalg.norm(a, 2) ** 2 / n + 1)
    w, b = np.zeros(m), float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    v, c, t = w, b, 1.0
    for _ in range(rounds):
        r = 1 / (1 + np.exp(-(a @ v + c))) - y
        w2 = v - step * (a.T @ r) / n
        w2 = np.sign(w2) * np.maximum(np.abs(w2) - step * penalty, 0)
        b2 = c - step * r.mean()
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = w2 + (t - 1) / t2 * (w2 - w), b2 + (t - 1) / t2 * (b2 - b)
        w, b, t = w2, b2, t2
    return w, b


@dataclass(frozen=True)
class RuleEnsemble:
    rules: tuple[tuple[Rule, float], ...]
    intercept: float

    def score(self) -> Column:
        """The probability as one expression over the ``__s_`` columns."""
        total = F.lit(self.intercept)
        for rule, weight in self.rules:
            ok = None
            for f, at_most, c in rule:
                one = F.col(f"__s_{STATS[f]}") <= c if at_most else F.col(f"__s_{STATS[f]}") > c
                ok = one if ok is None else ok & one
            total = total + F.when(ok, F.lit(weight)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def describe(self) -> list[str]:
        return [f"{w:+.3f} if " + " and ".join(f"{STATS[f]} {'<=' if le else '>'} {c:.4g}" for f, le, c in r) for r, w in self.rules]


def fit_rules(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 3, bins: int = 32, penalty: float = 1e-3, rate: float = 0.3, seed: int = 5) -> RuleEnsemble:
    """Boost ``trees`` trees on subsamples, pool their paths and keep those that the lasso weighs."""
    y = y.astype(float)
    n = len(y)
    base = (y.sum() + 0.5) / (n + 1)
    start = float(np.log(base / (1 - base)))
    if n < 20 or y.min() == y.max():
        return RuleEnsemble((), start)
    rng = np.random.default_rng(seed)
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
    binned = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], 1)
    margin, pool = np.full(n, start), {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        rows = np.sort(rng.choice(n, max(20, n // 2), replace=False))
        step = np.zeros(n)
        for r, side, leaf in _paths(cuts, binned, y - p, p * (1 - p), rows, depth, (), max(5, n // 500)):
            pool.setdefault(tuple(sorted(r)), None)
            if leaf:
                ok = _holds(r, x)
                step[ok] = (y - p)[side].sum() / ((p * (1 - p))[side].sum() + 1.0)
        margin += rate * step
    rules, seen, cols = [], set(), []
    for r in pool:
        own = _holds(r, x)
        if own.tobytes() not in seen and own.any() and not own.all():
            seen.add(own.tobytes())
            rules.append(r)
            cols.append(own)
    if not rules:
        return RuleEnsemble((), start)
    a = np.stack(cols, 1).astype(float)
    mean, spread = a.mean(0), np.maximum(a.std(0), 0.05)
    w, b = _lasso((a - mean) / spread, y, penalty)
    w = w / spread
    kept = [(r, float(v)) for r, v in zip(rules, w, strict=True) if abs(v) > 1e-4]
    return RuleEnsemble(tuple(kept), float(b - (w * mean).sum()))


def fit_quality(docs: DataFrame, labels: DataFrame, label: str = "quality", modulus: int = 3, remainder: int = 1, most: int = MOST_ROWS) -> RuleEnsemble:
    rows = with_statistics(training_rows(docs, labels, label, modulus, remainder, most), ["id", "copy", "y"]).toPandas().sort_values(["id", "copy"], kind="stable")
    return fit_rules(rows[[f"__s_{s}" for s in STATS]].to_numpy(), rows["y"].to_numpy())


def score_quality(docs: DataFrame, model: RuleEnsemble, keep: list[str], text: str = "text", words: bool = False) -> DataFrame:
    """``keep`` columns and ``quality_score``, with ``words`` also ``n_words``; kept columns of these names are replaced."""
    keep = [c for c in keep if c.lower() not in ["quality_score"] + ["n_words"] * words]
    more = [F.round(F.expm1("__s_log_words")).cast("long").alias("n_words")] * words
    return with_statistics(docs, keep, text).select(*keep, model.score().alias("quality_score"), *more)
