"""Quality classifier: a generalised additive model with pairwise interactions.

Each feature is cut into quantile bins. Boosting cycles over the features; each step fits a tree of
depth two to the log-loss gradient on that feature's bins and adds it, shrunk, to the feature's
lookup table. Then the pairs of features that explain most of what is left get two-way tables in
the same way. Scoring adds table entries: one vectorised lookup a feature and a pair.

Defined results: a null text counts as empty, whose features are all 0. Without labels of both
kinds the score is the share of label 1 (0 if none). Repeated rows are scored each; rows with the
same key share a label in fitting, the largest. Extra columns are dropped.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.llm import words as W
from copartite.llm.labelled import fold_of, labelled_rows

FEATURES = (
    "log_bytes", "log_words", "mean_word", "long_words", "distinct_words", "top_word", "runs", "repeated_pairs", "repeated_fives",
    "log_lines", "line_length", "repeated_lines", "upper", "digits", "symbols", "marks", "exclamations", "bars", "stops", "commas", "non_ascii", "capital_starts", "symbol_ends",
)


def _class(chars: str) -> np.ndarray:
    table = np.zeros(256, np.int32)
    table[list(chars.encode())] = 1
    return table


CLASSES = {
    "upper": _class("ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    "digits": _class("0123456789"),
    "symbols": _class("#*$%&<>@~^_=+/\\"),
    "marks": _class("\"'()[]{}:;-"),
    "exclamations": _class("!?"),
    "bars": _class("|"),
    "stops": _class("."),
    "commas": _class(","),
}


def _repeats(keys: np.ndarray, doc: np.ndarray, n_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of each document, and the largest count of one key."""
    order = np.lexsort((keys, doc))
    k, d = keys[order], doc[order]
    new = np.ones(len(k), bool)
    new[1:] = (k[1:] != k[:-1]) | (d[1:] != d[:-1])
    distinct = np.bincount(d[new], minlength=n_docs)
    at = np.flatnonzero(new)
    top = np.zeros(n_docs, np.int64)
    np.maximum.at(top, d[at], np.diff(np.append(at, len(k))))
    return distinct, top


def features(column) -> np.ndarray:
    """One row of FEATURES a text; linear time, bounded by the batch."""
    w = W.Words(column)
    n = len(w.counts)
    size, words = np.diff(w.offsets).astype(float), w.counts.astype(float)
    some = np.maximum(words, 1)
    out = dict.fromkeys(FEATURES, np.zeros(n))
    out["log_bytes"], out["log_words"] = np.log1p(size), np.log1p(words)
    length = (w.ends - w.starts).astype(float)
    doc = w.doc
    out["mean_word"] = np.bincount(doc, length, n) / some
    out["long_words"] = np.bincount(doc, length > 20, n) / some
    distinct, top = _repeats(w.hash, doc, n)
    out["distinct_words"], out["top_word"] = distinct / some, top / some
    same = np.zeros(len(w), bool)
    same[1:] = (w.hash[1:] == w.hash[:-1]) & (doc[1:] == doc[:-1])
    out["runs"] = np.bincount(doc, same, n) / some
    for name, k in (("repeated_pairs", 2), ("repeated_fives", 5)):
        g = W.grams(w.hash, k)
        inside = w.room()[: len(g)] >= k
        d = doc[: len(g)][inside]
        got = np.bincount(d, minlength=n)
        out[name] = 1 - _repeats(g[inside], d, n)[0] / np.maximum(got, 1) * (got > 0) - (got == 0)
    lines = W.Words(column, np.arange(256) != 10)
    count = np.maximum(lines.counts, 1)
    out["log_lines"], out["line_length"] = np.log1p(lines.counts), np.log1p(size / count)
    out["repeated_lines"] = (lines.counts - _repeats(lines.hash, lines.doc, n)[0]) / count
    for name, table in CLASSES.items():
        sums = np.concatenate(([0], np.cumsum(table[w.data])))
        out[name] = np.diff(sums[w.offsets]) / np.maximum(size, 1)
    high = np.concatenate(([0], np.cumsum(w.data >= 0xC0)))
    out["non_ascii"] = np.diff(high[w.offsets]) / np.maximum(size, 1)
    if len(w):
        out["capital_starts"] = np.bincount(doc, CLASSES["upper"][w.data[w.starts]], n) / some
        out["symbol_ends"] = np.bincount(doc, CLASSES["symbols"][w.data[w.ends - 1]], n) / some
    return np.stack([out[f] for f in FEATURES], 1)


def _leaves(g: np.ndarray, h: np.ndarray, depth: int, ridge: float, least: float) -> np.ndarray:
    """Values by bin of the best tree on one ordered feature; g, h: gradients and weights by bin."""
    out = np.zeros(len(g))

    def split(a: int, b: int, depth: int):
        G, H = g[a:b].sum(), h[a:b].sum()
        if depth and b - a > 1:
            gl, hl = np.cumsum(g[a : b - 1]), np.cumsum(h[a : b - 1])
            gain = gl**2 / (hl + ridge) + (G - gl) ** 2 / (H - hl + ridge) - G**2 / (H + ridge)
            gain[(hl < least) | (H - hl < least)] = -1
            best = int(np.argmax(gain))
            if gain[best] > 1e-6:
                split(a, a + best + 1, depth - 1)
                split(a + best + 1, b, depth - 1)
                return
        out[a:b] = -G / (H + ridge)

    split(0, len(g), depth)
    return out


def _pair_leaves(g: np.ndarray, h: np.ndarray, ridge: float, least: float) -> np.ndarray:
    """Values by cell of the best tree of depth two: a cut of one feature, then one of the other on
    either side. All first cuts are tried, as an interaction need not show in either alone."""
    best, out = -1.0, np.full(g.shape, -g.sum() / (h.sum() + ridge))
    for turned in (False, True):
        a, b = (g.T, h.T) if turned else (g, h)
        for cut in range(1, len(a)):
            halves = [(slice(0, cut), a[:cut].sum(0), b[:cut].sum(0)), (slice(cut, None), a[cut:].sum(0), b[cut:].sum(0))]
            values = [_leaves(x, y, 1, ridge, least) for _, x, y in halves]
            gain = sum(float(-(v * x).sum()) for v, (_, x, _) in zip(values, halves, strict=True))
            if gain > best + 1e-12:
                best, table = gain, np.zeros(a.shape)
                for v, (rows, _, _) in zip(values, halves, strict=True):
                    table[rows] = v
                out = table.T if turned else table
    return out


class AdditiveModel:
    """Bin edges and lookup tables; small whatever the data."""

    def __init__(self, base: float, edges: list[np.ndarray], tables: list[np.ndarray], coarse: list[np.ndarray], pairs: dict[tuple[int, int], np.ndarray]):
        self.base, self.edges, self.tables, self.coarse, self.pairs = base, edges, tables, coarse, pairs

    def logit(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        for f, (edges, table) in enumerate(zip(self.edges, self.tables, strict=True)):
            total += table[np.searchsorted(edges, x[:, f], "right")]
        bins = {f: np.searchsorted(self.coarse[f], x[:, f], "right") for f in {f for p in self.pairs for f in p}}
        for (a, b), table in self.pairs.items():
            total += table[bins[a], bins[b]]
        return total

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logit(x), -40, 40)))


def _edges(x: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(x, np.linspace(0, 1, bins + 1)[1:-1]))


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 150, rate: float = 0.1, bins: int = 64, coarse_bins: int = 8, n_pairs: int = 8, pair_rounds: int = 60, ridge: float = 1.0, least: float = 2.0) -> AdditiveModel:
    share = float(np.clip(y.mean(), 1e-6, 1 - 1e-6)) if len(y) else 1e-6
    base = float(np.log(share / (1 - share)))
    n_features = x.shape[1]
    if len(y) == 0 or y.min() == y.max():
        return AdditiveModel(base, [np.zeros(0)] * n_features, [np.zeros(1)] * n_features, [np.zeros(0)] * n_features, {})
    edges = [_edges(x[:, f], bins) for f in range(n_features)]
    coarse = [_edges(x[:, f], coarse_bins) for f in range(n_features)]
    at = [np.searchsorted(edges[f], x[:, f], "right") for f in range(n_features)]
    wide = [np.searchsorted(coarse[f], x[:, f], "right") for f in range(n_features)]
    tables = [np.zeros(len(e) + 1) for e in edges]
    total = np.full(len(y), base)
    for _ in range(rounds):
        for f in range(n_features):
            p = 1 / (1 + np.exp(-total))
            step = rate * _leaves(np.bincount(at[f], p - y, len(tables[f])), np.bincount(at[f], p * (1 - p), len(tables[f])), 2, ridge, least)
            tables[f] += step
            total += step[at[f]]
    p = 1 / (1 + np.exp(-total))
    gains = []
    for a in range(n_features):
        for b in range(a + 1, n_features):
            cell = wide[a] * coarse_bins + wide[b]
            g, h = np.bincount(cell, p - y), np.bincount(cell, p * (1 - p))
            gains.append((float((g**2 / (h + ridge)).sum()), a, b))
    pairs = {(a, b): np.zeros((len(coarse[a]) + 1, len(coarse[b]) + 1)) for _, a, b in sorted(gains, key=lambda v: (-v[0], v[1:]))[:n_pairs]}
    for _ in range(pair_rounds):
        for (a, b), table in pairs.items():
            p = 1 / (1 + np.exp(-total))
            cell = wide[a] * table.shape[1] + wide[b]
            g = np.bincount(cell, p - y, table.size).reshape(table.shape)
            h = np.bincount(cell, p * (1 - p), table.size).reshape(table.shape)
            cols = _pair_leaves(g, h, ridge, least)
            table += rate * cols
            total += rate * cols[wide[a], wide[b]]
    return AdditiveModel(base, edges, tables, coarse, pairs)


def measure(docs: DataFrame, *keep: str, text: str = "text") -> DataFrame:
    """The kept columns and x, the features."""

    def run(batches):
        for batch in batches:
            last = batch.column(batch.num_columns - 1)
            for i, j in W.slices(last):
                x = features(last.slice(i, j - i))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * len(FEATURES), pa.int32()), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([*batch.slice(i, j - i).columns[:-1], lists], [*keep, "x"])
        W.tidy()

    own = docs.select(*keep, F.col(text).alias("_text"))
    return own.mapInArrow(run, "".join(f"`{c}` {t}, " for c, t in own.dtypes[:-1]) + "x array<double>")


def score(docs: DataFrame, model: AdditiveModel, *keep: str, text: str = "text") -> DataFrame:
    """The kept columns and score."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            last = batch.column(batch.num_columns - 1)
            for i, j in W.slices(last):
                made = shipped.value.score(features(last.slice(i, j - i)))
                yield pa.RecordBatch.from_arrays([*batch.slice(i, j - i).columns[:-1], pa.array(made)], [*keep, "score"])
        W.tidy()

    own = docs.select(*keep, F.col(text).alias("_text"))
    return own.mapInArrow(run, "".join(f"`{c}` {t}, " for c, t in own.dtypes[:-1]) + "score double")


def fit_on_labels(docs: DataFrame, labels: DataFrame, max_rows: int = 20_000) -> AdditiveModel:
    """Fit to about max_rows labelled rows (documented bound) outside the held-out fold."""
    rows = measure(labelled_rows(docs, labels, "quality", fold_of("doc_id", 5) != 0, max_rows), "y").collect()
    x = np.array([r["x"] for r in rows]).reshape(-1, len(FEATURES))
    y = np.array([float(r["y"]) for r in rows])
    order = np.lexsort((*x.T, y))  # the same model however rows arrive
    return fit(x[order], y[order])


def op9_quality(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit_on_labels(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    found = score(docs, model, "doc_id")
    return found.select("doc_id", (fold_of("doc_id", 5) == 0).alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).alias("predicted"))
