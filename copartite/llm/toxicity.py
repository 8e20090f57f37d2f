"""Toxicity by a weighted lexicon, matched with an Aho-Corasick automaton.

Texts are folded first: lower case, look-alike letters of other scripts to Latin, digits and signs
that stand for letters to those letters, punctuation and white space to one space. The lexicon
holds word beginnings and whole words, weighted by the log of how much likelier they are in toxic
text; a word scores its longest match. Matches inside exception phrases (pairs of words that occur
in clean text nearly only) score nothing. The sum and its share of the text's length go through a
logistic curve fitted to the same labelled rows.

Defined results: a null or empty text has no words and the score of a text without matches.
Without labels of both kinds the lexicon is empty and the score is the share of label 1 (0 if none).
Repeated rows are scored each; rows with the same key share a label in fitting, the largest. Of
copies among the labelled rows one is learned from. Of equal scores or evidence, patterns rank by
their letters. Extra columns are dropped.
"""

from __future__ import annotations

import math
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.llm import words as W
from copartite.llm.labelled import fold_of, labelled_rows
from copartite.storage import materialise, release

PREFIXES = range(3, 9)
#: Letters of a whole-word pattern; longer words match by their beginnings.
LONGEST = 40
#: Copies among the labelled rows agree in all least pair fingerprints of one of so many bands.
BANDS, ROWS = 3, 4
#: Patterns that a task counts before it passes them on.
HELD = 200_000

# Letters of other scripts that look like Latin ones, and signs that stand for letters.
HOMOGLYPHS = {
    "а": "a", "в": "b", "е": "e", "ѕ": "s", "і": "i", "ј": "j", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p", "с": "c", "т": "t", "у": "y", "х": "x", "ԁ": "d", "ɡ": "g", "ӏ": "l",
    "α": "a", "β": "b", "ε": "e", "η": "n", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "γ": "y",
}
DIGITS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s"}
BREAKS = " \t\n\r\v\f.,;:!?\"'()[]{}<>|/\\*#%&+=~^`_-"


def _folding() -> dict[int, str]:
    table = {}
    for c, x in (HOMOGLYPHS | DIGITS).items():
        table[ord(c)] = table[ord(c.upper())] = x
    for c in range(ord("A"), ord("Z") + 1):
        table[c] = chr(c + 32)
    for c in range(0x21, 0x7F):  # full-width forms
        table[c + 0xFEE0] = table.get(c, chr(c)).lower()
    return table | {ord(c): " " for c in BREAKS}


FOLDING = _folding()


def fold(text: str | None) -> str:
    """The folded text: its words with one space between them and at both ends."""
    return f" {' '.join((text or '').lower().translate(FOLDING).split())} "


class Lexicon:
    """Weights of patterns (' beginning' or ' word ') and exception phrases (' word word ')."""

    def __init__(self, weights: dict[str, float], exceptions: set[str], curve: tuple[float, ...]):
        self.weights, self.exceptions, self.curve = weights, exceptions, curve
        self._automaton = None

    def __getstate__(self):
        return self.weights, self.exceptions, self.curve

    def __setstate__(self, state):
        self.__init__(*state)

    @property
    def automaton(self):
        if self._automaton is None:
            import ahocorasick

            self._automaton = ahocorasick.Automaton()
            for p, w in self.weights.items():
                self._automaton.add_word(p, (len(p), float(w)))  # a float; exceptions have the int place of their second word
            for p in self.exceptions:
                self._automaton.add_word(p, (len(p), p.index(" ", 1)))
            self._automaton.make_automaton()
        return self._automaton

    def matches(self, folded: str) -> dict[int, float]:
        """Weight of the longest match at each word's start, outside exceptions."""
        found: dict[int, tuple[int, float]] = {}
        excused: set[int] = set()
        if self.weights:
            for end, (n, w) in self.automaton.iter(folded):
                s = end - n + 1
                if type(w) is int:
                    excused.update((s, s + w))
                elif n > found.get(s, (0, 0))[0]:
                    found[s] = (n, w)
        return {s: w for s, (_, w) in sorted(found.items()) if s not in excused}

    def measure(self, text: str | None) -> tuple[int, float, int]:
        """Matches, their weight, words."""
        folded = fold(text)
        found = self.matches(folded)
        return len(found), sum(found.values()), len((text or "").split())

    def score(self, hits, weight, words) -> np.ndarray:
        x = _features(hits, weight, words)
        return 1 / (1 + np.exp(-np.clip(x @ np.array(self.curve), -40, 40)))


def _features(hits, weight, words) -> np.ndarray:
    hits, weight, words = (np.asarray(v, float) for v in (hits, weight, words))
    return np.stack([np.ones_like(hits), np.minimum(hits, 1), np.log1p(weight), np.sqrt(weight / np.maximum(words, 20) * 100)], 1)


def _patterns(words: set[str]) -> set[str]:
    out = set()
    for w in words:
        if 2 <= len(w) <= LONGEST:
            out.add(f" {w} ")
        out.update(f" {w[:n]}" for n in PREFIXES if n <= len(w))
    return out


def _count_patterns(batches):
    """(pattern, tokens and texts with it, toxic and clean), flushed whenever many are held."""
    tokens, docs = (Counter(), Counter()), (Counter(), Counter())

    def flush():
        for y in (1, 0):
            by_pattern: Counter = Counter()
            for w, n in tokens[y].items():
                for p in _patterns({w}):
                    by_pattern[p] += n
            seen = list(docs[y])
            for i in range(0, len(seen), 20_000):
                part = seen[i : i + 20_000]
                zero = pa.array(np.zeros(len(part), np.int64))
                own = [pa.array([c[p] for p in part], pa.int64()) for c in (by_pattern, docs[y])]
                yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), *(own if y else [zero, zero]), *([zero, zero] if y else own)], ["p", "t1", "d1", "t0", "d0"])
            tokens[y].clear()
            docs[y].clear()

    for batch in batches:
        for i in range(0, batch.num_rows, 200):
            part = batch.slice(i, 200)
            for text, y in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                words = fold(text).split()
                tokens[y].update(words)
                docs[y].update(_patterns(set(words)))
            if len(docs[0]) + len(docs[1]) > HELD:
                yield from flush()
    yield from flush()
    W.tidy()


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.1) -> np.ndarray:
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[0] = 1e-3
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty), x.T @ (p - y) + penalty * w)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def _sketch(batches):
    """y, own and, of the text, BANDS keys, each made of ROWS least fingerprints of pairs of words."""
    for batch in batches:
        for i, j in W.slices(batch.column(2)):
            part = batch.slice(i, j - i)
            w = W.Words(part.column(2), lower=True)
            nxt = np.append(w.hash[1:], np.uint64(0))[: len(w)]
            nxt[w.room() == 1] = 0  # a text's last word stands alone
            pair = W.mix(w.hash * np.uint64(0x9FB21C651E98DF25) + nxt)
            at = np.minimum(w.first[:-1], len(w))
            keys = np.empty((j - i, BANDS), np.uint64)
            for band in range(BANDS):
                key = np.full(j - i, np.uint64(band + 1))
                for row in range(ROWS):
                    h = np.append(W.mix(pair ^ np.uint64(band * ROWS + row + 1)), np.uint64(2**64 - 1))
                    key = W.mix(key * np.uint64(0xD1B54A32D192ED03) + np.where(w.counts > 0, np.minimum.reduceat(h, at), np.uint64(0)))
                keys[:, band] = key
            lists = pa.ListArray.from_arrays(pa.array(np.arange(j - i + 1) * BANDS, pa.int32()), pa.array(keys.view(np.int64).ravel()))
            yield pa.RecordBatch.from_arrays([*part.columns[:2], lists], ["y", "own", "bands"])
        W.tidy()


def one_of_each(rows: DataFrame) -> DataFrame:
    """text, y of rows (key, text, y) without those that are a copy of one with the same label and a smaller hash.

    Copies agree in a whole band of least fingerprints: a pair of texts of similarity s in their
    pairs of words does so with probability 1 - (1 - s**ROWS)**BANDS, 0.96 at 0.9 and 0.002 at 0.15.
    The least row of a group always stays, of equal texts that of the least key, so the result is
    the same however rows are dealt. Texts move last, by key; what is broadcast is bounded by the
    number of labelled rows."""
    n, hashed = rows.count(), rows.withColumn("own", F.xxhash64("text"))
    marked, path = materialise(hashed.select("y", "own", "text").mapInArrow(_sketch, "y int, own long, bands array<bigint>"), "marked", rows=n)
    each = marked.select("own", "y", F.explode("bands").alias("band"))
    least = each.groupBy("band", "y").agg(F.min("own").alias("least"))
    copies = each.join(F.broadcast(least), ["band", "y"]).where("own > least").select("own", "y").distinct()
    first = hashed.groupBy("own", "y").agg(F.min("key").alias("key")).join(F.broadcast(copies), ["own", "y"], "left_anti")
    first, first_path = materialise(first, "first", rows=n)
    kept = hashed.join(F.broadcast(first.select("key", "own", "y")), ["key", "own", "y"], "left_semi").dropDuplicates(["key", "own", "y"]).select("text", "y")
    kept, _ = materialise(kept, "labelled", rows=n)
    release(rows.sparkSession, path, first_path)
    return kept


def fit(rows: DataFrame, size: int = 3000, least_docs: int = 3, least_weight: float = 1.5, least_evidence: float = 20.0) -> Lexicon:
    """A lexicon of at most `size` patterns from rows (text, y), which labelled_rows bounds.

    The curve is fitted on one half of the texts to what a lexicon of the other half finds there.
    """
    n = dict(rows.groupBy("y").count().collect())
    if not n.get(0) or not n.get(1):
        share = float(bool(n.get(1)))
        return Lexicon({}, set(), (math.log((share + 1e-9) / (1 - share + 1e-9)), 0.0, 0.0, 0.0))
    half = F.pmod(F.xxhash64(F.coalesce("text", F.lit(""))), F.lit(2))
    trial = learn(rows.where(half == 0), size, least_docs, least_weight, least_evidence)
    measured = measure(rows.where(half == 1), trial, "y").collect()
    lexicon = learn(rows, size, least_docs, least_weight, least_evidence)
    if len({r["y"] for r in measured}) < 2:
        measured = measure(rows, lexicon, "y").collect()
    measured = sorted((r["hits"], r["weight"], r["words"], float(r["y"])) for r in measured)
    *columns, y = zip(*measured, strict=True)
    lexicon.curve = tuple(_logistic(_features(*columns), np.array(y)))
    return lexicon


def learn(rows: DataFrame, size: int, least_docs: int, least_weight: float, least_evidence: float) -> Lexicon:
    """Patterns and exceptions. A pattern must be in least_docs toxic texts, with a likelihood
    ratio over label shares of least_evidence, as many patterns are tried; one that extends a kept
    beginning is kept only if it weighs more by half, or is seen in clean text twice as often."""
    stats = rows.mapInArrow(_count_patterns, "p string, t1 long, d1 long, t0 long, d0 long").groupBy("p").agg(*(F.sum(c).alias(c) for c in ("t1", "d1", "t0", "d0")))
    n = dict(rows.groupBy("y").count().collect())
    if not n.get(0) or not n.get(1):
        return Lexicon({}, set(), (0.0,) * 4)
    ratio = n[0] / n[1]
    weight = F.log((F.col("t1") + 0.2) * ratio / (F.col("t0") + 0.5))
    share = n[1] / (n[0] + n[1])
    both = F.col("d1") + F.col("d0")
    evidence = 2 * (F.col("d1") * F.log(F.col("d1") / (both * share)) + F.when(F.col("d0") > 0, F.col("d0") * F.log(F.col("d0") / (both * (1 - share)))).otherwise(0.0))
    strong = stats.where(F.col("d1") >= least_docs).withColumn("w", weight).where((F.col("w") >= least_weight) & (evidence >= least_evidence))
    found = strong.orderBy(evidence.desc(), "p").limit(size).collect()
    kept: dict[str, float] = {}
    clean: dict[str, float] = {}
    for r in sorted(found, key=lambda r: (len(r["p"]), r["p"])):
        p, share = r["p"], (r["t0"] + 0.5) / (r["t0"] + r["t1"] + 1)
        shorter = next((p[:k] for k in range(len(p) - 1, 3, -1) if p[:k] in kept), None)
        if shorter is None or r["w"] >= kept[shorter] + 0.5 or (r["t0"] >= 3 and share > 2 * clean[shorter]):
            kept[p], clean[p] = r["w"], share
    lexicon = Lexicon(kept, set(), (0.0,) * 4)
    spark = rows.sparkSession
    shipped = spark.sparkContext.broadcast(lexicon)

    def phrases(batches):
        counts = (Counter(), Counter())
        for batch in batches:
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                folded = fold(text)
                for s in shipped.value.matches(folded):
                    e = folded.index(" ", s + 1)
                    before, after = folded.rfind(" ", 0, s), folded.find(" ", e + 1)
                    if before >= 0:
                        counts[y][folded[before : e + 1]] += 1
                    if after >= 0:
                        counts[y][folded[s : after + 1]] += 1
        seen = [*{*counts[0], *counts[1]}]
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.string()), *(pa.array([c[p] for p in seen], pa.int64()) for c in counts)], ["p", "n0", "n1"])

    excused = rows.mapInArrow(phrases, "p string, n0 long, n1 long").groupBy("p").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    excused = excused.where((F.col("n0") >= 5) & (F.col("n1") * 10 <= F.col("n0"))).orderBy(F.col("n0").desc(), "p").limit(size).collect()
    return Lexicon(kept, {r["p"] for r in excused}, (0.0,) * 4)


def measure(docs: DataFrame, lexicon: Lexicon, *keep: str, text: str = "text") -> DataFrame:
    """The kept columns, hits, weight, words, score."""
    shipped = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 1000):
                part = batch.slice(i, 1000)
                made = [shipped.value.measure(t) for t in part.column(part.num_columns - 1).to_pylist()]
                hits, weight, words = (np.array(v) for v in zip(*made, strict=True))
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(hits, pa.int64()), pa.array(weight, pa.float64()), pa.array(words, pa.int64()), pa.array(shipped.value.score(hits, weight, words), pa.float64())], [*keep, "hits", "weight", "words", "score"])
        W.tidy()

    own = docs.select(*keep, F.col(text).alias("_text"))
    kinds = ", ".join(f"`{c}` {t}" for c, t in own.dtypes[:-1])
    return own.mapInArrow(run, (kinds + ", " if keep else "") + "hits long, weight double, words long, score double")


def reject(docs: DataFrame, lexicon: Lexicon, threshold: float = 0.7, text: str = "text") -> DataFrame:
    """docs without the rows that score the threshold or more."""
    shipped = docs.sparkSession.sparkContext.broadcast(lexicon)
    at = docs.columns.index(text)

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 1000):
                part = batch.slice(i, 1000)
                made = [shipped.value.measure(t) for t in part.column(at).to_pylist()]
                yield part.filter(pa.array(shipped.value.score(*zip(*made, strict=True)) < threshold))
        W.tidy()

    return docs.mapInArrow(run, docs.schema)


def fit_on_labels(docs: DataFrame, labels: DataFrame, max_rows: int = 30_000) -> Lexicon:
    """Fit to about max_rows labelled rows (documented bound) outside the held-out fold."""
    rows, path = materialise(labelled_rows(docs, labels, "toxic", fold_of("doc_id", 3) != 1, max_rows), "labelled")
    lexicon = fit(one_of_each(rows))
    release(docs.sparkSession, path)
    return lexicon


def op7_toxicity(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    lexicon = fit_on_labels(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    found = measure(docs, lexicon, "doc_id")
    return found.select("doc_id", (fold_of("doc_id", 3) == 1).alias("held_out"), "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).alias("predicted"), "hits")
