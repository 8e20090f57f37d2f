"""Scoring by deleted interpolation of n-gram estimates, from the uniform one up to `order` (three).

The estimate of each order is a mixture: its maximum-likelihood estimate, and the mixture of the
order below. The weight depends on how often the context was seen (a bucket for each doubling) and
comes from expectation-maximisation on counts that were held out: a sixteenth of the training
texts, whose counts are deleted from the estimates meanwhile. All that a held-out event says about
its weight is the ratio of the two estimates mixed, so events are counted in a table of (bucket,
ratio) of bounded size, with ratios rounded to 1/FINE octaves (half a step is 0.54 %); the rounds
run on this table. Counts of all training texts, the held-out ones included, serve the scores.

Each order is one exchange (see chunks): every chunk of documents asks for the counts of the n-grams
it holds, so nothing that grows with the corpus is broadcast or collected. Words are compared by 64
bits, longer n-grams by as many as leave one in 2**SPARE of them merged with another one at most,
whatever the corpus: SPARE bits more than the number of tokens has, up to 64.

Tokens are the words of the text, A-Z as a-z, and one end. Defined results: a null or empty text
is one end; a null key is in training; without training texts all estimates are uniform. Rows that
repeat are counted and scored each. Extra columns are dropped.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.llm import chunks as C, words as W
from copartite.storage import materialise, release

ORDER = 3
SPARE = 20
BUCKETS = 40
#: Steps of the ratio table: so many to a factor of two, and octaves to either side of one.
FINE, SPAN = 64, 64
TOTALS = -2  # chunk number of rows that carry sums of a slice
MERGED = 64  # rows that these are merged to before the driver gets them
#: Fingerprints of the marks before and after a text; no word has them but by chance.
BEGIN, END = np.uint64(0xB5297A4D3F84D5B5), np.uint64(0x68E31DA4A1B2C3D5)


def _bucket(context: np.ndarray) -> np.ndarray:
    """0 for an unseen context, then one a doubling."""
    out = np.zeros(len(context), np.int64)
    some = context > 0
    out[some] = np.floor(np.log2(context[some])).astype(np.int64) + 1
    return np.minimum(out, BUCKETS - 1)


def _cell(x: np.ndarray) -> np.ndarray:
    """Cells of ratios: 0 for nought, then logarithmic."""
    out = np.zeros(len(x), np.int64)
    some = x > 0
    out[some] = np.clip(np.rint(np.log2(x[some]) * FINE), -SPAN * FINE, SPAN * FINE).astype(np.int64) + SPAN * FINE + 1
    return out


def _value(cell: np.ndarray) -> np.ndarray:
    return np.where(cell == 0, 0.0, 2.0 ** ((cell - SPAN * FINE - 1) / FINE))


class Model:
    """What is known so far: totals and, for each order from one up, the weights by bucket."""

    def __init__(self, order: int):
        self.order, self.bits = order, 64
        self.tokens = self.types = self.kept_tokens = self.kept_types = 0
        self.starts, self.kept_starts = 0, 0
        self.weights: list[np.ndarray] = []

    def lowest(self, count: np.ndarray, kept: bool) -> np.ndarray:
        """The first order's mixture for words of these counts."""
        n, v, w = (self.kept_tokens, self.kept_types, self.weights[0][0]) if kept else (self.tokens, self.types, self.weights[0][0])
        return (w * count / n if n else 0.0) + (1 - w if n else 1.0) / (v + 1)

    def raised(self, k: int, below: np.ndarray, count: np.ndarray, context: np.ndarray) -> np.ndarray:
        """The mixture of order k: its own estimate and the order below; an unseen context has none of its own."""
        w = np.where(context > 0, self.weights[k - 1][_bucket(context)], 0.0)
        return w * count / np.maximum(context, 1) + (1 - w) * below


class _Chunk:
    """Tokens of a chunk, text after text, an end after each; n-grams of one order after the other."""

    def __init__(self, table: pa.Table, n_slices: int):
        self.n_slices = n_slices
        w = W.Words(table.column("text").combine_chunks(), lower=True)
        n_docs = len(w.counts)
        self.counts = w.counts + 1
        self.first = np.concatenate(([0], np.cumsum(self.counts)))
        self.token = np.full(self.first[-1], END)
        inside = np.ones(len(self.token), bool)
        inside[self.first[1:] - 1] = False
        self.token[inside] = w.hash
        part = table.column("part").to_numpy()  # 0: not in training, 1: in training, 2: in training, held out for weights
        self.part = np.repeat(part, self.counts)
        self.doc = np.repeat(np.arange(n_docs), self.counts)
        self.k, self.gram = 1, self.token
        self._distinct(64)

    def _distinct(self, bits: int) -> None:
        self.bits = bits
        self.keys, self.at, self.place = np.unique(self.gram >> np.uint64(64 - bits), return_index=True, return_inverse=True)

    def _slices(self):
        cut = C.cuts(self.keys, self.n_slices, self.bits)
        return [(s, a, b) for s, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)) if b > a]

    def _shifted(self, values: np.ndarray, start) -> np.ndarray:
        """Of each token, the value of the one before it in its text, or start."""
        out = np.empty_like(values)
        out[1:] = values[:-1]
        out[self.first[:-1]] = start
        return out

    def questions(self, model: Model):
        """(slice, payload): distinct n-grams and their counts here, all and held out; of the held-out ones the context's kept count and the mixture below."""
        every, held = np.bincount(self.place[self.part > 0], minlength=len(self.keys)), np.bincount(self.place[self.part == 2], minlength=len(self.keys))
        for s, a, b in self._slices():
            own = [C.squeeze_sorted(self.keys[a:b]), C.squeeze(every[a:b]), C.squeeze(held[a:b])]
            if self.k > 1:
                out = self.at[a:b][held[a:b] > 0]
                own += [C.squeeze(self.kept_context[out]), C.squeeze(_cell(self.kept_below[out]))]
            yield (self.k - 1) * self.n_slices + s, pickle.dumps(own)

    def learn(self, answers: dict[int, bytes], model: Model) -> None:
        """Corpus counts of this order's n-grams, by token: of all training texts, and, for held-out tokens, kept ones."""
        every, kept = np.zeros(len(self.keys), np.int64), np.zeros(len(self.keys), np.int64)
        held = np.bincount(self.place[self.part == 2], minlength=len(self.keys)) > 0
        for s, a, b in self._slices():
            all_, rest = pickle.loads(answers[(self.k - 1) * self.n_slices + s])
            every[a:b] = C.expand(all_).astype(np.int64)
            kept[a:b][held[a:b]] = C.expand(rest).astype(np.int64)
        self.every, self.kept = every[self.place], kept[self.place]

    def mix(self, model: Model) -> None:
        """The mixture of this order, by token, once its weights are known."""
        if self.k == 1:
            self.known = self.every > 0
            self.base = np.log10((self.every + 1) / (model.tokens + (model.types + 1)))
            self.below, self.kept_below = model.lowest(self.every, False), model.lowest(self.kept, True)
        else:
            self.below = model.raised(self.k, self.below, self.every, self.context)
            self.kept_below = model.raised(self.k, self.kept_below, self.kept, self.kept_context)

    def raise_order(self, model: Model) -> None:
        """On to the n-grams one longer; what this order has counted are their contexts."""
        self.context, self.kept_context = self._shifted(self.every, model.starts), self._shifted(self.kept, model.kept_starts)
        self.gram = W.mix(self._shifted(self.gram, BEGIN) * np.uint64(0x9FB21C651E98DF25) + self.token)
        self.k += 1
        self._distinct(model.bits)

    def result(self, each: bool) -> dict:
        n, logs = len(self.counts), np.log10(self.below)
        out = {
            "n_tokens": pa.array(self.counts, pa.int64()),
            "n_known": pa.array(np.bincount(self.doc, self.known, n).astype(np.int64)),
            "base_score": pa.array(np.bincount(self.doc, self.base, n)),
            "score": pa.array(np.bincount(self.doc, logs, n)),
        }
        return out | ({"token_scores": pa.ListArray.from_arrays(pa.array(self.first, pa.int32()), pa.array(logs))} if each else {})


def _gather(asked: list):
    """Distinct n-grams of a slice, where each asked one is among them, and their counts: all, kept."""
    h = [C.expand_sorted(a[0]) for a in asked]
    every, place = np.unique(np.concatenate(h), return_inverse=True)
    sums = [np.bincount(place, np.concatenate([C.expand(a[i]) for a in asked]).astype(np.float64), len(every)).astype(np.int64) for i in (1, 2)]
    return np.split(place, np.cumsum([len(x) for x in h])[:-1]), sums[0], sums[0] - sums[1]


def _counts(chunks: list[int], asked: list) -> list[bytes]:
    places, every, kept = _gather(asked)
    return [pickle.dumps((C.squeeze(every[p]), C.squeeze(kept[p[C.expand(a[2]) > 0]]))) for p, a in zip(places, asked, strict=True)]


def _packed(sums: tuple[int, ...], cells: list[np.ndarray], times: list[np.ndarray]) -> bytes:
    cell, place = np.unique(np.concatenate([np.zeros(0, np.int64), *cells]), return_inverse=True)
    return pickle.dumps((sums, C.squeeze_sorted(cell.astype(np.uint64)), C.squeeze(np.bincount(place, np.concatenate([np.zeros(0), *times]), len(cell)).astype(np.uint64))))


def _unpacked(raw: bytes) -> tuple[tuple[int, ...], np.ndarray, np.ndarray]:
    sums, cells, times = pickle.loads(raw)
    return sums, C.expand_sorted(cells).astype(np.int64), C.expand(times).astype(np.int64)


def _events(k: int):
    """Sums of a slice, and its held-out events by cell: bucket of the context, ratio of the estimate to the mixture below.

    For words the totals are not known yet, so their ratio is the count alone."""

    def run(s: int, asked: list):
        places, every, kept = _gather(asked)
        cells, times = [], []
        for place, a in zip(places, asked, strict=True):
            held = C.expand(a[2]).astype(np.int64)
            out = held > 0
            count = kept[place[out]]
            if k == 1:
                cells.append(_cell(count))
            else:
                context, below = C.expand(a[3]).astype(np.int64), _value(C.expand(a[4]).astype(np.int64))
                ratio = _cell(count / np.maximum(context, 1) / below)
                cells.append(_bucket(context) * (2 * SPAN * FINE + 2) + ratio)
            times.append(held[out].astype(np.float64))
        yield TOTALS, s, _packed((int(every.sum()), int((every > 0).sum()), int(kept.sum()), int((kept > 0).sum())), cells, times)

    return run


def _merge(table: pa.Table) -> pa.Table:
    sums, cells, times = zip(*map(_unpacked, table.column("payload").to_pylist()), strict=True)
    return C._rows([(TOTALS, 0, _packed(tuple(map(sum, zip(*sums, strict=True))), list(cells), [t.astype(np.float64) for t in times]))])


def _summed(answers: DataFrame) -> tuple[tuple[int, ...], np.ndarray, np.ndarray]:
    """Sums and events of all slices; at most MERGED rows reach the driver, each bounded by the cells."""
    own = answers.where(F.col("chunk") == TOTALS)
    rows = own.groupBy(F.pmod(F.col("slice"), F.lit(MERGED)).alias("part")).applyInArrow(_merge, C.SCHEMA).collect()
    if not rows:
        return (0, 0, 0, 0), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return _unpacked(_merge(C._rows([(0, 0, bytes(r["payload"])) for r in rows])).column("payload")[0].as_py())


def weights_by_bucket(bucket: np.ndarray, ratio: np.ndarray, times: np.ndarray, rounds: int = 200) -> np.ndarray:
    """BUCKETS weights of the own estimate, by expectation-maximisation over events with the ratio of the two estimates.

    One event more for either side keeps weights above nought and below one."""
    out = np.full(BUCKETS, 0.5)
    for _ in range(rounds):
        w = out[bucket]
        share = w * ratio / (w * ratio + 1 - w)
        new = (np.bincount(bucket, share * times, BUCKETS) + 1) / (np.bincount(bucket, times, BUCKETS) + 2)
        if np.abs(new - out).max() < 1e-9:
            return new
        out = new
    return out


def score(docs: DataFrame, training, key: str = "doc_id", text: str = "text", order: int = ORDER, chunk_bytes: int | None = None, held_out: int = 16, model: Model | None = None, token_scores: bool = False) -> DataFrame:
    """key, n_tokens, n_known, train_tokens, base_score, score, and on demand the score of each token.

    training: a boolean Column of docs. A model that is passed in gets the totals and, if it has none, the weights."""
    spark = docs.sparkSession
    n, model = C.slices_of(spark), model or Model(order)
    given, model.weights = model.weights, []
    part = F.when(F.coalesce(training, F.lit(True)), F.when(F.pmod(F.xxhash64(F.coalesce(F.col(text), F.lit(""))), F.lit(held_out)) == 0, 2).otherwise(1)).otherwise(0)
    kind = docs.schema[key].dataType.simpleString()
    own = docs.select(F.struct(F.col(key).alias("key"), part.alias("part")).alias("key"), F.col(text).alias("text"))
    store, _ = C.pack(own, chunk_bytes)
    marks = own.select("key.part").groupBy("part").count().collect()
    texts, held = sum(r["count"] for r in marks if r["part"] > 0), sum(r["count"] for r in marks if r["part"] == 2)
    model.starts, model.kept_starts = texts, texts - held

    def chunk_of(table: pa.Table, answers: dict[int, bytes], known: Model) -> tuple[_Chunk, pa.Array]:
        """The chunk, up to the order whose weights are known last."""
        tag = table.column("key").combine_chunks()
        c = _Chunk(pa.table({"text": table.column("text"), "part": tag.field("part")}), n)
        for k in range(1, len(known.weights) + 1):
            if k > 1:
                c.raise_order(known)
            c.learn(answers, known)
            c.mix(known)
        return c, tag.field("key")

    def question(known: Model):
        def run(table, answers):
            c, _ = chunk_of(table, answers, known)
            if known.weights:
                c.raise_order(known)
            return c.questions(known)

        return run

    parts = store
    for k in range(1, model.order + 1):
        known = pickle.loads(pickle.dumps(model))
        asked = C.ask(parts, question(known)) if k > 1 else C.by_chunk(store, lambda chunk, table, _, known=known: C._rows((chunk, s, p) for s, p in question(known)(table, {})), C.SCHEMA, alone=True)
        answers, _ = materialise(C.answer(asked, _counts, _events(k)), f"grams{k}")
        del asked
        release(spark)
        sums, cells, times = _summed(answers)
        if k == 1:
            model.tokens, model.types, model.kept_tokens, model.kept_types = sums
            model.bits = min(64, max(32, model.tokens.bit_length() + SPARE))
            bucket, ratio = np.zeros(len(cells), np.int64), _value(cells) * (model.kept_types + 1) / max(model.kept_tokens, 1)
        else:
            bucket, ratio = cells // (2 * SPAN * FINE + 2), _value(cells % (2 * SPAN * FINE + 2))
        model.weights.append(given[k - 1] if given else weights_by_bucket(bucket, ratio, times))
        parts = parts.unionByName(answers.where(F.col("chunk") != TOTALS))

    known = pickle.loads(pickle.dumps(model))

    def finish(chunk, table, answers):
        c, keys = chunk_of(table, answers, known)
        return pa.table({"key": keys} | c.result(token_scores))

    out = C.by_chunk(parts, finish, f"key {kind}, n_tokens long, n_known long, base_score double, score double" + ", token_scores array<double>" * token_scores)
    return out.select(F.col("key").alias(key), "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score", *["token_scores"] * token_scores)


def op10_language_model(spark, sf_dir):
    from copartite.llm.labelled import fold_of

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = score(docs, fold_of("doc_id", 7) != 2)
    return found.select("doc_id", (fold_of("doc_id", 7) == 2).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
