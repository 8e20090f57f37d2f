"""Benchmark decontamination as a prefix-filtered set join.

A record is an item's window of n consecutive words; containment must be whole, so its necessary
prefix is its one rarest word by corpus frequency. Documents are probed at those words only; a
candidate's place follows from the word's offset in the window (positional bound), it must fit in
the document (length bound), and every word is then compared.

The benchmark is measured first. It is cut into blocks of at most `block_bytes` of text, which is
the proven bound on what is broadcast; documents pass block after block, each row keeping its
state, so nothing is shuffled and no document key can be hot.

Defined results: a null text has no words and no hits; an item without words is never found; an
item of fewer than n words is one window; repeated rows are judged each; repeated item ids count
once; an empty benchmark hits nothing. Extra columns are dropped.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.llm import words as W
from copartite.storage import materialise

#: Candidates that are compared at a time, but for those of one word.
CANDIDATES = 1 << 20
STATE = "n_words long, hits array<int>, items array<string>"


def _blocks(items: DataFrame, block_bytes: int):
    """Lists of (id, text) whose texts hold about block_bytes."""
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = -(-size // block_bytes)
    for b in range(n):
        own = items if n == 1 else items.where(F.pmod(F.xxhash64("id", "text"), F.lit(n)) == b)
        yield [(r["id"], r["text"]) for r in own.collect()]


def _item_words(block: list[tuple[str, str]]) -> tuple[W.Words, list[str]]:
    return W.Words(pa.array([t for _, t in block], pa.string()), W.ALNUM, lower=True), [i for i, _ in block]


def _frequencies(docs: DataFrame, vocabulary: np.ndarray) -> dict[int, int]:
    """Corpus occurrences of the given word fingerprints; bounded by their number."""
    known = np.zeros(1 << 16, bool)
    known[(vocabulary & np.uint64(0xFFFF)).astype(np.int64)] = True

    def count(batches):
        total = np.zeros(len(vocabulary), np.int64)
        for batch in batches:
            for i, j in W.slices(batch.column(0)):
                h = W.Words(batch.column(0).slice(i, j - i), W.ALNUM, lower=True).hash
                h = h[known[(h & np.uint64(0xFFFF)).astype(np.int64)]]
                at = np.minimum(np.searchsorted(vocabulary, h), len(vocabulary) - 1)
                total += np.bincount(at[vocabulary[at] == h], minlength=len(vocabulary))
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(total[seen], pa.int64())], ["at", "n"])

    rows = docs.select("text").mapInArrow(count, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")).collect()
    return {r["at"]: r["n"] for r in rows}


class Index:
    """Windows of a block of items, by the rarest word of each."""

    def __init__(self, block: list[tuple[str, str]], n: int, docs: DataFrame):
        w, ids = _item_words(block)
        vocabulary = np.unique(w.hash)
        freq = np.zeros(len(vocabulary), np.int64)
        for at, count in (_frequencies(docs, vocabulary) if len(vocabulary) else {}).items():
            freq[at] = count
        place = np.searchsorted(vocabulary, w.hash)
        windows: dict[tuple[int, ...], set[int]] = defaultdict(set)
        offsets: dict[tuple[int, ...], int] = {}
        for item in range(len(ids)):
            a, b = w.first[item], w.first[item + 1]
            for s in range(a, max(a, b - n) + 1) if b > a else ():
                own = place[s : min(s + n, b)]
                if freq[own].min() > 0:
                    windows[tuple(own)].add(item)
                    offsets[tuple(own)] = int(np.argmin(freq[own]))
        order = sorted(windows, key=lambda k: k[offsets[k]])
        self.ids = ids
        self.owners = [sorted(windows[k]) for k in order]
        self.lengths = np.array([len(k) for k in order], np.int64)
        self.offsets = np.array([offsets[k] for k in order], np.int64)
        self.words = np.zeros((len(order), max(self.lengths, default=1)), np.uint64)
        for i, k in enumerate(order):
            self.words[i, : len(k)] = vocabulary[list(k)]
        lead = np.array([vocabulary[k[offsets[k]]] for k in order], np.uint64)
        self.prefix, self.start = np.unique(lead, return_index=True)
        self.stop = np.append(self.start[1:], len(order)).astype(np.int64)
        self.known = np.zeros(1 << 16, bool)
        self.known[(self.prefix & np.uint64(0xFFFF)).astype(np.int64)] = True

    def find(self, w: W.Words) -> tuple[np.ndarray, np.ndarray]:
        """(window, first word) of each occurrence in a batch."""
        h = w.hash
        p = np.flatnonzero(self.known[(h & np.uint64(0xFFFF)).astype(np.int64)]) if len(self.prefix) else np.zeros(0, np.int64)
        if not len(p):
            return p, p
        at = np.minimum(np.searchsorted(self.prefix, h[p]), len(self.prefix) - 1)
        same = self.prefix[at] == h[p]
        p, at = p[same], at[same]
        # a word that leads many windows makes many candidates: so many at a time
        turn = (np.cumsum(self.stop[at] - self.start[at]) - 1) // CANDIDATES
        found = [self._verified(w, p[a:b], at[a:b]) for a, b in zip(*(np.searchsorted(turn, np.unique(turn), side) for side in ("left", "right")), strict=True)]
        return tuple(np.concatenate(x) if len(x) else np.zeros(0, np.int64) for x in (zip(*found, strict=True) if found else ((), ())))

    def _verified(self, w: W.Words, p: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(window, first word) of the windows led by the words at p that fit there in whole."""
        h = w.hash
        many = self.stop[at] - self.start[at]
        p = np.repeat(p, many)
        window = np.repeat(self.start[at] - np.cumsum(many) + many, many) + np.arange(len(p))
        doc = np.searchsorted(w.first, p, "right") - 1
        s = p - self.offsets[window]
        fits = (s >= w.first[doc]) & (s + self.lengths[window] <= w.first[doc + 1])
        window, s = window[fits], s[fits]
        for j in range(self.words.shape[1]):
            inside = j < self.lengths[window]
            same = ~inside | (h[np.minimum(s + j, len(h) - 1)] == self.words[window, j])
            window, s = window[same], s[same]
        return window, s

    def judge(self, column) -> tuple[np.ndarray, list, list]:
        """Words, hit word positions and found item ids of each text."""
        w = W.Words(column, W.ALNUM, lower=True)
        window, s = self.find(w)
        hits: list = [[] for _ in w.counts]
        items: list = [[] for _ in w.counts]
        if len(s):
            lengths = self.lengths[window]
            covered = np.unique(np.repeat(s, lengths) + np.arange(lengths.sum()) - np.repeat(np.cumsum(lengths) - lengths, lengths))
            doc = np.searchsorted(w.first, covered, "right") - 1
            for d in np.unique(doc):
                hits[d] = (covered[doc == d] - w.first[d]).tolist()
            doc = np.searchsorted(w.first, s, "right") - 1
            for d, k in set(zip(doc.tolist(), window.tolist(), strict=True)):
                items[d].extend(self.ids[i] for i in self.owners[k])
        return w.counts, hits, items


def find_items(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", n: int = 10, block_bytes: int = 8 << 20, with_text: bool = True) -> DataFrame:
    """key, text (if asked for), n_words, hits (positions of hit words), items (ids found, as strings)."""
    kind = docs.schema[key].dataType.simpleString()
    state = docs.select(F.col(key).alias("key"), F.col(text).alias("text"))
    items = benchmark.select(F.coalesce(F.col(item).cast("string"), F.lit("")).alias("id"), F.col(item_text).alias("text")).where("text IS NOT NULL")
    spark, first = docs.sparkSession, True
    blocks = [*_blocks(items, block_bytes)] or [[]]
    for k, block in enumerate(blocks):
        index = spark.sparkContext.broadcast(Index(block, n, state))
        keep = with_text or k < len(blocks) - 1

        def judge(batches, index=index, first=first, keep=keep):
            for batch in batches:
                for i, j in W.slices(batch.column(1)):
                    part = batch.slice(i, j - i)
                    counts, hits, items = index.value.judge(part.column(1))
                    if not first:
                        hits = [sorted({*a, *b}) if b else a or [] for a, b in zip(part.column(3).to_pylist(), hits, strict=True)]
                        items = [(a or []) + b for a, b in zip(part.column(4).to_pylist(), items, strict=True)]
                    items = [sorted(set(x)) for x in items]
                    made = [pa.array(counts, pa.int64()), pa.array(hits, pa.list_(pa.int32())), pa.array(items, pa.list_(pa.string()))]
                    yield pa.RecordBatch.from_arrays([*part.columns[: 1 + keep], *made], ["key", "text"][: 1 + keep] + ["n_words", "hits", "items"])
            W.tidy()

        if not first:
            state, _ = materialise(state, "decontaminate")
        state = state.mapInArrow(judge, f"key {kind}, " + "text string, " * keep + STATE)
        first = False
    return state.select(F.col("key").alias(key), *[F.col("text").alias(text)] * with_text, "n_words", "hits", "items")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, text: str = "text", n: int = 10, block_bytes: int = 8 << 20) -> DataFrame:
    """docs without the rows that hold a window of an item."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("id"), F.col("text").alias("text")).where("text IS NOT NULL")
    at = docs.columns.index(text)
    for k, block in enumerate(_blocks(items, block_bytes)):
        if k:
            docs, _ = materialise(docs, "decontaminate")
        index = docs.sparkSession.sparkContext.broadcast(Index(block, n, docs.select(F.col(text).alias("text"))))

        def run(batches, index=index):
            for batch in batches:
                for i, j in W.slices(batch.column(at)):
                    part = batch.slice(i, j - i)
                    w = W.Words(part.column(at), W.ALNUM, lower=True)
                    clean = np.ones(j - i, bool)
                    clean[np.searchsorted(w.first, index.value.find(w)[1], "right") - 1] = False
                    yield part.filter(pa.array(clean))
            W.tidy()

        docs = docs.mapInArrow(run, docs.schema)
    return docs


def op8_decontaminate(spark, sf_dir):
    found = find_items(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), with_text=False)
    return found.select(
        "doc_id",
        "n_words",
        F.size("hits").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.size("hits") > 0).alias("contaminated"),
    )


OP8_SQL = """
WITH fold AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
item AS (
  SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, size, list_slice(w, i, i + size - 1) AS g
  FROM (SELECT item_id, w, least(len(w), 10) AS size, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS i FROM item WHERE len(w) > 0)),
found AS (
  SELECT d.doc_id, d.i, d.size, v.item_id
  FROM (SELECT doc_id, size, i, list_slice(w, i, i + size - 1) AS g
        FROM (SELECT doc_id, w, size, unnest(range(1, greatest(len(w) - size + 2, 1))) AS i
              FROM fold, (SELECT DISTINCT size FROM windows) s)) d
  JOIN windows v ON d.size = v.size AND d.g = v.g),
hit AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + size)) AS p FROM found) GROUP BY doc_id),
ids AS (SELECT doc_id, count(*) AS n, string_agg(item_id, ',' ORDER BY item_id) AS list FROM (SELECT DISTINCT doc_id, item_id FROM found) GROUP BY doc_id)
SELECT f.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(h.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(ids.n, 0) AS BIGINT) AS n_items,
       sha256(coalesce(ids.list, '')) AS items_sha256, coalesce(h.n, 0) > 0 AS contaminated
FROM fold f LEFT JOIN hit h ON f.doc_id = h.doc_id LEFT JOIN ids ON f.doc_id = ids.doc_id
"""
