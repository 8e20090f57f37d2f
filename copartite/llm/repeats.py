"""Substring dedup: words inside passages that a document with a smaller key has too.

A passage counts from `window` words on. Every document is cut into non-overlapping reference
blocks of half that length, which are indexed; every rolling window of that length probes them.
A probe that equals a block elsewhere, or a window in another document of its chunk, is an anchor.
Anchors are extended: of the full windows around each, those that occur in a document with a
smaller key make up, where they touch, the maximal repeats. A window of `window` words holds a
whole block wherever it begins, so none is missed.

Anchors are compared by 48 bits, which may only add work; full windows by two independent 64-bit
fingerprints, so that among 10**13 windows a false repeat has a chance of about 10**-12. Windows
are judged on the input, not on what is left of it.

Defined results: a null text has no words; repeated rows of one key are no repeat of each other,
as neither key is smaller; keys must be integers; a row without a key keeps its text, and no other
row repeats it, as it has no place in the order. Extra columns are dropped or, if asked for,
carried in a struct, so that their names never clash.
"""

from __future__ import annotations

import hashlib
import pickle
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from copartite.llm import chunks as C, words as W
from copartite.storage import materialise, release

WINDOW = 50
ANCHOR_BITS = 48


class _Chunk:
    """A chunk's words, its distinct anchors and, once they are known, its windows."""

    def __init__(self, table: pa.Table, window: int, n_slices: int):
        self.keys = table.column("key").to_numpy()
        self.text = table.column("text").combine_chunks()
        self.words = W.Words(self.text)
        self.window, self.block, self.n_slices = window, (window + 1) // 2, n_slices
        room, doc = self.words.room(), self.words.doc
        g = W.grams(self.words.hash, self.block) >> np.uint64(64 - ANCHOR_BITS)
        self.at = np.flatnonzero(room[: len(g)] >= self.block)
        self.distinct, self.place = np.unique(g[self.at], return_inverse=True)
        self.room, self.doc = room, doc

    def questions(self):
        n = len(self.distinct)
        is_block = np.zeros(n, bool)
        start = self.at - self.words.first[self.doc[self.at]]
        is_block[self.place[start % self.block == 0]] = True
        cut = C.cuts(self.distinct, self.n_slices, ANCHOR_BITS)
        for s, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if b > a:
                yield s, pickle.dumps((C.squeeze_sorted(self.distinct[a:b]), C.bits(is_block[a:b])))

    def anchors(self, answers: dict[int, bytes]) -> np.ndarray:
        """Of each distinct anchor: it occurs in another document."""
        n = len(self.distinct)
        key = self.keys[self.doc[self.at]]
        low, high = np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
        np.minimum.at(low, self.place, key)
        np.maximum.at(high, self.place, key)
        found = low < high
        cut = C.cuts(self.distinct, self.n_slices, ANCHOR_BITS)
        for s, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if s in answers:
                found[a:b] |= C.unbits(answers[s], b - a)
        return found

    def extend(self, answers: dict[int, bytes]):
        """Starts of full windows around anchors, the distinct windows (both fingerprints), each one's place and least key."""
        hit = np.zeros(len(self.words) + 1, np.int64)
        hit[self.at[self.anchors(answers)[self.place]] + 1] = 1
        before = np.cumsum(hit)
        g = W.grams(self.words.hash, self.window)
        start = np.arange(len(g))
        reach = self.window - self.block + 1
        near = before[np.minimum(start + reach, len(self.words))] > before[start]
        start = start[near & (self.room[: len(g)] >= self.window)]
        one, two = g[start], W.grams(W.mix(self.words.hash), self.window, W.SECOND)[start]
        order = np.lexsort((two, one))
        new = np.ones(len(start), bool)
        new[1:] = (one[order][1:] != one[order][:-1]) | (two[order][1:] != two[order][:-1])
        place = np.empty(len(start), np.int64)
        place[order] = np.cumsum(new) - 1
        least = np.full(int(new.sum()), np.iinfo(np.int64).max)
        np.minimum.at(least, place, self.keys[self.doc[start]])
        return start, one[order][new], two[order][new], place, least

    def second_questions(self, answers):
        _, distinct, second, _, least = self.extend(answers)
        cut = C.cuts(distinct, self.n_slices, 64)
        for s, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if b > a:
                own = least[a:b]
                base = int(own.min())
                yield self.n_slices + s, pickle.dumps((C.squeeze_sorted(distinct[a:b]), second[a:b].tobytes(), base, C.squeeze((own - base).astype(np.uint64))))

    def removed(self, answers) -> np.ndarray:
        """Of each word: a passage that an earlier document has covers it."""
        start, distinct, _, place, least = self.extend(answers)
        earlier = np.zeros(len(distinct), bool)
        cut = C.cuts(distinct, self.n_slices, 64)
        for s, (a, b) in enumerate(zip(cut[:-1], cut[1:], strict=True)):
            if self.n_slices + s in answers:
                earlier[a:b] = C.unbits(answers[self.n_slices + s], b - a)
        gone = start[earlier[place] | (self.keys[self.doc[start]] > least[place])]
        edge = np.zeros(len(self.words) + 1, np.int64)
        np.add.at(edge, gone, 1)
        np.add.at(edge, gone + self.window, -1)
        return np.cumsum(edge[:-1]) > 0


def _shared(chunks: list[int], asked: list) -> list[bytes]:
    """Anchors that two chunks have, one of them as a block."""
    h = [C.expand_sorted(a) for a, _ in asked]
    every, place = np.unique(np.concatenate(h), return_inverse=True)
    count = np.bincount(place, minlength=len(every))
    block = np.concatenate([C.unbits(b, len(x)) for x, (_, b) in zip(h, asked, strict=True)])
    indexed = np.zeros(len(every), bool)
    indexed[place[block]] = True
    good = ((count > 1) & indexed)[place]
    return [C.bits(x) for x in np.split(good, np.cumsum([len(x) for x in h])[:-1])]


def _earlier(chunks: list[int], asked: list) -> list[bytes]:
    """Windows of which another chunk has a smaller key."""
    h = [C.expand_sorted(a) for a, _, _, _ in asked]
    window = np.empty(sum(map(len, h)), [("one", np.uint64), ("two", np.uint64)])
    window["one"], window["two"] = np.concatenate(h), np.frombuffer(b"".join(x for _, x, _, _ in asked), np.uint64)
    key = np.concatenate([C.expand(k).astype(np.int64) + base for _, _, base, k in asked])
    order = np.lexsort((window["two"], window["one"]))
    window, new = window[order], np.ones(len(order), bool)
    new[1:] = window[1:] != window[:-1]
    least = np.minimum.reduceat(key[order], np.flatnonzero(new)) if len(order) else key
    later = np.empty(len(order), bool)
    later[order] = key[order] > least[np.cumsum(new) - 1]
    return [C.bits(x) for x in np.split(later, np.cumsum([len(x) for x in h])[:-1])]


def _cut(text: str, raw: bytes, starts: np.ndarray, gone: np.ndarray) -> str:
    """The text without the removed words and the white space after them."""
    if not gone.any():
        return text
    edges = np.append(starts, len(raw))
    change = np.flatnonzero(np.diff(np.concatenate(([0], gone, [0])).astype(np.int8)))
    out, last = [], 0
    for a, b in zip(change[0::2], change[1::2], strict=True):
        out.append(raw[last : edges[a]])
        last = edges[b]
    return b"".join([*out, raw[last:]]).decode()


def _measured(c: pa.Table, words: W.Words, gone: np.ndarray, with_text: bool) -> list:
    """Columns of the result: the text left (if asked for), n_words, n_removed, spans, kept_sha256."""
    texts, spans, hashes, left = c.column("text").to_pylist(), [], [], []
    for d, t in enumerate(texts):
        a, b = words.first[d], words.first[d + 1]
        own, raw = gone[a:b], (t or "").encode()
        change = np.flatnonzero(np.diff(np.concatenate(([0], own, [0])).astype(np.int8)))
        spans.append([[int(x), int(y - x)] for x, y in zip(change[0::2], change[1::2], strict=True)])
        hashes.append(hashlib.sha256(b" ".join(compress(raw.split(), ~own) if len(change) else raw.split())).hexdigest())
        if with_text:
            left.append(None if t is None else _cut(t, raw, words.starts[a:b] - words.offsets[d], own))
    total = np.concatenate(([0], np.cumsum(gone)))
    removed = total[words.first[1:]] - total[words.first[:-1]]
    return [*[pa.array(left, pa.string())] * with_text, pa.array(words.counts, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.list_(pa.list_(pa.int32()))), pa.array(hashes, pa.string())]


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", window: int = WINDOW, with_text: bool = True, carry: tuple[str, ...] = (), chunk_bytes: int | None = None) -> DataFrame:
    """key, carried (a struct of the columns to carry, if any), text (what is left, if asked for), n_words, n_removed,
    spans (first word and length of each removed run), kept_sha256 (of the kept words, joined by a space)."""
    spark = docs.sparkSession
    n = C.slices_of(spark)
    own = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text"), *([F.struct(*[F.col(f"`{c}`") for c in carry]).alias("carried")] if carry else []))
    ordered, without = own.where("key IS NOT NULL"), own.where("key IS NULL")
    store, _ = C.pack(ordered, chunk_bytes)
    first = C.by_chunk(store, lambda chunk, table, _: C._rows((chunk, s, p) for s, p in _Chunk(table, window, n).questions()), C.SCHEMA, alone=True)
    anchors, _ = materialise(C.answer(first, _shared), "anchors")
    release(spark)
    second = C.ask(store.unionByName(anchors), lambda table, answers: _Chunk(table, window, n).second_questions(answers))
    earlier, _ = materialise(C.answer(second, _earlier), "earlier")
    release(spark)
    names = ["key"] + ["carried"] * bool(carry) + ["text"] * with_text + ["n_words", "n_removed", "spans", "kept_sha256"]

    def finish(chunk: int, table: pa.Table, answers: dict[int, bytes]) -> pa.Table:
        c = _Chunk(table, window, n)
        return pa.table([table.column("key"), *([table.column("carried")] if carry else []), *_measured(table, c.words, c.removed(answers), with_text)], names)

    def untouched(batches):
        for batch in batches:
            for i, j in W.slices(batch.column("text")):
                table = pa.Table.from_batches([batch.slice(i, j - i)])
                w = W.Words(table.column("text"))
                yield from pa.table([table.column("key"), *([table.column("carried")] if carry else []), *_measured(table, w, np.zeros(len(w), bool), with_text)], names).to_batches()
        W.tidy()

    made = "text string, " * with_text + "n_words long, n_removed long, spans array<array<int>>, kept_sha256 string"
    schema = T.StructType([T.StructField("key", T.LongType()), *([T.StructField("carried", own.schema["carried"].dataType, own.schema["carried"].nullable)] if carry else []), *T.StructType.fromDDL(made).fields])
    out = C.by_chunk(store.unionByName(anchors).unionByName(earlier), finish, schema).unionByName(without.mapInArrow(untouched, schema))
    return out.select(F.col("key").cast(docs.schema[key].dataType).alias(key), *["carried"] * bool(carry), *[F.col("text").alias(text)] * with_text, "n_words", "n_removed", "spans", "kept_sha256")


def op6_repeats(spark, sf_dir):
    found = remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"), with_text=False)
    return found.select("doc_id", "n_words", "n_removed", "kept_sha256")


OP6_SQL = """
WITH base AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
grams AS (
  SELECT doc_id, i, sha256(array_to_string(list_slice(w, i, i + 49), ' ')) AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 48, 1))) AS i FROM base)),
least AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY g) AS m FROM grams),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS p FROM least WHERE m < doc_id),
lists AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY doc_id)
SELECT b.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(len(ps), 0) AS BIGINT) AS n_removed,
       sha256(array_to_string(CASE WHEN ps IS NULL THEN w ELSE list_transform(list_filter(range(1, len(w) + 1), lambda i: NOT list_contains(ps, i)), lambda i: w[i]) END, ' ')) AS kept_sha256
FROM base b LEFT JOIN lists l ON b.doc_id = l.doc_id
"""
