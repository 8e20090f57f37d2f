"""Near-duplicate documents by DartMinHash signatures, banded and verified.

A document is a weighted set: its runs of five words, weighted by how often they occur. Hashed
darts fall on the plane of weight and rank of every element, region by region, the number in a
region Poisson by its area; a dart counts if it lies below the element's weight. Each dart picks a
coordinate of the signature, which keeps its earliest dart. Two documents agree in a coordinate
with the probability of their weighted Jaccard similarity. Equal bands of coordinates make
candidates; every link is then verified on the whole texts.

Equal texts are collapsed before and expanded after. In a bucket, members are compared with one
leader, the least id, not with each other, so a bucket of any size gives links in proportion to
its members. Links make classes by connected components. Where a bucket then still holds several
classes, the members outside its largest class meet all members of other classes by their whole sets: a grid of
cells of bounded size, each a key of its own, without a row a pair; a pair that links two classes
is passed on, verified on the texts like the rest, and the classes are made anew.

Defined results: a text of fewer than five words is one run; texts without words are near copies
of equal texts only; a null text is alone. A class is named by its least key. Rows that repeat a
key and its text share a class. A row without a key has the class of an equal text with one, else
null. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from copartite.llm import words as W
from copartite.operators.components import components
from copartite.storage import materialise, release

SHINGLE = 5
THRESHOLD = 0.8
BANDS, ROWS = 25, 5
FIRST_RANK = 2.0**-5
#: Elements on either side of a cell, in which members of a bucket meet those of other classes.
CELL = 1 << 16
_EMPTY = np.uint64(0xFFFFFFFFFFFFFFFF)


def weighted_runs(column, n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, run, weight), sorted by text and run."""
    w = W.Words(column)
    doc, g = w.doc, W.grams(w.hash, n)
    inside = w.room()[: len(g)] >= n
    doc, g = doc[: len(g)][inside], g[inside]
    short = np.flatnonzero((w.counts > 0) & (w.counts < n))
    if len(short):
        own = [int(W.grams(w.hash[w.first[d] : w.first[d + 1]], int(w.counts[d]))[0]) for d in short]
        doc, g = np.concatenate((doc, short)), np.concatenate((g, np.array(own, np.uint64)))
    order = np.lexsort((g, doc))
    doc, g = doc[order], g[order]
    new = np.ones(len(g), bool)
    new[1:] = (g[1:] != g[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    return doc[at], g[at], np.diff(np.append(at, len(g)))


def _poisson(area: float) -> np.ndarray:
    """Cumulative probabilities of 0, 1, ... darts."""
    n = np.arange(int(area + 12 * np.sqrt(area) + 12))
    logs = np.concatenate(([0.0], np.cumsum(np.log(np.maximum(n[1:], 1)))))
    return np.cumsum(np.exp(n * np.log(area) - area - logs))


def _unit(x: np.ndarray) -> np.ndarray:
    return (x >> np.uint64(11)).astype(np.float64) * 2.0**-53


def signatures(doc: np.ndarray, element: np.ndarray, weight: np.ndarray, n_docs: int, k: int) -> np.ndarray:
    """n_docs x k ranks of the earliest darts (as sortable bits); empty sets keep the fill value."""
    sig = np.full(n_docs * k, _EMPTY)
    low, high, level = 0.0, FIRST_RANK, 0
    active = np.ones(len(doc), bool)
    while active.any():
        d, e, x = doc[active], element[active], weight[active]
        floor, top, cell = 0.0, 1.0, 0
        while len(e):
            area = (top - floor) * (high - low)
            seed = W.mix(e ^ np.uint64((level * 64 + cell + 1) * 0x9E3779B97F4A7C15 % 2**64))
            many = np.searchsorted(_poisson(area), _unit(seed), "right")
            some = np.flatnonzero(many)
            many = many[some]
            which = np.repeat(some, many)
            nth = np.arange(len(which)) - np.repeat(np.cumsum(many) - many, many)
            dart = W.mix(seed[which] + (nth.astype(np.uint64) + np.uint64(1)) * np.uint64(0xD1B54A32D192ED03))
            second = W.mix(dart)
            below = floor + _unit(second) * (top - floor) < x[which]
            dart, which, second = dart[below], which[below], second[below]
            rank = low + _unit(dart) * (high - low)
            coordinate = (W.mix(second) % np.uint64(k)).astype(np.int64)
            np.minimum.at(sig, d[which] * k + coordinate, rank.view(np.uint64))
            more = x > top
            d, e, x = d[more], e[more], x[more]
            floor, top, cell = top, top * 2, cell + 1
        open_ = (sig.reshape(n_docs, k) == _EMPTY).any(1)
        active = open_[doc]
        low, high, level = high, high * 2, level + 1
    return sig.reshape(n_docs, k)


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """n_docs x bands bucket keys."""
    out = np.empty((len(sig), bands), np.int64)
    for b in range(bands):
        key = np.full(len(sig), np.uint64(b + 1))
        for r in range(rows):
            key = W.mix(key * np.uint64(0x9FB21C651E98DF25) + sig[:, b * rows + r])
        out[:, b] = key.view(np.int64)
    return out


def _sign(bands: int, rows: int):
    def run(batches):
        for batch in batches:
            for i, j in W.slices(batch.column(1), 1 << 21):
                part = batch.slice(i, j - i)
                doc, run_, weight = weighted_runs(part.column(1))
                sig = signatures(doc, run_, weight, j - i, bands * rows)
                keys = band_keys(sig, bands, rows)
                empty = np.bincount(doc, minlength=j - i) == 0
                lists = pa.ListArray.from_arrays(pa.array(np.arange(j - i + 1) * bands, pa.int32()), pa.array(keys.ravel()), mask=pa.array(empty))
                digests = [xxhash.xxh3_128_digest(t) if t is not None else None for t in part.column(1).cast(pa.large_binary()).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(digests, pa.binary()), lists], ["key", "digest", "bands"])
        W.tidy()

    return run


def _similar(batches):
    """(a, b) of rows (a, b, text of a, text of b) whose weighted Jaccard similarity reaches the threshold."""
    for batch in batches:
        for i, j in W.slices(batch.column(2), 1 << 20):
            part = batch.slice(i, j - i)
            sides = []
            for c in (2, 3):
                doc, run_, weight = weighted_runs(part.column(c))
                sides.append((np.searchsorted(doc, np.arange(j - i + 1)), run_, weight))
            (fa, ga, wa), (fb, gb, wb) = sides
            good = np.zeros(j - i, bool)
            for p in range(j - i):
                a, x = ga[fa[p] : fa[p + 1]], wa[fa[p] : fa[p + 1]]
                b, y = gb[fb[p] : fb[p + 1]], wb[fb[p] : fb[p + 1]]
                if len(a) and len(b):
                    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
                    same = b[at] == a
                    shared = np.minimum(x[same], y[at[same]]).sum()
                    good[p] = shared >= THRESHOLD * (x.sum() + y.sum() - shared) - 1e-9
            keep = pa.array(good)
            yield pa.RecordBatch.from_arrays([part.column(0).filter(keep), part.column(1).filter(keep)], ["a", "b"])
    W.tidy()


def _sets(batches):
    """(id, n, elements): the weighted set as sorted 64-bit values, an element of weight w as w values."""
    for batch in batches:
        for i, j in W.slices(batch.column(1)):
            doc, run_, weight = weighted_runs(batch.column(1).slice(i, j - i))
            nth = np.arange(weight.sum()) - np.repeat(np.cumsum(weight) - weight, weight)
            doc = np.repeat(doc, weight)
            value = W.mix(np.repeat(run_, weight) + nth.astype(np.uint64))
            order = np.lexsort((value, doc))
            first = np.searchsorted(doc, np.arange(j - i + 1))
            value = value[order]
            sets = [value[first[d] : first[d + 1]].tobytes() for d in range(j - i)]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(np.diff(first), pa.int64()), pa.array(sets, pa.binary())], ["id", "n", "elements"])
    W.tidy()


def _close(batches):
    """(a, b) of rows (bucket, s, t, side, id, class, set) in that order: for each cell (bucket, s, t), a
    pair for each row a of side 0 and each other class that has a similar row b of side 1.

    The sets are whole and the test is that of `_similar`, so which of the similar pairs is kept
    makes no difference to the classes. Only side 0 of one cell, which is bounded, stays in memory."""
    cell, held, outside = None, [], None
    for batch in batches:
        found: dict[tuple[int, int], int] = {}
        keys = [batch.column(c).to_numpy() for c in range(3)]
        side, ids, classes = (batch.column(c).to_numpy() for c in (3, 4, 5))
        raw = batch.column(6).cast(pa.large_binary())
        at = np.frombuffer(raw.buffers()[1], np.int64)[raw.offset : raw.offset + len(raw) + 1]
        data = np.frombuffer(raw.buffers()[2] or b"", np.uint8)
        for p in range(batch.num_rows):
            own = (keys[0][p], keys[1][p], keys[2][p])
            if own != cell:
                cell, held, outside = own, [], None
            mine = data[at[p] : at[p + 1]].view(np.uint64)
            if side[p] == 0:
                held.append((ids[p], classes[p], mine.copy()))
                continue
            if outside is None:
                sizes = np.array([len(x) for _, _, x in held])
                outside = np.array([i for i, _, _ in held]), np.array([c for _, c, _ in held]), np.concatenate([x for _, _, x in held]) if held else None, np.cumsum(sizes) - sizes, sizes
            if not held:
                continue
            others, of, values, first, sizes = outside
            may = (of != classes[p]) & (sizes >= THRESHOLD * len(mine) - 1e-9) & (sizes * THRESHOLD <= len(mine) + 1e-9)
            if not may.any():
                continue
            same = mine[np.minimum(np.searchsorted(mine, values), len(mine) - 1)] == values
            shared = np.add.reduceat(same, first, dtype=np.int64)
            for k in np.flatnonzero(may & (shared >= THRESHOLD * (sizes + len(mine) - shared) - 1e-9)):
                found[int(others[k]), int(classes[p])] = int(ids[p])
        rows = [(a, b) for (a, _), b in found.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in (0, 1)], ["a", "b"])
    W.tidy()


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) whose texts (key, text) are similar."""
    joined = pairs.join(texts.select(F.col("key").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("key").alias("b"), F.col("text").alias("tb")), "b")
    return joined.select("a", "b", "ta", "tb").mapInArrow(_similar, "a long, b long")


def _across_classes(placed: DataFrame, texts: DataFrame) -> tuple[DataFrame, list[str]]:
    """Similar pairs (a, b) of the same bucket, but of different classes; and tables to release.

    A bucket is a grid of cells: its members are dealt to s rows, those outside its largest class to
    t columns, so that a cell holds about CELL elements a side, and each cell is one key of the
    exchange. However large a bucket, its cells spread over the tasks."""
    n_placed = placed.count()
    by_class = placed.groupBy("bucket", "class").agg(F.count(F.lit(1)).alias("n"))
    mixed, mixed_path = materialise(by_class.groupBy("bucket").agg(F.max(F.struct("n", "class")).alias("main"), F.count(F.lit(1)).alias("classes")).where("classes > 1").select("bucket", F.col("main.class").alias("main")), "mixed", rows=n_placed)
    inside = placed.join(mixed, "bucket")
    sets, sets_path = materialise(texts.join(inside.select(F.col("id").alias("key")).distinct(), "key", "left_semi").select("key", "text").mapInArrow(_sets, "id long, n long, elements binary"), "sets")
    members, path = materialise(inside.join(sets, "id").select("bucket", "id", "class", "main", "n", "elements"), "members")
    cells = lambda size: F.greatest(F.ceil(F.sum(size) / CELL), F.lit(1)).cast("int")
    grid, grid_path = materialise(members.groupBy("bucket").agg(cells("n").alias("rows"), cells(F.when(F.col("class") != F.col("main"), F.col("n"))).alias("columns")), "grid", rows=mixed.count())
    dealt = members.join(grid, "bucket")
    own = lambda n: F.pmod(F.xxhash64("id"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    outside = dealt.where("class <> main").withColumn("t", own("columns")).withColumn("s", every("rows")).withColumn("side", F.lit(0))
    members = dealt.withColumn("s", own("rows")).withColumn("t", every("columns")).withColumn("side", F.lit(1))
    names = ["bucket", "s", "t", "side", "id", "class", "elements"]
    rows = outside.select(names).unionByName(members.select(names)).repartition("bucket", "s", "t").sortWithinPartitions("bucket", "s", "t", "side")
    return rows.mapInArrow(_close, "a long, b long").distinct(), [path, sets_path, mixed_path, grid_path]


def near_copy_classes(docs: DataFrame, key: str = "doc_id", text: str = "text", bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """key, class_id (the least key of the class), one row a document; keys are integers."""
    spark = docs.sparkSession
    own = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text"))
    signed, _ = materialise(own.mapInArrow(_sign(bands, rows), "key long, digest binary, bands array<bigint>"), "signed")
    first = signed.where("digest IS NOT NULL AND key IS NOT NULL").groupBy("digest").agg(F.min("key").alias("id"))
    texts, texts_path = materialise(signed.join(first.withColumnRenamed("digest", "_d"), (F.col("digest") == F.col("_d")) & (F.col("key") == F.col("id"))).select("digest", "id", "bands").dropDuplicates(["digest"]), "texts")
    buckets = texts.where("bands IS NOT NULL").select("id", F.explode("bands").alias("bucket"))
    least = buckets.groupBy("bucket").agg(F.min("id").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1").select("bucket", "leader")
    members, members_path = materialise(buckets.join(least, "bucket").select("id", "bucket", "leader"), "members")
    involved, involved_path = materialise(own.join(members.select(F.col("id").alias("key")).distinct(), "key").dropDuplicates(["key"]), "involved")
    pairs = members.where("id <> leader").select(F.col("id").alias("a"), F.col("leader").alias("b")).distinct()
    links, links_path = materialise(_verified(pairs, involved), "links")
    release(spark)
    classes = components(links)
    placed, placed_path = materialise(members.select("id", "bucket").join(classes.withColumnRenamed("node", "id"), "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("class")), "placed", rows=members.count())
    close, close_paths = _across_classes(placed, involved)
    close, close_path = materialise(close, "close")
    more, more_path = materialise(_verified(close, involved), "links", rows=close.count())
    if more.limit(1).count():
        classes = components(links.unionByName(more))
    named = texts.select("digest", "id").join(classes, F.col("id") == F.col("node"), "left").select("digest", F.coalesce("component", "id").alias("class"))
    named, _ = materialise(named, "named")
    out = signed.select("key", "digest").join(named, "digest", "left").select(F.col("key").cast(docs.schema[key].dataType).alias(key), F.coalesce("class", "key").cast(docs.schema[key].dataType).alias("class_id"))
    release(spark, texts_path, members_path, involved_path, links_path, placed_path, more_path, close_path, *close_paths)
    return out


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with one document of each class, the one that names it; null keys stay, and of rows that
    repeat a key, one of each text."""
    classes, _ = materialise(near_copy_classes(docs, key, text), "classes")
    kept = docs.join(classes.where(F.col(key) != F.col("class_id")).select(key), key, "left_anti").select(docs.columns)
    twice = classes.where(F.col(key) == F.col("class_id")).groupBy(key).count().where("count > 1").select(key)
    if not twice.limit(1).count():
        return kept
    once = kept.join(twice, key, "left_semi").select(docs.columns).dropDuplicates([key, text])
    return kept.join(twice, key, "left_anti").select(docs.columns).unionByName(once)


def op5_near_copies(spark, sf_dir):
    return near_copy_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
