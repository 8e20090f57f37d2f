"""Links among sets that overlap: the same components as all similar pairs would give.

Equal sets are collapsed before. Elements are ordered by the number of their holders. Of two sets
whose Jaccard similarity exceeds `above`, the first shared element lies among the first
n - floor(above * n) of either, so these elements are the buckets. In a bucket, members are first
compared with the least one; where a bucket then still holds several classes, the members outside
its largest class meet all members of other classes in blocks of bounded size, by their whole
sets, without a row a pair. Every comparison is exact, and no pair that could join two classes is
left out.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.operators.components import components
from copartite.storage import materialise, release

#: Elements of the members that are compared at once with each member of other classes.
BLOCK = 1 << 14


def _meet(above: float):
    """(a, b) of rows (b, its class, its set, number and members of a block): a pair for each member
    of the block and other class that have a similar pair here."""

    def run(batches):
        blocks: dict[int, tuple] = {}
        for batch in batches:
            found: dict[tuple[int, int], int] = {}
            for b, cb, elements, number, block in zip(*(batch.column(i) for i in range(5)), strict=True):
                own = blocks.get(number.as_py())
                if own is None:
                    sets = block["sets"].values
                    sizes = sets.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
                    blocks.clear()  # rows of a block follow each other
                    own = blocks[number.as_py()] = (np.array(block["ids"].as_py()), np.array(block["classes"].as_py()), sets.flatten().to_numpy(), np.cumsum(sizes) - sizes, sizes)
                ids, classes, values, first, sizes = own
                mine = elements.values.to_numpy()
                may = (classes != cb.as_py()) & (sizes > above * len(mine)) & (len(mine) > above * sizes)
                if not may.any():
                    continue
                same = mine[np.minimum(np.searchsorted(mine, values), len(mine) - 1)] == values
                shared = np.add.reduceat(same, first, dtype=np.int64)
                for at in np.flatnonzero(may & (shared > above * (sizes + len(mine) - shared))):
                    found[int(ids[at]), cb.as_py()] = b.as_py()
            rows = [(a, b) for (a, _), b in found.items()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in (0, 1)], ["a", "b"])

    return run


def _buckets(sets: DataFrame, above: float) -> DataFrame:
    """id, bucket: the elements of each set among which its first one shared with a similar set is."""
    each = sets.select("id", "n", F.explode("elements").alias("h"))
    holders = each.groupBy("h").agg(F.count(F.lit(1)).alias("many")).where("many > 1")
    own = each.join(holders, "h").groupBy("id").agg(F.first("n").alias("n"), F.array_sort(F.collect_list(F.struct("many", "h"))).alias("own"))
    # elements of one holder come first in the order and are no buckets
    long = own.withColumn("long", (F.size("own") - F.floor(F.lit(above) * F.col("n") - 1e-9)).cast("int")).where("long > 0")
    return long.select("id", F.explode(F.slice("own", F.lit(1), F.col("long"))).alias("x")).select("id", F.col("x.h").alias("bucket"))


def _across(placed: DataFrame, sets: DataFrame, above: float) -> DataFrame:
    """Similar pairs (a, b) of the same bucket, but of different classes."""
    by_class = placed.groupBy("bucket", "class").agg(F.count(F.lit(1)).alias("k"))
    mixed = by_class.groupBy("bucket").agg(F.max(F.struct("k", "class")).alias("main"), F.count(F.lit(1)).alias("classes")).where("classes > 1").select("bucket", F.col("main.class").alias("main"))
    members = placed.join(mixed, "bucket").join(sets, "id").select("bucket", "id", "class", "main", "n", "elements")
    outside = members.where("class <> main")
    many = outside.groupBy("bucket").agg(F.ceil(F.sum("n") / BLOCK).alias("blocks"))
    blocks = outside.join(many, "bucket").groupBy("bucket", F.pmod(F.xxhash64("id"), F.col("blocks")).alias("block")).agg(F.collect_list(F.struct("id", "class", "elements")).alias("m"))
    blocks = blocks.select("bucket", F.xxhash64("bucket", "block").alias("number"), F.struct(F.col("m.id").alias("ids"), F.col("m.class").alias("classes"), F.col("m.elements").alias("sets")).alias("block"))
    rows = members.select("bucket", "id", "class", "elements").join(blocks, "bucket").select("id", "class", "elements", "number", "block")
    return rows.mapInArrow(_meet(above), "a long, b long").distinct()


def families(sets: DataFrame, above: float) -> DataFrame:
    """node, component (its least node) for sets (id, elements: distinct, ascending) that have a similar one."""
    spark = sets.sparkSession
    named, named_path = materialise(sets.select("id", F.size("elements").alias("n"), F.xxhash64("elements").alias("name"), "elements").where("n > 0"), "named")
    least = named.groupBy("n", "name").agg(F.min("id").alias("least"))
    equal = named.select("id", "n", "name").join(least, ["n", "name"]).where("id <> least").select(F.col("id").alias("a"), F.col("least").alias("b"))
    equal, equal_path = materialise(equal, "equal")
    single, single_path = materialise(named.join(equal, F.col("id") == F.col("a"), "left_anti").select("id", "n", "elements"), "single")
    buckets = _buckets(single, above)
    members, members_path = materialise(buckets, "members")
    leaders = members.groupBy("bucket").agg(F.min("id").alias("leader"), F.count(F.lit(1)).alias("k")).where("k > 1").select("bucket", "leader")
    members = members.join(leaders, "bucket")
    pairs = members.where("id <> leader").select(F.col("id").alias("a"), F.col("leader").alias("b")).distinct()
    a, b = (single.select(F.col("id").alias(x), F.col("n").alias(f"n{x}"), F.col("elements").alias(f"e{x}")) for x in "ab")
    sized = pairs.join(a.select("a", "na"), "a").join(b.select("b", "nb"), "b").where(F.least("na", "nb") > above * F.greatest("na", "nb"))
    both = sized.join(a.drop("na"), "a").join(b.drop("nb"), "b").withColumn("shared", F.size(F.array_intersect("ea", "eb")))
    links, links_path = materialise(both.where(F.col("shared") > above * (F.col("na") + F.col("nb") - F.col("shared"))).select("a", "b"), "links")
    classes = components(links)
    placed = members.select("id", "bucket").join(classes.withColumnRenamed("node", "id"), "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("class"))
    placed, placed_path = materialise(placed, "placed")
    more, more_path = materialise(_across(placed, single, above), "links")
    out = components(links.unionByName(more).unionByName(equal))
    release(spark, named_path, equal_path, single_path, members_path, links_path, placed_path, more_path)
    return out
