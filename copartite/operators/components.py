"""Connected components of a table of links, by label propagation with shortcuts."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from copartite.storage import materialise, release


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """node, component (the least node of it) for every node in links.

    Each round takes the least label among a node's neighbours, then the label of that label, so
    chains shorten by halves. Every round is a written table; hubs meet partial aggregation and
    splittable joins, never one task's memory.
    """
    both = links.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u IS NOT NULL AND v IS NOT NULL AND u <> v")
    edges, edge_path = materialise(both.unionByName(both.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct(), "edges")
    spark = links.sparkSession
    rows = edges.count()  # of a written table; there are no more nodes than ends of edges
    labels, path = materialise(edges.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("n")).select("node", F.least("node", "n").alias("component")), "labels", rows=rows)
    while True:
        heard = edges.join(labels, F.col("v") == F.col("node")).groupBy("u").agg(F.min("component").alias("heard"))
        near = labels.join(heard, F.col("node") == F.col("u")).select("node", F.least("component", "heard").alias("next"), F.col("component").alias("before"))
        roots = labels.select(F.col("node").alias("root"), F.col("component").alias("above"))
        far = near.join(roots, F.col("next") == F.col("root")).select("node", F.least("next", "above").alias("component"), "before")
        after, new_path = materialise(far, "labels", rows=rows)
        changed = after.where("component <> before").limit(1).count()
        release(spark, path)
        labels, path = after.select("node", "component"), new_path
        if not changed:
            return labels
