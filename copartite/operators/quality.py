"""Measures of a labelling against the graph or against another labelling.

labels: side, id, cluster. A labelling against a known one: id, cluster, truth.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def contingency(both: DataFrame, a: str = "cluster", b: str = "truth") -> DataFrame:
    """a, b, n."""
    return both.groupBy(a, b).agg(F.count(F.lit(1)).alias("n"))


def purity(both: DataFrame, a: str = "cluster", b: str = "truth") -> DataFrame:
    """One row: the share of members that are of their cluster's commonest truth."""
    most = contingency(both, a, b).groupBy(a).agg(F.max("n").alias("most"), F.sum("n").alias("all"))
    return most.agg((F.sum("most") / F.sum("all")).alias("purity"))


def adjusted_rand(both: DataFrame, a: str = "cluster", b: str = "truth") -> DataFrame:
    """One row: agreement of two labellings over pairs, 0 by chance, 1 if equal."""
    pairs = lambda n: n * (n - 1) / 2
    cells = contingency(both, a, b)
    inside = cells.agg(F.sum(pairs(F.col("n"))).alias("inside"), F.sum("n").alias("total"))
    by_a = cells.groupBy(a).agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("by_a"))
    by_b = cells.groupBy(b).agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("by_b"))
    expected = F.col("by_a") * F.col("by_b") / pairs(F.col("total"))
    most = (F.col("by_a") + F.col("by_b")) / 2
    value = F.when(most == expected, 1.0).otherwise((F.col("inside") - expected) / (most - expected))
    return inside.join(by_a).join(by_b).select(value.alias("ari"))


def mutual_information(both: DataFrame, a: str = "cluster", b: str = "truth") -> DataFrame:
    """One row: mi (in nats) and nmi (over the mean of both entropies)."""
    cells = contingency(both, a, b)
    total = cells.agg(F.sum("n").alias("total"))
    by_a, by_b = cells.groupBy(a).agg(F.sum("n").alias("na")), cells.groupBy(b).agg(F.sum("n").alias("nb"))
    share = F.col("n") / F.col("total")
    mi = cells.join(by_a, a).join(by_b, b).join(total).agg(F.sum(share * F.log(F.col("n") * F.col("total") / (F.col("na") * F.col("nb")))).alias("mi"))
    entropy = lambda by, n: by.join(total).agg((-F.sum(F.col(n) / F.col("total") * F.log(F.col(n) / F.col("total")))).alias("h_" + n))
    mean = (F.col("h_na") + F.col("h_nb")) / 2
    return mi.join(entropy(by_a, "na")).join(entropy(by_b, "nb")).select("mi", F.when(mean == 0, 1.0).otherwise(F.col("mi") / mean).alias("nmi"))


def crosstab(both: DataFrame, a: str = "cluster", b: str = "truth", values: list | None = None) -> DataFrame:
    """A row a cluster, a column a truth."""
    return both.groupBy(a).pivot(b, values).count().na.fill(0)


def with_clusters(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """edges with row_cluster and col_cluster."""
    rows = labels.where("side = 'r'").select(F.col("id").alias("r"), F.col("cluster").alias("row_cluster"))
    cols = labels.where("side = 's'").select(F.col("id").alias("s"), F.col("cluster").alias("col_cluster"))
    return edges.join(rows, "r").join(cols, "s")


def normalised_cut(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """One row: over clusters, weight that leaves the cluster over the cluster's volume, summed."""
    ends = with_clusters(edges, labels).select("w", "row_cluster", "col_cluster")
    halves = ends.select(F.col("row_cluster").alias("cluster"), "w", (F.col("row_cluster") != F.col("col_cluster")).alias("out")).unionByName(ends.select(F.col("col_cluster").alias("cluster"), "w", (F.col("row_cluster") != F.col("col_cluster")).alias("out")))
    each = halves.groupBy("cluster").agg(F.sum("w").alias("volume"), F.sum(F.when(F.col("out"), F.col("w")).otherwise(0.0)).alias("cut"))
    return each.agg(F.sum(F.col("cut") / F.col("volume")).alias("normalised_cut"))


def block_density(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """row_cluster, col_cluster, weight, cells, density of every block that has an edge."""
    sizes = labels.groupBy("side", "cluster").agg(F.count(F.lit(1)).alias("n"))
    rows = sizes.where("side = 'r'").select(F.col("cluster").alias("row_cluster"), F.col("n").alias("n_rows"))
    cols = sizes.where("side = 's'").select(F.col("cluster").alias("col_cluster"), F.col("n").alias("n_cols"))
    weight = with_clusters(edges, labels).groupBy("row_cluster", "col_cluster").agg(F.sum("w").alias("weight"))
    return weight.join(rows, "row_cluster").join(cols, "col_cluster").select("row_cluster", "col_cluster", "weight", (F.col("n_rows") * F.col("n_cols")).alias("cells"), (F.col("weight") / (F.col("n_rows") * F.col("n_cols"))).alias("density"))


def silhouette(z: DataFrame, labels: DataFrame) -> float:
    """Mean silhouette of an embedding under labels (squared distances, as Spark computes it)."""
    from pyspark.ml.evaluation import ClusteringEvaluator
    from pyspark.ml.functions import array_to_vector

    both = z.join(labels, ["side", "id"]).select(array_to_vector("z").alias("features"), F.col("cluster").cast("double").alias("prediction"))
    return ClusteringEvaluator().evaluate(both)


def alignment_agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: share of pairs of forms whose two alignments have the same steps."""
    other = b.select(F.col("ref").alias("_r"), F.col("var").alias("_v"), F.col("hash").alias("hb"))
    both = a.select("ref", "var", F.col("hash").alias("ha")).join(other, F.col("ref").eqNullSafe(F.col("_r")) & F.col("var").eqNullSafe(F.col("_v")))
    return both.agg(F.count(F.lit(1)).alias("n_pairs"), F.avg((F.col("ha") == F.col("hb")).cast("double")).alias("agreement"))
