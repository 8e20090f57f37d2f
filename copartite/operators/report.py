"""Reading a result: ordered matrix, maps, memberships, evidence, context, importance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from copartite.operators import graph
from copartite.operators.quality import with_clusters
from copartite.storage import materialise


def global_rank(table: DataFrame, order: list, name: str) -> DataFrame:
    """table with its place (from 1) in a total order: a range sort and offsets, no single task."""
    spark = table.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged, _ = materialise(table.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_p", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id()), "ranked")
    counts = ranged.groupBy("_p").agg(F.count(F.lit(1)).alias("_n"), F.min("_at").alias("_least"))
    before = counts.select("_p", "_least", F.coalesce(F.sum("_n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return ranged.join(F.broadcast(before), "_p").withColumn(name, F.col("_at") - F.col("_least") + F.col("_before") + 1).drop("_p", "_at", "_least", "_before")


def ordered_matrix(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """x, y, r, s, row_cluster, col_cluster: both axes ordered by cluster, then degree, then id."""
    deg = graph.degrees(edges)
    ranked = labels.join(deg, ["side", "id"])
    rows = global_rank(ranked.where("side = 'r'"), [F.col("cluster"), F.col("d").desc(), F.col("id")], "y").select(F.col("id").alias("r"), F.col("cluster").alias("row_cluster"), "y")
    cols = global_rank(ranked.where("side = 's'"), [F.col("cluster"), F.col("d").desc(), F.col("id")], "x").select(F.col("id").alias("s"), F.col("cluster").alias("col_cluster"), "x")
    return edges.join(rows, "r").join(cols, "s").select("x", "y", "r", "s", "row_cluster", "col_cluster")


def cluster_map(labels: DataFrame, places: DataFrame) -> DataFrame:
    """id, the place's columns, cluster, for the row side. places: id, region (and lon, lat)."""
    return labels.where("side = 'r'").select("id", "cluster").join(places, "id")


def islands(mapped: DataFrame, region: str = "region") -> DataFrame:
    """id, region, cluster, main: members outside the commonest cluster of their region."""
    counts = mapped.groupBy(region, "cluster").agg(F.count(F.lit(1)).alias("n"))
    main = counts.groupBy(region).agg(F.min(F.struct((-F.col("n")).alias("n"), "cluster")).alias("m")).select(region, F.col("m.cluster").alias("main"))
    return mapped.join(main, region).where("cluster <> main").select("id", region, "cluster", "main")


def describe_cluster(labels: DataFrame, edges: DataFrame, cluster: int) -> DataFrame:
    """s, n_inside, n_all of the columns of one cluster."""
    found = with_clusters(edges, labels).where(F.col("col_cluster") == cluster)
    return found.groupBy("s").agg(F.count_if(F.col("row_cluster") == cluster).alias("n_inside"), F.count(F.lit(1)).alias("n_all"))


def split_path(labelings: dict[int, DataFrame]) -> DataFrame:
    """k, cluster, next_k, next_cluster, n: how members move from one number of clusters to the next."""
    ks = sorted(labelings)
    steps = []
    for a, b in zip(ks, ks[1:], strict=False):
        both = labelings[a].where("side = 'r'").select("id", "cluster").join(labelings[b].where("side = 'r'").select("id", F.col("cluster").alias("next_cluster")), "id")
        steps.append(both.groupBy("cluster", "next_cluster").agg(F.count(F.lit(1)).alias("n")).select(F.lit(a).alias("k"), "cluster", F.lit(b).alias("next_k"), "next_cluster", "n"))
    out = steps[0]
    for more in steps[1:]:
        out = out.unionByName(more)
    return out


def evidence(tokens: DataFrame, ref: str, var: str) -> DataFrame:
    """item, n_sites of one correspondence: the items that show it."""
    return tokens.where((F.col("ref") == ref) & (F.col("var") == var)).groupBy("item").agg(F.count_distinct("site").alias("n_sites"))


def missing_evidence(tokens: DataFrame, positions: DataFrame, ref: str, var: str) -> DataFrame:
    """site, item pairs whose reference has the segment, but not the correspondence.

    positions: site, item, ref, one row an aligned reference segment.
    """
    having = positions.where(F.col("ref") == ref).select("site", "item").distinct()
    return having.join(tokens.where((F.col("ref") == ref) & (F.col("var") == var)).select("site", "item"), ["site", "item"], "left_anti")


def context(tokens: DataFrame) -> DataFrame:
    """tokens (site, item, pos, ref, var) with the reference segments before and after, '#' at the edges."""
    along = Window.partitionBy("site", "item").orderBy("pos")
    return tokens.withColumn("before", F.coalesce(F.lag("ref").over(along), F.lit("#"))).withColumn("after", F.coalesce(F.lead("ref").over(along), F.lit("#")))


def uniqueness(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """s, cluster, inside, total, uniqueness: the share of a column's edges in its own cluster."""
    found = with_clusters(edges, labels).groupBy("s", F.col("col_cluster").alias("cluster"))
    sums = found.agg(F.sum(F.when(F.col("row_cluster") == F.col("col_cluster"), F.col("w")).otherwise(0.0)).alias("inside"), F.sum("w").alias("total"))
    return sums.select("s", "cluster", "inside", "total", (F.col("inside") / F.col("total")).alias("uniqueness"))


def importance(edges: DataFrame, labels: DataFrame, how: str = "mean") -> DataFrame:
    """s, cluster, importance, rank within the cluster.

    uniqueness: as above. coverage: share of the cluster's rows that have the column. mean: of both.
    lift: uniqueness over the cluster's share of all rows.
    """
    own = uniqueness(edges, labels)
    rows = labels.where("side = 'r'").groupBy("cluster").agg(F.count(F.lit(1)).alias("n_rows"))
    total = labels.where("side = 'r'").agg(F.count(F.lit(1)).alias("all_rows"))
    joined = own.join(rows, "cluster", "left").join(F.broadcast(total))
    coverage = F.coalesce(F.col("inside") / F.col("n_rows"), F.lit(0.0))
    value = {"uniqueness": F.col("uniqueness"), "coverage": coverage, "mean": (F.col("uniqueness") + coverage) / 2, "lift": F.coalesce(F.col("uniqueness") * F.col("all_rows") / F.col("n_rows"), F.lit(0.0))}[how]
    ranked, _ = materialise(global_rank(joined.select("s", "cluster", value.alias("importance")), [F.col("cluster"), F.desc("importance"), F.col("s")], "place"), "places")
    first = ranked.groupBy(F.col("cluster").alias("_c")).agg(F.min("place").alias("_first"))
    return ranked.join(first, F.col("cluster") == F.col("_c")).select("s", "cluster", "importance", (F.col("place") - F.col("_first") + 1).alias("rank"))


def item_support(tokens: DataFrame) -> DataFrame:
    """ref, var, n_items, n_sites: how widely a correspondence is attested."""
    return tokens.groupBy("ref", "var").agg(F.count_distinct("item").alias("n_items"), F.count_distinct("site").alias("n_sites"))
