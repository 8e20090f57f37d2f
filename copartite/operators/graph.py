"""A two-sided relation as edges (r, s, w): checks, degrees, scalings, weights, thresholds.

Edges are never turned into a matrix. A diagonal is a column, a product with it a join; either side
may be far larger than memory, and nothing here broadcasts by hint: Spark broadcasts a degree table
only where it has measured it as small.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from copartite.operators.components import components as _components
from copartite.storage import materialise, release


def audit(edges: DataFrame) -> DataFrame:
    """One row: n_rows, n_cols, n_edges, n_repeated (edges given twice), n_invalid (null ends, weight not above 0)."""
    fine = edges.where("r IS NOT NULL AND s IS NOT NULL AND w > 0")
    pairs = fine.groupBy("r", "s").agg(F.count(F.lit(1)).alias("n"))
    valid = pairs.agg(F.count_distinct("r").alias("n_rows"), F.count_distinct("s").alias("n_cols"), F.count(F.lit(1)).alias("n_edges"), F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).alias("n_repeated"))
    broken = edges.agg(F.count_if(F.expr("r IS NULL OR s IS NULL OR w IS NULL OR NOT w > 0")).alias("n_invalid"))
    return valid.join(broken)


def row_degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy("r").agg(F.sum("w").alias("d"))


def col_degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy("s").agg(F.sum("w").alias("d"))


def degrees(edges: DataFrame) -> DataFrame:
    """side ('r' or 's'), id, d."""
    return row_degrees(edges).select(F.lit("r").alias("side"), F.col("r").alias("id"), "d").unionByName(col_degrees(edges).select(F.lit("s").alias("side"), F.col("s").alias("id"), "d"))


def counted_degrees(edges: DataFrame) -> DataFrame:
    """side, id, d, n: degrees and numbers of edges."""
    sides = [edges.groupBy(c).agg(F.sum("w").alias("d"), F.count(F.lit(1)).alias("n")).select(F.lit(c).alias("side"), F.col(c).alias("id"), "d", "n") for c in ("r", "s")]
    return sides[0].unionByName(sides[1])


def normalise(edges: DataFrame, scheme: str = "degree", rounds: int = 50) -> DataFrame:
    """edges with wn.

    degree: w over the root of both degrees. none: w itself. bistochastic: row and column scalings
    repeated until all sums agree. log: double-centred logarithms of w + 1 over the present cells.
    """
    if scheme == "none":
        return edges.withColumn("wn", F.col("w"))
    if scheme == "degree":
        return _joined(edges, row_degrees(edges), col_degrees(edges)).select("r", "s", "w", (F.col("w") / F.sqrt(F.col("dr") * F.col("ds"))).alias("wn"))
    if scheme == "log":
        logs = edges.select("r", "s", "w", F.log1p("w").alias("v"))
        by_r, by_s = logs.groupBy("r").agg(F.avg("v").alias("d")), logs.groupBy("s").agg(F.avg("v").alias("d"))
        mean = logs.agg(F.avg("v").alias("mean"))
        return _joined(logs, by_r, by_s).join(F.broadcast(mean)).select("r", "s", "w", (F.col("v") - F.col("dr") - F.col("ds") + F.col("mean")).alias("wn"))
    if scheme == "bistochastic":
        return _balanced(edges, rounds)
    raise ValueError(f"unknown scheme {scheme}")


def _balanced(edges: DataFrame, rounds: int, tolerance: float = 1e-6) -> DataFrame:
    """Row and column factors in turn until row sums are 1 and column sums agree; only the factors,
    one number a row or column, are written each round."""
    own, _ = materialise(edges.select("r", "s", F.col("w").cast("double").alias("w")), "balanced")
    spark = edges.sparkSession
    n_rows, n_cols = own.agg(F.count_distinct("r"), F.count_distinct("s")).first()
    cols, path = materialise(own.select("s").distinct().select("s", F.lit(1.0).alias("y")), "factors")
    rows = None
    for _ in range(rounds):
        sums = own.join(cols, "s").groupBy("r").agg(F.sum(F.col("w") * F.col("y")).alias("t"))
        if rows is not None:
            off = sums.join(rows, "r").agg(F.max(F.abs(F.col("t") * F.col("x") - 1))).first()[0]
            if off is None or off < tolerance:
                break
        rows, _ = materialise(sums.select("r", (1 / F.col("t")).alias("x")), "factors")
        after = own.join(rows, "r").groupBy("s").agg((n_rows / n_cols / F.sum(F.col("w") * F.col("x"))).alias("y"))
        before = path
        cols, path = materialise(after, "factors")
        release(spark, before)
    return own.join(rows, "r").join(cols, "s").select("r", "s", "w", (F.col("w") * F.col("x") * F.col("y")).alias("wn"))


def _joined(edges: DataFrame, by_r: DataFrame, by_s: DataFrame) -> DataFrame:
    return edges.join(by_r.withColumnRenamed("d", "dr"), "r").join(by_s.withColumnRenamed("d", "ds"), "s")


def threshold(counted: DataFrame, least: int, scope: str = "cell") -> DataFrame:
    """Edges from counted (r, s, n): cells seen `least` times, or columns seen so often in all."""
    if scope == "cell":
        return counted.where(F.col("n") >= least).select("r", "s", F.lit(1.0).alias("w"))
    keep = counted.groupBy("s").agg(F.sum("n").alias("t")).where(F.col("t") >= least).select("s")
    return counted.join(keep, "s", "left_semi").select("r", "s", F.lit(1.0).alias("w"))


def weigh(counted: DataFrame, how: str = "presence") -> DataFrame:
    """Edges from counted (r, s, n): presence, count, log, or inverse (rarer columns weigh more)."""
    if how == "presence":
        return counted.select("r", "s", F.lit(1.0).alias("w"))
    if how == "count":
        return counted.select("r", "s", F.col("n").cast("double").alias("w"))
    if how == "log":
        return counted.select("r", "s", F.log1p("n").alias("w"))
    if how == "inverse":
        rows = counted.agg(F.count_distinct("r").alias("m"))
        df = counted.groupBy("s").agg(F.count_distinct("r").alias("df"))
        weight = F.log((F.col("m") + 1) / F.col("df"))
        return counted.join(df, "s").join(F.broadcast(rows)).select("r", "s", weight.alias("w"))
    raise ValueError(f"unknown weighting {how}")


def components(edges: DataFrame) -> DataFrame:
    """side, id, component (its least member, rows before columns)."""
    ends = edges.select(F.concat(F.lit("r|"), "r").alias("a"), F.concat(F.lit("s|"), "s").alias("b"))
    found = _components(ends)
    return found.select(F.substring("node", 1, 1).alias("side"), F.expr("substring(node, 3)").alias("id"), "component")


def top_columns(edges: DataFrame, n: int) -> DataFrame:
    """The n columns of largest degree of each row."""
    ranked = edges.join(col_degrees(edges), "s").withColumn("rank", F.row_number().over(Window.partitionBy("r").orderBy(F.desc("d"), "s")))
    return ranked.where(F.col("rank") <= n).select("r", "s", "d", "rank")
