"""Other co-clusterers: mean-squared-residue biclusters and information-theoretic co-clustering."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from copartite.operators.quality import adjusted_rand, mutual_information
from copartite.storage import materialise


def compare_labelings(a: DataFrame, b: DataFrame, side: str = "r") -> DataFrame:
    """One row: ari, mi, nmi of two labellings (side, id, cluster) of the same members."""
    both = a.where(F.col("side") == side).select("id", F.col("cluster").alias("x")).join(b.where(F.col("side") == side).select("id", F.col("cluster").alias("y")), "id")
    return adjusted_rand(both, "x", "y").join(mutual_information(both, "x", "y"))


def bicluster_residue(edges: DataFrame, delta: float, max_rounds: int = 100, alpha: float = 1.2) -> tuple[DataFrame, float]:
    """(side, id) of one bicluster and its mean squared residue: rows and columns that fit worst go,
    several at once while more than alpha times the mean, until the residue is at most delta.
    Absent cells count 0."""
    cells, _ = materialise(edges.groupBy("r", "s").agg(F.sum("w").alias("w")), "cells")
    rows, cols = cells.select("r").distinct(), cells.select("s").distinct()
    value = 0.0
    for _ in range(max_rounds):
        own = cells.join(rows, "r", "left_semi").join(cols, "s", "left_semi")
        n, m = rows.count(), cols.count()
        if n == 0 or m == 0:
            break
        row_mean = rows.join(own.groupBy("r").agg((F.sum("w") / m).alias("mr"), F.sum(F.col("w") * F.col("w")).alias("qr")), "r", "left").na.fill(0.0)
        col_mean = cols.join(own.groupBy("s").agg((F.sum("w") / n).alias("ms"), F.sum(F.col("w") * F.col("w")).alias("qs")), "s", "left").na.fill(0.0)
        mean = row_mean.agg(F.avg("mr")).first()[0]
        # residue sums from sums of squares and cross sums; absent cells need no rows
        cross = own.join(row_mean, "r").join(col_mean, "s").select("r", "s", "w", "mr", "ms")
        spread_s = col_mean.agg(F.sum((F.col("ms") - mean) ** 2)).first()[0]
        spread_r = row_mean.agg(F.sum((F.col("mr") - mean) ** 2)).first()[0]
        by_row = row_mean.join(cross.groupBy("r").agg(F.sum(F.col("w") * (F.col("ms") - mean)).alias("x")), "r", "left").na.fill(0.0)
        by_row, _ = materialise(by_row.select("r", ((F.col("qr") - m * F.col("mr") ** 2 - 2 * F.col("x") + spread_s) / m).alias("h")), "residue")
        by_col = col_mean.join(cross.groupBy("s").agg(F.sum(F.col("w") * (F.col("mr") - mean)).alias("x")), "s", "left").na.fill(0.0)
        by_col, _ = materialise(by_col.select("s", ((F.col("qs") - n * F.col("ms") ** 2 - 2 * F.col("x") + spread_r) / n).alias("h")), "residue")
        value = by_row.agg(F.avg("h")).first()[0]
        if value <= delta:
            break
        bad_r, bad_c = by_row.where(F.col("h") > alpha * value), by_col.where(F.col("h") > alpha * value)
        if not bad_r.limit(1).count() and not bad_c.limit(1).count():
            worst_r, worst_c = by_row.orderBy(F.desc("h"), "r").first(), by_col.orderBy(F.desc("h"), "s").first()
            bad_r, bad_c = (by_row.where(F.col("r") == worst_r["r"]), by_col.limit(0)) if worst_r["h"] >= worst_c["h"] else (by_row.limit(0), by_col.where(F.col("s") == worst_c["s"]))
        rows, _ = materialise(rows.join(bad_r.select("r"), "r", "left_anti"), "kept")
        cols, _ = materialise(cols.join(bad_c.select("s"), "s", "left_anti"), "kept")
    members = rows.select(F.lit("r").alias("side"), F.col("r").alias("id")).unionByName(cols.select(F.lit("s").alias("side"), F.col("s").alias("id")))
    return members, float(value)


def cocluster_info(edges: DataFrame, k: int, l: int, rounds: int = 20, seed: int = 42) -> tuple[DataFrame, list[float]]:  # noqa: E741
    """side, id, cluster of k row and l column clusters, and the mutual information kept each round.

    The table is read as a joint distribution. Rows, then columns, move to the cluster whose
    distribution is nearest in relative entropy, so the kept information does not fall.
    """
    spark = edges.sparkSession
    total = edges.agg(F.sum("w")).first()[0] or 1.0
    p, _ = materialise(edges.groupBy("r", "s").agg((F.sum("w") / total).alias("p")), "joint")
    rows, _ = materialise(p.select("r").distinct().withColumn("x", F.pmod(F.xxhash64("r", F.lit(seed)), F.lit(k)).cast("int")), "rows")
    cols, _ = materialise(p.select("s").distinct().withColumn("y", F.pmod(F.xxhash64("s", F.lit(seed)), F.lit(l)).cast("int")), "cols")
    every_x, every_y = spark.range(k).select(F.col("id").cast("int").alias("x")), spark.range(l).select(F.col("id").cast("int").alias("y"))
    kept: list[float] = []

    def block(rows, cols):
        return p.join(rows, "r").join(cols, "s").groupBy("x", "y").agg(F.sum("p").alias("q"))

    for _ in range(rounds):
        for side in ("r", "s"):
            q = every_x.join(every_y).join(block(rows, cols), ["x", "y"], "left").na.fill(0.0).withColumn("q", F.col("q") + 1e-12)
            mine, other = ("x", "y") if side == "r" else ("y", "x")
            cost = q.withColumn("g", -F.log(F.col("q") / F.sum("q").over(Window.partitionBy(mine)))).select("x", "y", "g")
            member = p.join(cols if side == "r" else rows, "s" if side == "r" else "r").groupBy(side, other).agg(F.sum("p").alias("m"))
            scored = member.join(F.broadcast(cost), other).groupBy(side, mine).agg(F.sum(F.col("m") * F.col("g")).alias("c"))
            best = scored.groupBy(side).agg(F.min(F.struct(F.round("c", 12).alias("c"), mine)).alias("b")).select(side, F.col(f"b.{mine}").alias(mine))
            if side == "r":
                rows, _ = materialise(best, "rows")
            else:
                cols, _ = materialise(best, "cols")
        q = block(rows, cols)
        qx, qy = q.groupBy("x").agg(F.sum("q").alias("qx")), q.groupBy("y").agg(F.sum("q").alias("qy"))
        kept.append(q.join(qx, "x").join(qy, "y").agg(F.sum(F.col("q") * F.log(F.col("q") / (F.col("qx") * F.col("qy"))))).first()[0] or 0.0)
        if len(kept) > 1 and kept[-1] - kept[-2] < 1e-9:
            break
    return rows.select(F.lit("r").alias("side"), F.col("r").alias("id"), (F.col("x") + 1).alias("cluster")).unionByName(cols.select(F.lit("s").alias("side"), F.col("s").alias("id"), (F.col("y") + 1).alias("cluster"))), kept
