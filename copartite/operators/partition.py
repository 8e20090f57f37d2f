"""Joint clusters of rows and columns: embedding, k-means, canonical labels, and variants."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.ml.clustering import KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame, functions as F

from copartite.operators import graph, spectral
from copartite.storage import materialise, release

#: Points whose k-means is solved on the driver, column by column.
LOCAL_POINTS = 2_000_000
#: Points of a packed block where they are more.
BLOCK_POINTS = 1 << 15


def joint_embedding(found: spectral.Factors, edges: DataFrame, n_dims: int, by_degree: bool = True, deg: DataFrame | None = None) -> DataFrame:
    """side, id, z (array): vectors 2 ... n_dims + 1 of both sides, over the root of the own degree."""
    names = found.columns[1 : n_dims + 1]
    deg = graph.degrees(edges) if deg is None else deg.select("side", "id", "d")
    over = F.sqrt("d") if by_degree else F.lit(1.0)
    return found.vectors.join(deg, ["side", "id"]).select("side", "id", F.array(*(F.col(c) / over for c in names)).cast("array<double>").alias("z"))


@dataclass
class Partition:
    """labels (side, id, cluster 1..k), the centroids in the same order, and the sum of squares."""

    labels: DataFrame
    centroids: np.ndarray
    sse: float


def _gaps(columns: list[np.ndarray], centre: np.ndarray) -> np.ndarray:
    """Squared distances of points, given column by column, from a centre."""
    total = np.zeros(len(columns[0]) if columns else 0)
    for x, c in zip(columns, centre, strict=True):
        total += (x - c) ** 2
    return total


def _unit(squares: float) -> float:
    """A power of two near the root of a mean square, over which coordinates keep their digits."""
    return 2.0 ** round(np.log2(squares) / 2) if squares > 0 else 1.0


def _cut(x: np.ndarray) -> np.ndarray:
    """Centres of the two clusters of numbers that have the least sum of squares of all; of equal cuts the lowest."""
    x = np.sort(x)
    middle = x.mean()
    at = np.flatnonzero(np.diff(x) > 0) + 1
    if not len(at):
        return np.array([[middle], [middle]])
    below = np.cumsum(x - middle)[at - 1]  # above lies as much, with the other sign
    between = below**2 / at + below**2 / (len(x) - at)
    best = np.argmax(between >= between.max() * (1 - 1e-9))
    return middle + np.array([[below[best] / at[best]], [-below[best] / (len(x) - at[best])]])


def _one_by_one(columns: list[np.ndarray], label: np.ndarray, centres: np.ndarray) -> np.ndarray:
    """Centres after moves of single points, the best first, while one lessens the sum of squares.

    Where each point is at its nearest centre such moves may still be left, as they take the centres
    along; the gain of one falls with the square of the number of points, so that many points need none."""
    k = len(centres)
    n, label = np.bincount(label, minlength=k).astype(float), label.copy()
    while True:
        own = sum((x - centres[label, j]) ** 2 for j, x in enumerate(columns))
        gain, to = np.full(len(label), -np.inf), np.zeros(len(label), np.int32)
        for c in range(k):
            less = np.where(label == c, -np.inf, -_gaps(columns, centres[c]) * n[c] / (n[c] + 1))
            better = less > gain
            gain[better], to[better] = less[better], c
        many = n[label]
        gain += np.where(many > 1, own * many / np.maximum(many - 1, 1), 0.0)
        i = int(gain.argmax())
        if not gain[i] > 1e-9 * own.sum():
            return centres
        a, b = label[i], to[i]
        point = np.array([x[i] for x in columns])
        centres = centres.copy()
        centres[a], centres[b] = (centres[a] * n[a] - point) / (n[a] - 1), (centres[b] * n[b] + point) / (n[b] + 1)
        n[a], n[b], label[i] = n[a] - 1, n[b] + 1, b


def _lloyd(points: np.ndarray, k: int, seed: int, restarts: int, rounds: int = 100) -> tuple[np.ndarray, float]:
    """Centres and sum of squares: exact for two clusters of numbers, else the least of seeded restarts."""
    unit = _unit(float((points**2).sum(1).mean()))
    columns = [np.ascontiguousarray(x) / unit for x in points.T] or [np.zeros(len(points))]
    points = np.column_stack(columns)
    if k == 2 and len(columns) == 1:
        centres = _cut(columns[0])
        return centres * unit, float(np.minimum(_gaps(columns, centres[0]), _gaps(columns, centres[1])).sum()) * unit**2
    best: tuple[float, np.ndarray] | None = None
    for attempt in range(restarts):
        draw = np.random.default_rng(seed + attempt)
        centres = points[[draw.integers(len(points))]]
        gap = _gaps(columns, centres[0])
        while len(centres) < k:
            total = gap.sum()
            centres = np.vstack([centres, points[draw.choice(len(points), p=gap / total) if total > 0 else draw.integers(len(points))]])
            gap = np.minimum(gap, _gaps(columns, centres[-1]))
        for _ in range(rounds):
            label = _label(columns, centres)
            n = np.bincount(label, minlength=k)
            sums = np.column_stack([np.bincount(label, x, k) for x in columns])
            moved = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], centres)
            if np.abs(moved - centres).max() < 1e-12:
                centres = _one_by_one(columns, label, centres)
                label = _label(columns, centres)
                break
            centres = moved
        sse = sum(float(((x - centres[label, j]) ** 2).sum()) for j, x in enumerate(columns))
        if best is None or sse < best[0] * (1 - 1e-9):
            best = (sse, centres)
    return best[1] * unit, best[0] * unit**2


def _label(columns: list[np.ndarray], centres: np.ndarray) -> np.ndarray:
    """The nearest centre of each point, of equal ones the first."""
    near, label = np.round(_gaps(columns, centres[0]), 9), np.zeros(len(columns[0]), np.int32)
    for c in range(1, len(centres)):
        own = np.round(_gaps(columns, centres[c]), 9)
        closer = own < near
        near[closer], label[closer] = own[closer], c
    return label


def _drawn(mark: np.ndarray, attempt: int, turn: int) -> np.ndarray:
    """A number in (0, 1) for each mark, another one at each attempt and turn."""
    x = mark.view(np.uint64) + np.uint64((0x9E3779B97F4A7C15 * (attempt * 1024 + turn + 1)) % 2**64)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(float) / 2.0**53 + 2.0**-54


def _packed_points(unit: float):
    """Points (z, mark) as blocks: their number, coordinates column by column over unit, marks."""

    def work(batches):
        for batch in batches:
            for a in range(0, batch.num_rows, BLOCK_POINTS):
                part = batch.slice(a, BLOCK_POINTS)
                n = part.num_rows
                columns = part.column(0).flatten().to_numpy(zero_copy_only=False).reshape(n, -1).T / unit
                yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([columns.tobytes()], pa.binary()), pa.array([part.column(1).to_numpy().tobytes()], pa.binary())], ["n", "cells", "marks"])

    return work


def _spread_lloyd(z: DataFrame, n: int, k: int, seed: int, restarts: int, rounds: int = 100) -> tuple[np.ndarray, float]:
    """As _lloyd, for points that stay in the tasks: a pass serves all restarts and returns their sums.

    A first centre is drawn as the least of exponential numbers, one a point, over the point's
    weight, which needs no second pass. There are no moves of single points; with so many, they gain next to nothing."""
    unit = _unit(float(z.agg(F.sum(F.aggregate("z", F.lit(0.0), lambda t, x: t + x * x))).first()[0] or 0.0) / n)
    marked = z.select("z", F.xxhash64("side", "id", F.lit(seed)).alias("mark"))
    blocks, path = materialise(marked.mapInArrow(_packed_points(unit), "n long, cells binary, marks binary"), "points")

    def over(function, schema: str, marks: bool) -> list:
        """What function(columns, marks) adds up to, one row a task."""

        def work(batches):
            def opened():
                for batch in batches:
                    for row in zip(*batch.columns, strict=True):
                        size = row[0].as_py()
                        yield list(np.frombuffer(row[1].as_py(), np.float64).reshape(-1, size)) or [np.zeros(size)], np.frombuffer(row[2].as_py(), np.int64) if marks else None

            yield from function(opened())

        return blocks.select("n", "cells", *(["marks"] if marks else [])).mapInArrow(work, schema).collect()  # a row a task and restart

    def draw(centres: list[np.ndarray], turn: int) -> list[np.ndarray]:
        """For each restart its centres and a point drawn in proportion to the squared distance from the nearest one."""

        def work(opened):
            best = [(np.inf, 0, b"")] * restarts
            for columns, mark in opened:
                for a in range(restarts):
                    gap = np.min([_gaps(columns, c) for c in centres[a]], 0) if turn else np.ones(len(mark))
                    wait = np.where(gap > 0, -np.log(_drawn(mark, a, turn)) / np.where(gap > 0, gap, 1), 1e300)
                    i = int(wait.argmin())
                    best[a] = min(best[a], (float(wait[i]), int(mark[i]), np.array([x[i] for x in columns]).tobytes()))
            if best[0][0] < np.inf:
                yield pa.RecordBatch.from_arrays([pa.array(range(restarts), pa.int32()), *(pa.array([b[j] for b in best], t) for j, t in enumerate((pa.float64(), pa.int64(), pa.binary())))], ["a", "wait", "mark", "point"])

        found: dict[int, tuple] = {}
        for r in over(work, "a int, wait double, mark long, point binary", True):
            found[r["a"]] = min(found.get(r["a"], (np.inf,)), (r["wait"], r["mark"], bytes(r["point"])))
        return [np.vstack([centres[a], np.frombuffer(found[a][2])[None, :]]) if turn else np.frombuffer(found[a][2])[None, :] for a in range(restarts)]

    def summed(centres: dict[int, np.ndarray]) -> dict[int, tuple[np.ndarray, np.ndarray, float]]:
        """For each restart: number and sum of the points of each centre, and the sum of squares."""

        def work(opened):
            total = {}
            for columns, _ in opened:
                for a, own in centres.items():
                    label = _label(columns, own)
                    parts = [np.bincount(label, minlength=k).astype(float), *(np.bincount(label, x, k) for x in columns)]
                    parts.append(np.append(sum(float(((x - own[label, j]) ** 2).sum()) for j, x in enumerate(columns)), np.zeros(k - 1)))
                    total[a] = total[a] + parts if a in total else np.array(parts)
            if total:
                yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([t.tobytes() for t in total.values()], pa.binary())], ["a", "sums"])

        out: dict[int, np.ndarray] = {}
        for r in over(work, "a int, sums binary", False):
            out[r["a"]] = out.get(r["a"], 0) + np.frombuffer(r["sums"]).reshape(-1, k)
        return {a: (t[0], t[1:-1].T, float(t[-1, 0])) for a, t in out.items()}

    drawn = [np.zeros((0, 0))] * restarts
    for turn in range(k):
        drawn = draw(drawn, turn)
    centres, sse, going = dict(enumerate(drawn)), {}, list(range(restarts))
    for _ in range(rounds):
        still = []
        for a, (many, sums, squares) in sorted(summed({a: centres[a] for a in going}).items()):
            moved = np.where(many[:, None] > 0, sums / np.maximum(many, 1)[:, None], centres[a])
            sse[a] = squares
            if np.abs(moved - centres[a]).max(initial=0) >= 1e-12:
                still.append(a)
                centres[a] = moved
        going = still
        if not going:
            break
    if going:
        sse |= {a: squares for a, (_, _, squares) in summed({a: centres[a] for a in going}).items()}
    release(z.sparkSession, path)
    best = 0
    for a in range(1, restarts):
        if sse[a] < sse[best] * (1 - 1e-9):
            best = a
    return centres[best] * unit, sse[best] * unit**2


def kmeans(z: DataFrame, k: int, seed: int = 42, restarts: int = 10, backend: str = "auto") -> Partition:
    """Least sum of squares over seeded restarts; a point at equal distance goes to the lower cluster.

    Up to LOCAL_POINTS points are solved on the driver, more in the tasks (spread); `spark` is Spark's k-means.
    """
    n = z.count()
    if k < 1 or n == 0:
        raise ValueError("k-means needs points and k of 1 or more")
    if backend == "auto":
        backend = "local" if n <= LOCAL_POINTS else "spread"
    if backend == "local":
        rows = z.orderBy("side", "id").select("z").toArrow().column("z").combine_chunks()
        centres, _ = _lloyd(rows.values.to_numpy().reshape(n, -1), min(k, n), seed, restarts)
    elif backend == "spread":
        centres, _ = _spread_lloyd(z, n, min(k, n), seed, restarts)
    else:
        points = z.select(array_to_vector("z").alias("features"))
        points, _ = materialise(points.select("features"), "points")
        fits = [KMeans(k=k, seed=seed + i, initMode="k-means||", initSteps=5, tol=1e-6, maxIter=100).fit(points) for i in range(restarts)]
        best = min(fits, key=lambda m: m.summary.trainingCost)
        centres = np.array(best.clusterCenters())
    return canonical(z, centres)


def _nearest(z: DataFrame, centres: np.ndarray) -> DataFrame:
    """z with c (the nearest centre, the lower of equal ones), nearest and second squared distances."""
    unit = _unit(float((centres**2).sum(1).max())) ** 2
    gaps = [F.round(sum(((F.element_at("z", d + 1) - float(x)) ** 2 for d, x in enumerate(c)), F.lit(0.0)) / unit, 9) * unit for c in centres]
    by_gap = F.array_sort(F.array(*(F.struct(g.alias("gap"), F.lit(i).alias("c")) for i, g in enumerate(gaps))))
    return z.withColumn("_near", by_gap).select("side", "id", "z", F.col("_near")[0]["c"].alias("c"), F.col("_near")[0]["gap"].alias("gap"), F.expr("get(_near, 1).gap").alias("next_gap"))


def canonical(z: DataFrame, centres: np.ndarray) -> Partition:
    """Clusters numbered by their first member, rows before columns; empty ones come last."""
    first = {r["c"]: (r["m"]["side"], r["m"]["id"]) for r in _nearest(z, centres).groupBy("c").agg(F.min(F.struct("side", "id")).alias("m")).collect()}
    order = sorted(range(len(centres)), key=lambda c: (0, *first[c]) if c in first else (1, str(c)))
    centres = centres[order]
    # a tie goes to the lower canonical number, so points are placed once more
    near = _nearest(z, centres)
    sse = near.agg(F.sum("gap")).first()[0] or 0.0
    return Partition(near.select("side", "id", (F.col("c") + 1).alias("cluster")), centres, float(sse))


def ambiguous(z: DataFrame, centres: np.ndarray, eps: float = 1e-3) -> DataFrame:
    """Members whose two nearest centres are almost equally far: side, id, gap, next_gap."""
    return _nearest(z, centres).where(F.sqrt("next_gap") - F.sqrt("gap") <= eps).select("side", "id", "gap", "next_gap")


@dataclass
class CoClusters:
    """A fitted partition of both sides."""

    k: int
    edges: DataFrame
    factors: spectral.Factors
    embedding: DataFrame
    partition: Partition

    @property
    def labels(self) -> DataFrame:
        return self.partition.labels

    def cluster_sizes(self) -> DataFrame:
        """cluster, n_rows, n_cols; clusters without members are reported too."""
        every = self.edges.sparkSession.range(1, self.k + 1).select(F.col("id").cast("int").alias("cluster"))
        counts = self.labels.groupBy("cluster").agg(F.count_if(F.col("side") == "r").alias("n_rows"), F.count_if(F.col("side") == "s").alias("n_cols"))
        return every.join(counts, "cluster", "left").na.fill(0, ["n_rows", "n_cols"])

    def ambiguous(self, eps: float = 1e-3) -> DataFrame:
        return ambiguous(self.embedding, self.partition.centroids, eps)


def cocluster_many(edges: DataFrame, ks: tuple[int, ...] = (2, 3, 4), dims: int | None = None, backend: str = "auto", scheme: str = "degree", seed: int = 42, restarts: int = 10, on_disconnected: str = "warn") -> dict[int, CoClusters]:
    """One factorisation for the largest k, one k-means for each k.

    Each k uses the least l vectors with 2**l >= k unless dims is given. A disconnected graph has
    the singular value 1 several times; 'warn' reports it, 'largest' keeps the largest component,
    'split' is left to components().
    """
    edges, _ = materialise(edges.select(F.col("r").cast("string").alias("r"), F.col("s").cast("string").alias("s"), F.col("w").cast("double").alias("w")), "graph")
    if on_disconnected == "largest":
        parts = graph.components(edges)
        best = parts.groupBy("component").count().orderBy(F.desc("count"), "component").first()["component"]
        edges = edges.join(parts.where((F.col("side") == "r") & (F.col("component") == best)).select(F.col("id").alias("r")), "r", "left_semi")
    most = max(dims or spectral.vector_count(k) for k in ks)
    deg, _ = materialise(graph.counted_degrees(edges), "degrees")
    if scheme == "degree" and backend == "auto":
        backend = spectral.choose_backend(edges, deg)
    if scheme == "degree" and backend == "packed":  # it scales by the degrees as it goes
        found = spectral.svd(edges, most + 1, backend, seed, degrees=deg)
    else:
        scaled, _ = materialise(graph.normalise(edges, scheme), "scaled")
        found = spectral.svd(scaled, most + 1, backend, seed)
    found.vectors, _ = materialise(found.vectors, "vectors")
    if on_disconnected == "warn" and len(found.sigma) > 1 and scheme == "degree" and found.sigma[1] > 1 - 1e-9:
        import warnings

        warnings.warn("the graph has several components: vectors after the first tell them apart", stacklevel=2)
    out = {}
    for k in ks:
        z, _ = materialise(joint_embedding(found, edges, dims or spectral.vector_count(k), scheme == "degree", deg), "embedding")
        out[k] = CoClusters(k, edges, found, z, kmeans(z, k, seed, restarts))
    return out


def cocluster(edges: DataFrame, k: int, **options) -> CoClusters:
    return cocluster_many(edges, (k,), **options)[k]


def bipartition(edges: DataFrame, method: str = "kmeans", **options) -> DataFrame:
    """Two clusters, by k-means or by the sign of the second vector: side, id, cluster."""
    fitted = cocluster(edges, 2, **options)
    if method == "kmeans":
        return fitted.labels
    return fitted.embedding.select("side", "id", F.when(F.round(F.col("z")[0], 9) >= 0, 1).otherwise(2).alias("cluster"))


def fold_in(new_edges: DataFrame, fitted: CoClusters, n_dims: int | None = None) -> DataFrame:
    """id, cluster of new rows, placed by the columns they have: no new factorisation."""
    n_dims = n_dims or len(fitted.factors.sigma) - 1
    names = fitted.factors.columns[1 : n_dims + 1]
    cols = fitted.factors.vectors.where("side = 's'").select(F.col("id").alias("s"), *names).join(graph.col_degrees(fitted.edges).withColumnRenamed("d", "ds"), "s")
    known = new_edges.join(cols, "s")
    rows = known.groupBy("r").agg(F.sum("w").alias("dr"), *(F.sum(F.col("w") / F.sqrt("ds") * F.col(c)).alias(c) for c in names))
    scaled = [F.col(c) / (F.col("dr") * float(max(s, 1e-12))) for c, s in zip(names, fitted.factors.sigma[1:], strict=False)]
    z = rows.select(F.lit("r").alias("side"), F.col("r").alias("id"), F.array(*scaled).alias("z"))
    return _nearest(z, fitted.partition.centroids).select("id", (F.col("c") + 1).alias("cluster"))


def bisect(edges: DataFrame, k: int, **options) -> DataFrame:
    """k clusters by splitting the largest one in two, k - 1 times: side, id, cluster."""
    labels, _ = materialise(graph.degrees(edges).select("side", "id", F.lit(1).alias("cluster")), "bisect")
    for made in range(2, k + 1):
        big = labels.where("side = 'r'").groupBy("cluster").count().orderBy(F.desc("count"), "cluster").first()["cluster"]
        inside = labels.where(F.col("cluster") == big)
        own = edges.join(inside.where("side = 'r'").select(F.col("id").alias("r")), "r", "left_semi").join(inside.where("side = 's'").select(F.col("id").alias("s")), "s", "left_semi")
        if own.limit(1).count() == 0:
            break
        halves = bipartition(own, **options).where("cluster = 2").select("side", "id", F.lit(made).alias("to"))
        labels, _ = materialise(labels.join(halves, ["side", "id"], "left").select("side", "id", F.coalesce("to", "cluster").alias("cluster")), "bisect")
    return labels


def row_kmeans(edges: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """Baseline: rows alone by k-means on which columns they have (hashed, sparse), columns left for later: id, cluster."""
    from pyspark.ml.feature import HashingTF

    rows = edges.groupBy(F.col("r").alias("id")).agg(F.collect_set("s").alias("columns"))
    hashed = HashingTF(numFeatures=1 << 12, binary=True, inputCol="columns", outputCol="features").transform(rows).select("id", "features")
    fitted = KMeans(k=k, seed=seed).fit(hashed)
    return fitted.transform(hashed).select("id", (F.col("prediction") + 1).alias("cluster"))
