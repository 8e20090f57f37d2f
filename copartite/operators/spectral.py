"""Truncated singular value decomposition of a normalised edge table.

Of a degree-normalised connected graph the first pair is known: the roots of the degrees. Only the
following pairs are sought. Backends: `gram` solves the smaller side's product on the driver
(bounded); `packed` holds the vectors of the smaller side on the driver and the edges as packed rows,
without joins; `subspace` keeps a block of vectors as columns and needs two joins and sums a sweep, for
any size; `mllib` and `local` serve comparison and tests. Signs are fixed: the
largest entry on the row side is positive, of equal ones that of the least id.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from copartite.operators import graph, packed
from copartite.storage import materialise, release

GRAM_SIDE = 4096
GRAM_PRODUCTS = 10**10
LOCAL_EDGES = 5_000_000
#: Cells of a matrix on the driver; number of dense products that take as long as one that a join makes.
LOCAL_CELLS = 200_000_000
BLOCK_GAIN = 500
#: Rows of a dense block.
BLOCK_ROWS = 512


def vector_count(k: int) -> int:
    """Vectors that k clusters need: the least l with 2**l >= k."""
    if k < 1:
        raise ValueError("k must be 1 or more")
    return (k - 1).bit_length()


@dataclass
class Factors:
    """sigma[j] and, as a table (side, id, v0 ... v{q-1}), the vectors j of both sides."""

    sigma: np.ndarray
    vectors: DataFrame

    @property
    def columns(self) -> list[str]:
        return [f"v{j}" for j in range(len(self.sigma))]

    def long(self) -> DataFrame:
        """side, id, dim (from 1), value."""
        pairs = F.explode(F.array(*(F.struct(F.lit(j + 1).alias("dim"), F.col(c).alias("value")) for j, c in enumerate(self.columns))))
        return self.vectors.select("side", "id", pairs.alias("x")).select("side", "id", "x.dim", "x.value")


def choose_backend(edges: DataFrame, degrees: DataFrame | None = None) -> str:
    """`gram` where the smaller side and the work are bounded, in one pass over the degrees.

    With degrees (side, id, d, n), which scaled the edges, none is needed, and a larger side goes to
    `packed` as far as that is bounded."""
    rows, cols, products = _sizes(edges, degrees)
    if min(rows, cols) <= GRAM_SIDE and _work(rows, cols, products) <= GRAM_PRODUCTS:
        return "gram"
    return "packed" if degrees is not None and min(rows, cols) <= packed.PACKED_SIDE else "subspace"


def _sizes(edges: DataFrame, degrees: DataFrame | None = None) -> tuple[int, int, int]:
    """Rows, columns, and pairs of cells that share a member of the larger side."""
    counts = graph.degrees(edges.withColumn("w", F.lit(1.0))).withColumnRenamed("d", "n") if degrees is None else degrees
    found = counts.groupBy("side").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("n") * F.col("n")).alias("q")).collect()
    by = {r["side"]: (r["n"], int(r["q"])) for r in found}
    (rows, of_rows), (cols, of_cols) = by.get("r", (0, 0)), by.get("s", (0, 0))
    return rows, cols, of_rows if cols <= rows else of_cols


def _work(rows: int, cols: int, products: int) -> float:
    """Products as a join makes them, or their equal in dense blocks, whichever is less."""
    return min(products, max(rows, cols) * min(rows, cols) ** 2 / BLOCK_GAIN)


def svd(normalised: DataFrame, n_vectors: int, backend: str = "auto", seed: int = 42, **options) -> Factors:
    """The first n_vectors pairs of the table (r, s, w, wn), the known first one included."""
    backend = choose_backend(normalised) if backend == "auto" else backend
    work = {"gram": _gram, "packed": _packed, "subspace": _subspace, "mllib": _mllib, "local": _local}[backend]
    return _fix_signs(work(normalised, n_vectors, seed, **options))


def _fix_signs(found: Factors) -> Factors:
    rows = found.vectors.where("side = 'r'")
    flips = rows.agg(*(F.min(F.struct((-F.round(F.abs(c), 9)).alias("size"), "id", F.signum(F.round(c, 9)).alias("sign"))).alias(c) for c in found.columns)).first()
    signed = [F.when(F.lit(flips[c] is not None and flips[c]["sign"] < 0), -F.col(c)).otherwise(F.col(c)).alias(c) for c in found.columns]
    return Factors(found.sigma, found.vectors.select("side", "id", *signed))


def _other_side(normalised: DataFrame, known: DataFrame, side: str, sigma: np.ndarray) -> DataFrame:
    """Vectors of the side not known: one pass over the edges, divided by sigma."""
    mine, other = ("r", "s") if side == "r" else ("s", "r")
    sums = [(F.sum(F.col("wn") * F.col(f"v{j}")) / float(x) if x > 1e-8 else F.lit(0.0)).alias(f"v{j}") for j, x in enumerate(sigma)]
    return normalised.join(known.withColumnRenamed("id", other), other).groupBy(F.col(mine).alias("id")).agg(*sums).select(F.lit(side).alias("side"), "id", *(f"v{j}" for j in range(len(sigma))))


def gram(normalised: DataFrame, side: str = "s") -> DataFrame:
    """a, b, g: products of the columns (side 's') or rows (side 'r'), a <= b."""
    shared = "r" if side == "s" else "s"
    left = normalised.select(F.col(shared).alias("x"), F.col(side).alias("a"), F.col("wn").alias("wa"))
    right = normalised.select(F.col(shared).alias("x"), F.col(side).alias("b"), F.col("wn").alias("wb"))
    return left.join(right, "x").where("a <= b").groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("g"))


def _gram_blocks(normalised: DataFrame, side: str, ids: list[str]) -> np.ndarray:
    """The products of one bounded side, summed over dense blocks of the other: cells are dealt by
    the other side, so that a block has whole rows, and each task sums its blocks before it passes
    them on."""
    spark = normalised.sparkSession
    shared, n = "r" if side == "s" else "s", len(ids)
    numbers = spark.createDataFrame([(x, i) for i, x in enumerate(ids)], "id string, i int")
    cells = normalised.join(F.broadcast(numbers), F.col(side) == F.col("id")).select(F.col(shared).alias("x"), "i", "wn")

    def blocks(batches):
        total, last, number = np.zeros((n, n)), None, -1
        block = np.zeros((BLOCK_ROWS, n))
        for batch in batches:
            if not batch.num_rows:
                continue
            x = batch.column(0).dictionary_encode()
            code, names = x.indices.to_numpy(), x.dictionary
            new = np.flatnonzero(np.diff(code, prepend=-1))
            i, w = batch.column(1).to_numpy(), batch.column(2).to_numpy()
            for a, b in zip(new, np.append(new[1:], len(code)), strict=True):
                name = names[int(code[a])].as_py()
                if name != last:
                    last, number = name, number + 1
                    if number == BLOCK_ROWS:
                        total += block.T @ block
                        block[:], number = 0, 0
                np.add.at(block[number], i[a:b], w[a:b])
        total += block.T @ block
        for a in range(0, n, 256):
            rows = [k for k in range(a, min(n, a + 256)) if total[k].any()]
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int32()), pa.array([total[k].tobytes() for k in rows], pa.binary())], ["i", "sums"])

    def add(table: pa.Table) -> pa.Table:
        sums = sum(np.frombuffer(x, np.float64) for x in table.column("sums").to_pylist())
        return pa.table([table.column("i").slice(0, 1), pa.array([sums.tobytes()], pa.binary())], ["i", "sums"])

    parts = cells.repartition("x").sortWithinPartitions("x").mapInArrow(blocks, "i int, sums binary")
    out = np.zeros((n, n))
    for r in parts.groupBy("i").applyInArrow(add, "i int, sums binary").collect():  # a bounded side
        out[r["i"]] = np.frombuffer(r["sums"], np.float64)
    return out


def _gram(normalised: DataFrame, n_vectors: int, seed: int, side: str | None = None) -> Factors:
    n_rows, n_cols, products = _sizes(normalised)
    side = side or ("s" if n_cols <= n_rows else "r")
    if (n_cols if side == "s" else n_rows) > GRAM_SIDE:
        raise ValueError(f"the product's side exceeds {GRAM_SIDE}; use the subspace backend")
    spark = normalised.sparkSession
    ids = sorted(r[0] for r in normalised.select(side).distinct().collect())
    if _work(n_rows, n_cols, products) < products:
        g = _gram_blocks(normalised, side, ids)
    else:
        cells = gram(normalised, side).toPandas()
        place = {x: i for i, x in enumerate(ids)}
        g = np.zeros((len(ids), len(ids)))
        a, b = cells["a"].map(place).to_numpy(int), cells["b"].map(place).to_numpy(int)
        g[a, b] = g[b, a] = cells["g"].to_numpy(float)
    values, vectors = np.linalg.eigh(g)
    order = np.argsort(values)[::-1][:n_vectors]
    sigma = np.sqrt(np.clip(values[order], 0, None))
    sigma = np.where(sigma < 1e-7, 0.0, sigma)
    known = spark.createDataFrame([(x, *map(float, vectors[i, order])) for i, x in enumerate(ids)], "id string, " + ", ".join(f"v{j} double" for j in range(len(sigma))))
    other = "r" if side == "s" else "s"
    return Factors(sigma, known.select(F.lit(side).alias("side"), "*").unionByName(_other_side(normalised, known, other, sigma)))


def _dense(normalised: DataFrame, cap: int):
    rows = normalised.select("r", "s", "wn").limit(cap + 1).toPandas()
    if len(rows) > cap:
        raise ValueError(f"more than {cap} edges; this backend collects them")
    r, s = sorted(set(rows["r"])), sorted(set(rows["s"]))
    if len(r) * len(s) > LOCAL_CELLS:
        raise ValueError(f"more than {LOCAL_CELLS} cells; this backend holds a matrix")
    a = np.zeros((len(r), len(s)))
    at_r, at_s = {x: i for i, x in enumerate(r)}, {x: i for i, x in enumerate(s)}
    np.add.at(a, (rows["r"].map(at_r).to_numpy(int), rows["s"].map(at_s).to_numpy(int)), rows["wn"].to_numpy(float))
    return r, s, a


def _local(normalised: DataFrame, n_vectors: int, seed: int, cap: int = LOCAL_EDGES) -> Factors:
    r, s, a = _dense(normalised, cap)
    u, sigma, vt = np.linalg.svd(a, full_matrices=False)
    n = min(n_vectors, len(sigma))
    rows = [("r", x, *map(float, u[i, :n])) for i, x in enumerate(r)] + [("s", x, *map(float, vt[:n, i])) for i, x in enumerate(s)]
    schema = "side string, id string, " + ", ".join(f"v{j} double" for j in range(n))
    return Factors(np.where(sigma[:n] < 1e-12, 0.0, sigma[:n]), normalised.sparkSession.createDataFrame(rows, schema))


def _mllib(normalised: DataFrame, n_vectors: int, seed: int) -> Factors:
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import IndexedRow, IndexedRowMatrix

    spark = normalised.sparkSession
    ids = [x["s"] for x in normalised.select("s").distinct().orderBy("s").limit(GRAM_SIDE + 1).collect()]
    if len(ids) > GRAM_SIDE:
        raise ValueError(f"more than {GRAM_SIDE} columns; use the subspace backend")
    places = spark.createDataFrame([(x, i) for i, x in enumerate(ids)], "s string, i int")
    rows = normalised.join(F.broadcast(places), "s").groupBy("r").agg(F.array_sort(F.collect_list(F.struct("i", "wn"))).alias("cells"))
    n = len(ids)
    matrix = IndexedRowMatrix(rows.select("cells").rdd.map(lambda x: IndexedRow(0, Vectors.sparse(n, [(c["i"], c["wn"]) for c in x["cells"]]))))
    found = matrix.toRowMatrix().computeSVD(min(n_vectors, n), computeU=False)
    sigma, v = np.array(found.s.toArray()), found.V.toArray()
    known = spark.createDataFrame([(x, *map(float, v[i])) for i, x in enumerate(ids)], "id string, " + ", ".join(f"v{j} double" for j in range(len(sigma))))
    return Factors(sigma, known.select(F.lit("s").alias("side"), "*").unionByName(_other_side(normalised, known, "r", sigma)))


def _products(table: DataFrame, names: list[str]) -> np.ndarray:
    """All inner products of the columns, one small row."""
    pairs = [(i, j) for i in range(len(names)) for j in range(i, len(names))]
    row = table.agg(*(F.sum(F.col(names[i]) * F.col(names[j])).alias(f"p{i}_{j}") for i, j in pairs)).first()
    out = np.zeros((len(names), len(names)))
    for i, j in pairs:
        out[i, j] = out[j, i] = row[f"p{i}_{j}"] or 0.0
    return out


def _packed(edges: DataFrame, n_vectors: int, seed: int, degrees: DataFrame | None = None) -> Factors:
    """Of edges (r, s, w) as scaled by their degrees; a column wn is not read."""
    return Factors(*packed.factor(edges, n_vectors, seed, graph.degrees(edges) if degrees is None else degrees))


def _combine(names: list[str], matrix: np.ndarray, to: list[str]):
    """Columns to = names x matrix."""
    return [reduce(lambda a, b: a + b, [F.col(n) * float(matrix[i, j]) for i, n in enumerate(names)]).alias(t) for j, t in enumerate(to)]


def _subspace(normalised: DataFrame, n_vectors: int, seed: int, guard: int = 4, sweeps: int = 300, tolerance: float = 1e-10, every: int = 4) -> Factors:
    """Block iteration with the known pair removed; each sweep shuffles two sums of edge products."""
    edges, edge_path = materialise(normalised.select("r", "s", "w", "wn"), "normalised")
    spark = edges.sparkSession
    volume = edges.agg(F.sum("w")).first()[0]
    rows, row_path = materialise(graph.row_degrees(edges).select("r", F.sqrt(F.col("d") / volume).alias("known")), "rows")
    cols, col_path = materialise(graph.col_degrees(edges).select("s", F.sqrt(F.col("d") / volume).alias("known")), "cols")
    wanted = n_vectors - 1
    small = min(rows.count(), cols.count()) - 1
    q = max(1, min(wanted + guard, small)) if small > 0 else 0
    if wanted <= 0 or q == 0:
        first = rows.select(F.lit("r").alias("side"), F.col("r").alias("id"), F.col("known").alias("v0")).unionByName(cols.select(F.lit("s").alias("side"), F.col("s").alias("id"), F.col("known").alias("v0")))
        return Factors(np.array([1.0]), first)
    x, y = [f"x{j}" for j in range(q)], [f"y{j}" for j in range(q)]

    def without_known(table: DataFrame, names: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """In one pass: shares of the known vector in each column, and products of what is left."""
        g = _products(table, ["known", *names])
        return g[0, 1:], g[1:, 1:] - np.outer(g[0, 1:], g[0, 1:])

    def turned(table: DataFrame, names: list[str], shares: np.ndarray, turn: np.ndarray, to: list[str]) -> list:
        """Columns (names - known * shares) x turn."""
        return _combine(["known", *names], np.vstack([-(shares @ turn), turn]), to)

    def orthonormal(table: DataFrame, names: list[str]) -> DataFrame:
        shares, g = without_known(table, names)
        values, vectors = np.linalg.eigh(g)
        good = np.where(values > max(values.max(), 0) * 1e-14 + 1e-300, 1 / np.sqrt(np.maximum(values, 1e-300)), 0.0)
        keep = [c for c in table.columns if c not in names]
        return table.select(*keep, *turned(table, names, shares, vectors * good, names))

    start, path = materialise(cols.select("s", "known", *((F.xxhash64("s", F.lit(seed), F.lit(j)) / float(2**63)).alias(n) for j, n in enumerate(x))), "block")
    block = orthonormal(start, x)
    before = np.zeros(q)
    for sweep in range(sweeps):
        up = edges.join(block.select("s", *x), "s").groupBy("r").agg(*(F.sum(F.col("wn") * F.col(a)).alias(b) for a, b in zip(x, y, strict=True)))
        up, up_path = materialise(up.join(rows, "r"), "block")
        shares, g = without_known(up, y)
        values, turn = np.linalg.eigh(g)
        sigma = np.sqrt(np.clip(values[::-1], 0, None))
        turn = turn[:, ::-1]
        if np.abs(sigma[:wanted] - before[:wanted]).max() < tolerance or sweep == sweeps - 1:
            break
        before = sigma
        own = up.select("r", *turned(up, y, shares, np.eye(q), y))
        down = edges.join(own, "r").groupBy("s").agg(*(F.sum(F.col("wn") * F.col(b)).alias(a) for a, b in zip(x, y, strict=True)))
        new, new_path = materialise(down.join(cols, "s"), "block")
        block = orthonormal(new, x)
        if sweep % every == every - 1:
            release(spark, path, up_path)
        path = new_path
    n = min(wanted, q)
    sigma = np.where(sigma[:n] < 1e-9, 0.0, sigma[:n])
    names = [f"v{j + 1}" for j in range(n)]
    right = block.select(F.lit("s").alias("side"), F.col("s").alias("id"), F.col("known").alias("v0"), *_combine(x, turn[:, :n], names))
    scale = np.where(sigma > 1e-9, 1 / np.maximum(sigma, 1e-9), 0.0)
    left = up.select(F.lit("r").alias("side"), F.col("r").alias("id"), F.col("known").alias("v0"), *turned(up, y, shares, turn[:, :n] * scale, names))
    return Factors(np.concatenate(([1.0], sigma)), left.unionByName(right))


def leading_pair(edges: DataFrame) -> DataFrame:
    """side, id, value of the first pair in closed form: the root of degree over volume."""
    volume = edges.agg(F.sum("w").alias("volume"))
    return graph.degrees(edges).join(F.broadcast(volume)).select("side", "id", F.sqrt(F.col("d") / F.col("volume")).alias("value"))


def squared_sum(normalised: DataFrame) -> DataFrame:
    """One row: the sum of all squared singular values, which is that of the squared entries."""
    return normalised.agg(F.sum(F.col("wn") * F.col("wn")).alias("sigma_square_sum"))


def residuals(normalised: DataFrame, found: Factors) -> list[float]:
    """Norms of A v - sigma u, one a pair."""
    names = found.columns
    v = found.vectors.where("side = 's'").select(F.col("id").alias("s"), *names)
    u = found.vectors.where("side = 'r'").select(F.col("id").alias("r"), *(F.col(c).alias(f"u_{c}") for c in names))
    made = normalised.join(v, "s").groupBy("r").agg(*(F.sum(F.col("wn") * F.col(c)).alias(c) for c in names)).join(u, "r")
    row = made.agg(*(F.sqrt(F.sum((F.col(c) - F.col(f"u_{c}") * float(x)) ** 2)).alias(c) for c, x in zip(names, found.sigma, strict=True))).first()
    return [row[c] or 0.0 for c in names]
