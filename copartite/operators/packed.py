"""Singular vectors of a degree-normalised edge table from packed rows, by a block Krylov method.

The smaller side is numbered. Edges are sorted by the larger side once and packed as whole rows:
counts, numbers of the smaller side, weights where they are not all 1. A step then needs no join: it
sends a block of vectors of the smaller side to the tasks and gets one sum a task back; up to
LOCAL_EDGES edges it stays on the driver. The basis is on the driver, BASIS vectors and BASIS_CELLS numbers at
most; when it is full, it is cut to the leading vectors that it holds (a thick restart), which loses none of them. Where only few
vectors fit, blocks are narrower: few wide steps between restarts settle later than many narrow ones.
"""

from __future__ import annotations

import warnings

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from copartite.storage import materialise, release

#: Members of the smaller side; a block of vectors of so many is what a step broadcasts.
PACKED_SIDE = 1_000_000
BASIS, BASIS_CELLS = 600, 30_000_000
#: Blocks that a basis has room for at least, before vectors beyond those wanted are taken into a block.
BASIS_BLOCKS = 11
LOCAL_EDGES = 5_000_000
#: Edges of a packed block; members of the smaller side whose sums travel together.
BLOCK_EDGES = 1 << 20
SLICE = 1 << 16

BLOCK = "ids array<string>, counts binary, codes binary, weights binary"


def _blocks(batches):
    """Whole rows of sorted (y, i, w) as packed blocks of about BLOCK_EDGES edges; a row is never cut."""

    def emit(table: pa.Table, starts: np.ndarray):
        w = table.column(2).to_numpy()
        counts = np.diff(np.append(starts, table.num_rows)).astype(np.int32)
        parts = [pa.array([table.column(0).take(pa.array(starts)).to_pylist()], pa.list_(pa.string()))]
        parts += [pa.array([x.tobytes()], pa.binary()) for x in (counts, table.column(1).to_numpy().astype(np.int32))]
        return pa.RecordBatch.from_arrays([*parts, pa.array([None if (w == 1).all() else w.tobytes()], pa.binary())], ["ids", "counts", "codes", "weights"])

    def starts_of(table: pa.Table) -> np.ndarray:
        y = table.column(0).combine_chunks()
        return np.concatenate([[0], 1 + np.flatnonzero(pc.not_equal(y[1:], y[:-1]).to_numpy(zero_copy_only=False))]).astype(np.int64)

    held, n = [], 0
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            n += batch.num_rows
        if n >= BLOCK_EDGES:
            table = pa.Table.from_batches(held)
            starts = starts_of(table)
            if len(starts) > 1:
                yield emit(table.slice(0, starts[-1]), starts[:-1])
                table = table.slice(starts[-1])
            held, n = table.to_batches(), table.num_rows
    if n:
        table = pa.Table.from_batches(held)
        yield emit(table, starts_of(table))


def _opened(counts: bytes, codes: bytes, weights: bytes | None):
    """starts, counts, codes, weights or None, and the degree of each row."""
    counts, codes = np.frombuffer(counts, np.int32), np.frombuffer(codes, np.int32)
    starts = np.concatenate([[0], np.cumsum(counts[:-1], dtype=np.int64)])
    w = None if weights is None else np.frombuffer(weights, np.float64)
    return starts, counts, codes, w, counts.astype(np.float64) if w is None else np.add.reduceat(w, starts)


def _add_product(block, x: np.ndarray, out: np.ndarray) -> None:
    """out += B'(D^-1 B x) of a block B of rows and their degrees D; x and out hold a vector a row."""
    starts, counts, codes, w, d = block
    over = np.where(d > 0, 1 / np.where(d > 0, d, 1), 0.0)
    codes = codes.astype(np.intp)  # once, not at each use
    for j in range(len(x)):
        cells = x[j][codes] if w is None else x[j][codes] * w
        back = np.repeat(np.add.reduceat(cells, starts) * over, counts)
        out[j] += np.bincount(codes, back if w is None else back * w, out.shape[1])


def _rows(block, x: np.ndarray) -> np.ndarray:
    """D^-1/2 B x of a block, a vector a row."""
    starts, _, codes, w, d = block
    over = np.where(d > 0, 1 / np.sqrt(np.where(d > 0, d, 1)), 0.0)
    return np.array([np.add.reduceat(v[codes] if w is None else v[codes] * w, starts) * over for v in x])


def _product(packed: DataFrame, edges: int):
    """The function x -> B'(D^-1 B x) over all blocks; x holds a vector a row."""
    spark = packed.sparkSession
    cells = packed.select("counts", "codes", "weights")
    if edges <= LOCAL_EDGES:
        held = [_opened(*(c.as_py() for c in row)) for row in zip(*cells.toArrow().columns, strict=True)]

        def local(x: np.ndarray) -> np.ndarray:
            out = np.zeros_like(x)
            for block in held:
                _add_product(block, x, out)
            return out

        return local

    def spread(x: np.ndarray) -> np.ndarray:
        q, n = x.shape
        sent = spark.sparkContext.broadcast(x)

        def work(batches):
            out = None
            for batch in batches:
                for row in zip(*batch.columns, strict=True):
                    out = np.zeros((q, n)) if out is None else out
                    _add_product(_opened(*(c.as_py() for c in row)), sent.value, out)
            if out is not None:
                for a in range(0, n, SLICE):
                    yield pa.RecordBatch.from_arrays([pa.array([a], pa.int32()), pa.array([out[:, a : a + SLICE].tobytes()], pa.binary())], ["a", "sums"])

        def add(table: pa.Table) -> pa.Table:
            total = np.zeros(len(table.column("sums")[0].as_py()) // 8)
            for part in table.column("sums"):
                total += np.frombuffer(part.as_py(), np.float64)
            return pa.table([table.column("a").slice(0, 1), pa.array([total.tobytes()], pa.binary())], ["a", "sums"])

        got = cells.mapInArrow(work, "a int, sums binary").groupBy("a").applyInArrow(add, "a int, sums binary").toArrow()
        sent.destroy()
        out = np.zeros((q, n))
        for a, sums in zip(got.column("a").to_pylist(), got.column("sums"), strict=True):
            out[:, a : a + SLICE] = np.frombuffer(sums.as_py(), np.float64).reshape(q, -1)
        return out

    return spread


def _orthonormal(block: np.ndarray, against: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Rows q and matrix b with block = b q + a part within `against`; rows that lie in it are left out."""
    size = np.sqrt((block**2).sum(1)).max(initial=0)
    for _ in range(2):
        for a in against:
            block = block - (block @ a.T) @ a
    values, turn = np.linalg.eigh(block @ block.T)
    good = values > max(size**2, 1e-300) * 1e-24
    if not good.any():
        return block[:0], np.zeros((len(block), 0))
    q = (turn[:, good] / np.sqrt(values[good])).T @ block
    for a in against:
        q = q - (q @ a.T) @ a
    # once more, as small parts carry the rounding of large ones
    values, again = np.linalg.eigh(q @ q.T)
    q = (again / np.sqrt(values)).T @ q
    return q, block @ q.T


def _leading(apply, start: np.ndarray, known: np.ndarray, wanted: int, tolerance: float = 1e-9, steps: int = 2000) -> tuple[np.ndarray, np.ndarray]:
    """The `wanted` largest values and unit vectors (rows) of a symmetric map without its known vector.

    Ends when the residual of each wanted pair is below tolerance times the largest value."""
    known = known[None, :]
    n = start.shape[1]
    most = max(4 * start.shape[0], min(BASIS, BASIS_CELLS // n))
    new, _ = _orthonormal(start, [known])
    basis, t = np.zeros((0, n)), np.zeros((0, 0))
    values, vectors = np.zeros(0), np.zeros((0, 0))
    for step in range(steps):
        image = apply(new)
        old = len(basis)
        basis = np.vstack([basis, new])
        column = basis @ image.T
        t = np.block([[t, column[:old]], [column[:old].T, (column[old:] + column[old:].T) / 2]])
        new, rest = _orthonormal(image, [known, basis])
        full = len(basis) + len(new) > most
        if full or not len(new) or len(basis) <= 120 or step % 4 == 0 or step == steps - 1:
            values, vectors = np.linalg.eigh(t)
            values, vectors = values[::-1], vectors[:, ::-1]
            gaps = np.sqrt(((rest.T @ vectors[old:, :wanted]) ** 2).sum(0))
            if not len(new) or (len(values) >= wanted and gaps.max(initial=0) <= tolerance * max(values[0], 1e-300)):
                break
            if full:
                keep = max(wanted, (most - len(new)) // 2)
                basis, t, values, vectors = vectors[:, :keep].T @ basis, np.diag(values[:keep]), values[:keep], np.eye(keep)
    else:
        warnings.warn(f"vectors not settled after {steps} steps", stacklevel=3)
    return values[:wanted], vectors[:, :wanted].T @ basis


def _width(wanted: int, guard: int, n: int) -> int:
    """Vectors of a block: guard beyond those wanted, fewer (one at least) where the basis has no room for BASIS_BLOCKS such blocks."""
    room = min(BASIS, BASIS_CELLS // n) // BASIS_BLOCKS
    return max(1, min(wanted + guard, max(wanted + 1, room), n - 1))


def factor(edges: DataFrame, n_vectors: int, seed: int, degrees: DataFrame, guard: int = 4) -> tuple[np.ndarray, DataFrame]:
    """sigma and (side, id, v0 ...) of the first n_vectors pairs of edges (r, s, w), of which the first is known.

    degrees: side, id, d of both sides."""
    from copartite.operators.report import global_rank

    spark = edges.sparkSession
    sizes = {r["side"]: (r["n"], r["volume"]) for r in degrees.where("id IS NOT NULL").groupBy("side").agg(F.count(F.lit(1)).alias("n"), F.sum("d").alias("volume")).collect()}
    x_side = min(("s", "r"), key=lambda side: sizes[side][0])
    y_side = "r" if x_side == "s" else "s"
    n, volume = sizes[x_side]
    if n > PACKED_SIDE:
        raise ValueError(f"more than {PACKED_SIDE} members on both sides; use the subspace backend")
    wanted = n_vectors - 1
    q = _width(wanted, guard, n)
    ids, id_path = materialise(global_rank(degrees.where((F.col("side") == x_side) & F.col("id").isNotNull()).select("id", "d"), [F.col("id")], "i").select("id", "d", (F.col("i") - 1).cast("int").alias("i")), "numbers")
    drawn = ids.select("i", "d", *((F.xxhash64("id", F.lit(seed), F.lit(j)) / float(2**63)).alias(f"x{j}") for j in range(q))).toArrow()
    place = drawn.column("i").to_numpy()
    start, d = np.empty((q, n)), np.empty(n)
    d[place] = drawn.column("d").to_numpy()
    for j in range(q):
        start[j, place] = drawn.column(f"x{j}").to_numpy()
    over = np.where(d > 0, 1 / np.sqrt(np.where(d > 0, d, 1)), 0.0)
    numbers = ids.select(F.col("id").alias(x_side), "i")
    cells = edges.where(f"{y_side} IS NOT NULL").join(F.broadcast(numbers), x_side).select(F.col(y_side).alias("y"), "i", "w")
    packed, packed_path = materialise(cells.repartition("y").sortWithinPartitions("y").mapInArrow(_blocks, BLOCK), "packed")
    sigma, v = np.array([1.0]), np.sqrt(d / volume)[None, :]
    if wanted > 0 and n > 1:
        total = packed.agg(F.sum(F.length("codes") / 4).cast("long")).first()[0]
        product = _product(packed, total)
        values, found = _leading(lambda x: product(x * over) * over, start, v[0], min(wanted, n - 1))
        more = np.sqrt(np.clip(values, 0, None))
        sigma, v = np.concatenate([sigma, np.where(more < 1e-7, 0.0, more)]), np.vstack([v, found])
    names = [f"v{j}" for j in range(len(sigma))]
    own = spark.createDataFrame(pa.table([pa.array(np.arange(n, dtype=np.int32)), *map(pa.array, v)], ["i", *names]))
    sent = spark.sparkContext.broadcast(v * over)
    schema = f"side string, id string, {', '.join(f'{c} double' for c in names)}"

    def others(batches):
        for batch in batches:
            for row in zip(*batch.columns, strict=True):
                u = _rows(_opened(*(c.as_py() for c in row[1:])), sent.value)
                scale = [1 / x if x > 1e-8 else 0.0 for x in sigma]
                yield pa.RecordBatch.from_arrays([pa.array([y_side] * u.shape[1], pa.string()), row[0].values, *(pa.array(a * b) for a, b in zip(u, scale, strict=True))], ["side", "id", *names])

    vectors, _ = materialise(ids.join(own, "i").select(F.lit(x_side).alias("side"), "id", *names).unionByName(packed.mapInArrow(others, schema)), "vectors")
    sent.destroy()
    release(spark, id_path, packed_path)
    return sigma, vectors
