"""What earlier work did first: distances of sites in total, their clustering or scaling, and
explanations found afterwards; factor methods; regularity of correspondences.

Where only a method's name is known, the formula is the usual published one, stated here.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, Window, functions as F

from copartite.operators.report import global_rank
from copartite.operators.spectral import _combine, _products
from copartite.storage import materialise, release

SITES = 5000


def item_forms(forms: DataFrame) -> DataFrame:
    """item, form, n: the distinct forms of each item."""
    return forms.groupBy("item", "form").agg(F.count(F.lit(1)).alias("n"))


def form_distances(forms: DataFrame, normalise: str = "none") -> DataFrame:
    """item, fa, fb, d of the distinct forms of each item, both ways round."""
    a = item_forms(forms).select("item", F.col("form").alias("fa"))
    b = item_forms(forms).select("item", F.col("form").alias("fb"))
    d = F.levenshtein("fa", "fb").cast("double")
    if normalise == "longest":
        d = F.coalesce(d / F.nullif(F.greatest(F.length("fa"), F.length("fb")), F.lit(0)), F.lit(0.0))
    return a.join(b, "item").select("item", "fa", "fb", d.alias("d"))


def site_distances(forms: DataFrame, normalise: str = "none") -> DataFrame:
    """a, b, n_items, dist (mean over shared items), a < b. Distances are found once a pair of forms."""
    a = forms.select("item", F.col("site").alias("a"), F.col("form").alias("fa"))
    b = forms.select("item", F.col("site").alias("b"), F.col("form").alias("fb"))
    pairs = a.join(b, "item").where("a < b")
    return pairs.join(form_distances(forms, normalise), ["item", "fa", "fb"]).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n_items"), F.avg("d").alias("dist"))


def _square(dist: DataFrame) -> tuple[list[str], np.ndarray]:
    rows = dist.select("a", "b", "dist").limit(SITES * (SITES - 1) // 2 + 1).toPandas()
    ids = sorted(set(rows["a"]) | set(rows["b"]))
    if len(ids) > SITES:
        raise ValueError(f"more than {SITES} sites; use single_linkage_links or power iteration")
    at = {x: i for i, x in enumerate(ids)}
    out = np.zeros((len(ids), len(ids)))
    a, b = rows["a"].map(at).to_numpy(int), rows["b"].map(at).to_numpy(int)
    out[a, b] = out[b, a] = rows["dist"].to_numpy(float)
    return ids, out


def agglomerate(dist: DataFrame, k: int, linkage: str = "average") -> DataFrame:
    """id, cluster: the nearest clusters merged until k are left (bounded number of sites)."""
    ids, d = _square(dist)
    n = len(ids)
    if linkage == "ward":
        d = d**2
    np.fill_diagonal(d, np.inf)
    size, owner, alive = np.ones(n), np.arange(n), np.ones(n, bool)
    for _ in range(max(0, n - k)):
        i, j = sorted(divmod(int(np.argmin(np.where(alive[:, None] & alive, d, np.inf))), n))
        x, y = d[i].copy(), d[j].copy()
        if linkage == "single":
            new = np.minimum(x, y)
        elif linkage == "complete":
            new = np.where(np.isinf(x) | np.isinf(y), np.inf, np.maximum(x, y))
        elif linkage == "ward":
            new = ((size[i] + size) * x + (size[j] + size) * y - size * d[i, j]) / (size[i] + size[j] + size)
        else:
            new = (size[i] * x + size[j] * y) / (size[i] + size[j])
        new[[i, j]] = np.inf
        d[i], d[:, i] = new, new
        size[i] += size[j]
        alive[j] = False
        owner[owner == j] = i
    number = {o: c + 1 for c, o in enumerate(dict.fromkeys(owner.tolist()))}
    return dist.sparkSession.createDataFrame([(x, number[o]) for x, o in zip(ids, owner.tolist(), strict=True)], "id string, cluster int")


def single_linkage_links(dist: DataFrame, longest: float) -> DataFrame:
    """Single linkage without a matrix: components of the pairs within a distance (node, component)."""
    from copartite.operators.components import components

    return components(dist.where(F.col("dist") <= longest), "a", "b")


def power_clusters(dist: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """id, cluster by power iteration on similarities 1 / (1 + dist): no square matrix."""
    from pyspark.ml.clustering import PowerIterationClustering

    ids = dist.select(F.col("a").alias("id")).union(dist.select("b")).distinct()
    numbered, _ = materialise(global_rank(ids, [F.col("id")], "n"), "numbers")
    sim = dist.join(numbered.select(F.col("id").alias("a"), F.col("n").alias("src")), "a").join(numbered.select(F.col("id").alias("b"), F.col("n").alias("dst")), "b")
    found = PowerIterationClustering(k=k, maxIter=40, weightCol="w").assignClusters(sim.select("src", "dst", (1 / (1 + F.col("dist"))).alias("w")))
    return found.withColumnRenamed("id", "n").join(numbered, "n").select("id", (F.col("cluster") + 1).alias("cluster"))


def mds_gram(dist: DataFrame) -> DataFrame:
    """a, b, g: squared distances, centred twice, times -1/2; all ordered pairs."""
    both = dist.select("a", "b", "dist").unionByName(dist.select(F.col("b").alias("a"), F.col("a").alias("b"), "dist"))
    ids = both.select("a").distinct()
    every = both.unionByName(ids.select("a", F.col("a").alias("b"), F.lit(0.0).alias("dist"))).select("a", "b", (F.col("dist") * F.col("dist")).alias("q"))
    mean = every.groupBy("a").agg(F.avg("q").alias("m"))
    grand = every.agg(F.avg("q").alias("t"))
    return every.join(mean.withColumnRenamed("m", "ma"), "a").join(mean.select(F.col("a").alias("b"), F.col("m").alias("mb")), "b").join(F.broadcast(grand)).select("a", "b", (-(F.col("q") - F.col("ma") - F.col("mb") + F.col("t")) / 2).alias("g"))


def leading_vectors(apply: Callable[[DataFrame, list[str]], DataFrame], ids: DataFrame, wanted: int, seed: int = 42, guard: int = 4, sweeps: int = 200, tolerance: float = 1e-9) -> tuple[np.ndarray, DataFrame]:
    """Values and unit vectors (id, x0, x1, ...) of a symmetric operator's largest positive eigenvalues.

    apply(table, names) gives id and the operator times each named column. A block is multiplied,
    turned to its own eigenvectors and made orthonormal, by products of which only a few numbers
    reach the driver; the vectors stay tables, of any length.
    """
    q = max(1, min(wanted + guard, ids.count()))
    x = [f"x{j}" for j in range(q)]
    block = ids.select("id", *((F.xxhash64("id", F.lit(seed), F.lit(j)) / float(2**63)).alias(n) for j, n in enumerate(x)))
    block, path = materialise(block, "block")
    before = np.zeros(q)
    for sweep in range(sweeps):
        values, turn = np.linalg.eigh(_products(block, x))
        block = block.select("id", *_combine(x, turn * np.where(values > values.max() * 1e-14, 1 / np.sqrt(np.maximum(values, 1e-300)), 0.0), x))
        made, made_path = materialise(apply(block, x).select("id", *(F.col(n).alias(f"y{n}") for n in x)).join(block, "id"), "block")
        cross = made.agg(*(F.sum(F.col(a) * F.col(f"y{b}")).alias(f"p{i}_{j}") for i, a in enumerate(x) for j, b in enumerate(x))).first()
        h = np.array([[cross[f"p{i}_{j}"] or 0.0 for j in range(q)] for i in range(q)])
        values, turn = np.linalg.eigh((h + h.T) / 2)
        values, turn = values[::-1], turn[:, ::-1]
        if np.abs(values[:wanted] - before[:wanted]).max() <= tolerance * max(1.0, np.abs(values).max()) or sweep == sweeps - 1:
            return values[:wanted], made.select("id", *_combine(x, turn[:, :wanted], x[: min(wanted, q)]))
        before = values
        release(block.sparkSession, path)
        block, path = made.select("id", *(F.col(f"y{n}").alias(n) for n in x)), made_path


def _signed_long(vectors: DataFrame, names: list[str], scale: np.ndarray) -> DataFrame:
    """id, dim, value: columns times their scale, the largest entry, of equal ones that of the least id, positive."""
    flips = vectors.agg(*(F.min(F.struct((-F.round(F.abs(c), 9)).alias("size"), "id", F.signum(c).alias("sign"))).alias(c) for c in names)).first()
    each = [F.struct(F.lit(j + 1).alias("dim"), (F.col(c) * float(scale[j] * (-1 if flips[c]["sign"] < 0 else 1))).alias("value")) for j, c in enumerate(names)]
    return vectors.select("id", F.explode(F.array(*each)).alias("v")).select("id", "v.dim", "v.value")


def _mds_tables(dist: DataFrame, dims: int) -> DataFrame:
    gram, _ = materialise(mds_gram(dist), "gram")

    def apply(block: DataFrame, names: list[str]) -> DataFrame:
        return gram.join(block.withColumnRenamed("id", "b"), "b").groupBy(F.col("a").alias("id")).agg(*(F.sum(F.col("g") * F.col(n)).alias(n) for n in names))

    values, vectors = leading_vectors(apply, gram.select(F.col("a").alias("id")).distinct(), dims)
    return _signed_long(vectors, [c for c in vectors.columns if c != "id"], np.sqrt(np.maximum(values, 0)))


def _pca_tables(edges: DataFrame, dims: int) -> DataFrame:
    """Columns are centred without filling absent cells: the mean's part is a product of sums."""
    own, _ = materialise(edges.groupBy("r", "s").agg(F.sum("w").alias("w")), "cells")
    sums, _ = materialise(own.groupBy(F.col("s").alias("id")).agg(F.sum("w").alias("t")), "sums")
    n = own.select("r").distinct().count()

    def rows_of(block: DataFrame, names: list[str]) -> tuple[DataFrame, list[float]]:
        """Row sums of a block, and each column's product with the mean row."""
        mean = block.join(sums, "id").agg(*(F.sum(F.col("t") * F.col(c)).alias(c) for c in names)).first()
        found = own.join(block.withColumnRenamed("id", "s"), "s").groupBy("r").agg(*(F.sum(F.col("w") * F.col(c)).alias(c) for c in names))
        return found, [(mean[c] or 0.0) / n for c in names]

    def apply(block: DataFrame, names: list[str]) -> DataFrame:
        rows, mean = rows_of(block, names)
        back = own.join(rows, "r").groupBy(F.col("s").alias("id")).agg(*(F.sum(F.col("w") * F.col(c)).alias(c) for c in names))
        return back.join(sums, "id").select("id", *((F.col(c) - F.col("t") * m).alias(c) for c, m in zip(names, mean, strict=True)))

    _, vectors = leading_vectors(apply, sums.select("id"), dims)
    vectors, _ = materialise(vectors, "components")
    names = [c for c in vectors.columns if c != "id"]
    rows, mean = rows_of(vectors, names)
    return _signed_long(rows.select(F.col("r").alias("id"), *((F.col(c) - m).alias(c) for c, m in zip(names, mean, strict=True))), names, np.ones(len(names)))


def mds(dist: DataFrame, dims: int = 3, backend: str = "auto") -> DataFrame:
    """id, dim, value: classical scaling of the distances; up to SITES sites on the driver ('local'), more by 'tables'.

    All pairs of sites need a distance."""
    if backend == "auto":
        backend = "local" if dist.select(F.col("a").alias("x")).union(dist.select("b")).distinct().limit(SITES + 1).count() <= SITES else "tables"
    if backend == "tables":
        return _mds_tables(dist, dims)
    ids, d = _square(dist)
    n = len(ids)
    centre = np.eye(n) - 1 / n
    values, vectors = np.linalg.eigh(-centre @ d**2 @ centre / 2)
    order = np.argsort(values)[::-1][:dims]
    rows = []
    for dim, j in enumerate(order):
        v = vectors[:, j] * (1 if vectors[np.argmax(np.round(np.abs(vectors[:, j]), 9)), j] >= 0 else -1)
        rows += [(x, dim + 1, float(v[i] * np.sqrt(max(values[j], 0)))) for i, x in enumerate(ids)]
    return dist.sparkSession.createDataFrame(rows, "id string, dim int, value double")


def _correlation(a, b):
    """Pearson's correlation; null where one side does not vary."""
    return F.try_divide(F.covar_pop(a, b), F.stddev_pop(a) * F.stddev_pop(b))


def item_correlation(forms: DataFrame, dist: DataFrame) -> DataFrame:
    """item, correlation of the item's own site distances with the aggregate ones."""
    a = forms.select("item", F.col("site").alias("a"), F.col("form").alias("fa"))
    b = forms.select("item", F.col("site").alias("b"), F.col("form").alias("fb"))
    own = a.join(b, "item").where("a < b").select("item", "a", "b", F.levenshtein("fa", "fb").cast("double").alias("d"))
    return own.join(dist.select("a", "b", "dist"), ["a", "b"]).groupBy("item").agg(_correlation("d", "dist").alias("correlation"))


def item_mds_correlation(forms: DataFrame, scaled: DataFrame) -> DataFrame:
    """item, dim, correlation of the item's site distances with differences along each dimension."""
    a = forms.select("item", F.col("site").alias("a"), F.col("form").alias("fa"))
    b = forms.select("item", F.col("site").alias("b"), F.col("form").alias("fb"))
    own = a.join(b, "item").where("a < b").select("item", "a", "b", F.levenshtein("fa", "fb").cast("double").alias("d"))
    left, right = scaled.select(F.col("id").alias("a"), "dim", F.col("value").alias("va")), scaled.select(F.col("id").alias("b"), "dim", F.col("value").alias("vb"))
    return own.join(left, "a").join(right, ["b", "dim"]).groupBy("item", "dim").agg(_correlation("d", F.abs(F.col("va") - F.col("vb"))).alias("correlation"))


def posthoc_association(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """s, cluster, a (rows inside with s), chi2, phi of every column and row cluster (2 x 2 tables)."""
    rows = labels.where("side = 'r'").select(F.col("id").alias("r"), "cluster")
    sizes = rows.groupBy("cluster").agg(F.count(F.lit(1)).alias("inside"))
    total = rows.agg(F.count(F.lit(1)).alias("n"))
    present = edges.select("r", "s").distinct()
    each = present.join(rows, "r").groupBy("s", "cluster").agg(F.count(F.lit(1)).alias("a"))
    by_s = present.groupBy("s").agg(F.count_distinct("r").alias("having"))
    t = each.join(sizes, "cluster").join(by_s, "s").join(F.broadcast(total))
    a, b = F.col("a"), F.col("inside") - F.col("a")
    c = F.col("having") - F.col("a")
    d = F.col("n") - F.col("inside") - c
    margin = (F.col("inside") * F.col("having")).cast("double") * (F.col("n") - F.col("inside")) * (F.col("n") - F.col("having"))
    phi = F.when(margin == 0, 0.0).otherwise((a * d - b * c) / F.sqrt(margin))
    return t.select("s", "cluster", "a", (phi * phi * F.col("n")).alias("chi2"), phi.alias("phi"))


def correspondence_regularity(tokens: DataFrame, rounds: int = 10) -> DataFrame:
    """ref, var, n, t: link probabilities t(var | ref) by expectation-maximisation over the segments
    of each aligned form pair, as in the first translation models. tokens: site, item, ref, var with
    identity included."""
    refs = tokens.where("ref <> '-'").groupBy("site", "item", "ref").agg(F.count(F.lit(1)).alias("nr"))
    vars_ = tokens.where("var <> '-'").groupBy("site", "item", "var").agg(F.count(F.lit(1)).alias("nv"))
    links, _ = materialise(refs.join(vars_, ["site", "item"]), "links")
    table = links.select("ref", "var").distinct().withColumn("t", F.lit(1.0))
    for _ in range(rounds):
        scored = links.join(table, ["ref", "var"]).withColumn("share", F.col("t") * F.col("nr") / F.sum(F.col("t") * F.col("nr")).over(Window.partitionBy("site", "item", "var")))
        counts = scored.groupBy("ref", "var").agg(F.sum(F.col("share") * F.col("nv")).alias("n"))
        table, _ = materialise(counts.withColumn("t", F.col("n") / F.sum("n").over(Window.partitionBy("ref"))), "links")
    return table


def pca_covariance(edges: DataFrame) -> DataFrame:
    """a, b, cov: covariances of the columns over rows, absent cells counting 0; a <= b."""
    n = edges.agg(F.count_distinct("r").alias("n"))
    mean = edges.groupBy("s").agg(F.sum("w").alias("t"))
    left, right = edges.select("r", F.col("s").alias("a"), F.col("w").alias("wa")), edges.select("r", F.col("s").alias("b"), F.col("w").alias("wb"))
    cross = left.join(right, "r").where("a <= b").groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("x"))
    joined = cross.join(mean.select(F.col("s").alias("a"), F.col("t").alias("ta")), "a").join(mean.select(F.col("s").alias("b"), F.col("t").alias("tb")), "b").join(F.broadcast(n))
    return joined.select("a", "b", ((F.col("x") - F.col("ta") * F.col("tb") / F.col("n")) / (F.col("n") - 1)).alias("cov"))


def pca(edges: DataFrame, dims: int = 3, backend: str = "auto") -> DataFrame:
    """id, dim, value: row scores on the leading components of the column covariance; small tables on the driver ('local'), others by 'tables'."""
    from copartite.operators.spectral import LOCAL_CELLS, _dense

    if backend == "auto":
        n, m, many = edges.agg(F.count_distinct("r"), F.count_distinct("s"), F.count(F.lit(1))).first()
        backend = "local" if n * m <= LOCAL_CELLS and many <= 5_000_000 else "tables"
    if backend == "tables":
        return _pca_tables(edges, dims)
    r, _, a = _dense(edges.withColumn("wn", F.col("w")), 5_000_000)
    u, sigma, _ = np.linalg.svd(a - a.mean(0), full_matrices=False)
    rows = []
    for j in range(min(dims, len(sigma))):
        sign = 1 if u[np.argmax(np.round(np.abs(u[:, j]), 9)), j] >= 0 else -1
        rows += [(x, j + 1, float(sign * u[i, j] * sigma[j])) for i, x in enumerate(r)]
    return edges.sparkSession.createDataFrame(rows, "id string, dim int, value double")


def vowel_factor_analysis(tokens: DataFrame, vowels: str, factors: int = 2, rotate: str | None = "varimax") -> DataFrame:
    """vowel, factor, loading: for each vowel the sites' distances by how they realise it; the
    covariance of these distances over site pairs; its leading factors, rotated if asked."""
    shares = tokens.where(F.col("ref").isin(*vowels)).groupBy("ref", "site", "var").agg(F.count(F.lit(1)).alias("n"))
    shares = shares.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("ref", "site")))
    sites = shares.select("ref", "site").distinct()
    pairs = sites.select("ref", F.col("site").alias("a")).join(sites.select("ref", F.col("site").alias("b")), "ref").where("a < b")
    overlap = shares.select("ref", F.col("site").alias("a"), "var", F.col("p").alias("pa")).join(shares.select("ref", F.col("site").alias("b"), "var", F.col("p").alias("pb")), ["ref", "var"]).where("a < b").groupBy("ref", "a", "b").agg(F.sum(F.least("pa", "pb")).alias("same"))
    d = pairs.join(overlap, ["ref", "a", "b"], "left").select("ref", "a", "b", (1 - F.coalesce("same", F.lit(0.0))).alias("d"))
    cov = d.select(F.col("ref").alias("x"), "a", "b", F.col("d").alias("dx")).join(d.select(F.col("ref").alias("y"), "a", "b", F.col("d").alias("dy")), ["a", "b"]).groupBy("x", "y").agg(F.covar_samp("dx", "dy").alias("c")).toPandas()
    names = sorted(set(cov["x"]))
    m = np.zeros((len(names), len(names)))
    at = {x: i for i, x in enumerate(names)}
    m[cov["x"].map(at), cov["y"].map(at)] = cov["c"].fillna(0)
    values, vectors = np.linalg.eigh((m + m.T) / 2)
    order = np.argsort(values)[::-1][:factors]
    load = vectors[:, order] * np.sqrt(np.clip(values[order], 0, None))
    if rotate == "varimax" and load.shape[1] > 1:
        turn = np.eye(load.shape[1])
        for _ in range(100):
            x = load @ turn
            u, _, v = np.linalg.svd(load.T @ (x**3 - x * (x**2).mean(0)))
            turn = u @ v
        load = load @ turn
    return tokens.sparkSession.createDataFrame([(x, j + 1, float(load[i, j])) for i, x in enumerate(names) for j in range(load.shape[1])], "vowel string, factor int, loading double")


def site_characteristic(tokens: DataFrame) -> DataFrame:
    """site, ref, var, n, index: the correspondence's share at the site over its share everywhere."""
    own = tokens.groupBy("site", "ref", "var").agg(F.count(F.lit(1)).alias("n"))
    by_site = tokens.groupBy("site").agg(F.count(F.lit(1)).alias("at_site"))
    by_pair = tokens.groupBy("ref", "var").agg(F.count(F.lit(1)).alias("of_pair"))
    total = tokens.agg(F.count(F.lit(1)).alias("total"))
    joined = own.join(by_site, "site").join(by_pair, ["ref", "var"]).join(F.broadcast(total))
    return joined.select("site", "ref", "var", "n", ((F.col("n") / F.col("at_site")) / (F.col("of_pair") / F.col("total"))).alias("index"))


def row_explanation(edges: DataFrame, row_labels: DataFrame) -> DataFrame:
    """Rows-only baseline, explained afterwards: each column goes to the row cluster with most of it."""
    sides = row_labels.select(F.lit("r").alias("side"), "id", "cluster")
    best = posthoc_association(edges, sides).groupBy("s").agg(F.max(F.struct("phi", (-F.col("cluster")).alias("c"))).alias("m"))
    return sides.unionByName(best.select(F.lit("s").alias("side"), F.col("s").alias("id"), (-F.col("m.c")).alias("cluster")))
