"""Worked example, backends, closed forms, planted groups, measures."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from copartite.operators import baselines, graph, options, packed, partition, quality, report, spectral
from copartite.operators.estimator import CoCluster, CoClusterModel
from copartite.plans import workloads as work


@pytest.fixture(scope="module")
def example(spark):
    return work.worked_example(spark).cache()


def vectors(found):
    rows = found.long().collect()
    return {(r["side"], r["id"], r["dim"]): r["value"] for r in rows}


@pytest.mark.parametrize("backend", ["local", "gram", "subspace", "mllib"])
def test_worked_example(spark, example, backend):
    found = spectral.svd(graph.normalise(example), 2, backend)
    assert np.allclose(found.sigma, [1, 0.5**0.5], atol=1e-6)
    v = vectors(found)
    assert np.allclose([abs(v["r", r, 1]) for r in ("vaals", "oudega")], 0.5, atol=1e-6)
    assert np.isclose(v["r", "appelscha", 2], 0.5, atol=1e-6) and np.isclose(v["s", "c_d_w", 2], -(0.5**0.5), atol=1e-6)
    assert max(spectral.residuals(graph.normalise(example), found)) < 1e-6
    z = {r["id"]: r["z"][0] for r in partition.joint_embedding(found, example, 1).collect()}
    assert np.allclose([abs(z["vaals"]), abs(z["c_vowel"]), z["c_ins_schwa"]], [0.35355, 0.5, 0], atol=1e-4)


def test_worked_labels_and_cut(spark, example):
    fitted = partition.cocluster(example, 2)
    labels = {r["id"]: r["cluster"] for r in fitted.labels.collect()}
    assert labels["vaals"] == labels["sittard"] == labels["c_d_w"] != labels["oudega"] == labels["appelscha"] == labels["c_vowel"]
    assert abs(fitted.partition.sse - 0.15) < 1e-3
    assert abs(quality.normalised_cut(example, fitted.labels).first()[0] - 0.5333) < 1e-3
    assert {r["id"] for r in fitted.ambiguous(0.2).collect()} == {"c_ins_schwa"}


def test_vector_count():
    assert [spectral.vector_count(k) for k in (1, 2, 3, 4, 5, 8, 9)] == [0, 1, 2, 2, 3, 3, 4]


def random_edges(spark, seed, rows=30, cols=20):
    draw = np.random.default_rng(seed)
    cells = [(f"r{i:02}", f"s{j:02}", float(draw.integers(1, 4))) for i in range(rows) for j in range(cols) if draw.random() < (0.5 if (i < rows // 2) == (j < cols // 2) else 0.1)]
    return spark.createDataFrame(cells, "r string, s string, w double")


def test_backends_agree_and_closed_forms_hold(spark):
    edges = random_edges(spark, 1)
    scaled = graph.normalise(edges)
    full = spectral.svd(scaled, 4, "local")
    assert np.isclose(full.sigma[0], 1)
    for backend in ("gram", "subspace", "mllib"):
        found = spectral.svd(scaled, 4, backend)
        assert np.allclose(found.sigma, full.sigma, atol=1e-6)
        a, b = vectors(full), vectors(found)
        assert all(abs(abs(a[k]) - abs(b[k])) < 1e-4 for k in a)
    first = {(r["side"], r["id"]): r["value"] for r in spectral.leading_pair(edges).collect()}
    assert all(abs(abs(x) - first[k[:2]]) < 1e-8 for k, x in vectors(full).items() if k[2] == 1)
    every = spectral.svd(scaled, 20, "gram").sigma
    assert np.isclose((every**2).sum(), spectral.squared_sum(scaled).first()[0])


@pytest.mark.parametrize("most", [5_000_000, 0])
def test_packed_rows_give_the_vectors(spark, monkeypatch, most):
    """On the driver and in tasks, in many blocks, with restarts of the basis, and with weights."""
    monkeypatch.setattr(packed, "LOCAL_EDGES", most)
    monkeypatch.setattr(packed, "BASIS", 12)
    monkeypatch.setattr(packed, "BLOCK_EDGES", 50)
    edges = random_edges(spark, 7, 60, 40)
    scaled = graph.normalise(edges)
    for some in (scaled, scaled.select(F.col("r").alias("s"), F.col("s").alias("r"), "w", "wn")):
        full, found = spectral.svd(some, 4, "local"), spectral.svd(some, 4, "packed")
        assert np.allclose(found.sigma, full.sigma, atol=1e-9)
        a, b = vectors(full), vectors(found)
        assert a.keys() == b.keys() and all(abs(abs(a[k]) - abs(b[k])) < 1e-6 for k in a)
        assert max(spectral.residuals(some, found)) < 1e-7


def test_close_values_settle_without_a_table_a_sweep(spark, monkeypatch):
    """A sparse random graph, whose values lie close together: the table method takes 300 sweeps and still is not there."""
    monkeypatch.setattr(spectral, "GRAM_SIDE", 100)
    monkeypatch.setattr(spectral, "_subspace", None)
    draw = np.random.default_rng(1)
    cells = {(int(i), int(j)) for i, j in draw.integers(0, 1500, (15000, 2))}
    edges = spark.createDataFrame([(f"r{i}", f"s{j}", 1.0) for i, j in sorted(cells)], "r string, s string, w double")
    fitted = partition.cocluster(edges, 3, restarts=1)
    assert max(spectral.residuals(graph.normalise(edges), fitted.factors)) < 1e-7


def test_partition_ignores_order_and_sides(spark):
    edges = random_edges(spark, 2)
    a = {(r["side"], r["id"]): r["cluster"] for r in partition.cocluster(edges, 2).labels.collect()}
    flipped = edges.select(F.col("s").alias("r"), F.col("r").alias("s"), "w").repartition(3)
    b = {(r["side"], r["id"]): r["cluster"] for r in partition.cocluster(flipped, 2).labels.collect()}
    other = {"r": "s", "s": "r"}
    assert len({(c, b[other[s], i]) for (s, i), c in a.items()}) == 2
    assert sum(a["r", f"r{i:02}"] == a["r", "r00"] for i in range(15)) >= 12  # the planted halves overlap


def test_spark_kmeans_agrees(spark):
    edges = random_edges(spark, 3)
    fitted = partition.cocluster(edges, 2)
    again = partition.kmeans(fitted.embedding, 2, restarts=3, backend="spark")
    assert abs(again.sse - fitted.partition.sse) < 1e-4
    assert -1 <= quality.silhouette(fitted.embedding, fitted.labels) <= 1


def test_planted_languages(spark, medium):
    fitted = partition.cocluster(work.doc_word(spark, medium), 4)
    truth = spark.read.parquet(f"{medium}/documents.parquet").select(F.col("doc_id").cast("string").alias("id"), F.col("lang").alias("truth"))
    both = fitted.labels.where("side = 'r'").join(truth, "id")
    assert quality.purity(both).first()[0] >= 0.95


def test_disconnected_graph_warns(spark):
    edges = spark.createDataFrame([("a", "x", 1.0), ("b", "x", 1.0), ("c", "y", 1.0), ("d", "y", 1.0), ("c", "z", 1.0)], "r string, s string, w double")
    assert graph.components(edges).select("component").distinct().count() == 2
    with pytest.warns(UserWarning, match="components"):
        partition.cocluster(edges, 2)
    kept = partition.cocluster(edges, 2, on_disconnected="largest").labels
    assert {r["id"] for r in kept.collect()} == {"c", "d", "y", "z"}


def test_schemes_fold_in_and_bisect(spark):
    edges = random_edges(spark, 4)
    balanced = graph.normalise(edges, "bistochastic")
    sums = balanced.groupBy("r").agg(F.sum("wn").alias("t"))
    assert sums.agg(F.max(F.abs(F.col("t") - 1))).first()[0] < 1e-3
    fitted = partition.cocluster(edges, 2)
    placed = {r["id"]: r["cluster"] for r in partition.fold_in(edges, fitted).collect()}
    known = {r["id"]: r["cluster"] for r in fitted.labels.where("side = 'r'").collect()}
    assert sum(placed[i] == c for i, c in known.items()) >= 0.9 * len(known)
    assert partition.bisect(edges, 3).select("cluster").distinct().count() == 3
    assert partition.row_kmeans(edges, 2).count() == len(known)


def test_estimator_saves_and_loads(spark, tmp_path):
    edges = random_edges(spark, 5)
    model = CoCluster(k=2, seed=1).fit(edges)
    model.save(str(tmp_path / "m"))
    again = CoClusterModel.load(spark, str(tmp_path / "m"))
    assert sorted(map(tuple, again.labels.collect())) == sorted(map(tuple, model.labels.collect()))
    assert again.transform(edges).count() == 30


def test_other_coclusterers_and_baselines(spark):
    edges = random_edges(spark, 6)
    labels, kept = options.cocluster_info(edges, 2, 2)
    assert all(b >= a - 1e-6 for a, b in zip(kept, kept[1:], strict=False))
    members, residue = options.bicluster_residue(edges, 0.2)
    assert residue <= 0.2 and members.count() > 0
    same = options.compare_labelings(labels, labels).first()
    assert abs(same["ari"] - 1) < 1e-9 and abs(same["nmi"] - 1) < 1e-9
    dist = spark.createDataFrame([("a", "b", 1.0), ("a", "c", 9.0), ("a", "d", 9.0), ("b", "c", 9.0), ("b", "d", 9.0), ("c", "d", 1.0)], "a string, b string, dist double")
    for linkage in ("average", "single", "complete", "ward"):
        got = {r["id"]: r["cluster"] for r in baselines.agglomerate(dist, 2, linkage).collect()}
        assert got["a"] == got["b"] != got["c"] == got["d"]
    scaled = {(r["id"], r["dim"]): r["value"] for r in baselines.mds(dist, 1).collect()}
    assert abs(abs(scaled["a", 1] - scaled["c", 1]) - 9) < 0.6


def test_reports(spark, example):
    labels = partition.cocluster(example, 2).labels
    assert report.ordered_matrix(example, labels).agg(F.max("x"), F.max("y")).first() == (3, 4)
    unique = {r["s"]: r["uniqueness"] for r in report.uniqueness(example, labels).collect()}
    assert unique["c_vowel"] == 1 and unique["c_ins_schwa"] == 0.5
    assert quality.block_density(example, labels).count() >= 2


def test_scaling_and_components_by_tables(spark):
    """Block iteration on tables gives what the driver's solvers give, where the leading values stand apart."""
    draw = np.random.default_rng(3)
    places = {f"p{i:02d}": draw.normal(size=3) * (9, 4, 1) for i in range(18)}
    dist = spark.createDataFrame([(a, b, float(np.linalg.norm(x - y))) for a, x in places.items() for b, y in places.items() if a < b], "a string, b string, dist double")
    edges = spark.createDataFrame([(f"r{i:02d}", f"s{j}", 1.0 + (i * j) % 3) for i in range(30) for j in range(12) if (j < 4 and i < 10) or (4 <= j < 8 and i % 2) or (i + j) % 7 == 0], "r string, s string, w double")
    for solve, table in ((baselines.mds, dist), (baselines.pca, edges)):
        local, tables = ({(r["id"], r["dim"]): r["value"] for r in solve(table, 2, backend).collect()} for backend in ("local", "tables"))
        assert local.keys() == tables.keys() and all(abs(local[k] - tables[k]) < 1e-4 for k in local)


@pytest.mark.parametrize("seed", [3, 6, 29])
def test_two_clusters_of_numbers_are_the_best_cut(seed):
    x = np.sort(np.random.default_rng(seed).normal(size=60))
    least = min(x[:i].var() * i + x[i:].var() * (60 - i) for i in range(1, 60))
    centres, sse = partition._lloyd(x[:, None], 2, 42, 10)
    assert abs(sse - least) < 1e-9 and abs(((x[:, None] - centres[:, 0]) ** 2).min(1).sum() - least) < 1e-9


def test_a_cut_of_equal_numbers_and_the_lowest_of_equal_cuts():
    assert partition._lloyd(np.ones((4, 1)), 2, 42, 10)[1] == 0
    centres, _ = partition._lloyd(np.array([[-0.5], [-0.4], [0.0], [0.4], [0.5]]), 2, 42, 10)
    assert np.allclose(np.sort(centres[:, 0]), [-0.45, 0.3])


@pytest.mark.parametrize("seed", [8, 10, 33, 54])
def test_moves_of_single_points_find_the_least_sum_of_squares(seed):
    points = np.random.default_rng(seed).normal(size=(9, 2))
    every = np.array(list(itertools.product(range(3), repeat=9)))
    total = (points**2).sum()
    for c in range(3):
        inside = (every == c).astype(float)
        total = total - ((inside @ points) ** 2).sum(1) / np.maximum(inside.sum(1), 1)
    assert abs(partition._lloyd(points, 3, 42, 10)[1] - total.min()) < 1e-9


def test_clusters_do_not_depend_on_the_scale(spark):
    """Of a large graph the coordinates are small; gaps keep their digits."""
    z = np.random.default_rng(5).normal(size=(40, 2))
    tables = [spark.createDataFrame([("r", f"{i:02}", [float(v) for v in x * by]) for i, x in enumerate(z)], "side string, id string, z array<double>") for by in (1.0, 1e-6)]
    a, b = (partition.kmeans(t, 3) for t in tables)
    assert {tuple(r) for r in a.labels.collect()} == {tuple(r) for r in b.labels.collect()}
    assert abs(b.sse / a.sse - 1e-12) < 1e-17


def test_spread_kmeans_finds_the_local_sum_of_squares(spark, monkeypatch):
    """Many points stay in the tasks, packed as blocks; all restarts share a pass."""
    draw = np.random.default_rng(9)
    z = np.vstack([draw.normal(c, 0.3, (60, 2)) for c in ((0, 0), (2, 0), (0, 3))])
    points = spark.createDataFrame([("r", f"{i:03}", [float(v) for v in x]) for i, x in enumerate(z)], "side string, id string, z array<double>").repartition(5)
    here = partition.kmeans(points, 3)
    monkeypatch.setattr(partition, "LOCAL_POINTS", 100)
    monkeypatch.setattr(partition, "BLOCK_POINTS", 7)
    monkeypatch.setattr(partition, "KMeans", None)  # ten fits of Spark's, each with passes of its own
    there = partition.kmeans(points, 3)
    assert abs(there.sse - here.sse) < 1e-9
    assert {tuple(r) for r in there.labels.collect()} == {tuple(r) for r in here.labels.collect()}
    same = points.select("side", "id", F.array(F.lit(1.0)).alias("z"))
    assert partition.kmeans(same, 3).sse == 0  # fewer different points than clusters


def test_a_tight_basis_takes_narrow_blocks(spark, monkeypatch):
    """Where 33 vectors fit, as of 900,000 members, blocks of six settle after more than twice as many products."""
    draw = np.random.default_rng(1)
    cells = {(int(i), int(j)) for i, j in draw.integers(0, 1500, (15000, 2))}
    edges = spark.createDataFrame([(f"r{i}", f"s{j}", 1.0) for i, j in sorted(cells)], "r string, s string, w double")
    monkeypatch.setattr(packed, "BASIS", 33)
    made, product = [], packed._product

    def counted(*args):
        apply = product(*args)
        return lambda x: made.append(len(x)) or apply(x)

    monkeypatch.setattr(packed, "_product", counted)
    found = spectral.svd(edges, 3, "packed")
    assert max(spectral.residuals(graph.normalise(edges), found)) < 1e-7
    assert sum(made) < 300


def test_customer_part_drops_equal_pairs(spark, tmp_path):
    """Pairs that come again in one order, in another one, or without a customer."""
    spark.createDataFrame([(1, 7), (2, 7), (3, 8), (4, None), (5, None)], "o_orderkey long, o_custkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(1, 10), (1, 10), (2, 10), (2, 11), (3, 10), (4, 10), (5, 10), (5, None), (5, None), (9, 10)], "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    edges = work.customer_part(spark, str(tmp_path))
    assert sorted(map(repr, edges.collect())) == sorted(map(repr, edges.distinct().collect()))
    assert {tuple(r) for r in edges.collect()} == {("7", "10", 1.0), ("7", "11", 1.0), ("8", "10", 1.0), (None, "10", 1.0), (None, None, 1.0)}
