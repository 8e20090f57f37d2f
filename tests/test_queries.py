"""Every registered core query with SQL, against DuckDB on the smallest tables; sources."""

import pytest
from pyspark.sql import functions as F

from copartite.plans import queries as own
from copartite.sources import tables
from tests.conftest import duck, same_rows

#: Planted groups show, and all sites share items, at the medium size only; the driver compares them there.
LARGER = {"cocluster_k2", "cocluster_k3", "cocluster_k4_three_vectors", "split_path", "cluster_sizes", "cluster_map", "compare_labelings", "fold_in", "bisect", "second_column_set", "fit_alignment_history", "cocluster_documents", "mds", "item_mds_correlation"}
LARGER |= {name for name in own.ORACLES if name.startswith("partition_")}
#: Slow recursive SQL.
SLOW = {"components"}


@pytest.mark.parametrize("name", sorted(set(own.ORACLES) - LARGER - SLOW))
def test_against_sql(spark, small, name):
    same_rows(own.QUERIES[name](spark, small), duck(small, own.ORACLES[name]))


@pytest.mark.parametrize("name", ["cocluster_k3", "compare_labelings", "partition_pages", "partition_nations", "second_column_set"])
def test_planted_groups_and_null_controls(spark, medium, name):
    same_rows(own.QUERIES[name](spark, medium), duck(medium, own.ORACLES[name]))


def test_resampling_is_a_poisson_draw_by_item(spark):
    from copartite.plans import workloads as work

    pairs = spark.range(3000).select(F.lit("a").alias("site"), F.col("id").cast("string").alias("item"))
    got = [r["n"] for r in work.resampled(pairs, 1).groupBy(F.split_part("item", F.lit("#"), F.lit(1)).alias("i")).agg(F.count(F.lit(1)).alias("n")).collect()]
    assert abs(len(got) / 3000 - (1 - 1 / 2.718281828)) < 0.03 and abs(sum(got) / 3000 - 1) < 0.06 and max(got) >= 3
    assert sorted(map(tuple, work.resampled(pairs, 1).collect())) == sorted(map(tuple, work.resampled(pairs.repartition(5), 1).collect()))


@pytest.mark.parametrize("again", [False, True])
def test_words_of_documents_that_come_once_or_twice(spark, tmp_path, again):
    """A doc_id that comes twice counts once with the words of both; without one, no pair is shuffled."""
    from copartite.plans import workloads as work

    rows = [(1, "a b a"), (2, "B c"), (3, None), (4, ""), (5, "a! c")] + [(1, "c a")] * again
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    found = work.doc_word(spark, str(tmp_path), 2)
    assert sorted((r["r"], r["s"]) for r in found.collect()) == sorted([("1", "a"), ("1", "b"), ("2", "b"), ("2", "c"), ("5", "a"), ("5", "c")] + [("1", "c")] * again)
    assert again or "hashpartitioning(r" not in found._jdf.queryExecution().toString()


def test_one_truth_alone_is_not_found(spark, tmp_path):
    """All hosts are English, so that no cluster can tell more than chance does."""
    words = "the a of and to in is it on as at by we or".split()
    rows = [(10 * h + p, f"https://h{h}.org/{p}", f'<html lang="en"><p>{" ".join(words[(h + p + j * j) % 14] for j in range(6))}</p></html>') for h in range(12) for p in range(2)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    got = own.QUERIES["partition_hosts"](spark, str(tmp_path)).first()
    assert (got["n_rows"], got["chance"], got["found"]) == (12, 1.0, False)


def test_compatibility_is_of_the_letters_that_documents_hold(spark, tmp_path):
    spark.createDataFrame([(1, "Ab 7"), (2, None), (3, "j")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {(r["ref"], r["var"]): r["allowed"] for r in own.QUERIES["compatibility"](spark, str(tmp_path)).collect()}
    assert got == {(a, b): a == b or "j" in (a, b) for a in "abj" for b in "abj"}


def test_the_embedding_is_of_nations_and_brands(spark, small):
    got = own.QUERIES["joint_embedding_example"](spark, small)
    brands = {r["p_brand"] for r in tables.load(spark, small, "part").select("p_brand").collect()}
    assert {r["id"] for r in got.where("side = 's'").collect()} <= brands


def test_sources(spark, tmp_path):
    wide = spark.createDataFrame([("a", "x", None), ("b", "y", "z")], "site string, i1 string, i2 string")
    forms = tables.from_wide(wide)
    assert forms.count() == 3
    forms.write.csv(str(tmp_path / "c"))
    forms.write.json(str(tmp_path / "j"))
    assert tables.read_forms(spark, str(tmp_path / "c"), "csv").count() == tables.read_forms(spark, str(tmp_path / "j"), "json").count() == 3
    with pytest.raises(ValueError):
        tables.load(spark, "x", "nope")
