"""Reading and writing of tables, transcriptions, edges and models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

FORMS = "site string, item string, form string"
EDGES = "r string, s string, w double"


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A given table; Parquet carries its own schema, so nothing is inferred from rows."""
    if name not in TABLES:
        raise ValueError(f"unknown table {name}")
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_forms(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Transcriptions (site, item, form) from parquet, csv, json, orc or tab-separated text."""
    if kind == "text":
        kind, options = "csv", {"sep": "\t"} | options
    return spark.read.schema(FORMS).options(**options).format(kind).load(path)


def from_wide(table: DataFrame, site: str = "site") -> DataFrame:
    """Long forms of a table with a row a site and a column an item; empty cells are left out."""
    items = [c for c in table.columns if c != site]
    return table.unpivot([F.col(site).alias("site")], items, "item", "form").where("form IS NOT NULL AND form <> ''")


def write_edges(edges: DataFrame, path: str, buckets_by: str | None = None, table: str | None = None, buckets: int = 64) -> None:
    """Edges as Parquet, or as a table bucketed by one side so that later joins need no shuffle."""
    if table:
        edges.write.mode("overwrite").bucketBy(buckets, buckets_by or "r").sortBy(buckets_by or "r").saveAsTable(table)
    else:
        edges.write.mode("overwrite").parquet(path)


def coordinates_text(edges: DataFrame) -> DataFrame:
    """Lines 'row column weight', the body of a coordinate matrix file."""
    return edges.select(F.concat_ws(" ", "r", "s", F.col("w").cast("string")).alias("value"))


def map_features(labels: DataFrame, places: DataFrame) -> DataFrame:
    """One GeoJSON feature a row from labels (id, cluster) and places (id, lon, lat)."""
    point = F.struct(F.lit("Point").alias("type"), F.array("lon", "lat").alias("coordinates"))
    feature = F.struct(F.lit("Feature").alias("type"), point.alias("geometry"), F.struct("id", "cluster").alias("properties"))
    return labels.join(places, "id").select(F.to_json(feature).alias("value"))
