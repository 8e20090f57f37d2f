"""A corpus made ready for training: STAGES in order, each written and read again.

Documents that the toxicity lexicon rejects go; one document of each near-copy class stays; words
of passages that an earlier document has are cut out; documents that hold a benchmark passage go;
what is left is encoded. All stages but the last return the columns of documents.

Defined results: a null text stays null through all stages and gets no ids; blank and empty texts
stay. Rows that repeat a key and its text become one; a row without a key passes near copies and
repeats as it is, whatever its text. Columns beside doc_id, text and n_chars, of any name, stay as
they are. An empty table gives an empty table. A document all of whose words are cut stays, empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from copartite.llm import decontaminate, near_copies, pieces, repeats, toxicity
from copartite.llm.queries import piece_model
from copartite.storage import materialise


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    lexicon = toxicity.fit_on_labels(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.reject(docs, lexicon)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_copies.keep_one(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """n_chars follows the text where a word went; other rows and columns stay as they are."""
    cut = repeats.remove_repeats(docs, carry=tuple(c for c in docs.columns if c not in ("doc_id", "text")))
    chars = F.when(F.col("n_removed") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("carried.n_chars"))
    own = {"doc_id": F.col("doc_id"), "text": F.col("text"), "n_chars": chars}
    return cut.select(*(own[c].alias(c) if c in own else F.col(f"carried.`{c}`").alias(c) for c in docs.columns))


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.encode_checked(docs, piece_model())


STAGES = [
    ("toxicity", drop_toxic),
    ("near_copies", drop_near_copies),
    ("repeats", cut_repeats),
    ("decontamination", drop_benchmark),
    ("pieces", encode),
]
#: Signatures, fitted curves and byte-wise coding have no SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs, _ = materialise(stage(spark, docs, sf_dir), name)
    return docs
