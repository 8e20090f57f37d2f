"""Chat formatting by perspective rotation, in DataFrame functions only.

For every participant of a dialogue the dialogue is rendered once with that speaker as the
assistant, the others as named users and system turns as they are; the mask holds the character
spans that the assistant says, its end mark included. Long dialogues are cut into parts of at most
`part_turns` turns, so a row is bounded whatever a dialogue's length. Turns are numbered by a range
sort and per-partition offsets, so one dialogue may fill many tasks.

Defined results: a null speaker is "unknown", a null text is empty; turns sort by number (nulls
first), then speaker, then text, and repeated rows stay; a null dialogue id is a dialogue of its
own; a dialogue of system turns alone has no participant and gives no row. Marks of the template
inside a text or name are broken by a space. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from copartite.storage import materialise

PART_TURNS = 64
SYSTEM = "system"


def numbered(turns: DataFrame, partitions: int | None = None) -> DataFrame:
    """conv, speaker, said, place (0 ... in the dialogue); no dialogue has to fit a task."""
    spark = turns.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    order = ["conv", "turn", "speaker", "said"]
    ranged = turns.repartitionByRange(n, *order).sortWithinPartitions(*order)
    ranged, _ = materialise(ranged.select("conv", "speaker", "said", F.spark_partition_id().alias("p"), F.monotonically_increasing_id().alias("at")), "turns")
    spans = ranged.groupBy("conv", "p").agg(F.min("at").alias("least"), F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("conv").orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.select(F.col("conv").alias("_c"), F.col("p").alias("_p"), "least", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    joined = ranged.join(spans, F.col("conv").eqNullSafe(F.col("_c")) & (F.col("p") == F.col("_p")))
    return joined.select("conv", "speaker", "said", (F.col("at") - F.col("least") + F.col("offset")).alias("place"))


def rotate(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", speaker: str = "role", text: str = "text", part_turns: int = PART_TURNS) -> DataFrame:
    """conv, part, perspective, n_turns, rendered, spans (array of (start, end) in characters)."""

    def plain(c: str):
        return F.replace(F.col(c), F.lit("<|"), F.lit("< |"))

    own = turns.select(F.col(conv).alias("conv"), F.col(turn).alias("turn"), F.coalesce(plain(speaker), F.lit("unknown")).alias("speaker"), F.coalesce(plain(text), F.lit("")).alias("said"))
    placed = numbered(own)
    parts = placed.groupBy("conv", F.floor(F.col("place") / part_turns).alias("part")).agg(F.array_sort(F.collect_list(F.struct("place", "speaker", "said"))).alias("turns"))
    people = placed.where(F.col("speaker") != SYSTEM).select(F.col("conv").alias("_c"), F.col("speaker").alias("perspective")).distinct()
    rows = parts.join(people, F.col("conv").eqNullSafe(F.col("_c"))).select("conv", "part", "perspective", "turns")
    head = f"CASE WHEN t.speaker = perspective THEN 'assistant' WHEN t.speaker = '{SYSTEM}' THEN '{SYSTEM}' ELSE concat('user name=', t.speaker) END"
    rows = rows.select("conv", "part", "perspective", F.expr(f"transform(turns, t -> struct(concat('<|start|>', {head}, '\\n') AS head, concat(t.said, '<|end|>') AS body, t.speaker = perspective AS own))").alias("pieces"))
    lengths = "transform(pieces, x -> length(x.head) + length(x.body) + 1)"
    rows = rows.select("conv", "part", "perspective", "pieces", F.expr(f"aggregate({lengths}, array(0), (a, x) -> array_append(a, element_at(a, -1) + x))").alias("starts"))
    spans = "filter(transform(pieces, (x, i) -> CASE WHEN x.own THEN struct(starts[i] + length(x.head) AS start, starts[i] + length(x.head) + length(x.body) AS end) END), s -> s IS NOT NULL)"
    rendered = "array_join(transform(pieces, x -> concat(x.head, x.body, '\\n')), '')"
    return rows.select(F.col("conv").alias(conv), "part", "perspective", F.size("pieces").cast("long").alias("n_turns"), F.expr(rendered).alias("rendered"), F.expr(spans).alias("spans"))


def op3_rotation(spark, sf_dir):
    made = rotate(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    return made.select("conv_id", F.col("part").cast("long").alias("part"), "perspective", "n_turns", "rendered", F.expr("array_join(transform(spans, s -> concat(s.start, '-', s.end)), ',')").alias("mask"))


OP3_SQL = """
WITH t AS (
  SELECT conv_id, replace(coalesce(role, 'unknown'), '<|', '< |') AS speaker, replace(coalesce(text, ''), '<|', '< |') AS said,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, 'unknown'), coalesce(text, '')) - 1 AS place
  FROM conversations),
people AS (SELECT DISTINCT conv_id, speaker AS perspective FROM t WHERE speaker <> 'system'),
pieces AS (
  SELECT t.conv_id, CAST(floor(place / 64.0) AS BIGINT) AS part, perspective, place, speaker = perspective AS own,
         '<|start|>' || CASE WHEN speaker = perspective THEN 'assistant' WHEN speaker = 'system' THEN 'system' ELSE 'user name=' || speaker END || chr(10) AS head,
         said || '<|end|>' AS body
  FROM t JOIN people p ON t.conv_id IS NOT DISTINCT FROM p.conv_id),
placed AS (
  SELECT *, coalesce(sum(length(head) + length(body) + 1) OVER (PARTITION BY conv_id, part, perspective ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
  FROM pieces)
SELECT conv_id, part, perspective, count(*) AS n_turns, string_agg(head || body || chr(10), '' ORDER BY place) AS rendered,
       coalesce(string_agg(CAST(start + length(head) AS BIGINT) || '-' || CAST(start + length(head) + length(body) AS BIGINT), ',' ORDER BY place) FILTER (WHERE own), '') AS mask
FROM placed GROUP BY conv_id, part, perspective
"""
