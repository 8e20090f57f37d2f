"""A shard log with size-tiered compaction, in DataFrame functions only.

Arrivals are appended as small immutable shards. A run is a shard of the log, whatever arrivals it
holds; its size is the bytes of its texts. Compaction puts runs into tiers by size (a factor of
`fanout` each) and packs neighbours of every tier that has at least `fanout` runs into runs of
about the target size; where that fills a higher tier, it is packed too, on the manifest alone,
before any row moves. Runs from half the target on are full and stay. So a compaction writes a row
once at most, runs climb from tier to tier over compactions, and one that finds no tier to merge
commits nothing.

Every change is a new version: shards and manifest are written under fresh names first, then one
rename that cannot overwrite makes the version visible, so readers see all of it or nothing, and a
lost race is an error. The manifest is a table of any number of files with a row for each run and
arrival; running sums over runs are taken in two levels, so no task sees them all. Each new run is
written by a task of its own.

Defined results: null texts count no bytes; a null arrival is an arrival of its own; repeated rows
stay; an empty table gives a version without shards. All columns are kept, inside one struct, so
their names never clash with the log's own.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F, types as T

from copartite.storage import materialise, release, shared_dir

MANIFEST = "folder string, shard string, arrival long, n_rows long, n_bytes long"
BLOCK = 4096
#: Bytes of text that make a run full, runs of a tier that are merged, bytes of the lowest tier.
TARGET, FANOUT, UNIT = 64 << 20, 4, 1 << 18
#: Rows about runs, of some 100 bytes, up to which they are broadcast to the rows of the log.
BROADCAST_RUNS = 200_000


class VersionTaken(RuntimeError):
    """Another writer has committed this version first."""


def running_sum(runs: DataFrame, tier: str, order: list[str], size: str) -> DataFrame:
    """runs with `before`: the sum of size over earlier rows of the tier; blocks of order[0] first, then within."""
    blocked = runs.withColumn("_block", F.floor(F.col(order[0]) / BLOCK))
    blocks = blocked.groupBy(F.col(tier).alias("_t"), F.col("_block").alias("_b")).agg(F.sum(size).alias("_s"))
    to = Window.partitionBy("_t").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.select("_t", "_b", F.coalesce(F.sum("_s").over(to), F.lit(0)).alias("_base"))
    inside = Window.partitionBy(tier, "_block").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = blocked.withColumn("_own", F.coalesce(F.sum(size).over(inside), F.lit(0)))
    out = out.join(blocks, (F.col(tier) == F.col("_t")) & (F.col("_block") == F.col("_b")))
    return out.withColumn("before", F.col("_base") + F.col("_own")).drop("_block", "_t", "_b", "_base", "_own")


def tier_sql(size: str, target: int, fanout: int, unit: int) -> str:
    """The tier of a size: -1 for a full run, else how often unit can be multiplied by fanout within it."""
    steps, bound = [], unit * fanout
    while 2 * bound <= target:
        steps.append(f"CASE WHEN {size} >= {bound} THEN 1 ELSE 0 END")
        bound *= fanout
    return f"CASE WHEN 2 * {size} >= {target} THEN -1 ELSE {' + '.join(['0', *steps])} END"


def merge_once(runs: DataFrame, target: int, fanout: int, unit: int) -> DataFrame:
    """run, first, n_bytes, into (the run that it becomes part of, or null if it stays)."""
    tiered = runs.withColumn("tier", F.expr(tier_sql("n_bytes", target, fanout, unit)))
    ready = tiered.where("tier >= 0").groupBy(F.col("tier").alias("_ready")).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") >= fanout).select("_ready")
    placed = running_sum(tiered.join(ready, F.col("tier") == F.col("_ready"), "left_semi"), "tier", ["first", "run"], "n_bytes").withColumn("_group", F.floor(F.col("before") / target))
    groups = placed.groupBy("tier", "_group").agg(F.min(F.struct("first", "run")).alias("_head"), F.count(F.lit(1)).alias("_many")).where("_many > 1")
    into = placed.join(groups, ["tier", "_group"]).select(F.col("run").alias("_run"), F.col("_head.run").alias("into"))
    return runs.join(into, F.col("run") == F.col("_run"), "left").select("run", "first", "n_bytes", "into")


def compaction_plan(runs: DataFrame, target: int, fanout: int, unit: int) -> tuple[DataFrame | None, list[str]]:
    """run, into of all runs (run, first, n_bytes), or None if all stay; and paths to release. into names the least member."""
    now, plan, paths = runs, None, []
    while True:
        step, path = materialise(merge_once(now, target, fanout, unit), "merging")
        paths.append(path)
        if not step.where("into IS NOT NULL").limit(1).count():
            return plan, paths
        now = step.groupBy(F.coalesce("into", "run").alias("run")).agg(F.min("first").alias("first"), F.sum("n_bytes").alias("n_bytes"))
        moved = step.select("run", F.coalesce("into", "run").alias("into"))
        if plan is not None:
            moved = moved.select(F.col("run").alias("_run"), F.col("into").alias("_to"))
            moved = plan.join(moved, F.col("into") == F.col("_run")).select("run", F.col("_to").alias("into"))
        plan, path = materialise(moved, "plan")
        paths.append(path)


def _sent(runs: DataFrame) -> DataFrame:
    """runs, to be broadcast if they are counted to be few; otherwise the join shuffles."""
    return F.broadcast(runs) if runs.limit(BROADCAST_RUNS + 1).count() <= BROADCAST_RUNS else runs


class ShardLog:
    def __init__(self, spark: SparkSession, root: str, schema: T.StructType, text: str = "text"):
        self.spark, self.root, self.schema, self.text = spark, root.rstrip("/"), schema, text
        self._jvm = spark.sparkContext._jvm
        self._conf = spark.sparkContext._jsc.hadoopConfiguration()

    def _path(self, path: str):
        return self._jvm.org.apache.hadoop.fs.Path(path)

    def version(self) -> int:
        """The newest committed version; 0 before the first."""
        folder = self._path(f"{self.root}/manifest")
        fs = folder.getFileSystem(self._conf)
        names = [s.getPath().getName() for s in fs.listStatus(folder)] if fs.exists(folder) else []
        return max([0, *(int(n[1:]) for n in names if n.startswith("v"))])

    def manifest(self, version: int | None = None) -> DataFrame:
        version = self.version() if version is None else version
        if version == 0:
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(f"{self.root}/manifest/v{version:08d}")

    def commit(self, manifest: DataFrame, after: int) -> int:
        """Make the manifest version after + 1, or raise VersionTaken."""
        made = f"{self.root}/staged/{uuid.uuid4().hex}"
        manifest.select(*T.StructType.fromDDL(MANIFEST).names).write.parquet(made)
        self._path(made).getFileSystem(self._conf).mkdirs(self._path(f"{self.root}/manifest"))
        context = self._jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._path(made).toUri(), self._conf)
        never = self.spark.sparkContext._gateway.new_array(self._jvm.org.apache.hadoop.fs.Options.Rename, 0)
        try:
            context.rename(self._path(made), self._path(f"{self.root}/manifest/v{after + 1:08d}"), never)
        except Exception as e:
            if "AlreadyExists" in str(e) or "already exists" in str(e):
                raise VersionTaken(after + 1) from e
            raise
        return after + 1

    def _rows(self, manifest: DataFrame) -> DataFrame:
        """row, arrival, folder, shard of the runs in a manifest: one scan of the folders that it names."""
        fields = [T.StructField("row", self.schema), T.StructField("arrival", T.LongType()), T.StructField("folder", T.StringType()), T.StructField("shard", T.StringType())]
        folders = [f"{self.root}/data/folder={r['folder']}" for r in manifest.select("folder").distinct().collect()]  # one a commit
        if not folders:
            return self.spark.createDataFrame([], T.StructType(fields))
        live = manifest.select(F.col("folder").alias("_f"), F.col("shard").alias("_s")).distinct()
        rows = self.spark.read.schema(T.StructType(fields)).option("basePath", f"{self.root}/data").parquet(*folders)
        return rows.join(_sent(live), (F.col("folder") == F.col("_f")) & (F.col("shard") == F.col("_s")), "left_semi")

    def append(self, arrivals: DataFrame, arrival: Column) -> int:
        """Write each arrival as a shard of its own (no shuffle), and commit them beside what there is."""
        before, name = self.version(), uuid.uuid4().hex
        folder = f"{self.root}/data/folder={name}"
        named = arrivals.select(F.struct(*[F.col(f"`{c}`") for c in arrivals.columns]).alias("row"), F.coalesce(arrival.cast("long"), F.lit(-1)).alias("arrival"))
        named.withColumn("shard", F.concat(F.lit("a"), "arrival")).write.option("compression", "zstd").partitionBy("shard").parquet(folder)
        size = F.coalesce(F.octet_length(F.col("row").getField(self.text)), F.lit(0)).cast("long")
        schema = T.StructType([T.StructField("row", self.schema), T.StructField("arrival", T.LongType()), T.StructField("shard", T.StringType())])
        written = self.spark.read.schema(schema).option("basePath", folder).parquet(folder)
        described = written.groupBy("shard", "arrival").agg(F.count(F.lit(1)).alias("n_rows"), F.sum(size).alias("n_bytes")).withColumn("folder", F.lit(name))
        return self.commit(self.manifest(before).unionByName(described), before)

    def compact(self, target: int = TARGET, fanout: int = FANOUT, unit: int = UNIT) -> int:
        """Merge runs by the plan and commit; runs left alone keep their files. The version, new or not."""
        before, name = self.version(), uuid.uuid4().hex
        old = self.manifest(before).withColumn("run", F.concat_ws("/", "folder", "shard"))
        runs = old.groupBy("run").agg(F.min("arrival").alias("first"), F.sum("n_bytes").alias("n_bytes"))
        plan, paths = compaction_plan(runs, target, fanout, unit)
        if plan is None:
            release(self.spark, *paths)
            return before
        least = runs.select(F.col("run").alias("into"), F.concat(F.lit("m"), F.col("first")).alias("to"), F.col("first").alias("_first"))
        many = plan.groupBy("into").agg(F.count(F.lit(1)).alias("_many")).where("_many > 1").select("into")
        heads, heads_path = materialise(many.join(least, "into"), "heads")
        n = heads.count()
        # heads get dense numbers by a range sort, so each new run is one task's work
        ranged, ranged_path = materialise(heads.repartitionByRange("_first", "into").sortWithinPartitions("_first", "into").select("into", "to", F.spark_partition_id().alias("_p"), F.monotonically_increasing_id().alias("_at")), "ranged")
        offset = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
        parts = ranged.groupBy("_p").agg(F.min("_at").alias("_low"), F.count(F.lit(1)).alias("_k")).select(F.col("_p").alias("_part"), "_low", F.coalesce(F.sum("_k").over(offset), F.lit(0)).alias("_base"))
        numbered = ranged.join(parts, F.col("_p") == F.col("_part")).withColumn("_number", (F.col("_base") + F.col("_at") - F.col("_low")).cast("int"))
        merged, merged_path = materialise(plan.join(numbered, "into").select(F.col("run").alias("_merged"), F.concat_ws("-", "to", "_number").alias("_to"), "_number"), "merged")
        taken = old.join(merged, F.col("run") == F.col("_merged"))
        rows = self._rows(taken).join(_sent(merged), F.concat_ws("/", "folder", "shard") == F.col("_merged"))
        rows.repartitionById(n, "_number").select("row", "arrival", F.col("_to").alias("shard")).write.option("compression", "zstd").partitionBy("shard").parquet(f"{self.root}/data/folder={name}")
        made = taken.groupBy(F.col("_to").alias("shard"), "arrival").agg(F.sum("n_rows").alias("n_rows"), F.sum("n_bytes").alias("n_bytes")).withColumn("folder", F.lit(name))
        kept = old.join(merged, F.col("run") == F.col("_merged"), "left_anti").drop("run")
        before = self.commit(kept.unionByName(made), before)
        release(self.spark, heads_path, ranged_path, merged_path, *paths)
        return before

    def read(self, version: int | None = None) -> DataFrame:
        """row (a struct), arrival, shard of a version's rows."""
        return self._rows(self.manifest(version)).select("row", "arrival", "shard")


def arrive_in_batches(spark: SparkSession, docs: DataFrame, root: str, of: int = 1000, target: int = TARGET, fanout: int = FANOUT, unit: int = UNIT) -> ShardLog:
    """Documents by `of` ids an arrival: two of three batches, a compaction, the third, a compaction."""
    log = ShardLog(spark, root, docs.schema)
    arrival = F.coalesce(F.floor(F.col("doc_id") / of), F.lit(-1))
    batch = F.pmod(arrival, F.lit(3))
    for turn in range(3):
        log.append(docs.where(batch == turn), arrival)
        if turn:
            log.compact(target, fanout, unit)
    return log


def op2_shards(spark, sf_dir, **sizes):
    """Documents arrive by thousands of ids in three batches, are compacted twice and read back."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    log = arrive_in_batches(spark, docs, f"{shared_dir(spark)}/shards-{uuid.uuid4().hex}", **sizes)
    return log.read().select(
        F.col("row.doc_id").alias("doc_id"),
        "arrival",
        "shard",
        F.coalesce(F.octet_length("row.text"), F.lit(0)).cast("long").alias("n_bytes"),
        F.sha2(F.coalesce(F.col("row.text"), F.lit("")).cast("binary"), 256).alias("text_sha256"),
    )


def _rounds_sql(runs: str, name: str, target: int, fanout: int, unit: int, rounds: int = 6) -> str:
    """CTEs that merge the runs (run: its least arrival, n) of one compaction, round by round; then name and name_of."""
    out = [f"{name}0 AS ({runs})", f"{name}_m0 AS (SELECT run AS member, run FROM {name}0)"]
    for k in range(rounds):
        out.append(f"""{name}_t{k} AS (SELECT *, {tier_sql('n', target, fanout, unit)} AS tier FROM {name}{k}),
{name}_g{k} AS (SELECT *, CAST(floor(coalesce(sum(n) OVER (PARTITION BY tier ORDER BY run ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) / {target}.0) AS BIGINT) AS g, count(*) OVER (PARTITION BY tier) AS many FROM {name}_t{k}),
{name}_h{k} AS (SELECT run, n, CASE WHEN tier >= 0 AND many >= {fanout} THEN min(run) OVER (PARTITION BY tier, g) ELSE run END AS head FROM {name}_g{k}),
{name}{k + 1} AS (SELECT head AS run, sum(n) AS n FROM {name}_h{k} GROUP BY head),
{name}_m{k + 1} AS (SELECT member, head AS run FROM {name}_m{k} JOIN {name}_h{k} USING (run))""")
    return ",\n".join(out) + f",\n{name}_runs AS (SELECT * FROM {name}{rounds}), {name}_of AS (SELECT member, run, count(*) OVER (PARTITION BY run) > 1 AS merged FROM {name}_m{rounds})"


def op2_sql(of: int = 1000, target: int = TARGET, fanout: int = FANOUT, unit: int = UNIT) -> str:
    return f"""
WITH d AS (
  SELECT doc_id, CAST(coalesce(floor(doc_id / {of}.0), -1) AS BIGINT) AS arrival, CAST(coalesce(strlen(text), 0) AS BIGINT) AS n_bytes,
         sha256(coalesce(text, '')) AS text_sha256
  FROM documents),
arrived AS (SELECT arrival AS run, (arrival % 3 + 3) % 3 < 2 AS early, sum(n_bytes) AS n FROM d GROUP BY ALL),
{_rounds_sql('SELECT run, n FROM arrived WHERE early', 'c', target, fanout, unit)},
{_rounds_sql('SELECT run, n FROM c_runs UNION ALL SELECT run, n FROM arrived WHERE NOT early', 'l', target, fanout, unit)},
one AS (SELECT member AS arrival, run, merged, dense_rank() OVER (PARTITION BY merged ORDER BY run) - 1 AS number FROM c_of),
two AS (SELECT member, run, merged, dense_rank() OVER (PARTITION BY merged ORDER BY run) - 1 AS number FROM l_of),
named AS (
  SELECT a.run AS arrival, CASE WHEN two.merged THEN 'm' || two.run || '-' || two.number WHEN one.merged THEN 'm' || one.run || '-' || one.number ELSE 'a' || a.run END AS shard
  FROM arrived a LEFT JOIN one ON a.run = one.arrival JOIN two ON two.member = coalesce(one.run, a.run))
SELECT d.doc_id, d.arrival, shard, d.n_bytes, d.text_sha256
FROM d JOIN named ON d.arrival = named.arrival
"""


OP2_SQL = op2_sql()
