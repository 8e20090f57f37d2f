"""Workloads on the given tables, each as forms (site, item, form) or edges (r, s, w)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from copartite.sources.tables import load
from copartite.storage import materialise

NOT_LETTERS = "[^a-zßäçèéêíñóöü]+"
VOWELS, SEMIVOWELS = "aeiouyäèéêíóöü", "jwy"
CONSONANTS = "bcdfghjklmnpqrstvwxzßçñ"
REFERENCE = "en/src0"
#: Frequent words that are sent to every task; more are joined by a shuffle.
SENT_WORDS = 500_000


def worked_example(spark: SparkSession) -> DataFrame:
    rows = [(r, s, 1.0) for r, cells in (("vaals", "c_d_w c_ins_schwa"), ("sittard", "c_d_w c_ins_schwa"), ("appelscha", "c_vowel c_ins_schwa"), ("oudega", "c_vowel c_ins_schwa")) for s in cells.split()]
    return spark.createDataFrame(rows, "r string, s string, w double")


def tokens(table: DataFrame, text: str = "text", *keep: str) -> DataFrame:
    return table.select(*keep, F.explode(F.split(F.lower(text), NOT_LETTERS)).alias("word")).where("word <> ''")


def rank_slot_forms(spark: SparkSession, folder: str, k: int = 40) -> DataFrame:
    """site, region, item, form: a site's k commonest words; the item is the rank. Counts are
    partial before the shuffle, and Spark keeps k rows a site and task before ranking."""
    counts = tokens(load(spark, folder, "documents"), "text", "lang", "source").groupBy("lang", "source", "word").agg(F.count(F.lit(1)).alias("n"))
    ranked = counts.withColumn("rank", F.row_number().over(Window.partitionBy("lang", "source").orderBy(F.desc("n"), "word"))).where(F.col("rank") <= k)
    return ranked.select(F.concat_ws("/", "lang", "source").alias("site"), F.col("lang").alias("region"), F.col("rank").cast("string").alias("item"), F.col("word").alias("form"))


def standard_forms(spark: SparkSession, folder: str, k: int = 40) -> DataFrame:
    """item, form: the k commonest words of all benchmark texts, as an outside reference."""
    counts = tokens(load(spark, folder, "benchmark")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    top = counts.orderBy(F.desc("n"), "word").limit(k)
    return top.withColumn("item", F.row_number().over(Window.orderBy(F.desc("n"), "word")).cast("string")).select("item", F.col("word").alias("form"))


def _frequent(edges: DataFrame, least: int) -> DataFrame:
    keep = edges.groupBy("s").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select("s")
    return edges.join(keep, "s", "left_semi").select("r", "s", F.lit(1.0).alias("w"))


def doc_word(spark: SparkSession, folder: str, least: int = 20) -> DataFrame:
    """Documents by words with document frequency of at least `least`.

    Where no doc_id comes twice, a document's distinct words are its pairs and no pair is shuffled:
    words are counted in a first pass over the texts, and the frequent ones, few, are joined in a second."""
    texts = load(spark, folder, "documents").select(F.col("doc_id").cast("string").alias("r"), "text")
    pairs = texts.select("r", F.explode(F.array_distinct(F.split(F.lower("text"), NOT_LETTERS))).alias("s")).where("s <> ''")
    rows, ids = texts.agg(F.count(F.lit(1)), F.count_distinct("r")).first()
    if rows != ids:
        return _frequent(pairs.distinct(), least)
    keep, _ = materialise(pairs.groupBy("s").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least).select("s"), "frequent")
    if keep.count() <= SENT_WORDS:
        keep = F.broadcast(keep)
    return pairs.join(keep, "s", "left_semi").select("r", "s", F.lit(1.0).alias("w"))


def customer_part(spark: SparkSession, folder: str) -> DataFrame:
    """Customers by parts. Equal pairs, which are few, are neighbours once dealt and sorted as numbers; a hash table
    of all pairs, as distinct() keeps one, takes longer."""
    orders, lines = load(spark, folder, "orders"), load(spark, folder, "lineitem")
    pairs = orders.select(F.col("o_orderkey").alias("k"), "o_custkey").join(lines.select(F.col("l_orderkey").alias("k"), "l_partkey"), "k").select("o_custkey", "l_partkey")
    again = F.lag(F.lit(1)).over(Window.partitionBy("o_custkey", "l_partkey").orderBy("l_partkey"))
    pairs = pairs.withColumn("_again", again).where("_again IS NULL")
    return pairs.select(F.col("o_custkey").cast("string").alias("r"), F.col("l_partkey").cast("string").alias("s"), F.lit(1.0).alias("w"))


def nation_brand_counts(spark: SparkSession, folder: str) -> DataFrame:
    """r, s, n: line items by the supplier's nation and the part's brand."""
    lines = load(spark, folder, "lineitem").select("l_suppkey", "l_partkey")
    joined = lines.join(load(spark, folder, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(load(spark, folder, "part"), F.col("l_partkey") == F.col("p_partkey"))
    nations = load(spark, folder, "nation").select("n_nationkey", "n_name")
    return joined.join(nations, F.col("s_nationkey") == F.col("n_nationkey")).groupBy(F.col("n_name").alias("r"), F.col("p_brand").alias("s")).agg(F.count(F.lit(1)).alias("n"))


def user_hour(spark: SparkSession, folder: str) -> DataFrame:
    e = load(spark, folder, "events")
    return e.select(F.col("user_id").cast("string").alias("r"), F.concat_ws("@", "event_type", F.hour("ts").cast("string")).alias("s")).distinct().withColumn("w", F.lit(1.0))


def user_key(spark: SparkSession, folder: str) -> DataFrame:
    e = load(spark, folder, "events")
    return e.select(F.col("user_id").cast("string").alias("r"), F.get_json_object("props", "$.k").alias("s")).where("s IS NOT NULL").distinct().withColumn("w", F.lit(1.0))


def vector_dimension(spark: SparkSession, folder: str, above: float = 0.1) -> DataFrame:
    cells = load(spark, folder, "embeddings").select(F.col("vec_id").cast("string").alias("r"), F.posexplode("embedding").alias("i", "x"))
    return cells.where(F.col("x").cast("double") > above).select("r", F.format_string("%02d", "i").alias("s"), F.lit(1.0).alias("w"))


def page_texts(spark: SparkSession, folder: str) -> DataFrame:
    """page_id, host, lang, text: scripts, styles and tags stripped."""
    plain = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " "), r"(?s)<[^>]*>", " ")
    return load(spark, folder, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/:]+)", 1).alias("host"), F.regexp_extract("html", r'<html[^>]*lang="([a-z]+)"', 1).alias("lang"), plain.alias("text"))


def page_word(spark: SparkSession, folder: str, least: int = 5, row: str = "page_id") -> DataFrame:
    pairs = tokens(page_texts(spark, folder), "text", row).select(F.col(row).cast("string").alias("r"), F.col("word").alias("s")).distinct()
    return _frequent(pairs, least)


def conversation_word(spark: SparkSession, folder: str, role: str = "user", least: int = 5) -> DataFrame:
    own = load(spark, folder, "conversations").where(F.col("role") == role)
    pairs = tokens(own, "text", "conv_id").select(F.col("conv_id").cast("string").alias("r"), F.col("word").alias("s")).distinct()
    return _frequent(pairs, least)


def part_names(spark: SparkSession, folder: str) -> DataFrame:
    """site (brand), item (type and size), form (least name): forms with incomplete coverage."""
    p = load(spark, folder, "part")
    return p.groupBy(F.col("p_brand").alias("site"), F.concat_ws("/", "p_type", F.col("p_size").cast("string")).alias("item")).agg(F.min("p_name").alias("form"))


def name_pairs(spark: SparkSession, folder: str) -> DataFrame:
    """All pairs of distinct part names (a bounded catalogue): ref <= var."""
    names = load(spark, folder, "part").select("p_name").distinct()
    return names.select(F.col("p_name").alias("ref")).join(names.select(F.col("p_name").alias("var")), F.col("ref") <= F.col("var"))


def conversation_language(spark: SparkSession, folder: str, role: str = "user") -> DataFrame:
    """id, truth of conversations: the language with most of their words that documents of one language only have."""
    spoken = tokens(load(spark, folder, "documents"), "text", "lang").distinct().groupBy("word").agg(F.min("lang").alias("truth"), F.count(F.lit(1)).alias("n")).where("n = 1").drop("n")
    own = tokens(load(spark, folder, "conversations").where(F.col("role") == role), "text", "conv_id").distinct()
    counts = own.join(spoken, "word").groupBy(F.col("conv_id").cast("string").alias("id"), "truth").agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("id").agg(F.min(F.struct((-F.col("n")).alias("n"), "truth")).alias("m")).select("id", F.col("m.truth").alias("truth"))


def form_endings(forms: DataFrame, length: int = 2) -> DataFrame:
    """Sites by the last letters of their forms: columns of another kind than sound correspondences."""
    ending = F.concat(F.lit("-"), F.expr(f"right(form, {length})"))
    return forms.select(F.col("site").alias("r"), ending.alias("s")).distinct().withColumn("w", F.lit(1.0))


def resampled(pairs: DataFrame, replicate: int, draws: int = 4) -> DataFrame:
    """pairs (site, item, ...) of items drawn with replacement: a copy for each time that an item is drawn.

    Poisson resampling by hash, so it needs no count of items and no order: an item comes
    floor-wise as often as a Poisson variable of mean 1 says, up to `draws`."""
    u = F.pmod(F.xxhash64("item", F.lit(replicate)), F.lit(1_000_003)) / 1_000_003.0
    times, below, term = F.lit(0), 0.0, 2.718281828459045**-1
    for k in range(draws):
        below += term
        times = times + F.when(u >= below, 1).otherwise(0)
        term /= k + 1
    return pairs.withColumn("_times", times).where("_times > 0").withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("_times")))).withColumn("item", F.concat_ws("#", "item", "_copy")).drop("_times", "_copy")


def document_item(spark: SparkSession, folder: str) -> DataFrame:
    """Documents by the benchmark items of which they hold a passage, ten consecutive words (a
    shorter item is one passage): a graph of many components."""
    words = F.split(F.col("text"), " ")
    items = load(spark, folder, "benchmark").where(F.trim("text") != "").select(F.col("item_id").cast("string").alias("s"), words.alias("w"), F.least(F.size(words), F.lit(10)).alias("n"))
    windows = items.select("s", "n", F.explode(F.expr("transform(sequence(0, size(w) - n), i -> array_join(slice(w, i + 1, n), ' '))")).alias("g")).distinct()
    sizes = [r["n"] for r in items.select("n").distinct().collect()]  # ten values at most
    d = load(spark, folder, "documents").select(F.col("doc_id").cast("string").alias("r"), words.alias("w"), F.explode(F.array(*map(F.lit, sizes)).cast("array<int>")).alias("n"))
    grams = d.where("size(w) >= n").select("r", "n", F.explode(F.expr("transform(sequence(0, size(w) - n), i -> array_join(slice(w, i + 1, n), ' '))")).alias("g"))
    return grams.join(windows, ["n", "g"]).select("r", "s").distinct().withColumn("w", F.lit(1.0))


def copy_families(spark: SparkSession, folder: str, size: int = 4, above: float = 0.4) -> DataFrame:
    """site (document), reference (least document of its family), item (word position), ref, var.

    Families are components of all pairs whose shingles' Jaccard similarity exceeds `above`.
    """
    from copartite.operators.overlap import families

    words = load(spark, folder, "documents").select(F.col("doc_id").alias("d"), F.split(F.lower("text"), NOT_LETTERS).alias("w"))
    words, _ = materialise(words, "words")
    shingles = F.array_sort(F.array_distinct(F.expr(f"transform(sequence(0, size(w) - {size}), i -> xxhash64(slice(w, i + 1, {size})))")))
    family = families(words.where(F.size("w") >= size).select(F.col("d").alias("id"), shingles.alias("elements")), above)
    mine = family.where("node <> component").join(words, F.col("node") == F.col("d")).select(F.col("node").alias("site"), "component", F.posexplode("w").alias("item", "var"))
    theirs = words.join(family.select("component").distinct(), F.col("d") == F.col("component")).select("component", F.posexplode("w").alias("item", "ref"))
    return mine.join(theirs, ["component", "item"]).where("ref <> '' AND var <> ''").select(F.col("site").cast("string").alias("site"), F.col("component").alias("reference"), F.col("item").cast("string").alias("item"), "ref", "var")
