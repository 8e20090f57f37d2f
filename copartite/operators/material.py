"""Selecting and cutting material: sites, items, marks, segments, segment classes, references.

forms: site, item, form (string) and, once cut, segs (array of segments).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

GAP = "-"


def select_sites(forms: DataFrame, keep: Column) -> DataFrame:
    """Sites of one country or transcription practice; the filter reaches the scan."""
    return forms.where(keep)


def select_items(items: DataFrame, rules: list[Column]) -> DataFrame:
    """Items that any of the rules admits (such as: noun and plural)."""
    return items.where(reduce(lambda a, b: a | b, rules))


def drop_items(items: DataFrame, deny: DataFrame) -> DataFrame:
    return items.join(deny.select("item"), "item", "left_anti")


def several_lexemes(forms: DataFrame, lexeme: str = "lexeme") -> DataFrame:
    """item, n_lexemes of items that are not one lexeme everywhere."""
    return forms.groupBy("item").agg(F.count_distinct(lexeme).alias("n_lexemes")).where("n_lexemes > 1")


def strip_marks(form: Column, marks: str | None = None) -> Column:
    """The form without the given marks, or without any combining or modifier mark."""
    return F.translate(form, marks, "") if marks else F.regexp_replace(form, r"[\p{M}\p{Lm}\p{Sk}]", "")


def segment(form: Column, symbols: list[str] | None = None) -> Column:
    """One segment a character, or the longest of the given symbols where one fits."""
    several = sorted((s for s in symbols or [] if len(s) > 1), key=lambda s: (-len(s), s))
    one = r"\P{M}\p{M}*"
    pattern = "|".join([*(f"\\Q{s}\\E" for s in several), one])
    return F.regexp_extract_all(form, F.lit(f"({pattern})"), 1)


def with_segments(forms: DataFrame, symbols: list[str] | None = None) -> DataFrame:
    return forms.withColumn("segs", segment(F.col("form"), symbols))


def inventory(forms: DataFrame) -> DataFrame:
    """One row: n_sites, n_items, n_symbols, mean_length (segments a form)."""
    sizes = forms.agg(F.count_distinct("site").alias("n_sites"), F.count_distinct("item").alias("n_items"), F.avg(F.size("segs")).alias("mean_length"))
    symbols = forms.select(F.explode("segs").alias("x")).agg(F.count_distinct("x").alias("n_symbols"))
    return sizes.join(symbols).select("n_sites", "n_items", "n_symbols", "mean_length")


def coverage(forms: DataFrame) -> DataFrame:
    """kind ('site' or 'item'), id, n: items of each site, sites of each item."""
    by_site = forms.groupBy(F.col("site").alias("id")).agg(F.count_distinct("item").alias("n")).select(F.lit("site").alias("kind"), "id", "n")
    by_item = forms.groupBy(F.col("item").cast("string").alias("id")).agg(F.count_distinct("site").alias("n")).select(F.lit("item").alias("kind"), "id", "n")
    return by_site.unionByName(by_item)


def segment_classes(spark: SparkSession, vowels: str, consonants: str, semivowels: str = "", syllabic: str = "") -> DataFrame:
    """symbol, is_vowel, is_consonant, is_semivowel, is_syllabic."""
    every = sorted({*vowels, *consonants, *semivowels, *syllabic})
    rows = [(x, x in vowels, x in consonants or x in syllabic, x in semivowels, x in syllabic) for x in every]
    return spark.createDataFrame(rows, "symbol string, is_vowel boolean, is_consonant boolean, is_semivowel boolean, is_syllabic boolean")


def compatibility(classes: DataFrame) -> DataFrame:
    """ref, var, allowed for all pairs of symbols (a table bounded by the alphabet).

    Vowels go with vowels, consonants with consonants, semivowels with either, and syllabic
    consonants with vowels too. A gap goes with anything and is not listed.
    """
    a = classes.select(F.col("symbol").alias("ref"), *(F.col(c).alias(f"a_{c}") for c in classes.columns[1:]))
    b = classes.select(F.col("symbol").alias("var"), *(F.col(c).alias(f"b_{c}") for c in classes.columns[1:]))
    allowed = (
        (F.col("a_is_vowel") & F.col("b_is_vowel"))
        | (F.col("a_is_consonant") & F.col("b_is_consonant"))
        | F.col("a_is_semivowel")
        | F.col("b_is_semivowel")
        | (F.col("a_is_syllabic") & F.col("b_is_vowel"))
        | (F.col("a_is_vowel") & F.col("b_is_syllabic"))
        | (F.col("ref") == F.col("var"))
    )
    return a.crossJoin(b).select("ref", "var", allowed.alias("allowed"))


def pair_with_reference(forms: DataFrame, reference: str) -> DataFrame:
    """site, item, ref, var: each other site's form beside the reference site's form of the item."""
    ref = forms.where(F.col("site") == reference).select("item", F.col("form").alias("ref"))
    return forms.where(F.col("site") != reference).join(ref, "item").select("site", "item", "ref", F.col("form").alias("var"))


def pair_with_standard(forms: DataFrame, standard: DataFrame) -> DataFrame:
    """The same with outside reference forms (item, form); no site is left out."""
    return forms.join(standard.select("item", F.col("form").alias("ref")), "item").select("site", "item", "ref", F.col("form").alias("var"))


def nearest_site(forms: DataFrame, standard: DataFrame) -> DataFrame:
    """site, dist of every site to the standard (mean edit distance), nearest first by `rank`."""
    from copartite.operators.report import global_rank

    d = pair_with_standard(forms, standard).groupBy("site").agg(F.avg(F.levenshtein("ref", "var")).alias("dist"))
    return global_rank(d, [F.col("dist"), F.col("site")], "rank")


def distinct_pairs(pairs: DataFrame) -> DataFrame:
    """pair_id, ref, var, weight: every pair of forms once. Partial counts make the shuffle small."""
    return pairs.groupBy("ref", "var").agg(F.count(F.lit(1)).alias("weight")).select(F.xxhash64("ref", "var").alias("pair_id"), "ref", "var", "weight")


def compare_references(a: DataFrame, b: DataFrame) -> DataFrame:
    """s, n_a, n_b: rows that show a correspondence under either reference; 0 where it vanishes."""
    left, right = a.groupBy("s").agg(F.count_distinct("r").alias("n_a")), b.groupBy("s").agg(F.count_distinct("r").alias("n_b"))
    return left.join(right, "s", "full_outer").na.fill(0, ["n_a", "n_b"])
