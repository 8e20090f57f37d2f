"""Host-level quality rules, in DataFrame functions only.

Each document is measured; each rule's failures, and those of any rule, are counted by host. For
each rule a beta prior is fitted to all hosts: its mean is the overall rate, its strength follows
from how much more hosts differ than chance lets them. A host's rate is shrunk towards it, and a
rule rejects the host where the shrunk rate is both high and a multiple of the overall one. The
verdicts, with the rules that made them, join the host's documents.

Defined results: a null or blank text has no words (all measures 0, base failure). A null host is
a host of its own. Repeated rows are measured each. An empty table gives an empty table. Extra
columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from copartite.storage import materialise

SPACE = r"[\x20\x09-\x0D]+"
WINDOW = 5

#: A rule's name and the SQL condition under which a document fails it.
RULES = {
    "too_short": "n_words < 10",
    "repetitive": "100 * n_repeat_words > 20 * n_words",
    "symbols": "10 * n_symbols > n_words",
    "repeated_lines": "n_dup_lines > 0 AND 100 * n_dup_lines > 30 * n_lines",
}
BASE = ("too_short", "repetitive")
ANY = "any"
#: A rule rejects a host from this shrunk rate on, and from so many times the overall rate.
LEAST_RATE, TIMES = 0.25, 2.0
#: Rows of some 100 bytes up to which the host table is broadcast.
BROADCAST_HOSTS = 200_000


def measure(docs: DataFrame, key: str = "doc_id", text: str = "text", host: str = "source") -> DataFrame:
    """key, host, n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words (longs).

    Arrays stay inside the row: no explode, so no shuffle. Windows are compared by 64-bit hash;
    only texts that have a repeated window sort theirs.
    """
    d = docs.select(F.col(key).alias("key"), F.col(host).alias("host"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    d = d.select("key", "host", "text", F.array_remove(F.split("text", SPACE, -1), "").alias("words"), F.filter(F.split("text", "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("lines"))
    at = ", ".join(f"get(words, i + {j})" for j in range(WINDOW))
    d = d.select(
        "key",
        "host",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("text", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.expr(f"CASE WHEN size(words) >= {WINDOW} THEN transform(sequence(0, size(words) - {WINDOW}), i -> xxhash64({at})) ELSE array() END").alias("windows"),
    )
    plain = [c for c in d.columns if c != "windows"]
    d = d.select(*plain, F.expr("CASE WHEN size(array_distinct(windows)) < size(windows) THEN array_sort(transform(windows, (h, i) -> struct(h AS h, i AS i))) END").alias("sorted"))
    d = d.select(*plain, F.expr("array_sort(transform(filter(sorted, (e, k) -> coalesce(get(sorted, k - 1).h = e.h, false) OR coalesce(get(sorted, k + 1).h = e.h, false)), e -> e.i))").alias("starts"))
    covered = f"coalesce(aggregate(transform(starts, (p, k) -> least({WINDOW}, coalesce(get(starts, k + 1) - p, {WINDOW}))), 0L, (a, x) -> a + x), 0L)"
    return d.select(*plain, F.expr(covered).alias("n_repeat_words"))


def rule_failures_by_host(measured: DataFrame, rules: dict[str, str] | None = None) -> DataFrame:
    """host, n_docs, and for each rule and for ANY of them the number of documents that fail it."""
    rules = rules or RULES
    every = rules | {ANY: " OR ".join(f"({r})" for r in rules.values())}
    return measured.groupBy("host").agg(F.count(F.lit(1)).alias("n_docs"), *(F.sum(F.expr(f"int({rule})")).cast("long").alias(f"n_{name}") for name, rule in every.items()))


def priors(failures: DataFrame, names: list[str]) -> dict[str, tuple[float, float]]:
    """(mean, strength) of the beta prior of each rule, from one row of sums over hosts.

    The share of variance that lies between hosts is estimated by moments, hosts weighing by their
    documents: (S / (m (1 - m)) - (h - 1)) / (n - sum n_i**2 / n - (h - 1)), where S sums
    n_i (p_i - m)**2. A share of r is a strength of 1 / r - 1. Hosts that differ no more than by
    chance get the strength of all documents together, so that each is judged by the overall rate.
    """
    squares = [F.sum(F.expr(f"n_{r} * (n_{r} / n_docs)")).alias(f"q_{r}") for r in names]
    s = failures.agg(F.sum("n_docs").alias("n"), F.count(F.lit(1)).alias("h"), F.sum(F.expr("double(n_docs) * n_docs")).alias("nn"), *(F.sum(f"n_{r}").alias(f"bad_{r}") for r in names), *squares).first()
    made = {}
    for r in names:
        n, h, bad = s["n"] or 0, s["h"] or 0, s[f"bad_{r}"] or 0
        m, share = (bad / n if n else 0.0), 0.0
        if 0 < bad < n:
            room = n - s["nn"] / n - (h - 1)
            share = ((s[f"q_{r}"] - n * m * m) / (m * (1 - m)) - (h - 1)) / room if room > 0 else 0.0
        made[r] = m, min(float(n), max(1.0, 1 / share - 1)) if share > 1e-12 else float(n)
    return made


def host_verdicts(failures: DataFrame, rules: dict[str, str] | None = None, least_rate: float = LEAST_RATE, times: float = TIMES) -> DataFrame:
    """host, n_docs, rate_<rule> (shrunk), rejected_by (an array of rules) of rule_failures_by_host."""
    names = [*(rules or RULES), ANY]
    fitted = priors(failures, names)
    rates = {r: (F.col(f"n_{r}") + F.lit(m * k)) / (F.col("n_docs") + F.lit(k)) for r, (m, k) in fitted.items()}
    shrunk = failures.select("host", "n_docs", *(rates[r].alias(f"rate_{r}") for r in names))
    by = F.array_compact(F.array(*(F.when(F.col(f"rate_{r}") > max(least_rate, times * fitted[r][0]), F.lit(r)) for r in names)))
    return shrunk.withColumn("rejected_by", by)


def judge(docs: DataFrame, key: str = "doc_id", text: str = "text", host: str = "source", base: tuple[str, ...] = BASE, rules: dict[str, str] | None = None, least_rate: float = LEAST_RATE, times: float = TIMES) -> DataFrame:
    """One row a document: its measures, base_failed, kept, the host's shrunk rate of any failure and the rules that reject it.

    Hosts join back by broadcast where they are counted to be few, else by a shuffled equi-join,
    which adaptive execution splits for a host with many documents.
    """
    rules = rules or RULES
    measured = measure(docs, key, text, host).withColumn("base_failed", F.expr(" OR ".join(f"({rules[r]})" for r in base)))
    measured, _ = materialise(measured, "quality")
    hosts, _ = materialise(host_verdicts(rule_failures_by_host(measured, rules), rules, least_rate, times).withColumnRenamed("host", "of"), "hosts")
    hosts = hosts.select("of", F.col(f"rate_{ANY}").alias("host_rate"), F.array_join("rejected_by", ",").alias("host_rejected_by"))
    out = measured.join(F.broadcast(hosts) if hosts.count() <= BROADCAST_HOSTS else hosts, F.col("host").eqNullSafe(F.col("of")), "left")
    kept = ~F.col("base_failed") & (F.coalesce("host_rejected_by", F.lit("")) == "")
    return out.select(F.col("key").alias(key), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.round("host_rate", 6).alias("host_rate"), "host_rejected_by")


def op1_host_quality(spark, sf_dir):
    return judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP1_SQL = """
WITH base AS (
  SELECT doc_id, source, coalesce(text, '') AS text,
         regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS words,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines
  FROM documents),
grams AS (
  SELECT doc_id, i, list_slice(words, i, i + 4) AS g
  FROM (SELECT doc_id, words, unnest(range(1, len(words) - 3)) AS i FROM base WHERE len(words) >= 5)),
repeated AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM grams) WHERE c > 1),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM repeated) GROUP BY doc_id),
m AS (
  SELECT b.doc_id, source, CAST(len(words) AS BIGINT) AS n_words,
         CAST(length(array_to_string(words, '')) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(lines) AS BIGINT) AS n_lines,
         CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words
  FROM base b LEFT JOIN covered c ON b.doc_id = c.doc_id),
{rules}
SELECT f.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND rejected_by = '' AS kept, round(rate_any, 6) AS host_rate, rejected_by AS host_rejected_by
FROM f LEFT JOIN verdict v ON f.source IS NOT DISTINCT FROM v.source
"""


def _rules_sql() -> str:
    """CTEs from the measures m: failures by host, a prior for each rule, shrunk rates, verdicts."""
    every = RULES | {ANY: " OR ".join(f"({r})" for r in RULES.values())}
    out = [f"f AS (SELECT *, {' OR '.join(f'({RULES[r]})' for r in BASE)} AS base_failed FROM m)"]
    out.append(f"hosts AS (SELECT source, count(*) AS n, {', '.join(f'count(*) FILTER (WHERE {rule}) AS b_{r}' for r, rule in every.items())} FROM f GROUP BY source)")
    for r in every:
        out.append(f"s_{r} AS (SELECT sum(n) AS n, count(*) - 1 AS free, sum(n::DOUBLE * n) / sum(n) AS nn, sum(b_{r}) AS bad, sum(b_{r}) / sum(n) AS mean, sum(b_{r} * (b_{r} / n)) AS q FROM hosts)")
        out.append(f"r_{r} AS (SELECT n, mean, CASE WHEN bad > 0 AND bad < n AND n - nn - free > 0 THEN ((q - n * mean * mean) / (mean * (1 - mean)) - free) / (n - nn - free) ELSE 0 END AS share FROM s_{r})")
        out.append(f"p_{r} AS (SELECT mean AS m_{r}, CASE WHEN share > 1e-12 THEN least(n, greatest(1.0, 1 / share - 1)) ELSE n END AS k_{r} FROM r_{r})")
    rates = ", ".join(f"(b_{r} + m_{r} * k_{r}) / (n + k_{r}) AS rate_{r}, m_{r}" for r in every)
    out.append(f"shrunk AS (SELECT source, {rates} FROM hosts, {', '.join(f'p_{r}' for r in every)})")
    parts = ", ".join(f"CASE WHEN rate_{r} > greatest({LEAST_RATE}, {TIMES} * m_{r}) THEN '{r}' END" for r in every)
    out.append(f"verdict AS (SELECT source, rate_any, concat_ws(',', {parts}) AS rejected_by FROM shrunk)")
    return ",\n".join(out)


OP1_SQL = OP1_SQL.replace("{rules}", _rules_sql())
