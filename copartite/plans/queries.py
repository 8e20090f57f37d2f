"""Registered queries and, where SQL can express them, the SQL they are checked against."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from copartite.functions.alignment import Costs
from copartite.operators import align, baselines, graph, material, options, partition, quality, report, spectral
from copartite.plans import oracles, workloads as work
from copartite.sources.tables import load
from copartite.streaming import edges as stream
from copartite.storage import materialise, shared_dir

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _round(df: DataFrame, *names: str, places: int = 6) -> DataFrame:
    """Rounded doubles, without a negative nought."""
    return df.withColumns({n: F.round(n, places) + F.lit(0.0) for n in names})


# SQL of the workloads, shared by the oracles.
WORDS = "regexp_split_to_array(lower({0}), '[^a-zßäçèéêíñóöü]+')"
W1 = f"""
tok AS (SELECT lang, source, unnest({WORDS.format("text")}) AS word FROM documents),
cnt AS (SELECT lang, source, word, count(*) AS n FROM tok WHERE word <> '' GROUP BY ALL),
rk AS (SELECT *, row_number() OVER (PARTITION BY lang, source ORDER BY n DESC, word) AS rank FROM cnt),
forms AS (SELECT lang || '/' || source AS site, lang AS region, CAST(rank AS VARCHAR) AS item, word AS form FROM rk WHERE rank <= 40),
pairs AS (SELECT f.site, f.item, r.form AS ref, f.form AS var FROM forms f JOIN forms r ON f.item = r.item AND r.site = 'en/src0' WHERE f.site <> 'en/src0')"""
W3 = f"""
dw AS (SELECT DISTINCT CAST(doc_id AS VARCHAR) AS r, word AS s FROM (SELECT doc_id, unnest({WORDS.format("text")}) AS word FROM documents) WHERE word <> ''),
e AS (SELECT r, s, 1.0::DOUBLE AS w FROM dw WHERE s IN (SELECT s FROM dw GROUP BY s HAVING count(*) >= 20))"""
W3_LABELS = """
rl AS (SELECT CAST(doc_id AS VARCHAR) AS id, lang AS cluster FROM documents WHERE CAST(doc_id AS VARCHAR) IN (SELECT r FROM e)),
cl AS (SELECT s AS id, min(cluster) AS cluster FROM (SELECT s, cluster, n, max(n) OVER (PARTITION BY s) AS m FROM (SELECT s, cluster, count(*) AS n FROM e JOIN rl ON r = id GROUP BY ALL)) WHERE n = m GROUP BY s),
el AS (SELECT e.*, rl.cluster AS rc, cl.cluster AS cc FROM e JOIN rl ON r = rl.id JOIN cl ON s = cl.id)"""
W4_COUNTS = "c AS (SELECT CAST(o_custkey AS VARCHAR) AS r, CAST(l_partkey AS VARCHAR) AS s, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL)"
W4 = W4_COUNTS + ", e AS (SELECT r, s, 1.0::DOUBLE AS w FROM c)"
W5_COUNTS = "c AS (SELECT n_name AS r, p_brand AS s, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL)"
W7 = "e AS (SELECT CAST(vec_id AS VARCHAR) AS r, printf('%02d', i - 1) AS s, 1.0::DOUBLE AS w FROM (SELECT vec_id, unnest(range(1, 65)) AS i, embedding FROM embeddings) WHERE embedding[i]::DOUBLE > 0.1)"
W12 = "f AS (SELECT p_brand AS site, p_type || '/' || CAST(p_size AS VARCHAR) AS item, min(p_name) AS form FROM part GROUP BY ALL)"
DEGREES = "dr AS (SELECT r, sum(w) AS d FROM e GROUP BY r), ds AS (SELECT s, sum(w) AS d FROM e GROUP BY s)"
SCALED = DEGREES + ", a AS (SELECT e.r, e.s, w, w / sqrt(dr.d * ds.d) AS wn FROM e JOIN dr ON e.r = dr.r JOIN ds ON e.s = ds.s)"
TOKENS = (
    W12
    + """,
p12 AS (SELECT f.site, f.item, r.form AS ref, f.form AS var FROM f JOIN f r ON f.item = r.item AND r.site = 'Brand#11' WHERE f.site <> 'Brand#11' AND length(f.form) = length(r.form)),
t AS (SELECT site, item, CAST(i - 1 AS INTEGER) AS pos, ref[i] AS ref, var[i] AS var FROM (SELECT *, unnest(range(1, length(ref) + 1)) AS i FROM p12))"""
)


def _customer_part_counts(spark, d):
    o, li = load(spark, d, "orders"), load(spark, d, "lineitem")
    j = o.select(F.col("o_orderkey").alias("k"), F.col("o_custkey").cast("string").alias("r")).join(li.select(F.col("l_orderkey").alias("k"), F.col("l_partkey").cast("string").alias("s")), "k")
    return j.groupBy("r", "s").agg(F.count(F.lit(1)).alias("n"))


def _pairs(spark, d):
    return material.pair_with_reference(work.rank_slot_forms(spark, d), work.REFERENCE)


def _compatible(spark):
    return material.compatibility(material.segment_classes(spark, work.VOWELS, work.CONSONANTS, work.SEMIVOWELS))


def _w3_labels(spark, d):
    """Edges, and given labels: a document's language; a word's commonest language."""
    e, _ = materialise(work.doc_word(spark, d), "w3")
    rows = load(spark, d, "documents").select(F.lit("r").alias("side"), F.col("doc_id").cast("string").alias("id"), F.col("lang").alias("cluster"))
    rows = rows.join(e.select(F.col("r").alias("id")).distinct(), "id", "left_semi").select("side", "id", "cluster")
    counts = e.join(rows.select(F.col("id").alias("r"), "cluster"), "r").groupBy("s", "cluster").agg(F.count(F.lit(1)).alias("n"))
    cols = counts.groupBy("s").agg(F.min(F.struct((-F.col("n")).alias("n"), "cluster")).alias("m")).select(F.lit("s").alias("side"), F.col("s").alias("id"), F.col("m.cluster").alias("cluster"))
    return e, rows.unionByName(cols)


def _positional_tokens(spark, d):
    """tokens of equally long part names, position by position: correspondences without alignment."""
    forms = work.part_names(spark, d)
    pairs = material.pair_with_reference(forms, "Brand#11").where(F.length("ref") == F.length("var"))
    cut = pairs.select("site", "item", F.arrays_zip(material.segment(F.col("ref")).alias("ref"), material.segment(F.col("var")).alias("var")).alias("z"))
    return cut.select("site", "item", F.posexplode("z").alias("pos", "x")).select("site", "item", "pos", "x.ref", "x.var")


# Material and references


@query("inventory", f"WITH {W1} SELECT count(DISTINCT site) AS n_sites, count(DISTINCT item) AS n_items, (SELECT count(DISTINCT c) FROM (SELECT unnest(string_split(form, '')) AS c FROM forms)) AS n_symbols, round(avg(length(form)), 6) AS mean_length FROM forms")
def _inventory(spark, d):
    return _round(material.inventory(material.with_segments(work.rank_slot_forms(spark, d))), "mean_length")


@query("coverage", f"WITH {W1} SELECT 'site' AS kind, site AS id, count(DISTINCT item) AS n FROM forms GROUP BY site UNION ALL SELECT 'item', item, count(DISTINCT site) FROM forms GROUP BY item")
def _coverage(spark, d):
    return material.coverage(work.rank_slot_forms(spark, d))


@query("select_sites", f"WITH {W1} SELECT * FROM forms WHERE region IN ('de', 'fr')")
def _select_sites(spark, d):
    return material.select_sites(work.rank_slot_forms(spark, d), F.col("region").isin("de", "fr"))


_ITEMS = "it AS (SELECT item, count(*) AS n, max(length(form)) AS longest FROM forms GROUP BY item)"


def _items(spark, d):
    return work.rank_slot_forms(spark, d).groupBy("item").agg(F.count(F.lit(1)).alias("n"), F.max(F.length("form")).cast("long").alias("longest"))


@query("select_items", f"WITH {W1}, {_ITEMS} SELECT * FROM it WHERE longest <= 5 OR longest % 2 = 0")
def _select_items(spark, d):
    return material.select_items(_items(spark, d), [F.col("longest") <= 5, F.col("longest") % 2 == 0])


@query("drop_items", f"WITH {W1}, {_ITEMS} SELECT * FROM it WHERE item NOT IN (SELECT item FROM forms WHERE length(form) = 1)")
def _drop_items(spark, d):
    return material.drop_items(_items(spark, d), work.rank_slot_forms(spark, d).where(F.length("form") == 1))


@query("several_lexemes", f"WITH {W1} SELECT item, count(DISTINCT form[1:1]) AS n_lexemes FROM forms GROUP BY item HAVING count(DISTINCT form[1:1]) > 1")
def _lexemes(spark, d):
    """A form's first letter in the place of its lexeme."""
    return material.several_lexemes(work.rank_slot_forms(spark, d).withColumn("lexeme", F.substring("form", 1, 1)))


@query("strip_marks", f"WITH {W1} SELECT DISTINCT form, translate(form, 'ßñ', '') AS bare FROM forms")
def _strip(spark, d):
    return work.rank_slot_forms(spark, d).select("form", material.strip_marks(F.col("form"), "ßñ").alias("bare")).distinct()


QUERIES["rank_slot_forms"] = work.rank_slot_forms
ORACLES["rank_slot_forms"] = f"WITH {W1} SELECT * FROM forms"
query("reference_pairs", f"WITH {W1} SELECT * FROM pairs")(_pairs)


@query("distinct_pairs", f"WITH {W1} SELECT ref, var, count(*) AS weight FROM pairs GROUP BY ref, var")
def _distinct(spark, d):
    return material.distinct_pairs(_pairs(spark, d)).drop("pair_id")


@query("standard_pairs", f"WITH {W1}, b AS (SELECT word, count(*) AS n FROM (SELECT unnest({WORDS.format('text')}) AS word FROM benchmark) WHERE word <> '' GROUP BY word), st AS (SELECT CAST(row_number() OVER (ORDER BY n DESC, word) AS VARCHAR) AS item, word AS form FROM b ORDER BY n DESC, word LIMIT 40) SELECT f.site, f.item, st.form AS ref, f.form AS var FROM forms f JOIN st ON f.item = st.item")
def _standard(spark, d):
    return material.pair_with_standard(work.rank_slot_forms(spark, d), work.standard_forms(spark, d))


LETTERS = f"SELECT unnest(string_split('{work.VOWELS}', '')) AS x, 'v' AS k UNION ALL SELECT unnest(string_split('{work.CONSONANTS}', '')), 'c' UNION ALL SELECT unnest(string_split('{work.SEMIVOWELS}', '')), 's'"


@query("compatibility", f"WITH l AS ({LETTERS}), o AS (SELECT DISTINCT unnest(list_distinct(string_split(lower(text), ''))) AS x FROM documents), g AS (SELECT x, bool_or(k = 'v') AS v, bool_or(k = 'c') AS c, bool_or(k = 's') AS s FROM l WHERE x IN (SELECT x FROM o) GROUP BY x) SELECT a.x AS ref, b.x AS var, (a.v AND b.v) OR (a.c AND b.c) OR a.s OR b.s OR a.x = b.x AS allowed FROM g a, g b")
def _compat(spark, d):
    """Of the letters that documents hold."""
    letters = load(spark, d, "documents").select(F.explode(F.array_distinct(F.split(F.lower("text"), ""))).alias("symbol")).distinct()
    return material.compatibility(material.segment_classes(spark, work.VOWELS, work.CONSONANTS, work.SEMIVOWELS).join(letters, "symbol", "left_semi"))


PLAIN = oracles.PLAIN.format
STANDARD = f"b AS (SELECT word, count(*) AS n FROM (SELECT unnest({WORDS.format('text')}) AS word FROM benchmark) WHERE word <> '' GROUP BY word), st AS (SELECT CAST(row_number() OVER (ORDER BY n DESC, word) AS VARCHAR) AS item, word AS form FROM b ORDER BY n DESC, word LIMIT 40)"


@query("nearest_site", f"WITH {W1}, {STANDARD}, z AS (SELECT f.site, avg(levenshtein({PLAIN('st.form')}, {PLAIN('f.form')})) AS dist FROM forms f JOIN st ON f.item = st.item GROUP BY 1) SELECT site, round(dist, 6) AS dist, row_number() OVER (ORDER BY dist, site) AS rank FROM z")
def _nearest(spark, d):
    return _round(material.nearest_site(work.rank_slot_forms(spark, d), work.standard_forms(spark, d)), "dist")


_TWO = "SELECT f.site, r.site AS reference, r.form AS ref, f.form AS var FROM forms f JOIN forms r ON f.item = r.item AND r.site IN ('en/src0', 'en/src1') AND f.site <> r.site"


@query("compare_references", f"WITH RECURSIVE {W1}, two AS ({_TWO}), {oracles.aligned('SELECT ref, var FROM two')}, k AS (SELECT DISTINCT reference, site, x || '>' || y AS s FROM two JOIN st USING (ref, var) WHERE x <> y) SELECT s, count(*) FILTER (WHERE reference = 'en/src0') AS n_a, count(*) FILTER (WHERE reference = 'en/src1') AS n_b FROM k GROUP BY s")
def _compare(spark, d):
    forms = work.rank_slot_forms(spark, d)
    made = []
    for ref in ("en/src0", "en/src1"):
        pairs = material.pair_with_reference(forms, ref)
        made.append(align.presence(align.correspondences(pairs, align.align(material.distinct_pairs(pairs)))))
    return material.compare_references(*made)


_MEDOID = f"""fm AS (SELECT item, form, count(*) AS n FROM forms GROUP BY ALL),
md AS (SELECT item, arg_min(form, (d, form)) AS ref FROM (SELECT a.item, a.form, sum(levenshtein({PLAIN('a.form')}, {PLAIN('b.form')}) * b.n) AS d FROM fm a JOIN fm b ON a.item = b.item GROUP BY ALL) GROUP BY item),
mp AS (SELECT fm.item, md.ref, fm.form AS var, n FROM fm JOIN md ON fm.item = md.item)"""


@query("reconstructed_reference", f"""WITH RECURSIVE {W1}, {_MEDOID}, {oracles.aligned('SELECT ref, var FROM mp')},
sp AS (SELECT *, count(*) FILTER (WHERE x <> '-') OVER (PARTITION BY ref, var ORDER BY pos) AS place FROM st),
vt AS (SELECT item, place, y, sum(n) AS n FROM mp JOIN sp USING (ref, var) WHERE x <> '-' GROUP BY ALL),
bs AS (SELECT item, place, arg_min(y, (-n, y)) AS y FROM vt GROUP BY ALL) SELECT item, string_agg(y, '' ORDER BY place) AS form FROM bs WHERE y <> '-' GROUP BY item""")
def _reconstructed(spark, d):
    return align.reconstruct_reference(work.rank_slot_forms(spark, d))


_FAMILIES = f"""fw AS MATERIALIZED (SELECT doc_id AS d, {WORDS.format('text')} AS w FROM documents),
fg AS (SELECT DISTINCT d, array_to_string(w[i:i + 3], ' ') AS g FROM (SELECT d, w, unnest(range(1, len(w) - 2)) AS i FROM fw)),
fn AS (SELECT d, count(*) AS n FROM fg GROUP BY d),
fc AS MATERIALIZED (SELECT d, dense_rank() OVER (ORDER BY g) AS g FROM (SELECT d, g, count(*) OVER (PARTITION BY g) AS many FROM fg) WHERE many > 1),
fs AS (SELECT a.d AS a, b.d AS b, count(*) AS k FROM fc a JOIN fc b ON a.g = b.g AND a.d < b.d GROUP BY ALL),
fl AS MATERIALIZED (SELECT a, b FROM fs JOIN fn x ON a = x.d JOIN fn y ON b = y.d WHERE k > 0.4 * (x.n + y.n - k))"""


@query("copy_families", f"""WITH RECURSIVE {_FAMILIES}, {oracles.connected('SELECT a, b FROM fl')},
mw AS MATERIALIZED (SELECT d, unnest(range(0, len(w))) AS i, unnest(w) AS x FROM fw WHERE d IN (SELECT node FROM reached))
SELECT CAST(node AS VARCHAR) AS site, component AS reference, CAST(m.i AS VARCHAR) AS item, t.x AS ref, m.x AS var FROM reached JOIN mw m ON node = m.d JOIN mw t ON component = t.d AND m.i = t.i WHERE node <> component AND m.x <> '' AND t.x <> ''""")
def _families(spark, d):
    return work.copy_families(spark, d)


# Alignment


@query("name_distance", "WITH n AS (SELECT DISTINCT p_name AS x FROM part) SELECT a.x AS ref, b.x AS var, CAST(levenshtein(a.x, b.x) AS DOUBLE) AS cost FROM n a JOIN n b ON a.x <= b.x")
def _names(spark, d):
    pairs = work.name_pairs(spark, d).select(F.xxhash64("ref", "var").alias("pair_id"), "ref", "var", F.lit(1).alias("weight"))
    return align.align(pairs).select("ref", "var", "cost")


_PRIORITIES = "q AS (SELECT DISTINCT o_orderpriority AS x FROM orders)"


@query("hyphen_distance", f"WITH {_PRIORITIES} SELECT a.x AS ref, b.x AS var, CAST(levenshtein(a.x, b.x) AS DOUBLE) AS cost FROM q a, q b")
def _hyphens(spark, d):
    """Forms that hold the gap's own mark."""
    q = load(spark, d, "orders").select("o_orderpriority").distinct()
    pairs = q.select(F.col("o_orderpriority").alias("ref")).crossJoin(q.select(F.col("o_orderpriority").alias("var")))
    return align.align(pairs).select("ref", "var", "cost")


DISTANCE = """WITH RECURSIVE {w1},
p AS (SELECT DISTINCT ref, var, string_split(ref, '') AS a, string_split(var, '') AS b FROM pairs),
dp(ref, var, a, b, i, prev) AS (
  SELECT ref, var, a, b, 0, list_transform(range(0, len(b) + 1), lambda j: CAST(j AS INTEGER)) FROM p
  UNION ALL
  SELECT ref, var, a, b, i + 1,
    list_transform(range(0, len(b) + 1), lambda j: CAST(list_min(list_transform(range(0, j + 1), lambda k:
      (CASE WHEN k = 0 THEN prev[1] + 1 ELSE least(prev[k + 1] + 1, prev[k] + CASE WHEN a[i + 1] = b[k] THEN 0 WHEN {allowed} THEN 1 ELSE 1000 END) END) - k)) + j AS INTEGER))
  FROM dp WHERE i < len(a))
SELECT ref, var, CAST(prev[len(b) + 1] AS DOUBLE) AS cost FROM dp WHERE i = len(a)"""
_IN = "contains('{0}', {1})"
_ALLOWED = " OR ".join([f"({_IN.format(x, 'a[i + 1]')} AND {_IN.format(x, 'b[k]')})" for x in (work.VOWELS, work.CONSONANTS)] + [_IN.format(work.SEMIVOWELS, x) for x in ("a[i + 1]", "b[k]")])


def _distances(spark, d, costs):
    return align.align(material.distinct_pairs(_pairs(spark, d)), costs).select("ref", "var", "cost")


_DP = oracles.aligned("SELECT ref, var FROM pairs")
_RESTRICTED = " OR ".join([f"({_IN.format(x, 'ac')} AND {_IN.format(x, 'bc')})" for x in (work.VOWELS, work.CONSONANTS)] + [_IN.format(work.SEMIVOWELS, x) for x in ("ac", "bc")])
_DP_RESTRICTED = oracles.aligned("SELECT ref, var FROM pairs", _RESTRICTED)


@query("unit_distance_forms", DISTANCE.format(w1=W1, allowed="true"))
def _unit(spark, d):
    return _distances(spark, d, Costs())


@query("restricted_distance_forms", DISTANCE.format(w1=W1, allowed=_ALLOWED))
def _restricted(spark, d):
    return _distances(spark, d, Costs(allowed=align.allowed_pairs(_compatible(spark))))


@query("alignment_steps", f"WITH RECURSIVE {W1}, {_DP_RESTRICTED} SELECT ref, var, CAST(c AS DOUBLE) AS cost, trim(t) AS steps FROM fin")
def _steps(spark, d):
    found = align.align(material.distinct_pairs(_pairs(spark, d)), Costs(allowed=align.allowed_pairs(_compatible(spark))))
    return found.select("ref", "var", "cost", F.expr("array_join(transform(steps, x -> concat(x.ref, ':', x.var)), ' ')").alias("steps"))


@query("count_optima", f"WITH RECURSIVE {W1}, {_DP} SELECT ref, var, n AS n_optima FROM fin")
def _optima(spark, d):
    return align.align(material.distinct_pairs(_pairs(spark, d))).select("ref", "var", "n_optima")


@query("substitution_counts", f"WITH RECURSIVE {W1}, {_DP} SELECT x AS ref, y AS var, count(*) AS n FROM pairs JOIN st USING (ref, var) GROUP BY ALL")
def _substitutions(spark, d):
    return align.step_counts(align.align(material.distinct_pairs(_pairs(spark, d))))


@query("expected_substitution_counts", f"""WITH RECURSIVE {W1}, {oracles.aligned("SELECT ref, var FROM pairs", every=True)}, wt AS (SELECT ref, var, count(*) AS w FROM pairs GROUP BY ALL),
ex AS (SELECT w / n AS share, unnest(string_split(trim(path), ' ')) AS z FROM (SELECT w, n, unnest(t) AS path FROM fin JOIN wt USING (ref, var)))
SELECT split_part(z, ':', 1) AS ref, split_part(z, ':', 2) AS var, round(sum(share), 4) AS n FROM ex GROUP BY ALL""")
def _expected(spark, d):
    return _round(align.expected_counts(material.distinct_pairs(_pairs(spark, d))), "n", places=4)


@query("presence_correspondences", f"WITH RECURSIVE {W1}, {_DP_RESTRICTED} SELECT DISTINCT site AS r, x || '>' || y AS s, 1.0::DOUBLE AS w FROM pairs JOIN st USING (ref, var) WHERE x <> y")
def _correspondence_edges(spark, d):
    return _w1_edges(spark, d)


PMI = TOKENS + ", k AS (SELECT ref, var, count(*) AS n FROM t GROUP BY ALL), y AS (SELECT ref, var, sum(n) / 2 AS n FROM (SELECT ref, var, n FROM k UNION ALL SELECT var, ref, n FROM k) GROUP BY ALL), m AS (SELECT x, sum(n) AS m FROM (SELECT ref AS x, n FROM y UNION ALL SELECT var, n FROM y) GROUP BY x), q AS (SELECT y.ref, y.var, y.n, log2(y.n / tt.t / ((a.m / (2 * tt.t)) * (b.m / (2 * tt.t)))) AS pmi FROM y JOIN m a ON y.ref = a.x JOIN m b ON y.var = b.x, (SELECT sum(n) AS t FROM y) tt)"


@query("pmi_from_counts", f"WITH {PMI} SELECT ref, var, CAST(n AS DOUBLE) AS n, round(pmi, 6) + 0.0 AS pmi FROM q")
def _pmi(spark, d):
    counts = _positional_tokens(spark, d).groupBy("ref", "var").agg(F.count(F.lit(1)).alias("n"))
    return _round(align.pmi_table(counts), "pmi").withColumn("n", F.col("n").cast("double"))


@query("pmi_costs", f"WITH {PMI} SELECT ref, var, round(CASE WHEN ref = var THEN 0 ELSE (SELECT max(pmi) FROM q) - pmi END, 6) + 0.0 AS cost FROM q")
def _pmi_costs(spark, d):
    counts = _positional_tokens(spark, d).groupBy("ref", "var").agg(F.count(F.lit(1)).alias("n"))
    return _round(align.pmi_to_cost(align.pmi_table(counts)), "cost").select("ref", "var", "cost")


#: Changes a round at sf0.01, from a separate implementation (FIXTURES.md).
_CHANGES = (456, 67, 28, 15, 6, 3, 1, 1)


@query("fit_alignment_history", "SELECT * FROM (VALUES " + ", ".join(f"({i + 1}, {n}::BIGINT, false, 2)" for i, n in enumerate(_CHANGES)) + ") v(round, changed, converged, period)")
def _history(spark, d):
    m = align.fit_alignment(material.distinct_pairs(_pairs(spark, d)), _compatible(spark))
    return spark.createDataFrame([(*h[:2], m.converged, m.period) for h in m.history], "round int, changed long, converged boolean, period int")


@query("learned_correspondences")
def _learned(spark, d):
    pairs = _pairs(spark, d)
    m = align.fit_alignment(material.distinct_pairs(pairs), _compatible(spark))
    return align.presence(align.correspondences(pairs, m.aligned))


@query("alignment_agreement")
def _agreement(spark, d):
    pairs, _ = materialise(material.distinct_pairs(_pairs(spark, d)), "pairs")
    m = align.fit_alignment(pairs, _compatible(spark))
    return _round(quality.alignment_agreement(align.align(pairs), m.aligned), "agreement")


# Presence, weights, graph


def _presence(name, build, sql):
    query(name, sql)(lambda spark, d: build(spark, d))


_presence("presence_doc_word", work.doc_word, f"WITH {W3} SELECT * FROM e")
_presence("presence_customer_part", work.customer_part, f"WITH {W4} SELECT * FROM e")
_presence("presence_nation_brand", lambda s, d: graph.weigh(work.nation_brand_counts(s, d)), f"WITH {W5_COUNTS} SELECT r, s, 1.0::DOUBLE AS w FROM c")
_presence("presence_vector_dim", work.vector_dimension, f"WITH {W7} SELECT * FROM e")
_presence("presence_user_hour", work.user_hour, "SELECT DISTINCT CAST(user_id AS VARCHAR) AS r, event_type || '@' || CAST(hour(ts) AS VARCHAR) AS s, 1.0::DOUBLE AS w FROM events")
_presence("presence_user_key", work.user_key, "SELECT DISTINCT CAST(user_id AS VARCHAR) AS r, json_extract_string(props, '$.k') AS s, 1.0::DOUBLE AS w FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")
_PAGES = "pt AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g') AS text FROM pages)"
_FREQUENT = "SELECT r, s, 1.0::DOUBLE AS w FROM dw WHERE s IN (SELECT s FROM dw GROUP BY s HAVING count(*) >= 5)"
_presence("presence_page_word", work.page_word, f"WITH {_PAGES}, dw AS (SELECT DISTINCT CAST(page_id AS VARCHAR) AS r, word AS s FROM (SELECT page_id, unnest({WORDS.format('text')}) AS word FROM pt) WHERE word <> '') {_FREQUENT}")
_presence("presence_host_word", lambda s, d: work.page_word(s, d, row="host"), f"WITH {_PAGES}, dw AS (SELECT DISTINCT host AS r, word AS s FROM (SELECT host, unnest({WORDS.format('text')}) AS word FROM pt) WHERE word <> '') {_FREQUENT}")
_presence("presence_conv_word", work.conversation_word, f"WITH dw AS (SELECT DISTINCT CAST(conv_id AS VARCHAR) AS r, word AS s FROM (SELECT conv_id, unnest({WORDS.format('text')}) AS word FROM conversations WHERE role = 'user') WHERE word <> '') {_FREQUENT}")


@query("threshold_cell", f"WITH {W4_COUNTS} SELECT r, s, 1.0::DOUBLE AS w FROM c WHERE n >= 2")
def _t_cell(spark, d):
    return graph.threshold(_customer_part_counts(spark, d), 2)


@query("threshold_column", f"WITH {W4_COUNTS} SELECT r, s, 1.0::DOUBLE AS w FROM c WHERE s IN (SELECT s FROM c GROUP BY s HAVING sum(n) >= 30)")
def _t_column(spark, d):
    return graph.threshold(_customer_part_counts(spark, d), 30, "column")


for _how, _sql in (("count", "n::DOUBLE"), ("log", "ln(1 + n)"), ("inverse", "ln((m.m + 1) / df.df)")):
    query(f"weight_{_how}", f"WITH {W4_COUNTS} SELECT c.r, c.s, round({_sql}, 6) AS w FROM c JOIN (SELECT s, count(DISTINCT r) AS df FROM c GROUP BY s) df ON c.s = df.s, (SELECT count(DISTINCT r) AS m FROM c) m")(lambda spark, d, how=_how: _round(graph.weigh(_customer_part_counts(spark, d), how), "w"))


@query("row_degrees", f"WITH {W4}, {DEGREES} SELECT r, d FROM dr")
def _dr(spark, d):
    return graph.row_degrees(work.customer_part(spark, d))


@query("col_degrees", f"WITH {W3}, {DEGREES} SELECT s, d FROM ds")
def _ds(spark, d):
    return graph.col_degrees(work.doc_word(spark, d))


@query("normalised_edges", f"WITH {W4}, {SCALED} SELECT r, s, w, round(wn, 6) AS wn FROM a")
def _normalised(spark, d):
    return _round(graph.normalise(work.customer_part(spark, d)), "wn")


@query("normalised_log", f"WITH {W5_COUNTS}, v AS (SELECT r, s, n::DOUBLE AS w, ln(1 + n) AS v FROM c), x AS (SELECT *, avg(v) OVER (PARTITION BY r) AS mr, avg(v) OVER (PARTITION BY s) AS ms, avg(v) OVER () AS m FROM v) SELECT r, s, w, round(v - mr - ms + m, 6) + 0.0 AS wn FROM x")
def _log_scheme(spark, d):
    return _round(graph.normalise(graph.weigh(work.nation_brand_counts(spark, d), "count"), "log"), "wn")


@query("normalised_bistochastic", f"WITH {W5_COUNTS}, {oracles.balanced('SELECT r, s, n::DOUBLE AS w FROM c')} SELECT r, s, w, round(w * x * y, 4) AS wn FROM bw JOIN bx USING (r) JOIN by_ USING (s)")
def _balanced(spark, d):
    return _round(graph.normalise(graph.weigh(work.nation_brand_counts(spark, d), "count"), "bistochastic"), "wn", places=4)


@query("graph_audit", f"WITH {W4} SELECT count(DISTINCT r) AS n_rows, count(DISTINCT s) AS n_cols, count(*) AS n_edges, CAST(0 AS BIGINT) AS n_repeated, CAST(0 AS BIGINT) AS n_invalid FROM e")
def _audit(spark, d):
    return graph.audit(work.customer_part(spark, d))


@query("components", f"""WITH RECURSIVE iw AS (SELECT CAST(item_id AS VARCHAR) AS s, string_split(text, ' ') AS w, least(10, len(string_split(text, ' '))) AS n FROM benchmark WHERE trim(text) <> ''),
ig AS (SELECT DISTINCT s, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT s, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM iw)),
dw AS (SELECT CAST(doc_id AS VARCHAR) AS r, string_split(text, ' ') AS w FROM documents),
dg AS (SELECT r, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT r, w, n, unnest(range(1, greatest(len(w) - n + 2, 1))) AS i FROM dw, (SELECT DISTINCT n FROM iw))),
{oracles.connected("SELECT DISTINCT 'r|' || r AS a, 's|' || s AS b FROM dg JOIN ig USING (n, g)")}
SELECT node[1:1] AS side, node[3:] AS id, component FROM reached""")
def _components(spark, d):
    return graph.components(work.document_item(spark, d))


# Spectral partitioning


@query("gram_columns", f"WITH {W7}, {SCALED} SELECT x.s AS a, y.s AS b, round(sum(x.wn * y.wn), 6) AS g FROM a x JOIN a y ON x.r = y.r AND x.s <= y.s GROUP BY ALL")
def _gram(spark, d):
    return _round(spectral.gram(graph.normalise(work.vector_dimension(spark, d))), "g")


LEADING = "vol AS (SELECT sum(w) AS v FROM e) SELECT 'r' AS side, r AS id, round(sqrt(d / v), 6) AS value FROM dr, vol UNION ALL SELECT 's', s, round(sqrt(d / v), 6) FROM ds, vol"


@query("leading_pair", f"WITH {W4}, {DEGREES}, {LEADING}")
def _leading(spark, d):
    return _round(spectral.leading_pair(work.customer_part(spark, d)), "value")


@query("svd_first_pair", f"WITH {W7}, {DEGREES}, {LEADING}")
def _first_pair(spark, d):
    found = spectral.svd(graph.normalise(work.vector_dimension(spark, d)), 1, "gram")
    return _round(found.vectors.select("side", "id", F.abs("v0").alias("value")), "value")


@query("sigma_square_sum", f"WITH {W7}, {SCALED} SELECT round(sum(wn * wn), 6) AS sigma_square_sum FROM a")
def _sigma_sum(spark, d):
    sigma = spectral.svd(graph.normalise(work.vector_dimension(spark, d)), 64, "gram").sigma
    return spark.createDataFrame([(round(float((sigma**2).sum()), 6),)], "sigma_square_sum double")


_W0 = "e AS (SELECT r, s, 1.0::DOUBLE AS w FROM (VALUES ('vaals', 'c_d_w'), ('vaals', 'c_ins_schwa'), ('sittard', 'c_d_w'), ('sittard', 'c_ins_schwa'), ('appelscha', 'c_vowel'), ('appelscha', 'c_ins_schwa'), ('oudega', 'c_vowel'), ('oudega', 'c_ins_schwa')) v(r, s))"
_POWER = f"""WITH RECURSIVE {_W0}, {SCALED},
g AS (SELECT x.s AS a, y.s AS b, sum(x.wn * y.wn) - sqrt(dx.d * dy.d) / 8 AS g FROM a x JOIN a y ON x.r = y.r JOIN ds dx ON dx.s = x.s JOIN ds dy ON dy.s = y.s GROUP BY x.s, y.s, dx.d, dy.d),
gg AS (SELECT p.a, q.b, coalesce(g.g, -sqrt(dx.d * dy.d) / 8) AS g FROM (SELECT DISTINCT s AS a FROM e) p, (SELECT DISTINCT s AS b FROM e) q JOIN ds dx ON dx.s = p.a JOIN ds dy ON dy.s = q.b LEFT JOIN g ON g.a = p.a AND g.b = q.b),
m AS (SELECT list(g ORDER BY a, b) AS m FROM gg),
it(k, v) AS (SELECT 0, [0.3::DOUBLE, -0.2::DOUBLE, 0.9::DOUBLE] UNION ALL
  SELECT k + 1, (SELECT list_transform(u, lambda x: x / sqrt(list_sum(list_transform(u, lambda y: y * y)))) FROM (SELECT [m[1] * v[1] + m[2] * v[2] + m[3] * v[3], m[4] * v[1] + m[5] * v[2] + m[6] * v[3], m[7] * v[1] + m[8] * v[2] + m[9] * v[3]] AS u FROM m))
  FROM it WHERE k < 60)"""


@query("second_vector", _POWER + " SELECT ['c_d_w', 'c_ins_schwa', 'c_vowel'][i] AS id, round(v[i] * CASE WHEN v[3] < 0 THEN -1 ELSE 1 END, 6) + 0.0 AS value FROM it, (SELECT unnest([1, 2, 3]) AS i) WHERE k = 60")
def _second(spark, d):
    found = spectral.svd(graph.normalise(work.worked_example(spark)), 2, "subspace")
    return _round(found.vectors.where("side = 's'").select("id", F.col("v1").alias("value")), "value")


@query("joint_embedding_example", f"""WITH RECURSIVE {W5_COUNTS}, e AS (SELECT r, s, n::DOUBLE AS w FROM c), {SCALED},
k AS MATERIALIZED (SELECT x.s AS a, y.s AS b, sum(x.wn * y.wn) AS g FROM a x JOIN a y ON x.r = y.r GROUP BY x.s, y.s),
{oracles.power_vectors("SELECT dx.s AS a, dy.s AS b, coalesce(g, 0) - sqrt(dx.d * dy.d) / (SELECT sum(d) FROM ds) AS g FROM ds dx CROSS JOIN ds dy LEFT JOIN k ON k.a = dx.s AND k.b = dy.s", 1, 6000)},
u AS (SELECT r, sum(wn * x) / sqrt(any_value(value)) AS u FROM a JOIN ev ON s = id GROUP BY r),
f AS (SELECT arg_min(sign(u), (-round(abs(u), 9), r)) AS f FROM u)
SELECT 'r' AS side, r AS id, round(u * f / sqrt(d), 9) + 0.0 AS z FROM u JOIN dr USING (r), f
UNION ALL SELECT 's', s, round(x * f / sqrt(d), 9) + 0.0 FROM ev JOIN ds ON s = id, f""")
def _embedding(spark, d):
    """Nations and brands in the plane of one vector."""
    e, _ = materialise(graph.weigh(work.nation_brand_counts(spark, d), "count"), "w5")
    z = partition.joint_embedding(spectral.svd(graph.normalise(e), 2, "gram"), e, 1)
    return _round(z.select("side", "id", F.col("z")[0].alias("z")), "z", places=9)


_EXAMPLE = "SELECT * FROM (VALUES ('r', 'appelscha', 1), ('r', 'oudega', 1), ('r', 'sittard', 2), ('r', 'vaals', 2), ('s', 'c_d_w', 2), ('s', 'c_vowel', 1), ('s', 'c_ins_schwa', 1)) v(side, id, cluster)"


@query("cocluster_example", _EXAMPLE)
def _example(spark, d):
    return partition.cocluster(work.worked_example(spark), 2).labels


@query("bipartition_sign", _EXAMPLE)
def _sign(spark, d):
    return partition.bipartition(work.worked_example(spark), "sign")


def _w1_edges(spark, d):
    pairs = _pairs(spark, d)
    return align.presence(align.correspondences(pairs, align.align(material.distinct_pairs(pairs), Costs(allowed=align.allowed_pairs(_compatible(spark))))))


def _sites_by(sql: str) -> str:
    return f"WITH {W1} SELECT site AS id, {sql} AS cluster FROM (SELECT DISTINCT site, region FROM forms WHERE site <> 'en/src0')"


def _rows(labels):
    return labels.where("side = 'r'").select("id", F.col("cluster").cast("int").alias("cluster"))


@query("cocluster_k2", _sites_by("CAST(CASE WHEN region IN ('de', 'en') THEN 1 ELSE 2 END AS INTEGER)"))
def _k2(spark, d):
    return _rows(partition.cocluster(_w1_edges(spark, d), 2).labels)


@query("cocluster_k3", _sites_by("CAST(CASE region WHEN 'es' THEN 2 WHEN 'fr' THEN 3 ELSE 1 END AS INTEGER)"))
def _k3(spark, d):
    return _rows(partition.cocluster(_w1_edges(spark, d), 3).labels)


@query("cocluster_k4")
def _k4(spark, d):
    return partition.cocluster(_w1_edges(spark, d), 4).labels


@query("cocluster_k4_three_vectors", _sites_by("CAST(CASE region WHEN 'de' THEN 1 WHEN 'en' THEN 2 WHEN 'es' THEN 3 ELSE 4 END AS INTEGER)"))
def _k4_learned(spark, d):
    return _rows(partition.cocluster(_learned(spark, d), 4, dims=3).labels)


_K2 = "CASE WHEN region IN ('de', 'en') THEN 1 ELSE 2 END"
_K3 = "CASE region WHEN 'es' THEN 2 WHEN 'fr' THEN 3 ELSE 1 END"
_SITES = f"{W1}, si AS (SELECT DISTINCT site AS id, region FROM forms WHERE site <> 'en/src0'), kl AS (SELECT id, region, CAST({_K2} AS INTEGER) AS k2, CAST({_K3} AS INTEGER) AS k3 FROM si)"


@query("split_path", f"WITH {_SITES} SELECT 2 AS k, k2 AS cluster, 3 AS next_k, k3 AS next_cluster, count(*) AS n FROM kl GROUP BY ALL")
def _split_path(spark, d):
    found = report.split_path({k: c.labels for k, c in partition.cocluster_many(_w1_edges(spark, d), (2, 3)).items()})
    return found.withColumns({c: F.col(c).cast("int") for c in ("k", "cluster", "next_k", "next_cluster")})


@query("cocluster_many_splits")
def _many(spark, d):
    return report.split_path({k: c.labels for k, c in partition.cocluster_many(_w1_edges(spark, d)).items()})


@query("cocluster_documents", "SELECT lang AS truth, true AS found FROM documents GROUP BY lang")
def _k4_docs(spark, d):
    """Each language that is the commonest one of a cluster, and whether at least 95 % of its cluster speak it."""
    fitted = partition.cocluster(work.doc_word(spark, d), 4)
    both = _rows(fitted.labels).join(load(spark, d, "documents").select(F.col("doc_id").cast("string").alias("id"), F.col("lang").alias("truth")), "id")
    counts = quality.contingency(both)
    best = counts.groupBy("cluster").agg(F.max(F.struct("n", "truth")).alias("m"), F.sum("n").alias("n"))
    return best.groupBy(F.col("m.truth").alias("truth")).agg(F.bool_and(F.col("m.n") >= 0.95 * F.col("n")).alias("found"))


@query("cluster_sizes", f"WITH {_SITES} SELECT k3 AS cluster, count(*) AS n_rows FROM kl GROUP BY k3")
def _sizes(spark, d):
    return partition.cocluster(_w1_edges(spark, d), 3).cluster_sizes().select("cluster", "n_rows")


@query("ambiguous_members")
def _ambiguous(spark, d):
    return partition.cocluster(_w1_edges(spark, d), 3).ambiguous(0.01)


@query("cocluster_unscaled")
def _unscaled(spark, d):
    return partition.cocluster(_w1_edges(spark, d), 3, scheme="none").labels


@query("fold_in", f"WITH {_SITES} SELECT id, k3 AS cluster FROM kl")
def _fold(spark, d):
    """The rows of the fit, folded in as if they were new."""
    e, _ = materialise(_w1_edges(spark, d), "w1")
    return partition.fold_in(e, partition.cocluster(e, 3)).withColumn("cluster", F.col("cluster").cast("int"))


@query("bisect", f"WITH {_SITES} SELECT id, k3 AS cluster FROM kl")
def _bisect(spark, d):
    return _rows(partition.bisect(_w1_edges(spark, d), 3))


@query("row_kmeans")
def _row_kmeans(spark, d):
    return baselines.row_explanation(*(lambda e: (e, partition.row_kmeans(e, 3)))(materialise(_w1_edges(spark, d), "w1")[0]))


@query("svd_residuals", "SELECT dim::INTEGER AS dim, true AS sigma_fits, true AS solved FROM range(1, 5) t(dim)")
def _residuals(spark, d):
    scaled, _ = materialise(graph.normalise(_w1_edges(spark, d)), "scaled")
    found = spectral.svd(scaled, 4, "gram")
    rows = [(j + 1, bool(abs(x - 1) < 1e-9 if j == 0 else 0 <= x < 1), e < 1e-8) for j, (x, e) in enumerate(zip(found.sigma, spectral.residuals(scaled, found), strict=True))]
    return spark.createDataFrame(rows, "dim int, sigma_fits boolean, solved boolean")


@query("silhouette_and_squares")
def _silhouette(spark, d):
    fitted = partition.cocluster_many(_w1_edges(spark, d))
    return spark.createDataFrame([(k, c.partition.sse, float(quality.silhouette(c.embedding, c.labels))) for k, c in fitted.items()], "k int, sse double, silhouette double")


@query("cluster_map", f"WITH {_SITES} SELECT id, region, k3 AS cluster FROM kl")
def _map(spark, d):
    places = work.rank_slot_forms(spark, d).select(F.col("site").alias("id"), "region").distinct()
    return report.cluster_map(partition.cocluster(_w1_edges(spark, d), 3).labels, places).withColumn("cluster", F.col("cluster").cast("int"))


@query("threshold_clusters")
def _threshold_clusters(spark, d):
    """The rejected frequency threshold: how its clusters agree with those without."""
    pairs, _ = materialise(_pairs(spark, d), "pairs")
    tokens, _ = materialise(align.correspondences(pairs, align.align(material.distinct_pairs(pairs), Costs(allowed=align.allowed_pairs(_compatible(spark))))), "tokens")
    plain = partition.cocluster(align.presence(tokens), 3).labels
    made = []
    for least in (2, 3):
        both = options.compare_labelings(plain, partition.cocluster(align.presence(tokens, least), 3).labels)
        made.append(_round(both, "ari", "mi", "nmi").select(F.lit(least).alias("least"), "ari", "nmi"))
    return made[0].unionByName(made[1])


@query("frozen_alignment", f"WITH RECURSIVE {W1}, {_DP_RESTRICTED} SELECT site, item, ref, var, CAST(c AS DOUBLE) AS cost FROM pairs JOIN fin USING (ref, var)")
def _frozen(spark, d):
    """New forms against fixed reference forms with a frozen cost table (static twin of the stream)."""
    forms = work.rank_slot_forms(spark, d)
    reference = forms.where(F.col("site") == work.REFERENCE).select("item", F.col("form").alias("ref"))
    return stream.aligned_stream(forms.where(F.col("site") != work.REFERENCE), reference, Costs(allowed=align.allowed_pairs(_compatible(spark))))


@query("single_linkage", "WITH RECURSIVE {site_d}, {connected} SELECT node, component FROM reached")
def _single(spark, d):
    return baselines.single_linkage_links(_part_distances(spark, d), 7.0)


# Measures and reports, of given labels


@query("normalised_cut", f"WITH {W3}, {W3_LABELS}, h AS (SELECT rc AS c, w, rc <> cc AS o FROM el UNION ALL SELECT cc, w, rc <> cc FROM el), z AS (SELECT c, sum(w) AS v, sum(CASE WHEN o THEN w ELSE 0 END) AS cut FROM h GROUP BY c) SELECT round(sum(cut / v), 6) AS normalised_cut FROM z")
def _cut(spark, d):
    return _round(quality.normalised_cut(*_w3_labels(spark, d)), "normalised_cut")


@query("block_density", f"WITH {W3}, {W3_LABELS} SELECT rc AS row_cluster, cc AS col_cluster, sum(w) AS weight, any_value(a.n * b.n) AS cells, round(sum(w) / any_value(a.n * b.n), 6) AS density FROM el JOIN (SELECT cluster, count(*) AS n FROM rl GROUP BY 1) a ON rc = a.cluster JOIN (SELECT cluster, count(*) AS n FROM cl GROUP BY 1) b ON cc = b.cluster GROUP BY 1, 2")
def _density(spark, d):
    return _round(quality.block_density(*_w3_labels(spark, d)), "density")


_UNIQUE = "u AS (SELECT s, cc AS cluster, sum(CASE WHEN rc = cc THEN w ELSE 0 END) AS inside, sum(w) AS total FROM el GROUP BY 1, 2)"


@query("uniqueness", f"WITH {W3}, {W3_LABELS}, {_UNIQUE} SELECT s, cluster, inside, total, round(inside / total, 6) AS uniqueness FROM u")
def _uniqueness(spark, d):
    return _round(report.uniqueness(*_w3_labels(spark, d)), "uniqueness")


for _how, _sql in (("coverage", "inside / n"), ("mean", "(inside / total + inside / n) / 2"), ("lift", "inside / total * m / n")):
    query(f"importance_{_how}", f"WITH {W3}, {W3_LABELS}, {_UNIQUE} SELECT s, u.cluster, round({_sql}, 6) AS importance, row_number() OVER (PARTITION BY u.cluster ORDER BY {_sql} DESC, s) AS rank FROM u JOIN (SELECT cluster, count(*) AS n FROM rl GROUP BY 1) z ON u.cluster = z.cluster, (SELECT count(*) AS m FROM rl) m")(lambda spark, d, how=_how: _round(report.importance(*_w3_labels(spark, d), how), "importance"))

LABELLED = "b AS (SELECT d.doc_id, lang AS cluster, toxic AS truth FROM documents d JOIN labels l ON d.doc_id = l.doc_id)"
MARGINS = "k AS (SELECT cluster, truth, count(*) AS n FROM b GROUP BY ALL), ka AS (SELECT cluster, sum(n) AS n FROM k GROUP BY 1), kb AS (SELECT truth, sum(n) AS n FROM k GROUP BY 1), tt AS (SELECT sum(n) AS t FROM k)"


def _labelled(spark, d):
    return load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id").select("doc_id", F.col("lang").alias("cluster"), F.col("toxic").alias("truth"))


@query("crosstab", f"WITH {LABELLED} SELECT cluster, count(*) FILTER (WHERE truth = 0) AS t0, count(*) FILTER (WHERE truth = 1) AS t1 FROM b GROUP BY 1")
def _crosstab(spark, d):
    return quality.crosstab(_labelled(spark, d), values=[0, 1]).withColumnsRenamed({"0": "t0", "1": "t1"})


@query("purity", f"WITH {LABELLED}, {MARGINS} SELECT round(sum(m) / sum(a), 6) AS purity FROM (SELECT cluster, max(n) AS m, sum(n) AS a FROM k GROUP BY 1)")
def _purity(spark, d):
    return _round(quality.purity(_labelled(spark, d)), "purity")


_RAND = "rv AS (SELECT (SELECT sum(n * (n - 1) / 2) FROM k) AS i, (SELECT sum(n * (n - 1) / 2) FROM ka) AS a, (SELECT sum(n * (n - 1) / 2) FROM kb) AS b, (SELECT t * (t - 1) / 2 FROM tt) AS t), rand AS (SELECT round((i - a * b / t) / ((a + b) / 2 - a * b / t), 6) AS ari FROM rv)"
_INFO = "iv AS (SELECT (SELECT sum(k.n / t * ln(k.n * t / (ka.n * kb.n))) FROM k JOIN ka USING (cluster) JOIN kb USING (truth), tt) AS mi, (SELECT -sum(n / t * ln(n / t)) FROM ka, tt) AS ha, (SELECT -sum(n / t * ln(n / t)) FROM kb, tt) AS hb), info AS (SELECT round(mi, 6) AS mi, round(mi / ((ha + hb) / 2), 6) AS nmi FROM iv)"


@query("adjusted_rand", f"WITH {LABELLED}, {MARGINS}, {_RAND} SELECT ari FROM rand")
def _ari(spark, d):
    return _round(quality.adjusted_rand(_labelled(spark, d)), "ari")


@query("mutual_information", f"WITH {LABELLED}, {MARGINS}, {_INFO} SELECT mi, nmi FROM info")
def _nmi(spark, d):
    return _round(quality.mutual_information(_labelled(spark, d)), "mi", "nmi")


@query("posthoc_association", f"""WITH {W3}, {W3_LABELS}, sz AS (SELECT cluster, count(*) AS i FROM rl GROUP BY 1), hv AS (SELECT s, count(*) AS h FROM e GROUP BY 1), n AS (SELECT count(*) AS n FROM rl),
x AS (SELECT s, rc AS cluster, count(*) AS a FROM el GROUP BY 1, 2), y AS (SELECT s, x.cluster, a, i, h, n, (i::DOUBLE * h) * (n - i) * (n - h) AS m FROM x JOIN sz ON x.cluster = sz.cluster JOIN hv USING (s), n),
p AS (SELECT *, CASE WHEN m = 0 THEN 0 ELSE (a * (n - i - h + a) - (i - a) * (h - a)) / sqrt(m) END AS phi FROM y) SELECT s, cluster, a, round(phi * phi * n, 4) + 0.0 AS chi2, round(phi, 6) + 0.0 AS phi FROM p""")
def _posthoc(spark, d):
    return _round(_round(baselines.posthoc_association(*_w3_labels(spark, d)), "phi"), "chi2", places=4)


@query("ordered_matrix", f"""WITH {W3}, {W3_LABELS}, ro AS (SELECT r, cluster, row_number() OVER (ORDER BY cluster, d DESC, r) AS y FROM (SELECT r, count(*) AS d FROM e GROUP BY 1) JOIN rl ON r = id),
co AS (SELECT s, cluster, row_number() OVER (ORDER BY cluster, d DESC, s) AS x FROM (SELECT s, count(*) AS d FROM e GROUP BY 1) JOIN cl ON s = id) SELECT x, y, e.r, e.s, ro.cluster AS row_cluster, co.cluster AS col_cluster FROM e JOIN ro ON e.r = ro.r JOIN co ON e.s = co.s""")
def _ordered(spark, d):
    return report.ordered_matrix(*_w3_labels(spark, d))


@query("islands", "WITH m AS (SELECT CAST(c_custkey AS VARCHAR) AS id, n_regionkey AS region, c_mktsegment AS cluster FROM customer JOIN nation ON c_nationkey = n_nationkey), k AS (SELECT region, cluster, count(*) AS n FROM m GROUP BY ALL), t AS (SELECT region, cluster AS main FROM (SELECT *, row_number() OVER (PARTITION BY region ORDER BY n DESC, cluster) AS q FROM k) WHERE q = 1) SELECT id, m.region, cluster, main FROM m JOIN t ON m.region = t.region WHERE cluster <> main")
def _islands(spark, d):
    mapped = load(spark, d, "customer").join(load(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").cast("string").alias("id"), F.col("n_regionkey").alias("region"), F.col("c_mktsegment").alias("cluster"))
    return report.islands(mapped)


@query("describe_cluster", f"WITH {W3}, {W3_LABELS} SELECT s, count(*) FILTER (WHERE rc = 'es') AS n_inside, count(*) AS n_all FROM el WHERE cc = 'es' GROUP BY s")
def _describe(spark, d):
    e, labels = _w3_labels(spark, d)
    return report.describe_cluster(labels, e, "es")


@query("evidence", f"WITH {TOKENS} SELECT item, count(DISTINCT site) AS n_sites FROM t WHERE ref = 'e' AND var = 'a' GROUP BY item")
def _evidence(spark, d):
    return report.evidence(_positional_tokens(spark, d), "e", "a")


@query("missing_evidence", f"WITH {TOKENS} SELECT DISTINCT site, item FROM t WHERE ref = 'e' EXCEPT SELECT site, item FROM t WHERE ref = 'e' AND var = 'a'")
def _missing(spark, d):
    t = _positional_tokens(spark, d)
    return report.missing_evidence(t, t, "e", "a")


@query("context", f"WITH {TOKENS} SELECT site, item, pos, ref, var, coalesce(lag(ref) OVER w, '#') AS before, coalesce(lead(ref) OVER w, '#') AS after FROM t WINDOW w AS (PARTITION BY site, item ORDER BY pos)")
def _context(spark, d):
    return report.context(_positional_tokens(spark, d))


@query("item_support", f"WITH {TOKENS} SELECT ref, var, count(DISTINCT item) AS n_items, count(DISTINCT site) AS n_sites FROM t GROUP BY ref, var")
def _support(spark, d):
    return report.item_support(_positional_tokens(spark, d))


# Baselines and options


SITE_D = W12 + ", sd AS (SELECT a.site AS a, b.site AS b, count(*) AS n_items, avg(levenshtein(a.form, b.form)) AS dist FROM f a JOIN f b ON a.item = b.item AND a.site < b.site GROUP BY ALL)"


@query("site_distances", f"WITH {SITE_D} SELECT a, b, n_items, round(dist, 6) AS dist FROM sd")
def _site_d(spark, d):
    return _round(baselines.site_distances(work.part_names(spark, d)), "dist")


@query("site_distances_longest", f"WITH {W12} SELECT a.site AS a, b.site AS b, count(*) AS n_items, round(avg(levenshtein(a.form, b.form) / greatest(length(a.form), length(b.form))), 6) AS dist FROM f a JOIN f b ON a.item = b.item AND a.site < b.site GROUP BY ALL")
def _site_d_longest(spark, d):
    return _round(baselines.site_distances(work.part_names(spark, d), "longest"), "dist")


@query("mds_gram", f"WITH {SITE_D}, h AS (SELECT a, b, dist * dist AS q FROM sd UNION ALL SELECT b, a, dist * dist FROM sd UNION ALL SELECT DISTINCT site, site, 0.0 FROM f), m AS (SELECT a, avg(q) AS m FROM h GROUP BY a) SELECT h.a, h.b, round(-(q - x.m - y.m + (SELECT avg(q) FROM h)) / 2, 6) + 0.0 AS g FROM h JOIN m x ON h.a = x.a JOIN m y ON h.b = y.a")
def _mds_gram(spark, d):
    return _round(baselines.mds_gram(baselines.site_distances(work.part_names(spark, d))), "g")


@query("item_correlation", f"WITH {SITE_D} SELECT o.item, round(corr(o.d, sd.dist), 5) + 0.0 AS correlation FROM (SELECT a.item, a.site AS a, b.site AS b, levenshtein(a.form, b.form)::DOUBLE AS d FROM f a JOIN f b ON a.item = b.item AND a.site < b.site) o JOIN sd ON o.a = sd.a AND o.b = sd.b GROUP BY o.item HAVING count(*) > 2 AND stddev_pop(o.d) > 1e-9")
def _item_corr(spark, d):
    forms, _ = materialise(work.part_names(spark, d), "forms")
    dist, _ = materialise(baselines.site_distances(forms), "dist")
    few = forms.groupBy("item").agg(F.count(F.lit(1)).alias("n")).where("n > 2").select("item")
    found = baselines.item_correlation(forms.join(few, "item", "left_semi"), dist)
    return _round(found.where("correlation IS NOT NULL AND NOT isnan(correlation)"), "correlation", places=5)


@query("site_characteristic", f"WITH {TOKENS} SELECT site, ref, var, n, round((n / s) / (p / t), 6) AS index FROM (SELECT site, ref, var, count(*) AS n FROM t GROUP BY ALL) JOIN (SELECT site, count(*) AS s FROM t GROUP BY 1) USING (site) JOIN (SELECT ref, var, count(*) AS p FROM t GROUP BY ALL) USING (ref, var), (SELECT count(*) AS t FROM t)")
def _characteristic(spark, d):
    return _round(baselines.site_characteristic(_positional_tokens(spark, d)), "index")


@query("pca_covariance", f"WITH {W7}, n AS (SELECT count(DISTINCT r) AS n FROM e), t AS (SELECT s, sum(w) AS t FROM e GROUP BY s), x AS (SELECT a.s AS a, b.s AS b, sum(a.w * b.w) AS x FROM e a JOIN e b ON a.r = b.r AND a.s <= b.s GROUP BY ALL) SELECT a, b, round((x - p.t * q.t / n) / (n - 1), 6) + 0.0 AS cov FROM x JOIN t p ON a = p.s JOIN t q ON b = q.s, n")
def _pca_cov(spark, d):
    return _round(baselines.pca_covariance(work.vector_dimension(spark, d)), "cov")


def _part_distances(spark, d):
    return materialise(baselines.site_distances(work.part_names(spark, d)), "dist")[0]


_SITE_ROWS = "SELECT a, b, dist FROM sd"
ORACLES["single_linkage"] = ORACLES["single_linkage"].format(site_d=SITE_D, connected=oracles.connected("SELECT a, b FROM sd WHERE dist <= 7.0"))
for _link in ("average", "single", "complete", "ward"):
    query(f"agglomerate_{_link}", f"WITH RECURSIVE {SITE_D}, {oracles.agglomerated(_SITE_ROWS, 3, _link)} SELECT id, CAST(cluster AS INTEGER) AS cluster FROM ag")(lambda spark, d, link=_link: baselines.agglomerate(_part_distances(spark, d), 3, link))
_GRAM = "h AS (SELECT a, b, dist * dist AS q FROM sd UNION ALL SELECT b, a, dist * dist FROM sd UNION ALL SELECT DISTINCT site, site, 0.0 FROM f), m AS (SELECT a, avg(q) AS m FROM h GROUP BY a), gm AS MATERIALIZED (SELECT h.a, h.b, -(q - x.m - y.m + (SELECT avg(q) FROM h)) / 2 AS g FROM h JOIN m x ON h.a = x.a JOIN m y ON h.b = y.a)"
_MDS = f"{SITE_D}, {_GRAM}, {oracles.power_vectors('SELECT a, b, g FROM gm', 3)}, ms AS (SELECT id, dim, x * sqrt(greatest(value, 0)) AS v FROM ev)"
query("mds", f"WITH RECURSIVE {_MDS} SELECT id, CAST(dim AS INTEGER) AS dim, round(v, 4) + 0.0 AS value FROM ms")(lambda spark, d: _round(baselines.mds(_part_distances(spark, d)), "value", places=4))
query("power_clusters")(lambda spark, d: baselines.power_clusters(_part_distances(spark, d), 3))


@query("item_mds_correlation", f"WITH RECURSIVE {_MDS}, o AS (SELECT a.item, a.site AS a, b.site AS b, levenshtein(a.form, b.form)::DOUBLE AS d FROM f a JOIN f b ON a.item = b.item AND a.site < b.site) SELECT o.item, CAST(x.dim AS INTEGER) AS dim, round(corr(o.d, abs(x.v - y.v)), 4) + 0.0 AS correlation FROM o JOIN ms x ON o.a = x.id JOIN ms y ON o.b = y.id AND x.dim = y.dim GROUP BY o.item, x.dim HAVING stddev_pop(o.d) > 1e-9 AND stddev_pop(abs(x.v - y.v)) > 1e-9")
def _item_mds(spark, d):
    found = baselines.item_mds_correlation(work.part_names(spark, d), baselines.mds(_part_distances(spark, d)))
    return _round(found.where("correlation IS NOT NULL"), "correlation", places=4)


_PCA = f"""{W7}, n AS (SELECT count(DISTINCT r) AS n FROM e), cols AS (SELECT s, sum(w) AS t FROM e GROUP BY s),
x AS (SELECT a.s AS a, b.s AS b, sum(a.w * b.w) AS x FROM e a JOIN e b ON a.r = b.r GROUP BY ALL),
cm AS MATERIALIZED (SELECT p.s AS a, q.s AS b, coalesce(x.x, 0) - p.t * q.t / n AS g FROM cols p CROSS JOIN cols q LEFT JOIN x ON x.a = p.s AND x.b = q.s, n),
{oracles.power_vectors('SELECT a, b, g FROM cm', 2, 4000)},
ofs AS (SELECT dim, sum(t / n * x) AS o FROM ev JOIN cols ON id = s, n GROUP BY dim), sc AS (SELECT r, ev.dim, sum(w * ev.x) - any_value(o) AS v FROM e JOIN ev ON s = id JOIN ofs ON ofs.dim = ev.dim GROUP BY ALL)"""


@query("pca", f"WITH RECURSIVE {_PCA} SELECT r AS id, CAST(dim AS INTEGER) AS dim, round(abs(v), 4) AS size FROM sc")
def _pca(spark, d):
    """Sizes of the scores: their sign is a convention."""
    found = baselines.pca(work.vector_dimension(spark, d), 2)
    return found.select("id", "dim", F.round(F.abs("value"), 4).alias("size"))


@query("correspondence_regularity", f"WITH RECURSIVE {W1}, {_DP}, {oracles.regularity('SELECT site, item, x AS ref, y AS var FROM pairs JOIN st USING (ref, var)', 5)} SELECT ref, var, round(n, 5) AS n, round(t, 5) AS t FROM em")
def _regularity(spark, d):
    pairs = _pairs(spark, d)
    tokens = align.correspondences(pairs, align.align(material.distinct_pairs(pairs)), include_identity=True)
    return _round(baselines.correspondence_regularity(tokens, 5), "n", "t", places=5)


@query("vowel_factor_analysis")
def _vowels(spark, d):
    pairs = _pairs(spark, d)
    tokens = align.correspondences(pairs, align.align(material.distinct_pairs(pairs)), include_identity=True)
    return _round(baselines.vowel_factor_analysis(tokens, work.VOWELS), "loading", places=4)


@query("bicluster_residue")
def _bicluster(spark, d):
    return options.bicluster_residue(_w1_edges(spark, d), 0.12)[0]


@query("cocluster_info")
def _info(spark, d):
    return options.cocluster_info(_w1_edges(spark, d), 3, 3)[0]


_BOTH = "SELECT k3 AS cluster, k2 AS truth FROM kl"


@query("compare_labelings", f"WITH {_SITES}, b AS ({_BOTH}), {MARGINS}, {_RAND}, {_INFO} SELECT ari, mi, nmi FROM rand, info")
def _compare_labelings(spark, d):
    e, _ = materialise(_w1_edges(spark, d), "w1")
    return _round(options.compare_labelings(partition.cocluster(e, 3).labels, partition.cocluster(e, 2).labels), "ari", "mi", "nmi")


# Events, rollups, sets

_UTC = "CAST(ts AS TIMESTAMP)"


@query("event_windows_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _tumbling(spark, d):
    return stream.window_degrees(load(spark, d, "events")).withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("event_windows_sliding", "SELECT strftime(date_trunc('day', ts) - to_days(CAST(k AS INTEGER)), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, (SELECT unnest(range(0, 7)) AS k) GROUP BY ALL")
def _sliding(spark, d):
    return stream.window_degrees(load(spark, d, "events"), "7 days", "1 day").withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("event_sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k")
def _sessions(spark, d):
    return stream.session_degrees(load(spark, d, "events")).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


EDGE_SQL = "SELECT CAST(user_id AS VARCHAR) AS r, event_type || '@' || CAST(hour(ts) AS VARCHAR) AS s"


@query("edge_first_seen", EDGE_SQL + ", strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS ts FROM events GROUP BY 1, 2")
def _first_seen(spark, d):
    return stream.first_seen(load(spark, d, "events")).select("r", "s", F.date_format("ts", "yyyy-MM-dd HH:mm:ss").alias("ts"))


@query("stream_presence", EDGE_SQL + " FROM events GROUP BY 1, 2")
def _stream_presence(spark, d):
    """The events replayed as a stream with state by edge, to its end, into the shared folder."""
    import uuid

    out = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    table = load(spark, d, "events")
    table.repartitionByRange(4, "ts").write.parquet(f"{out}/source")
    events = stream.read_events(spark, f"{out}/source", table.schema)
    running = stream.all_time_presence(events).writeStream.option("checkpointLocation", f"{out}/state").trigger(availableNow=True).format("parquet").start(f"{out}/rows")
    running.awaitTermination()
    return spark.read.schema("r string, s string").parquet(f"{out}/rows")


@query("followed_by", "SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase' GROUP BY 1")
def _followed(spark, d):
    return stream.followed_by(load(spark, d, "events"), "view", "purchase").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))


def _customers(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


CUSTOMERS = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


@query("region_rollup", f"SELECT r_name, n_name, count(*) AS n FROM {CUSTOMERS} GROUP BY ROLLUP (r_name, n_name)")
def _rollup(spark, d):
    return _customers(spark, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("segment_cube", f"SELECT r_name, c_mktsegment, count(*) AS n, round(sum(c_acctbal), 2) AS balance FROM {CUSTOMERS} GROUP BY CUBE (r_name, c_mktsegment)")
def _cube(spark, d):
    return _customers(spark, d).cube("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


@query("edge_set_ops", "WITH a AS (SELECT DISTINCT l_suppkey AS r, l_partkey AS s FROM lineitem WHERE l_returnflag = 'R'), b AS (SELECT DISTINCT l_suppkey AS r, l_partkey AS s FROM lineitem WHERE l_returnflag = 'A') SELECT 'both' AS part, count(*) AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'lost', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'all', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)")
def _sets(spark, d):
    li = load(spark, d, "lineitem")
    a, b = (li.where(F.col("l_returnflag") == f).select("l_suppkey", "l_partkey").distinct() for f in "RA")
    count = lambda name, df: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("part"), "n")
    return count("both", a.intersect(b)).unionByName(count("lost", a.subtract(b))).unionByName(count("all", a.unionByName(b).distinct()))


@query("region_grouping_sets", f"SELECT r_name, c_mktsegment, count(*) AS n FROM {CUSTOMERS} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def _grouping_sets(spark, d):
    c = _customers(spark, d)
    return c.groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("orders_by_date", "SELECT year(o_orderdate) AS year, quarter(o_orderdate) AS quarter, dayofweek(o_orderdate) + 1 AS day, count(*) AS n, max(datediff('day', o_orderdate, last_day(o_orderdate))) AS most_left FROM orders GROUP BY ALL")
def _dates(spark, d):
    o = load(spark, d, "orders").select(F.col("o_orderdate").alias("t"))
    return o.groupBy(F.year("t").alias("year"), F.quarter("t").alias("quarter"), F.dayofweek("t").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.max(F.date_diff(F.last_day("t"), F.to_date("t"))).alias("most_left"))


@query("event_profiles", "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, count(*) AS n_types, CAST(coalesce(sum(n) FILTER (WHERE n >= 10), 0) AS BIGINT) AS in_common, string_agg(event_type, ',' ORDER BY event_type) AS types FROM c GROUP BY user_id")
def _profiles(spark, d):
    """A map of event types a user, read with map functions."""
    counts = load(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    made = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    common = F.map_filter("m", lambda k, v: v >= 10)
    total = F.aggregate(F.map_values(common), F.lit(0).cast("long"), lambda a, x: a + x)
    return made.select("user_id", F.size("m").cast("long").alias("n_types"), total.alias("in_common"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("types"))


@query("value_spread", "SELECT event_type, round(max(value) - min(value), 6) AS spread FROM events GROUP BY event_type")
def _spread(spark, d):
    """A grouped aggregate of one's own, on Arrow batches; bounded by the events of one type and day."""

    @F.pandas_udf("double")
    def most(v: pd.Series) -> float:
        return float(v.max())

    by_day = load(spark, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(most(F.col("value")).alias("high"), most(-F.col("value")).alias("low"))
    return _round(by_day.groupBy("event_type").agg((F.max("high") + F.max("low")).alias("spread")), "spread")


@query("approximate_counts", "SELECT 'customers' AS what, true AS close FROM range(1) UNION ALL SELECT 'median', true FROM range(1)")
def _approximate(spark, d):
    """Sketches against exact figures: within twice the stated error."""
    o = load(spark, d, "orders")
    a, b = o.agg(F.approx_count_distinct("o_custkey", 0.02), F.count_distinct("o_custkey")).first()
    m, low, high = o.agg(F.approx_percentile("o_totalprice", 0.5, 10000), F.percentile("o_totalprice", 0.49), F.percentile("o_totalprice", 0.51)).first()
    return spark.createDataFrame([("customers", abs(a - b) <= 0.04 * b), ("median", low <= m <= high)], "what string, close boolean")


@query("last_view_before_purchase", "SELECT p.user_id, strftime(p.ts, '%Y-%m-%d %H:%M:%S') AS ts, strftime(v.ts, '%Y-%m-%d %H:%M:%S') AS last_ts FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _last_view(spark, d):
    found = stream.last_before(load(spark, d, "events"), "view", "purchase")
    return found.select("user_id", *(F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) for c in ("ts", "last_ts")))


# Every workload partitioned, and read


def _documents_truth(spark, d):
    return load(spark, d, "documents").select(F.col("doc_id").cast("string").alias("id"), F.col("lang").alias("truth"))


def _pages_truth(spark, d):
    return work.page_texts(spark, d).select(F.col("page_id").cast("string").alias("id"), F.col("lang").alias("truth"))


def _hosts_truth(spark, d):
    counts = work.page_texts(spark, d).groupBy(F.col("host").alias("id"), F.col("lang").alias("truth")).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("id").agg(F.min(F.struct((-F.col("n")).alias("n"), "truth")).alias("m")).select("id", F.col("m.truth").alias("truth"))


def _customers_truth(spark, d):
    return load(spark, d, "customer").select(F.col("c_custkey").cast("string").alias("id"), F.col("c_mktsegment").alias("truth"))


def _nations_truth(spark, d):
    return load(spark, d, "nation").select(F.col("n_name").alias("id"), F.col("n_regionkey").cast("string").alias("truth"))


def _users_truth(spark, d):
    counts = load(spark, d, "events").groupBy(F.col("user_id").cast("string").alias("id"), F.col("event_type").alias("truth")).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("id").agg(F.min(F.struct((-F.col("n")).alias("n"), "truth")).alias("m")).select("id", F.col("m.truth").alias("truth"))


def _vectors_truth(spark, d):
    return load(spark, d, "embeddings").select(F.col("vec_id").cast("string").alias("id"), F.col("label").cast("string").alias("truth"))


def _toxic_truth(spark, d):
    return load(spark, d, "labels").select(F.col("doc_id").cast("string").alias("id"), F.col("toxic").cast("string").alias("truth"))


_COMMONEST = "SELECT id, arg_min(truth, (-n, truth)) AS truth FROM ({0}) GROUP BY id"
_PAGE_LANG = "SELECT CAST(page_id AS VARCHAR) AS id, regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, regexp_extract(html, '<html[^>]*lang=\"([a-z]+)\"', 1) AS truth FROM pages"
_SPOKEN = f"(SELECT word, min(lang) AS truth FROM (SELECT DISTINCT word, lang FROM (SELECT lang, unnest({WORDS.format('text')}) AS word FROM documents)) WHERE word <> '' GROUP BY word HAVING count(*) = 1)"
_TALKED = f"(SELECT DISTINCT CAST(conv_id AS VARCHAR) AS id, word FROM (SELECT conv_id, unnest({WORDS.format('text')}) AS word FROM conversations WHERE role = 'user') WHERE word <> '')"
#: Edges, clusters, truth, whether the clusters find it; rows of the edges and truth in SQL. Those that do not are the
#: null controls; a host has pages of several languages.
PARTITIONED = {
    "documents": (work.doc_word, 4, _documents_truth, True, f"WITH {W3} SELECT r FROM e", "SELECT CAST(doc_id AS VARCHAR) AS id, lang AS truth FROM documents"),
    "pages": (work.page_word, 4, _pages_truth, True, ORACLES["presence_page_word"], _PAGE_LANG),
    "hosts": (lambda s, d: work.page_word(s, d, row="host"), 4, _hosts_truth, False, ORACLES["presence_host_word"], _COMMONEST.format(f"SELECT host AS id, truth, count(*) AS n FROM ({_PAGE_LANG}) GROUP BY ALL")),
    "conversations": (work.conversation_word, 4, work.conversation_language, True, ORACLES["presence_conv_word"], _COMMONEST.format(f"SELECT id, truth, count(*) AS n FROM {_TALKED} JOIN {_SPOKEN} USING (word) GROUP BY ALL")),
    "customers": (work.customer_part, 3, _customers_truth, False, f"WITH {W4} SELECT r FROM e", "SELECT CAST(c_custkey AS VARCHAR) AS id, c_mktsegment AS truth FROM customer"),
    "nations": (lambda s, d: graph.weigh(work.nation_brand_counts(s, d), "count"), 3, _nations_truth, False, f"WITH {W5_COUNTS} SELECT r FROM c", "SELECT n_name AS id, CAST(n_regionkey AS VARCHAR) AS truth FROM nation"),
    "users": (work.user_hour, 3, _users_truth, False, ORACLES["presence_user_hour"], _COMMONEST.format("SELECT CAST(user_id AS VARCHAR) AS id, event_type AS truth, count(*) AS n FROM events GROUP BY ALL")),
    "vectors": (work.vector_dimension, 10, _vectors_truth, False, f"WITH {W7} SELECT r FROM e", "SELECT CAST(vec_id AS VARCHAR) AS id, CAST(label AS VARCHAR) AS truth FROM embeddings"),
    "labelled": (work.doc_word, 4, _toxic_truth, False, f"WITH {W3} SELECT r FROM e", "SELECT CAST(doc_id AS VARCHAR) AS id, CAST(toxic AS VARCHAR) AS truth FROM labels"),
}
for _name, (_edges, _k, _truth, _found, _rows_sql, _truth_sql) in PARTITIONED.items():

    def _partition(spark, d, edges=_edges, k=_k, truth=_truth, name=_name):
        """Whether the clusters' majorities come at least half way from the commonest truth's share to 1; of one truth alone there is nothing to find."""
        both, _ = materialise(_rows(partition.cocluster(edges(spark, d), k, dims=max(k - 1, 1) if k <= 4 else None).labels).join(truth(spark, d), "id"), "both")
        pure = quality.purity(both).first()["purity"]
        counts = [r["n"] for r in both.groupBy("truth").agg(F.count(F.lit(1)).alias("n")).collect()]  # kinds of truth
        chance = max(counts) / sum(counts)
        return spark.createDataFrame([(name, k, sum(counts), round(chance, 6), len(counts) > 1 and pure >= (1 + chance) / 2)], "workload string, k int, n_rows long, chance double, found boolean")

    query(f"partition_{_name}", f"WITH t AS ({_truth_sql}), rr AS (SELECT DISTINCT r FROM ({_rows_sql})), n AS (SELECT truth, count(*) AS n FROM t JOIN rr ON id = r GROUP BY truth) SELECT '{_name}' AS workload, {_k} AS k, CAST(sum(n) AS BIGINT) AS n_rows, round(max(n) / sum(n), 6) AS chance, {str(_found).lower()} AS found FROM n")(_partition)


@query("fitted_reading")
def _reading(spark, d):
    """The three leading correspondences of each fitted cluster: rank, importance, the items and sites
    that show them, and the pairs of site and item that have the segment without the correspondence."""
    pairs, _ = materialise(_pairs(spark, d), "pairs")
    tokens, _ = materialise(align.correspondences(pairs, align.align(material.distinct_pairs(pairs), Costs(allowed=align.allowed_pairs(_compatible(spark)))), include_identity=True), "tokens")
    changed = tokens.where("ref <> var")
    edges = align.presence(changed)
    ranked = report.importance(edges, partition.cocluster(edges, 3).labels).where("rank <= 3")
    ranked = ranked.select("cluster", F.col("rank").cast("int").alias("rank"), "importance", F.split_part("s", F.lit(">"), F.lit(1)).alias("ref"), F.split_part("s", F.lit(">"), F.lit(2)).alias("var"))
    support = report.item_support(changed)
    having = tokens.select("site", "item", "ref").distinct().groupBy("ref").agg(F.count(F.lit(1)).alias("having"))
    showing = changed.select("site", "item", "ref", "var").distinct().groupBy("ref", "var").agg(F.count(F.lit(1)).alias("showing"))
    found = ranked.join(support, ["ref", "var"]).join(having, "ref").join(showing, ["ref", "var"])
    return _round(found.select("cluster", "rank", "ref", "var", "importance", "n_items", "n_sites", (F.col("having") - F.col("showing")).alias("n_missing")), "importance")


@query("second_column_set", f"WITH {_SITES}, b AS (SELECT k3 AS cluster, k3 AS truth FROM kl), {MARGINS}, {_RAND}, {_INFO} SELECT ari, mi, nmi FROM rand, info")
def _second_columns(spark, d):
    """Sites clustered by the endings of their forms, compared with those by sound correspondences."""
    sound = partition.cocluster(_w1_edges(spark, d), 3).labels
    forms = work.rank_slot_forms(spark, d).where(F.col("site") != work.REFERENCE)
    endings = partition.cocluster(work.form_endings(forms), 3).labels
    return _round(options.compare_labelings(sound, endings), "ari", "mi", "nmi")


@query("resampled_stability")
def _resampled(spark, d):
    """Agreement of the clusters from resampled items with those from all items."""
    pairs, _ = materialise(_pairs(spark, d), "pairs")
    aligned, _ = materialise(align.align(material.distinct_pairs(pairs), Costs(allowed=align.allowed_pairs(_compatible(spark)))), "aligned")
    whole = partition.cocluster(align.presence(align.correspondences(pairs, aligned)), 3).labels
    made = []
    for replicate in range(3):
        again = partition.cocluster(align.presence(align.correspondences(work.resampled(pairs, replicate), aligned)), 3).labels
        made.append(_round(options.compare_labelings(whole, again), "ari", "mi", "nmi").select(F.lit(replicate).alias("replicate"), "ari", "nmi"))
    return made[0].unionByName(made[1]).unionByName(made[2])
