"""Builders of the longer SQL that queries are checked against: dynamic programmes and iterations as recursive queries."""

from __future__ import annotations

#: Letters beyond ASCII that the forms hold, one for one to digits, as DuckDB's levenshtein counts bytes.
PLAIN = "translate({0}, 'ßäçèéêíñóöü', '0123456789_')"


def aligned(forms: str, allowed: str = "true", every: bool = False) -> str:
    """CTEs from p(ref, var), the distinct pairs of `forms`: fin(ref, var, c, n, t), the least cost, the number of
    optimal alignments and the steps 'a:b ...' of the one that takes, from the right end, diagonal before deletion
    before insertion (with every: a list of all optimal ones); st(ref, var, pos, x, y), the steps one by one.

    A table cell a round; the former row and the current one are lists."""
    kind = "VARCHAR[]" if every else "VARCHAR"
    start = "['']" if every else "''"

    def step(cell: str, mark: str) -> str:
        return f"list_transform({cell}.t, lambda z: z || ' ' || {mark})" if every else f"{cell}.t || ' ' || {mark}"

    diagonal, delete, insert = step("dg", "ac || ':' || bc"), step("up", "ac || ':-'"), step("lf", "'-:' || bc")
    path = f"list_concat(list_concat(CASE WHEN dg.c + s = best THEN {diagonal} ELSE [] END, CASE WHEN up.c + 1 = best THEN {delete} ELSE [] END), CASE WHEN lf.c + 1 = best THEN {insert} ELSE [] END)" if every else f"CASE WHEN dg.c + s = best THEN {diagonal} WHEN up.c + 1 = best THEN {delete} ELSE {insert} END"
    return f"""p AS (SELECT DISTINCT ref, var, string_split(ref, '') AS a, string_split(var, '') AS b FROM ({forms})),
al(ref, var, a, b, k, prev, cur) AS (
  SELECT ref, var, a, b, 0, CAST([] AS STRUCT(c INTEGER, n BIGINT, t {kind})[]), [CAST({{'c': 0, 'n': 1, 't': {start}}} AS STRUCT(c INTEGER, n BIGINT, t {kind}))] FROM p
  UNION ALL
  SELECT ref, var, a, b, k + 1, CASE WHEN j = 0 THEN cur ELSE prev END,
    list_append(CASE WHEN j = 0 THEN CAST([] AS STRUCT(c INTEGER, n BIGINT, t {kind})[]) ELSE cur END, CAST({{'c': best, 'n': CASE WHEN dg.c + s = best THEN dg.n ELSE 0 END + CASE WHEN up.c + 1 = best THEN up.n ELSE 0 END + CASE WHEN lf.c + 1 = best THEN lf.n ELSE 0 END, 't': {path}}} AS STRUCT(c INTEGER, n BIGINT, t {kind})))
  FROM (SELECT *, CAST(least(dg.c + s, up.c + 1, lf.c + 1) AS INTEGER) AS best FROM (
    SELECT *, CASE WHEN ac = bc THEN 0 WHEN {allowed} THEN 1 ELSE 1000 END AS s FROM (
      SELECT *, CASE WHEN i > 0 THEN a[i] END AS ac, CASE WHEN j > 0 THEN b[j] END AS bc, CASE WHEN i > 0 AND j > 0 THEN prev[j] END AS dg,
        CASE WHEN i = 0 THEN NULL WHEN j = 0 THEN cur[1] ELSE prev[j + 1] END AS up, CASE WHEN j > 0 THEN cur[j] END AS lf
      FROM (SELECT *, (k + 1) // (len(b) + 1) AS i, (k + 1) % (len(b) + 1) AS j FROM al WHERE k + 1 < (len(a) + 1) * (len(b) + 1)))))),
fin AS MATERIALIZED (SELECT ref, var, x.c AS c, x.n AS n, x.t AS t FROM (SELECT ref, var, cur[len(cur)] AS x FROM al WHERE k + 1 = (len(a) + 1) * (len(b) + 1))),
st AS (SELECT ref, var, pos, split_part(z, ':', 1) AS x, split_part(z, ':', 2) AS y FROM (SELECT ref, var, unnest(range(0, len(l))) AS pos, unnest(l) AS z FROM (SELECT ref, var, string_split(trim({'t[1]' if every else 't'}), ' ') AS l FROM fin WHERE len(ref) + len(var) > 0)))"""


def power_vectors(matrix: str, dims: int, rounds: int = 1500) -> str:
    """CTEs from a symmetric matrix (query of a, b, g): ev(dim, id, x, value), leading unit vectors by power iteration,
    one after the other with the former ones taken out; the largest entry, of equal ones that of the least id, is positive."""
    out = [f"pm AS MATERIALIZED (SELECT a, list(g ORDER BY b) AS m FROM ({matrix}) GROUP BY a), pi AS MATERIALIZED (SELECT list(a ORDER BY a) AS ids, list(m ORDER BY a) AS g0 FROM pm)"]
    for d in range(dims):
        # the start is no eigenvector, and of no special direction
        out.append(f"""pw{d}(k, g, v) AS (
  SELECT 0, g{d}, list_transform(range(1, len(ids) + 1), lambda i: 1.0 + sin(i * {d + 1}.7)) FROM {'pi' if d == 0 else f'pd{d}'}
  UNION ALL SELECT k + 1, g, list_transform(u, lambda x: x / sqrt(list_dot_product(u, u))) FROM (SELECT k, g, list_transform(g, lambda m: list_dot_product(m, v)) AS u FROM pw{d} WHERE k < {rounds})),
pe{d} AS MATERIALIZED (SELECT v, list_dot_product(v, list_transform(g, lambda m: list_dot_product(m, v))) AS l, g FROM pw{d} WHERE k = {rounds})""")
        out.append(f"pd{d + 1} AS MATERIALIZED (SELECT list_transform(range(1, len(v) + 1), lambda i: list_transform(range(1, len(v) + 1), lambda j: g[i][j] - l * v[i] * v[j])) AS g{d + 1}, ids FROM pe{d}, pi)")
    rows = " UNION ALL ".join(f"SELECT {d + 1} AS dim, unnest(ids) AS id, unnest(v) AS x, l AS value FROM pe{d}, pi" for d in range(dims))
    out.append(f"pr AS ({rows}), ps AS (SELECT dim, arg_min(sign(x), (-round(abs(x), 9), id)) AS flip FROM pr GROUP BY dim), ev AS (SELECT dim, id, x * flip AS x, value FROM pr JOIN ps USING (dim))")
    return ",\n".join(out)


def agglomerated(distances: str, k: int, linkage: str) -> str:
    """CTEs from distances (query of a, b, dist with a < b): ag(id, cluster). A round merges the two nearest
    clusters; all linkages are functions of the members' distances, Ward's of their squares."""
    between = "list_transform(c[x], lambda p: list_transform(c[y], lambda q: d[p][q]))"
    flat = f"flatten({between})"
    inside = "list_sum(flatten(list_transform(c[{0}], lambda p: list_transform(c[{0}], lambda q: d[p][q])))) / (len(c[{0}]) * len(c[{0}]))"
    value = {
        "single": f"list_min({flat})",
        "complete": f"list_max({flat})",
        "average": f"list_avg({flat})",
        "ward": f"2.0 * len(c[x]) * len(c[y]) / (len(c[x]) + len(c[y])) * (list_avg({flat}) - ({inside.format('x')}) / 2 - ({inside.format('y')}) / 2)",
    }[linkage]
    power = "* h.dist" if linkage == "ward" else ""
    return f"""hd AS (SELECT a, b, dist FROM ({distances}) UNION ALL SELECT b, a, dist FROM ({distances})),
hi AS (SELECT DISTINCT a AS id FROM hd),
hm AS MATERIALIZED (SELECT list(id ORDER BY id) AS ids, list(r ORDER BY id) AS d FROM (SELECT x.id, list(coalesce(h.dist {power}, 0.0) ORDER BY y.id) AS r FROM hi x CROSS JOIN hi y LEFT JOIN hd h ON h.a = x.id AND h.b = y.id GROUP BY x.id)),
hc(k, d, c) AS (
  SELECT len(ids), d, list_transform(range(1, len(ids) + 1), lambda i: [i]) FROM hm
  UNION ALL
  SELECT k - 1, d, list_concat(list_concat(c[:best[1] - 1], [list_concat(c[best[1]], c[best[2]])]), list_concat(c[best[1] + 1:best[2] - 1], c[best[2] + 1:]))
  FROM (SELECT k, d, c, [b0.x, b0.y] AS best FROM (SELECT k, d, c, list_sort(flatten(list_transform(range(1, len(c)), lambda x: list_transform(range(x + 1, len(c) + 1), lambda y: struct_pack(v := round({value}, 12), x := x, y := y)))))[1] AS b0 FROM hc WHERE k > {k}))),
ag AS (SELECT ids[unnest(c[n])] AS id, n AS cluster FROM (SELECT c, unnest(range(1, len(c) + 1)) AS n FROM hc WHERE k = {k}), hm)"""


def balanced(cells: str, rounds: int = 25) -> str:
    """CTEs from cells (query of r, s, w): bx(r, x) and by(s, y), factors after which all row sums are 1 and column sums agree."""
    out = [f"bw AS MATERIALIZED ({cells}), bn AS (SELECT count(DISTINCT r)::DOUBLE / count(DISTINCT s) AS f FROM bw), y0 AS (SELECT DISTINCT s, 1.0::DOUBLE AS y FROM bw)"]
    for k in range(rounds):
        out.append(f"x{k + 1} AS MATERIALIZED (SELECT r, 1 / sum(w * y) AS x FROM bw JOIN y{k} USING (s) GROUP BY r)")
        out.append(f"y{k + 1} AS MATERIALIZED (SELECT s, any_value(f) / sum(w * x) AS y FROM bw JOIN x{k + 1} USING (r), bn GROUP BY s)")
    return ",\n".join(out) + f",\nbx AS (SELECT * FROM x{rounds}), by_ AS (SELECT * FROM y{rounds})"


def regularity(tokens: str, rounds: int) -> str:
    """CTEs from tokens (query of site, item, ref, var with gaps as '-'): em(ref, var, n, t) after so many rounds."""
    out = [
        f"""et AS MATERIALIZED ({tokens}),
er AS (SELECT site, item, ref, count(*) AS nr FROM et WHERE ref <> '-' GROUP BY ALL), ew AS (SELECT site, item, var, count(*) AS nv FROM et WHERE var <> '-' GROUP BY ALL),
el AS MATERIALIZED (SELECT * FROM er JOIN ew USING (site, item)), em0 AS (SELECT DISTINCT ref, var, 0.0::DOUBLE AS n, 1.0::DOUBLE AS t FROM el)"""
    ]
    for k in range(rounds):
        out.append(f"en{k} AS (SELECT ref, var, sum(share * nv) AS n FROM (SELECT ref, var, nv, t * nr / sum(t * nr) OVER (PARTITION BY site, item, var) AS share FROM el JOIN em{k} USING (ref, var)) GROUP BY ALL)")
        out.append(f"em{k + 1} AS MATERIALIZED (SELECT ref, var, n, n / sum(n) OVER (PARTITION BY ref) AS t FROM en{k})")
    return ",\n".join(out) + f",\nem AS (SELECT * FROM em{rounds})"


def connected(links: str) -> str:
    """CTEs from links (query of a, b): reached(node, component), the least node that each one reaches."""
    return f"""lk AS MATERIALIZED (SELECT a, b FROM ({links}) UNION SELECT b, a FROM ({links})),
rc(node, other) AS (SELECT a, a FROM lk UNION SELECT node, b FROM rc JOIN lk ON other = a),
reached AS (SELECT node, min(other) AS component FROM rc GROUP BY node)"""
