"""Common parts of the SQL: clauses, counts, pair table, features, gold, segments."""

from __future__ import annotations


def clause_cte(name: str, source: str) -> str:
    return rf"""{name} AS (
  SELECT md5(clause) AS sent_id, clause, min(lang) AS lang
  FROM (SELECT lang, trim(unnest(regexp_split_to_array(lower(t), '[.!?,;:\n|]+'))) AS clause FROM ({source}))
  WHERE regexp_matches(clause, '^\p{{L}}+( \p{{L}}+)+$') GROUP BY clause)"""


DOCS = "SELECT lang, text AS t FROM documents"
SET_B = "SELECT NULL::VARCHAR AS lang, text AS t FROM conversations WHERE role = 'user'"
SET_C = "SELECT NULL::VARCHAR AS lang, text AS t FROM benchmark"
TITLE = "trim(replace(replace(replace(replace(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&#39;', ''''), '&amp;', '&'))"
TITLES = f"SELECT NULL::VARCHAR AS lang, {TITLE} AS t FROM pages"

CLAUSES = ",\n".join([clause_cte("clause", DOCS)])
SPLIT = ",\n".join(
    [
        CLAUSES, clause_cte("set_b", SET_B), clause_cte("set_c", SET_C), clause_cte("set_t", TITLES),
        "held AS (SELECT sent_id FROM set_b UNION SELECT sent_id FROM set_c UNION SELECT sent_id FROM set_t)",
        "rest AS (SELECT * FROM clause WHERE sent_id NOT IN (SELECT sent_id FROM held))",
        "stat AS (SELECT * FROM rest WHERE substr(sent_id, 1, 1) <= '9')",
        "train AS (SELECT * FROM rest WHERE substr(sent_id, 1, 1) IN ('a', 'b'))",
        "test AS (SELECT * FROM clause WHERE substr(sent_id, 1, 1) >= 'c')",
    ]
)
COUNTS = (
    SPLIT
    + """,
framed AS (SELECT '^' || replace(clause, ' ', '') || '$' AS s FROM stat),
uni AS (SELECT x, count(*) AS r_x FROM (SELECT unnest(string_split(s, '')) AS x FROM framed) GROUP BY x),
bi AS (SELECT substr(s, i, 1) AS x, substr(s, i + 1, 1) AS y, count(*) AS r_xy FROM (SELECT s, unnest(range(1, length(s))) AS i FROM framed) GROUP BY ALL),
tot AS (SELECT (SELECT sum(r_x) FROM uni WHERE x NOT IN ('^', '$'))::DOUBLE AS n1, (SELECT sum(r_xy) FROM bi WHERE x NOT IN ('^', '$') AND y NOT IN ('^', '$'))::DOUBLE AS n2),
word AS (SELECT term, count(*) AS df FROM (SELECT unnest(string_split(clause, ' ')) AS term FROM stat) GROUP BY term),
lex AS (SELECT term FROM word WHERE length(term) >= 2 ORDER BY df DESC, term LIMIT 100)"""
)


def gaps_cte(source: str, name: str = "gap") -> str:
    """Gaps of the clauses of a CTE."""
    return f"""{name} AS (
  SELECT sent_id, ix, CASE WHEN ix = 1 THEN '^' ELSE substr(u, ix - 1, 1) END AS v, substr(u, ix, 1) AS x, substr(u, ix + 1, 1) AS y,
         CASE WHEN ix + 1 = length(u) THEN '$' ELSE substr(u, ix + 2, 1) END AS w
  FROM (SELECT sent_id, u, unnest(range(1, length(u)))::INTEGER AS ix FROM (SELECT sent_id, replace(clause, ' ', '') AS u FROM {source})))"""


def t_sql(left: tuple[str, str], right: tuple[str, str]) -> str:
    """t-score from (count of pair, count of its first unit) on both sides; counts may be null."""
    rl, vl = (f"coalesce({left[0]} / {left[1]}::DOUBLE{p}, 0)" for p in ("", f" / {left[1]}"))
    rr, vr = (f"coalesce({right[0]} / {right[1]}::DOUBLE{p}, 0)" for p in ("", f" / {right[1]}"))
    return f"(CASE WHEN {vl} + {vr} > 0 THEN ({rr} - {rl}) / sqrt({vl} + {vr}) ELSE 0 END)"


def features_cte(boundary: str = "sentinel") -> str:
    lb, rb = ("NULL", "NULL") if boundary == "absent" else ("a.r_xy", "b.r_xy")
    la = f"(CASE WHEN g.v = '^' THEN {lb} ELSE a.r_xy END)" if boundary == "absent" else "a.r_xy"
    rc = f"(CASE WHEN g.w = '$' THEN {rb} ELSE b.r_xy END)" if boundary == "absent" else "b.r_xy"
    left, right = t_sql((la, "uv.r_x"), ("m.r_xy", "ux.r_x")), t_sql(("m.r_xy", "ux.r_x"), (rc, "uy.r_x"))
    if boundary == "zero":
        left, right = f"(CASE WHEN g.v = '^' THEN 0 ELSE {left} END)", f"(CASE WHEN g.w = '$' THEN 0 ELSE {right} END)"
    return f"""feat AS (
  SELECT g.sent_id, g.ix,
    round(log2((coalesce(m.r_xy, 0.5)::DOUBLE / n2) / ((coalesce(ux.r_x, 0.5)::DOUBLE / n1) * (coalesce(uy.r_x, 0.5)::DOUBLE / n1))), 6) AS mi,
    round({left} - {right}, 6) AS dts,
    CASE WHEN d.x IS NULL THEN 0 ELSE 1 END AS dict, coalesce(m.r_xy, 0) AS freq
  FROM gap g CROSS JOIN tot LEFT JOIN bi a ON a.x = g.v AND a.y = g.x LEFT JOIN bi m ON m.x = g.x AND m.y = g.y LEFT JOIN bi b ON b.x = g.y AND b.y = g.w
  LEFT JOIN uni uv ON uv.x = g.v LEFT JOIN uni ux ON ux.x = g.x LEFT JOIN uni uy ON uy.x = g.y
  LEFT JOIN (SELECT x, y FROM (SELECT DISTINCT x, y FROM gap) p WHERE EXISTS (SELECT 1 FROM lex WHERE contains(term, p.x || p.y))) d ON d.x = g.x AND d.y = g.y)"""


#: The fixed weights, added in the order of the features' names.
SCORED = "scored AS (SELECT *, round(0.0 + 0.5 * dict + 0.0503217 * dts + 0.0001 * freq + 1.0 * mi, 6) AS ias FROM feat)"


def scored(source: str) -> str:
    return ",\n".join([COUNTS, gaps_cte(source), features_cte(), SCORED])


def grades_cte(source: str, common: int = 5, name: str = "grade") -> str:
    return f"""{name}_p AS (SELECT sent_id, word, sum(length(word)) OVER (PARTITION BY sent_id ORDER BY k) AS e, sum(length(word)) OVER (PARTITION BY sent_id) AS n
  FROM (SELECT sent_id, unnest(string_split(clause, ' ')) AS word, generate_subscripts(string_split(clause, ' '), 1) AS k FROM {source})),
{name} AS (SELECT sent_id, (e - length(word) + j)::INTEGER AS ix,
    CASE WHEN j = length(word) THEN 1 WHEN substr(word, 1, j) IN (SELECT term FROM word WHERE df >= {common}) AND substr(word, j + 1) IN (SELECT term FROM word WHERE df >= {common}) THEN 2 ELSE 3 END AS grade
  FROM (SELECT *, unnest(range(1, length(word) + 1)) AS j FROM {name}_p) WHERE e - length(word) + j < n)"""


#: Really cuts, step by step: the weakest gap of every node, leftmost first.
TREE = """node AS (
  SELECT sent_id, 0 AS lo, (max(ix) + 1)::INTEGER AS hi, 0 AS depth, 0 AS cut FROM scored GROUP BY sent_id
  UNION ALL
  SELECT sent_id, unnest([lo, c]) AS lo, unnest([c, hi]) AS hi, depth + 1, c AS cut FROM (
    SELECT nd.sent_id, nd.lo, nd.hi, nd.depth, arg_min(s.ix, {'s': s.ias, 'i': s.ix}) AS c FROM node nd JOIN scored s ON s.sent_id = nd.sent_id AND s.ix > nd.lo AND s.ix < nd.hi
    GROUP BY nd.sent_id, nd.lo, nd.hi, nd.depth)),
tree AS (SELECT sent_id, cut AS ix, min(lo)::INTEGER AS span_lo, max(hi)::INTEGER AS span_hi, (max(hi) - min(lo))::INTEGER AS span_len, (min(depth) - 1)::INTEGER AS depth FROM node WHERE depth > 0 GROUP BY sent_id, cut)"""


def segments_cte(condition: str, source: str, name: str = "seg") -> str:
    """sent_id, segments joined by '/', cutting the tree's gaps that meet a condition."""
    return f"""{name} AS (
  SELECT u.sent_id, string_agg(substr(u.u, i, 1) || CASE WHEN t.ix IS NULL THEN '' ELSE '/' END, '' ORDER BY i) AS segments
  FROM (SELECT sent_id, u, unnest(range(1, length(u) + 1)) AS i FROM (SELECT sent_id, replace(clause, ' ', '') AS u FROM {source})) u
  LEFT JOIN (SELECT sent_id, ix FROM tree WHERE {condition}) t ON t.sent_id = u.sent_id AND t.ix = u.i GROUP BY u.sent_id)"""


def spans_cte(segments: str, name: str) -> str:
    """sent_id, a, b of the pieces of a '/'-joined column of a CTE."""
    return f"""{name} AS (SELECT sent_id, (e - length(w))::INTEGER AS a, e::INTEGER AS b FROM (SELECT sent_id, w, sum(length(w)) OVER (PARTITION BY sent_id ORDER BY k) AS e
  FROM (SELECT sent_id, unnest(string_split(segments, '/')) AS w, generate_subscripts(string_split(segments, '/'), 1) AS k FROM {segments})))"""


#: Words of the matching baselines and their greatest length.
MATCHING = "mlex AS (SELECT term FROM word WHERE df >= 2), mlen AS (SELECT max(length(term)) AS longest FROM mlex)"


def matching_walk(source: str, forward: bool = True, name: str = "seg") -> str:
    """Pointer walk of dictionary matching."""
    if forward:
        piece, step = "substr(u, i, k)", "i + length(w)"
        start, more, join = "1", "i <= length(u)", "out || CASE WHEN out = '' THEN '' ELSE '/' END || w"
        room = "length(u) - i + 1"
    else:
        piece, step = "substr(u, i - k + 1, k)", "i - length(w)"
        start, more, join = "length(u)", "i >= 1", "w || CASE WHEN out = '' THEN '' ELSE '/' END || out"
        room = "i"
    return f"""{name}_walk AS (
  SELECT sent_id, replace(clause, ' ', '') AS u, ({start.replace('length(u)', "length(replace(clause, ' ', ''))")})::BIGINT AS i, ''::VARCHAR AS out FROM {source}
  UNION ALL
  SELECT sent_id, u, ({step})::BIGINT, {join} FROM (
    SELECT sent_id, u, i, out, arg_max({piece}, k) AS w FROM (SELECT *, unnest(range(1, least((SELECT longest FROM mlen), {room}) + 1)) AS k FROM {name}_walk WHERE {more})
    WHERE k = 1 OR {piece} IN (SELECT term FROM mlex) GROUP BY sent_id, u, i, out)),
{name} AS (SELECT sent_id, out AS segments FROM {name}_walk WHERE NOT ({more}))"""


def with_(ctes: str, select: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{ctes}\n{select}"
