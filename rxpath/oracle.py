"""The same answers in DuckDB's SQL: views, walks by set recursion, simple paths by list recursion."""

from __future__ import annotations

from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex

_NEXT_PART = "lead({k}) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity)"


def _flow(key: str, label: str, when: str = "TRUE") -> str:
    return f"""SELECT DISTINCT src, label, dst FROM (SELECT {key} AS src, {label} AS label, {_NEXT_PART.format(k=key)} AS dst, l_shipdate FROM lineitem)
  WHERE {when} AND dst IS NOT NULL AND src <> dst"""


def _user(until: str) -> str:
    return f"""SELECT DISTINCT src, label, dst FROM (SELECT user_id AS src, event_type AS label, lead(user_id) OVER (ORDER BY ts, event_id) AS dst
  FROM events WHERE ts < TIMESTAMP '{until}') WHERE dst IS NOT NULL AND src <> dst"""


_ENTITY = " UNION ".join(
    f"SELECT {a} + {x} AS src, '{label}' AS label, {b} + {y} AS dst FROM {t}"
    for t, a, x, label, b, y in (
        ("orders", "o_custkey", 10**12, "placed", "o_orderkey", 2 * 10**12),
        ("lineitem", "l_orderkey", 2 * 10**12, "contains", "l_partkey", 3 * 10**12),
        ("lineitem", "l_partkey", 3 * 10**12, "supplied_by", "l_suppkey", 4 * 10**12),
        ("customer", "c_custkey", 10**12, "lives_in", "c_nationkey", 5 * 10**12),
        ("supplier", "s_suppkey", 4 * 10**12, "lives_in", "s_nationkey", 5 * 10**12),
        ("nation", "n_nationkey", 5 * 10**12, "part_of", "n_regionkey", 6 * 10**12),
    )
)
_ID = "CAST('0x' || substr(md5({x}), 1, 14) AS BIGINT)"
_LINKS = f"""SELECT page_id AS src, regexp_extract(url, '://[^/]+/([a-z]{{2}})/', 1) AS label, {_ID.format(x="href")} AS dst
  FROM (SELECT page_id, url, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)"""


def mirrored(sql: str) -> str:
    return f"SELECT src, label, dst FROM ({sql}) UNION SELECT dst, label, src FROM ({sql})"


VIEWS = {
    "part_flow": _flow("l_partkey", "l_returnflag"),
    "part_flow_q": _flow("l_partkey", "l_returnflag", "l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1997-04-01'"),
    "supplier_flow": _flow("l_suppkey", "l_returnflag || l_linestatus"),
    "supplier_flow_2w": _flow("l_suppkey", "l_returnflag || l_linestatus", "l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1997-01-15'"),
    "user_flow": _user("2100-01-01"),
    "user_flow_2d": _user("2024-01-03"),
    "user_flow_1d": _user("2024-01-02"),
    "entity": _ENTITY,
    "turn_chain": """SELECT DISTINCT conv_id * 1000 + turn AS src, role AS label, conv_id * 1000 + nxt AS dst
  FROM (SELECT *, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL AND nxt <> turn""",
    "page_links": mirrored(_LINKS),
    "vec_knn": mirrored("""SELECT a AS src, label, b AS dst FROM (SELECT x.vec_id AS a, y.vec_id AS b, CAST(x.label AS VARCHAR) AS label,
    row_number() OVER (PARTITION BY x.vec_id ORDER BY list_cosine_similarity(CAST(x.embedding AS DOUBLE[]), CAST(y.embedding AS DOUBLE[])) DESC, y.vec_id) AS r
    FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE r <= 3"""),
}

#: (src, dst) of doc_sim, before its synthetic labels.
DOC_SIM = f"""SELECT src, dst FROM (WITH t AS (SELECT doc_id, trim(unnest(string_split(text, chr(10)))) AS line FROM documents WHERE doc_id IS NOT NULL),
  l AS (SELECT DISTINCT doc_id, {_ID.format(x="line")} AS line FROM t WHERE length(line) >= 20),
  s AS (SELECT doc_id, line, count(*) OVER (PARTITION BY line) AS n FROM l)
  SELECT x.doc_id AS src, y.doc_id AS dst FROM s x JOIN s y ON y.line = x.line AND y.doc_id <> x.doc_id WHERE x.n <= 20
  UNION SELECT doc_id, -1 - line FROM s WHERE n > 20 UNION SELECT -1 - line, doc_id FROM s WHERE n > 20)"""


def values_view(rows: list[tuple[int, str, int]]) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"(CAST({a} AS BIGINT), '{x}', CAST({b} AS BIGINT))" for a, x, b in rows) + ") AS e(src, label, dst)"


def stats(view: str, name: str) -> str:
    return f"""WITH e AS ({view}), v AS (SELECT src AS v FROM e UNION SELECT dst FROM e)
SELECT '{name}' AS view, (SELECT count(*) FROM v) AS vertices, count(*) AS edges, count(DISTINCT label) AS labels,
  round(count(*) / ((SELECT count(*) FROM v) * CAST(count(DISTINCT label) AS DOUBLE)), 4) AS density FROM e"""


def automaton(regex: str) -> str:
    dfa = compile_dfa(parse_regex(regex))
    moves = ", ".join(f"({a}, '{x}', {b})" for a, x, b in dfa.moves) or "(-1, '', -1)"
    finals = ", ".join(f"({a})" for a in sorted(dfa.finals))
    return f"m(a, label, b) AS (VALUES {moves}), f(a) AS (VALUES {finals})"


def batch(view: str, sources: int, targets: int) -> str:
    """e, and q: the sources and targets first by digest, crossed."""
    pick = lambda salt, n: f"SELECT v FROM v ORDER BY md5('{salt}' || CAST(v AS VARCHAR)), v LIMIT {n}"
    return f"""e AS MATERIALIZED ({view}), v AS MATERIALIZED (SELECT src AS v FROM e UNION SELECT dst FROM e),
q AS MATERIALIZED (SELECT s.v * 1000003 + t.v AS query_id, s.v AS source, t.v AS target FROM ({pick("s", sources)}) s, ({pick("t", targets)}) t)"""


_WALKS = """r AS (SELECT DISTINCT source, source AS v, 0 AS a FROM q
  UNION SELECT r.source, e.dst, m.b FROM r JOIN m ON m.a = r.a JOIN e ON e.src = r.v AND e.label = m.label)"""


def _paths(cap: int | None) -> str:
    more = "" if cap is None else f" AND len(w) < {cap}"
    return f"""r AS (SELECT DISTINCT source, source AS v, 0 AS a, [source] AS p, CAST([] AS VARCHAR[]) AS w FROM q
  UNION ALL SELECT r.source, e.dst, m.b, list_append(p, e.dst), list_append(w, e.label)
  FROM r JOIN m ON m.a = r.a JOIN e ON e.src = r.v AND e.label = m.label WHERE NOT list_contains(p, e.dst){more})"""


_ANSWER = """SELECT query_id, EXISTS (SELECT 1 FROM r JOIN f ON f.a = r.a WHERE r.source = q.source AND r.v = q.target) AS reachable FROM q"""
_ROWS = """SELECT query_id, array_to_string(p, '>') AS path, array_to_string(w, '.') AS word, CAST(len(w) AS BIGINT) AS hops
FROM q JOIN r ON r.source = q.source AND r.v = q.target JOIN f ON f.a = r.a"""


def walk_reach(view: str, regex: str, s: int, t: int) -> str:
    return f"WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)}, {_WALKS} {_ANSWER}"


def path_reach(view: str, regex: str, s: int, t: int, cap: int | None = None) -> str:
    return f"WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)}, {_paths(cap)} {_ANSWER}"


def path_rows(view: str, regex: str, s: int, t: int, cap: int | None = None) -> str:
    return f"WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)}, {_paths(cap)} {_ROWS}"


def given_paths(view: str, queries: list[tuple[int, str, int, int]]) -> str:
    """Simple paths of a few given queries, expression by expression."""
    parts = []
    for i, regex, a, b in queries:
        q = f"q AS (SELECT CAST({i} AS BIGINT) AS query_id, CAST({a} AS BIGINT) AS source, CAST({b} AS BIGINT) AS target)"
        parts.append(f"SELECT * FROM (WITH RECURSIVE e AS ({view}), {q}, {automaton(regex)}, {_paths(None)} {_ROWS})")
    return " UNION ALL ".join(parts)


def shortest(view: str, regex: str, s: int, t: int) -> str:
    return f"""WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)},
r AS (SELECT DISTINCT source, source AS v, 0 AS a, 0 AS n FROM q
  UNION SELECT r.source, e.dst, m.b, n + 1 FROM r JOIN m ON m.a = r.a JOIN e ON e.src = r.v AND e.label = m.label WHERE n < 30)
SELECT query_id, CAST(min(n) AS BIGINT) AS hops FROM q JOIN r ON r.source = q.source AND r.v = q.target JOIN f ON f.a = r.a GROUP BY query_id"""


def candidates(view: str, regex: str, s: int, t: int) -> str:
    return f"""WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)},
r AS (SELECT DISTINCT target, target AS v, a FROM q, f
  UNION SELECT r.target, e.src, m.a FROM r JOIN m ON m.b = r.a JOIN e ON e.dst = r.v AND e.label = m.label)
SELECT query_id, v, CAST(a AS BIGINT) AS a FROM q JOIN r ON r.target = q.target"""


def pairs(view: str, regex: str, simple: bool, only: str = "TRUE", reverse: bool = False) -> str:
    """All pairs: walks for closed expressions, else simple paths."""
    rec = _paths(None) if simple else _WALKS
    e = f"e AS MATERIALIZED ({view})" if not reverse else f"e AS MATERIALIZED (SELECT dst AS src, label, src AS dst FROM ({view}))"
    return f"""WITH RECURSIVE {e}, q AS (SELECT v AS source FROM (SELECT src AS v FROM e UNION SELECT dst FROM e) WHERE {only}), {automaton(regex)}, {rec}
SELECT DISTINCT source AS src, v AS dst FROM r JOIN f ON f.a = r.a"""


def witness(view: str, regex: str, s: int, t: int) -> str:
    """The first of the shortest paths of each query, by vertices and labels in turn."""
    order = "[[lpad(CAST(p[i + 1] AS VARCHAR), 20, '0'), w[i]] FOR i IN range(1, len(w) + 1)]"
    return f"""WITH RECURSIVE {batch(view, s, t)}, {automaton(regex)}, {_paths(None)}
SELECT query_id, array_to_string(p, '>') AS path, array_to_string(w, '.') AS word, CAST(len(w) AS BIGINT) AS hops
FROM q JOIN r ON r.source = q.source AND r.v = q.target JOIN f ON f.a = r.a
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY len(w), {order}) = 1"""


def workload(answers: str, view: str, n: int, tries: int) -> str:
    """n TRUE and n FALSE queries of the exact answers (query_id, reachable), first by digest."""
    pick = lambda yes: f"(SELECT query_id, reachable AS expected FROM a WHERE reachable = {yes} ORDER BY md5(CAST(query_id AS VARCHAR)), query_id LIMIT {n})"
    return f"WITH a AS MATERIALIZED ({answers}) SELECT * FROM {pick('TRUE')} UNION ALL SELECT * FROM {pick('FALSE')}"


def random_batch(view: str, expressions: dict[int, str], s: int, t: int) -> str:
    return " UNION ALL ".join(f"SELECT query_id + {seed} * 10000000000000 AS query_id, reachable FROM ({path_reach(view, x, s, t)})" for seed, x in expressions.items())
