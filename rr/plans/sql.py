"""DuckDB SQL of the graphs and of the fixpoints, as text that the oracle queries are made from."""

from __future__ import annotations

CUSTOMER, SUPPLIER, PART, ORDER, NATION, REGION = 1, 2, 3, 4, 5, 6


def _fold(raw: str, how: str = "min") -> str:
    return f"SELECT src, dst, {how}(w)::DOUBLE AS w FROM ({raw}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst GROUP BY src, dst"


def _key(col: str, kind: int) -> str:
    return f"({col}::BIGINT * 16 + {kind})"


def _wid(w: str) -> str:
    return f"('0x' || substr(md5({w}), 1, 15))::BIGINT"


_C, _S, _P, _O = _key("o_custkey", CUSTOMER), _key("l_suppkey", SUPPLIER), _key("l_partkey", PART), _key("l_orderkey", ORDER)
_SOLD = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_SUPPLY = f"SELECT {_C} src, {_P} dst, l_quantity w FROM {_SOLD} UNION ALL SELECT {_P}, {_S}, l_quantity FROM {_SOLD} UNION ALL SELECT {_C}, {_S}, l_quantity FROM {_SOLD}"
_BACK = f"SELECT {_key('s_suppkey', SUPPLIER)}, {_key('s_nationkey', NATION)}, 1 FROM supplier UNION ALL SELECT {_key('c_nationkey', NATION)}, {_key('c_custkey', CUSTOMER)}, 1 FROM customer"
_PAIRS = "SELECT t[i] a, t[i + 1] b FROM (SELECT t, unnest(range(1, len(t))) i FROM (SELECT list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda x: x <> '') t FROM documents))"
_LINES = "SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) line FROM documents) WHERE length(line) >= 40"
_TIES = f"SELECT l.doc_id d, m.low FROM ({_LINES}) l JOIN (SELECT line, min(doc_id) low FROM ({_LINES}) GROUP BY line HAVING count(*) > 1) m ON l.line = m.line WHERE l.doc_id <> m.low"
_WORDS = "list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'), lambda x: x <> '')"
_RUNS = "SELECT DISTINCT id, md5(array_to_string(t[i:i + 7], ' ')) run FROM (SELECT id, t, unnest(range(1, greatest(len(t) - 7, 1) + 1)) i FROM ({0}) WHERE len(t) > 0)"
_W100 = "greatest(1.0, round(value * 100))"
_FLOW = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
_URL = "regexp_replace(lower(url), '[?#].*$', '')"

EDGES = {
    "basket": _fold("SELECT l_partkey src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity) dst, l_quantity w FROM lineitem"),
    "supply": _fold(_SUPPLY),
    "supply_loop": _fold(f"{_SUPPLY} UNION ALL {_BACK}"),
    "trade_loop": _fold(f"SELECT {_S} src, {_O} dst, l_quantity w FROM lineitem UNION ALL SELECT {_key('o_orderkey', ORDER)}, {_key('o_custkey', CUSTOMER)}, 1 FROM orders UNION ALL SELECT {_key('c_custkey', CUSTOMER)}, {_key('c_nationkey', NATION)}, 1 FROM customer UNION ALL SELECT {_key('s_nationkey', NATION)}, {_key('s_suppkey', SUPPLIER)}, 1 FROM supplier"),
    "word_adjacency": f"SELECT {_wid('a')} src, {_wid('b')} dst, (1 + floor(100 / n))::DOUBLE w FROM (SELECT a, b, count(*) n FROM ({_PAIRS}) GROUP BY a, b) WHERE a <> b",
    "near_vectors": "SELECT src, dst, w::DOUBLE w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w, dst) n FROM (SELECT a.vec_id src, b.vec_id dst, list_sum(list_transform(list_zip(a.x, b.x), lambda p: (p[1] - p[2]) * (p[1] - p[2])))::BIGINT w FROM (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 1000)::BIGINT) x FROM embeddings) a, (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 1000)::BIGINT) x FROM embeddings) b WHERE a.vec_id <> b.vec_id)) WHERE n <= 8",
    "event_chain": f"SELECT event_id src, nxt dst, w::DOUBLE w FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) nxt, {_W100} w FROM events) WHERE nxt IS NOT NULL",
    "user_relay": _fold(f"SELECT user_id src, lead(user_id) OVER (ORDER BY ts, event_id) dst, {_W100} w FROM events"),
    "page_links": _fold(f"SELECT {_wid('u')} src, {_wid('h || lower(t)')} dst, 1 w FROM (SELECT {_URL} u, regexp_extract({_URL}, '^([a-z]+://[^/]+)', 1) h, unnest(regexp_extract_all(html, 'href=\"(/[^\"#?]*)', 1)) t FROM pages)"),
    "nation_flow": _fold(f"SELECT c_nationkey::BIGINT src, s_nationkey::BIGINT dst, l_quantity w FROM {_FLOW}", "sum"),
    "doc_copies": _fold(f"SELECT low src, d dst, 1 w FROM ({_TIES}) UNION ALL SELECT d, low, 1 FROM ({_TIES})"),
    "dialogue": "SELECT conv_id * 1024 + turn src, conv_id * 1024 + nxt dst, 1.0::DOUBLE w FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) nxt FROM (SELECT DISTINCT conv_id, turn FROM conversations)) WHERE nxt IS NOT NULL",
    "leak": f"SELECT a.id * 16 + 9 src, b.id * 16 + 10 dst, count(*)::DOUBLE w FROM ({_RUNS.format(f'SELECT item_id::BIGINT id, {_WORDS} t FROM benchmark')}) a JOIN ({_RUNS.format(f'SELECT doc_id::BIGINT id, {_WORDS} t FROM documents')}) b ON a.run = b.run GROUP BY a.id, b.id",
    "region_tree": f"SELECT {_key('n_regionkey', REGION)} src, {_key('n_nationkey', NATION)} dst, 1.0::DOUBLE w FROM nation UNION ALL SELECT {_key('c_nationkey', NATION)}, {_key('c_custkey', CUSTOMER)}, 1.0 FROM customer UNION ALL SELECT {_key('s_nationkey', NATION)}, {_key('s_suppkey', SUPPLIER)}, 1.0 FROM supplier",
}


def with_graph(name: str, rest: str, recursive: bool = False) -> str:
    """A query over e(src, dst, w), v(id) and deg(id, ind, outd) of a named graph."""
    head = "WITH RECURSIVE" if recursive else "WITH"
    return (
        f"{head} e AS MATERIALIZED ({EDGES[name]}), v AS MATERIALIZED (SELECT src AS id FROM e UNION SELECT dst FROM e), "
        "deg AS MATERIALIZED (SELECT v.id, (SELECT count(*) FROM e WHERE dst = v.id) ind, (SELECT count(*) FROM e WHERE src = v.id) outd FROM v)"
        f"{rest}"
    )


def source(name: str) -> str:
    return "(SELECT min(src) FROM e)"


def sssp(name: str) -> str:
    return with_graph(name, f""", d(id, val) USING KEY (id) AS (
        SELECT {source(name)}, 0.0::DOUBLE
        UNION
        SELECT e.dst, min(d.val + e.w) FROM d JOIN e ON e.src = d.id LEFT JOIN recurring.d r ON r.id = e.dst
        GROUP BY e.dst HAVING min(d.val + e.w) < coalesce(min(r.val), 'infinity'::DOUBLE))
        SELECT v.id, coalesce(d.val, -1.0) AS val FROM v LEFT JOIN d ON v.id = d.id""", True)


def sswp(name: str) -> str:
    return with_graph(name, f""", d(id, val) USING KEY (id) AS (
        SELECT {source(name)}, 'infinity'::DOUBLE
        UNION
        SELECT e.dst, max(least(d.val, e.w)) FROM d JOIN e ON e.src = d.id LEFT JOIN recurring.d r ON r.id = e.dst
        GROUP BY e.dst HAVING max(least(d.val, e.w)) > coalesce(max(r.val), 0.0))
        SELECT v.id, CASE WHEN d.val = 'infinity'::DOUBLE THEN -1.0 ELSE coalesce(d.val, 0.0) END AS val FROM v LEFT JOIN d ON v.id = d.id""", True)


def cc(name: str) -> str:
    return with_graph(name, """, b AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e), d(id, val) USING KEY (id) AS (
        SELECT id, id AS val FROM v
        UNION
        SELECT b.dst, min(d.val) FROM d JOIN b ON b.src = d.id JOIN recurring.d r ON r.id = b.dst
        GROUP BY b.dst HAVING min(d.val) < min(r.val))
        SELECT id, val FROM d""", True)


def pagerank(name: str, k: int, normalize: bool = True, digits: int = 3) -> str:
    share = "r.val / deg.outd" if normalize else "r.val"
    return with_graph(name, f""", r(k, id, val) AS (
        SELECT 0, id, 1.0::DOUBLE FROM v
        UNION ALL
        SELECT any_value(r.k) + 1, t.id, 0.15 + 0.85 * coalesce(sum(g.x), 0.0) FROM (SELECT k FROM r LIMIT 1) r, v t
          LEFT JOIN (SELECT e.dst, {share} AS x FROM r JOIN e ON e.src = r.id JOIN deg ON deg.id = r.id) g ON g.dst = t.id
        GROUP BY t.id HAVING any_value(r.k) < {k})
        SELECT id, round(val, {digits}) AS val FROM r WHERE k = {k}""", True)


_HIGHER = """, b AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e),
    rk AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY -coalesce(d, 0), md5(id::VARCHAR), id) rank FROM v LEFT JOIN (SELECT src, count(*) d FROM b GROUP BY src) ON src = id),
    hi AS MATERIALIZED (SELECT b.src, b.dst FROM b JOIN rk x ON x.id = b.src JOIN rk y ON y.id = b.dst WHERE x.rank < y.rank)"""


def coloring(name: str, k: int) -> str:
    return with_graph(name, f"""{_HIGHER}, r(k, id, val) AS (
        SELECT 0, id, 0 FROM v
        UNION ALL
        SELECT (SELECT max(k) FROM r) + 1, t.id, coalesce(list_min(list_filter(range(0, len(g.s) + 1), lambda x: NOT list_contains(g.s, x::INT))), 0)::INT FROM v t
          LEFT JOIN (SELECT hi.dst, list(DISTINCT r.val) s FROM r JOIN hi ON hi.src = r.id GROUP BY hi.dst) g ON g.dst = t.id
        WHERE (SELECT max(k) FROM r) < {k})
        SELECT id, val FROM r WHERE k = {k}""", True)


def communities(name: str, k: int) -> str:
    return with_graph(name, f""", b AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e), r(k, id, val) AS (
        SELECT 0, id, id FROM v
        UNION ALL
        SELECT k + 1, dst, label FROM (SELECT own.k, c.dst, c.val AS label, row_number() OVER (PARTITION BY c.dst ORDER BY c.n DESC, c.val <> own.val, c.val) AS nth
          FROM (SELECT b.dst, r.val, count(*) n FROM r JOIN b ON b.src = r.id GROUP BY b.dst, r.val) c JOIN r own ON own.id = c.dst WHERE own.k < {k}) WHERE nth = 1)
        SELECT id, val FROM r WHERE k = {k}""", True)
