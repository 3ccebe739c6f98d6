"""DuckDB SQL for the engine's queries: closed forms where a graph has one, else label recursion."""

from __future__ import annotations

_SID = "(-1 - ('0x' || substr(md5({c}), 1, 13))::BIGINT)"


def sid(c: str) -> str:
    """SQL of the negative string id."""
    return _SID.format(c=c)


#: graph: (edges a, b; ids of vertices that edges alone may not give)
GRAPH_SQL: dict[str, tuple[str, str]] = {
    "order_customer": ("SELECT 2*o_orderkey a, 2*o_custkey+1 b FROM orders", "SELECT 2*c_custkey+1 id FROM customer"),
    "geo": ("SELECT 4*n_nationkey::BIGINT a, 4*n_regionkey::BIGINT+1 b FROM nation UNION ALL SELECT 4*c_custkey+2, 4*c_nationkey::BIGINT FROM customer UNION ALL SELECT 4*s_suppkey+3, 4*s_nationkey::BIGINT FROM supplier", "SELECT 4*r_regionkey::BIGINT+1 id FROM region"),
    "part_supplier": ("SELECT 2*l_partkey a, 2*l_suppkey+1 b FROM lineitem", ""),
    "order_part": ("SELECT 2*l_orderkey a, 2*l_partkey+1 b FROM lineitem", ""),
    "order_part_q41": ("SELECT 2*l_orderkey a, 2*l_partkey+1 b FROM lineitem WHERE l_quantity >= 41", ""),
    "order_part_q50": ("SELECT 2*l_orderkey a, 2*l_partkey+1 b FROM lineitem WHERE l_quantity >= 50", ""),
    "copurchase": ("SELECT x.l_partkey a, y.l_partkey b FROM lineitem x JOIN lineitem y USING (l_orderkey) WHERE x.l_partkey < y.l_partkey", "SELECT p_partkey id FROM part"),
    "customer_block": ("SELECT x.c_custkey a, y.c_custkey b FROM customer x JOIN customer y ON x.c_nationkey = y.c_nationkey AND x.c_mktsegment = y.c_mktsegment AND x.c_custkey < y.c_custkey AND abs(x.c_acctbal - y.c_acctbal) <= 100", "SELECT c_custkey id FROM customer"),
    "event_user_chain": ("SELECT event_id a, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) b FROM events", "SELECT event_id id FROM events"),
    "event_session_6h": ("SELECT event_id a, b FROM (SELECT event_id, ts, lag(event_id) OVER w b, lag(ts) OVER w t FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE ts <= t + INTERVAL 6 HOUR", "SELECT event_id id FROM events"),
    "event_path": ("SELECT event_id a, lag(event_id) OVER (ORDER BY ts, event_id) b FROM events", "SELECT event_id id FROM events"),
    "conversation": ("SELECT 1000*conv_id+turn a, lag(1000*conv_id+turn) OVER (PARTITION BY conv_id ORDER BY turn) b FROM conversations", "SELECT 1000*conv_id+turn id FROM conversations"),
    "doc_exact": ("SELECT doc_id a, min(doc_id) OVER (PARTITION BY text) b FROM documents", "SELECT doc_id id FROM documents"),
    "doc_lines": ("SELECT doc_id a, m b FROM (SELECT doc_id, min(doc_id) OVER w m, count(*) OVER w n FROM (SELECT DISTINCT doc_id, trim(l, ' ') l FROM (SELECT doc_id, unnest(string_split(text, chr(10))) l FROM documents)) WHERE length(l) >= 20 WINDOW w AS (PARTITION BY l)) WHERE n > 1", "SELECT doc_id id FROM documents"),
    "doc_jaccard": ("""SELECT a, b FROM (WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '\\s+'), lambda x: x <> '') w FROM documents),
        s AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) s FROM w WHERE len(w) >= 5),
        t AS MATERIALIZED (SELECT doc_id, list_sort(list(s)) a FROM s GROUP BY doc_id),
        p AS MATERIALIZED (SELECT a, min(doc_id) x FROM t GROUP BY a),
        r AS MATERIALIZED (SELECT x, len(a) n, unnest(a) s FROM p),
        c AS (SELECT i.x a, j.x b, i.n na, j.n nb, count(*) c FROM r i JOIN r j ON i.s = j.s AND i.x < j.x GROUP BY ALL)
        SELECT a, b FROM c WHERE c >= 0.5 * (na + nb - c) UNION ALL SELECT doc_id, x FROM t JOIN p USING (a) WHERE doc_id <> x)""", "SELECT doc_id id FROM documents"),
    "doc_term": (f"SELECT doc_id a, {sid('w')} b FROM (SELECT doc_id, w, count(*) OVER (PARTITION BY w) df FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]{{3,}}')) w FROM documents)) WHERE df BETWEEN 2 AND 5", "SELECT doc_id id FROM documents"),
    "page_href": (f"SELECT page_id a, {sid('h')} b FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) h FROM pages)", "SELECT page_id id FROM pages"),
    "page_host": (f"SELECT page_id a, {sid('h')} b FROM (SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) h FROM pages)", "SELECT page_id id FROM pages"),
    "emb_cos04": ("SELECT x.vec_id a, y.vec_id b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_inner_product(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) >= 0.4", "SELECT vec_id id FROM embeddings"),
    "emb_cos03": ("SELECT x.vec_id a, y.vec_id b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_inner_product(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) >= 0.3", "SELECT vec_id id FROM embeddings"),
    "user_k": ("SELECT 2*user_id a, 2*(json_extract(props, '$.k')::BIGINT)+1 b FROM events", ""),
}

_CONSTANT = "SELECT id, min(id) OVER () AS component FROM ({v})"

#: Closed forms that contain no component algorithm.
CLOSED: dict[str, str] = {
    "order_customer": "WITH g AS (SELECT 2*o_orderkey id, o_custkey k FROM orders UNION ALL SELECT 2*c_custkey+1, c_custkey FROM customer) SELECT id, min(id) OVER (PARTITION BY k) AS component FROM g",
    "geo": "WITH g AS (SELECT 4*r_regionkey::BIGINT+1 id, r_regionkey k FROM region UNION ALL SELECT 4*n_nationkey::BIGINT, n_regionkey FROM nation UNION ALL SELECT 4*c_custkey+2, n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT 4*s_suppkey+3, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey) SELECT id, min(id) OVER (PARTITION BY k) AS component FROM g",
    "event_user_chain": "SELECT event_id AS id, min(event_id) OVER (PARTITION BY user_id) AS component FROM events",
    "event_session_6h": "WITH a AS (SELECT event_id, user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts, event_id) k FROM a) SELECT event_id AS id, min(event_id) OVER (PARTITION BY user_id, k) AS component FROM b",
    "event_path": "SELECT event_id AS id, min(event_id) OVER () AS component FROM events",
    "conversation": "SELECT 1000*conv_id+turn AS id, min(1000*conv_id+turn) OVER (PARTITION BY conv_id) AS component FROM conversations",
    "doc_exact": "SELECT doc_id AS id, min(doc_id) OVER (PARTITION BY text) AS component FROM documents",
    "page_host": f"WITH g AS (SELECT page_id id, regexp_extract(url, '^https?://([^/?#]+)', 1) h FROM pages), u AS (SELECT id, h FROM g UNION ALL SELECT DISTINCT {sid('h')}, h FROM g) SELECT id, min(id) OVER (PARTITION BY h) AS component FROM u",
    "part_supplier": _CONSTANT.format(v="SELECT 2*l_partkey id FROM lineitem UNION SELECT 2*l_suppkey+1 FROM lineitem"),
    "order_part": _CONSTANT.format(v="SELECT 2*l_orderkey id FROM lineitem UNION SELECT 2*l_partkey+1 FROM lineitem"),
    "copurchase": _CONSTANT.format(v="SELECT p_partkey id FROM part"),
}


def base(graph: str) -> str:
    """CTEs e (both directions, distinct, loop-free) and v (ids) of a graph."""
    e, v = GRAPH_SQL[graph]
    ids = "SELECT a id FROM e0 UNION SELECT b FROM e0" + (f" UNION {v}" if v else "")
    return f"e0 AS MATERIALIZED ({e}), e AS MATERIALIZED (SELECT a, b FROM e0 WHERE a <> b UNION SELECT b, a FROM e0 WHERE a <> b), v AS MATERIALIZED (SELECT id FROM ({ids}) WHERE id IS NOT NULL)"


def recursion(graph: str) -> str:
    """CTEs e, v and cc(id, lbl), the label table of keyed recursion."""
    return (f"WITH RECURSIVE {base(graph)}, cc(id, lbl) USING KEY (id) AS (SELECT id, id FROM v UNION "
            "SELECT e.b, min(cc.lbl) FROM cc JOIN e ON cc.id = e.a JOIN recurring.cc r ON r.id = e.b WHERE cc.lbl < r.lbl GROUP BY e.b)")


def labels_sql(graph: str) -> str:
    """(id, component) of a graph."""
    return CLOSED.get(graph) or f"{recursion(graph)} SELECT id, lbl AS component FROM cc"


def labels_cte(graph: str) -> str:
    """WITH ... ending in a CTE lab(id, component), to be followed by a select."""
    if graph in CLOSED:
        return f"WITH {base(graph)}, lab AS ({CLOSED[graph]})"
    return f"{recursion(graph)}, lab AS (SELECT id, lbl AS component FROM cc)"


def unrolled_sql(graph: str, rounds: int) -> str:
    """(id, f, gf) after so many rounds of grandparent hooking, one CTE chain a round."""
    out = [f"WITH {base(graph)}, s0 AS (SELECT id, id f, id gf FROM v)"]
    for k in range(1, rounds + 1):
        p = f"s{k - 1}"
        out.append(f"n{k} AS MATERIALIZED (SELECT {p}.id, f, gf, m FROM {p} LEFT JOIN (SELECT e.a, min(gf) m FROM e JOIN {p} ON {p}.id = e.b GROUP BY e.a) ON a = {p}.id)")
        out.append(f"h{k} AS MATERIALIZED (SELECT id, min(x) f FROM (SELECT id, least(f, gf, coalesce(m, gf)) x FROM n{k} UNION ALL SELECT f, m FROM n{k} WHERE m IS NOT NULL) GROUP BY id)")
        out.append(f"s{k} AS MATERIALIZED (SELECT h.id, h.f, g.f gf FROM h{k} h JOIN h{k} g ON g.id = h.f)")
    return ", ".join(out) + f" SELECT id, f, gf FROM s{rounds}"


def _star_flags(name: str, table: str, keep: str) -> str:
    """CTE name(id, f, star, <keep>): star flags of the forest in a CTE with id and f."""
    return (f"{name}g AS MATERIALIZED (SELECT x.*, p.f gf FROM {table} x JOIN {table} p ON p.id = x.f), "
            f"{name}b AS MATERIALIZED (SELECT id FROM {name}g WHERE f <> gf UNION SELECT gf FROM {name}g WHERE f <> gf), "
            f"{name}o AS MATERIALIZED (SELECT x.*, b.id IS NULL ok FROM {name}g x LEFT JOIN {name}b b ON b.id = x.id), "
            f"{name} AS MATERIALIZED (SELECT x.id, x.f, x.ok AND y.ok star{keep} FROM {name}o x JOIN {name}o y ON y.id = x.f)")


def star_trace_sql(graph: str, rounds: int) -> str:
    """WITH ... ending in a CTE trace(r, n, active, cond, uncond, moved, nonstars, scope_c, scope_u, over), a row a round
    of guarded star hooking up to the one that ends it; rounds must be enough for that."""
    out = [f"WITH {base(graph)}, s0 AS MATERIALIZED (SELECT id, id f, TRUE star FROM v)"]
    for k in range(1, rounds + 1):
        p, hooked = f"s{k - 1}", "hooked"
        out.append(f"cw{k} AS (SELECT o.f root, min(x.t) t FROM (SELECT e.a, min(d.f) t FROM e JOIN {p} d ON d.id = e.b GROUP BY e.a) x JOIN {p} o ON o.id = x.a WHERE o.star AND x.t < o.f GROUP BY o.f)")
        out.append(f"ch{k} AS MATERIALIZED (SELECT s.id, coalesce(t, f) f, t IS NOT NULL hooked FROM {p} s LEFT JOIN cw{k} ON root = s.id)")
        out.append(_star_flags(f"c{k}", f"ch{k}", f", x.{hooked}"))
        sides = ("NOT a.hooked", "b.hooked", "b.f < a.f AND a.f = a.id") if k == 1 else ("a.star", "NOT b.star", "b.f <> a.f")
        out.append(f"uw{k} AS (SELECT a.f root, min(b.f) t FROM e JOIN c{k} a ON a.id = e.a JOIN c{k} b ON b.id = e.b WHERE {' AND '.join(sides)} GROUP BY a.f)")
        out.append(f"uh{k} AS MATERIALIZED (SELECT c.id, coalesce(t, c.f) f, t IS NOT NULL hooked, c.hooked early FROM c{k} c LEFT JOIN uw{k} ON root = c.id)")
        out.append(_star_flags(f"u{k}", f"uh{k}", ", x.hooked, x.early"))
        out.append(f"l{k} AS MATERIALIZED (SELECT id, f FROM u{k}{' WHERE NOT star' if k > 1 else ''})")
        out.append(f"h{k} AS MATERIALIZED (SELECT x.id, y.f, x.f <> y.f moved FROM l{k} x JOIN l{k} y ON y.id = x.f)")
        out.append(_star_flags(f"s{k}", f"h{k}", ", x.moved"))
    rows = [f"SELECT {k} r, (SELECT count(*) FROM v) n, (SELECT count(*) FROM s{k}) active, (SELECT count(*) FROM c{k} WHERE hooked) cond, (SELECT count(*) FROM u{k} WHERE {'hooked AND NOT early' if k == 1 else 'hooked'}) uncond, "
            f"(SELECT count(*) FROM s{k} WHERE moved) moved, (SELECT count(*) FROM s{k} WHERE NOT star) nonstars, (SELECT count(*) FROM c{k} WHERE NOT star) scope_c, (SELECT count(*) FROM u{k} WHERE NOT star) scope_u" for k in range(1, rounds + 1)]
    out.append(f"steps AS MATERIALIZED (SELECT *, active = 0 OR cond + uncond + moved + nonstars = 0 AS over FROM ({' UNION ALL '.join(rows)}))")
    out.append("trace AS (SELECT * FROM steps WHERE r <= (SELECT min(r) FROM steps WHERE over))")
    return ", ".join(out)


def rounds_sql(graph: str, star: int, grand: int, frontier: int) -> dict[str, str]:
    """Rounds of the three methods, each unrolled so far (which must be far enough)."""
    g = [unrolled_sql(graph, grand).rsplit(" SELECT id, f, gf", 1)[0]]
    changed = " UNION ALL ".join(f"SELECT {k} r, count(*) FILTER (x.gf <> y.gf) n FROM s{k} x JOIN s{k - 1} y USING (id)" for k in range(1, grand + 1))
    g.append(f" SELECT min(r) FROM ({changed}) WHERE n = 0")
    f = [f"WITH {base(graph)}, f0 AS (SELECT id, id f FROM v)"]
    f += [f"f{k} AS MATERIALIZED (SELECT p.id, least(p.f, coalesce(m, p.f)) f FROM f{k - 1} p LEFT JOIN (SELECT e.a, min(f) m FROM e JOIN f{k - 1} q ON q.id = e.b GROUP BY e.a) ON a = p.id)" for k in range(1, frontier + 1)]
    moved = " UNION ALL ".join(f"SELECT {k} r, count(*) FILTER (x.f <> y.f) n FROM f{k} x JOIN f{k - 1} y USING (id)" for k in range(1, frontier + 1))
    return {"star_hook": f"{star_trace_sql(graph, star)} SELECT max(r) FROM trace", "grand_hook": "".join(g), "frontier_propagate": ", ".join(f) + f" SELECT min(r) FROM ({moved}) WHERE n = 0"}
