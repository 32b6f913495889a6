"""DuckDB SQL for the registered queries, written from the definitions.

Every text starts with the edge relation ``e(l, r)`` of a graph, so the same statistic
reads alike on each of them.
"""

from __future__ import annotations

_ID = "CAST('0x' || substr(md5({}), 1, 15) AS BIGINT)"
_WORDS = "SELECT DISTINCT {id} AS l, " + _ID.format("w") + " AS r FROM (SELECT {id}, unnest(regexp_split_to_array(lower(text), '[^\\p{{L}}]+')) AS w FROM {table}) WHERE length(w) >= {n} AND {id} IS NOT NULL"
_GRAPH = {
    "purchase": "SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "supply": "SELECT DISTINCT l_suppkey AS l, l_partkey AS r FROM lineitem",
    "basket": "SELECT DISTINCT l_orderkey AS l, l_partkey AS r FROM lineitem",
    "cust_supp": "SELECT DISTINCT o_custkey AS l, l_suppkey AS r FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "user_prop": "SELECT DISTINCT user_id AS l, CAST(json_extract_string(props, '$.k') AS BIGINT) AS r FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL",
    "user_type": f"SELECT DISTINCT user_id AS l, {_ID.format('event_type')} AS r FROM events",
    "doc_token": _WORDS.format(id="doc_id", table="documents", n=1),
    "doc_longtoken": _WORDS.format(id="doc_id", table="documents", n=8),
    "conv_token": _WORDS.format(id="conv_id", table="conversations", n=1),
    "page_link": f"SELECT DISTINCT page_id AS l, {_ID.format('h')} AS r FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages)",
    "vec_dim": "SELECT DISTINCT vec_id AS l, CAST(i - 1 AS BIGINT) AS r FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS i FROM embeddings) WHERE x > 0.2",
}


def edges(name: str, side: str = "l") -> str:
    body = _GRAPH[name] if side == "l" else f"SELECT r AS l, l AS r FROM ({_GRAPH[name]})"
    return f"WITH e AS MATERIALIZED ({body})"


def digits(x: str, name: str) -> str:
    return f"CASE WHEN ({x}) IS NOT NULL THEN printf('%.6e', CAST({x} AS DOUBLE) * 1.000000001::DOUBLE) END AS {name}"


_DL, _DR = "(SELECT l, count(*) AS d FROM e GROUP BY l)", "(SELECT r, count(*) AS d FROM e GROUP BY r)"
PAIRS = "SELECT a.l AS u, b.l AS v, count(*) AS xi FROM e a JOIN e b ON a.r = b.r AND a.l < b.l GROUP BY a.l, b.l"
_big = lambda x: f"CAST(COALESCE({x}, 0) AS BIGINT)"
_bf = f"(SELECT {_big('sum(xi*(xi-1)//2)')} AS n FROM ({PAIRS}))"
_p3 = f"(SELECT {_big('sum((x.d-1)*(y.d-1))')} AS n FROM e JOIN {_DL} x ON e.l = x.l JOIN {_DR} y ON e.r = y.r)"
_walks = f"(SELECT {_big('sum((s1*s1-s2)//2)')} AS n FROM (SELECT e.r, sum(x.d-1) AS s1, sum((x.d-1)*(x.d-1)) AS s2 FROM e JOIN {_DL} x ON e.l = x.l GROUP BY e.r))"
BF = f"SELECT n AS total FROM {_bf}"
P3 = f"SELECT n AS total FROM {_p3}"
P4_WALKS = f"SELECT CAST(w.n - 2 * b.n AS BIGINT) AS total FROM {_walks} w, {_bf} b"
BFCC = f"SELECT 'butterfly' AS kind, {digits('4.0 * b.n / NULLIF(p.n, 0)', 'value')} FROM {_bf} b, {_p3} p"
PROFILE = (
    "SELECT (SELECT count(*) FROM e) AS m, "
    + ", ".join(f"n_{s}, max_{s}, s2_{s}, wedges_{s}" for s in "lr")
    + " FROM "
    + ", ".join(f"(SELECT count(*) AS n_{s}, COALESCE(max(d), 0) AS max_{s}, {_big('sum(d*d)')} AS s2_{s}, {_big('sum(d*(d-1)//2)')} AS wedges_{s} FROM {d})" for s, d in (("l", _DL), ("r", _DR)))
)
SIDE = f"SELECT x AS s2_l, y AS s2_r, CASE WHEN x <= y THEN 'l' ELSE 'r' END AS side FROM (SELECT {_big('sum(d*d)')} AS x FROM {_DL}), (SELECT {_big('sum(d*d)')} AS y FROM {_DR})"
_both = f"(SELECT u, v, xi FROM ({PAIRS}) UNION ALL SELECT v, u, xi FROM ({PAIRS}))"
BF_VERTEX = f"SELECT x.l AS id, {_big('sum(p.xi*(p.xi-1)//2)')} AS bf FROM (SELECT DISTINCT l FROM e) x LEFT JOIN {_both} p ON p.u = x.l GROUP BY x.l"
BF_EDGE = f"SELECT e.l, e.r, {_big('sum(p.xi-1)')} AS bf FROM e LEFT JOIN e f ON e.r = f.r AND e.l <> f.l LEFT JOIN {_both} p ON p.u = e.l AND p.v = f.l GROUP BY e.l, e.r"
# six-cycles triple by triple: overlaps of the three pairs and of all three
_TRIPLES = (
    f"SELECT p.u, p.v, q.v AS w, p.xi AS a, q.xi AS b, s.xi AS c FROM ({PAIRS}) p JOIN ({PAIRS}) q ON p.v = q.u JOIN ({PAIRS}) s ON s.u = p.u AND s.v = q.v"
)
_COMMON = "SELECT x.l AS u, y.l AS v, z.l AS w, count(*) AS t FROM e x JOIN e y ON x.r = y.r AND x.l < y.l JOIN e z ON y.r = z.r AND y.l < z.l GROUP BY x.l, y.l, z.l"
_F = f"(SELECT k.u, k.v, k.w, CAST(a AS HUGEINT)*b*c - (a+b+c-2)*COALESCE(t, 0) AS f FROM ({_TRIPLES}) k LEFT JOIN ({_COMMON}) j ON j.u = k.u AND j.v = k.v AND j.w = k.w)"
_bt = f"(SELECT {_big('sum(f)')} AS n FROM {_F})"
BT = f"SELECT n AS total FROM {_bt}"
BTCC = f"SELECT 'bitriangle' AS kind, {digits('3.0 * t.n / NULLIF(w.n - 2 * b.n, 0)', 'value')} FROM {_bt} t, {_walks} w, {_bf} b"
BT_VERTEX = f"SELECT x.l AS id, {_big('sum(f)')} AS bt FROM (SELECT DISTINCT l FROM e) x LEFT JOIN {_F} f ON x.l IN (f.u, f.v, f.w) GROUP BY x.l"
NEIGHBOUR_SUMS = f"SELECT 'l' AS side, e.l AS id, CAST(sum(y.d) AS BIGINT) AS total FROM e JOIN {_DR} y ON e.r = y.r GROUP BY e.l UNION ALL SELECT 'r', e.r, CAST(sum(x.d) AS BIGINT) FROM e JOIN {_DL} x ON e.l = x.l GROUP BY e.r"


# ---- portable draws -------------------------------------------------------------------------


def _h(slot: int) -> str:
    return f"CAST('0x' || substr(md5('42:' || rep || ':' || draw || ':{slot}'), 1, 15) AS BIGINT)"


def _frame(t: int, c: int) -> str:
    return f"SELECT i // {t} AS rep, i % {t} AS draw FROM range({t * c}) g(i)"


def _drawn(kind: str, k: int, t: int, c: int) -> str:
    """CTEs ending in ``dr(rep, draw, u, v[, w])``."""
    names = "uvw"[:k]
    if kind == "degree":
        ranks = "rk AS MATERIALIZED (SELECT l, row_number() OVER (ORDER BY l, r) - 1 AS k FROM e)"
        keys = ", ".join(f"{_h(s)} % n AS k{s}" for s in range(k))
    else:
        ranks = "rk AS MATERIALIZED (SELECT l, row_number() OVER (ORDER BY l) - 1 AS k FROM (SELECT DISTINCT l FROM e))"
        keys = ", ".join(f"{_h(s)} % (n - {s}) AS k{s}" for s in range(k))
    base = f"b0 AS (SELECT rep, draw, {keys} FROM ({_frame(t, c)}), (SELECT count(*) AS n FROM rk))"
    if kind == "uniform":
        base += ", b1 AS (SELECT rep, draw, k0, k1 + CAST(k1 >= k0 AS INT) AS k1" + (", k2" if k > 2 else "") + " FROM b0)"
        if k > 2:
            base += ", b2 AS (SELECT rep, draw, k0, k1, k2 + CAST(k2 >= least(k0, k1) AS INT) AS k2 FROM b1), b3 AS (SELECT rep, draw, k0, k1, k2 + CAST(k2 >= greatest(k0, k1) AS INT) AS k2 FROM b2)"
    last = "b0" if kind == "degree" else "b3" if k > 2 else "b1"
    joins = " ".join(f"JOIN rk r{s} ON r{s}.k = {last}.k{s}" for s in range(k))
    return f"{ranks}, {base}, dr AS MATERIALIZED (SELECT rep, draw, {', '.join(f'r{s}.l AS {n}' for s, n in enumerate(names))} FROM {last} {joins}), d AS MATERIALIZED {_DL}, m AS (SELECT CAST(count(*) AS DOUBLE) AS m, CAST(count(DISTINCT l) AS DOUBLE) AS n FROM e)"


def _finish(rows: str) -> str:
    return f"SELECT {digits('median(x)', 'estimate')} FROM (SELECT rep, avg(est) AS x FROM ({rows}) GROUP BY rep)"


_XI = "xi AS MATERIALIZED (SELECT p.u, p.v, count(*) AS xi FROM (SELECT DISTINCT {a} AS u, {b} AS v FROM dr WHERE {a} <> {b}) p JOIN e a ON a.l = p.u JOIN e b ON b.l = p.v AND a.r = b.r GROUP BY p.u, p.v)"


def _pair_rows(e: str, kind: str, t: int, c: int, value: str) -> tuple[str, str]:
    ctes = f"{e}, {_drawn(kind, 2, t, c)}, {_XI.format(a='u', b='v')}"
    local = "COALESCE(x.xi,0)*(COALESCE(x.xi,0)-1)//2" if value == "bf" else "COALESCE(x.xi,0)*((du.d-1)*(dv.d-1)-(COALESCE(x.xi,0)-1))"
    scale = "(m/du.d)*(m/dv.d)/2" if kind == "degree" else "n*(n-1)/2"
    rows = f"SELECT rep, draw, dr.u, dr.v, COALESCE(x.xi,0) AS xi, CASE WHEN dr.u = dr.v THEN 0 ELSE {local} END AS local, (CASE WHEN dr.u = dr.v THEN 0 ELSE {local} END) * {scale} AS est FROM dr JOIN d du ON du.l = dr.u JOIN d dv ON dv.l = dr.v LEFT JOIN xi x ON x.u = dr.u AND x.v = dr.v, m"
    return ctes, rows


def pair_draws(e: str, kind: str, t: int, c: int, rows: bool = False, value: str = "bf") -> str:
    ctes, body = _pair_rows(e, kind, t, c, value)
    if rows:
        return f"{ctes} SELECT CAST(rep AS INT) AS rep, CAST(draw AS BIGINT) AS draw, u, v, CAST(xi AS BIGINT) AS xi, CAST(local AS BIGINT) AS local, {digits('est', 'est')} FROM ({body})"
    return f"{ctes} {_finish(body)}"


def _triple_rows(e: str, kind: str, t: int, c: int) -> tuple[str, str]:
    tri = "tr AS MATERIALIZED (SELECT DISTINCT u, v, w FROM dr WHERE u <> v AND v <> w AND u <> w)"
    pair = lambda n, a, b: f"{n} AS MATERIALIZED (SELECT p.a, p.b, count(*) AS xi FROM (SELECT DISTINCT {a} AS a, {b} AS b FROM tr) p JOIN e x ON x.l = p.a JOIN e y ON y.l = p.b AND x.r = y.r GROUP BY p.a, p.b)"
    all3 = "x3 AS MATERIALIZED (SELECT tr.u, tr.v, tr.w, count(*) AS t FROM tr JOIN e x ON x.l = tr.u JOIN e y ON y.l = tr.v AND x.r = y.r JOIN e z ON z.l = tr.w AND z.r = x.r GROUP BY tr.u, tr.v, tr.w)"
    ctes = f"{e}, {_drawn(kind, 3, t, c)}, {tri}, {pair('xa', 'u', 'v')}, {pair('xb', 'v', 'w')}, {pair('xc', 'w', 'u')}, {all3}"
    f = "CASE WHEN dr.u <> dr.v AND dr.v <> dr.w AND dr.u <> dr.w THEN CAST(COALESCE(xa.xi,0) AS HUGEINT)*COALESCE(xb.xi,0)*COALESCE(xc.xi,0) - (COALESCE(xa.xi,0)+COALESCE(xb.xi,0)+COALESCE(xc.xi,0)-2)*COALESCE(x3.t,0) ELSE 0 END"
    scale = "(m/du.d)*(m/dv.d)*(m/dw.d)/6" if kind == "degree" else "n*(n-1)*(n-2)/6"
    joins = "LEFT JOIN xa ON xa.a = dr.u AND xa.b = dr.v LEFT JOIN xb ON xb.a = dr.v AND xb.b = dr.w LEFT JOIN xc ON xc.a = dr.w AND xc.b = dr.u LEFT JOIN x3 ON x3.u = dr.u AND x3.v = dr.v AND x3.w = dr.w"
    return ctes, f"SELECT rep, draw, dr.u, dr.v, dr.w, {f} AS local, CAST({f} AS DOUBLE) * {scale} AS est FROM dr JOIN d du ON du.l = dr.u JOIN d dv ON dv.l = dr.v JOIN d dw ON dw.l = dr.w {joins}, m"


def triple_draws(e: str, kind: str, t: int, c: int, rows: bool = False) -> str:
    ctes, body = _triple_rows(e, kind, t, c)
    if rows:
        return f"{ctes} SELECT CAST(rep AS INT) AS rep, CAST(draw AS BIGINT) AS draw, u, v, w, CAST(local AS BIGINT) AS local, {digits('est', 'est')} FROM ({body})"
    return f"{ctes} {_finish(body)}"


_EDGE_DRAWS = "rk AS MATERIALIZED (SELECT l, r, row_number() OVER (ORDER BY l, r) - 1 AS k FROM e), dr AS MATERIALIZED (SELECT rep, draw, l, r FROM (SELECT rep, draw, {h} % n AS k0 FROM ({frame}), (SELECT count(*) AS n FROM rk)) x JOIN rk ON rk.k = x.k0), m AS (SELECT CAST(count(*) AS DOUBLE) AS m FROM e)"


def _edge_path_rows(e: str, t: int, c: int) -> tuple[str, str]:
    return f"{e}, {_EDGE_DRAWS.format(h=_h(0), frame=_frame(t, c))}, dl AS {_DL}, dd AS {_DR}", "SELECT rep, (dl.d-1)*(dd.d-1)*m AS est FROM dr JOIN dl ON dl.l = dr.l JOIN dd ON dd.r = dr.r, m"


def _edge_rows(e: str, t: int, c: int) -> tuple[str, str]:
    ctes = f"{e}, {_EDGE_DRAWS.format(h=_h(0), frame=_frame(t, c))}, loc AS MATERIALIZED (SELECT x.l, x.r, count(*) AS local FROM (SELECT DISTINCT l, r FROM dr) x JOIN e a ON a.r = x.r AND a.l <> x.l JOIN e b ON b.l = x.l AND b.r <> x.r JOIN e c ON c.l = a.l AND c.r = b.r GROUP BY x.l, x.r)"
    return ctes, "SELECT rep, COALESCE(local, 0) * m / 4 AS est FROM dr LEFT JOIN loc USING (l, r), m"


def _vertex_draws(e: str, t: int, c: int) -> str:
    return f"{e}, rk AS MATERIALIZED (SELECT l, row_number() OVER (ORDER BY l) - 1 AS k FROM (SELECT DISTINCT l FROM e)), dr AS MATERIALIZED (SELECT rep, draw, l FROM (SELECT rep, draw, {_h(0)} % n AS k0 FROM ({_frame(t, c)}), (SELECT count(*) AS n FROM rk)) x JOIN rk ON rk.k = x.k0), n AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM rk)"


def _vertex_rows(e: str, t: int, c: int) -> tuple[str, str]:
    ctes = f"{_vertex_draws(e, t, c)}, p AS MATERIALIZED {_both}"
    return ctes, "SELECT rep, draw, max(n) / 2 * COALESCE(sum(p.xi*(p.xi-1)//2), 0) AS est FROM dr LEFT JOIN p ON p.u = dr.l, n GROUP BY rep, draw"


_WEDGE_DRAWS = (
    "nr AS MATERIALIZED (SELECT r, l, row_number() OVER (PARTITION BY r ORDER BY l) - 1 AS i FROM e), ct AS MATERIALIZED (SELECT r, d, sum(d*(d-1)//2) OVER (ORDER BY r ROWS UNBOUNDED PRECEDING) AS hi, d*(d-1)//2 AS w FROM " + _DR.replace("GROUP BY r", "GROUP BY r HAVING count(*) > 1") + "), m AS (SELECT CAST(max(hi) AS DOUBLE) AS m FROM ct), "
    "dw AS MATERIALIZED (SELECT rep, draw, r, h1 % d AS i, h2 % (d - 1) AS j0 FROM (SELECT rep, draw, {h0} % (SELECT CAST(max(hi) AS BIGINT) FROM ct) AS k0, {h1} AS h1, {h2} AS h2 FROM ({frame})) x JOIN ct ON x.k0 >= ct.hi - ct.w AND x.k0 < ct.hi), "
    "dr AS MATERIALIZED (SELECT rep, draw, a.l AS u, b.l AS v, dw.r AS x FROM dw JOIN nr a ON a.r = dw.r AND a.i = dw.i JOIN nr b ON b.r = dw.r AND b.i = dw.j0 + CAST(dw.j0 >= dw.i AS INT))"
)


def _wedge_draws(e: str, t: int, c: int) -> str:
    return f"{e}, {_WEDGE_DRAWS.format(h0=_h(0), h1=_h(1), h2=_h(2), frame=_frame(t, c))}"


def _wedge_rows(e: str, t: int, c: int) -> tuple[str, str]:
    return f"{_wedge_draws(e, t, c)}, p AS MATERIALIZED {_both}", "SELECT rep, draw, (p.xi - 1) * m / 2 AS est FROM dr JOIN p ON p.u = dr.u AND p.v = dr.v, m"


# six-cycles through wedges wd(u, v, x): over the third left vertex w, pairs of further common neighbours
_THROUGH = (
    f"p AS MATERIALIZED {_both}, tc AS MATERIALIZED ({_COMMON}), lw AS (SELECT DISTINCT l FROM e), through AS MATERIALIZED (SELECT u, v, x, sum(CAST(a - k AS HUGEINT) * (b - k) - (t - k)) AS f FROM ("
    "SELECT wd.u, wd.v, wd.x, COALESCE(a.xi, 0) AS a, COALESCE(b.xi, 0) AS b, COALESCE(tc.t, 0) AS t, CAST(ew.l IS NOT NULL AS INT) AS k FROM wd JOIN lw w ON w.l <> wd.u AND w.l <> wd.v LEFT JOIN e ew ON ew.l = w.l AND ew.r = wd.x "
    "LEFT JOIN p a ON a.u = wd.u AND a.v = w.l LEFT JOIN p b ON b.u = wd.v AND b.v = w.l "
    "LEFT JOIN tc ON tc.u = least(wd.u, wd.v, w.l) AND tc.w = greatest(wd.u, wd.v, w.l) AND tc.v = wd.u + wd.v + w.l - least(wd.u, wd.v, w.l) - greatest(wd.u, wd.v, w.l)) GROUP BY u, v, x)"
)


def _bt_rows(e: str, m: str, t: int, c: int) -> tuple[str, str]:
    """Bi-triangle baselines. For sides of a few hundred vertices with ids far below 2^62."""
    if m == "wedge_bitriangles":
        return f"{_wedge_draws(e, t, c)}, wd AS (SELECT DISTINCT u, v, x FROM dr), {_THROUGH}", "SELECT rep, CAST(f AS DOUBLE) * m / 3 AS est FROM dr JOIN through USING (u, v, x), m"
    if m == "edge_bitriangles":
        ctes = f"{e}, {_EDGE_DRAWS.format(h=_h(0), frame=_frame(t, c))}, wd AS MATERIALIZED (SELECT DISTINCT dr.l AS u, e.l AS v, dr.r AS x FROM dr JOIN e ON e.r = dr.r AND e.l <> dr.l), {_THROUGH}, loc AS (SELECT u, x, sum(f) AS f FROM through GROUP BY u, x)"
        return ctes, "SELECT rep, CAST(COALESCE(f, 0) AS DOUBLE) * m / 6 AS est FROM dr LEFT JOIN loc ON loc.u = dr.l AND loc.x = dr.r, m"
    return f"{_vertex_draws(e, t, c)}, loc AS MATERIALIZED ({BT_VERTEX})", "SELECT rep, CAST(bt AS DOUBLE) * n / 3 AS est FROM dr JOIN loc ON loc.id = dr.l, n"


def _method(e: str, m: str, t: int, c: int) -> tuple[str, str]:
    """CTEs and the body with (rep, est) of a sampler."""
    if m.endswith("_bitriangles"):
        return _bt_rows(e, m, t, c)
    if m.endswith("_triple"):
        return _triple_rows(e, m.split("_")[0], t, c)
    if "_pair" in m:
        return _pair_rows(e, m.split("_")[0], t, c, "p4" if m.endswith("four_paths") else "bf")
    return {"edge_three_paths": _edge_path_rows, "edge": _edge_rows, "vertex": _vertex_rows, "wedge": _wedge_rows}[m](e, t, c)


def estimate(e: str, m: str, t: int, c: int, seed: int = 42) -> str:
    """One row: the estimate as a number."""
    ctes, body = _method(e, m, t, c)
    return f"{ctes} SELECT COALESCE(median(x), 0) AS estimate FROM (SELECT rep, avg(est) AS x FROM ({body}) GROUP BY rep)".replace("'42:'", f"'{seed}:'")


def edge_paths(e: str, t: int, c: int) -> str:
    ctes, body = _edge_path_rows(e, t, c)
    return f"{ctes} {_finish(body)}"


def edge_bf(e: str, t: int, c: int) -> str:
    ctes, body = _edge_rows(e, t, c)
    return f"{ctes} {_finish(body)}"


def vertex_bf(e: str, t: int, c: int) -> str:
    ctes, body = _vertex_rows(e, t, c)
    return f"{ctes} {_finish(body)}"


def wedge_bf(e: str, t: int, c: int) -> str:
    ctes, body = _wedge_rows(e, t, c)
    return f"{ctes} {_finish(body)}"


def bt_baseline(e: str, m: str, t: int, c: int) -> str:
    return f"SELECT {digits('estimate', 'estimate')} FROM ({estimate(e, m, t, c)})"


def _ratio(k: int, top: str, below: str, kind: str, method: str) -> str:
    return f"SELECT '{kind}' AS kind, '{method}' AS method, {digits(f'{k}.0 * a.estimate / NULLIF(b.estimate, 0)', 'value')} FROM ({top}) a, ({below}) b"


def est_bfcc(e: str, t: int, c: int, m: str = "degree_pair") -> str:
    return _ratio(4, estimate(e, m, t, c), estimate(e, "edge_three_paths", t, c, 43), "butterfly", m)


def btcc_baseline(e: str, m: str, t: int, c: int) -> str:
    return _ratio(3, estimate(e, m, t, c), estimate(e, "degree_pair_four_paths", t, c, 43), "bitriangle", m)


def est_btcc(e: str, t: int, c: int) -> str:
    return btcc_baseline(e, "degree_triple", t, c)


def control_variate(e: str, t: int, c: int) -> str:
    return f"SELECT {digits('w.n - 2 * b.estimate', 'estimate')} FROM ({e} SELECT n FROM {_walks}) w, ({estimate(e, 'degree_pair', t, c)}) b"


def work_per_draw(e: str, t: int, c: int) -> str:
    ctes, body = _pair_rows(e, "degree", t, c, "bf")
    return f"{ctes} SELECT {digits('avg(a.d + b.d)', 'entries_per_draw')}, {digits('var_samp(est)', 'variance')} FROM ({body}) x JOIN d a ON a.l = x.u JOIN d b ON b.l = x.v"


def run_errors(e: str, t: int, c: int) -> str:
    def one(kind: str) -> str:
        ctes, body = _pair_rows(e, kind, t, c, "bf")
        return (
            f"SELECT '{kind}_pair' AS method, CAST({t} AS BIGINT) AS t, {digits('median(abs(x - n) / n)', 'error')}, {digits('avg(v) / max(n * n)', 'relative_variance')}, {digits('avg(w)', 'entries')} FROM "
            f"({ctes} SELECT rep, avg(est) AS x, var_samp(est) AS v, avg(a.d + b.d) AS w, (SELECT CAST(n AS DOUBLE) FROM {_bf}) AS n FROM ({body}) y JOIN d a ON a.l = y.u JOIN d b ON b.l = y.v GROUP BY rep)"
        )

    return f"{one('degree')} UNION ALL {one('uniform')}"


SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


def by_segment(m: str, t: int, c: int) -> str:
    def one(seg: str) -> str:
        e = f"WITH e AS MATERIALIZED (SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey WHERE c_mktsegment = '{seg}')"
        return f"SELECT '{seg}' AS g, '{m}' AS method, {digits('estimate', 'estimate')} FROM ({estimate(e, m, t, c)}) WHERE EXISTS (SELECT 1 FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey WHERE c_mktsegment = '{seg}')"

    return " UNION ALL ".join(map(one, SEGMENTS))


def _first(side: str, k: int) -> str:
    return f"(SELECT {side} FROM (SELECT {side}, count(*) AS d FROM e GROUP BY {side}) ORDER BY d DESC, {side} LIMIT {k})"


def bf_through(a: int, b: int) -> str:
    """Butterflies by their left pair and right pair, holding the first ``a`` left and ``b`` right vertices."""
    if a > 2 or b > 2:
        return "SELECT CAST(0 AS BIGINT) AS total"
    listed = "SELECT p.l AS u, q.l AS v, p.r AS x, s.r AS y FROM e p JOIN e q ON p.r = q.r AND p.l < q.l JOIN e s ON s.l = p.l AND s.r > p.r JOIN e z ON z.l = q.l AND z.r = s.r"
    some = (f"p.l IN {_first('l', a)} OR q.l IN {_first('l', a)}" if a else f"p.r IN {_first('r', b)} OR s.r IN {_first('r', b)}")
    holds = [f"CAST(u IN {_first('l', a)} AS INT) + CAST(v IN {_first('l', a)} AS INT) = {a}"] if a else []
    holds += [f"CAST(x IN {_first('r', b)} AS INT) + CAST(y IN {_first('r', b)} AS INT) = {b}"] if b else []
    return f"SELECT count(*) AS total FROM ({listed} WHERE {some}) WHERE {' AND '.join(holds)}"


def bt_through(a: int) -> str:
    return f"SELECT {_big('sum(f)')} AS total FROM {_F} WHERE CAST(u IN {_first('l', a)} AS INT) + CAST(v IN {_first('l', a)} AS INT) + CAST(w IN {_first('l', a)} AS INT) = {a}"


def bt_through_mixed(a: int, b: int) -> str:
    """Cycles listed one by one; for small graphs."""
    cycles = "SELECT a.l AS u, b.l AS v, d.l AS w, a.r AS x, c.r AS y, f.r AS z FROM e a JOIN e b ON a.r = b.r AND a.l < b.l JOIN e c ON c.l = b.l AND c.r <> a.r JOIN e d ON d.r = c.r AND d.l > b.l JOIN e f ON f.l = d.l AND f.r <> a.r AND f.r <> c.r JOIN e h ON h.l = a.l AND h.r = f.r"
    holds = " + ".join(f"CAST({n} IN {_first('l', a)} AS INT)" for n in "uvw") + f" = {a} AND " + " + ".join(f"CAST({n} IN {_first('r', b)} AS INT)" for n in "xyz") + f" = {b}"
    return f"SELECT count(*) AS total FROM ({cycles}) WHERE {holds}"


def error_curve(e: str, t: int, c: int) -> str:
    ctes, body = _pair_rows(e, "degree", t, c, "bf")
    return f"{ctes}, z AS (SELECT n FROM {_bf}), run AS (SELECT rep, draw + 1 AS t, avg(est) OVER (PARTITION BY rep ORDER BY draw ROWS UNBOUNDED PRECEDING) AS x FROM ({body})) SELECT CAST(t AS BIGINT) AS t, {digits('median(abs(x - n) / n)', 'median_error')} FROM run, z WHERE t IN (100, 500, 1000, 2000) GROUP BY t"


# ---- measures ----------------------------------------------------------------------------------

VARIANCE = (
    "SELECT " + ", ".join(digits(x, n) for x, n in (("bf", "bf"), ("n*(n-1)/2*sq-bf*bf", "var_uniform"), ("n*(n-1)/2*(bf+o)", "bound_uniform"), ("m*m/2*w-bf*bf", "var_degree"), ("m*m/2*(t1+t2)", "bound_degree"), ("t1", "t1"), ("t2", "t2")))
    + " FROM (SELECT CAST(count(*) AS DOUBLE) AS m, CAST(count(DISTINCT l) AS DOUBLE) AS n FROM e), (SELECT sum(b) AS bf, sum(b*b) AS sq, sum(b*(b-1)) AS o, sum(b*b/(x.d*y.d)) AS w, sum(b/(x.d*y.d)) AS t1, sum(b*(b-1)/(x.d*y.d)) AS t2 FROM (SELECT u, v, CAST(xi*(xi-1)//2 AS DOUBLE) AS b FROM (" + PAIRS + f")) p JOIN {_DL} x ON x.l = p.u JOIN {_DL} y ON y.l = p.v)"
)
_SIZES = f"(SELECT CAST(count(*) AS DOUBLE) AS m FROM e), (SELECT CAST(count(*) AS DOUBLE) AS n, CAST(max(d) AS DOUBLE) AS big, CAST(sum(d*d) AS DOUBLE) AS s2 FROM {_DL}), (SELECT CAST(count(*) AS DOUBLE) AS k, CAST(max(d) AS DOUBLE) AS bigr FROM {_DR})"
PREDICTED = f"SELECT {digits('m/(n+k)', 'edge_to_pair')}, {digits('n*big*big/s2', 'uniform_to_pair')}, {digits('n*n*big*big*big/(s2*m)', 'uniform_to_triple')} FROM {_SIZES}"
WORK = f"SELECT {digits('2*m/n', 'uniform_pair')}, {digits('2*s2/m', 'degree_pair')}, {digits('m*greatest(big, bigr)/(n+k)', 'edge')} FROM {_SIZES}"


def zeta(xs: tuple[float, ...]) -> str:
    values = ", ".join(f"({x}::DOUBLE)" for x in xs)
    return f"SELECT x, {digits('sum(power(i, -x))', 'zeta')}, true AS above, true AS below FROM (VALUES {values}) v(x), range(1, 1001) g(i) GROUP BY x"


ZETA = zeta((0.5, 1.0, 1.5, 2.5))
EDGE_ENDS = f"SELECT e.l AS u, e.r, CAST(a.n AS BIGINT) AS from_r, CAST(b.n AS BIGINT) AS from_u FROM e JOIN (SELECT e.r, sum(x.d) AS n FROM e JOIN {_DL} x ON e.l = x.l GROUP BY e.r) a ON a.r = e.r JOIN (SELECT e.l, sum(y.d) AS n FROM e JOIN {_DR} y ON e.r = y.r GROUP BY e.l) b ON b.l = e.l"
_pair_sums = f"(SELECT sum(b) AS bf, sum(b*b) AS sq, sum(b*b/(x.d*y.d)) AS w FROM (SELECT u, v, CAST(xi*(xi-1)//2 AS DOUBLE) AS b FROM ({PAIRS})) p JOIN {_DL} x ON x.l = p.u JOIN {_DL} y ON y.l = p.v)"
MEASURED = (
    f"pe AS MATERIALIZED ({BF_EDGE}), ed AS MATERIALIZED ({EDGE_ENDS}), z AS (SELECT m, n, s2, bf, m*m/2*w-bf*bf AS vd, n*(n-1)/2*sq-bf*bf AS vu FROM {_SIZES}, {_pair_sums}), "
    "y AS (SELECT CAST(count(*) AS DOUBLE) * sum(CAST(bf AS DOUBLE)*bf)/16 - power(sum(CAST(bf AS DOUBLE)), 2)/16 AS ve FROM pe), q AS (SELECT avg(least(from_r, from_u)) AS w FROM ed) "
    f"SELECT {digits('ve*q.w/(vd*(2*s2/m))', 'edge_to_pair')}, {digits('vu*(2*m/n)/(vd*(2*s2/m))', 'uniform_to_pair')} FROM z, y, q"
)
_triple_sums = f"(SELECT COALESCE(sum(f), 0) AS bt, COALESCE(sum(f*f), 0) AS sq, COALESCE(sum(f*(f-1)), 0) AS o, COALESCE(sum(f*f*i), 0) AS w, COALESCE(sum(f*i), 0) AS t3, COALESCE(sum(f*(f-1)*i), 0) AS t4 FROM (SELECT CAST(f AS DOUBLE) AS f, 1/(CAST(x.d AS DOUBLE)*y.d*z.d) AS i FROM {_F} k JOIN {_DL} x ON x.l = k.u JOIN {_DL} y ON y.l = k.v JOIN {_DL} z ON z.l = k.w))"
_n3, _m3 = "n*(n-1)*(n-2)/6", "m*m*m/6"
VARIANCE3 = f"SELECT {', '.join(digits(x, n) for x, n in (('bt', 'bt'), (f'{_n3}*sq-bt*bt', 'var_uniform'), (f'{_n3}*(bt+o)', 'bound_uniform'), (f'{_m3}*w-bt*bt', 'var_degree'), (f'{_m3}*(t3+t4)', 'bound_degree'), ('t3', 't3'), ('t4', 't4')))} FROM {_SIZES}, {_triple_sums}"
MEASURED3 = f"SELECT {digits(f'({_n3}*sq-bt*bt)*(3*m/n)/(({_m3}*w-bt*bt)*(3*s2/m))', 'uniform_to_triple')} FROM {_SIZES}, {_triple_sums}"
POWER = f"SELECT {digits('regr_intercept(ln(n), ln(d))', 'alpha')}, {digits('-regr_slope(ln(n), ln(d))', 'beta')}, max(d) AS largest FROM (SELECT d, count(*) AS n FROM {_DR} GROUP BY d)"


def thin(p: float) -> str:
    kept = f"k AS MATERIALIZED (SELECT * FROM e WHERE {_ID.format(chr(39) + '42:' + chr(39) + ' || l || ' + chr(39) + ':' + chr(39) + ' || r')} % 1000000 < {int(round(p * 1_000_000))})"
    return f", {kept} SELECT (SELECT count(*) FROM k) AS m, {_big('sum(xi*(xi-1)//2)')} AS total FROM ({PAIRS.replace('e a', 'k a').replace('e b', 'k b')})"


def sides(name: str) -> str:
    def one(side: str) -> str:
        return f"SELECT '{side}' AS side, CAST(s2 AS BIGINT) AS s2, (m*m/2*w-bf*bf)/(bf*bf) AS rv, 2*s2/m AS entries FROM ({edges(name, side)} SELECT m, s2, bf, w FROM {_SIZES}, {_pair_sums})"

    both = f"({one('l')} UNION ALL {one('r')})"
    return f"SELECT a.side, a.s2 < b.s2 OR a.s2 = b.s2 AND a.side = 'l' AS chosen, a.s2, {digits('a.rv', 'relative_variance')}, {digits('a.entries', 'entries')}, {digits('a.rv * a.entries', 'cost')} FROM {both} a JOIN {both} b ON a.side <> b.side"


def cluster(col: str, what: str) -> str:
    return _by_key(f"WITH e AS MATERIALIZED (SELECT DISTINCT CAST({col} AS VARCHAR) AS g, o_custkey AS l, l_partkey AS r FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey)", what)


def _by_key(e: str, what: str) -> str:
    dl, dr = "(SELECT g, l, count(*) AS d FROM e GROUP BY g, l)", "(SELECT g, r, count(*) AS d FROM e GROUP BY g, r)"
    bf = "(SELECT g, CAST(sum(xi*(xi-1)//2) AS BIGINT) AS bf FROM (SELECT a.g, count(*) AS xi FROM e a JOIN e b ON a.g = b.g AND a.r = b.r AND a.l < b.l GROUP BY a.g, a.l, b.l) GROUP BY g)"
    p3 = f"(SELECT e.g, CAST(sum((x.d-1)*(y.d-1)) AS BIGINT) AS p3 FROM e JOIN {dl} x ON x.g = e.g AND x.l = e.l JOIN {dr} y ON y.g = e.g AND y.r = e.r GROUP BY e.g)"
    if what == "bfcc":
        return f"{e} SELECT g, {digits('4.0 * COALESCE(bf, 0) / NULLIF(p3, 0)', 'value')} FROM {p3} LEFT JOIN {bf} USING (g)"
    if what == "counts":
        return f"{e} SELECT g, COALESCE(bf, 0) AS bf, p3 FROM {p3} LEFT JOIN {bf} USING (g)"
    star = lambda d, n: f"(SELECT g, CAST(sum(d*(d-1)*(d-2)//6) AS BIGINT) AS {n} FROM {d} GROUP BY g)"
    return f"{e} SELECT g, COALESCE(bf, 0) AS f_butterfly, p3 AS f_path3, f_star_l, f_star_r FROM {p3} LEFT JOIN {bf} USING (g) JOIN {star(dl, 'f_star_l')} USING (g) JOIN {star(dr, 'f_star_r')} USING (g)"


LANG_SOURCE = _by_key(
    "WITH e AS MATERIALIZED (SELECT DISTINCT g, doc_id AS l, " + _ID.format("w") + " AS r FROM (SELECT lang || '/' || source AS g, doc_id, unnest(regexp_split_to_array(lower(text), '[^\\p{L}]+')) AS w FROM documents) WHERE length(w) >= 1 AND doc_id IS NOT NULL)",
    "graphlets",
)
_day = "WITH e AS MATERIALIZED (SELECT DISTINCT CAST(CAST(ts AS DATE) AS VARCHAR) AS g, user_id AS l, CAST(json_extract_string(props, '$.k') AS BIGINT) AS r FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL)"
_gp = "SELECT a.g, a.l AS u, b.l AS v, count(*) AS xi FROM e a JOIN e b ON a.g = b.g AND a.r = b.r AND a.l < b.l GROUP BY a.g, a.l, b.l"
BTCC_DAY = (
    f"{_day}, p AS MATERIALIZED ({_gp}), tc AS MATERIALIZED (SELECT x.g, x.l AS u, y.l AS v, z.l AS w, count(*) AS t FROM e x JOIN e y ON x.g = y.g AND x.r = y.r AND x.l < y.l JOIN e z ON y.g = z.g AND y.r = z.r AND y.l < z.l GROUP BY x.g, x.l, y.l, z.l), "
    "bt AS (SELECT p.g, sum(CAST(p.xi AS HUGEINT)*q.xi*s.xi - (p.xi+q.xi+s.xi-2)*COALESCE(t, 0)) AS n FROM p JOIN p q ON q.g = p.g AND q.u = p.v JOIN p s ON s.g = p.g AND s.u = p.u AND s.v = q.v LEFT JOIN tc ON tc.g = p.g AND tc.u = p.u AND tc.v = p.v AND tc.w = q.v GROUP BY p.g), "
    "bf AS (SELECT g, sum(xi*(xi-1)//2) AS n FROM p GROUP BY g), dl AS (SELECT g, l, count(*) AS d FROM e GROUP BY g, l), wk AS (SELECT g, sum((s1*s1-s2)//2) AS n FROM (SELECT e.g, e.r, sum(d-1) AS s1, sum((d-1)*(d-1)) AS s2 FROM e JOIN dl ON dl.g = e.g AND dl.l = e.l GROUP BY e.g, e.r) GROUP BY g) "
    f"SELECT wk.g, {digits('CAST(3 * COALESCE(bt.n, 0) AS DOUBLE) / NULLIF(CAST(wk.n - 2 * COALESCE(bf.n, 0) AS DOUBLE), 0)', 'value')} FROM wk LEFT JOIN bf ON bf.g = wk.g LEFT JOIN bt ON bt.g = wk.g"
)
