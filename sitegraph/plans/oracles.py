"""DuckDB statements for the engine's queries, in plain formulations (self-joins, recursive unions) of their own."""

from __future__ import annotations

_CTE = {
    "rec": "SELECT event_id AS rec_id, user_id AS ue, CAST(json_extract_string(props, '$.k') AS INT) AS site, ts, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INT) AS snap, event_type AS proc, CAST(round(value * 100) AS BIGINT) AS vol, event_type = 'error' AS failed FROM events",
    "sites": "SELECT CAST(i AS INT) AS site, CAST(i % 10 AS INT) AS x, CAST(i // 10 AS INT) AS y, CAST((i % 10) // 2 + 5 * (i // 10 // 2) AS INT) AS ta, CAST((i % 10) // 2 AS INT) AS region FROM range(100) t(i)",
    "adj": "SELECT p.site AS a, q.site AS b, (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) AS d2 FROM sites p JOIN sites q ON p.site < q.site WHERE (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) <= 2",
    "near": "SELECT p.site AS origin, q.site AS target, (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) AS d2 FROM sites p JOIN sites q ON p.site <> q.site WHERE (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) <= 9",
    "load": "SELECT snap, site, CAST(sum(vol) AS BIGINT) AS vol, count(*) AS n, CAST(sum(CAST(failed AS INT)) AS BIGINT) AS n_failed, count(DISTINCT ue) AS n_ues FROM rec GROUP BY snap, site",
    "hot": "SELECT snap, site FROM load l WHERE vol * 100 > (SELECT sum(vol) FROM load m WHERE m.snap = l.snap)",
    "hote": "SELECT h.snap, a.a, a.b FROM adj a JOIN hot h ON h.site = a.a JOIN hot g ON g.site = a.b AND g.snap = h.snap",
    "nexts": "SELECT *, lead(site) OVER w AS dst, lead(ts) OVER w AS t2, lead(snap) OVER w AS s2, lead(vol) OVER w AS v2, lead(failed) OVER w AS f2 FROM rec WINDOW w AS (PARTITION BY ue ORDER BY ts, rec_id)",
    "hops": "SELECT ue, CAST(row_number() OVER (PARTITION BY ue ORDER BY ts, rec_id) AS INT) AS hop_no, site AS src, dst, ts AS t_leave, t2 AS t_arrive, s2 AS snap, v2 AS thrpt, f2 AS failed FROM nexts WHERE dst <> site",
    "arec": "SELECT rec_id, ue, s.ta AS site, ts, snap, vol, failed FROM rec JOIN sites s USING (site)",
    "anexts": "SELECT *, lead(site) OVER w AS dst, lead(snap) OVER w AS s2, lead(vol) OVER w AS v2, lead(failed) OVER w AS f2 FROM arec WINDOW w AS (PARTITION BY ue ORDER BY ts, rec_id)",
    "ahops": "SELECT ue, CAST(row_number() OVER (PARTITION BY ue ORDER BY ts, rec_id) AS INT) AS hop_no, site AS src, dst, s2 AS snap, v2 AS thrpt, f2 AS failed FROM anexts WHERE dst <> site",
    # runs of two and three areas, by self-join on the hop number
    "apaths": "SELECT ue, hop_no, src || '>' || dst AS seq, 2 AS len, snap AS first_snap, snap AS last_snap, failed, thrpt FROM ahops UNION ALL SELECT p.ue, p.hop_no, p.src || '>' || p.dst || '>' || q.dst, 3, p.snap, q.snap, q.failed, p.thrpt FROM ahops p JOIN ahops q ON q.ue = p.ue AND q.hop_no = p.hop_no + 1",
    "lim": "SELECT max(snap) AS last FROM rec",
}
_NEEDS = {"adj": ["sites"], "near": ["sites"], "load": ["rec"], "hot": ["load"], "hote": ["adj", "hot"], "nexts": ["rec"], "hops": ["nexts"], "arec": ["rec", "sites"], "anexts": ["arec"], "ahops": ["anexts"], "apaths": ["ahops"], "lim": ["rec"]}


def _with(names: str, more: str = "", recursive: bool = False, seen: bool = False) -> str:
    """The tables of ``names`` and what they need; ``seen``: sites are those that records name."""
    order: list[str] = ["rec"] if seen else []
    cte = _CTE | {"sites": _CTE["sites"].replace("range(100)", "(SELECT DISTINCT site FROM rec WHERE site IS NOT NULL)")} if seen else _CTE

    def visit(n: str) -> None:
        for m in _NEEDS.get(n, []):
            visit(m)
        if n not in order:
            order.append(n)

    for n in names.split():
        visit(n)
    return ("WITH RECURSIVE " if recursive else "WITH ") + ", ".join([f"{n} AS ({cte[n]})" for n in order] + ([more] if more else [])) + " "


_PERSISTENT = "p3 AS (SELECT e.snap AS win_start, e.a, e.b FROM hote e JOIN hote f ON f.a = e.a AND f.b = e.b AND f.snap = e.snap + 1 JOIN hote g ON g.a = e.a AND g.b = e.b AND g.snap = e.snap + 2)"
_CC = "reach(win, root, id) AS (SELECT win, id, id FROM verts UNION SELECT r.win, r.root, CASE WHEN e.a = r.id THEN e.b ELSE e.a END FROM reach r JOIN eds e ON e.win = r.win AND (e.a = r.id OR e.b = r.id)), comps AS (SELECT win, id, min(root) AS comp FROM reach GROUP BY win, id)"
_BIG = " SELECT CAST(win AS INT) AS win_start, id AS site, comp FROM comps c WHERE (SELECT count(*) FROM comps d WHERE d.win = c.win AND d.comp = c.comp) >= 2"
_COMPS = "verts AS (SELECT snap AS win, site AS id FROM hot), eds AS (SELECT snap AS win, a, b FROM hote), " + _CC


def _windowed(hot_rows: str, m: int) -> tuple[str, str]:
    """Vertices and edges present in at least m of the snapshots of a full window of 3."""
    w = "SELECT w.i AS win, {k} FROM range(0, (SELECT last - 1 FROM lim)) w(i) JOIN {t} t ON t.snap BETWEEN w.i AND w.i + 2 GROUP BY ALL HAVING count(DISTINCT t.snap) >= " + str(m)
    return w.format(k="t.site AS id", t="hot"), w.format(k="t.a, t.b", t="hote")


_V1, _E1 = _windowed("", 1)
_V3, _E3 = _windowed("", 3)
_POP = "SELECT seq, len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM {t} GROUP BY seq, len"
_GRADS = "w AS (SELECT snap, src, dst, thrpt::DOUBLE / ((epoch_us(t_arrive) - epoch_us(t_leave))::DOUBLE / 3.6e9) AS w FROM hops WHERE t_arrive > t_leave), {agg}, j AS (SELECT w2.snap, n.target AS site, w2.w, w2.m, n.d2, (d.x-s.x)*(t.x-s.x)+(d.y-s.y)*(t.y-s.y) AS dot FROM w2 JOIN near n ON n.origin = w2.src JOIN sites s ON s.site = w2.src JOIN sites d ON d.site = w2.dst JOIN sites t ON t.site = n.target) "
_EACH = "w2 AS (SELECT *, 1 AS m FROM w)"
_SUMMED = "w2 AS (SELECT snap, src, dst, sum(w) AS w, count(*) AS m FROM w GROUP BY ALL)"
_GRAD = "SELECT snap, site, round(sum(w * {dot} / d2), 2) + 0.0::DOUBLE AS gradient, CAST(sum(m) AS BIGINT) AS n_msgs FROM j GROUP BY snap, site"
_HALVES = "a AS (SELECT src, dst, count(*) AS n FROM hops WHERE snap < 15 GROUP BY ALL), b AS (SELECT src, dst, count(*) AS n FROM hops WHERE snap BETWEEN 15 AND 29 GROUP BY ALL)"
_FLOWS = "f AS (SELECT DISTINCT o_custkey AS ue, l_shipdate AS t FROM lineitem JOIN orders ON l_orderkey = o_orderkey), b AS (SELECT o_orderkey AS bearer_id, o_custkey AS ue, o_orderdate AS s, o_orderdate + INTERVAL 30 DAY AS e FROM orders) "
_FLOW_ID = "f.ue || '/' || strftime(f.t, '%Y%m%d') AS flow_id"
_SLIDING = "SELECT CAST(w.i AS INT) AS win, seq, count(DISTINCT ue) AS n_ues FROM range(0, (SELECT last - 1 FROM lim)) w(i) JOIN apaths p ON p.first_snap >= w.i AND p.last_snap <= w.i + 2 GROUP BY ALL"
_OREC = "rec AS (SELECT o_custkey AS ue, CAST(l_suppkey AS INT) AS site, l_shipdate AS ts, l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(l_quantity AS BIGINT) AS vol FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
_LINKS = r'''links AS (SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS src, CASE WHEN starts_with(h, 'http') THEN regexp_extract(h, '^https?://([^/?#]+)', 1) ELSE regexp_extract(h, '^(/[^/?#]+)', 1) END AS dst FROM (SELECT url, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM pages)), e AS (SELECT * FROM links WHERE src <> '' AND dst <> '')'''

_S: dict[str, str] = {
    "records_canonical": _with("rec") + "SELECT rec_id, ue, site, snap, proc, vol, failed FROM rec",
    "failed_records": _with("rec") + "SELECT rec_id, ue, site FROM rec WHERE failed",
    "scan_events": "SELECT event_id, value FROM events WHERE event_type LIKE '%ur%' AND value > 50",
    "site_geometry": _with("sites", seen=True) + "SELECT * FROM sites",
    "morton_keys": _with("sites", seen=True) + "SELECT site, (SELECT CAST(sum(((x >> b) & 1) * (1 << (2 * b)) + ((y >> b) & 1) * (1 << (2 * b + 1))) AS BIGINT) FROM range(8) t(b)) AS sfc FROM sites",
    "hilbert_keys": _with("sites", "h(site, b, x, y, d) AS (SELECT site, 3, x, y, 0 FROM sites UNION ALL SELECT site, b - 1, CASE WHEN (y >> b) & 1 = 1 THEN x % (1 << b) WHEN (x >> b) & 1 = 1 THEN (1 << b) - 1 - y % (1 << b) ELSE y % (1 << b) END, CASE WHEN (y >> b) & 1 = 1 THEN y % (1 << b) WHEN (x >> b) & 1 = 1 THEN (1 << b) - 1 - x % (1 << b) ELSE x % (1 << b) END, d + (1 << (2 * b)) * CASE WHEN (x >> b) & 1 = 0 THEN (y >> b) & 1 ELSE 3 - ((y >> b) & 1) END FROM h WHERE b >= 0)", True, True) + "SELECT site, CAST(d AS BIGINT) AS sfc FROM h WHERE b = -1",
    "adjacency": _with("adj", seen=True) + "SELECT a, b, d2 FROM adj",
    "site_load": _with("load") + "SELECT * FROM load",
    "volume_rollup": _with("rec sites") + "SELECT region, ta, site, CAST(sum(vol) AS BIGINT) AS vol FROM rec JOIN sites USING (site) GROUP BY ROLLUP (region, ta, site)",
    "volume_cube": _with("rec sites") + "SELECT region, proc, CAST(sum(vol) AS BIGINT) AS vol FROM rec JOIN sites USING (site) GROUP BY CUBE (region, proc)",
    "volume_sets": _with("rec sites") + "SELECT region, snap, proc, CAST(sum(vol) AS BIGINT) AS vol FROM rec JOIN sites USING (site) GROUP BY GROUPING SETS ((region, snap), (proc), ())",
    "volume_pivot": _with("rec") + "SELECT snap, " + ", ".join(f"CAST(sum(vol) FILTER (proc = '{p}') AS BIGINT) AS {p}" for p in ("click", "error", "purchase", "signup", "view")) + " FROM rec GROUP BY snap",
    "active_ues": _with("arec") + "SELECT snap, site AS ta, count(DISTINCT ue) AS n_ues FROM arec GROUP BY ALL",
    "load_percentiles": _with("rec") + "SELECT site, quantile_disc(vol, 0.5) AS p50, quantile_disc(vol, 0.95) AS p95 FROM rec GROUP BY site",
    "top_sites_per_snapshot": _with("load") + "SELECT snap, site, vol, CAST(1 + (SELECT count(*) FROM load m WHERE m.snap = l.snap AND (m.vol > l.vol OR m.vol = l.vol AND m.site < l.site)) AS INT) AS rank FROM load l WHERE (SELECT count(*) FROM load m WHERE m.snap = l.snap AND (m.vol > l.vol OR m.vol = l.vol AND m.site < l.site)) < 3",
    "load_rank": _with("load") + "SELECT snap, site, n, CAST(rank() OVER (PARTITION BY snap ORDER BY n DESC) AS INT) AS rnk, CAST(dense_rank() OVER (PARTITION BY snap ORDER BY n DESC) AS INT) AS dense FROM load",
    "site_load_moving": _with("load") + "SELECT l.snap, l.site, CAST(sum(m.vol) AS BIGINT) AS vol FROM load l JOIN load m ON m.site = l.site AND m.snap BETWEEN l.snap - 2 AND l.snap GROUP BY l.snap, l.site",
    "busy_hours": _with("rec") + "SELECT CAST(hour(ts) AS INT) AS hour, count(*) AS n FROM rec GROUP BY 1 ORDER BY n DESC, hour LIMIT 10",
    "alarms": _with("load") + "SELECT snap, l.site, vol FROM load l JOIN (SELECT site, count(*)::HUGEINT AS k, sum(vol)::HUGEINT AS s, sum(vol::HUGEINT * vol) AS q FROM load GROUP BY site) g ON g.site = l.site WHERE k * vol > s AND (k * vol - s) * (k * vol - s) > 4 * (k * q - s * s)",
    "last_seen": _with("rec sites") + "SELECT ue, s.site, s.ta FROM (SELECT ue, site, row_number() OVER (PARTITION BY ue ORDER BY ts DESC, rec_id DESC) AS rn FROM rec) r JOIN sites s ON s.site = r.site WHERE rn = 1",
    "sessions": _with("rec", "g AS (SELECT ue, ts, rec_id, CASE WHEN ts - lag(ts) OVER w > INTERVAL 12 HOUR THEN 1 ELSE 0 END AS new FROM rec WINDOW w AS (PARTITION BY ue ORDER BY ts, rec_id)), s AS (SELECT ue, ts, sum(new) OVER (PARTITION BY ue ORDER BY ts, rec_id) AS no FROM g)") + "SELECT ue, epoch_us(min(ts)) AS start_us, epoch_us(max(ts)) AS end_us, count(*) AS n FROM s GROUP BY ue, no",
    "rank_failures": _with("rec", "t AS (SELECT count(*) AS tn, sum(CAST(failed AS INT))::BIGINT AS tf FROM rec)") + "SELECT site, count(*) AS n, sum(CAST(failed AS INT))::BIGINT AS n_failed, round(round(sum(CAST(failed AS INT))::DOUBLE * any_value(tn) / (count(*) * any_value(tf)), 6), 4) AS lift FROM rec, t GROUP BY site HAVING count(*) >= 5",
    "attach_flows_interval": "WITH " + _FLOWS + "SELECT " + _FLOW_ID + ", arg_min(b.bearer_id, {'s': b.s, 'k': b.bearer_id}) AS bearer_id FROM f LEFT JOIN b ON b.ue = f.ue AND f.t >= b.s AND f.t < b.e GROUP BY f.ue, f.t",
    "attach_flows_asof": "WITH " + _FLOWS + ", r AS (SELECT f.ue, f.t, b.bearer_id, b.e, row_number() OVER (PARTITION BY f.ue, f.t ORDER BY b.s DESC, b.bearer_id DESC) AS rn FROM f LEFT JOIN b ON b.ue = f.ue AND b.s <= f.t) SELECT " + _FLOW_ID + ", CASE WHEN f.t < f.e THEN f.bearer_id END AS bearer_id FROM r f WHERE rn = 1",
    "bearer_star": "SELECT s_nationkey AS area, c_mktsegment AS segment, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS vol, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON s_suppkey = l_suppkey JOIN customer ON c_custkey = o_custkey GROUP BY ALL",
    "order_handoffs": "WITH " + _OREC + ", n AS (SELECT ue, site, lead(site) OVER (PARTITION BY ue ORDER BY ts, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS dst FROM rec) SELECT site AS src, dst, count(*) AS n, count(DISTINCT ue) AS n_ues FROM n WHERE dst <> site GROUP BY ALL HAVING count(DISTINCT ue) > 1",
    "roaming_share": "SELECT count(*) AS n, CAST(sum(CAST(s_nationkey <> c_nationkey AS INT)) AS BIGINT) AS n_roaming FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON s_suppkey = l_suppkey JOIN customer ON c_custkey = o_custkey",
    "ues_failing_semi": _with("rec") + "SELECT DISTINCT ue FROM rec r WHERE EXISTS (SELECT 1 FROM rec f WHERE f.ue = r.ue AND f.failed AND f.vol > 9000)",
    "ues_static_anti": _with("rec") + "SELECT ue FROM rec GROUP BY ue HAVING count(DISTINCT site) = 1",
    "graph_union_counts": _with("hops", _HALVES) + "SELECT src, dst, CAST(sum(n) AS BIGINT) AS n FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY ALL",
    "graph_intersect": _with("hops", _HALVES) + "SELECT a.src, a.dst, a.n + b.n AS n FROM a JOIN b USING (src, dst)",
    "graph_subtract": _with("hops", _HALVES) + "SELECT a.src, a.dst, a.n - coalesce(b.n, 0) AS n FROM a LEFT JOIN b USING (src, dst) WHERE a.n > coalesce(b.n, 0)",
    "hot_edges_intersect": _with("hote") + "SELECT a, b FROM hote WHERE snap = 3 INTERSECT SELECT a, b FROM hote WHERE snap = 4",
    "hot_sites_except": _with("hot") + "SELECT site FROM hot WHERE snap = 3 EXCEPT ALL SELECT site FROM hot WHERE snap = 4",
    "degrees": _with("hops") + "SELECT id, count(*) AS degree FROM (SELECT src AS id FROM (SELECT DISTINCT src, dst FROM hops) UNION ALL SELECT dst FROM (SELECT DISTINCT src, dst FROM hops)) GROUP BY id",
    "triplet_messages": _with("hops", "e AS (SELECT src, dst, count(*) AS n FROM hops GROUP BY ALL), v AS (SELECT src AS id, sum(n) AS n FROM e GROUP BY src)") + "SELECT e.dst AS id, CAST(sum(e.n * s.n) AS BIGINT) AS m FROM e JOIN v s ON s.id = e.src JOIN v d ON d.id = e.dst GROUP BY e.dst",
    "hot_sites": _with("hot") + "SELECT snap, site FROM hot",
    "hotspot_edges": _with("hote") + "SELECT snap, a, b FROM hote",
    "persistent_components_k3": _with("hote lim", f"verts AS ({_V3}), eds AS ({_E3}), " + _CC, True) + _BIG,
    "hotspot_union": _with("hote lim", f"verts AS ({_V1}), eds AS ({_E1}), " + _CC, True) + _BIG,
    "persistent_2of3": _with("hote lim", "x AS (" + _windowed("", 2)[1] + ")") + "SELECT CAST(win AS INT) AS win_start, a, b FROM x",
    "hotspot_failrate": _with("load") + "SELECT snap, site FROM load l WHERE n_failed * (SELECT sum(n) FROM load m WHERE m.snap = l.snap) > n * (SELECT sum(n_failed) FROM load m WHERE m.snap = l.snap)",
    "hotspot_signals": _with("load") + "SELECT snap, site FROM load l WHERE n * 100 > (SELECT sum(n) FROM load m WHERE m.snap = l.snap)",
    "hotspot_tracking": _with("hote", _COMPS, True) + "SELECT c.win AS snap, c.comp, d.comp AS next_comp, count(*) AS overlap FROM comps c JOIN comps d ON d.win = c.win + 1 AND d.id = c.id GROUP BY ALL",
    "hotspot_fates": _with("hote lim", _COMPS + ", tr AS (SELECT DISTINCT c.win, c.comp, d.comp AS nxt FROM comps c JOIN comps d ON d.win = c.win + 1 AND d.id = c.id), cs AS (SELECT DISTINCT win, comp FROM comps), ft AS (SELECT CASE WHEN (SELECT count(*) FROM tr WHERE tr.win = cs.win AND tr.comp = cs.comp) = 0 THEN 'died' WHEN (SELECT count(*) FROM tr WHERE tr.win = cs.win AND tr.comp = cs.comp) > 1 THEN 'split' WHEN (SELECT max((SELECT count(*) FROM tr u WHERE u.win = t.win AND u.nxt = t.nxt)) FROM tr t WHERE t.win = cs.win AND t.comp = cs.comp) > 1 THEN 'merged' ELSE 'kept' END AS fate FROM cs WHERE win < (SELECT max(win) FROM cs) UNION ALL SELECT 'born' FROM cs WHERE NOT EXISTS (SELECT 1 FROM tr WHERE tr.win = cs.win - 1 AND tr.nxt = cs.comp))", True) + "SELECT fate, count(*) AS n FROM ft GROUP BY fate",
    "handoffs": _with("hops") + "SELECT ue, hop_no, src, dst, snap, failed FROM hops",
    "handoff_matrix": _with("hops") + "SELECT src, dst, count(*) AS n, count(DISTINCT ue) AS n_ues, CAST(sum(CAST(failed AS INT)) AS BIGINT) AS n_failed FROM hops GROUP BY ALL",
    "handoff_failures": _with("hops sites", "k AS (SELECT s.region, CASE WHEN s.ta = d.ta THEN 'area' WHEN s.region = d.region THEN 'region' ELSE 'network' END AS kind, failed FROM hops JOIN sites s ON s.site = src JOIN sites d ON d.site = dst)") + "SELECT region, kind, count(*) AS n, CAST(sum(CAST(failed AS INT)) AS BIGINT) AS n_failed FROM k GROUP BY CUBE (region, kind)",
    "paths_split_naive_w10": _with("apaths") + _POP.format(t="(SELECT * FROM apaths WHERE first_snap // 10 = last_snap // 10)"),
    "missed_sequences": _with("apaths") + "SELECT CAST(count(*) FILTER (first_snap // 10 <> last_snap // 10) AS BIGINT) AS missed, CAST(0 AS BIGINT) AS spurious, count(*) FILTER (first_snap // 10 = last_snap // 10) AS matched FROM apaths",
    "paths_prefix": _with("apaths", "f AS (SELECT CAST(snap // 10 AS INT) AS win, ue, min(hop_no) AS hop_no FROM ahops GROUP BY ALL)") + "SELECT f.win, f.ue, seq FROM f JOIN apaths p ON p.ue = f.ue AND p.hop_no = f.hop_no WHERE last_snap // 10 = f.win",
    "paths_maximal": _with("ahops") + "SELECT CAST(snap // 10 AS INT) AS win, ue, arg_min(src, hop_no) || '>' || string_agg(dst, '>' ORDER BY hop_no) AS seq FROM ahops GROUP BY 1, 2",
    "popular_sequences": _with("apaths") + "SELECT seq, len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM apaths GROUP BY ALL ORDER BY n_ues DESC, n_obs DESC, seq LIMIT 20",
    "popular_sequences_site2": _with("hops") + "SELECT src || '>' || dst AS seq, 2 AS len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM hops GROUP BY src, dst ORDER BY n_ues DESC, n_obs DESC, seq LIMIT 20",
    "failing_sequences": _with("apaths", "g AS (SELECT seq, len, count(*) AS n_obs, sum(CAST(failed AS INT)) AS n_failed FROM apaths GROUP BY ALL), t AS (SELECT len, count(*) AS tn, sum(CAST(failed AS INT)) AS tf FROM apaths GROUP BY len)") + "SELECT seq, n_obs, CAST(n_failed AS BIGINT) AS n_failed FROM g JOIN t USING (len) WHERE n_obs >= 5 AND n_failed * tn * 2 > tf * n_obs * 3",
    "ping_pong": _with("hops") + "SELECT p.src AS a, p.dst AS b, count(*) AS n FROM hops p JOIN hops q ON q.ue = p.ue AND q.hop_no = p.hop_no + 1 WHERE q.dst = p.src GROUP BY ALL",
    "ping_pong_within_day": _with("hops") + "SELECT p.src AS a, p.dst AS b, count(*) AS n FROM hops p JOIN hops q ON q.ue = p.ue AND q.hop_no = p.hop_no + 1 WHERE q.dst = p.src AND q.t_arrive - p.t_leave <= INTERVAL 1 DAY GROUP BY ALL",
    "unexpected_hops": _with("hops adj") + "SELECT src, dst, count(DISTINCT ue) AS n_ues, count(*) AS n FROM hops WHERE NOT EXISTS (SELECT 1 FROM adj WHERE a = least(src, dst) AND b = greatest(src, dst)) GROUP BY src, dst ORDER BY n_ues DESC, n DESC, src, dst LIMIT 20",
    "ue_path": _with("hops") + "SELECT ue, hop_no, src, dst FROM hops WHERE ue = 7 AND t_arrive < TIMESTAMP '2024-01-11'",
    "role_sequences": "WITH r AS (SELECT conv_id AS ue, turn, CASE role WHEN 'system' THEN 0 WHEN 'user' THEN 1 WHEN 'assistant' THEN 2 END AS site FROM conversations), n AS (SELECT *, lead(site) OVER (PARTITION BY ue ORDER BY turn) AS dst FROM r), h AS (SELECT ue, site AS src, dst, row_number() OVER (PARTITION BY ue ORDER BY turn) AS hop_no FROM n WHERE dst <> site), p AS (SELECT ue, src || '>' || dst AS seq, 2 AS len FROM h UNION ALL SELECT h.ue, h.src || '>' || h.dst || '>' || g.dst, 3 FROM h JOIN h g ON g.ue = h.ue AND g.hop_no = h.hop_no + 1) SELECT seq, len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM p GROUP BY ALL",
    "radius_scatter": "WITH s AS (SELECT CAST(vec_id AS INT) AS site, CAST(round(embedding[1]::DOUBLE * 1000) AS INT) AS x, CAST(round(embedding[2]::DOUBLE * 1000) AS INT) AS y FROM embeddings) SELECT p.site AS origin, q.site AS target, (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) AS d2 FROM s p JOIN s q ON p.site <> q.site WHERE (p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y) <= 2500",
    "gradients_preagg": _with("hops near", _GRADS.format(agg=_SUMMED)) + _GRAD.format(dot="dot"),
    "gradients_towards": _with("hops near", _GRADS.format(agg=_SUMMED)) + _GRAD.format(dot="greatest(dot, 0)"),
    "gradients_normalised": _with("hops near", _GRADS.format(agg=_SUMMED)) + "SELECT snap, site, round(sum(w * dot / d2) / sum(w / sqrt(d2::DOUBLE)), 4) + 0.0::DOUBLE AS gradient, CAST(sum(m) AS BIGINT) AS n_msgs FROM j GROUP BY snap, site",
    "top_gradients": _with("hops near", _GRADS.format(agg=_SUMMED) + ", g AS (" + _GRAD.format(dot="dot") + "), r AS (SELECT snap, site, row_number() OVER (PARTITION BY snap ORDER BY gradient DESC, site) AS rank FROM g)") + "SELECT snap, site, CAST(rank AS INT) AS rank FROM r WHERE rank <= 5",
    "flash_crowds": _with("load") + "SELECT l.snap, l.site, l.n_ues, coalesce(p.n_ues, 0) AS before FROM load l LEFT JOIN load p ON p.site = l.site AND p.snap = l.snap - 1 WHERE l.n_ues >= 2 * coalesce(p.n_ues, 0) AND l.n_ues >= 4",
    "area_handoffs_ta": _with("hops sites") + "SELECT s.ta AS cc_src, d.ta AS cc_dst, count(*) AS n FROM hops JOIN sites s ON s.site = src JOIN sites d ON d.site = dst GROUP BY ALL",
    "area_handoffs_region": _with("hops sites") + "SELECT s.region AS cc_src, d.region AS cc_dst, count(*) AS n FROM hops JOIN sites s ON s.site = src JOIN sites d ON d.site = dst GROUP BY ALL",
    "spatial_rollup": _with("rec sites") + "SELECT ta AS cc, CAST(sum(vol) AS BIGINT) AS vol, count(DISTINCT site) AS n_sites FROM rec JOIN sites USING (site) GROUP BY ta",
    "ops_per_slide": "SELECT CAST(k AS INT) AS k, CAST(k - 1 AS INT) AS pairwise, CAST(2 AS INT) AS differential FROM range(2, 11) t(k)",
    "page_degrees": "WITH " + _LINKS + " SELECT src, count(*) AS n_links, count(DISTINCT dst) AS n_targets FROM e GROUP BY src",
    "page_components": "WITH RECURSIVE " + _LINKS + ", u AS (SELECT DISTINCT src AS a, dst AS b FROM e UNION SELECT dst, src FROM e), reach(root, id) AS (SELECT a, a FROM u UNION SELECT r.root, u.b FROM reach r JOIN u ON u.a = r.id), c AS (SELECT id, min(root) AS first_host FROM reach GROUP BY id) SELECT first_host, count(*) AS n FROM c GROUP BY first_host",
    "path_strings": "WITH p AS (SELECT page_id, string_split(regexp_replace(url, '^https?://[^/]+/', ''), '/') AS s FROM pages) SELECT page_id, array_to_string(s[1:2], '>') AS path, CAST(len(s) AS INT) AS depth FROM p",
    "props_map": "SELECT event_id, 'k=' || json_extract_string(props, '$.k') AS props FROM events",
    "sql_hotspots": _with("hot sites") + "SELECT region, count(*) AS n_hot FROM hot JOIN sites USING (site) GROUP BY region",
    "udtf_disc_cells": _with("sites", seen=True) + "SELECT site, CAST(cx AS INT) AS cx, CAST(cy AS INT) AS cy FROM sites, range(-1, 5) a(cx), range(-1, 15) b(cy) WHERE cx BETWEEN floor((x - 2) / 3.0) AND floor((x + 2) / 3.0) AND cy BETWEEN floor((y - 2) / 3.0) AND floor((y + 2) / 3.0)",
    "udaf_gradient": _with("load") + "SELECT site, round(sum(vol::DOUBLE * n) / sum(n), 3) AS vol_by_n FROM load GROUP BY site",
    "sink_roundtrip": _with("load") + "SELECT fmt, count(*) AS n, CAST(sum(vol) AS BIGINT) AS vol FROM load, (VALUES ('parquet'), ('orc'), ('json'), ('csv')) f(fmt) GROUP BY fmt",
    "stream_site_load": _with("load lim") + "SELECT snap, site, vol, n FROM load WHERE snap <= (SELECT last - 2 FROM lim)",
    "stream_sliding_load": _with("rec lim") + "SELECT CAST(w.i AS INT) AS win, site, CAST(sum(vol) AS BIGINT) AS vol, count(*) AS n FROM range(0, (SELECT last - 3 FROM lim)) w(i) JOIN rec ON snap BETWEEN w.i AND w.i + 2 GROUP BY ALL",
    "stream_sessions": _with("rec lim", "g AS (SELECT ue, ts, rec_id, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 12 HOUR THEN 1 ELSE 0 END AS new FROM rec WINDOW w AS (PARTITION BY ue ORDER BY ts, rec_id)), s AS (SELECT ue, ts, sum(new) OVER (PARTITION BY ue ORDER BY ts, rec_id) AS no FROM g), t AS (SELECT ue, min(ts) AS a, max(ts) + INTERVAL 12 HOUR AS z, count(*) AS n FROM s GROUP BY ue, no)") + "SELECT ue, epoch_us(a) AS start_us, n FROM t WHERE date_diff('day', DATE '2024-01-01', CAST(z AS DATE)) <= (SELECT last - 2 FROM lim)",
    "stream_dedupe": _with("rec") + "SELECT snap, count(*) AS n, CAST(sum(vol) AS BIGINT) AS vol FROM rec GROUP BY snap",
}
for _w in ("grouped", "star", "propagate", "joins"):
    _S[f"hotspot_components_{_w}"] = _with("hote", _COMPS, True) + "SELECT win AS snap, id AS site, comp FROM comps"
for _w in ("persistent_pairwise_k3", "persistent_differential_k3", "persistent_ringbuffer_k3", "persistent_frame_k3", "stream_persistent_edges"):
    _S[_w] = _with("hote", _PERSISTENT) + "SELECT win_start, a, b FROM p3"
for _w in ("paths_singlepass", "paths_iterative", "paths_incremental"):
    _S[_w] = _with("apaths") + _POP.format(t="apaths")
for _w in ("lists", "edges", "ringbuffer"):
    _S[f"sliding_sequences_{_w}"] = _with("apaths lim") + _SLIDING
for _w in ("direct", "naive", "hops"):
    _S[f"radius_{_w}"] = _with("near", seen=_w in ("direct", "naive")) + "SELECT origin, target, d2 FROM near"
    _S[f"gradients_{_w}"] = _with("hops near", _GRADS.format(agg=_EACH)) + _GRAD.format(dot="dot")


# ---- snapshot graphs with users and sites ----

_AGG = "CAST(sum(vol) AS BIGINT) AS vol, count(*) AS n, CAST(sum(CAST(failed AS INT)) AS BIGINT) AS n_failed"
_SUM = "CAST(sum(vol) AS BIGINT) AS vol, CAST(sum(n) AS BIGINT) AS n, CAST(sum(n_failed) AS BIGINT) AS n_failed"
_CTE["sv"] = f"SELECT snap, CAST(site AS BIGINT) AS id, {_AGG} FROM rec GROUP BY snap, site UNION ALL SELECT snap, CAST(-1 - ue AS BIGINT), {_AGG} FROM rec GROUP BY snap, ue"
_CTE["se"] = f"SELECT snap, CAST(-1 - ue AS BIGINT) AS src, CAST(site AS BIGINT) AS dst, {_AGG} FROM rec GROUP BY snap, ue, site UNION ALL SELECT snap, CAST(src AS BIGINT), CAST(dst AS BIGINT), CAST(sum(thrpt) AS BIGINT), count(*), CAST(sum(CAST(failed AS INT)) AS BIGINT) FROM hops GROUP BY snap, src, dst"
_CTE["wins"] = "SELECT CAST(i AS INT) AS win FROM range(0, (SELECT last - 1 FROM lim)) t(i)"
_NEEDS |= {"sv": ["rec"], "se": ["rec", "hops"], "wins": ["lim"]}
_CTE["hourly"] = "SELECT snap, CAST(hour(ts) AS INT) AS hour, site, CAST(sum(vol) AS BIGINT) AS vol, count(*) AS n FROM rec GROUP BY ALL"
_NEEDS["hourly"] = ["rec"]
_SLIDE = "SELECT win, {keys}, count(*) AS cnt, {agg} FROM wins JOIN {t} ON snap BETWEEN win AND win + 2 AND {site} GROUP BY win, {keys}"
_S |= {
    "graph_union_max": _with("hops", _HALVES) + "SELECT src, dst, max(n) AS n FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY ALL",
    "graph_subtract_presence": _with("hops", _HALVES) + "SELECT * FROM a ANTI JOIN b USING (src, dst)",
    "series_vertices": _with("sv") + "SELECT * FROM sv",
    "series_edges": _with("se") + "SELECT * FROM se",
    "series_triplets": _with("sv se") + "SELECT src, dst, e.n, a.vol AS src_vol, b.vol AS dst_vol FROM se e JOIN sv a ON a.snap = 4 AND a.id = src JOIN sv b ON b.snap = 4 AND b.id = dst WHERE e.snap = 4",
    "series_subgraph": _with("sv se") + "SELECT e.snap, src, dst, e.n FROM se e JOIN sv a ON a.snap = e.snap AND a.id = src AND a.vol > 8000 JOIN sv b ON b.snap = e.snap AND b.id = dst AND b.vol > 8000 WHERE e.n_failed = 0",
    "series_properties": _with("sv se sites") + "SELECT e.src, e.dst, e.n, e.n_failed > 0 AS bad, CASE WHEN (s.x-d.x)*(s.x-d.x)+(s.y-d.y)*(s.y-d.y) <= 2 THEN (s.x-d.x)*(s.x-d.x)+(s.y-d.y)*(s.y-d.y) END AS d2, a.vol // a.n AS src_mean, s.ta AS src_ta, d.ta AS dst_ta FROM se e JOIN sv a ON a.snap = 5 AND a.id = src JOIN sv b ON b.snap = 5 AND b.id = dst JOIN sites s ON s.site = src JOIN sites d ON d.site = dst WHERE e.snap = 5 AND src >= 0",
    "series_reduce": _with("sv") + "SELECT id, max(vol) AS vol, CAST(sum(n) AS BIGINT) AS n, CAST(sum(n_failed) AS BIGINT) AS n_failed FROM sv GROUP BY id",
    "series_reduce_edges": _with("se") + f"SELECT src, dst, {_SUM} FROM se GROUP BY src, dst",
    "series_windows": _with("sv se lim", "w AS (SELECT CAST(i * 2 AS INT) AS win FROM range(0, 1000) t(i) WHERE i * 2 <= (SELECT last - 3 FROM lim))") + "SELECT win, (SELECT count(*) FROM sv WHERE id >= 0 AND snap BETWEEN win AND win + 3) AS n_vertices, (SELECT count(*) FROM se WHERE src >= 0 AND snap BETWEEN win AND win + 3) AS n_edges FROM w",
    "series_tumbling": _with("se lim") + f"SELECT CAST(snap // 5 * 5 AS INT) AS win, src, dst, count(DISTINCT snap) AS cnt, {_SUM} FROM se WHERE src >= 0 AND snap // 5 * 5 + 4 <= (SELECT last FROM lim) GROUP BY 1, 2, 3",
    "series_sliding_any": _with("se wins") + _SLIDE.format(keys="src, dst", agg=_SUM, t="se", site="src >= 0"),
    "series_sliding_max": _with("sv wins") + _SLIDE.format(keys="id", agg="max(vol) AS vol, CAST(sum(n) AS BIGINT) AS n, CAST(sum(n_failed) AS BIGINT) AS n_failed", t="sv", site="id >= 0"),
    "series_evicted": _with("sv") + "SELECT snap, count(*) AS n_vertices, CAST(sum(vol) AS BIGINT) AS vol FROM sv WHERE snap >= 25 GROUP BY snap",
    "hot_sites_fixed": _with("load") + "SELECT snap, site FROM load WHERE vol > 20000",
    "hot_sites_profile": _with("hourly") + "SELECT snap, hour, site FROM hourly h WHERE vol > (SELECT avg(vol) FROM hourly g WHERE g.site = h.site AND g.hour = h.hour)",
    "alarms_by_hour": _with("hourly") + "SELECT snap, h.hour, h.site, vol FROM hourly h JOIN (SELECT site, hour, count(*)::HUGEINT AS k, sum(vol)::HUGEINT AS s, sum(vol::HUGEINT * vol) AS q FROM hourly GROUP BY ALL) g ON g.site = h.site AND g.hour = h.hour WHERE k * vol > s AND (k * vol - s) * (k * vol - s) > k * q - s * s",
    "element_stats": _with("rec") + "SELECT epoch_us(time_bucket(INTERVAL 6 HOUR, ts)) AS start_us, site, count(*) AS n, count(DISTINCT ue) AS n_ues, CAST(sum(CAST(failed AS INT)) AS BIGINT) AS n_failed, CAST(sum(vol) AS BIGINT) AS vol FROM rec GROUP BY 1, 2",
    "rank_failures_site_proc": "WITH r AS (SELECT l_suppkey AS site, o_orderpriority AS proc, CAST(l_returnflag = 'R' AS INT) AS f FROM lineitem JOIN orders ON l_orderkey = o_orderkey), t AS (SELECT count(*) AS tn, sum(f)::BIGINT AS tf FROM r) SELECT site, proc, count(*) AS n, sum(f)::BIGINT AS n_failed, round(round(sum(f)::DOUBLE * any_value(tn) / (count(*) * any_value(tf)), 6), 4) AS lift FROM r, t GROUP BY site, proc HAVING count(*) >= 5",
    "merge_records": "SELECT md5(text) AS key, min(doc_id) AS first_id, max(doc_id) AS last_id, CAST(sum(n_chars) AS BIGINT) AS n_chars, arg_min(source, doc_id) FILTER (source IS NOT NULL) AS reason, count(*) AS n_parts FROM documents GROUP BY md5(text)",
    "merge_bearers": "SELECT l_orderkey AS bearer_id, CAST(date_diff('day', DATE '1990-01-01', CAST(min(l_shipdate) AS DATE)) AS INT) AS start, CAST(date_diff('day', DATE '1990-01-01', CAST(max(l_shipdate + to_days(l_linenumber)) AS DATE)) AS INT) AS \"end\", CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS vol, (SELECT 'line-' || m.l_linenumber FROM lineitem m WHERE m.l_orderkey = l.l_orderkey AND m.l_returnflag = 'R' ORDER BY m.l_shipdate, 'line-' || m.l_linenumber LIMIT 1) AS reason, count(*) AS n_parts FROM lineitem l GROUP BY l_orderkey",
    "sequence_metric": _with("ahops", "o AS (SELECT src || '>' || dst AS seq, 2 AS len, thrpt AS total FROM ahops UNION ALL SELECT p.src || '>' || p.dst || '>' || q.dst, 3, p.thrpt + q.thrpt FROM ahops p JOIN ahops q ON q.ue = p.ue AND q.hop_no = p.hop_no + 1)") + "SELECT seq, len, count(*) AS n, CAST(sum(total) AS BIGINT) AS total, round(avg(total::DOUBLE / (len - 1)), 4) AS mean FROM o GROUP BY seq, len",
    "popular_sequences_by_window": _with("apaths", "c AS (SELECT CAST(first_snap // 10 AS INT) AS win, seq, len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM apaths WHERE first_snap // 10 = last_snap // 10 GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY win ORDER BY n_ues DESC, n_obs DESC, seq) AS rank FROM c)") + "SELECT win, seq, len, n_obs, n_ues, CAST(rank AS INT) AS rank FROM r WHERE rank <= 5",
    "messages_per_round": _with("ahops") + "SELECT CAST(r AS INT) AS round, (SELECT CAST(coalesce(sum(greatest(k - r + 1, 0)), 0) AS BIGINT) FROM (SELECT count(*) AS k FROM ahops GROUP BY ue)) AS messages FROM range(1, 5) t(r)",
    "stream_restarted_load": _with("load lim") + "SELECT snap, site, vol, n FROM load WHERE snap <= (SELECT last - 2 FROM lim)",
    "stream_late_load": _with("load lim") + "SELECT snap, site, vol, n FROM load WHERE snap <= (SELECT last - 6 FROM lim)",
    "stream_area_load": _with("arec lim") + "SELECT snap, site AS ta, CAST(sum(vol) AS BIGINT) AS vol, count(*) AS n FROM arec WHERE snap <= (SELECT last - 2 FROM lim) GROUP BY ALL",
    "stream_preceding": _with("rec") + "SELECT f.rec_id, o.rec_id AS before FROM rec f JOIN rec o ON o.ue = f.ue AND o.ts < f.ts AND o.ts >= f.ts - INTERVAL 6 HOUR WHERE f.failed AND NOT o.failed",
    "stream_components": _with("hote", _COMPS, True) + "SELECT win AS snap, id AS site, comp FROM comps",
    "stream_paths": _with("apaths lim") + _POP.format(t="(SELECT * FROM apaths WHERE last_snap <= (SELECT last - 2 FROM lim))"),
    "stream_paths_late": _with("apaths lim") + _POP.format(t="(SELECT * FROM apaths WHERE last_snap <= (SELECT last - 6 FROM lim))"),
    "distributed_load": _with("hops") + "SELECT src, count(*) AS n, CAST(sum(thrpt) AS BIGINT) AS vol FROM hops GROUP BY src",
}
for _w in ("differential", "frame", "ringbuffer", "pairwise"):
    _S[f"series_sliding_{_w}"] = _with("sv wins") + _SLIDE.format(keys="id", agg=_SUM, t="sv", site="id >= 0") + " HAVING count(*) = 3"

# ---- placement: parts of sites by strategy, in plain arithmetic ----

_HILBERT = "h(site, b, x, y, d) AS (SELECT site, 3, x, y, 0 FROM sites UNION ALL SELECT site, b - 1, CASE WHEN (y >> b) & 1 = 1 THEN x % (1 << b) WHEN (x >> b) & 1 = 1 THEN (1 << b) - 1 - y % (1 << b) ELSE y % (1 << b) END, CASE WHEN (y >> b) & 1 = 1 THEN y % (1 << b) WHEN (x >> b) & 1 = 1 THEN (1 << b) - 1 - x % (1 << b) ELSE x % (1 << b) END, d + (1 << (2 * b)) * CASE WHEN (x >> b) & 1 = 0 THEN (y >> b) & 1 ELSE 3 - ((y >> b) & 1) END FROM h WHERE b >= 0)"
_HASH = "CAST((({c})::HUGEINT * 2654435761) % 4294967296 % {n} AS INT)"
_PARTS = (
    _HILBERT.replace("SELECT site, 3,", "SELECT site, 7,")
    + ", keyed AS (SELECT s.*, CAST(h.d AS BIGINT) AS hk, (SELECT CAST(sum(((x >> b) & 1) * (1 << (2 * b)) + ((y >> b) & 1) * (1 << (2 * b + 1))) AS BIGINT) FROM range(8) t(b)) AS mk FROM sites s JOIN (SELECT site, d FROM h WHERE b = -1) h USING (site))"
    + ", cut AS (SELECT *, ntile(2) OVER (ORDER BY x, y, site) - 1 AS c FROM keyed)"
    + ", homes AS (SELECT 'hash' AS strategy, site, " + _HASH.format(c="site", n=8) + " AS part FROM keyed"
    + " UNION ALL SELECT 'morton', site, CAST(ntile(8) OVER (ORDER BY mk, site) - 1 AS INT) FROM keyed"
    + " UNION ALL SELECT 'hilbert', site, CAST(ntile(8) OVER (ORDER BY hk, site) - 1 AS INT) FROM keyed"
    + " UNION ALL SELECT 'edge_cut', site, CAST(c * 4 + ntile(4) OVER (PARTITION BY c ORDER BY y, x, site) - 1 AS INT) FROM cut)"
)
_BLIND = _HASH.format(c="src::HUGEINT * 65537 + dst + 3", n=8)
_GRID = _HASH.format(c="src", n=2) + " * 2 + " + _HASH.format(c="dst + 7", n=2)
_TAGGED = (
    "tagged AS (SELECT a.strategy, src, dst, a.part, a.part AS p_src, b.part AS p_dst FROM e JOIN homes a ON a.site = src JOIN homes b ON b.strategy = a.strategy AND b.site = dst"
    + f" UNION ALL SELECT 'balanced', src, dst, {_BLIND}, a.part, b.part FROM e JOIN homes a ON a.strategy = 'hash' AND a.site = src JOIN homes b ON b.strategy = 'hash' AND b.site = dst"
    + f" UNION ALL SELECT 'grid2d', src, dst, CAST({_GRID} AS INT), a.part, b.part FROM e JOIN homes a ON a.strategy = 'hash' AND a.site = src JOIN homes b ON b.strategy = 'hash' AND b.site = dst)"
)
_REPORT = "SELECT t.strategy, CAST(8 AS INT) AS n_parts, count(*) AS n_edges, count(*) FILTER (p_src <> p_dst) AS \"cross\", any_value(v.copies) AS copies, any_value(v.vertices) AS vertices, (SELECT max(m) FROM (SELECT count(*) AS m FROM tagged x WHERE x.strategy = t.strategy GROUP BY part)) AS largest FROM tagged t JOIN (SELECT strategy, count(*) AS copies, count(DISTINCT id) AS vertices FROM (SELECT strategy, src AS id, part FROM tagged UNION SELECT strategy, dst, part FROM tagged) GROUP BY strategy) v USING (strategy) GROUP BY t.strategy"
for _w, (_n, _e) in {"adjacency": ("adj", "SELECT a AS src, b AS dst FROM adj"), "handoffs": ("hops", "SELECT DISTINCT src, dst FROM hops"), "shorthops": ("hops near", "SELECT DISTINCT src, dst FROM hops JOIN near ON origin = src AND target = dst")}.items():
    _S[f"placement_report_{_w}"] = _with(f"sites {_n}", f"{_PARTS}, e AS ({_e}), {_TAGGED}", True) + _REPORT
_S["cross_messages_hops"] = _with("sites hops", f"{_PARTS}, e AS (SELECT src, dst FROM hops), {_TAGGED}", True) + "SELECT strategy, count(*) AS n_edges, count(*) FILTER (p_src <> p_dst) AS \"cross\" FROM tagged WHERE strategy IN ('morton', 'hilbert', 'hash') GROUP BY strategy"
_S["site_routing"] = _with("sites", _PARTS, True, True) + "SELECT site, part FROM homes WHERE strategy = 'morton'"
_HOPPARTS = f"hp AS (SELECT strategy, ue, hop_no, src, dst, part FROM hops JOIN homes ON site = src AND strategy <> 'edge_cut' UNION ALL SELECT 'balanced', ue, hop_no, src, dst, {_BLIND} FROM hops UNION ALL SELECT 'grid2d', ue, hop_no, src, dst, CAST({_GRID} AS INT) FROM hops)"
_S["placement_crossings"] = _with("sites hops near", f"{_PARTS}, {_HOPPARTS}, sh AS (SELECT DISTINCT origin, target FROM near), both_ AS (SELECT 'all' AS hops, * FROM hp UNION ALL SELECT 'short', hp.* FROM hp JOIN sh ON origin = src AND target = dst)", True) + "SELECT p.hops, p.strategy, count(*) AS crossed FROM both_ p JOIN both_ q ON q.hops = p.hops AND q.strategy = p.strategy AND q.ue = p.ue AND q.hop_no = p.hop_no + 1 WHERE p.part <> q.part GROUP BY p.hops, p.strategy"
for _w in ("balanced", "grid2d", "hash", "morton", "hilbert"):
    _S[f"placement_sequences_{_w}"] = _with("hops", "sp AS (SELECT ue, src || '>' || dst AS seq, 2 AS len FROM hops UNION ALL SELECT p.ue, p.src || '>' || p.dst || '>' || q.dst, 3 FROM hops p JOIN hops q ON q.ue = p.ue AND q.hop_no = p.hop_no + 1)") + "SELECT seq, len, count(*) AS n_obs, count(DISTINCT ue) AS n_ues FROM sp GROUP BY seq, len"


def oracle_sql() -> dict[str, str]:
    return dict(_S)
