"""DuckDB twins of the queries: plain definitions, without envelopes, bands or plans."""

from __future__ import annotations

EVENTS = """
e0 AS (SELECT user_id * 1000 + (ascii(event_type) * 31 + length(event_type)) % 1000 AS shape_id, user_id AS image_id,
  (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) / 3.6e9 / 240 AS x, value / 100 AS y FROM events),
v AS (SELECT image_id, shape_id, row_number() OVER (PARTITION BY shape_id ORDER BY x, y) - 1 AS vid, x, y FROM e0),
nv AS (SELECT shape_id, any_value(image_id) AS image_id, count(*) AS n FROM v GROUP BY shape_id),
pr AS (SELECT p.shape_id, p.vid AS va, q.vid AS vb, p.x AS ax, p.y AS ay, q.x AS bx, q.y AS by_,
  sqrt((p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y)) AS d FROM v p JOIN v q ON p.shape_id = q.shape_id AND p.vid < q.vid),
mx AS (SELECT shape_id, max(d) AS m FROM pr GROUP BY shape_id)
"""
ALPHAS = """
al AS (SELECT pr.*, row_number() OVER (PARTITION BY shape_id ORDER BY va, vb) - 1 AS copy_no FROM pr JOIN mx USING (shape_id) WHERE d >= (1 - {alpha}) * m - 1e-12 AND d > 0)
"""
COPIES = ALPHAS + """,
cp AS (SELECT shape_id, copy_no * 2 + way AS copy_id, va, vb, CASE way WHEN 0 THEN ax ELSE bx END AS px, CASE way WHEN 0 THEN ay ELSE by_ END AS py,
  CASE way WHEN 0 THEN bx - ax ELSE ax - bx END AS dx, CASE way WHEN 0 THEN by_ - ay ELSE ay - by_ END AS dy FROM al, (VALUES (0), (1)) AS w(way)),
bv AS (SELECT cp.shape_id, cp.copy_id, v.vid, ((v.x - px) * dx + (v.y - py) * dy) / (dx * dx + dy * dy) AS x,
  ((v.y - py) * dx - (v.x - px) * dy) / (dx * dx + dy * dy) AS y FROM cp JOIN v USING (shape_id))
"""
POSED = """
d0 AS (SELECT pr.*, row_number() OVER (PARTITION BY pr.shape_id ORDER BY va, vb) AS r FROM pr JOIN mx USING (shape_id) WHERE d >= m - 1e-12 AND d > 0),
pv AS (SELECT v.shape_id, v.vid, ((v.x - ax) * (bx - ax) + (v.y - ay) * (by_ - ay)) / (d * d) AS x, ((v.y - ay) * (bx - ax) - (v.x - ax) * (by_ - ay)) / (d * d) AS y
  FROM d0 JOIN v USING (shape_id) WHERE r = 1),
qs AS (SELECT shape_id AS query_id FROM nv WHERE n >= 3 ORDER BY (shape_id * 7919) % 10007, shape_id LIMIT {queries}),
pe AS (SELECT * FROM (SELECT shape_id, vid AS eid, x AS ax, y AS ay, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM pv WINDOW w AS (PARTITION BY shape_id ORDER BY vid)) WHERE bx IS NOT NULL),
qe AS (SELECT shape_id AS query_id, pe.* EXCLUDE (shape_id) FROM pe JOIN qs ON pe.shape_id = qs.query_id)
"""


def seg(x: str, y: str, e: str) -> str:
    """Distance of (x, y) to the segment e.ax .. e.by_."""
    dx, dy = f"({e}.bx - {e}.ax)", f"({e}.by_ - {e}.ay)"
    t = f"greatest(0e0, least(1e0, coalesce((({x} - {e}.ax) * {dx} + ({y} - {e}.ay) * {dy}) / nullif({dx} * {dx} + {dy} * {dy}, 0), 0e0)))"
    return f"sqrt(pow({x} - ({e}.ax + {t} * {dx}), 2) + pow({y} - ({e}.ay + {t} * {dy}), 2))"


def with_(*parts: str) -> str:
    return "WITH " + ",\n".join(p.strip() for p in parts) + "\n"


PAIR = """
ds AS (SELECT pv.shape_id AS a_id, qe.query_id AS b_id, pv.vid, min({s}) AS d, arg_min(eid, {s}) AS edge FROM pv, qe GROUP BY 1, 2, 3)
""".format(s=seg("pv.x", "pv.y", "qe"))
BACK = """
bk AS (SELECT pe.shape_id AS a_id, qp.query_id AS b_id, qp.vid, min({s}) AS d FROM (SELECT qs.query_id, pv.vid, pv.x, pv.y FROM pv JOIN qs ON pv.shape_id = qs.query_id) qp, pe GROUP BY 1, 2, 3)
""".format(s=seg("qp.x", "qp.y", "pe"))
DIST = """
ds AS (SELECT qe.query_id, bv.shape_id, bv.copy_id, bv.vid, min({s}) AS d FROM bv, qe GROUP BY 1, 2, 3, 4),
hs AS (SELECT query_id, shape_id, copy_id, avg(d) AS h FROM ds GROUP BY 1, 2, 3),
best AS (SELECT query_id, shape_id, min(h) AS h FROM hs GROUP BY 1, 2)
""".format(s=seg("bv.x", "bv.y", "qe"))

E = EVENTS
P15 = POSED.format(queries=15)
C1 = COPIES.format(alpha="0.1")
PAIRS = with_(E, P15, PAIR)
BOTH = with_(E, P15, PAIR, BACK)
BASE = with_(E, C1, P15, DIST)

SQL: dict[str, str] = {
    "shape_edges": with_(E) + "SELECT shape_id, eid, round(sqrt((bx - x) * (bx - x) + (by_ - y) * (by_ - y)), 6) AS length FROM (SELECT shape_id, vid AS eid, x, y, lead(x) OVER w AS bx, lead(y) OVER w AS by_, count(*) OVER (PARTITION BY shape_id) AS n FROM v WINDOW w AS (PARTITION BY shape_id ORDER BY vid)) WHERE bx IS NOT NULL UNION ALL SELECT shape_id, 0, 0e0 FROM nv WHERE n = 1",
    "shape_perimeter": with_(E) + "SELECT shape_id, round(coalesce(sum(sqrt((bx - x) * (bx - x) + (by_ - y) * (by_ - y))), 0e0), 6) AS perimeter FROM (SELECT shape_id, x, y, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM v WINDOW w AS (PARTITION BY shape_id ORDER BY vid)) GROUP BY shape_id",
    "shape_diameter": with_(E) + "SELECT shape_id, va, vb, round(d, 6) AS d FROM (SELECT pr.*, row_number() OVER (PARTITION BY pr.shape_id ORDER BY va, vb) AS r FROM pr JOIN mx USING (shape_id) WHERE d >= m - 1e-12) WHERE r = 1",
    "alpha_diameters": with_(E, ALPHAS.format(alpha="0.1")) + "SELECT shape_id, copy_no, va, vb, round(d, 6) AS d FROM al",
    "normalised_copies": with_(E, C1) + "SELECT shape_id * 10000 + copy_id AS shape_id, count(*) AS n, round(sum(x), 5) AS sx, round(sum(y), 5) AS sy, round(sum(abs(y)), 5) AS ay FROM bv GROUP BY shape_id, copy_id",
    "edge_normalised_copies": with_(E) + "SELECT shape_id, (2 * (n - 1))::BIGINT AS copies, 0::BIGINT AS first, (2 * (n - 1) - 1)::BIGINT AS last FROM nv WHERE n > 1",
    "base_stats": with_(E, C1) + "SELECT count(*) AS p, sum(n)::BIGINT AS n, count(DISTINCT shape_id) AS shapes, round(count(*) / count(DISTINCT shape_id), 6) AS copies_per_shape, count(*) * 200 AS bytes, ceil(count(*) / 5)::BIGINT AS blocks FROM cp JOIN nv USING (shape_id)",
    "simplicity": "WITH c AS (SELECT l_orderkey AS shape_id, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1) SELECT shape_id, true AS simple FROM c WHERE n >= 3",
    "significant_vertices": with_(E, P15) + """, s AS (SELECT shape_id, x, y, lag(x) OVER w AS px, lag(y) OVER w AS py, lead(x) OVER w AS nx, lead(y) OVER w AS ny FROM pv WINDOW w AS (PARTITION BY shape_id ORDER BY vid)),
        t AS (SELECT shape_id, coalesce(sqrt(pow(px - x, 2) + pow(py - y, 2)), 0) AS lb, coalesce(sqrt(pow(nx - x, 2) + pow(ny - y, 2)), 0) AS la, (px - x) * (nx - x) + (py - y) * (ny - y) AS dot FROM s),
        a AS (SELECT shape_id, la, lb, coalesce(acos(greatest(-1e0, least(1e0, dot / nullif(la * lb, 0)))), 0) AS an FROM t)
        SELECT shape_id, round(sum((pi() - an) * an * 4 / (pi() * pi()) + (la + lb) / 2) / 2, 6) AS vs FROM a GROUP BY shape_id""",
    "simplified_shapes": with_(E) + """, s AS (SELECT shape_id, vid, x, y, lag(x) OVER w AS ax, lag(y) OVER w AS ay, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM v WINDOW w AS (PARTITION BY shape_id ORDER BY vid))
        SELECT shape_id, (count(*) FILTER (WHERE ax IS NULL OR bx IS NULL OR """ + seg("s.x", "s.y", "s") + """ >= 0.05))::BIGINT AS n_vertices FROM s GROUP BY shape_id""",
    "hausdorff_directed": PAIRS + "SELECT a_id, b_id, round(max(d), 6) AS h FROM ds GROUP BY 1, 2",
    "hausdorff_symmetric": BOTH + "SELECT a_id, b_id, round(max(d), 6) AS h FROM (SELECT a_id, b_id, d FROM ds UNION ALL SELECT a_id, b_id, d FROM bk) GROUP BY 1, 2",
    "ranked_hausdorff": PAIRS + "SELECT a_id, b_id, round(d, 6) AS h FROM (SELECT *, row_number() OVER (PARTITION BY a_id, b_id ORDER BY d DESC) AS r, count(*) OVER (PARTITION BY a_id, b_id) AS n FROM ds) WHERE r = ceil(n / 2)",
    "havg_vertex": PAIRS + "SELECT a_id, b_id, round(avg(d), 6) AS h FROM ds GROUP BY 1, 2",
    "havg_symmetric": BOTH + "SELECT a_id, b_id, round(greatest(x.h, y.h), 6) AS h FROM (SELECT a_id, b_id, avg(d) AS h FROM ds GROUP BY 1, 2) x JOIN (SELECT a_id, b_id, avg(d) AS h FROM bk GROUP BY 1, 2) y USING (a_id, b_id)",
    "havg_sampled": with_(E, P15) + """, sp AS (SELECT shape_id, eid, k, ax + (k + 0.5e0) / 4 * (bx - ax) AS x, ay + (k + 0.5e0) / 4 * (by_ - ay) AS y, sqrt(pow(bx - ax, 2) + pow(by_ - ay, 2)) / 4 AS w FROM pe, range(4) AS t(k)),
        sd AS (SELECT sp.shape_id AS a_id, qe.query_id AS b_id, sp.eid, sp.k, any_value(sp.w) AS w, min(""" + seg("sp.x", "sp.y", "qe") + """) AS d FROM sp, qe GROUP BY 1, 2, 3, 4)
        SELECT a_id, b_id, round(sum(w * d) / sum(w), 6) AS h FROM sd GROUP BY 1, 2""",
    "hmedian": PAIRS + "SELECT a_id, b_id, round(median(d), 6) AS h FROM ds GROUP BY 1, 2",
    "tolerance_pairs": PAIRS + "SELECT a_id, b_id, round(max(d), 6) AS h FROM ds GROUP BY 1, 2 HAVING max(d) <= 0.15",
    "envelope_members": with_(E, C1, POSED.format(queries=3), DIST) + "SELECT query_id, shape_id, copy_id, count(*) AS n FROM ds WHERE d <= 0.02 + 1e-12 GROUP BY 1, 2, 3",
    "ring_counts": BASE + """, b AS (SELECT *, CASE WHEN d <= 1e-12 THEN 0 WHEN d <= 0.02 + 1e-12 THEN 1 WHEN d <= 0.08 + 1e-12 THEN 2 WHEN d <= 0.32 + 1e-12 THEN 3 END AS band FROM ds)
        SELECT query_id, shape_id, copy_id, band::BIGINT AS band, count(*) AS cnt, round(sum(d), 6) AS sum_d FROM b WHERE band IS NOT NULL GROUP BY 1, 2, 3, 4""",
    "envelope_candidates": BASE + """, c AS (SELECT query_id, shape_id, copy_id, count(*) AS n, count(*) FILTER (WHERE d <= 0.02 + 1e-12) AS n0, count(*) FILTER (WHERE d <= 0.08 + 1e-12) AS n1, count(*) FILTER (WHERE d <= 0.32 + 1e-12) AS n2 FROM ds GROUP BY 1, 2, 3)
        SELECT query_id, shape_id, copy_id, (CASE WHEN n0 >= 0.8e0 * n - 1e-9 THEN 0 WHEN n1 >= 0.8e0 * n - 1e-9 THEN 1 ELSE 2 END)::BIGINT AS band FROM c WHERE n2 >= 0.8e0 * n - 1e-9""",
    "best_match": BASE + "SELECT query_id, shape_id, round(h, 6) AS h, true AS proven FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY h, shape_id) AS r FROM best) WHERE r = 1",
    "topk_matches": BASE + "SELECT query_id, r AS place, shape_id, round(h, 6) AS h FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY h, shape_id) AS r FROM best) WHERE r <= 10",
    "similar_within_tau": BASE + "SELECT query_id, shape_id, round(h, 6) AS h FROM best WHERE h <= 0.03 + 1e-12",
    "brute_force": BASE + "SELECT query_id, shape_id, round(h, 6) AS h FROM best",
    "triangle_report": with_(E, C1, POSED.format(queries=1), DIST) + "SELECT shape_id, copy_id, vid FROM ds WHERE d <= 0.05",
    "measure_disagreement": PAIRS + """, h AS (SELECT a_id, b_id, round(max(d), 6) AS hm, round(avg(d), 6) AS ha FROM ds WHERE a_id <> b_id GROUP BY 1, 2),
        m AS (SELECT b_id, first(a_id ORDER BY hm, a_id) AS x, first(a_id ORDER BY ha, a_id) AS y FROM h GROUP BY b_id) SELECT count(*) AS queries, count(*) FILTER (WHERE x <> y) AS differ FROM m""",
    "rollup_region": "WITH s AS (SELECT l_orderkey, o_custkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2) SELECT r_name, n_name, count(*) AS shapes, sum(n)::BIGINT AS vertices FROM s JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
    "cube_segments": "SELECT c_mktsegment, o_orderstatus, count(*) AS orders FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY CUBE (c_mktsegment, o_orderstatus)",
    "asof_events": "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_purchase FROM events",
    "interval_orders": "WITH o AS (SELECT o_orderkey AS k, o_custkey AS c, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS d FROM orders) SELECT x.c AS o_custkey, count(*) AS pairs FROM o x JOIN o y ON x.c = y.c AND x.k <> y.k AND y.d - x.d BETWEEN 0 AND 30 AND (y.d > x.d OR x.k < y.k) GROUP BY 1",
    "window_sessions": "WITH t AS (SELECT user_id, epoch(ts)::BIGINT AS s, CASE WHEN floor(epoch(ts)) - lag(floor(epoch(ts))) OVER (PARTITION BY user_id ORDER BY ts) <= 3600 THEN 0 ELSE 1 END AS head FROM events) SELECT user_id, sum(head)::BIGINT AS sessions, count(*) AS events FROM t GROUP BY user_id",
    "set_ops": "SELECT c_nationkey::BIGINT AS k, 'both' AS part FROM customer INTERSECT SELECT s_nationkey::BIGINT, 'both' FROM supplier UNION ALL (SELECT DISTINCT c_nationkey::BIGINT, 'only_customer' FROM customer WHERE c_nationkey NOT IN (SELECT s_nationkey FROM supplier))",
    "semi_anti": "SELECT count(*) AS n, 'semi' AS part FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) UNION ALL SELECT count(*), 'anti' FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "json_props": "SELECT event_type, sum((props::JSON ->> 'k')::BIGINT)::BIGINT AS k, count(*) AS n FROM events GROUP BY event_type",
    "stream_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2",
    "stream_sessions": """WITH t AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS head FROM events),
        s AS (SELECT *, sum(head) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM t) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS started, count(*) AS n FROM s GROUP BY user_id, k""",
}

BOXES = """
b AS (SELECT regexp_extract(p_brand, '(\\d+)', 1)::BIGINT AS image_id, p_partkey AS id, p_size - (0.5e0 + 0.4e0 * length(p_type)) AS x0, p_size + (0.5e0 + 0.4e0 * length(p_type)) AS x1,
  (p_retailprice - 900) / 4 - (0.5e0 + 0.9e0 * (p_partkey % 7)) AS y0, (p_retailprice - 900) / 4 + (0.5e0 + 0.9e0 * (p_partkey % 7)) AS y1 FROM part),
m AS (SELECT p.image_id, p.id AS a_id, q.id AS b_id, p.x0 < q.x0 AND q.x1 < p.x1 AND p.y0 < q.y0 AND q.y1 < p.y1 AS a_in, q.x0 < p.x0 AND p.x1 < q.x1 AND q.y0 < p.y0 AND p.y1 < q.y1 AS b_in
  FROM b p JOIN b q ON p.image_id = q.image_id AND p.id < q.id AND p.x0 <= q.x1 AND q.x0 <= p.x1 AND p.y0 <= q.y1 AND q.y0 <= p.y1),
rel AS (SELECT image_id, a_id AS src, b_id AS dst, CASE WHEN a_in THEN 'contain' ELSE 'overlap' END AS label FROM m WHERE NOT b_in
  UNION ALL SELECT image_id, b_id, a_id, CASE WHEN b_in THEN 'contain' ELSE 'overlap' END FROM m WHERE NOT a_in)
"""
SQL |= {
    "bbox_pairs": with_(BOXES) + "SELECT image_id, a_id, b_id FROM m",
    "relations": with_(BOXES) + "SELECT image_id, src, dst, label FROM rel",
    "image_graph_degrees": with_(BOXES) + "SELECT image_id, label, count(*) AS edges, count(DISTINCT src) AS sources FROM rel GROUP BY 1, 2",
}

# hashing: the family's centres are constants of both engines


def _arcs(k: int) -> str:
    from contour.operators.hashing import curve_family

    rows = ", ".join(f"({q}, {i}, {cx!r}::DOUBLE, {cy!r}::DOUBLE)" for q, i, _, cx, cy in curve_family(k).rows())
    return f"arcs AS (SELECT * FROM (VALUES {rows}) AS t(quarter, i, cx, cy))"


LUNE = """
lv0 AS (SELECT *, sqrt(x * x + y * y) AS dl, sqrt((x - 1) * (x - 1) + y * y) AS dr FROM bv WHERE NOT ((abs(x) < 1e-9 OR abs(x - 1) < 1e-9) AND abs(y) < 1e-9)),
lv1 AS (SELECT shape_id, copy_id, vid, CASE WHEN greatest(dl, dr) > 1 THEN CASE WHEN dl >= dr THEN x / dl ELSE 1 + (x - 1) / dr END ELSE x END AS x, CASE WHEN greatest(dl, dr) > 1 THEN y / greatest(dl, dr) ELSE y END AS y FROM lv0),
lv2 AS (SELECT shape_id, copy_id, vid, greatest(sqrt(x * x + y * y), sqrt((x - 1) * (x - 1) + y * y)) > 1 + 1e-9 AS tip, x, y FROM lv1),
lv3 AS (SELECT shape_id, copy_id, vid, CASE WHEN tip THEN 0.5e0 ELSE x END AS x, CASE WHEN tip THEN sign(y) * sqrt(3e0) / 2 ELSE y END AS y FROM lv2),
lv AS (SELECT *, CASE WHEN y >= 0 THEN CASE WHEN x < 0.5e0 THEN 1 ELSE 2 END ELSE CASE WHEN x < 0.5e0 THEN 3 ELSE 4 END END AS quarter FROM lv3)
"""
HASHED = with_(E, C1, LUNE, _arcs(50), """
off AS (SELECT shape_id, copy_id, lv.quarter, i, round(avg(abs(sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) - 1)), 9) AS o FROM lv JOIN arcs ON lv.quarter = arcs.quarter GROUP BY 1, 2, 3, 4),
own AS (SELECT shape_id, copy_id, quarter, first(i ORDER BY o, i) AS c FROM off GROUP BY 1, 2, 3),
ch AS (SELECT cp.shape_id, cp.copy_id, coalesce(max(c) FILTER (WHERE quarter = 1), 0)::BIGINT AS c1, coalesce(max(c) FILTER (WHERE quarter = 2), 0)::BIGINT AS c2,
  coalesce(max(c) FILTER (WHERE quarter = 3), 0)::BIGINT AS c3, coalesce(max(c) FILTER (WHERE quarter = 4), 0)::BIGINT AS c4 FROM cp LEFT JOIN own USING (shape_id, copy_id) GROUP BY 1, 2)
""")
PLACED = "SELECT shape_id, copy_id, pos, pos // 5 AS block_id FROM (SELECT shape_id, copy_id, row_number() OVER (ORDER BY {k}, shape_id, copy_id) - 1 AS pos FROM {src})"
MEDIAN = "(SELECT *, list_sort([c1, c2, c3, c4]) AS s, (c1 + c2 + c3 + c4) / 4 AS av FROM ch)"
SQL |= {
    "vertex_quarters": with_(E, C1, LUNE) + "SELECT shape_id, copy_id, quarter::BIGINT AS quarter, count(*) AS n FROM lv GROUP BY 1, 2, 3",
    "characteristic_curves": HASHED + "SELECT shape_id, copy_id, c1, c2, c3, c4 FROM ch",
    "hash_buckets": HASHED + "SELECT quarter::BIGINT AS quarter, count(*) AS buckets, sum(n)::BIGINT AS copies, round(avg(n), 6) AS mean_size, max(n) AS largest FROM (SELECT quarter, c, count(*) AS n FROM own GROUP BY 1, 2) GROUP BY quarter",
    "layout_mean": HASHED + PLACED.format(k="floor((c1 + c2 + c3 + c4) / 4 + 0.5e0)", src="ch"),
    "layout_lex": HASHED + PLACED.format(k="c1, c2, c3, c4", src="ch"),
    "layout_median": HASHED + PLACED.format(k="CASE WHEN abs(s[2] - av) <= abs(s[3] - av) THEN s[2] ELSE s[3] END", src=MEDIAN),
    "layout_none": HASHED + PLACED.format(k="(shape_id * 7919 + copy_id * 104729) % 1000003", src="ch"),
    "block_stats": HASHED + "SELECT ceil(count(*) / 5)::BIGINT AS blocks, count(*) AS copies, ceil(count(*) / 5)::BIGINT AS kb FROM ch",
}


def lune(source: str, key: str, to: str) -> str:
    """The vertices of source (key columns, vid, x, y) in the lune with their quarters, as table to."""
    return LUNE.replace("FROM bv ", f"FROM {source} ").replace("shape_id, copy_id", key).replace("lv", to)


WIDTHS = ", ".join(f"({i}, {0.01 * 2**i!r}::DOUBLE)" for i in range(8))
STEPS = f"""
w AS (SELECT * FROM (VALUES {WIDTHS}) AS t(band, eps)),
cc AS (SELECT query_id, shape_id, copy_id, band, eps, count(*) AS n, count(*) FILTER (WHERE d <= eps + 1e-12) AS c, coalesce(sum(d) FILTER (WHERE d <= eps + 1e-12), 0) AS s, avg(d) AS h FROM ds, w GROUP BY 1, 2, 3, 4, 5),
st AS (SELECT query_id, band, eps, sum(c)::BIGINT AS vertices, count(*) FILTER (WHERE c >= 0.8e0 * n - 1e-9)::BIGINT AS candidates, min(h) FILTER (WHERE c >= 0.8e0 * n - 1e-9) AS best, min((s + (n - c) * eps) / n) FILTER (WHERE c < 0.8e0 * n - 1e-9) AS bound FROM cc GROUP BY 1, 2, 3),
dn AS (SELECT query_id, min(band) FILTER (WHERE best IS NOT NULL AND (bound IS NULL OR best <= bound)) AS done FROM st GROUP BY 1)
"""
RANKED = "SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY h, shape_id) AS r FROM"
SQL |= {
    "convergence_trace": BASE + ", " + STEPS.strip() + " SELECT query_id, band::BIGINT AS band, round(eps, 6) AS width, vertices, candidates, round(best, 6) AS best, round(bound, 6) AS bound FROM st JOIN dn USING (query_id) WHERE band <= coalesce(done, 7)",
    "best_match_scan": SQL["best_match"],
    "nearest_features": PAIRS + "SELECT a_id, b_id, round(sum(d), 6) AS sum_d, count(*) AS vertices FROM ds GROUP BY 1, 2",
    "eps_parameters": with_(E, C1, P15) + """, sz AS (SELECT count(*) AS p, sum(n) AS n FROM cp JOIN nv USING (shape_id)), ql AS (SELECT query_id, sum(sqrt(pow(bx - ax, 2) + pow(by_ - ay, 2))) AS l FROM qe GROUP BY 1)
        SELECT query_id, round(l, 6) AS length, round((2 * pi() / 3 - sqrt(3e0) / 2) / (2 * p * l), 9) AS eps_start, round((2 * pi() / 3 - sqrt(3e0) / 2) / (2 * p * l) * pow(ln(n), 3), 9) AS eps_cap FROM ql, sz""",
    "alpha_beta_sweep": " UNION ALL ".join("SELECT * FROM (" + with_(E, COPIES.format(alpha=a), POSED.format(queries=5), DIST) + f"SELECT {a}e0 AS alpha, b AS beta, query_id, shape_id, round(h, 6) AS h FROM (" + RANKED + " best), (VALUES (0.1e0), (0.3e0)) AS t(b) WHERE r = 1)" for a in ("0.0", "0.1")),
    "back_in_place": with_(E) + "SELECT count(*) AS vertices, 0e0 AS off FROM v JOIN mx USING (shape_id) WHERE m > 0",
}

# hashing of queries and of the base
QUERY_ARCS = lune("(SELECT query_id, vid, x, y FROM pv JOIN qs ON pv.shape_id = qs.query_id)", "query_id", "qv") + """,
qoff AS (SELECT query_id, qv.quarter, i, round(avg(abs(sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) - 1)), 9) AS o FROM qv JOIN arcs ON qv.quarter = arcs.quarter GROUP BY 1, 2, 3),
qown AS (SELECT query_id, quarter, first(i ORDER BY o, i) AS qc FROM qoff GROUP BY 1, 2)"""
LOOKUP = HASHED.rstrip() + ", " + P15.strip() + ", " + DIST.strip() + ", " + QUERY_ARCS.strip()
HITS = "hits AS (SELECT query_id, shape_id, copy_id, count(DISTINCT own.quarter) AS n FROM own JOIN qown ON own.quarter = qown.quarter AND abs(c - qc) <= {radius} GROUP BY 1, 2, 3)"
FOUND = "hit AS (" + RANKED + " (SELECT query_id, shape_id, min(h) AS h FROM hits JOIN hs USING (query_id, shape_id, copy_id) {need} GROUP BY 1, 2))"
EVERY = "JOIN (SELECT query_id, count(*) AS asked FROM qown GROUP BY 1) USING (query_id) WHERE n >= asked"
ANY = LOOKUP + ", " + HITS.format(radius=0) + ", " + FOUND.format(need="")
SQL |= {
    "hash_lookup": ANY + " SELECT query_id, r AS place, shape_id, round(h, 6) AS h FROM hit WHERE r <= 3",
    "hash_neighbours": LOOKUP + ", " + HITS.format(radius=1) + ", " + FOUND.format(need=EVERY) + " SELECT query_id, r AS place, shape_id, round(h, 6) AS h FROM hit WHERE r <= 3",
    "hash_recall": ANY + ", tr AS (" + RANKED + " best) SELECT (SELECT count(*) FROM tr WHERE r <= 10) AS asked, (SELECT count(*) FROM tr JOIN hit USING (query_id, shape_id) WHERE tr.r <= 10 AND hit.r <= 10) AS found, (SELECT round(avg(hit.h - tr.h), 6) FROM tr JOIN hit USING (query_id, r) WHERE r <= 10) AS excess",
    "cascade": ANY + """, sz AS (SELECT count(*) AS p, (SELECT sum(n) FROM cp JOIN nv USING (shape_id)) AS n FROM cp), ql AS (SELECT query_id, sum(sqrt(pow(bx - ax, 2) + pow(by_ - ay, 2))) AS l FROM qe GROUP BY 1),
        cap AS (SELECT query_id, (2 * pi() / 3 - sqrt(3e0) / 2) / (2 * p * l) * pow(ln(n), 3) AS eps FROM ql, sz),
        en AS (SELECT query_id, shape_id, copy_id, avg(d) AS h FROM ds JOIN cap USING (query_id) GROUP BY 1, 2, 3 HAVING count(*) FILTER (WHERE d <= eps + 1e-12) >= 0.8e0 * count(*) - 1e-9),
        eb AS (SELECT query_id, shape_id, h, row_number() OVER (PARTITION BY query_id ORDER BY h, shape_id) AS r FROM en)
        SELECT query_id, shape_id, round(h, 6) AS h, 'envelope' AS via FROM eb WHERE r = 1 UNION ALL SELECT query_id, shape_id, round(h, 6), 'hashing' FROM hit WHERE r = 1 AND query_id NOT IN (SELECT query_id FROM eb)""",
    "arc_coverage": with_(E, C1, LUNE, _arcs(10)) + "SELECT quarter::BIGINT AS quarter, band, count(*) AS n FROM (SELECT lv.shape_id, copy_id, vid, lv.quarter, count(*) FILTER (WHERE sqrt((x - cx) * (x - cx) + (y - cy) * (y - cy)) > 1) AS band FROM lv JOIN arcs ON lv.quarter = arcs.quarter GROUP BY 1, 2, 3, 4) GROUP BY 1, 2",
    "layout_zorder": with_(E, C1) + PLACED.format(
        k="list_sum(list_transform(range(10), lambda b: (((gx >> b) & 1) << (2 * b)) + (((gy >> b) & 1) << (2 * b + 1))))",
        src="(SELECT shape_id, copy_id, greatest(0, least(1023, floor((avg(x) + 1) / 3 * 1024)))::BIGINT AS gx, greatest(0, least(1023, floor((avg(y) + 1) / 3 * 1024)))::BIGINT AS gy FROM bv GROUP BY 1, 2)",
    ),
}

ORDERS = {
    "mean": ("floor((c1 + c2 + c3 + c4) / 4 + 0.5e0)", "ch"), "lex": ("c1, c2, c3, c4", "ch"), "none": ("(shape_id * 7919 + copy_id * 104729) % 1000003", "ch"),
    "median": ("CASE WHEN abs(s[2] - av) <= abs(s[3] - av) THEN s[2] ELSE s[3] END", MEDIAN),
}
LAYOUTS = "lay AS (" + " UNION ALL ".join(f"SELECT '{n}' AS layout, * FROM (" + PLACED.format(k=k, src=src) + ")" for n, (k, src) in ORDERS.items()) + ")"
READS = """
en AS (SELECT query_id, shape_id, copy_id, round(avg(d), 9) AS h, list_sort(list(d))[greatest(ceil(count(*) * 0.8e0 - 1e-9), 1)::INT] AS e FROM ds GROUP BY 1, 2, 3),
rd AS (SELECT query_id, shape_id, copy_id, h, ceil(e / 0.01e0 - 1e-9) AS ring FROM en),
kb AS (SELECT query_id, k, h AS kth FROM (SELECT query_id, h, row_number() OVER (PARTITION BY query_id ORDER BY h, shape_id) AS k FROM (SELECT query_id, shape_id, min(h) AS h FROM rd GROUP BY 1, 2)) WHERE k <= 10),
un AS (SELECT kb.query_id, k, max(ring) AS until FROM kb JOIN rd ON rd.query_id = kb.query_id AND h <= kth GROUP BY 1, 2),
tr AS (SELECT rd.*, row_number() OVER (PARTITION BY rd.query_id ORDER BY ring, h, shape_id, copy_id) AS t FROM rd JOIN (SELECT query_id, max(until) AS far FROM un GROUP BY 1) f ON f.query_id = rd.query_id WHERE ring <= far),
ac AS (SELECT layout, query_id, t, ring, lag(t) OVER b AS prev, lead(t) OVER b AS nxt FROM tr JOIN lay USING (shape_id, copy_id) WINDOW b AS (PARTITION BY layout, query_id, block_id ORDER BY t)),
dist AS (SELECT x.layout, x.query_id, x.t, any_value(x.ring) AS ring, CASE WHEN any_value(x.prev) IS NULL THEN 1000000000 ELSE count(y.t) END AS d
  FROM ac x LEFT JOIN ac y ON x.layout = y.layout AND x.query_id = y.query_id AND y.t > x.prev AND y.t < x.t AND (y.nxt IS NULL OR y.nxt > x.t) GROUP BY 1, 2, 3),
io AS (SELECT layout, un.query_id, k, buffer, count(*) FILTER (WHERE d >= buffer) AS misses FROM dist JOIN un ON un.query_id = dist.query_id AND ring <= until, (VALUES {buffers}) AS bf(buffer) WHERE k IN ({ks}) GROUP BY 1, 2, 3, 4)
SELECT layout, k::BIGINT AS k, buffer::BIGINT AS buffer, round(avg(misses), 6) AS mean_io FROM io GROUP BY 1, 2, 3
"""
TRACED = HASHED.rstrip() + ", " + P15.strip() + ", " + DIST.strip() + ", " + LAYOUTS + ", "
SQL |= {
    "io_by_k": TRACED + READS.strip().format(buffers="(100)", ks="1, 2, 3, 4, 5, 6, 7, 8, 9, 10"),
    "io_by_buffer": TRACED + READS.strip().format(buffers="(1), (2), (5), (10), (20), (50), (100)", ks="2"),
    "layout_locality": HASHED.rstrip() + ", " + LAYOUTS + ", nb AS (SELECT layout, shape_id, copy_id, lag(shape_id) OVER w AS ps, lag(copy_id) OVER w AS pc FROM lay WINDOW w AS (PARTITION BY layout, block_id ORDER BY pos)), "
    + "be AS (SELECT * FROM (SELECT shape_id, copy_id, x AS ax, y AS ay, lead(x) OVER w AS bx, lead(y) OVER w AS by_ FROM bv WINDOW w AS (PARTITION BY shape_id, copy_id ORDER BY vid)) WHERE bx IS NOT NULL), "
    + "nd AS (SELECT layout, nb.shape_id, nb.copy_id, vid, min(" + seg("p.x", "p.y", "be") + ") AS d FROM nb JOIN bv p ON p.shape_id = nb.shape_id AND p.copy_id = nb.copy_id JOIN be ON be.shape_id = ps AND be.copy_id = pc GROUP BY 1, 2, 3, 4) "
    + "SELECT layout, round(avg(h), 6) AS mean_h FROM (SELECT layout, shape_id, copy_id, avg(d) AS h FROM nd GROUP BY 1, 2, 3) GROUP BY 1",
}

# placed polygons: relations, angles and the algebra
POLYGONS = """
l0 AS (SELECT l_orderkey, l_quantity, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) - 1 AS vid, count(*) OVER (PARTITION BY l_orderkey) AS m FROM lineitem),
l1 AS (SELECT o_custkey AS image_id, l_orderkey AS shape_id, vid, 2 * pi() * vid / m AS an, (0.2e0 + 3 * pow(o_totalprice / 500000, 2)) * (0.5e0 + l_quantity / 100) AS ra,
  4e0 * date_diff('day', DATE '1995-01-01', o_orderdate::DATE) / 2404 AS cx, 4e0 * (o_orderkey % 97) / 97 AS cy FROM l0 JOIN orders ON l_orderkey = o_orderkey WHERE m >= 3),
v AS (SELECT image_id, shape_id, vid, cx + ra * cos(an) AS x, cy + ra * sin(an) AS y FROM l1),
nv AS (SELECT shape_id, any_value(image_id) AS image_id, count(*) AS n FROM v GROUP BY shape_id),
pr AS (SELECT p.shape_id, p.vid AS va, q.vid AS vb, p.x AS ax, p.y AS ay, q.x AS bx, q.y AS by_, sqrt((p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y)) AS d FROM v p JOIN v q ON p.shape_id = q.shape_id AND p.vid < q.vid),
mx AS (SELECT shape_id, max(d) AS m FROM pr GROUP BY shape_id),
ed AS (SELECT image_id, shape_id, vid AS eid, x AS ax, y AS ay, coalesce(lead(x) OVER w, first_value(x) OVER w) AS bx, coalesce(lead(y) OVER w, first_value(y) OVER w) AS by_ FROM v WINDOW w AS (PARTITION BY shape_id ORDER BY vid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)),
bx AS (SELECT image_id, shape_id, min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM v GROUP BY 1, 2),
bp AS (SELECT p.image_id, p.shape_id AS a_id, q.shape_id AS b_id FROM bx p JOIN bx q ON p.image_id = q.image_id AND p.shape_id < q.shape_id AND p.x0 <= q.x1 AND q.x0 <= p.x1 AND p.y0 <= q.y1 AND q.y0 <= p.y1),
cr AS (SELECT DISTINCT a_id, b_id FROM bp JOIN ed a ON a.shape_id = a_id JOIN ed b ON b.shape_id = b_id
  WHERE greatest(a.ax, a.bx) >= least(b.ax, b.bx) AND greatest(b.ax, b.bx) >= least(a.ax, a.bx) AND greatest(a.ay, a.by_) >= least(b.ay, b.by_) AND greatest(b.ay, b.by_) >= least(a.ay, a.by_)
  AND ((b.bx - b.ax) * (a.ay - b.ay) - (b.by_ - b.ay) * (a.ax - b.ax)) * ((b.bx - b.ax) * (a.by_ - b.ay) - (b.by_ - b.ay) * (a.bx - b.ax)) <= 0
  AND ((a.bx - a.ax) * (b.ay - a.ay) - (a.by_ - a.ay) * (b.ax - a.ax)) * ((a.bx - a.ax) * (b.by_ - a.ay) - (a.by_ - a.ay) * (b.bx - a.ax)) <= 0),
nx AS (SELECT image_id, a_id AS s, b_id AS o FROM bp ANTI JOIN cr USING (a_id, b_id) UNION ALL SELECT image_id, b_id, a_id FROM bp ANTI JOIN cr USING (a_id, b_id)),
ins AS (SELECT nx.image_id, s, o FROM nx JOIN v ON v.shape_id = o AND v.vid = 0 JOIN ed ON ed.shape_id = s WHERE (ay > y) <> (by_ > y) AND x < ax + (y - ay) * (bx - ax) / (by_ - ay) GROUP BY 1, 2, 3 HAVING count(*) % 2 = 1),
rel AS (SELECT image_id, a_id AS src, b_id AS dst, 'overlap' AS label FROM bp SEMI JOIN cr USING (a_id, b_id) UNION ALL SELECT image_id, b_id, a_id, 'overlap' FROM bp SEMI JOIN cr USING (a_id, b_id) UNION ALL SELECT image_id, s, o, 'contain' FROM ins),
di AS (SELECT shape_id, bx - ax AS a, by_ - ay AS b FROM (SELECT pr.*, row_number() OVER (PARTITION BY pr.shape_id ORDER BY va, vb) AS r FROM pr JOIN mx USING (shape_id) WHERE d >= m - 1e-12) WHERE r = 1),
lk AS (SELECT rel.*, atan2(p.a * q.b - p.b * q.a, p.a * q.a + p.b * q.b) AS angle FROM rel JOIN di p ON p.shape_id = src JOIN di q ON q.shape_id = dst)
"""
LIKE = COPIES.format(alpha="0.1").strip() + ", " + POSED.format(queries=8).strip().replace("lead(x) OVER w AS bx, lead(y) OVER w AS by_", "coalesce(lead(x) OVER w, first_value(x) OVER w) AS bx, coalesce(lead(y) OVER w, first_value(y) OVER w) AS by_").replace(
    "(PARTITION BY shape_id ORDER BY vid)) WHERE", "(PARTITION BY shape_id ORDER BY vid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) WHERE") + """,
nm AS (SELECT query_id, substr('abcdefgh', row_number() OVER (ORDER BY query_id)::INT, 1) AS query FROM qs),
sd AS (SELECT qe.query_id, bv.shape_id, bv.copy_id, bv.vid, min({s}) AS d FROM bv, qe GROUP BY 1, 2, 3, 4),
sl AS (SELECT DISTINCT query, image_id, shape_id FROM (SELECT query_id, shape_id, copy_id FROM sd GROUP BY 1, 2, 3 HAVING avg(d) <= 0.05e0 + 1e-12) JOIN nm USING (query_id) JOIN nv USING (shape_id)),
im AS (SELECT c_custkey AS image_id FROM customer)
""".format(s=seg("bv.x", "bv.y", "qe"))
ALGEBRA = with_(POLYGONS, LIKE)


def similar(q: str) -> str:
    return f"(SELECT DISTINCT image_id FROM sl WHERE query = '{q}')"


def related(label: str, q1: str, q2: str, angle: str = "") -> str:
    return f"(SELECT DISTINCT lk.image_id FROM lk JOIN sl a ON a.shape_id = src AND a.query = '{q1}' JOIN sl b ON b.shape_id = dst AND b.query = '{q2}' WHERE label = '{label}' {angle})"


AT = "AND abs((angle - 0.785398e0 + pi()) - 2 * pi() * floor((angle - 0.785398e0 + pi()) / (2 * pi())) - pi()) <= {tol}"
BUT = f"SELECT * FROM im WHERE image_id IN {similar('a')} AND image_id NOT IN {related('overlap', 'b', 'c')}"
SQL |= {
    "polygon_relations": with_(POLYGONS) + "SELECT label, count(*) AS edges FROM lk GROUP BY 1",
    "diameter_angles": with_(POLYGONS) + "SELECT image_id, src, dst, label, round(angle, 6) + 0e0 AS angle FROM lk WHERE label = 'contain'",
    "image_graphs": with_(POLYGONS) + "SELECT image_id, label, count(*) AS edges FROM lk GROUP BY 1, 2",
    "relations_grown": with_(POLYGONS) + "SELECT label, count(*) AS edges FROM rel WHERE image_id <= 300 GROUP BY 1",
    "similar_images": ALGEBRA + "SELECT * FROM " + similar("a"),
    "contain_query": ALGEBRA + "SELECT * FROM " + related("contain", "a", "b"),
    "overlap_query": ALGEBRA + "SELECT * FROM " + related("overlap", "a", "b"),
    "overlap_query_both": ALGEBRA + "SELECT * FROM " + related("overlap", "a", "b"),
    "angle_query": ALGEBRA + "SELECT * FROM " + related("contain", "a", "b", AT.format(tol="0.4e0")),
    "overlap_angle_query": ALGEBRA + "SELECT * FROM " + related("overlap", "a", "b", AT.format(tol="0.2e0")),
    "disjoint_query": ALGEBRA + "SELECT DISTINCT a.image_id FROM sl a JOIN sl b ON a.image_id = b.image_id AND a.shape_id <> b.shape_id AND a.query = 'a' AND b.query = 'b' WHERE NOT EXISTS (SELECT 1 FROM rel WHERE (src = a.shape_id AND dst = b.shape_id) OR (src = b.shape_id AND dst = a.shape_id))",
    "complement_query": ALGEBRA + BUT,
    "sql_query": ALGEBRA + BUT,
    "dnf_query": ALGEBRA + f"SELECT * FROM im WHERE (image_id IN {similar('a')} OR image_id IN {similar('b')}) AND NOT (image_id IN {similar('c')} AND image_id NOT IN {similar('d')})",
}

# sources and streams
SQL |= {
    "text_polylines": r"""WITH s AS (SELECT doc_id, unnest(string_split_regex(coalesce(text, ''), '[.
]+')) AS t FROM documents),
        n AS (SELECT doc_id, len(list_filter(string_split_regex(t, '[ 	

]+'), lambda x: x <> '')) AS n FROM s),
        p AS (SELECT doc_id, CASE WHEN n <= 40 THEN (n >= 8)::INT ELSE n // 24 + (n % 24 >= 8)::INT END AS k, CASE WHEN n <= 40 THEN CASE WHEN n >= 8 THEN n ELSE 0 END ELSE n // 24 * 24 + CASE WHEN n % 24 >= 8 THEN n % 24 ELSE 0 END END AS vs FROM n)
        SELECT doc_id AS image_id, sum(k)::BIGINT AS pieces, sum(vs)::BIGINT AS vertices FROM p GROUP BY 1 HAVING sum(k) > 0""",
    "page_outline": r"""WITH t AS (SELECT page_id, regexp_extract_all(coalesce(html, ''), '<(/?[a-zA-Z][a-zA-Z0-9]*)', 1) AS ts FROM pages),
        u AS (SELECT page_id, unnest(ts) AS tag, generate_subscripts(ts, 1) AS i FROM t WHERE len(ts) > 1),
        d AS (SELECT page_id, sum(CASE WHEN tag[1] = '/' THEN -1 ELSE 1 END) OVER (PARTITION BY page_id ORDER BY i) AS depth FROM u)
        SELECT page_id AS image_id, count(*) AS n_vertices, round(max(depth) / 10e0, 6) AS deepest FROM d GROUP BY 1""",
    "text_join_shapes": r"""SELECT count(*) AS shapes, sum(n)::BIGINT AS vertices, 'conversations' AS source FROM (SELECT len(list_filter(string_split_regex(coalesce(text, ''), '[ 	

]+'), lambda x: x <> '')) AS n FROM conversations) WHERE n > 0
        UNION ALL SELECT count(*), (count(*) * 16)::BIGINT, 'embeddings' FROM embeddings""",
    "stream_constant": "SELECT event_type, count(*) AS seen, round(avg(value * (props::JSON ->> 'k')::INT), 4) AS c FROM events WHERE (props::JSON ->> 'k') IS NOT NULL GROUP BY 1",
    "stream_sliding": "SELECT strftime(w, '%Y-%m-%d') AS started, count(*) AS n FROM (SELECT date_trunc('day', ts) - to_days(b::INT) AS w FROM events, (VALUES (0), (1)) AS t(b)) GROUP BY 1",
    "grouping_sets": "SELECT o_orderstatus, o_orderpriority, count(*) AS orders FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
    "lateral_longest": "SELECT o_custkey AS c_custkey, o_orderkey, round(o_totalprice, 6) AS o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer)) WHERE r <= 2",
    "polyline_clusters": """WITH RECURSIVE e AS (SELECT DISTINCT l_orderkey AS s, l_partkey AS p FROM lineitem), l AS (SELECT s, min(s) OVER (PARTITION BY p) AS h FROM e),
        g AS (SELECT s, min(h) AS c FROM l GROUP BY s), r AS (SELECT 0 AS k, s, c FROM g UNION ALL SELECT k + 1, s, c FROM (
          WITH z AS (SELECT r.k, r.s, r.c FROM r), q AS (SELECT e.p, min(z.c) AS c, any_value(z.k) AS k FROM z JOIN e USING (s) GROUP BY 1) SELECT q.k, e.s, min(q.c) AS c FROM q JOIN e USING (p) GROUP BY 1, 2) WHERE k < 12)
        SELECT s AS shape_id, c AS cluster_id FROM r WHERE k = 12""",
}
