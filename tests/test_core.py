"""Shape engine: worked examples, formulas, brute force and invariants."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.functions import kernel
from contour.operators import envelope, hashing, layout, measures, normalise, topology
from contour.operators.components import connected_components
from contour.plans import algebra, stats
from contour.sources import adapters as a

S = math.sqrt(10) / 5
HOUSE = [(0, 0), (0, S), (S / 2, 3 * S / 2), (S, S), (S, 0)]


def shapes(spark, items):
    """items: (image_id, shape_id, closed, points)."""
    rows = [(i, s, c, len(p), [(float(x), float(y)) for x, y in p]) for i, s, c, p in items]
    return spark.createDataFrame(rows, a.SHAPES)


def pts(p):
    return [dict(x=float(x), y=float(y)) for x, y in p]


@pytest.fixture(scope="module")
def house(spark):
    return shapes(spark, [(1, 1, True, HOUSE)])


def test_house_copies(house):
    assert normalise.normalise(house, 0.0).count() == 4
    assert normalise.normalise(house, 0.11).count() == 8
    copies = normalise.normalise(house, 0.11).select("pts", "va", "vb", "inv").collect()
    for c in copies:
        xs = [(round(p["x"], 9), round(p["y"], 9)) for p in c["pts"]]
        assert (0.0, 0.0) in xs and (1.0, 0.0) in xs


def test_house_significant_vertices(house):
    terms = house.select(F.explode(g.vertex_angles(F.col("pts"), F.col("closed"))).alias("v")).select("v.*").collect()
    each = [((math.pi - t["angle"]) * t["angle"] * 4 / math.pi**2 + (t["before"] + t["after"]) / 2) / 2 for t in terms]
    assert each[0] == pytest.approx(0.5 + math.sqrt(10) / 10) and each[4] == pytest.approx(each[0])
    assert each[2] == pytest.approx(0.5 + math.sqrt(5) / 10)
    printed = 3 / 8 + (2 + math.sqrt(2)) * math.sqrt(10) / 20  # twice the length part of the formula
    assert each[1] == pytest.approx(3 / 8 + (2 + math.sqrt(2)) * math.sqrt(10) / 40) and each[1] != pytest.approx(printed)
    assert sum(each) == pytest.approx(3.645897, abs=1e-6)
    q = envelope.Query(1, tuple(map(tuple, HOUSE)), True)
    assert stats.significant(q) == pytest.approx(sum(each))


def test_average_and_max_disagree(spark):
    q = shapes(spark, [(0, 0, False, [(0, 0), (1, 0)])])
    both = shapes(spark, [(1, 1, False, [(0, 0.2), (1, 0.2)]), (2, 2, False, [(0, 0), (0.45, 0), (0.5, 0.3), (0.55, 0), (1, 0)])])
    p = measures.pair_rows(both, q)
    by_max = {r["a_id"]: r["h"] for r in measures.hausdorff(p).collect()}
    by_mean = {r["a_id"]: r["h"] for r in measures.h_avg(p).collect()}
    assert by_max[1] < by_max[2] and by_mean[2] < by_mean[1]
    assert by_mean[2] == pytest.approx(0.06)


def test_continuous_kernel_against_fine_samples(spark):
    rng = np.random.default_rng(2)
    for closed in (False, True):
        for _ in range(6):
            p, q = rng.random((6, 2)), rng.random((5, 2))
            exact = measures.continuous_distance(pts(p), closed, pts(q), not closed)
            own, other = measures._as_edges(pts(p), closed), measures._as_edges(pts(q), not closed)
            t = (np.arange(4000) + 0.5) / 4000
            total = length = 0.0
            for e in own:
                size = math.hypot(*(e[2:] - e[:2]))
                d, _ = measures._dist(e[:2] + t[:, None] * (e[2:] - e[:2]), other)
                total += d.mean() * size
                length += size
            assert exact == pytest.approx(total / length, abs=1e-5)


def test_continuous_ignores_resampling():
    p = [(0, 0), (1, 0), (1, 1)]
    more = [(0, 0), (0.3, 0), (1, 0), (1, 0.25), (1, 1)]
    q = pts([(0, 0.5), (0.7, 0.1), (0.2, 0.9)])
    assert measures.continuous_distance(pts(p), False, q, False) == pytest.approx(measures.continuous_distance(pts(more), False, q, False))
    assert measures.continuous_distance(pts(p), False, pts(p), False) == pytest.approx(0.0, abs=1e-12)


def test_moved_shapes_keep_their_distance(spark, sf):
    some = a.event_series(spark, sf).limit(8)
    moved = normalise.move(some, 2.5, 1.1, 3.0, -4.0)
    queries = envelope.read_queries(a.query_shapes(some, 2))
    one = {(r["query_id"], r["shape_id"]): r["h"] for r in envelope.per_shape(envelope.brute_force(normalise.normalise(some, 0.1), queries)).collect()}
    two = {(r["query_id"], r["shape_id"]): r["h"] for r in envelope.per_shape(envelope.brute_force(normalise.normalise(moved, 0.1), queries)).collect()}
    assert one.keys() == two.keys() and all(one[k] == pytest.approx(two[k], abs=1e-9) for k in one)
    assert all(h == pytest.approx(0, abs=1e-9) for (q, s), h in one.items() if q == s)


def test_envelope_equals_brute_force(spark, sf):
    some = a.event_series(spark, sf).where("n_vertices >= 4")
    base = normalise.normalise(some, 0.1).cache()
    queries = envelope.read_queries(a.query_shapes(some, 4))
    truth = {(r["query_id"], r["place"]): (r["shape_id"], round(r["h"], 9)) for r in envelope.first_k(envelope.per_shape(envelope.brute_force(base, queries)), 3).collect()}
    for beta in (0.1, 0.4):
        got = envelope.match(base, queries, 3, beta, cap=1.5).collect()
        assert all(r["proven"] for r in got)
        assert {(r["query_id"], r["place"]): (r["shape_id"], round(r["h"], 9)) for r in got} == truth
    scan = envelope.match_scan(base, queries, 3, 0.1).collect()
    assert {(r["query_id"], r["place"]): (r["shape_id"], round(r["h"], 9)) for r in scan} == truth
    within = lambda df: sorted((r["query_id"], r["shape_id"]) for r in df.collect())
    assert within(envelope.shape_similar(base, queries, 0.05)) == within(envelope.shape_similar_by_band(base, queries, 0.05, 0.3))
    base.unpersist()


def test_areas_and_arcs():
    assert hashing.area(0.0) == pytest.approx(0) and hashing.area(1.0) == pytest.approx(envelope.LUNE / 4)
    for x in (0.1, 0.2, 0.25, 0.3, 0.7):
        top = min(2 * x, 0.5)
        t = (np.arange(20000) + 0.5) / 20000 * top
        assert hashing.area(x) == pytest.approx(float((np.sqrt(1 - (t - x) ** 2) - math.sqrt(1 - x * x)).mean() * top), abs=1e-7)
        assert hashing.area_slope(x) == pytest.approx((hashing.area(x + 1e-6) - hashing.area(x - 1e-6)) / 2e-6, abs=1e-4)
    f = hashing.curve_family(50)
    assert [round(f.x[i], 6) for i in (0, 24, 49)] == [0.208708, 0.907925, 1.0]
    assert hashing.curve_family(50, "newton").x == pytest.approx(f.x)


def test_quarters_and_clamp(spark):
    rows = [(0.2, 0.1, 1), (0.7, 0.1, 2), (0.2, -0.1, 3), (0.7, -0.1, 4), (0.5, 0.0, 2)]
    df = spark.createDataFrame(rows, "x double, y double, q int")
    assert df.where(hashing.quarter(F.col("x"), F.col("y")) != F.col("q")).count() == 0
    far = spark.createDataFrame([(0.5, 2.0), (-0.5, 0.1), (1.4, 0.0)], "x double, y double").select(hashing.clamp_to_lune(F.col("x"), F.col("y")).alias("p")).collect()
    assert all(max(math.hypot(r.p.x, r.p.y), math.hypot(r.p.x - 1, r.p.y)) <= 1 + 1e-9 for r in far)


def test_lru():
    trace = [0, 1, 0, 2, 1, 0]
    assert layout.lru_misses(trace, [1, 2, 3]) == [6, 5, 3]
    rng = np.random.default_rng(0)
    for _ in range(20):
        t = rng.integers(0, 12, 200).tolist()
        d = np.array(layout.stack_distances(t))
        sizes = list(range(1, 14))
        misses = [int(((d < 0) | (d >= b)).sum()) for b in sizes]
        assert misses == layout.lru_misses(t, sizes) and misses == sorted(misses, reverse=True)


def test_greedy_is_a_permutation():
    rng = np.random.default_rng(0)
    assert sorted(layout.greedy_order(rng.random((23, 23)))) == list(range(23))


def test_layout_positions(spark, sf):
    base = normalise.normalise(a.event_series(spark, sf).limit(20), 0.1)
    hashed = hashing.characteristic(base, hashing.curve_family(10))
    rows = layout.sorted_layout(hashed, "lex").join(hashed, ["shape_id", "copy_id"]).orderBy("pos").collect()
    assert [r["pos"] for r in rows] == list(range(len(rows)))
    keys = [(r["c1"], r["c2"], r["c3"], r["c4"], r["shape_id"], r["copy_id"]) for r in rows]
    assert keys == sorted(keys)


def test_relations(spark):
    box = lambda x0, y0, x1, y1: [(x0, y0), (x1, y0), (x1, y1), (x0, y1)]
    df = shapes(spark, [(1, 1, True, box(0, 0, 10, 10)), (1, 2, True, box(2, 2, 4, 4)), (1, 3, True, box(8, 8, 12, 12)), (1, 4, True, box(20, 20, 21, 21)), (1, 5, True, box(10, 0, 12, 5)), (2, 6, True, box(0, 0, 1, 1))])
    got = {(r["src"], r["dst"], r["label"]) for r in topology.relate(df).collect()}
    assert got == {(1, 2, "contain"), (1, 3, "overlap"), (3, 1, "overlap"), (1, 5, "overlap"), (5, 1, "overlap")}
    fine = {(r["src"], r["dst"], r["label"]) for r in topology.relate(df, tangent=True).collect()}
    assert (1, 5, "tangent") in fine and (1, 3, "overlap") in fine


def test_simple_and_decompose(spark):
    df = shapes(spark, [(1, 1, True, [(0, 0), (1, 1), (1, 0), (0, 1)]), (1, 2, True, HOUSE), (1, 3, False, [(0, 0), (1, 0)])])
    assert {r["shape_id"]: r["s"] for r in df.select("shape_id", g.is_simple(F.col("pts"), F.col("closed")).alias("s")).collect()} == {1: False, 2: True, 3: True}
    pieces = normalise.decompose(df)
    assert pieces.where("shape_id = 1").count() == 2 and pieces.where("shape_id = 2").count() == 1
    assert pieces.where(~g.is_simple(F.col("pts"), F.col("closed"))).count() == 0


def test_components(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (10, 11), (5, 5), (20, 21), (21, 22), (22, 23), (23, 24), (24, 25)], "src long, dst long")
    assert {r["node"]: r["component"] for r in connected_components(edges).collect()} == {1: 1, 2: 1, 3: 1, 10: 10, 11: 10, **{i: 20 for i in range(20, 26)}}


def test_normal_form():
    trees = ["similar(a) & ~overlap(b, c, any)", "~(similar(a) | similar(b)) | similar(c)", "(similar(a) | similar(b)) & ~(similar(c) & ~similar(d))", "similar(a) & ~similar(a)"]
    for text in trees:
        tree = algebra.parse(text)
        names = sorted(algebra.literals(tree), key=repr)
        terms = algebra.to_dnf(tree)
        for bits in itertools.product([False, True], repeat=len(names)):
            truth = dict(zip(names, bits))
            assert algebra.holds(tree, truth) == any(all(truth[n] != neg for n, neg in t) for t in terms)
    with pytest.raises(ValueError):
        algebra.parse("similar(a) &")


def test_plans_agree(spark, sf):
    polygons = a.order_polygons(spark, sf).where("image_id < 40").cache()
    base = normalise.normalise(polygons, 0.1).cache()
    links = topology.with_angles(topology.relate(polygons), topology.diameters(polygons)).cache()
    named = dict(zip("abcd", envelope.read_queries(a.query_shapes(polygons, 4))))
    images = spark.range(0, 45).select(F.col("id").alias("image_id"))
    e = algebra.Engine(base, links, images, named, 0.08, stats.Selectivity(45))
    ids = lambda df: sorted(r["image_id"] for r in df.collect())
    text = "overlap(a, b, any) | (similar(c) & ~contain(a, d))"
    want = ids(e.run(text, ordering="naive"))
    assert want == ids(e.run(text, plan="probe")) == ids(e.run(text, plan="both")) == ids(e.run(text, ordering="worst"))
    assert ids(e.run("similar(a) & ~similar(a)")) == [] and ids(e.run("similar(a) | ~similar(a)")) == list(range(45))


def test_selectivity_learns():
    s = stats.Selectivity(100)
    for vs, n in ((2.0, 10), (4.0, 5), (5.0, 4)):
        s.update(vs, n)
    assert s.c == pytest.approx(20) and s.estimate(10) == pytest.approx(2)


def test_queries_match_their_twins(spark, sf):
    import os

    import duckdb

    from contour import workloads
    from contour.oracles import SQL

    con = duckdb.connect()
    for f in os.listdir(sf):
        con.execute(f"create view {f[:-8]} as select * from '{sf}/{f}'")
    for name in ("shape_diameter", "alpha_diameters", "significant_vertices", "havg_vertex", "best_match", "relations", "rollup_region", "semi_anti"):
        got = workloads.REGISTRY[name](spark, sf).toPandas()
        want = con.execute(SQL[name]).df()
        cols = sorted(got.columns)
        assert cols == sorted(want.columns), name
        assert sorted(map(str, got[cols].values.tolist())) == sorted(map(str, want[cols].values.tolist())), name


def test_seven_clusters(spark):
    lines, want, n = [], {}, 0
    for c in range(7):
        for k in range(1 + c % 3):
            n += 1
            lines.append((1, n, False, [(c * 10 + k, 0), (c * 10 + k + 1, 0)]))
            want[n] = c
    got = {r["shape_id"]: r["cluster_id"] for r in normalise.clusters(shapes(spark, lines)).collect()}
    assert len(set(got.values())) == 7 and all((got[i] == got[j]) == (want[i] == want[j]) for i in got for j in got)


def test_distortion_keeps_the_diameter(spark, sf):
    some = a.event_series(spark, sf).where("n_vertices >= 5").limit(10)
    before = {r["shape_id"]: r["d"] for r in normalise.diameter(some).collect()}
    for mode in ("jitter", "insert", "drop"):
        noisy = normalise.distort(some, 0.001, mode)
        after = {r["shape_id"]: r["d"] for r in normalise.diameter(noisy).collect()}
        assert before.keys() == after.keys() and all(after[k] == pytest.approx(before[k], rel=0.02) for k in before)
    assert noisy.count() == 10


def test_degenerate_shapes(spark):
    df = shapes(spark, [(1, 1, False, [(0, 0)]), (1, 2, False, [(0, 0), (0, 0)]), (1, 3, False, [(0, 0), (1, 0), (2, 0)]), (1, 4, True, [])])
    copies = {r["shape_id"] for r in normalise.normalise(df, 0.0).collect()}
    assert copies == {3}
    assert df.select(F.sum(g.perimeter(F.col("pts"), F.col("closed"))).alias("s")).first()["s"] == pytest.approx(2.0)


def test_hierarchical_chamfer_loses_no_answer(spark, sf):
    from contour import workloads
    from contour.operators import baselines

    posed, asked = workloads._cells(spark, sf)
    want = baselines.chamfer(baselines.raster_cells(posed), baselines.raster_cells(asked), 2).collect()
    assert sorted(map(tuple, baselines.hierarchical_chamfer(posed, asked, 2).collect())) == sorted(map(tuple, want)) and len(want) == 30


def test_kernels_against_plain_loops():
    rng = np.random.default_rng(3)
    xy, off = rng.random((40, 2)), np.array([0, 0, 5, 6, 25, 40])
    es, e_off = kernel.ring_edges(xy, off, np.array([True, True, False, False, True]))
    assert np.diff(e_off).tolist() == [0, 5, 1, 18, 15]
    plain = lambda p, e: min(math.dist(p, e[i, :2] + np.clip((p - e[i, :2]) @ (e[i, 2:] - e[i, :2]) / max((e[i, 2:] - e[i, :2]) @ (e[i, 2:] - e[i, :2]), 1e-300), 0, 1) * (e[i, 2:] - e[i, :2])) for i in range(len(e)))
    order = [4, 1, 3, 2, 0]
    first, count = e_off[:-1][order], np.diff(e_off)[order]
    d, who = kernel.to_own(xy, off, es, first, count)
    for row in range(5):
        e = es[first[row] : first[row] + count[row]]
        for k in range(off[row], off[row + 1]):
            if len(e):
                assert d[k] == pytest.approx(plain(xy[k], e)) == pytest.approx(plain(xy[k], e[who[k] : who[k] + 1]))
            else:
                assert np.isnan(d[k])


def test_far_pairs_against_all_pairs():
    rng = np.random.default_rng(4)
    for n in (2, 3, 9, 60, 300):
        xy = rng.normal(size=(n, 2))
        d = np.sqrt(((xy[:, None] - xy[None]) ** 2).sum(2))
        for alpha in (0.0, 0.1, 0.6):
            want = [(i, j) for i in range(n) for j in range(i + 1, n) if d[i, j] >= (1 - alpha) * d.max() - 1e-12]
            va, vb, _ = normalise.far_pairs(xy, alpha)
            assert list(zip(va.tolist(), vb.tolist())) == want
    assert len(normalise.far_pairs(np.zeros((4, 2)), 0.5)[0]) == 0 and len(normalise.far_pairs(np.zeros((1, 2)), 0.0)[0]) == 0


def test_elastic_against_the_plain_recursion():
    rng = np.random.default_rng(5)
    for n, m in ((1, 1), (1, 4), (5, 3), (7, 7)):
        p, q = rng.random((n, 2)), rng.random((m, 2))
        cost = {}
        for i in range(n):
            for j in range(m):
                before = [cost[i - 1, j - 1]] if i and j else []
                before += [cost[i - 1, j] + 0.2] if i else []
                before += [cost[i, j - 1] + 0.2] if j else []
                cost[i, j] = (min(before) if before else 0.0) + math.dist(p[i], q[j])
        assert measures.elastic_cost(p, q, 0.2) == pytest.approx(cost[n - 1, m - 1] / max(n, m))


def test_cap_reports_the_best_so_far_and_hashing_only_the_rest(spark, sf):
    some = a.event_series(spark, sf).where("n_vertices >= 4")
    base = normalise.normalise(some, 0.1).cache()
    index, family = envelope.build_index(base), hashing.curve_family(20)
    queries = envelope.read_queries(normalise.distort(a.query_shapes(some, 4), 0.05, "jitter"))
    # a cap where the nearest original is a candidate but other copies' bounds are still lower
    found = envelope.search(base, queries, beta=0.9, growth=[0.001], cap=0.001, index=index)
    assert any(not proven for _, _, proven in found.stops)
    best = {r["query_id"] for r in found.scored.select("query_id").distinct().collect()}
    got = hashing.cascade(base, hashing.characteristic(base, family), queries, family, beta=0.9, cap=0.001, index=index).collect()
    assert {r["query_id"] for r in got} == {q.query_id for q in queries}
    assert all((r["via"] == "envelope") == (r["query_id"] in best) for r in got) and any(r["via"] == "envelope" and not r["proven"] for r in got)
    base.unpersist()


def test_rings_read_each_vertex_once_and_less_than_all(spark, sf):
    base = normalise.normalise(a.event_series(spark, sf), 0.1).cache()
    index, queries = envelope.build_index(base), envelope.read_queries(a.query_shapes(a.event_series(spark, sf), 2))
    cuts, d = [-1.0, 0.01, 0.05, 0.2], envelope.with_distances(base, queries).select("query_id", F.explode("d").alias("d"))
    for lo, hi in zip(cuts, cuts[1:]):
        hits = envelope.ring_hits(index, queries, {q.query_id: lo for q in queries}, {q.query_id: hi for q in queries})
        assert hits.count() == d.where((F.col("d") > lo + 1e-12) & (F.col("d") <= hi + 1e-12)).count()
    assert all(index.near(q, 0.05) < index.n for q in queries)
    base.unpersist()


def test_ring_triangles_cover_the_ring():
    rng = np.random.default_rng(6)
    for closed in (False, True):
        q = envelope.Query(1, tuple(map(tuple, rng.random((6, 2)).tolist())), closed)
        points = rng.random((4000, 2)) * 1.6 - 0.3
        d = kernel.to_sets(points, np.array(q.segments), np.zeros(1, np.int64))[:, 0]
        ring = points[(d > 0.04) & (d <= 0.1)]
        for join in ("cap", "mitre", "round"):
            t = np.array(envelope.ring_triangles(q, 0.04, 0.1, join))
            cross = lambda i, j: (t[:, j] - t[:, i])[None] * (ring[:, 1:] - t[:, i + 1]) - (t[:, j + 1] - t[:, i + 1])[None] * (ring[:, :1] - t[:, i])  # noqa: E731,B023
            s = np.stack([cross(0, 2), cross(2, 4), cross(4, 0)])
            assert ((s >= -1e-12).all(0) | (s <= 1e-12).all(0)).any(1).all(), join


def test_box_pairs_at_every_size(spark):
    rng = np.random.default_rng(7)
    items, boxes = [], {}
    for i in range(160):
        x, y = rng.random(2) * 10
        w = float(rng.choice([0.1, 0.5, 3.0, 9.0]))
        boxes[i] = (x, y, x + w, y + w)
        items.append((i % 2, i, True, [(x, y), (x + w, y), (x + w, y + w), (x, y + w)]))
    meet = lambda p, q: p[0] <= q[2] and q[0] <= p[2] and p[1] <= q[3] and q[1] <= p[3]
    want = sorted((i, j) for i in boxes for j in boxes if i < j and i % 2 == j % 2 and meet(boxes[i], boxes[j]))
    got = sorted((r["a_id"], r["b_id"]) for r in topology.box_pairs(shapes(spark, items)).collect())
    assert got == want


def test_characteristic_methods(spark, sf):
    base = normalise.normalise(a.event_series(spark, sf).limit(30), 0.1).cache()
    for kind in ("unit_circles", "vertical_chords"):
        family = hashing.curve_family(30, kind=kind)
        cols = [f"c{q}" for q in (1, 2, 3, 4)]
        rows = {m: {(r["shape_id"], r["copy_id"]): tuple(r[c] for c in cols) for r in hashing.characteristic(base, family, m).collect()} for m in hashing.METHODS}
        same = sum(x == y for k in rows["scan"] for x, y in zip(rows["scan"][k], rows["continuous"][k]))
        assert same >= 0.9 * 4 * len(rows["scan"]), kind
        assert all((x == 0) == (y == 0) for k in rows["scan"] for x, y in zip(rows["scan"][k], rows["bisect"][k]))
    base.unpersist()


def test_plan_choice_follows_the_costs(spark, sf):
    polygons = a.order_polygons(spark, sf).where("image_id < 40").cache()
    base = normalise.normalise(polygons, 0.1).cache()
    links = topology.with_angles(topology.relate(polygons), topology.diameters(polygons)).cache()
    named = dict(zip("abcd", envelope.read_queries(a.query_shapes(polygons, 4))))
    e = algebra.Engine(base, links, spark.range(0, 45).select(F.col("id").alias("image_id")), named, 0.08, stats.Selectivity(45))
    node = algebra.overlap("a", "b")
    costs = e.costs(node)
    assert e.choose(node) == min(costs, key=costs.get)
    e.learn()
    assert e.state.seen == 4 and e.costs(node)["both"] == 0 and e.choose(node) == "both"
    assert len(e.explain("overlap(a, b) & ~similar(c)")) == 2
    ids = lambda df: sorted(r["image_id"] for r in df.collect())
    for text in ("similar(a) & ~overlap(b, c, any)", "contain(a, b, 0.5, 1.0) | disjoint(c, d)"):
        assert ids(e.run_sql(text)) == ids(e.run(text))


@pytest.fixture(scope="module")
def tied(tmp_path_factory):
    """A folder of four users' events: user 476 has a shape of two vertices, at distance 0 from every query but for rounding."""
    import duckdb

    folder = str(tmp_path_factory.mktemp("tied"))
    duckdb.connect().execute(f"copy (select * from '/root/testdata/sf0.1/events.parquet' where user_id in (116, 476, 798, 1058)) to '{folder}/events.parquet' (format parquet)")
    return folder


@pytest.mark.parametrize("name", ["best_match", "best_match_scan", "topk_matches", "alpha_beta_sweep"])
def test_shapes_at_distance_zero_rank_as_in_the_twin(spark, tied, name):
    import duckdb

    from contour import workloads
    from contour.oracles import SQL

    con = duckdb.connect()
    con.execute(f"create view events as select * from '{tied}/events.parquet'")
    got = workloads.REGISTRY[name](spark, tied).toPandas()
    want = con.execute(SQL[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert sorted(map(str, got[cols].values.tolist())) == sorted(map(str, want[cols].values.tolist()))


def test_exact_averages_of_many_pairs():
    """Whole batches at once: equal to fine samples, and thousands of pairs in seconds (pair by pair they took 11 ms each)."""
    import time

    rng = np.random.default_rng(3)
    lines = []
    for n in rng.integers(2, 20, 4000):
        p = np.column_stack([np.sort(rng.random(n)), rng.random(n)])
        lines.append(np.hstack([p[:-1], p[1:]]))
    es, off = np.vstack(lines), np.concatenate([[0], np.cumsum([len(e) for e in lines])])
    other, other_off = np.vstack(lines[::-1]), np.concatenate([[0], np.cumsum([len(e) for e in lines[::-1]])])
    began = time.process_time()
    got = measures.curve_averages(es, off, other, other_off)
    assert time.process_time() - began < 15
    t = ((np.arange(4000) + 0.5) / 4000)[:, None]
    for i in (0, 1, 17, 1999, 2000):
        total = length = 0.0
        for e in lines[i]:
            size = math.hypot(e[2] - e[0], e[3] - e[1])
            total, length = total + size * kernel.to_sets(e[:2] + t * (e[2:] - e[:2]), lines[3999 - i], np.zeros(1, np.int64)).mean(), length + size
        assert got[i] == pytest.approx(total / length, abs=1e-6)
    none = measures.curve_averages(es[:0], np.array([0, 0]), es[:2], np.array([0, 2]))
    assert np.isnan(none).all()


def test_diameters_of_a_batch():
    """Small shapes together: the pairs of far_pairs in its order, in a fraction of its time."""
    import time

    rng = np.random.default_rng(5)
    off = np.concatenate([[0], np.cumsum(rng.integers(0, 24, 6000))])
    off = np.concatenate([off, off[-1] + [80, 80, 81]])  # a large one, an empty one and a point
    xy = np.round(rng.random((off[-1], 2)), 1)
    for alpha in (0.0, 0.3):
        began = time.process_time()
        want = [(i, *p) for i in range(len(off) - 1) for p in zip(*normalise.far_pairs(xy[off[i] : off[i + 1]], alpha))]
        middle = time.process_time()
        got = normalise.far_pairs_of(xy, off, alpha)
        assert time.process_time() - middle < (middle - began) / 3
        assert list(zip(*got)) == want


def test_about_diameter_is_the_first_copy(spark, house):
    two = house.unionByName(shapes(spark, [(1, 2, False, [(0, 0)]), (1, 3, False, [(1, 1), (1, 1)]), (1, 4, False, [(0, 0), (2, 0), (1, 1)])]))
    want = {r["shape_id"]: r for r in normalise.normalise(two, 0.0).where("copy_id = 0").collect()}
    got = {r["shape_id"]: r for r in normalise.about_diameter(two).collect()}
    assert got.keys() == want.keys() == {1, 4}
    for s, r in got.items():
        assert (r["image_id"], r["copy_id"], r["closed"], r["n_vertices"]) == (1, 0, want[s]["closed"], want[s]["n_vertices"])
        assert np.allclose([tuple(p) for p in r["pts"]], [tuple(p) for p in want[s]["pts"]], atol=1e-12)


def test_similar_by_rows_equals_brute_force(spark, sf):
    base = normalise.normalise(a.event_series(spark, sf), 0.1).cache()
    queries = envelope.read_queries(a.query_shapes(a.event_series(spark, sf), 4))
    for tau in (0.002, 0.05):
        want = {(r["query_id"], r["shape_id"]): r["h"] for r in envelope.shape_similar(base, queries, tau).collect()}
        got = {(r["query_id"], r["shape_id"]): r["h"] for r in envelope.shape_similar_by_rows(base, queries, tau).collect()}
        assert got.keys() == want.keys() and len(got) >= 4 and all(got[k] == pytest.approx(want[k], abs=1e-12) for k in got)


def test_similar_from_shapes_equals_brute_force(spark, sf):
    shapes_ = a.order_polygons(spark, sf)
    base = normalise.normalise(shapes_, 0.1).cache()
    queries = envelope.read_queries(a.query_shapes(shapes_, 4))
    for tau in (0.002, 0.05):
        want = {(r["query_id"], r["image_id"], r["shape_id"]): r["h"] for r in envelope.shape_similar(base, queries, tau).collect()}
        rows = envelope.shape_similar_of(shapes_, queries, tau, 0.1).collect()
        got = {(r["query_id"], r["image_id"], r["shape_id"]): r["h"] for r in rows}
        assert got.keys() == want.keys() and len(got) == len(rows) >= 4 and all(got[k] == pytest.approx(want[k], abs=1e-12) for k in got)
    base.unpersist()


def test_selectivity_needs_no_base_index_or_relations(spark, sf, monkeypatch):
    from contour import workloads

    want = [(*r[:5], r["actual"]) for r in workloads.operator_selectivity(spark, sf).collect()]
    e = workloads.engine(spark, sf)
    assert {r[2]: r[5] for r in want if r[2].startswith("Similar")} == {f"Similar(q='{q}')": envelope.shape_similar(e.base, [e.queries[q]], e.tau).count() for q in "ad"}

    def refuse(*args, **kwargs):
        raise AssertionError("not needed for sizes")

    monkeypatch.setattr(workloads, "_KEPT", {k: v for k, v in workloads._KEPT.items() if k[2] == "polygons"})
    for module, name in ((topology, "relate"), (envelope, "build_index"), (normalise, "normalise")):
        monkeypatch.setattr(module, name, refuse)
    assert [(*r[:5], r["actual"]) for r in workloads.operator_selectivity(spark, sf).collect()] == want


def test_holders_of_passages(spark):
    from contour import workloads

    docs = spark.createDataFrame([(1, "ab cd é. ef"), (2, None), (3, "d é"), (None, "cd é"), (1, "")], "doc_id long, text string")
    items = spark.createDataFrame([(7, "d é"), (8, None), (9, "zz"), (10, "")], "item_id long, text string")
    want = docs.select(F.col("doc_id").alias("d"), F.col("text").alias("t")).join(items, F.contains("t", "text")).select("item_id", "d")
    got = workloads.holders(docs, items)
    assert sorted(map(str, got.collect())) == sorted(map(str, (r for r in want.toDF(*got.columns).collect())))


def test_boxes_relate_as_shapes(spark):
    rng = np.random.default_rng(7)
    rows = []
    for k, (x, y, w, h) in enumerate(np.column_stack([rng.integers(0, 12, (60, 2)), rng.integers(1, 7, (60, 2))]).tolist()):
        rows.append((k % 2, k, True, [(x, y), (x + w, y), (x + w, y + h), (x, y + h)]))
    boxes = shapes(spark, rows)
    want, got = topology.relate(boxes), topology.relate_boxes(boxes)
    assert got.columns == want.columns
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert {r["label"] for r in got.select("label").distinct().collect()} == {"contain", "overlap"}
