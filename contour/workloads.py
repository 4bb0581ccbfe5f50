"""The experiments and operators as named queries over the given tables."""

from __future__ import annotations

import math
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.functions import geometry as g
from contour.operators import baselines, envelope, hashing, layout, measures, metrics, normalise, topology
from contour.operators.envelope import Query, read_queries
from contour.plans import sketch, stats
from contour.plans.algebra import Engine, parse
from contour.scratch import Scratch, exists
from contour.sources import adapters as a

ALPHA, TAU, CAP, K_ARCS, QUERIES, BETA = 0.1, 0.03, 1.0, 50, 15, 0.2
TRACE_WIDTHS = [0.01 * 2**i for i in range(8)]
REGISTRY: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable) -> Callable:
    REGISTRY[f.__name__] = f
    return f


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    """Doubles rounded and integers as long, for comparison across engines."""
    def one(c: str, kind: str):
        return F.round(c, digits).alias(c) if kind == "double" else F.col(c).cast("long").alias(c) if kind == "int" else F.col(c)

    return df.select(*(one(c, k) for c, k in df.dtypes))


def shapes(spark: SparkSession, d: str) -> DataFrame:
    return a.event_series(spark, d)


_KEPT: dict[tuple, object] = {}


def kept(spark: SparkSession, d: str, name: str, make: Callable[[], object], where: Callable[[object], DataFrame] = lambda x: x):
    """What make gives, made once a Spark application and folder while its table (where of it) lies in the shared folder."""
    key = (spark.sparkContext.applicationId, d, name)
    if key not in _KEPT or not exists(where(_KEPT[key])):
        _KEPT[key] = make()
    return _KEPT[key]


def base_of(spark: SparkSession, d: str, alpha: float = ALPHA) -> DataFrame:
    return kept(spark, d, f"base {alpha}", lambda: Scratch(spark, "base").save(normalise.normalise(shapes(spark, d), alpha)))


def index_of(spark: SparkSession, d: str) -> envelope.Index:
    return kept(spark, d, "index", lambda: envelope.build_index(base_of(spark, d)), lambda x: x.vertices)


def posed_of(spark: SparkSession, d: str) -> DataFrame:
    """Every shape about its first diameter."""
    return kept(spark, d, "posed", lambda: Scratch(spark, "posed").save(normalise.normalise(shapes(spark, d), 0.0).where("copy_id = 0")))


def query_set(spark: SparkSession, d: str, n: int = QUERIES) -> list[Query]:
    return read_queries(a.query_shapes(shapes(spark, d), n))


def pairs(spark: SparkSession, d: str) -> DataFrame:
    """The query set (posed about its diameters) against every shape about its first diameter."""
    posed = posed_of(spark, d)
    return measures.pair_rows(posed, a.query_shapes(posed))


# -- preparation ------------------------------------------------------------------------------


@query
def shape_edges(spark, d):
    es = shapes(spark, d).select("shape_id", F.posexplode(g.edges(F.col("pts"), F.col("closed"))).alias("eid", "e"))
    return rounded(es.select("shape_id", "eid", g.edge_length(F.col("e")).alias("length")))


@query
def shape_perimeter(spark, d):
    return rounded(shapes(spark, d).select("shape_id", g.perimeter(F.col("pts"), F.col("closed")).alias("perimeter")))


@query
def shape_diameter(spark, d):
    return rounded(normalise.diameter(shapes(spark, d)))


@query
def alpha_diameters(spark, d):
    return rounded(normalise.alpha_diameters(shapes(spark, d), ALPHA).select("shape_id", "copy_no", "va", "vb", "d"))


@query
def normalised_copies(spark, d):
    v = a.to_vertices(normalise.normalise(shapes(spark, d), ALPHA).withColumn("shape_id", F.col("shape_id") * 10_000 + F.col("copy_id")))
    return rounded(v.groupBy("shape_id").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("sx"), F.sum("y").alias("sy"), F.sum(F.abs("y")).alias("ay")), 5)


@query
def edge_normalised_copies(spark, d):
    v = normalise.normalise_edges(shapes(spark, d))
    return rounded(v.groupBy("shape_id").agg(F.count(F.lit(1)).alias("copies"), F.min("copy_id").alias("first"), F.max("copy_id").alias("last")))


@query
def base_stats(spark, d):
    return normalise.base_stats(normalise.normalise(shapes(spark, d), ALPHA))


@query
def simplicity(spark, d):
    return a.order_polygons(spark, d).select("shape_id", g.is_simple(F.col("pts"), F.col("closed")).alias("simple"))


@query
def significant_vertices(spark, d):
    posed = posed_of(spark, d)
    return rounded(posed.select("shape_id", "vs"))


@query
def distorted_shapes(spark, d):
    out = None
    for mode in ("jitter", "insert", "drop", "corner"):
        one = normalise.distort(shapes(spark, d), 0.05, mode).select(F.lit(mode).alias("mode"), "shape_id", "n_vertices", F.round(g.perimeter(F.col("pts"), F.col("closed")), 6).alias("perimeter"))
        out = one if out is None else out.unionByName(one)
    return rounded(out)


@query
def simplified_shapes(spark, d):
    return rounded(normalise.simplify(shapes(spark, d), 0.05).select("shape_id", "n_vertices"))


@query
def polyline_clusters(spark, d):
    lines = a.table(spark, d, "lineitem").select("l_orderkey", "l_partkey").distinct()
    v = lines.select(F.lit(0).alias("image_id"), F.col("l_orderkey").alias("shape_id"), F.col("l_partkey").alias("vid"), F.col("l_partkey").cast("double").alias("x"), F.lit(0.0).alias("y"))
    return normalise.clusters(a.from_vertices(v))


@query
def decomposed_polygons(spark, d):
    star = a.order_polygons(spark, d).where("n_vertices >= 5")
    twisted = star.withColumn("pts", F.concat(F.filter("pts", lambda p, i: i % 2 == 0), F.filter("pts", lambda p, i: i % 2 == 1)))
    return normalise.decompose(twisted).groupBy("shape_id").agg(F.count(F.lit(1)).alias("pieces"), F.sum("n_vertices").alias("vertices"))


# -- measures ---------------------------------------------------------------------------------


@query
def hausdorff_directed(spark, d):
    return rounded(measures.hausdorff(pairs(spark, d)))


@query
def hausdorff_symmetric(spark, d):
    return rounded(measures.hausdorff(pairs(spark, d), directed=False))


@query
def ranked_hausdorff(spark, d):
    return rounded(measures.ranked_hausdorff(pairs(spark, d)))


@query
def havg_vertex(spark, d):
    return rounded(measures.h_avg(pairs(spark, d)))


@query
def havg_symmetric(spark, d):
    return rounded(measures.h_avg(pairs(spark, d), sym="max"))


@query
def havg_sampled(spark, d):
    return rounded(measures.h_avg(pairs(spark, d), "sampled", s=4))


@query
def havg_continuous(spark, d):
    return rounded(measures.h_avg(pairs(spark, d), "continuous"))


@query
def hmedian(spark, d):
    return rounded(measures.h_med(pairs(spark, d)))


@query
def tolerance_pairs(spark, d):
    return rounded(measures.within_tolerance(pairs(spark, d), 0.15))


@query
def nearest_features(spark, d):
    return rounded(measures.nearest_feature(pairs(spark, d)).groupBy("a_id", "b_id").agg(F.sum("d").alias("sum_d"), F.count(F.lit(1)).alias("vertices")))


@query
def elastic_matching(spark, d):
    return rounded(measures.elastic(pairs(spark, d)))


@query
def metric_violations(spark, d):
    return measures.metric_violations(a.query_shapes(posed_of(spark, d), 12))


# -- envelope retrieval -----------------------------------------------------------------------


@query
def eps_parameters(spark, d):
    base = base_of(spark, d)
    size = base.agg(F.count(F.lit(1)).alias("p"), F.sum("n_vertices").alias("n")).first()
    rows = [(q.query_id, round(q.length, 6), round(envelope.eps_start(size["p"], q.length), 9), round(envelope.eps_cap(size["n"], size["p"], q.length), 9)) for q in query_set(spark, d)]
    return spark.createDataFrame(rows, "query_id long, length double, eps_start double, eps_cap double")


@query
def envelope_members(spark, d):
    v = envelope.base_vertices(base_of(spark, d))
    out = None
    for q in query_set(spark, d, 3):
        one = envelope.envelope_members(v, q, 0.02).groupBy("shape_id", "copy_id").agg(F.count(F.lit(1)).alias("n")).select(F.lit(q.query_id).cast("long").alias("query_id"), "shape_id", "copy_id", "n")
        out = one if out is None else out.unionByName(one)
    return rounded(out)


@query
def ring_counts(spark, d):
    qs = query_set(spark, d)
    rows = envelope.with_distances(base_of(spark, d), qs, {q.query_id: [0.0, 0.02, 0.08, 0.32] for q in qs})
    return rounded(envelope.ring_counts(rows).select("query_id", "shape_id", "copy_id", "band", "cnt", "sum_d"))


@query
def envelope_candidates(spark, d):
    qs = query_set(spark, d)
    rows = envelope.per_band(envelope.with_distances(base_of(spark, d), qs, {q.query_id: [0.02, 0.08, 0.32] for q in qs}), BETA)
    first = F.get(F.filter("steps", lambda s: s["is_candidate"]), 0)["band"]
    return rounded(rows.select("query_id", "shape_id", "copy_id", first.alias("band")).where("band IS NOT NULL"))


@query
def best_match(spark, d):
    return rounded(envelope.best_match(base_of(spark, d), query_set(spark, d), cap=CAP, index=index_of(spark, d)).select("query_id", "shape_id", "h", "proven"))


@query
def best_match_scan(spark, d):
    return rounded(envelope.match_scan(base_of(spark, d), query_set(spark, d)).select("query_id", "shape_id", "h", "proven"))


@query
def topk_matches(spark, d):
    return rounded(envelope.match(base_of(spark, d), query_set(spark, d), 10, cap=CAP, index=index_of(spark, d)).select("query_id", "place", "shape_id", "h"))


@query
def best_match_reranked(spark, d):
    return rounded(envelope.match(base_of(spark, d), query_set(spark, d), 3, cap=CAP, rerank="continuous", index=index_of(spark, d)).select("query_id", "place", "shape_id", "h", "h_exact"))


@query
def similar_within_tau(spark, d):
    return rounded(envelope.shape_similar_by_band(base_of(spark, d), query_set(spark, d), TAU, BETA, index_of(spark, d)).select("query_id", "shape_id", "h"))


@query
def brute_force(spark, d):
    return rounded(envelope.per_shape(envelope.brute_force(base_of(spark, d), query_set(spark, d))).select("query_id", "shape_id", "h"))


@query
def convergence_trace(spark, d):
    """Rounds, vertices and candidates until each query is proven, over stated widths."""
    found = envelope.trace(base_of(spark, d), query_set(spark, d), cap=1.28, growth=TRACE_WIDTHS, index=index_of(spark, d))
    return rounded(found.select("query_id", "band", "width", "vertices", "candidates", "best", "bound"))


@query
def triangle_report(spark, d):
    q = query_set(spark, d, 1)[0]
    inside = envelope.triangle_report(envelope.base_vertices(base_of(spark, d)), envelope.ring_triangles(q, 0.0, 0.05))
    return rounded(inside.where(g.nearest_literal(F.col("x"), F.col("y"), q.segments) <= 0.05).select("shape_id", "copy_id", "vid"))


@query
def alpha_beta_sweep(spark, d):
    return rounded(envelope.sweep(shapes(spark, d), query_set(spark, d, 5), [0.0, 0.1], [0.1, 0.3]).select("alpha", "beta", "query_id", "shape_id", "h"))


@query
def cascade(spark, d):
    hashed, family = hashed_base(spark, d)
    found = hashing.cascade(base_of(spark, d), hashed, query_set(spark, d), family, index=index_of(spark, d))
    return rounded(found.select("query_id", "shape_id", "h", "via"))


# -- hashing ----------------------------------------------------------------------------------


def hashed_base(spark, d, k: int = K_ARCS):
    family = hashing.curve_family(k)
    return kept(spark, d, f"hashed {k}", lambda: Scratch(spark, "hashed").save(hashing.characteristic(base_of(spark, d), family))), family


@query
def vertex_quarters(spark, d):
    v = base_of(spark, d).select("shape_id", "copy_id", F.explode(hashing.placed_vertices(F.col("pts"))).alias("p"))
    return rounded(v.groupBy("shape_id", "copy_id", F.col("p.quarter").alias("quarter")).agg(F.count(F.lit(1)).alias("n")))


@query
def characteristic_curves(spark, d):
    return rounded(hashed_base(spark, d)[0].select("shape_id", "copy_id", "c1", "c2", "c3", "c4"))


@query
def hash_buckets(spark, d):
    return rounded(hashing.bucket_stats(hashed_base(spark, d)[0]))


@query
def hash_bisect_miss(spark, d):
    scan, family = hashed_base(spark, d)
    other = hashing.characteristic(scan.drop("c1", "c2", "c3", "c4"), family, "bisect").select("shape_id", "copy_id", *(F.col(f"c{q}").alias(f"b{q}") for q in (1, 2, 3, 4)))
    both = scan.join(other, ["shape_id", "copy_id"])
    return both.agg(F.count(F.lit(1)).alias("copies"), *(F.sum((F.col(f"c{q}") != F.col(f"b{q}")).cast("long")).alias(f"miss{q}") for q in (1, 2, 3, 4)))


@query
def hash_methods(spark, d):
    """How often halving and the continuous minimum find another arc than the scan, by quarter."""
    scan, family = hashed_base(spark, d)
    bare, out = scan.drop("c1", "c2", "c3", "c4"), None
    for method in ("bisect", "continuous"):
        other = hashing.characteristic(bare, family, method).select("shape_id", "copy_id", *(F.col(f"c{q}").alias(f"b{q}") for q in (1, 2, 3, 4)))
        miss = [F.sum((F.col(f"c{q}") != F.col(f"b{q}")).cast("long")).alias(f"miss{q}") for q in (1, 2, 3, 4)]
        one = scan.join(other, ["shape_id", "copy_id"]).agg(F.count(F.lit(1)).alias("copies"), *miss).withColumn("method", F.lit(method))
        out = one if out is None else out.unionByName(one)
    return out


@query
def chord_curves(spark, d):
    """Characteristic curves of the control family of vertical lines."""
    return rounded(hashing.characteristic(base_of(spark, d), hashing.curve_family(K_ARCS, kind="vertical_chords")).select("shape_id", "copy_id", "c1", "c2", "c3", "c4"))


@query
def hash_lookup(spark, d):
    hashed, family = hashed_base(spark, d)
    return rounded(hashing.hash_lookup(hashed, query_set(spark, d), family, 3).select("query_id", "place", "shape_id", "h"))


@query
def hash_neighbours(spark, d):
    hashed, family = hashed_base(spark, d)
    return rounded(hashing.hash_lookup(hashed, query_set(spark, d), family, 3, match="all", radius=1).select("query_id", "place", "shape_id", "h"))


@query
def hash_recall(spark, d):
    hashed, family = hashed_base(spark, d)
    return hashing.hash_recall(hashed, query_set(spark, d), family, 10)


@query
def arc_coverage(spark, d):
    return rounded(hashing.coverage(base_of(spark, d), hashing.curve_family(10)))


# -- layout -----------------------------------------------------------------------------------


def _sort_layout(how):
    def run(spark, d):
        return rounded(layout.sorted_layout(hashed_base(spark, d)[0], how))

    run.__name__ = f"layout_{how}"
    return query(run)


for _how in ("mean", "lex", "median", "none", "zorder"):
    _sort_layout(_how)


@query
def layout_greedy(spark, d):
    return rounded(layout.greedy_layout(hashed_base(spark, d)[0]))


@query
def block_stats(spark, d):
    return layout.block_stats(layout.sorted_layout(hashed_base(spark, d)[0], "mean"))


def layouts_of(spark, d, hows) -> DataFrame:
    """layout, shape_id, copy_id, block_id of several layouts, each made once."""
    hashed, out = hashed_base(spark, d)[0], None
    for h in hows:
        one = kept(spark, d, f"layout {h}", lambda: Scratch(spark, "io").save(layout.greedy_layout(hashed) if h == "greedy" else layout.sorted_layout(hashed, h)))  # noqa: B023
        one = one.withColumn("layout", F.lit(h))
        out = one if out is None else out.unionByName(one)
    return out


SORTED = ("mean", "lex", "median", "none")


def _io(spark, d, ks, buffers, hows=SORTED):
    trace = kept(spark, d, "trace", lambda: Scratch(spark, "io").save(layout.access_trace(hashed_base(spark, d)[0], query_set(spark, d), list(range(1, 11)))))
    misses = layout.io_count(trace, layouts_of(spark, d, hows), list(buffers), list(ks))
    return misses.groupBy("layout", "k", "buffer").agg(F.round(F.avg("misses"), 6).alias("mean_io"))


@query
def io_by_k(spark, d):
    return rounded(_io(spark, d, range(1, 11), [100]))


@query
def io_by_buffer(spark, d):
    return rounded(_io(spark, d, [2], [1, 2, 5, 10, 20, 50, 100]))


@query
def greedy_gain(spark, d):
    """k, best_sort, greedy, gain: block reads of the greedy layout against the best of the three sorts."""
    io = _io(spark, d, range(1, 11), [100], ("mean", "lex", "median", "greedy"))
    each = io.groupBy("k").agg(F.min(F.when(F.col("layout") != "greedy", F.col("mean_io"))).alias("best_sort"), F.max(F.when(F.col("layout") == "greedy", F.col("mean_io"))).alias("greedy"))
    return rounded(each.withColumn("gain", 1 - F.col("greedy") / F.col("best_sort")))


@query
def relayout_cost(spark, d):
    return layout.relayout_cost(hashed_base(spark, d)[0])


def _locality(spark, d, hows):
    hashed, out = hashed_base(spark, d)[0], None
    for how in hows:
        one = layout.neighbour_distance(hashed, layouts_of(spark, d, [how]).select("shape_id", "copy_id", "pos", "block_id")).select(F.lit(how).alias("layout"), "mean_h")
        out = one if out is None else out.unionByName(one)
    return rounded(out)


@query
def layout_locality(spark, d):
    return _locality(spark, d, SORTED)


@query
def greedy_locality(spark, d):
    return _locality(spark, d, ("mean", "greedy"))


# -- topology and algebra ---------------------------------------------------------------------


@query
def bbox_pairs(spark, d):
    return topology.box_pairs(a.part_boxes(spark, d)).select("image_id", "a_id", "b_id")


@query
def relations(spark, d):
    return topology.relate_boxes(a.part_boxes(spark, d))


@query
def polygon_relations(spark, d):
    return links_of(spark, d).groupBy("label").agg(F.count(F.lit(1)).alias("edges"))


@query
def image_graph_degrees(spark, d):
    return topology.degrees(topology.relate(a.part_boxes(spark, d)))


@query
def diameter_angles(spark, d):
    return rounded(links_of(spark, d).where("label = 'contain'"))


def polygons_of(spark, d) -> DataFrame:
    return kept(spark, d, "polygons", lambda: Scratch(spark, "polygons").save(a.order_polygons(spark, d)))


def links_of(spark, d) -> DataFrame:
    """Relations of the polygons with the angles of their diameters."""
    make = lambda: topology.with_angles(topology.relate(polygons_of(spark, d)), topology.diameters(polygons_of(spark, d)))
    return kept(spark, d, "links", lambda: Scratch(spark, "links").save(make()))


def engine(spark, d) -> Engine:
    polygons = polygons_of(spark, d)
    base = lambda: kept(spark, d, "polygon base", lambda: Scratch(spark, "polygons").save(normalise.normalise(polygons, ALPHA)))
    index = lambda: kept(spark, d, "polygon index", lambda: envelope.build_index(base()), lambda x: x.vertices)
    named = dict(zip("abcdefgh", read_queries(a.query_shapes(polygons, 8))))
    every = a.table(spark, d, "customer").select(F.col("c_custkey").alias("image_id"))
    return Engine(base, lambda: links_of(spark, d), every, named, 0.05, stats.Selectivity(every.count()), index, shapes=polygons, alpha=ALPHA)


@query
def similar_images(spark, d):
    return engine(spark, d).run("similar(a)")


@query
def contain_query(spark, d):
    return engine(spark, d).run("contain(a, b)")


@query
def overlap_query(spark, d):
    return engine(spark, d).run("overlap(a, b, any)")


@query
def overlap_query_both(spark, d):
    return engine(spark, d).run("overlap(a, b, any)", plan="both")


@query
def disjoint_query(spark, d):
    return engine(spark, d).run("disjoint(a, b)")


@query
def angle_query(spark, d):
    return engine(spark, d).run("contain(a, b, 0.785398, 0.4)")


@query
def overlap_angle_query(spark, d):
    return engine(spark, d).run("overlap(a, b, 0.785398, 0.2)")


@query
def sql_query(spark, d):
    return engine(spark, d).run_sql("similar(a) & ~overlap(b, c, any)")


@query
def complement_query(spark, d):
    return engine(spark, d).run("similar(a) & ~overlap(b, c, any)")


@query
def dnf_query(spark, d):
    return engine(spark, d).run("(similar(a) | similar(b)) & ~(similar(c) & ~similar(d))")


@query
def operator_selectivity(spark, d):
    e = engine(spark, d)
    e.learn()
    rows = [(*r[:5], round(float(r[5]), 6), r[6]) for r in e.explain("(similar(a) | overlap(b, c)) & ~similar(d)")]
    return spark.createDataFrame(rows, "term int, step int, operator string, complemented boolean, plan string, estimate double, actual long")


@query
def plan_quality(spark, d):
    """What each way of running an operator looks at, and which one was chosen before anything of it was known."""
    e, rows = engine(spark, d), []
    for text in ("overlap(a, b)", "contain(c, d)", "overlap(e, f)"):
        rows += [(text, *r) for r in e.measured(parse(text))]
    return spark.createDataFrame(rows, "operator string, plan string, vertices long, edges long, chosen boolean")


@query
def image_graphs(spark, d):
    """Edges of every image's stored graph, by label."""
    graph = topology.image_graph(links_of(spark, d).select("image_id", "src", "dst", "label"))
    return graph.select("image_id", F.explode("graph").alias("label", "es")).select("image_id", "label", F.size("es").cast("long").alias("edges"))


@query
def relations_grown(spark, d):
    """Relations kept up when images of odd number come in after the others: equal to relating everything at once."""
    polygons = polygons_of(spark, d).where("image_id <= 300")
    old, new = polygons.where("image_id % 2 = 0"), polygons.where("image_id % 2 = 1")
    return topology.grow(topology.relate(old), old, new).groupBy("label").agg(F.count(F.lit(1)).alias("edges"))


# -- statistics -------------------------------------------------------------------------------


def _sizes(spark, d, part=None):
    qs = query_set(spark, d, 40)
    base = base_of(spark, d)
    base = base if part is None else base.where(F.pmod("shape_id", F.lit(2)) == part)
    vs = spark.createDataFrame([(q.query_id, stats.significant(q)) for q in qs], "query_id long, vs double")
    found = envelope.shape_similar(base, qs, 0.06).groupBy("query_id").agg(F.count(F.lit(1)).alias("size"))
    return vs.join(found, "query_id", "left").select("query_id", "vs", F.coalesce("size", F.lit(0)).alias("size"))


@query
def selectivity_fit(spark, d):
    whole = stats.fit(_sizes(spark, d)).withColumn("base", F.lit("whole"))
    half = stats.fit(_sizes(spark, d, 0)).withColumn("base", F.lit("half"))
    return whole.unionByName(half)


@query
def selectivity_error(spark, d):
    state, rows = stats.Selectivity(0), []
    for r in sorted(_sizes(spark, d).collect(), key=lambda r: r["query_id"]):  # the query set
        est = state.estimate(r["vs"]) if state.seen else 0.0
        rows.append((r["query_id"], round(r["vs"], 6), r["size"], round(est, 6), round(stats.q_error(est, r["size"]), 6)))
        state.update(r["vs"], r["size"])
    return spark.createDataFrame(rows, "query_id long, vs double, size long, estimate double, q_error double")


# -- baselines and accuracy -------------------------------------------------------------------


def _noisy(spark, d, mode, amp):
    noisy = normalise.distort(a.query_shapes(shapes(spark, d), QUERIES), amp, mode)
    return base_of(spark, d), normalise.normalise(noisy, 0.0).where("copy_id = 0")


@query
def noise_recall(spark, d):
    """How often the undistorted original is the best match of a distorted query."""
    rows = []
    for mode, amp in (("jitter", 0.01), ("jitter", 0.05), ("insert", 0.02), ("drop", 0.0), ("corner", 0.02)):
        base, noisy = _noisy(spark, d, mode, amp)
        best = envelope.first_k(envelope.per_shape(envelope.brute_force(base, read_queries(noisy))), 1)
        rows.append((mode, amp, best.where("query_id = shape_id").count(), best.count()))
    return spark.createDataFrame(rows, "mode string, amp double, found long, asked long")


@query
def edge_pose_recall(spark, d):
    """The same corners, diameter poses against edge poses compared as vertex vectors."""
    base, noisy = _noisy(spark, d, "corner", 0.02)
    ours = envelope.first_k(envelope.per_shape(envelope.brute_force(base, read_queries(noisy))), 1).where("query_id = shape_id").count()
    vectors = baselines.edge_vectors(normalise.normalise_edges(shapes(spark, d)))
    asked = baselines.edge_vectors(normalise.normalise_edges(noisy)).where("copy_id = 0")
    edge = baselines.nearest_by_vector(vectors, asked, 1, "equal").where("query_id = shape_id").count()
    return spark.createDataFrame([("diameter", ours), ("edge", edge)], "pose string, found long")


@query
def baseline_features(spark, d):
    v = Scratch(spark, "features").save(baselines.feature_vector(posed_of(spark, d)))
    return rounded(baselines.nearest_by_vector(v, v.join(a.query_shapes(shapes(spark, d)).select("shape_id"), "shape_id", "left_semi"), 2))


def _cells(spark, d):
    posed = Scratch(spark, "cells").save(posed_of(spark, d))
    return posed, posed.join(a.query_shapes(shapes(spark, d)).select("shape_id"), "shape_id", "left_semi")


@query
def baseline_raster(spark, d):
    p, q = _cells(spark, d)
    return rounded(baselines.raster_jaccard(baselines.raster_cells(p), baselines.raster_cells(q), 2))


@query
def baseline_chamfer(spark, d):
    p, q = _cells(spark, d)
    return rounded(baselines.hierarchical_chamfer(p, q, 2))


@query
def baseline_segments(spark, d):
    p, _ = _cells(spark, d)
    return baselines.segment_signature(p).groupBy("signature").agg(F.count(F.lit(1)).alias("n")).groupBy("n").agg(F.count(F.lit(1)).alias("buckets"))


@query
def baseline_morphology(spark, d):
    p, q = _cells(spark, d)
    return rounded(baselines.morph_distance(baselines.raster_cells(p), baselines.raster_cells(q), 2))


@query
def measure_disagreement(spark, d):
    """Queries whose nearest other shape differs between the largest and the average distance."""
    p = pairs(spark, d).where("a_id <> b_id")
    one = lambda df, n: df.groupBy("b_id").agg(F.min_by("a_id", F.struct("h", "a_id")).alias(n))
    both = one(rounded(measures.hausdorff(p)), "by_max").join(one(rounded(measures.h_avg(p)), "by_mean"), "b_id")
    return both.agg(F.count(F.lit(1)).alias("queries"), F.sum((F.col("by_max") != F.col("by_mean")).cast("long")).alias("differ"))


def holders(documents: DataFrame, items: DataFrame) -> DataFrame:
    """query_id, item_id: an item and a document whose text contains the item's; the items are the stated, small set."""
    stated = [(r["item_id"], r["text"]) for r in items.where("text IS NOT NULL").collect()]

    def run(batches):
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                hit = [item for item, passage in stated if passage in text]
                if hit:
                    yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int64()), pa.array([doc] * len(hit), pa.int64())], ["query_id", "item_id"])

    return documents.where("text IS NOT NULL").mapInArrow(run, "query_id long, item_id long")


@query
def planted_retrieval(spark, d):
    """Benchmark items against document sentences: items asked, and precision and recall of the documents that have a sentence
    within tau of one of an item's, held to the documents whose text contains the item's."""
    pieces = kept(spark, d, "sentences", lambda: Scratch(spark, "sentences").save(a.document_sentences(spark, d).where("n_vertices >= 2")))
    base = kept(spark, d, "sentence base", lambda: Scratch(spark, "sentences").save(normalise.about_diameter(pieces)))
    asked = a.benchmark_sentences(spark, d)
    owner = asked.select(F.col("shape_id").alias("query_id"), F.col("image_id").alias("item"))
    qs, part = [], asked.withColumn("part", F.pmod("image_id", F.lit(8)))
    for k in range(8):  # the stated items, in eight sets
        qs += read_queries(part.where(F.col("part") == k).drop("part"))
    found = envelope.shape_similar_by_rows(base, qs, 0.002, 0.2).select("query_id", F.col("image_id").alias("doc"))
    found = found.join(owner, "query_id").groupBy("item", "doc").agg(F.count(F.lit(1)).alias("pieces"))
    place = F.row_number().over(W.partitionBy("item").orderBy(F.desc("pieces"), "doc"))
    answers = found.select(F.col("item").alias("query_id"), F.col("doc").alias("item_id"), place.alias("place"))
    truth = holders(a.table(spark, d, "documents").select("doc_id", "text"), a.table(spark, d, "benchmark").select("item_id", "text"))
    return rounded(metrics.retrieval_scores(answers, truth))


@query
def intended_rank(spark, d):
    """Rank of the undistorted original among all shapes, by measure, over jittered queries."""
    posed, noisy = posed_of(spark, d), normalise.distort(a.query_shapes(shapes(spark, d), QUERIES), 0.05, "jitter")
    p = measures.pair_rows(posed, normalise.normalise(noisy, 0.0).where("copy_id = 0"))
    out = None
    for name, df in (("largest", measures.hausdorff(p)), ("ranked", measures.ranked_hausdorff(p)), ("average", measures.h_avg(p)), ("median", measures.h_med(p))):
        scored = df.select(F.col("b_id").alias("query_id"), F.col("a_id").alias("item_id"), "h")
        ranks = metrics.rank_of(scored, scored.where("query_id = item_id").select("query_id", "item_id"))
        one = ranks.agg(F.round(F.avg("rank"), 6).alias("mean_rank"), F.sum((F.col("rank") == 1).cast("long")).alias("first"), F.count(F.lit(1)).alias("asked")).withColumn("measure", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query
def scaling(spark, d):
    """Vertices touched and rounds by the size of the base (a quarter, a half, all of its shapes), under the paper's width cap,
    with the exponent of the vertices over log n."""
    base, qs, rows = base_of(spark, d), query_set(spark, d), []
    for parts in (4, 2, 1):
        some = base.where(F.pmod("shape_id", F.lit(parts)) == 0)
        index = envelope.build_index(some) if parts > 1 else index_of(spark, d)
        seen = envelope.search(some, qs, index=index).rounds
        last = {r[0]: r for r in seen}
        rows.append((parts, index.copies, index.n, sum(r[3] for r in last.values()) / len(qs), sum(r[1] + 1 for r in last.values()) / len(qs)))
    exponent = metrics.growth_exponent([(math.log(r[2]), r[3]) for r in rows])
    return rounded(spark.createDataFrame([(*r, exponent) for r in rows], "part long, copies long, n long, vertices double, rounds double, exponent double"))


@query
def sketch_session(spark, d):
    """A drawn pair of shapes, turned and moved: its parts, each retrieved by envelope or else by hashing, over the placed polygons."""
    e = engine(spark, d)
    family = hashing.curve_family(K_ARCS)
    hashed = kept(spark, d, "polygons hashed", lambda: Scratch(spark, "hashed").save(hashing.characteristic(e.base, family)))
    turn = lambda q: ([(2 * x * math.cos(1) - 2 * y * math.sin(1), 2 * x * math.sin(1) + 2 * y * math.cos(1)) for x, y in q.pts], q.closed)
    drawn = sketch.from_sketch(spark, [turn(e.queries["a"]), turn(e.queries["b"])])
    found = hashing.cascade(e.base, hashed, list(drawn.queries.values()), family, 3, index=e.index)
    return rounded(found.select("query_id", "place", "shape_id", "h", "via"))


@query
def alpha_for_ten_copies(spark, d):
    return rounded(spark.createDataFrame([(normalise.calibrate_alpha(shapes(spark, d), 10.0),)], "alpha double"))


@query
def back_in_place(spark, d):
    """The base moved back by its inverse transforms: the largest distance of a vertex from where it was."""
    back = a.to_vertices(normalise.apply_transform(base_of(spark, d).where("copy_id = 0"))).select("shape_id", "vid", F.col("x").alias("bx"), F.col("y").alias("by"))
    both = a.to_vertices(shapes(spark, d)).join(back, ["shape_id", "vid"])
    return both.agg(F.count(F.lit(1)).alias("vertices"), F.round(F.max(g.pdist(F.col("x"), F.col("y"), F.col("bx"), F.col("by"))), 6).alias("off"))


@query
def text_join_shapes(spark, d):
    """Shapes of the conversation and star adapters by size, as a check of every source."""
    one = a.conversation_turns(spark, d).agg(F.count(F.lit(1)).alias("shapes"), F.sum(F.col("n_vertices").cast("long")).alias("vertices")).withColumn("source", F.lit("conversations"))
    two = a.embedding_stars(spark, d).agg(F.count(F.lit(1)).alias("shapes"), F.sum(F.col("n_vertices").cast("long")).alias("vertices")).withColumn("source", F.lit("embeddings"))
    return one.unionByName(two)


# -- surroundings -----------------------------------------------------------------------------


@query
def rollup_region(spark, d):
    s = a.order_profiles(spark, d)
    cust = a.table(spark, d, "customer").join(a.table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(a.table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return s.join(cust, F.col("image_id") == F.col("c_custkey")).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("shapes"), F.sum(F.col("n_vertices").cast("long")).alias("vertices"))


@query
def cube_segments(spark, d):
    cust = a.table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    o = a.table(spark, d, "orders").select("o_custkey", "o_orderstatus")
    return cust.join(o, F.col("c_custkey") == F.col("o_custkey")).cube("c_mktsegment", "o_orderstatus").agg(F.count(F.lit(1)).alias("orders"))


@query
def asof_events(spark, d):
    """Each event with the user's last purchase value before or at it."""
    e = a.table(spark, d, "events").select("event_id", "user_id", "ts", "event_type", "value")
    w = W.partitionBy("user_id").orderBy("ts").rowsBetween(W.unboundedPreceding, 0)
    return e.select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), True).over(w).alias("last_purchase"))


@query
def interval_orders(spark, d):
    """Pairs of a customer's orders at most 30 days apart: equal month buckets, then the exact test."""
    o = a.table(spark, d, "orders").select("o_orderkey", "o_custkey", F.datediff("o_orderdate", F.lit("1995-01-01")).alias("day"))
    one = o.select(F.col("o_orderkey").alias("x"), "o_custkey", F.col("day").alias("dx"), F.explode(F.array(F.floor(F.col("day") / 30), F.floor(F.col("day") / 30) + 1)).alias("b"))
    two = o.select(F.col("o_orderkey").alias("y"), F.col("o_custkey").alias("c"), F.col("day").alias("dy"), F.floor(F.col("day") / 30).alias("b2"))
    hit = one.join(two, (F.col("o_custkey") == F.col("c")) & (F.col("b") == F.col("b2")) & (F.col("x") != F.col("y"))).where("dy - dx BETWEEN 0 AND 30 AND (dy > dx OR x < y)")
    return hit.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("pairs"))


@query
def window_sessions(spark, d):
    e = a.table(spark, d, "events").select("user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"))
    w = W.partitionBy("user_id").orderBy("t")
    marked = e.withColumn("head", F.coalesce((F.col("t") - F.lag("t").over(w) > 3600).cast("int"), F.lit(1)))
    return marked.groupBy("user_id").agg(F.sum("head").cast("long").alias("sessions"), F.count(F.lit(1)).alias("events"))


@query
def set_ops(spark, d):
    c = a.table(spark, d, "customer").select(F.col("c_nationkey").cast("long").alias("k"))
    s = a.table(spark, d, "supplier").select(F.col("s_nationkey").cast("long").alias("k"))
    return c.intersect(s).withColumn("part", F.lit("both")).unionByName(c.subtract(s).withColumn("part", F.lit("only_customer")))


@query
def semi_anti(spark, d):
    o = a.table(spark, d, "orders").select("o_orderkey", "o_custkey")
    lines = a.table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    with_lines = o.join(lines, "o_orderkey", "left_semi").agg(F.count(F.lit(1)).alias("n")).withColumn("part", F.lit("semi"))
    return with_lines.unionByName(o.join(lines, "o_orderkey", "left_anti").agg(F.count(F.lit(1)).alias("n")).withColumn("part", F.lit("anti")))


@query
def json_props(spark, d):
    e = a.table(spark, d, "events").select("event_type", F.from_json("props", "k int").alias("p"))
    return e.groupBy("event_type").agg(F.sum(F.col("p.k").cast("long")).alias("k"), F.count(F.lit(1)).alias("n"))


@query
def text_polylines(spark, d):
    return rounded(a.document_sentences(spark, d).groupBy("image_id").agg(F.count(F.lit(1)).alias("pieces"), F.sum("n_vertices").alias("vertices")))


@query
def page_outline(spark, d):
    return rounded(a.page_outlines(spark, d).select("image_id", "n_vertices", F.array_max(F.transform("pts", lambda p: p["y"])).alias("deepest")))


@query
def stream_tumbling(spark, d):
    from contour.streaming import streams

    return streams.daily_points(spark, d)


@query
def stream_sessions(spark, d):
    from contour.streaming import streams

    return streams.session_polylines(spark, d)


@query
def stream_constant(spark, d):
    from contour.streaming import streams

    return streams.adapted_constants(spark, d)


@query
def stream_sliding(spark, d):
    from contour.streaming import streams

    return streams.sliding_points(spark, d)


@query
def grouping_sets(spark, d):
    a.table(spark, d, "orders").select("o_orderstatus", "o_orderpriority").createOrReplaceTempView("contour_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS orders FROM contour_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query
def lateral_longest(spark, d):
    """Each customer's two largest orders, by a lateral join."""
    o = a.table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice").alias("o")
    c = a.table(spark, d, "customer").select("c_custkey").alias("c")
    top = o.where(F.col("o.o_custkey") == F.col("c.c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(2).select("o_orderkey", "o_totalprice")
    return rounded(c.lateralJoin(top))


def queries() -> dict:
    return dict(REGISTRY)


def oracle_sql() -> dict:
    from contour.oracles import SQL

    return dict(SQL)


