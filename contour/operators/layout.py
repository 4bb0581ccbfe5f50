"""External layouts of the shape base, and the block reads a query costs under them."""

from __future__ import annotations

import time
from collections import OrderedDict

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.functions import kernel
from contour.operators import measures as m
from contour.operators.envelope import Query, brute_force, first_k
from contour.scratch import Scratch

CAPACITY, LOOKBACK, GREEDY_GROUP = 5, 5, 500


def mean_key() -> Column:
    """Rounded mean of the four arcs (halves up)."""
    return F.floor((F.col("c1") + F.col("c2") + F.col("c3") + F.col("c4")) / 4 + 0.5).cast("int")


def median_key() -> Column:
    """Of the two middle arcs the one nearer the mean; the lower on ties."""
    s = F.array_sort(F.array("c1", "c2", "c3", "c4"))
    avg = (F.col("c1") + F.col("c2") + F.col("c3") + F.col("c4")) / 4
    low, high = F.get(s, 1), F.get(s, 2)
    return F.when(F.abs(low - avg) <= F.abs(high - avg), low).otherwise(high)


def zorder_key(bits: int = 10) -> Column:
    """Interleaved bits of the copy's mean vertex, scaled to the pose's domain."""
    mean = lambda k: F.aggregate("pts", F.lit(0.0), lambda s, p: s + p[k]) / F.size("pts")
    cell = lambda v: F.greatest(F.lit(0), F.least(F.lit((1 << bits) - 1), F.floor((v + 1) / 3 * (1 << bits)))).cast("long")
    x, y = cell(mean("x")), cell(mean("y"))
    out = F.lit(0).cast("long")
    for b in range(bits):
        out = out + F.shiftleft(F.shiftright(x, b).bitwiseAND(F.lit(1)), 2 * b) + F.shiftleft(F.shiftright(y, b).bitwiseAND(F.lit(1)), 2 * b + 1)
    return out


SORTS = {
    "mean": lambda: [mean_key()],
    "lex": lambda: [F.col("c1"), F.col("c2"), F.col("c3"), F.col("c4")],
    "median": lambda: [median_key()],
    "none": lambda: [F.pmod(F.col("shape_id") * 7919 + F.col("copy_id") * 104729, F.lit(1_000_003))],
    "zorder": lambda: [zorder_key()],
}


def positions(rows: DataFrame, keys: list[str]) -> DataFrame:
    """rows with pos 0..N-1 in the order of keys: range partitions, local places, and offsets of the partitions.

    Only one count a partition reaches the driver; no window spans the table.
    """
    spark = rows.sparkSession
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    spread = rows.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)
    local = spread.withColumn("_part", F.spark_partition_id()).withColumn("_id", F.monotonically_increasing_id())
    local = Scratch(spark, "layout").save(local.withColumn("_place", F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))))
    sizes = local.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect()
    offset, starts = 0, []
    for r in sorted(sizes, key=lambda r: r["_part"]):
        starts.append((r["_part"], offset))
        offset += r["n"]
    at = spark.createDataFrame(starts or [(0, 0)], "_part int, _start long")
    return local.join(F.broadcast(at), "_part").withColumn("pos", F.col("_start") + F.col("_place")).drop("_part", "_id", "_place", "_start")


def sorted_layout(hashed: DataFrame, how: str, capacity: int = CAPACITY) -> DataFrame:
    """shape_id, copy_id, pos, block_id: copies in the order of a key, ties by id."""
    keys = {f"k{i}": c for i, c in enumerate(SORTS[how]())}
    rows = hashed.withColumns(keys).select("shape_id", "copy_id", *keys)
    return assign_blocks(positions(rows, [*keys, "shape_id", "copy_id"]), capacity).select("shape_id", "copy_id", "pos", "block_id")


def assign_blocks(layout: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    return layout.withColumn("block_id", F.floor(F.col("pos") / capacity).cast("long"))


def pairwise_averages(xy: np.ndarray, off: np.ndarray, closed: np.ndarray) -> np.ndarray:
    """h[a, b]: the vertex average from copy a to copy b, for all copies of a run."""
    segments, s_off = kernel.ring_edges(xy, off, closed)
    out = np.empty((len(off) - 1, len(off) - 1))
    for i, j in kernel.row_blocks(off, max(1, 4 * kernel.BLOCK // max(len(segments), 1))):
        out[i:j] = kernel.row_means(kernel.to_sets(xy[off[i] : off[j]], segments, s_off[:-1]), off[i : j + 1] - off[i])
    return out


def greedy_order(h: np.ndarray, capacity: int = CAPACITY, lookback: int = LOOKBACK) -> list[int]:
    """Fill blocks by h[a, b]: the first copy of a block is nearest to the first copies of the last blocks, the others to their block."""
    left = np.ones(len(h), bool)
    order: list[int] = []
    firsts: list[int] = []
    for place in range(len(h)):
        at = place % capacity
        anchors = order[-at:] if at else firsts[-lookback:]
        cost = np.where(left, h[:, anchors].sum(1), np.inf)  # without anchors the first copy of the run
        pick = int(cost.argmin())
        if not at:
            firsts.append(pick)
        order.append(pick)
        left[pick] = False
    return order


def greedy_layout(hashed: DataFrame, capacity: int = CAPACITY, lookback: int = LOOKBACK, group: int = GREEDY_GROUP) -> DataFrame:
    """shape_id, copy_id, pos, block_id by local optimisation inside runs of group copies of the mean-key order.

    Blocks are chosen by the average distance itself.  The choice of a copy depends on all earlier ones, so it is sequential inside a run; runs
    are bounded and independent, which keeps the whole linear in the base.
    """
    keyed = hashed.withColumn("k0", mean_key()).select("shape_id", "copy_id", "k0", "closed", "pts")
    rows = positions(keyed, ["k0", "shape_id", "copy_id"]).withColumn("run", F.floor(F.col("pos") / group).cast("long"))

    def run(whole: pa.Table) -> pa.Table:
        whole = whole.sort_by("pos").combine_chunks()
        xy, off = kernel.points(whole.column("pts").combine_chunks())
        order = greedy_order(pairwise_averages(xy, off, np.asarray(whole.column("closed").combine_chunks())), capacity, lookback)
        out = whole.select(["shape_id", "copy_id"]).take(pa.array(order))
        start = whole.column("pos")[0].as_py()
        return out.append_column("pos", pa.array(np.arange(start, start + len(order)), pa.int64()))

    # few bytes but much work a run: not to be coalesced into one task
    dealt = rows.select("run", "pos", "shape_id", "copy_id", "closed", "pts").repartition(int(hashed.sparkSession.conf.get("spark.sql.shuffle.partitions")), "run")
    found = dealt.groupBy("run").applyInArrow(run, "shape_id long, copy_id int, pos long")
    return assign_blocks(found, capacity).select("shape_id", "copy_id", "pos", "block_id")


def access_trace(base: DataFrame, queries: list[Query], ks: list[int], width: float = 0.01, share: float = 0.8) -> DataFrame:
    """query_id, ring, h, shape_id, copy_id, k_min: copies in the order (ring, h, ids) in which a query reads them.

    A copy is read in the first envelope, of a multiple of width, that holds share of its vertices.  The trace for k
    are the rows with k_min <= k: reading ends with the ring in which the k-th shape is found.
    """
    scratch = Scratch(base.sparkSession, "trace")
    rows = brute_force(base, queries, share)
    placed = scratch.save(rows.select("query_id", "shape_id", "copy_id", F.round("h", 9).alias("h"), F.ceil(F.col("enters") / width - 1e-9).cast("long").alias("ring")))
    best = placed.groupBy("query_id", "shape_id").agg(F.min("h").alias("h"))
    kth = first_k(best, max(ks)).where(F.col("place").isin(list(ks))).select(F.col("query_id").alias("q"), F.col("place").alias("k"), F.col("h").alias("kth"))
    last = placed.join(F.broadcast(kth), (F.col("query_id") == F.col("q")) & (F.col("h") <= F.col("kth"))).groupBy("q", "k").agg(F.max("ring").alias("until"))
    ends = last.groupBy("q").agg(F.array_sort(F.collect_list(F.struct("k", "until"))).alias("ends"), F.max("until").alias("furthest"))  # a row a query, an entry a k
    near = placed.join(F.broadcast(ends), F.col("query_id") == F.col("q")).where("ring <= furthest")
    return near.select("query_id", "ring", "h", "shape_id", "copy_id", F.get(F.filter("ends", lambda e: e["until"] >= F.col("ring")), 0)["k"].alias("k_min"))


def lru_misses(blocks: list[int], buffers: list[int]) -> list[int]:
    """Misses of an initially empty least-recently-used buffer of each size."""
    out = []
    for size in buffers:
        held: OrderedDict[int, None] = OrderedDict()
        missed = 0
        for b in blocks:
            if b in held:
                held.move_to_end(b)
                continue
            missed += 1
            held[b] = None
            if len(held) > size:
                held.popitem(last=False)
        out.append(missed)
    return out


def stack_distances(blocks: list[int]) -> list[int]:
    """For each access the number of distinct blocks since the last access of the same block; -1 at first."""
    last: dict[int, int] = {}
    n = len(blocks)
    tree = [0] * (n + 1)

    def add(i: int, v: int) -> None:
        i += 1
        while i <= n:
            tree[i] += v
            i += i & -i

    def upto(i: int) -> int:
        s = 0
        while i > 0:
            s += tree[i]
            i -= i & -i
        return s

    out = []
    for t, b in enumerate(blocks):
        if b in last:
            out.append(upto(t) - upto(last[b] + 1))
            add(last[b], -1)
        else:
            out.append(-1)
        add(t, 1)
        last[b] = t
    return out


def io_count(trace: DataFrame, layouts: DataFrame, buffers: list[int], ks: list[int]) -> DataFrame:
    """layout, query_id, k, buffer, misses: every k and buffer size from one pass over a query's trace under a layout.

    layouts: layout, shape_id, copy_id, block_id.  A group holds what one query reads before it is answered.
    """
    rows = trace.join(layouts.select("layout", "shape_id", "copy_id", "block_id"), ["shape_id", "copy_id"]).select("layout", "query_id", "ring", "h", "shape_id", "copy_id", "k_min", "block_id")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["ring", "h", "shape_id", "copy_id"])
        d = np.array(stack_distances(pdf.block_id.tolist()))
        reads = [(k, b, d[: int((pdf.k_min <= k).sum())]) for k in ks for b in buffers]
        return pd.DataFrame(
            {"layout": pdf.layout.iloc[0], "query_id": pdf.query_id.iloc[0], "k": [r[0] for r in reads], "buffer": [r[1] for r in reads], "misses": [int(((r[2] < 0) | (r[2] >= r[1])).sum()) for r in reads]}
        )

    return rows.groupBy("layout", "query_id").applyInPandas(run, "layout string, query_id long, k long, buffer long, misses long")


def relayout_cost(hashed: DataFrame, hows: tuple[str, ...] = ("mean", "lex", "median", "greedy")) -> DataFrame:
    """layout, copies, blocks, moved, seconds: what laying the base out anew costs.

    moved counts the copies that change their block against insertion order; seconds are wall time of this run.
    """
    spark, rows = hashed.sparkSession, []
    scratch = Scratch(spark, "relayout")
    old = scratch.save(sorted_layout(hashed, "none")).select("shape_id", "copy_id", F.col("block_id").alias("old"))
    for how in hows:
        began = time.time()
        new = scratch.save(greedy_layout(hashed) if how == "greedy" else sorted_layout(hashed, how))
        spent = time.time() - began
        told = new.join(old, ["shape_id", "copy_id"]).agg(F.count(F.lit(1)).alias("copies"), F.count_distinct("block_id").alias("blocks"), F.sum((F.col("block_id") != F.col("old")).cast("long")).alias("moved")).first()
        rows.append((how, told["copies"], told["blocks"], told["moved"] or 0, round(spent, 3)))
    return spark.createDataFrame(rows, "layout string, copies long, blocks long, moved long, seconds double")


def neighbour_distance(hashed: DataFrame, layout: DataFrame) -> DataFrame:
    """Mean average distance between copies that are neighbours in a block."""
    rows = layout.join(hashed.select("shape_id", "copy_id", "pts", "closed"), ["shape_id", "copy_id"])
    before = W.partitionBy("block_id").orderBy("pos")
    pairs = rows.select(
        F.col("shape_id").alias("a_id"), F.col("pts").alias("a_pts"), F.col("closed").alias("a_closed"),
        F.lag("shape_id").over(before).alias("b_id"), F.lag("pts").over(before).alias("b_pts"), F.lag("closed").over(before).alias("b_closed"),
    ).where("b_id IS NOT NULL")
    return m.h_avg(pairs).agg(F.round(F.avg("h"), 6).alias("mean_h"))


def write_grid_index(vertices: DataFrame, path: str, coarse: int = 8) -> None:
    """Vertices in directories by coarse cell, sorted by fine cell, so that scans skip files and row groups."""
    keyed = vertices.withColumn("cx", F.floor(F.col("gx") / coarse).cast("int")).withColumn("cy", F.floor(F.col("gy") / coarse).cast("int"))
    keyed.repartition("cx", "cy").sortWithinPartitions("cx", "cy", "gx", "gy").write.mode("overwrite").partitionBy("cx", "cy").parquet(path)


def block_stats(layout: DataFrame) -> DataFrame:
    """blocks, copies, kilobytes at 1 KB a block."""
    return layout.agg(F.count_distinct("block_id").alias("blocks"), F.count(F.lit(1)).alias("copies")).withColumn("kb", F.col("blocks"))


