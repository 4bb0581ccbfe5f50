"""Mixing sources to target weights by hash-threshold histograms.

Every document has a fixed 60-bit key from its id and text.  A source's mix is "all
documents whose key is below the source's threshold", so budgets are nested: a larger budget
only adds documents.  Thresholds come from histograms of words by (source, key bucket);
only the bucket that the budget falls into is split again, until it holds a single key.
No row is sorted and nothing larger than one row per source (bounded by MAX_SOURCES)
reaches the driver.

Results for odd input: null text has size 0; a null source is a source of its own, after all
others; null ids are allowed; repeated rows share a key and are taken or left together; an
empty table gives an empty mix; columns beyond the three that are named are not read.
"""

from __future__ import annotations

from collections.abc import Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.scratch import Scratch

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SHARE, CAP = 1.5, 2
LEVEL_BITS, KEY_BITS = 10, 60
MAX_SOURCES = 200_000


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def mix_key(doc_id: Column, text: Column) -> Column:
    """60 bits of an md5 over id and text; the same on every run and engine."""
    joined = F.concat(F.coalesce(doc_id.cast("string"), F.lit("")), F.lit(":"), F.coalesce(text, F.lit("")))
    return F.conv(F.substring(F.md5(joined), 1, KEY_BITS // 4), 16, 10).cast("long")


def water_fill(sizes: Sequence[float], weights: Sequence[float], total: float, cap: float = CAP) -> list[float]:
    """Shares of total by weight, none above cap times its size; what is cut is shared again by weight."""
    target, live, left = [0.0] * len(sizes), set(range(len(sizes))), float(total)
    while live:
        unit = left / sum(weights[i] for i in live)
        over = [i for i in live if unit * weights[i] > cap * sizes[i]]
        if not over:
            for i in live:
                target[i] = unit * weights[i]
            break
        for i in over:
            target[i] = float(cap * sizes[i])
            left -= target[i]
        live -= set(over)
        left = max(left, 0.0)
    return target


def _local(spark: SparkSession, rows: list[tuple], columns: dict[str, pa.DataType]) -> DataFrame:
    """A table of the driver's rows, by Arrow: plain rows would start a second set of Python workers on the executors, which stay on."""
    values = zip(*rows) if rows else [()] * len(columns)
    return spark.createDataFrame(pa.table([pa.array(v, kind) for v, kind in zip(values, columns.values())], names=list(columns)))


def source_targets(sized: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = SHARE, cap: float = CAP) -> list[tuple]:
    """(source, words, target) by code point, null last.  One row per source; more than MAX_SOURCES is an error."""
    rows = sized.groupBy("source").agg(F.sum("size").alias("words")).limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"over {MAX_SOURCES} sources; mix groups of sources instead")
    rows.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode()))
    sizes = [r["words"] for r in rows]
    targets = water_fill(sizes, [weights[i % len(weights)] for i in range(len(rows))], share * sum(sizes), cap)
    return [(r["source"], r["words"], t) for r, t in zip(rows, targets)]


def find_thresholds(sized: DataFrame, plan: list[tuple], level_bits: int = LEVEL_BITS) -> list[tuple]:
    """(source, whole, threshold): take a document whole times, and once more if its key is below threshold.

    plan holds (source, words, target).  Each level sums words by source and the next
    level_bits of the key inside the boundary buckets alone; the last boundary, one key, goes
    to the side that brings the source nearer its target.
    """
    spark = sized.sparkSession
    state = {}
    for source, words, target in plan:
        whole = int(target // words) if words else 0
        state[source] = {"whole": whole, "need": target - whole * words, "low": 0, "done": not words}
    bits = KEY_BITS
    while bits > 0 and not all(s["done"] for s in state.values()):
        step = min(level_bits, bits)
        bits -= step
        open_rows = [(k, s["low"], s["low"] + (1 << (bits + step))) for k, s in state.items() if not s["done"]]
        bounds = _local(spark, open_rows, {"b_source": pa.string(), "lo": pa.int64(), "hi": pa.int64()})
        inside = sized.join(F.broadcast(bounds), sized["source"].eqNullSafe(bounds["b_source"]) & (sized["key"] >= F.col("lo")) & (sized["key"] < F.col("hi")))
        cells = (
            inside.groupBy("source", F.shiftright("key", bits).alias("bucket"))
            .agg(F.sum("size").alias("words"), F.min("key").alias("first"), F.max("key").alias("last"))
            .where("words > 0")
            .collect()
        )  # at most 2**level_bits rows a source
        by = {}
        for c in cells:
            by.setdefault(c["source"], []).append(c)
        for source, s in state.items():
            if s["done"]:
                continue
            s["done"] = True
            for c in sorted(by.get(source, []), key=lambda c: c["bucket"]):
                if c["words"] <= s["need"]:
                    s["need"] -= c["words"]
                    s["low"] = (c["bucket"] + 1) << bits
                    continue
                s["low"] = c["bucket"] << bits
                if c["first"] == c["last"]:
                    s["low"] = c["first"] if c["words"] - s["need"] >= s["need"] else c["first"] + 1
                else:
                    s["done"] = False
                break
    return [(k, s["whole"], s["low"]) for k, s in state.items()]


def with_keys(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    return docs.select(
        F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"),
        n_words(F.col(text_col)).alias("size"), mix_key(F.col(id_col), F.col(text_col)).alias("key"),
    )


def mix_sources(docs: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = SHARE, cap: int = CAP) -> DataFrame:
    """doc_id, source, size, source_size, target, taken for every row of docs.

    docs needs doc_id, text and source.  taken is 0, 1 or 2 times size (up to cap).
    """
    spark = docs.sparkSession
    sized = Scratch(spark, "mix").save(with_keys(docs))
    plan = source_targets(sized, weights, share, cap)
    cuts = {k: (w, low) for k, w, low in find_thresholds(sized, plan)}
    table = _local(
        spark, [(s, int(n), float(t), *map(int, cuts[s])) for s, n, t in plan],
        {"m_source": pa.string(), "source_size": pa.int64(), "target": pa.float64(), "whole": pa.int64(), "threshold": pa.int64()},
    )
    times = F.col("whole") + (F.col("key") < F.col("threshold")).cast("long")
    return sized.join(F.broadcast(table), sized["source"].eqNullSafe(table["m_source"]), "left").select(
        "doc_id", "source", "size", "source_size", "target", (F.col("size") * times).alias("taken"),
    )


def take(docs: DataFrame, weights: Sequence[float] = WEIGHTS, share: float = SHARE, cap: int = CAP) -> DataFrame:
    """The rows of docs that the mix takes, each as often as it takes them; all columns kept.

    Sizes and keys are recomputed from the row itself, so texts are not joined or shuffled.
    """
    spark = docs.sparkSession
    sized = Scratch(spark, "mix").save(with_keys(docs))
    plan = source_targets(sized, weights, share, cap)
    cuts = find_thresholds(sized, plan)
    table = _local(spark, [(k, int(w), int(low)) for k, w, low in cuts], {"m_source": pa.string(), "m_whole": pa.int64(), "m_threshold": pa.int64()})
    found = docs.join(F.broadcast(table), docs["source"].cast("string").eqNullSafe(table["m_source"]))
    times = F.col("m_whole") + (mix_key(docs["doc_id"], docs["text"]) < F.col("m_threshold")).cast("long")
    repeated = found.withColumn("m_times", times).where("m_times > 0").withColumn("m_turn", F.explode(F.sequence(F.lit(1), F.col("m_times").cast("int"))))
    return repeated.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return mix_sources(docs).select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), "taken")


SQL = r"""
WITH RECURSIVE sized AS (
  SELECT doc_id, source, row_number() OVER () AS rid,
         length(regexp_replace(regexp_replace(coalesce(text, ''), '[^\x20\x09-\x0D]+', 'x', 'g'), '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '') || ':' || coalesce(text, '')), 1, 15))::BIGINT AS k
  FROM documents),
src AS (SELECT source, sum(size)::DOUBLE AS n FROM sized GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5e0 WHEN 1 THEN 2e0 ELSE 1e0 END AS wt FROM src),
r AS (SELECT *, 2e0 * n / wt AS ratio FROM w),
c AS (SELECT *, coalesce(sum(2e0 * n) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped,
             sum(wt) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS wleft,
             (SELECT sum(n) FROM src) * 1.5e0 AS total FROM r),
lam AS (SELECT arg_min((total - capped) / wleft, ratio) FILTER (WHERE (total - capped) / wleft <= ratio) AS unit FROM c),
tgt AS (SELECT source, n::BIGINT AS source_size, least(2e0 * n, coalesce(unit, 0) * wt) AS target FROM w, lam),
need AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM tgt),
per_key AS (SELECT source, k, sum(size) AS size FROM sized GROUP BY source, k HAVING sum(size) > 0),
run AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY k) AS upto FROM per_key),
pick AS (
  SELECT run.source, run.k FROM run JOIN need ON run.source IS NOT DISTINCT FROM need.source
  WHERE upto <= target - whole * source_size
     OR (upto - size < target - whole * source_size AND upto - (target - whole * source_size) < (target - whole * source_size) - (upto - size)))
SELECT s.doc_id, s.size, n.source_size, round(n.target, 6) AS target,
       (s.size * (n.whole + CASE WHEN p.k IS NULL THEN 0 ELSE 1 END))::BIGINT AS taken
FROM sized s JOIN need n ON s.source IS NOT DISTINCT FROM n.source
LEFT JOIN pick p ON p.source IS NOT DISTINCT FROM s.source AND p.k = s.k
"""
