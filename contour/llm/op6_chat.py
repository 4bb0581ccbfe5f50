"""Chat formatting with cumulative-snapshot collapse, in DataFrame functions only.

Chat logs often hold one conversation many times, each time with a few turns more.  Every
turn gets a rolling hash of the conversation up to and with it (two 64-bit sums of
position-salted turn hashes, kept as xor).  A conversation whose last hash is the hash of a
proper prefix of another is dropped by an anti-join; of equal conversations the one with the
smallest id stays.  What stays is rendered with a template.

Results for odd input: turns are ordered by (turn, role, text), nulls first, so repeated turn
numbers are defined; a null role renders as ``unknown`` and a null text as empty; rows with a
null conversation id form one conversation with a null id; an empty table gives no rows; extra
columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.scratch import Scratch

ROLE_OPEN, ROLE_CLOSE, END = "<|", "|>\n", "<|end|>\n"


def render_turn(role: Column, text: Column) -> Column:
    return F.concat(F.lit(ROLE_OPEN), F.coalesce(role, F.lit("unknown")), F.lit(ROLE_CLOSE), F.coalesce(text, F.lit("")), F.lit(END))


def rolling(turns: DataFrame) -> DataFrame:
    """conv_id, pos (1..n), a, b (the prefix hash up to pos), n (turns of the conversation)."""
    order = [F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first()]
    placed = turns.select(
        "conv_id", F.row_number().over(W.partitionBy("conv_id").orderBy(*order)).alias("pos"),
        F.xxhash64(F.coalesce("role", F.lit("unknown")), F.lit("\x00"), F.coalesce("text", F.lit(""))).alias("h"),
    )
    upto = W.partitionBy("conv_id").orderBy("pos").rowsBetween(W.unboundedPreceding, W.currentRow)
    return placed.select(
        "conv_id", "pos",
        F.expr("bit_xor(xxhash64(pos, h))").over(upto).alias("a"),
        F.expr("bit_xor(xxhash64(h, pos, 17L))").over(upto).alias("b"),
        F.count(F.lit(1)).over(W.partitionBy("conv_id")).alias("n"),
    )


def maximal(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns, n_same of the conversations that stay; turns needs conv_id, turn, role, text.

    n_same is how many equal conversations the row stands for, itself included.
    """
    steps = Scratch(turns.sparkSession, "chat").save(rolling(turns))
    whole = steps.where("pos = n").groupBy("n", "a", "b").agg(F.min("conv_id").alias("conv_id"), F.count(F.lit(1)).alias("n_same"))
    inner = steps.where("pos < n").select("pos", "a", "b").distinct()
    kept = whole.join(inner, (whole["n"] == inner["pos"]) & (whole["a"] == inner["a"]) & (whole["b"] == inner["b"]), "left_anti")
    return kept.select("conv_id", F.col("n").alias("n_turns"), "n_same")


def format_chats(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns, n_same, rendered for every maximal conversation."""
    kept = maximal(turns)
    renamed = kept.withColumnRenamed("conv_id", "k_id")
    mine = turns.join(renamed, turns["conv_id"].eqNullSafe(renamed["k_id"]))
    item = F.struct("turn", "role", "text")
    lines = F.transform(F.array_sort(F.collect_list(item), _by_turn), lambda s: render_turn(s["role"], s["text"]))
    return mine.groupBy("conv_id").agg(F.first("n_turns").alias("n_turns"), F.first("n_same").alias("n_same"), F.array_join(lines, "").alias("rendered"))


def _by_turn(x: Column, y: Column) -> Column:
    """Order of two turns: turn, role, text, nulls first."""
    out = F.lit(0)
    for name in ("text", "role", "turn"):
        a, b = x[name], y[name]
        one = F.when(a.isNull() & b.isNull(), out).when(a.isNull(), -1).when(b.isNull(), 1).when(a < b, -1).when(a > b, 1).otherwise(out)
        out = one
    return out


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    return format_chats(turns).select("conv_id", F.col("n_turns").cast("long").alias("n_turns"), "n_same", F.sha2("rendered", 256).alias("rendered_sha256"), F.length("rendered").cast("long").alias("n_chars"))


SQL = """
WITH t AS (SELECT conv_id, turn, role, text, '<|' || coalesce(role, 'unknown') || '|>' || chr(10) || coalesce(text, '') || '<|end|>' || chr(10) AS line FROM conversations),
c AS (SELECT conv_id, count(*) AS n, list(line ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS ls FROM t GROUP BY conv_id),
u AS (SELECT min(conv_id) AS conv_id, n, count(*) AS n_same, ls FROM c GROUP BY n, ls),
k AS (SELECT * FROM u WHERE NOT EXISTS (SELECT 1 FROM u AS o WHERE o.n > u.n AND o.ls[1] = u.ls[1] AND list_slice(o.ls, 1, u.n) = u.ls))
SELECT conv_id, n::BIGINT AS n_turns, n_same::BIGINT AS n_same, sha256(array_to_string(ls, '')) AS rendered_sha256, length(array_to_string(ls, ''))::BIGINT AS n_chars FROM k
"""
