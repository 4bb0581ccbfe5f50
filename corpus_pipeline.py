"""A corpus pipeline of five stages, each one operator of contour.llm over whole texts.

Language ID drops documents without a language; the Jaccard join keeps one document, that of
the smallest id, of each group of near copies; the secret scan masks what it finds; mixing repeats or leaves out documents
by source weight; the tokenizer encodes what is left and checks that it decodes.
"""

from __future__ import annotations

from contour import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.llm import op2_langid, op4_mixing, op5_jaccard, op8_secrets, op10_bpe
from contour.scratch import Scratch

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
NEAR_WIDTH, NEAR_PERCENT = 5, 80  # 3 and 90 bind the op5 query only


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with letters, whose prediction becomes their language; the others go.

    Profiles are fitted on the labelled documents of this input.
    """
    profiles = op2_langid.fit_profiles(docs.select("doc_id", "text", "lang"))
    kept = op2_langid.annotate(docs, profiles).where("lang_pred <> 'und'")
    return kept.select("doc_id", "text", F.col("lang_pred").alias("lang"), "source", "n_chars")


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of like texts: the one with the smallest id.

    Documents are told apart by id and text: different texts under one id, or under none, stay
    unless they are near copies.  Known ids come before null ones, then text hashes decide; of
    rows with the same id and text the first by the other columns stays.
    """
    row = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", F.xxhash64("text").alias("hash"), F.xxhash64(F.lit(1), "text").alias("other"))
    keyed = docs.withColumn("row", row)
    groups = op5_jaccard.similar_components(keyed.select("row", "text"), "row", width=NEAR_WIDTH, percent=NEAR_PERCENT)
    scratch = Scratch(spark, "copies")
    told = scratch.save(groups.groupBy(F.col("doc_id").alias("k_row")).agg(F.first("component_id").alias("c_row"), F.count(F.lit(1)).alias("n")))
    stays = F.col("k_row").eqNullSafe(F.col("c_row"))
    # what goes and what is there more than once is little: whole rows are not regrouped for it
    same = F.col("row") == F.col("k_row")
    twice = told.where(stays & (F.col("n") > 1)).select("k_row")
    once = keyed.join(told.where(~stays | (F.col("n") > 1)).select("k_row"), same, "left_anti").select(*COLUMNS)
    again = keyed.join(twice, same, "left_semi")
    again = again.groupBy("row").agg(F.min(F.struct("source", "lang", "n_chars", "doc_id", "text")).alias("d")).select(*(F.col(f"d.{c}").alias(c) for c in COLUMNS))
    return once.unionByName(again)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, with the secrets in its text masked."""
    found, _ = op8_secrets.scan_incremental(docs.select("doc_id", "text"))
    hits = found.where(F.size("spans") > 0).select(F.col("id").alias("h_id"), "spans")
    masked = docs.join(hits, F.col("doc_id") == F.col("h_id"), "left")
    text = F.when(F.col("spans").isNull(), F.col("text")).otherwise(op8_secrets.redact(F.col("text"), F.col("spans")))
    return masked.select("doc_id", text.alias("text"), "lang", "source", F.length(text).cast("long").alias("n_chars"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it: 0, 1 or 2 rows."""
    mixed = op4_mixing.take(docs)
    return mixed.select(*COLUMNS)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and the digests of ids and decoded bytes, a row for every row of docs."""
    return op10_bpe.round_trip(docs.select("doc_id", "text"), _tokenizer_assets.path(op10_bpe.RANKS))


STAGES = [
    ("language", language),
    ("near_copies", near_copies),
    ("secrets", secrets),
    ("mixture", mixture),
    ("tokens", tokens),
]

ORACLE_SQL = None  # tokens and language profiles are beyond SQL; tests hold run() against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scratch = Scratch(spark, "pipeline")
    for name, stage in STAGES[:-1]:
        docs = scratch.save(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)


def queries() -> dict:
    return {"pipeline": run}


def oracle_sql() -> dict:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
