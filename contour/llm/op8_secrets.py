"""Secret scans with an incremental blob ledger, in DataFrame functions only.

A document version is named by the sha-256 of its text.  The ledger remembers which
(blob, rule version) pairs were scanned; a run scans only texts whose pair is new, each
distinct text once, and joins the findings back to every path that holds the text.

Match positions come from two built-ins: regexp_extract_all gives the matches, split by the
same pattern gives the gaps between them, and running sums of both lengths are offsets.

Results for odd input: null text is the empty text; ids may be null or repeated; an empty
table gives no rows; columns beyond id and text are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.scratch import Scratch


@dataclass(frozen=True)
class Rule:
    """A pattern, the group whose length is tested, its least length, and a cheap test that every match passes."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    base: bool = True


# The kinds and their patterns, in listed order.
RULES = (
    Rule("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", 0, 1, False),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 1, False),
)
RULES_VERSION = "2"

SPAN = "array<struct<start:int,rank:int,kind:string,end:int>>"


def find_spans(text: Column, rule: Rule, rank: int) -> Column:
    """Leftmost non-overlapping matches of a rule as (start, rank, kind, end), code points, end exclusive."""
    hits = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(0))
    tested = F.regexp_extract_all(text, F.lit(rule.pattern), F.lit(rule.group)) if rule.group else hits
    gaps = F.split(text, rule.pattern, -1)
    pairs = F.zip_with(
        F.zip_with(F.slice(gaps, 1, F.size(hits)), hits, lambda g, h: F.struct(F.length(g).alias("gap"), F.length(h).alias("n"))),
        tested, lambda p, t: F.struct(p["gap"].alias("gap"), p["n"].alias("n"), (F.length(t) >= rule.least).alias("ok")),
    )
    start = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("found"))

    def step(acc: Column, p: Column) -> Column:
        s = acc["at"] + p["gap"]
        e = s + p["n"]
        one = F.array(F.struct(s.alias("start"), F.lit(rank).alias("rank"), F.lit(rule.kind).alias("kind"), e.alias("end")))
        return F.struct(e.alias("at"), F.when(p["ok"], F.concat(acc["found"], one)).otherwise(acc["found"]).alias("found"))

    return F.when(text.rlike(rule.pattern), F.aggregate(pairs, start, step, lambda a: a["found"])).otherwise(F.array().cast(SPAN))


def scan_blobs(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """sha, spans (ordered by start, then rule order) for rows of sha, text."""
    found = [find_spans(F.col("text"), r, i) for i, r in enumerate(rules)]
    return blobs.select("sha", F.array_sort(F.concat(*found)).alias("spans"))


def blob_id(text: Column) -> Column:
    return F.sha2(F.coalesce(text, F.lit("")), 256)


def scan_incremental(
    docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, version: str = RULES_VERSION,
    id_col: str = "doc_id", text_col: str = "text",
) -> tuple[DataFrame, DataFrame]:
    """(id, sha, spans) for every row of docs, and the ledger rows this run adds.

    ledger has sha, version, spans of earlier runs (None: the first run).  A distinct text is
    scanned at most once, and not at all if its (sha, version) is in the ledger.
    """
    spark = docs.sparkSession
    named = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("sha", blob_id(F.col("text")))
    texts = named.select("sha", "text")
    if ledger is not None:
        seen = ledger.where(F.col("version") == version)
        texts = texts.join(seen.select("sha"), "sha", "left_anti")
    fresh = scan_blobs(texts.dropDuplicates(["sha"]), rules).withColumn("version", F.lit(version))
    fresh = Scratch(spark, "ledger").save(fresh.select("sha", "version", "spans"))
    known = fresh if ledger is None else fresh.unionByName(seen.select("sha", "version", "spans"))
    hits = known.where(F.size("spans") > 0).select(F.col("sha").alias("f_sha"), "spans")
    paths = named.select("id", "sha")
    out = paths.join(hits, paths["sha"] == hits["f_sha"], "left").select("id", "sha", F.coalesce("spans", F.array().cast(SPAN)).alias("spans"))
    return out, fresh


def spans_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(text: Column, spans: Column, mask: str = "[secret]") -> Column:
    """The text with every span replaced; overlapping spans are replaced as one."""
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        lo = F.greatest(acc["at"], s["start"])
        keep = F.substr(text, acc["at"] + 1, F.greatest(s["start"] - acc["at"], F.lit(0)))
        shown = F.when(s["end"] > lo, F.when(s["start"] >= acc["at"], F.concat(acc["out"], keep, F.lit(mask))).otherwise(acc["out"])).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), shown.alias("out"))

    return F.aggregate(spans, start, step, lambda a: F.concat(a["out"], F.substr(text, a["at"] + 1)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found, _ = scan_incremental(docs)
    base = F.filter("spans", lambda s: s["kind"].isin([r.kind for r in RULES if r.base]))
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select(
        F.col("id").alias("doc_id"), count("assign"), count("access"), count("hex"),
        F.sha2(spans_text(base), 256).alias("base_sha256"), spans_text(F.col("spans")).alias("spans"),
    )
