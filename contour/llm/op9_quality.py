"""Quality classifier: interpolated modified Kneser-Ney character n-grams trained on trusted text.

Counts of every trusted document of a language are summed by n-gram.  Adjusted counts of
lower orders, discounts, context totals and interpolated probabilities are joins of these
count tables, sharded by (language, n-gram).  A document's perplexity is that of its whole text
under its language's model; a language's limit is a quantile over a fifth of its trusted documents,
which the model has not counted; with fewer than LEAST_APART of them, over all, SLACK times wider.  The mean over
few characters strays further, so the limit widens by exp(SHORT / sqrt(characters)).

Every counted n-gram is used at every size.  The tables are dealt into shards of at most MAX_GRAMS
rows by language and by the last character of the context, which all orders that one place of a
text looks up have in common.  Texts are read once a shard, one shard being with the executors at a
time, and a text's sums over the shards add up to its log-likelihood.  Orders without a context
character (one row a distinct character) go with every shard; a language and character that alone
have more than MAX_GRAMS rows are a shard of their own.

Results for odd input: null or blank text has no perplexity (null) and is not kept; a null
language or one without trusted text uses the pooled model and limit of all languages; labels
without a document count for nothing; rows may repeat; an empty table gives no rows; without any
trusted text nothing has a perplexity; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache, reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.llm.text import lean
from contour.scratch import Scratch

ORDER, BITS = 4, 16
EDGE, POOLED = 1, "*"
QUANTILE, SLACK, SHORT, MAX_GRAMS, LEAST_CHARS = 0.99, 1.1, 2.0, 6_000_000, 1
LEAST_APART = 30


@cache
def _folded() -> np.ndarray:
    """Code units as the model sees them: digits as 0, white space as a blank."""
    out = np.arange(1 << BITS, dtype=np.int64)
    for i in range(1 << BITS):
        c = chr(i)
        if c.isdigit():
            out[i] = 48
        elif c.isspace() or i < 32:
            out[i] = 32
    return out


def letters(text: str) -> np.ndarray:
    """Lower-cased characters with runs of blanks as one, after ORDER - 1 edge marks."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    c = _folded()[np.minimum(points, (1 << BITS) - 3)]
    c = c[np.append(True, (c[1:] != 32) | (c[:-1] != 32))] if len(c) else c
    return np.concatenate([np.full(ORDER - 1, EDGE, np.int64), c])


def packed(c: np.ndarray, order: int) -> np.ndarray:
    """n-grams of the given order ending at every real character, 16 bits a character."""
    out = c[ORDER - 1 :].copy()
    for k in range(1, order):
        out |= c[ORDER - 1 - k : len(c) - k] << (BITS * k)
    return out


def count_grams(trusted: DataFrame) -> DataFrame:
    """lang, gram, n of the highest order over all rows of lang, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}
        size = 0
        for b in batches:
            for lang, text in zip(b.column(0).to_pylist(), b.column(1)):
                g, n = np.unique(packed(letters(text.as_py() or ""), ORDER), return_counts=True)
                held.setdefault(lang, []).append((g, n))
                size += len(g)
                if size > 2_000_000:
                    held, size = _summed(held)
        held, _ = _summed(held)
        for lang, [(g, n)] in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(g), pa.string()), pa.array(g), pa.array(n, pa.int64())], ["lang", "gram", "n"])

    return trusted.select("lang", "text").mapInArrow(lean(run), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def _summed(held: dict[str, list]) -> tuple[dict[str, list], int]:
    out, size = {}, 0
    for lang, parts in held.items():
        g, which = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
        out[lang] = [(g, np.bincount(which, np.concatenate([p[1] for p in parts]), len(g)).astype(np.int64))]
        size += len(g)
    return out, size


def discounts(grams: DataFrame) -> DataFrame:
    """lang, d1, d2, d3: modified discounts from the counts of counts."""
    k = [F.sum((F.col("n") == i).cast("long")).cast("double").alias(f"n{i}") for i in (1, 2, 3, 4)]
    y = F.col("n1") / (F.col("n1") + 2 * F.col("n2"))

    def one(i: int):
        raw = i - (i + 1) * y * F.col(f"n{i + 1}") / F.col(f"n{i}")
        return F.when((F.col("n1") > 0) & (F.col(f"n{i}") > 0), F.greatest(F.least(raw, F.lit(float(i))), F.lit(0.05))).otherwise(F.lit(0.5)).alias(f"d{i}")

    return grams.groupBy("lang").agg(*k).select("lang", one(1), one(2), one(3))


def probabilities(top: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(lang, k, gram, p) for orders 1 to ORDER, and (lang, k, ctx, back): the weight left to the lower order."""
    levels = {ORDER: top}
    for k in range(ORDER - 1, 0, -1):
        mask = (1 << (BITS * k)) - 1
        lower = levels[k + 1].select("lang", F.col("gram").bitwiseAND(F.lit(mask)).alias("gram"))
        levels[k] = scratch.save(lower.groupBy("lang", "gram").agg(F.count(F.lit(1)).alias("n")))
    p_all, b_all, below = None, None, None
    for k in range(1, ORDER + 1):
        g = levels[k].join(F.broadcast(discounts(levels[k])), "lang")  # a row a language
        d = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        g = g.select("lang", "gram", "n", d.alias("d"), F.shiftrightunsigned("gram", BITS).alias("ctx"))
        ctx = g.groupBy("lang", "ctx").agg(F.sum("n").alias("total"), F.sum("d").alias("cut"))
        ctx = ctx.select("lang", "ctx", "total", (F.col("cut") / F.col("total")).alias("back"))
        own = g.join(ctx, ["lang", "ctx"]).select("lang", "gram", "back", ((F.col("n") - F.col("d")) / F.col("total")).alias("own"))
        if k == 1:
            sizes = own.groupBy("lang").agg(F.count(F.lit(1)).alias("v"))
            p = own.join(F.broadcast(sizes), "lang").select("lang", "gram", (F.col("own") + F.col("back") / (F.col("v") + 1)).alias("p"))
        else:
            mask = (1 << (BITS * (k - 1))) - 1
            shorter = below.withColumnRenamed("gram", "low").withColumnRenamed("p", "p_low")
            p = own.withColumn("low", F.col("gram").bitwiseAND(F.lit(mask))).join(shorter, ["lang", "low"]).select("lang", "gram", (F.col("own") + F.col("back") * F.col("p_low")).alias("p"))
        below = scratch.save(p)
        p_k = below.select("lang", F.lit(k).alias("k"), "gram", "p")
        b_k = ctx.select("lang", F.lit(k).alias("k"), F.col("ctx").alias("gram"), F.col("back").alias("p"))
        p_all = p_k if p_all is None else p_all.unionByName(p_k)
        b_all = b_k if b_all is None else b_all.unionByName(b_k)
    return p_all, b_all


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each wanted key would be, and whether it is there."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


class Model:
    """Log-probabilities by language and order, found by binary search.

    A shard of several answers for the places whose context character is dealt to it: dealt maps
    language and character to a shard, and shard 0 has what is not listed.
    """

    def __init__(self, p: pa.Table, back: pa.Table, shard: int = 0, dealt: dict[str, np.ndarray] | None = None):
        self.p, self.back = self._split(p), self._split(back)
        self.shard, self.dealt = shard, dealt

    @staticmethod
    def _split(t: pa.Table) -> dict:
        lang, k, gram, p = (t.column(c).to_numpy(zero_copy_only=False) for c in ("lang", "k", "gram", "p"))
        out = {}
        for name in set(lang.tolist()):
            for order in range(1, ORDER + 1):
                at = np.flatnonzero((lang == name) & (k == order))
                at = at[np.argsort(gram[at])]
                out[name, order] = (gram[at], np.log(p[at]))
        return out

    def _own(self, before: np.ndarray, lang: str) -> np.ndarray:
        """Places, by their context characters, that are this shard's."""
        if self.dealt is None:
            return np.arange(len(before))
        return np.flatnonzero(self.dealt[lang][before] == self.shard)

    def languages(self) -> set[str]:
        return {k for k, _ in self.p}

    def log_likelihood(self, text: str, lang: str) -> tuple[float, int]:
        c = letters(text)
        n = len(c) - ORDER + 1
        total = np.zeros(n)
        left = self._own(c[ORDER - 2 : -1], lang)
        for k in range(ORDER, 0, -1):
            g = packed(c, k)[left]
            keys, values = self.p[lang, k]
            at, hit = _find(keys, g)
            total[left[hit]] += values[at[hit]]
            left, g = left[~hit], g[~hit]
            if not len(left):
                break
            keys, values = self.back[lang, k]
            ctx = (g.view(np.uint64) >> np.uint64(BITS)).view(np.int64)
            at, hit = _find(keys, ctx)
            total[left[hit]] += values[at[hit]]
            if k == 1:
                total[left] -= np.log(len(self.p[lang, 1][0]) + 1)
        return float(total.sum()), n


def train(trusted: DataFrame) -> Model | None:
    """The undivided model of every language and of all pooled; trusted has lang, text."""
    return next(iter(shards(trusted, None)), None)


def shards(trusted: DataFrame, max_grams: int | None = MAX_GRAMS) -> Iterator[Model]:
    """Models that add up to that of all trusted text, one at a time; none without trusted text, one if max_grams is None."""
    scratch = Scratch(trusted.sparkSession, "kn")
    own = scratch.save(count_grams(trusted.withColumn("lang", F.coalesce("lang", F.lit("")))))
    pooled = own.groupBy("gram").agg(F.sum("n").alias("n")).select(F.lit(POOLED).alias("lang"), "gram", "n")
    top = scratch.save(own.where("lang <> ''").unionByName(pooled))
    p, back = probabilities(top, scratch)
    low = (1 << BITS) - 1
    before = F.when(F.col("k") == 1, -1).otherwise(F.shiftrightunsigned("gram", BITS).bitwiseAND(F.lit(low)))
    p = p.select("lang", "k", "gram", "p", before.alias("before"))
    back = back.select("lang", "k", "gram", "p", F.when(F.col("k") == 1, -1).otherwise(F.col("gram").bitwiseAND(F.lit(low))).alias("before"))
    p, back = scratch.save(p), scratch.save(back)
    # a row a language and character
    sizes = p.unionByName(back).groupBy("lang", "before").agg(F.count(F.lit(1)).alias("n")).orderBy("lang", "before").collect()
    if not sizes:
        return
    table = lambda t: t.select("lang", "k", "gram", "p").toArrow()
    if max_grams is None or sum(r["n"] for r in sizes) <= max_grams:
        yield Model(table(p), table(back))
        return
    everywhere = sum(r["n"] for r in sizes if r["before"] < 0)
    dealt = {lang: np.zeros(1 << BITS, np.int32) for lang in {r["lang"] for r in sizes}}
    shard, filled, members = 0, everywhere, [[]]
    for r in sizes:
        if r["before"] >= 0:
            if members[-1] and filled + r["n"] > max_grams:
                members.append([])
                shard, filled = shard + 1, everywhere
            members[-1].append((r["lang"], r["before"], shard))
            dealt[r["lang"]][r["before"]] = shard
            filled += r["n"]
    places = trusted.sparkSession.createDataFrame([m for ms in members for m in ms], "m_lang string, m_before long, shard int")
    parts = []
    for t in (p, back):
        kept = t.join(F.broadcast(places), (F.col("lang") == F.col("m_lang")) & (F.col("before") == F.col("m_before")), "left")
        parts.append(scratch.save(kept.select("lang", "k", "gram", "p", "shard"), "shard"))
    for i in range(len(members)):
        yield Model(*(table(t.where((F.col("shard") == i) | F.col("shard").isNull())) for t in parts), i, dealt)


def log_likelihoods(docs: DataFrame, shared: Broadcast, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """doc_id, lang, text_hash, model_lang, n_chars, total of every row: the sum over the places that are the shared model's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        known = m.languages() if m else set()
        for b in batches:
            used, size, totals = [], [], []
            for lang, t in zip(b.column(1).to_pylist(), b.column(2)):
                name = lang if lang in known else POOLED
                total, n = m.log_likelihood(t.as_py() or "", name) if m else (0.0, 0)
                used.append(name)
                size.append(n)
                totals.append(total)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), b.column(3), pa.array(used, pa.string()), pa.array(size, pa.int64()), pa.array(totals, pa.float64())],
                ["doc_id", "lang", "text_hash", "model_lang", "n_chars", "total"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("text_hash"))
    return rows.mapInArrow(lean(run), f"doc_id {kind}, lang string, text_hash long, model_lang string, n_chars long, total double")


def perplexities(docs: DataFrame, models: Iterator[Model], scratch: Scratch) -> DataFrame:
    """doc_id, lang, model_lang, n_chars, perplexity of every row."""
    context, parts = docs.sparkSession.sparkContext, []
    for model in models:
        shared = context.broadcast(model)
        parts.append(scratch.save(log_likelihoods(docs, shared)))
        shared.destroy()
    if not parts:
        parts.append(log_likelihoods(docs, context.broadcast(None)))
    scored = parts[0]
    if len(parts) > 1:
        # rows that agree in id, language and text are summed together and told apart again by their number
        every = reduce(DataFrame.unionByName, parts)
        alike = every.groupBy("doc_id", "lang", "text_hash", "model_lang", "n_chars").agg(F.avg("total").alias("mean"), F.count(F.lit(1)).alias("rows"))
        copies = F.explode(F.sequence(F.lit(1), (F.col("rows") / len(parts)).cast("int"))).alias("copy")
        scored = alike.select("doc_id", "lang", "model_lang", "n_chars", (F.col("mean") * len(parts)).alias("total"), copies)
    perplexity = F.when(F.col("n_chars") >= LEAST_CHARS, F.exp(-F.col("total") / F.nullif(F.col("n_chars"), F.lit(0))))
    return scored.select("doc_id", "lang", "model_lang", "n_chars", perplexity.alias("perplexity"))


def classify(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, slack: float = SLACK, max_grams: int = MAX_GRAMS) -> DataFrame:
    """doc_id, lang, n_chars, perplexity, threshold, keep for every row of docs.

    docs has doc_id, text, lang; labels has doc_id and quality, 1 for trusted text.
    """
    good = labels.where("quality = 1 AND doc_id IS NOT NULL").select(F.col("doc_id").alias("g_id")).distinct()
    # dealt out by id at every size: the labels grow with the documents
    trusted = docs.join(good.hint("merge"), F.col("doc_id") == F.col("g_id"), "left_semi")
    scratch = Scratch(docs.sparkSession, "quality")
    scored = scratch.save(perplexities(docs, shards(trusted.where(~_limits(F.col("doc_id"))), max_grams), scratch))
    mine = scored.join(good, F.col("doc_id") == F.col("g_id"), "left_semi").where("perplexity IS NOT NULL")
    apart = F.when(_limits(F.col("doc_id")), F.col("perplexity"))
    cut = F.when(F.count(apart) >= LEAST_APART, F.percentile_approx(apart, quantile, 10_000)).otherwise(F.percentile_approx("perplexity", quantile, 10_000) * slack)
    limits = mine.groupBy("model_lang").agg(cut.alias("own")).where(F.col("model_lang") != POOLED).withColumnRenamed("model_lang", "l_lang")
    pooled = mine.agg(cut.alias("pooled"))
    out = scored.join(F.broadcast(limits), F.col("model_lang") == F.col("l_lang"), "left").withColumn("pooled", pooled.scalar())
    limit = F.coalesce("own", "pooled") * F.exp(SHORT / F.sqrt(F.greatest("n_chars", F.lit(1))))
    return out.select("doc_id", "lang", "n_chars", "perplexity", limit.alias("threshold"), F.coalesce(F.col("perplexity") <= limit, F.lit(False)).alias("keep"))


def _limits(doc_id: Column) -> Column:
    """A fifth of the ids: their trusted documents set the limits and are not counted."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return classify(docs, spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality"))
