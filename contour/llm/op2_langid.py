"""Language ID by rank-order profiles.

A profile is the list of a language's most frequent letter n-grams (one to three code points,
word edges count as a mark) in order of frequency.  A document's own list is compared with
each profile by the out-of-place distance: the sum over its n-grams of how far their ranks
differ, with a fixed penalty for n-grams that the profile lacks.

Profiles are fitted on at most ``max_docs`` labelled documents a language (those with the
smallest hash of the id); predictions read whole texts.

Results for odd input: null, empty or letterless text gives ``und`` with score 0; a tie between
languages goes to the first by name with score 0; with no labelled document at all every
prediction is ``und``; rows may repeat; an empty table gives no rows; columns beyond id, text
and label are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from contour.llm.text import map_batches

EDGE, BITS = 1, 21
PROFILE, DOC_GRAMS, MAX_DOCS, MAX_LANGS = 400, 300, 2000, 500


@cache
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def grams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-grams of a text, packed 21 bits a code point, and their counts."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    letter = _letters()[points]
    if not letter.any():
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    c = np.where(letter, points, EDGE)[keep].astype(np.int64)
    if c[0] != EDGE:
        c = np.concatenate([[EDGE], c])
    if c[-1] != EDGE:
        c = np.concatenate([c, [EDGE]])
    two = (c[:-1] << BITS) | c[1:]
    three = ((two[:-1] << BITS) | c[2:])[c[1:-1] != EDGE]
    every = np.concatenate([c[c != EDGE], two, three])
    every.sort()
    head = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]]))
    return every[head], np.diff(np.append(head, len(every)))


def ranked(code: np.ndarray, count: np.ndarray, most: int) -> np.ndarray:
    """The most frequent n-grams, ties by code."""
    if len(code) > most:
        least = np.partition(count, len(count) - most)[len(count) - most]
        keep = count >= least
        code, count = code[keep], count[keep]
    return code[np.lexsort((code, -count))][:most]


def _texts(batch: pa.RecordBatch, column: int) -> Iterator[str]:
    for t in batch.column(column):
        yield t.as_py() or ""


def fit_profiles(labelled: DataFrame, max_docs: int = MAX_DOCS, size: int = PROFILE) -> dict[str, np.ndarray]:
    """language -> its ranked n-grams.  labelled has doc_id, text, lang; null languages are left out.

    Reads at most max_docs documents a language and returns size numbers a language.
    """
    ids = labelled.where(F.col("lang").isNotNull()).select("doc_id", "lang")
    first = W.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = ids.withColumn("n", F.row_number().over(first)).where(F.col("n") <= max_docs).select("doc_id", F.col("lang").alias("t_lang"))
    train = labelled.join(F.broadcast(chosen), labelled["doc_id"].eqNullSafe(chosen["doc_id"]) & (labelled["lang"] == chosen["t_lang"])).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, dict[int, int]] = {}
        for b in batches:
            for lang, text in zip(b.column(0).to_pylist(), _texts(b, 1)):
                sums = total.setdefault(lang, {})
                for g, n in zip(*(x.tolist() for x in grams(text))):
                    sums[g] = sums.get(g, 0) + n
        for lang, sums in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(sums)), pa.array(list(sums), pa.int64()), pa.array(list(sums.values()), pa.int64())], ["lang", "gram", "n"])

    sums = map_batches(train, count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    by_count = W.partitionBy("lang").orderBy(F.desc("n"), "gram")
    rows = sums.withColumn("rank", F.row_number().over(by_count)).where(F.col("rank") <= size).select("lang", "gram", "rank").limit(size * MAX_LANGS + 1).collect()
    if len(rows) > size * MAX_LANGS:
        raise ValueError(f"over {MAX_LANGS} languages")
    out: dict[str, list] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["rank"])):
        out.setdefault(r["lang"], []).append(r["gram"])
    return {k: np.array(v, np.int64) for k, v in sorted(out.items())}


class Profiles:
    """All profiles as one rank table, for one look-up a document."""

    def __init__(self, profiles: dict[str, np.ndarray], doc_grams: int = DOC_GRAMS):
        self.names = sorted(profiles)
        self.most = doc_grams
        self.far = max((len(p) for p in profiles.values()), default=0)
        self.codes = np.unique(np.concatenate([np.zeros(0, np.int64), *profiles.values()]))
        self.ranks = np.full((len(self.codes) + 1, len(self.names)), -1, np.int64)
        for j, name in enumerate(self.names):
            self.ranks[np.searchsorted(self.codes, profiles[name]), j] = np.arange(len(profiles[name]))

    def distances(self, text: str) -> np.ndarray | None:
        """Mean displacement from each profile; None without letters."""
        code, count = grams(text)
        if not len(code):
            return None
        top = ranked(code, count, self.most)
        at = np.searchsorted(self.codes, top)
        at[at < len(self.codes)] = np.where(self.codes[at[at < len(self.codes)]] == top[at < len(self.codes)], at[at < len(self.codes)], len(self.codes))
        rank = self.ranks[at]
        away = np.where(rank < 0, self.far, np.abs(rank - np.arange(len(top))[:, None]))
        return away.sum(0) / len(top)

    def predict(self, text: str) -> tuple[str, float]:
        """(language, score): how much nearer the best profile is than the second, 0 to 1."""
        d = self.distances(text) if self.names else None
        if d is None:
            return "und", 0.0
        if len(d) == 1:
            return self.names[0], float(max(0.0, 1 - d[0] / self.far))
        best = int(np.argmin(d))
        second = float(np.partition(d, 1)[1])
        return self.names[best], (second - float(d[best])) / second if second else 0.0


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, lang_pred, score for every row; the profiles go along with the function (size x languages numbers)."""
    table = Profiles(profiles)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [table.predict(t) for t in _texts(b, 1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], ["doc_id", "lang_pred", "score"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_batches(docs.select(id_col, text_col), run, f"doc_id {kind}, lang_pred string, score double")


def annotate(docs: DataFrame, profiles: dict[str, np.ndarray], text_col: str = "text") -> DataFrame:
    """docs with lang_pred and score added, in place: whole rows pass through, nothing is joined."""
    table = Profiles(profiles)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [table.predict(t) for t in _texts(b, at)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], [*b.schema.names, "lang_pred", "score"])

    schema = T.StructType([*docs.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return map_batches(docs, run, schema)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    profiles = fit_profiles(docs.where(~held_out(F.col("doc_id"))))
    return predict(docs, profiles).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
