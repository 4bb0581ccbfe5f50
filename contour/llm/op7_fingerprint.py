"""Document fingerprints: invertible Bloom lookup sketches of paragraph digests.

A text is cut into paragraphs (lines), and long lines into pieces at words chosen by their own
hash, so that an edit changes only the pieces it touches.  Each distinct piece digest is added
to three cells of a table (count, xor of digests, xor of check hashes).  Subtracting two tables
leaves the digests in which the texts differ; peeling cells that hold one digest recovers them.
If peeling fails, both tables are built again GROWTH times larger.

Likeness is pieces in common over pieces in either text, from the recovered difference alone.

Results for odd input: null text is the empty text, whose fingerprint is the empty table; two
empty texts have likeness 1, an empty and another text 0; equal texts have equal fingerprints
at any size; repeated rows are ordered by a hash of the text; a single row is its own next row;
an empty table gives no rows; columns beyond id and text are not read.

Rows are dealt to ranges of about RANGE_ROWS; a table that would need over MOST_RANGES of them gets larger
ranges, which are sorted on disk where they do not fit.  A difference of over MOST_CELLS cells is an error, not a guess.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.llm.text import SPACE, U64, mix, payload, slices, span_hash, word_spans

PIECE_WORDS, CELLS, HASHES, GROWTH, MOST_CELLS = 8, 24, 3, 4, 1 << 26
RANGE_ROWS, MOST_RANGES = 4096, 20_000


def pieces(raw: np.ndarray, off: np.ndarray, piece_words: int = PIECE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct piece digests of every row, row by row, and the rows' offsets into them."""
    n = len(off) - 1
    start, end, row = word_spans(raw, off, SPACE)
    if not len(start):
        return np.zeros(0, U64), np.zeros(n + 1, np.int64)
    word = span_hash(raw, start, end)
    line = np.cumsum(raw == 10)[start]
    first = np.concatenate([[True], (line[1:] != line[:-1]) | (row[1:] != row[:-1]) | ((word[:-1] >> U64(40)) % U64(piece_words) == 0)])
    head = np.flatnonzero(first)
    place = np.arange(len(word)) - np.repeat(head, np.diff(np.append(head, len(word))))
    digest = mix(np.add.reduceat(mix(word + place.astype(U64) * U64(0x9E3779B97F4A7C15)), head))
    of = row[head]
    order = np.lexsort((digest, of))
    digest, of = digest[order], of[order]
    keep = np.concatenate([[True], (digest[1:] != digest[:-1]) | (of[1:] != of[:-1])])
    digest, of = digest[keep], of[keep]
    return digest, np.searchsorted(of, np.arange(n + 1))


def check_hash(digest: np.ndarray) -> np.ndarray:
    return mix(digest ^ U64(0xA24BAED4963EE407))


def cells_of(digest: np.ndarray, cells: int) -> np.ndarray:
    """The cell of each digest in each of the HASHES equal parts of the table: (HASHES, n)."""
    part = cells // HASHES
    return np.stack([(mix(digest + U64(k + 1)) % U64(part)).astype(np.int64) + k * part for k in range(HASHES)])


def build(digest: np.ndarray, owner: np.ndarray, owners: int, cells: int) -> np.ndarray:
    """Tables of all owners at once: (3, owners, cells) of count, digest xor, check xor."""
    at = cells_of(digest, cells) + owner * cells
    table = np.zeros((3, owners * cells), U64)
    table[0] = np.bincount(at.ravel(), minlength=owners * cells).astype(U64)
    check = check_hash(digest)
    for row in at:
        np.bitwise_xor.at(table[1], row, digest)
        np.bitwise_xor.at(table[2], row, check)
    return table.reshape(3, owners, cells)


def subtract(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.stack([a[0] - b[0], a[1] ^ b[1], a[2] ^ b[2]])


def peel(table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(owner, side, digest) of what the tables hold, side 1 or -1, and which owners peeled to nothing."""
    _, owners, cells = table.shape
    count, key, check = (x.reshape(-1).copy() for x in table)
    count = count.view(np.int64)
    owner_out, side_out, key_out = [], [], []
    todo = np.flatnonzero(np.abs(count) == 1)
    while len(todo):
        pure = todo[(np.abs(count[todo]) == 1) & (check_hash(key[todo]) == check[todo])]
        if not len(pure):
            break
        own, sign, digest = pure // cells, count[pure], key[pure]
        once = _once(own, digest)
        own, sign, digest = own[once], sign[once], digest[once]
        owner_out.append(own)
        side_out.append(sign)
        key_out.append(digest)
        at = (cells_of(digest, cells) + own * cells).ravel()
        np.subtract.at(count, at, np.tile(sign, HASHES))
        np.bitwise_xor.at(key, at, np.tile(digest, HASHES))
        np.bitwise_xor.at(check, at, np.tile(check_hash(digest), HASHES))
        todo = np.unique(at)
    left = (count != 0) | (key != 0) | (check != 0)
    join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    return join(owner_out, np.int64), join(side_out, np.int64), join(key_out, U64), ~left.reshape(owners, cells).any(1)


def _once(own: np.ndarray, digest: np.ndarray) -> np.ndarray:
    order = np.lexsort((digest, own))
    o, d = own[order], digest[order]
    return order[np.concatenate([[True], (o[1:] != o[:-1]) | (d[1:] != d[:-1])])]


def differences(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], cells: int = CELLS) -> tuple[np.ndarray, np.ndarray]:
    """(only in a, only in b): how many digests, by row, recovered by peeling; a and b are digests and row offsets."""
    n = len(a[1]) - 1
    only = np.zeros((2, n), np.int64)
    open_rows = np.arange(n)
    while len(open_rows):
        if cells > MOST_CELLS:
            raise ValueError(f"a difference does not peel in {MOST_CELLS} cells")
        failed = []
        step = max(1, (1 << 20) // cells)
        for i in range(0, len(open_rows), step):
            rows = open_rows[i : i + step]
            left, right = (build(*_take(x, rows), len(rows), cells) for x in (a, b))
            own, side, _, done = peel(subtract(left, right))
            for k, s in enumerate((1, -1)):
                only[k, rows] = np.where(done, np.bincount(own[side == s], minlength=len(rows)), 0)
            failed.append(rows[~done])
        open_rows = np.concatenate(failed)
        cells *= GROWTH
    return only[0], only[1]


def _take(side: tuple[np.ndarray, np.ndarray], rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The digests of some rows, and for each its place among those rows."""
    digest, off = side
    size = off[rows + 1] - off[rows]
    first = np.concatenate([[0], np.cumsum(size)])
    return digest[np.repeat(off[rows] - first[:-1], size) + np.arange(first[-1])], np.repeat(np.arange(len(rows)), size)


def likeness(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], cells: int = CELLS) -> np.ndarray:
    """Common over all digests, by row, from the sizes and the recovered differences."""
    only_a, only_b = differences(a, b, cells)
    common = np.diff(a[1]) - only_a
    whole = common + only_a + only_b
    return np.where(whole == 0, 1.0, common / np.maximum(whole, 1))


def fingerprints(side: tuple[np.ndarray, np.ndarray], cells: int = CELLS) -> list[str]:
    """The first tables as base64: counts (32 bits), digests (64) and checks (32 of their bits), cell by cell.

    Two texts that differ in more pieces than these peel are compared by larger tables of the same digests, which are not kept.
    """
    n = len(side[1]) - 1
    count, key, check = build(*_take(side, np.arange(n)), n, cells)
    parts = (count.astype("<u4"), key.astype("<u8"), check.astype("<u4"))
    return [base64.b64encode(b"".join(p[i].tobytes() for p in parts)).decode() for i in range(n)]


def _sides(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    return pieces(*payload(pa.array(texts, pa.large_string())))


def next_texts(docs: DataFrame, range_rows: int = RANGE_ROWS) -> DataFrame:
    """doc_id, text, next_text in descending doc_id, the first row following the last.

    Rows go to ranges of about range_rows ids.  A range's successor row is the head of the next
    range; heads are one row a range and go to that one range only.
    """
    spark = docs.sparkSession
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text"))
    total = rows.count()
    parts = min(MOST_RANGES, max(1, -(-total // range_rows)))
    cuts = rows.select(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)] or [0.5], 10 * parts).alias("c")).first()["c"] or []
    cuts = sorted(set(cuts), reverse=True)[: parts - 1] if parts > 1 else []
    part = F.lit(0)
    if cuts:
        # one row, which the plan reads as a constant; MOST_RANGES numbers at most
        bounds = spark.createDataFrame([(cuts,)], f"cuts array<{docs.schema['doc_id'].dataType.simpleString()}>").scalar()
        rows = rows.withColumn("cuts", bounds)
        part = F.when(F.col("doc_id").isNull(), F.lit(len(cuts))).otherwise(_rank(F.col("cuts"), F.col("doc_id"), len(cuts)))
    placed = rows.withColumn("part", part.cast("int")).select("doc_id", "text", "tie", "part")
    order = [F.col("doc_id").desc_nulls_last(), F.col("tie")]
    heads = placed.groupBy("part").agg(F.max("doc_id").alias("head_id"))
    used = [r["part"] for r in heads.select("part").orderBy("part").collect()]  # one number a range
    before = {p: used[i - 1] for i, p in enumerate(used)}
    goes = spark.createDataFrame(list(before.items()) or [(0, 0)], "part int, goes int")
    first = (
        placed.join(F.broadcast(heads.join(F.broadcast(goes), "part").withColumnRenamed("part", "h_part")), (F.col("part") == F.col("h_part")) & F.col("doc_id").eqNullSafe(F.col("head_id")))
        .groupBy("goes").agg(F.min_by("text", "tie").alias("text"))
    )
    both = placed.select("part", "doc_id", "text", "tie", F.lit(0).alias("guest")).unionByName(
        first.select(F.col("goes").alias("part"), F.lit(None).cast(docs.schema["doc_id"].dataType).alias("doc_id"), "text", F.lit(None).cast("long").alias("tie"), F.lit(1).alias("guest"))
    )
    in_part = W.partitionBy("part").orderBy("guest", *order)
    return both.withColumn("next_text", F.lead("text").over(in_part)).where("guest = 0").select("doc_id", "text", "next_text")


def _rank(cuts, value, n: int):
    """How many of the n descending cuts are greater than value, by halving: the fold binds the place found so far, so the expression stays small."""
    steps = [1 << k for k in range(n.bit_length() - 1, -1, -1)]

    def halve(at, step):
        probe = at + step
        return F.when((probe <= n) & (F.try_element_at(cuts, probe) > value), probe).otherwise(at)

    return F.aggregate(F.array(*[F.lit(x) for x in steps]), F.lit(0), halve)


def compare_with_next(pairs: DataFrame, cells: int = CELLS) -> DataFrame:
    """The query's columns for rows of doc_id, text, next_text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text", 1 << 20):
                texts, after = b.column(1).to_pylist(), [t or "" for t in b.column(2).to_pylist()]
                size = [len(t) for t in texts]
                edited = [t[: n - n // 2] + a[: n // 2] for t, a, n in zip(texts, after, size)]
                own, other, following = _sides(texts), _sides(edited), _sides(after)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column(0), pa.array(size, pa.int64()), pa.array([hashlib.sha256(e.encode()).hexdigest() for e in edited]),
                        pa.array(fingerprints(own, cells)), pa.array(fingerprints(other, cells)),
                        pa.array(likeness(own, other, cells)), pa.array(likeness(own, following, cells)),
                    ],
                    ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
                )

    kind = pairs.schema["doc_id"].dataType.simpleString()
    return pairs.select("doc_id", "text", "next_text").mapInArrow(
        run, f"doc_id {kind}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_with_next(next_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))
