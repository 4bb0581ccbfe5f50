"""Byte-level BPE encoding and decoding.

Encoding is by distinct words.  A first pass cuts every text with the tokenizer's pattern and
counts its distinct words; Spark higher-order functions then fold the ranked merges over the
bytes of each word, looking ranks up in a literal map (an array of small maps, by hash of the
pair), and decode the ids again by joining the pieces they stand for.  A second pass replaces
each word by its ids.

The word table that goes to the executors holds at most MAX_WORDS words, which bounds the broadcast: the most frequent
ones (by a count threshold that every word with that count shares).  A word is found by its hash and compared byte for
byte.  Rarer words, and words over FOLD_BYTES, for which a quadratic fold would be slow, are merged where they occur by
``merge`` below, the same rule with a heap.  Every word is encoded in full either way.

Bytes are carried as Latin-1 strings inside Spark, one character a byte.

Results for odd input: null text is the empty text, with no ids; texts may be of any length
and need no spaces; rows may repeat; an empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import json
from collections.abc import Iterator
from functools import cache

import numpy as np
from contour import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contour.llm.text import U64, gather, map_batches, payload, slices, span_hash
from contour.scratch import Scratch

RANKS = "byte_bpe_multi_50k.tiktoken"
MAX_WORDS, FOLD_BYTES, BUCKETS, FLUSH_WORDS, HELD_WORDS = 400_000, 48, 1 << 15, 400_000, 200_000
PLAN_CHARS = "spark.sql.maxPlanStringLength"

OTHER, LETTER, NUMBER, SPACE = range(4)


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


@cache
def _classes() -> np.ndarray:
    """Class of each code point: letter, number, white space or other."""
    points = [i for i in range(0x110000) if not 0xD800 <= i < 0xE000]
    every = "".join(map(chr, points))
    out = np.zeros(0x110000, np.uint8)
    of = np.array(points)
    for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\p{White_Space}+")):
        for m in regex.finditer(pattern, every):
            out[of[m.start() : m.end()]] = kind
    return out


def token_words(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start byte and row of each match of the tokenizer's pattern; matches cover every byte.

    The pattern takes contractions after an apostrophe, runs of letters, numbers or other
    signs with one space before them, and white space, whose last character is left to what
    follows.  Each rule is a test on a character and its neighbours, so whole blocks are cut at once.
    """
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    byte_at = np.flatnonzero((raw & 0xC0) != 0x80)
    point = np.frombuffer(raw.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    n = len(point)
    row_at = np.searchsorted(byte_at, off)
    heads = row_at[:-1][row_at[:-1] < row_at[1:]]
    kind = _classes()[point]
    head = np.zeros(n + 1, bool)
    head[heads] = True
    head[n] = True
    space = kind == SPACE
    start = head[:n].copy()
    blank = point == 32
    start[1:] |= (kind[1:] != kind[:-1]) & ~(blank[:-1] & ~space[1:])
    start[:-1] |= space[:-1] & ~space[1:] & ~head[1:n]
    # contractions
    for i in np.flatnonzero(start & (point == 39)):
        end = i + 1
        while end < min(n, i + 3) and not head[end]:
            end += 1
        tail = "".join(map(chr, point[i + 1 : end]))
        size = 1 if tail[:1] in ("s", "t", "m", "d") and tail else 2 if tail in ("re", "ve", "ll") else 0
        if size:
            start[i + 1 : i + 1 + size] = False
            if i + 1 + size < n:
                start[i + 1 + size] = True
    at = np.flatnonzero(start)
    return byte_at[at], np.searchsorted(row_at, at, "right") - 1


def merge(word: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one word: join the lowest-ranked neighbours, leftmost first, until none has a rank."""
    if word in ranks:
        return [ranks[word]]
    n = len(word)
    end, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
    heap = [(ranks[word[i : i + 2]], i, i + 2) for i in range(n - 1) if word[i : i + 2] in ranks]
    heapq.heapify(heap)
    while heap:
        _, i, to = heapq.heappop(heap)
        j = end[i] if alive[i] else n
        if not alive[i] or j >= n or end[j] != to:
            continue
        alive[j] = False
        end[i] = to
        if to < n:
            before[to] = i
            if (r := ranks.get(word[i : end[to]])) is not None:
                heapq.heappush(heap, (r, i, end[to]))
        if (p := before[i]) >= 0 and (r := ranks.get(word[p:to])) is not None:
            heapq.heappush(heap, (r, p, to))
    return [ranks[word[i : end[i]]] for i in range(n) if alive[i]]


def rank_literal(ranks: dict[bytes, int], buckets: int = BUCKETS) -> tuple[Column, int]:
    """The rank map as a constant array of maps; the place of a key is by its crc32."""
    parts: list[dict[str, int]] = [{} for _ in range(buckets)]
    for key, rank in ranks.items():
        parts[_bucket(key, buckets)][key.decode("latin-1")] = rank
    return F.from_json(F.lit(json.dumps(parts)), "array<map<string,int>>"), buckets


def _bucket(key: bytes, buckets: int) -> int:
    import zlib

    return zlib.crc32(key.decode("latin-1").encode()) % buckets


def look_up(table: Column, buckets: int, key: Column) -> Column:
    """Rank of a Latin-1 string, null if it has none."""
    return F.try_element_at(F.get(table, F.pmod(F.crc32(F.encode(key, "UTF-8")), F.lit(buckets)).cast("int")), key)


def fold_merges(word: Column, table: Column, buckets: int) -> Column:
    """array<string>: the pieces of a Latin-1 word after all ranked merges."""
    letters = F.transform(F.sequence(F.lit(1), F.length(word)), lambda i: F.substring(word, i, F.lit(1)))

    def step(acc: Column, _: Column) -> Column:
        parts = acc["parts"]
        ranked = F.transform(F.sequence(F.lit(0), F.size(parts) - 2), lambda j: look_up(table, buckets, F.concat(F.get(parts, j), F.get(parts, j + 1))))

        def join(r: Column) -> Column:
            best = F.array_position(r, F.array_min(r)).cast("int")
            merged = F.concat(
                F.slice(parts, F.lit(1), best - 1), F.array(F.concat(F.get(parts, best - 1), F.get(parts, best))),
                F.slice(parts, best + 2, F.greatest(F.size(parts) - best - 1, F.lit(0))),
            )
            return F.when(F.array_min(r).isNull(), F.struct(parts.alias("parts"), F.lit(False).alias("live"))).otherwise(
                F.struct(merged.alias("parts"), (F.size(merged) > 1).alias("live"))
            )

        return F.when(acc["live"], F.get(F.transform(F.array(ranked), join), 0)).otherwise(acc)

    first = F.struct(letters.alias("parts"), (F.length(word) > 1).alias("live"))
    folded = F.aggregate(F.sequence(F.lit(1), F.length(word)), first, step, lambda a: a["parts"])
    return F.when(look_up(table, buckets, word).isNotNull(), F.array(word)).otherwise(folded)


def count_words(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """h, word (binary), n: every distinct word of the corpus and how often it occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0
        for whole in batches:
            for b in slices(whole, "text"):
                raw, off = payload(b.column(0))
                start, _ = token_words(raw, off)
                if not len(start):
                    continue
                length = np.diff(np.append(start, len(raw)))
                h, first, n = np.unique(span_hash(raw, start, start + length), return_index=True, return_counts=True)
                held.append((h, gather(raw, start[first], length[first]), length[first], n))
                size += len(h)
                if size > FLUSH_WORDS:
                    yield _joined(held)
                    held, size = [], 0
        if held:
            yield _joined(held)

    seen = map_batches(docs.select(F.col(text_col).alias("text")), run, "h long, word binary, n long")
    return seen.groupBy("h", "word").agg(F.sum("n").alias("n"))


def _joined(held: list[tuple]) -> pa.RecordBatch:
    h, text, size, n = (np.concatenate(x) for x in zip(*held))
    key, first, which = np.unique(h, return_index=True, return_inverse=True)
    at = np.concatenate([[0], np.cumsum(size)])
    picked = gather(text, at[first], size[first])
    bounds = np.concatenate([[0], np.cumsum(size[first])]).astype(np.int32)
    words = pa.Array.from_buffers(pa.binary(), len(key), [None, pa.py_buffer(bounds.tobytes()), pa.py_buffer(picked.tobytes())])
    return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), words, pa.array(np.bincount(which.ravel(), n).astype(np.int64))], ["h", "word", "n"])


class WordTable:
    """Ids and decoded bytes of the words in the table, found by word hash."""

    def __init__(self, h: np.ndarray, ids: pa.ListArray, decoded: pa.BinaryArray):
        order = np.argsort(h)
        self.h = h[order]
        picked, text = ids.take(pa.array(order)), decoded.take(pa.array(order))
        self.count = np.diff(picked.offsets.to_numpy()).astype(np.int32)
        flat = picked.flatten().to_numpy()
        self.ids = flat.astype(np.uint16 if flat.max(initial=0) < 65536 else np.int32)
        raw, off = payload(text)
        self.raw, self.size = raw.copy(), np.diff(off).astype(np.int32)
        self.shift = 64 - max(1, int(len(h)).bit_length())
        self.jump = np.searchsorted(self.h, np.arange(1 << (64 - self.shift), dtype=U64) << U64(self.shift)).astype(np.int64)
        self.first_id = np.concatenate([[0], np.cumsum(self.count)])
        self.first_byte = np.concatenate([[0], np.cumsum(self.size)])

    def find(self, h: np.ndarray, raw: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Place in the table of each word (its hash and its bytes in raw); -1 if it is not there, byte for byte."""
        if not len(self.h) or not len(h):
            return np.full(len(h), -1)
        at = np.minimum(self.jump[(h >> U64(self.shift)).astype(np.int64)], len(self.h) - 1)
        live = np.flatnonzero(self.h[at] < h)
        while len(live):
            at[live] += 1
            live = live[at[live] < len(self.h)]
            live = live[self.h[at[live]] < h[live]]
        at = np.minimum(at, len(self.h) - 1)
        at = np.where((self.h[at] == h) & (self.size[at] == size), at, -1)
        known = np.flatnonzero(at >= 0)
        n = size[known].astype(np.int64)
        differ = gather(raw, start[known], n) != gather(self.raw, self.first_byte[at[known]], n)
        if differ.any():
            at[known[np.unique(np.repeat(np.arange(len(known)), n)[differ])]] = -1
        return at


def build_table(docs: DataFrame, ranks: dict[bytes, int], text_col: str = "text", max_words: int = MAX_WORDS) -> WordTable:
    """Fold the merges over the corpus's distinct words; at most max_words of them reach the driver."""
    scratch = Scratch(docs.sparkSession, "words")
    words = scratch.save(count_words(docs, text_col))
    level = F.floor(F.log2(F.col("n"))).cast("int")
    foldable = F.length("word") <= FOLD_BYTES
    counts = words.where(foldable).groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("words")).collect()  # 63 rows at most
    least, total = 0, 0
    for r in sorted(counts, key=lambda r: -r["level"]):
        total += r["words"]
        if total > max_words:
            least = r["level"] + 1
            break
    table, buckets = rank_literal(ranks)
    by_id: list[str] = [""] * (max(ranks.values()) + 1)
    for key, rank in ranks.items():
        by_id[rank] = key.decode("latin-1")
    pieces = F.from_json(F.lit(json.dumps(by_id)), "array<string>")
    latin = F.decode("word", "ISO-8859-1")
    chosen = words.where(foldable & (F.col("n") >= 2**least)).select("h", latin.alias("w"))

    def to_ids(known: Column) -> Column:
        return F.transform(fold_merges(F.col("w"), known, buckets), lambda p: look_up(known, buckets, p))

    # bound once: each mention of the literal would be a copy of the map in the plan
    folded = chosen.select("h", F.get(F.transform(F.array(table), to_ids), 0).alias("ids"))
    both = folded.select("h", "ids", F.encode(F.array_join(F.transform("ids", lambda i: F.get(pieces, i)), ""), "ISO-8859-1").alias("decoded"))
    # the rank map is a literal of a megabyte, which the driver would keep once a plan it prints
    conf = docs.sparkSession.conf
    before = conf.get(PLAN_CHARS)
    conf.set(PLAN_CHARS, "10000")
    try:
        found = both.toArrow()
    finally:
        conf.set(PLAN_CHARS, before)
    scratch.drop(words)
    if not found.num_rows:
        return WordTable(np.zeros(0, U64), pa.array([], pa.list_(pa.int32())), pa.array([], pa.binary()))
    h, ids, decoded = found.column("h").to_numpy().view(U64), pa.concat_arrays(found.column("ids").chunks), pa.concat_arrays(found.column("decoded").chunks)
    del found
    out = WordTable(h, ids, decoded)
    del ids, decoded
    pa.default_memory_pool().release_unused()
    return out


class Encoder:
    """Encodes and decodes blocks of texts with a word table and, for the other words, ranks."""

    def __init__(self, table: WordTable, ranks: dict[bytes, int]):
        self.table, self.ranks = table, ranks
        size = max(ranks.values()) + 1
        self.piece_size = np.zeros(size, np.int64)
        for k, v in ranks.items():
            self.piece_size[v] = len(k)
        self.piece_at = np.concatenate([[0], np.cumsum(self.piece_size)])
        self.pieces = np.frombuffer(b"".join(k for k, _ in sorted(ranks.items(), key=lambda kv: kv[1])), np.uint8)
        digits = [f"{i}," .encode() for i in range(size)]
        self.digit_size = np.array([len(d) for d in digits])
        self.digit_at = np.concatenate([[0], np.cumsum(self.digit_size)])
        self.digits = np.frombuffer(b"".join(digits), np.uint8)
        self.held: dict[bytes, list[int]] = {}  # merged words of the partition, at most HELD_WORDS

    def encode(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of every row, joined, and the rows' offsets into them."""
        start, row = token_words(raw, off)
        n = len(off) - 1
        if not len(start):
            return np.zeros(0, np.int64), np.zeros(n + 1, np.int64)
        length = np.diff(np.append(start, len(raw)))
        t = self.table
        at = t.find(span_hash(raw, start, start + length), raw, start, length)
        ids, first, count = t.ids, np.where(at >= 0, t.first_id[at], 0), np.where(at >= 0, t.count[at] if len(t.count) else 0, 0)
        rest = np.flatnonzero(at < 0)
        if len(rest):
            known: dict[bytes, tuple[int, int]] = {}
            extra: list[int] = []
            for i in rest.tolist():
                word = raw[start[i] : start[i] + length[i]].tobytes()
                if word not in known:
                    got = self.held.get(word)
                    if got is None:
                        got = merge(word, self.ranks)
                        if len(word) <= FOLD_BYTES:
                            if len(self.held) >= HELD_WORDS:
                                self.held.clear()
                            self.held[word] = got
                    known[word] = (len(ids) + len(extra), len(got))
                    extra.extend(got)
                first[i], count[i] = known[word]
            ids = np.concatenate([ids, np.array(extra, ids.dtype if max(extra) < 65536 else np.int32)])
        flat = gather(ids, first, count).astype(np.int64)
        per_row = np.bincount(row, count, n).astype(np.int64)
        return flat, np.concatenate([[0], np.cumsum(per_row)])

    def decode(self, ids: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of every row, joined, and offsets: the pieces of the ids one after another."""
        size = self.piece_size[ids]
        ends = np.concatenate([[0], np.cumsum(size)])
        return gather(self.pieces, self.piece_at[ids], size), ends[off]

    def id_text(self, ids: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Decimal ids, each followed by a comma, joined; and offsets."""
        size = self.digit_size[ids]
        ends = np.concatenate([[0], np.cumsum(size)])
        return gather(self.digits, self.digit_at[ids], size), ends[off]


_ENCODERS: dict = {}


def _encoder(shared, ranks_path: str) -> Encoder:
    """One encoder a Python worker and table."""
    key = (shared._path if hasattr(shared, "_path") else id(shared), ranks_path)
    if key not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[key] = Encoder(shared.value, read_ranks(ranks_path))
    return _ENCODERS[key]


def _over(docs: DataFrame, shared, ranks_path: str, id_col: str, text_col: str, schema: str, names: list[str], make) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(shared, ranks_path)
        for whole in batches:
            for b in slices(whole, "text"):
                raw, off = payload(b.column(1))
                yield pa.RecordBatch.from_arrays([b.column(0), *make(encoder, *encoder.encode(raw, off))], ["doc_id", *names])
        encoder.held.clear()  # the worker outlives the partition, and may next count words

    kind = docs.schema[id_col].dataType.simpleString()
    return map_batches(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")), run, f"doc_id {kind}, {schema}")


def encode(docs: DataFrame, ranks_path: str, id_col: str = "doc_id", text_col: str = "text", max_words: int = MAX_WORDS) -> DataFrame:
    """doc_id, ids array<int>."""
    shared = docs.sparkSession.sparkContext.broadcast(build_table(docs, read_ranks(ranks_path), text_col, max_words))

    def make(_: Encoder, ids: np.ndarray, off: np.ndarray) -> list:
        return [pa.ListArray.from_arrays(pa.array(off, pa.int32()), pa.array(ids, pa.int32()))]

    return _over(docs, shared, ranks_path, id_col, text_col, "ids array<int>", ["ids"], make)


def decode(encoded: DataFrame, ranks_path: str, ids_col: str = "ids") -> DataFrame:
    """encoded with a binary column text_bytes: the pieces of the ids, joined; DataFrame functions only."""
    ranks = read_ranks(ranks_path)
    by_id = [""] * (max(ranks.values()) + 1)
    for key, rank in ranks.items():
        by_id[rank] = key.decode("latin-1")
    pieces = F.from_json(F.lit(json.dumps(by_id)), "array<string>")
    return encoded.withColumn("text_bytes", F.encode(F.array_join(F.transform(ids_col, lambda i: F.get(pieces, i)), ""), "ISO-8859-1"))


def round_trip(docs: DataFrame, ranks_path: str, id_col: str = "doc_id", text_col: str = "text", max_words: int = MAX_WORDS) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encode, then decode the ids, and digest both."""
    shared = docs.sparkSession.sparkContext.broadcast(build_table(docs, read_ranks(ranks_path), text_col, max_words))

    def make(encoder: Encoder, ids: np.ndarray, off: np.ndarray) -> list:
        decimal, d_off = encoder.id_text(ids, off)
        back, b_off = encoder.decode(ids, off)
        view, out = memoryview(decimal), memoryview(back)
        digest = [hashlib.sha256(view[a : max(a, b - 1)]).hexdigest() for a, b in zip(d_off[:-1].tolist(), d_off[1:].tolist())]
        decoded = [hashlib.sha256(out[a:b]).hexdigest() for a, b in zip(b_off[:-1].tolist(), b_off[1:].tolist())]
        return [pa.array(np.diff(off), pa.int64()), pa.array(digest), pa.array(decoded)]

    return _over(docs, shared, ranks_path, id_col, text_col, "n_tokens long, ids_sha256 string, decoded_sha256 string", ["n_tokens", "ids_sha256", "decoded_sha256"], make)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return round_trip(docs, _tokenizer_assets.path(RANKS))
