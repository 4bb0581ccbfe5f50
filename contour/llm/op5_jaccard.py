"""N-gram Jaccard join by multiple-global-order filtering.

Two shingle sets with Jaccard t or more must share a token in their prefixes under any one
global order of tokens, the prefix of a set of n being its first n - ceil(t n) + 1 tokens.
Candidates must share prefix tokens under three orders at once:

* rare first: the tokens of a fixed part of the hash space (COUNTED times a prefix's share of a set), infrequent
  ones in order of document frequency and then those that many documents of one block share; all other tokens by hash;
* by hash, ascending;
* by hash, descending.

The first order is joined through posting lists, in which tokens of one document only never
appear; of lists with the same members one is kept.  A list is not expanded into pairs at first: every
member meets LEADERS members that all lists choose alike, which joins most true groups; then only members
that are not yet linked meet, the lists of many members dealt over tasks in blocks.  Pairs pass the filters one after
another, each cheaper than the next and none ever false for a pair that links: sizes and parity sketches
(PARITY bits, then LONG_PARITY, each the parity of the tokens that hash to it: the sketches differ in no more bits than
the sets differ in tokens); shared prefix tokens under both hash orders, from the prefixes alone; and only for
pairs in the intersection of all three orders the whole sets, whose overlap is counted exactly.

Equal sets are one node throughout, so copies cost one row each.  A node is named by a 64-bit hash of
its set, never by an id, so null ids and ids that several texts share change no link.

Results for odd input: null, empty and wordless texts have no shingles and are components of
their own; a text of fewer words than the shingle width has one shingle; rows that repeat an id
are treated as copies of each other where their texts are equal and as documents of their own where
they are not; rows without an id link like any other, and their component's id is the smallest known
id in it, null if there is none; an empty table gives no rows;
columns beyond id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from contour.llm.text import LOWER, U64, distinct_by_row, map_batches, mix, payload, shingle_hash, slices, span_hash, word_spans
from contour.operators.components import connected_components
from contour.scratch import Scratch

WIDTH, PERCENT = 3, 90
COUNTED = 2  # counted tokens a token of the prefix
FREQUENT_IN_BLOCK, BLOCK_DOCS, MOST_FREQUENT = 6, 10_000, 200_000
LEADERS, PARITY, LONG_PARITY, BLOCK_MEMBERS = 3, 512, 4096, 1024
MOST_BROADCAST = 2_000_000
WORDS = [f"p{k}" for k in range(PARITY // 64)]


def shingle_sets(batch: pa.RecordBatch, column: int, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Ascending distinct shingle hashes of every text and row offsets."""
    raw, off = payload(batch.column(column))
    raw = LOWER[raw]
    start, end, row = word_spans(raw, off)
    word = span_hash(raw, start, end)
    sh, of = shingle_hash(word, row, batch.num_rows, width)
    return distinct_by_row(sh, of, batch.num_rows)


def prefix_size(n, percent: int = PERCENT):
    """Tokens in the prefix of a set of n."""
    return n - (n * percent + 99) // 100 + 1


def counted_limit(percent: int = PERCENT) -> int:
    """Largest hash of a counted token: a set has about COUNTED times as many of them as its prefix takes, so those that many documents share can stay outside."""
    return min(COUNTED * (100 - percent) * 2**64 // 100, 2**64 - 1)


def _signature(sets: np.ndarray, off: np.ndarray) -> list[bytes]:
    """16 bytes a set, equal for equal sets."""
    a, b = mix(sets + U64(3)), mix(sets ^ U64(0x5851F42D4C957F2D))
    ends = lambda h: np.concatenate([np.zeros(1, U64), np.cumsum(h, dtype=U64)])[off]
    sa, sb = np.diff(ends(a)), np.diff(ends(b))
    both = np.stack([mix(sa + np.diff(off).astype(U64)), mix(sb)], 1)
    return [r.tobytes() for r in both]


def parity_sketch(sets: np.ndarray, off: np.ndarray, bits: int = PARITY) -> np.ndarray:
    """That many bits a set as 64-bit words: bit k is the parity of the tokens that hash to k."""
    n, words = len(off) - 1, bits // 64
    bit = (sets >> U64(24)) % U64(bits)
    out = np.zeros(n * words, U64)
    np.bitwise_xor.at(out, (bit >> U64(6)).astype(np.int64) + np.repeat(np.arange(n), np.diff(off)) * words, U64(1) << (bit & U64(63)))
    return out.view(np.int64).reshape(n, words)


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, text, row: rows that agree in id and text have the same row hash."""
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.xxhash64(id_col, text_col).alias("row"))


def digest_documents(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """A row a document (doc_id, row: a hash of id and text, n, sig, head: the counted tokens, at least a prefix, parity) and rows of frequent tokens.

    Frequent rows have doc_id and row null and head = tokens that at least FREQUENT_IN_BLOCK documents of
    one block, of BLOCK_DOCS or a few more, share; n is then -1.
    """
    limit = U64(counted_limit(percent))

    def frequent(seen: list[np.ndarray], id_type: pa.DataType) -> Iterator[pa.RecordBatch]:
        token, count = np.unique(np.concatenate(seen), return_counts=True)
        often = token[count >= FREQUENT_IN_BLOCK]
        if len(often):
            yield pa.RecordBatch.from_arrays(
                [pa.nulls(1, id_type), pa.nulls(1, pa.int64()), pa.array([-1], pa.int64()), pa.nulls(1, pa.binary()), pa.array([often.view(np.int64)], pa.list_(pa.int64())), pa.nulls(1, pa.list_(pa.int64()))],
                ["doc_id", "row", "n", "sig", "head", "parity"],
            )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, docs_seen, id_type = [], 0, pa.null()
        for whole in batches:
            id_type = whole.schema.field(0).type
            for b in slices(whole, "text"):
                sets, off = shingle_sets(b, 1, width)
                n = np.diff(off)
                counted = np.add.reduceat(np.append(sets <= limit, False), np.minimum(off[:-1], len(sets))) * (n > 0) if len(n) else n
                take = np.where(n > 0, np.maximum(counted, prefix_size(n, percent)), 0)
                place = np.arange(len(sets)) - np.repeat(off[:-1], n)
                head = sets[place < np.repeat(take, n)]
                seen.append(head)
                bounds = np.concatenate([[0], np.cumsum(take)])
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), b.column(2), pa.array(n, pa.int64()), pa.array(_signature(sets, off), pa.binary()), pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(head.view(np.int64))),
                     pa.array(list(parity_sketch(sets, off)), pa.list_(pa.int64()))],
                    ["doc_id", "row", "n", "sig", "head", "parity"],
                )
            docs_seen += whole.num_rows
            if docs_seen >= BLOCK_DOCS:
                yield from frequent(seen, id_type)
                seen, docs_seen = [], 0
        if seen:
            yield from frequent(seen, id_type)

    kind = docs.schema[id_col].dataType.simpleString()
    return map_batches(_keyed(docs, id_col, text_col), run, f"doc_id {kind}, row long, n long, sig binary, head array<long>, parity array<long>")


def similar_components(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT,
) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest id reachable) for every row of docs."""
    scratch = Scratch(docs.sparkSession, "jaccard")
    read = scratch.save(digest_documents(docs, id_col, text_col, width, percent))
    rows = scratch.save(read.where("n >= 0").select("doc_id", F.col("n").alias("n_shingles"), "sig"))
    sketch = [F.get("parity", k).alias(w) for k, w in enumerate(WORDS)]
    sets = read.where("n > 0").groupBy("sig").agg(*(F.min(c).alias(c) for c in ("doc_id", "row")), *(F.first(c).alias(c) for c in ("n", "head", "parity")))
    whole = scratch.save(sets.select("sig", F.xxhash64("sig").alias("node"), F.col("doc_id").alias("least"), "row", "n", *sketch, "head"))
    frequent = frequent_tokens(read)
    scratch.drop(read)  # heads are most of what is on disk: each table of them goes before the next step's shuffle
    postings = rare_first_postings(frequent, whole, percent, scratch)
    nodes = scratch.save(whole.drop("head"))
    scratch.drop(whole)
    links = verified_links(postings, nodes, docs, id_col, text_col, width, percent, scratch)
    if links is None:
        merged = nodes.select("sig", F.col("least").alias("component_id"))
    else:
        linked = nodes.join(links.withColumnRenamed("node", "l_node"), nodes["node"] == F.col("l_node"), "left").select("sig", "least", F.coalesce("component", "node").alias("component"))
        merged = linked.select("sig", "component").join(linked.groupBy("component").agg(F.min("least").alias("component_id")), "component").select("sig", "component_id")
    out = rows.join(merged.withColumnRenamed("sig", "m_sig"), (F.col("n_shingles") > 0) & (F.col("sig") == F.col("m_sig")), "left")
    return out.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def frequent_tokens(read: DataFrame) -> np.ndarray:
    """At most MOST_FREQUENT tokens, ascending, those that the most blocks have often."""
    often = read.where("n < 0").select(F.explode("head").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("blocks"))
    often = often.orderBy(F.desc("blocks"), "token").limit(MOST_FREQUENT).toArrow()
    return np.sort(often.column("token").to_numpy())


def rare_first_postings(frequent: np.ndarray, nodes: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """token, node: prefix tokens under the rare-first order that more than one node has."""
    limit = counted_limit(percent)
    shared = nodes.sparkSession.sparkContext.broadcast(frequent)  # at most MOST_FREQUENT numbers

    def classes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Exploded tokens with class 0 counted, 1 counted but frequent, 2 by hash; those that cannot be in a prefix are left out."""
        known = shared.value
        for b in batches:
            n = b.column(1).to_numpy()
            off = b.column(2).offsets.to_numpy().astype(np.int64)
            token = b.column(2).values.to_numpy()[off[0] : off[-1]]
            off = off - off[0]
            row = np.repeat(np.arange(len(n)), np.diff(off))
            at = np.minimum(np.searchsorted(known, token), max(len(known) - 1, 0))
            kind = np.where(token.view(U64) <= U64(limit), 0, 2)
            if len(known):
                kind[(known[at] == token) & (kind == 0)] = 1
            p = prefix_size(n, percent)
            order = np.lexsort((token.view(U64), kind, row))
            token, kind = token[order], kind[order]
            place = np.arange(len(token)) - off[row]
            counted = np.bincount(row[kind == 0], minlength=len(n))
            keep = (kind == 0) | (place < p[row])
            yield pa.RecordBatch.from_arrays(
                [pa.array(token[keep]), pa.array(b.column(0).to_numpy()[row[keep]]), pa.array((p - counted)[row[keep]].astype(np.int32)), pa.array(kind[keep].astype(np.int8))],
                ["token", "node", "spare", "kind"],
            )

    # one shuffle: the document frequency is counted where the rows of a token are
    tokens = map_batches(nodes.select("node", "n", "head"), classes, "token long, node long, spare int, kind tinyint")
    tokens = tokens.withColumn("df", F.count(F.lit(1)).over(W.partitionBy("token"))).where("df > 1")
    # among the counted tokens those of one document come first; the others follow by frequency
    entry = F.struct("df", "token")
    per = tokens.groupBy("node").agg(
        F.first("spare").alias("spare"),
        F.array_sort(F.collect_list(F.when(F.col("kind") == 0, entry))).alias("own"),
        F.collect_list(F.when(F.col("kind") > 0, F.col("token"))).alias("rest"),
    )
    room = F.greatest(F.col("spare") + F.size("own"), F.lit(0))
    picked = per.select("node", F.concat(F.transform(F.slice("own", F.lit(1), room), lambda e: e["token"]), "rest").alias("tokens"))
    out = scratch.save(picked.select(F.explode("tokens").alias("token"), "node"))
    shared.destroy()
    return out


def _could(percent: int):
    """Rows n, p0.. and m, q0..: can the two sets reach the threshold?  Never false for a pair that does."""
    n, m = F.col("n").cast("long"), F.col("m").cast("long")
    differ = sum((F.bit_count(F.col(w).bitwiseXOR(F.col(w.replace("p", "q")))) for w in WORDS), F.lit(0)).cast("long")
    # |x ^ y| = n + m - 2 |x & y| and |x & y| (100 + percent) >= percent (n + m)
    return (F.least(n, m) * 100 >= F.greatest(n, m) * percent) & (differ * (100 + percent) <= (n + m) * (100 - percent))


def verified_links(postings: DataFrame, nodes: DataFrame, docs: DataFrame, id_col: str, text_col: str, width: int, percent: int, scratch: Scratch) -> DataFrame | None:
    """node, component over all verified links, or None without any."""
    # of tokens with the same members one is enough: the members are told by size and 128 bits of hashes
    members = [F.count(F.lit(1)).alias("size"), F.expr("bit_xor(xxhash64(node))").alias("m1"), F.expr("bit_xor(xxhash64(node, 7L))").alias("m2")]
    wide = postings.groupBy("token").agg(*members).where("size > 1").groupBy("size", "m1", "m2").agg(F.min("token").alias("w_token")).select("w_token")
    live = scratch.save(postings.join(wide, F.col("token") == F.col("w_token"), "left_semi"))
    scratch.drop(postings)
    sketches = nodes.select(F.col("node").alias("k_node"), "n", *WORDS)
    other = nodes.select(F.col("node").alias("o_node"), F.col("n").alias("m"), *(F.col(w).alias(w.replace("p", "q")) for w in WORDS))
    where = dict(nodes=nodes, docs=docs, id_col=id_col, text_col=text_col, width=width, percent=percent, scratch=scratch)

    leaders = live.groupBy(F.col("token").alias("l_token")).agg(F.array_distinct(F.array(*[F.min_by("node", F.xxhash64("node", F.lit(t))) for t in range(LEADERS)])).alias("leads"))
    meet = live.join(leaders, F.col("token") == F.col("l_token")).select("node", F.explode("leads").alias("lead")).where("node <> lead")
    meet = meet.select(F.least("node", "lead").alias("lead"), F.greatest("node", "lead").alias("node")).distinct()
    alike = meet.join(sketches, F.col("lead") == F.col("k_node")).join(other, F.col("node") == F.col("o_node")).where(_could(percent)).select("lead", "node")
    first = check_pairs(scratch.save(alike), **where)

    placed = live.withColumn("label", F.col("node"))
    if first is not None:
        labels = connected_components(first, "a", "b", scratch).select(F.col("node").alias("u_node"), "component")
        placed = live.join(labels, F.col("node") == F.col("u_node"), "left").select("token", "node", F.coalesce("component", "node").alias("label"))
    mixed = placed.groupBy(F.col("token").alias("x_token")).agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("z")).where("lo < hi")
    mixed = mixed.select("x_token", F.ceil(F.col("z") / BLOCK_MEMBERS).cast("int").alias("blocks"))
    placed = placed.join(mixed, F.col("token") == F.col("x_token")).join(sketches, F.col("node") == F.col("k_node")).select("token", "node", "label", "blocks", "n", *WORDS)
    placed = scratch.save(placed)
    left = placed.withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    right = placed.select(
        F.col("token").alias("r_token"), F.col("node").alias("lead"), F.col("label").alias("r_label"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("r_block"),
        F.col("n").alias("m"), *(F.col(w).alias(w.replace("p", "q")) for w in WORDS),
    )
    same = (F.col("token") == F.col("r_token")) & (F.col("block") == F.col("r_block"))
    pairs = left.join(right, same & (F.col("lead") < F.col("node")) & (F.col("label") != F.col("r_label")) & _could(percent))
    last = check_pairs(scratch.save(pairs.select("lead", "node").distinct()), **where)
    scratch.drop(live, placed)
    links = [x for x in (first, last) if x is not None]
    if not links:
        return None
    return connected_components(links[0] if len(links) == 1 else links[0].unionByName(links[1]), "a", "b", scratch)


def _set_rows(text: DataFrame, width: int, percent: int) -> DataFrame:
    """node, sketch (size and long parity sketch), low, high (the upper halves of the prefix tokens under both hash orders), tokens (the whole ascending set)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                sets, off = shingle_sets(b, 1, width)
                p = prefix_size(np.diff(off), percent)
                half = (sets >> U64(32)).astype(np.uint32)
                cut = lambda x, i, j: [x[k:m].tobytes() for k, m in zip(i.tolist(), j.tolist())]
                a, z = off[:-1], off[1:]
                sketch = np.column_stack([np.diff(off), parity_sketch(sets, off, LONG_PARITY)])
                cols = [[x.tobytes() for x in sketch], cut(half, a, a + p), cut(half, z - p, z), cut(sets, a, z)]
                yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, pa.binary()) for c in cols)], ["node", "sketch", "low", "high", "tokens"])

    return map_batches(text.select("node", "text"), run, "node long, sketch binary, low binary, high binary, tokens binary")


def overlap(x: np.ndarray, y: np.ndarray) -> int:
    """Common elements of two ascending distinct arrays."""
    if len(x) > len(y):
        x, y = y, x
    if not len(x):
        return 0
    at = np.searchsorted(y, x)
    return int((y[np.minimum(at, len(y) - 1)] == x).sum())


def reaches(x: np.ndarray, y: np.ndarray, percent: int = PERCENT) -> bool:
    """Does the exact overlap of two sets reach the threshold?"""
    common = overlap(x, y)
    return 100 * common >= percent * (len(x) + len(y) - common)


def _pair_filter(pairs: DataFrame, sets: DataFrame, columns: tuple[str, ...], keep) -> DataFrame:
    """lead, node of the pairs for which keep(columns of lead, columns of node) holds.

    Columns travel once a pair; a node with many partners is split by the join.
    """
    mine = sets.select(F.col("node").alias("s_node"), *(F.col(c).alias(f"x_{c}") for c in columns))
    theirs = sets.select(F.col("node").alias("t_node"), *(F.col(c).alias(f"y_{c}") for c in columns))
    half = pairs.join(mine, F.col("lead") == F.col("s_node")).drop("s_node")
    both = half.join(theirs, F.col("node") == F.col("t_node")).drop("t_node")
    k = len(columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = [b.column(c) for c in range(2, 2 + 2 * k)]
            ok = [keep([c[i].as_buffer() for c in cols[:k]], [c[i].as_buffer() for c in cols[k:]]) for i in range(b.num_rows)]
            yield b.select(["lead", "node"]).filter(pa.array(ok, pa.bool_()))

    return map_batches(both, run, "lead long, node long")


def check_pairs(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, id_col: str, text_col: str, width: int, percent: int, scratch: Scratch) -> DataFrame | None:
    """a, b of the pairs (lead, node) whose sets reach the threshold, written; None if there is none.

    Only texts of nodes in pairs are read again; their rows are few, so they are broadcast up to MOST_BROADCAST of them.
    """
    wanted = pairs.select(F.col("lead").alias("w_node")).union(pairs.select("node")).distinct()
    wanted = scratch.save(nodes.join(wanted, F.col("node") == F.col("w_node"), "left_semi").select("node", F.col("row").alias("w_row")))
    size = wanted.count()
    if not size:
        return None
    text = _keyed(docs, id_col, text_col).join(F.broadcast(wanted) if size <= MOST_BROADCAST else wanted, F.col("row") == F.col("w_row")).select("node", "text")
    sets = scratch.save(_set_rows(text, width, percent).dropDuplicates(["node"]))

    def share(x: list, y: list) -> bool:
        return all(overlap(np.frombuffer(p, np.uint32), np.frombuffer(q, np.uint32)) for p, q in zip(x, y))

    def reach(x: list, y: list) -> bool:
        return reaches(np.frombuffer(x[0], U64), np.frombuffer(y[0], U64), percent)

    def near(x: list, y: list) -> bool:
        p, q = np.frombuffer(x[0], np.int64), np.frombuffer(y[0], np.int64)
        differ = int(np.bitwise_count(p[1:].view(U64) ^ q[1:].view(U64)).sum())
        return differ * (100 + percent) <= (int(p[0]) + int(q[0])) * (100 - percent)

    candidates = _pair_filter(_pair_filter(pairs, sets, ("sketch",), near), sets, ("low", "high"), share)
    found = scratch.save(_pair_filter(candidates, sets, ("tokens",), reach).select(F.col("lead").alias("a"), F.col("node").alias("b")))
    scratch.drop(sets, wanted, pairs)
    return found if found.limit(1).count() else None


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
    ELSE list_distinct(list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2])) END AS sh FROM w),
n AS (SELECT doc_id, len(sh)::BIGINT AS n_shingles FROM s),
t AS (SELECT doc_id, unnest(sh) AS token FROM s),
pairs AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM t a JOIN t b ON a.token = b.token AND a.doc_id <> b.doc_id
  JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, na.n_shingles, nb.n_shingles
  HAVING 100 * count(*) >= 90 * (na.n_shingles + nb.n_shingles - count(*))),
reach AS (
  SELECT doc_id AS x, doc_id AS y FROM documents
  UNION SELECT reach.x, pairs.y FROM reach JOIN pairs ON reach.y = pairs.x)
SELECT n.doc_id, n.n_shingles, c.component_id FROM n JOIN (SELECT x, min(y) AS component_id FROM reach GROUP BY x) c ON c.x = n.doc_id
"""
