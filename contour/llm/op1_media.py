"""Media columns: ISO base media containers as a binary column.

``mux`` stores a payload as fixed-size access units in an ISO container; ``probe`` walks the
nested boxes of any such container, decodes the sample tables and returns codec, duration and
the byte ranges of keyframes.  probe looks at headers only: payload bytes are never decoded.
``read_units`` reads the payload back by its sample table.

Results for odd input: null or empty bytes, and bytes that are no container, give a row with
``error`` set and null features; a box that claims more than its parent holds ends the walk of
that parent; null text counts as empty text; rows may repeat; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Fixed values of the container format.
CONTAINERS = (b"moov", b"trak", b"edts", b"mdia", b"minf", b"dinf", b"stbl", b"mvex", b"moof", b"traf", b"udta")
UNIT, RATE, CHUNK_UNITS, SYNC_EVERY = 64, 8000, 64, 16


def _box(kind: bytes, *parts: bytes) -> bytes:
    body = b"".join(parts)
    if len(body) + 8 < 2**32:
        return struct.pack(">I4s", len(body) + 8, kind) + body
    return struct.pack(">I4sQ", 1, kind, len(body) + 16) + body


def _full(kind: bytes, version: int, flags: int, *parts: bytes) -> bytes:
    return _box(kind, struct.pack(">I", version << 24 | flags), *parts)


_MATRIX = struct.pack(">9I", 0x10000, 0, 0, 0, 0x10000, 0, 0, 0, 0x40000000)


def mux_bytes(payload: bytes, unit: int = UNIT, rate: int = RATE, chunk_units: int = CHUNK_UNITS, sync_every: int = SYNC_EVERY) -> bytes:
    """One audio track of unsigned 8-bit samples; payload is a positive multiple of unit bytes."""
    n = len(payload) // unit
    chunks = -(-n // chunk_units)
    ticks = n * unit
    entry = _box(b"raw ", bytes(6), struct.pack(">H", 1), bytes(8), struct.pack(">HHHHI", 1, 8, 0, 0, rate << 16))
    runs = [(1, chunk_units)] if chunks > 1 or n == chunk_units else []
    if n % chunk_units:
        runs.append((chunks, n % chunk_units))
    sync = np.arange(1, n + 1, sync_every, dtype=">u4")
    wide = len(payload) + 4096 + 8 * chunks + 4 * len(sync) >= 2**32

    def moov(first: int) -> bytes:
        at = first + np.arange(chunks, dtype=np.int64) * (chunk_units * unit)
        offsets = _full(b"co64", 0, 0, struct.pack(">I", chunks), at.astype(">u8").tobytes()) if wide else _full(b"stco", 0, 0, struct.pack(">I", chunks), at.astype(">u4").tobytes())
        stbl = _box(
            b"stbl",
            _full(b"stsd", 0, 0, struct.pack(">I", 1), entry),
            _full(b"stts", 0, 0, struct.pack(">III", 1, n, unit)),
            _full(b"stsc", 0, 0, struct.pack(">I", len(runs)), *(struct.pack(">III", c, k, 1) for c, k in runs)),
            _full(b"stsz", 0, 0, struct.pack(">II", unit, n)),
            offsets,
            _full(b"stss", 0, 0, struct.pack(">I", len(sync)), sync.tobytes()),
        )
        dref = _full(b"dref", 0, 0, struct.pack(">I", 1), _full(b"url ", 0, 1))
        minf = _box(b"minf", _full(b"smhd", 0, 0, bytes(4)), _box(b"dinf", dref), stbl)
        mdhd = _full(b"mdhd", 1, 0, struct.pack(">QQIQHH", 0, 0, rate, ticks, 0x55C4, 0))
        hdlr = _full(b"hdlr", 0, 0, bytes(4), b"soun", bytes(12), b"sound\0")
        tkhd = _full(b"tkhd", 1, 7, struct.pack(">QQIIQ", 0, 0, 1, 0, ticks), bytes(8), struct.pack(">HHHH", 0, 0, 0x100, 0), _MATRIX, bytes(8))
        mvhd = _full(b"mvhd", 1, 0, struct.pack(">QQIQIH", 0, 0, rate, ticks, 0x10000, 0x100), bytes(10), _MATRIX, bytes(24), struct.pack(">I", 2))
        return _box(b"moov", mvhd, _box(b"trak", tkhd, _box(b"mdia", mdhd, hdlr, minf)))

    head = _box(b"ftyp", b"isom", struct.pack(">I", 512), b"isomiso2mp41")
    before = len(head) + len(moov(0)) + (8 if len(payload) + 8 < 2**32 else 16)
    return b"".join((head, moov(before), _box(b"mdat", payload)))


def walk(data: memoryview, start: int, end: int, path: tuple[bytes, ...] = (), depth: int = 0) -> Iterator[tuple[tuple[bytes, ...], int, int]]:
    """(path, body start, body end) of every box, parents before children."""
    while end - start >= 8:
        size, kind = struct.unpack_from(">I4s", data, start)
        body = start + 8
        if size == 1:
            if end - start < 16:
                return
            size = struct.unpack_from(">Q", data, body)[0]
            body += 8
        elif size == 0:
            size = end - start
        if size < body - start or start + size > end:
            return
        yield (*path, kind), body, start + size
        if kind in CONTAINERS and depth < 16:
            yield from walk(data, body, start + size, (*path, kind), depth + 1)
        start += size


def _table(data: memoryview, at: int, end: int, width: int, big: bool = False) -> np.ndarray:
    """The counted table of a full box; entries beyond the box are not there."""
    n = min(struct.unpack_from(">I", data, at + 4)[0], (end - at - 8) // (width * (8 if big else 4)))
    return np.frombuffer(data, ">u8" if big else ">u4", n * width, at + 8).astype(np.int64).reshape(n, width)


class Track:
    """Decoded sample tables of one track."""

    def __init__(self) -> None:
        self.codec = self.handler = None
        self.timescale = self.duration = 0
        self.size, self.offset, self.sync = (np.zeros(0, np.int64) for _ in range(3))

    def decode(self, data: memoryview, boxes: dict[bytes, tuple[int, int]]) -> None:
        if b"mdhd" in boxes:
            at, _ = boxes[b"mdhd"]
            self.timescale, self.duration = struct.unpack_from(">IQ", data, at + 20) if data[at] == 1 else struct.unpack_from(">II", data, at + 12)
        if b"hdlr" in boxes:
            self.handler = bytes(data[boxes[b"hdlr"][0] + 8 : boxes[b"hdlr"][0] + 12]).decode("latin-1")
        if b"stsd" in boxes:
            self.codec = bytes(data[boxes[b"stsd"][0] + 12 : boxes[b"stsd"][0] + 16]).decode("latin-1")
        if b"stsz" not in boxes or b"stsc" not in boxes:
            return
        at, end = boxes[b"stsz"]
        fixed, n = struct.unpack_from(">II", data, at + 4)
        self.size = np.full(min(n, len(data)), fixed, np.int64) if fixed else _table(data, at + 4, end, 1)[:, 0]
        chunk = _table(data, *boxes[b"co64"], 1, True)[:, 0] if b"co64" in boxes else _table(data, *boxes[b"stco"], 1)[:, 0] if b"stco" in boxes else np.zeros(0, np.int64)
        runs = _table(data, *boxes[b"stsc"], 3)
        if not len(runs) or not len(chunk):
            self.size = self.size[:0]
            return
        until = np.append(runs[1:, 0], len(chunk) + 1)
        per_chunk = np.repeat(runs[:, 1], np.clip(until - runs[:, 0], 0, len(chunk)))[: len(chunk)]
        of = np.repeat(np.arange(len(per_chunk)), per_chunk)[: len(self.size)]
        self.size = self.size[: len(of)]
        ends = np.cumsum(self.size)
        first = np.searchsorted(of, np.arange(len(per_chunk)))
        before = np.append(0, ends)[first[of]] if len(of) else ends
        self.offset = chunk[of] + ends - self.size - before
        self.sync = _table(data, *boxes[b"stss"], 1)[:, 0] - 1 if b"stss" in boxes else np.arange(len(self.size))
        self.sync = self.sync[(self.sync >= 0) & (self.sync < len(self.size))]

    def ranges(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(offset, length) of the named samples, neighbours joined."""
        if not len(which):
            return which, which
        at, n = self.offset[which], self.size[which]
        head = np.append(True, at[1:] != at[:-1] + n[:-1])
        first = np.flatnonzero(head)
        return at[first], np.add.reduceat(n, first)


def tracks(media: bytes) -> list[Track]:
    data, out, boxes = memoryview(media), [], None
    found = []
    for path, at, end in walk(data, 0, len(data)):
        if path[-1] == b"trak":
            boxes = {}
            found.append(boxes)
        elif boxes is not None and b"trak" in path:
            boxes.setdefault(path[-1], (at, end))
    for boxes in found:
        t = Track()
        t.decode(data, boxes)
        out.append(t)
    return out


def read_units(media: bytes, track: Track) -> bytes:
    """The track's payload, read by its sample table."""
    at, n = track.ranges(np.arange(len(track.size)))
    return b"".join(media[a : a + k] for a, k in zip(at.tolist(), n.tolist()))


PROBE_TYPE = pa.struct([
    ("codec", pa.string()), ("handler", pa.string()), ("timescale", pa.int64()), ("duration", pa.int64()), ("units", pa.int64()),
    ("key_offset", pa.list_(pa.int64())), ("key_length", pa.list_(pa.int64())), ("error", pa.string()),
])
PROBE_SCHEMA = "struct<codec string, handler string, timescale long, duration long, units long, key_offset array<long>, key_length array<long>, error string>"


def probe_bytes(media: bytes | None) -> tuple[dict, Track | None]:
    none = dict.fromkeys(("codec", "handler", "timescale", "duration", "units", "key_offset", "key_length"))
    if not media:
        return none | {"error": "no bytes"}, None
    try:
        found = tracks(media)
    except (struct.error, ValueError, IndexError) as e:
        return none | {"error": str(e)}, None
    if not found:
        return none | {"error": "no track"}, None
    t = found[0]
    at, n = t.ranges(t.sync)
    return {"codec": t.codec, "handler": t.handler, "timescale": t.timescale, "duration": t.duration, "units": len(t.size), "key_offset": at.tolist(), "key_length": n.tolist(), "error": None}, t


def mux(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", unit: int = UNIT) -> DataFrame:
    """doc_id, n_bytes, media: each text's UTF-8 bytes, zero-padded to a positive multiple of unit, in a container."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in _small(whole, 1):
                media, sizes = [], []
                for t in b.column(1):
                    raw = t.as_buffer().to_pybytes() if t.is_valid else b""
                    sizes.append(len(raw))
                    media.append(mux_bytes(raw + bytes(max(unit, -(-len(raw) // unit) * unit) - len(raw)), unit))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"doc_id {kind}, n_bytes long, media binary")


def _small(batch: pa.RecordBatch, column: int, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    from contour.llm.text import slices

    yield from slices(batch, batch.schema.names[column], most)


def probe(media: DataFrame, media_col: str = "media", keep: tuple[str, ...] = ("doc_id", "n_bytes")) -> DataFrame:
    """keep columns, probe (codec, duration, keyframe ranges, error) and what is read back of the stored payload."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in _small(whole, len(keep)):
                rows, size, sha, tail, total, own = [], [], [], [], [], []
                for m in b.column(len(keep)):
                    data = m.as_buffer().to_pybytes() if m.is_valid else b""
                    found, track = probe_bytes(data)
                    back = read_units(data, track) if track else b""
                    rows.append(found)
                    size.append(len(back))
                    sha.append(hashlib.sha256(back).hexdigest())
                    tail.append(zlib.crc32(back[-UNIT:]))
                    total.append(len(data))
                    own.append(hashlib.sha256(data).hexdigest())
                yield pa.RecordBatch.from_arrays(
                    [*(b.column(i) for i in range(len(keep))), pa.array(rows, PROBE_TYPE), pa.array(size, pa.int64()), pa.array(sha), pa.array(tail, pa.int64()), pa.array(total, pa.int64()), pa.array(own)],
                    [*keep, "probe", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256"],
                )

    kept = ", ".join(f"{c} {media.schema[c].dataType.simpleString()}" for c in keep)
    return media.select(*keep, media_col).mapInArrow(run, f"{kept}, probe {PROBE_SCHEMA}, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    p = F.col("probe")
    ranges = F.concat_ws(
        ",", F.transform(F.arrays_zip(p["key_offset"], p["key_length"]), lambda r: F.concat_ws("+", r["key_offset"].cast("string"), r["key_length"].cast("string")))
    )
    feature = F.concat_ws(
        "|", p["codec"], p["handler"], p["timescale"].cast("string"), p["duration"].cast("string"), p["units"].cast("string"),
        F.size(p["key_offset"]).cast("string"), F.element_at(F.split(ranges, ","), 1), F.md5(ranges), p["error"],
    )
    return probe(mux(docs)).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", feature.alias("feature"))
