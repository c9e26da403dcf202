"""ISO base media containers as a column: a writer of raw 8-bit video, a box walker, and a sample-table decoder.

The walker reads nested boxes and sample tables only; payload bytes are never decoded.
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

from .common import materialise

# Fixed values of the container format.
CONTAINERS = frozenset({b"moov", b"trak", b"mdia", b"minf", b"stbl", b"dinf", b"edts", b"udta", b"moof", b"traf", b"mvex"})
UNITY = struct.pack(">9i", 0x10000, 0, 0, 0, 0x10000, 0, 0, 0, 0x40000000)

WIDTH, HEIGHT, RATE, KEY_EVERY = 16, 12, 25, 12
FRAME = WIDTH * HEIGHT


def box(kind: bytes, *parts: bytes) -> bytes:
    body = b"".join(parts)
    if len(body) + 8 < 1 << 32:
        return struct.pack(">I4s", len(body) + 8, kind) + body
    return struct.pack(">I4sQ", 1, kind, len(body) + 16) + body


def full(kind: bytes, version: int, flags: int, *parts: bytes) -> bytes:
    return box(kind, struct.pack(">I", version << 24 | flags), *parts)


def wrap(payload: bytes) -> bytes:
    """A file with one video track of uncompressed 8-bit frames (a positive multiple of FRAME bytes), a keyframe every KEY_EVERY."""
    frames = len(payload) // FRAME
    if not frames or len(payload) % FRAME:
        raise ValueError(f"the payload must be a positive multiple of {FRAME} bytes")
    start = box(b"ftyp", b"isom", struct.pack(">I", 512), b"isomiso2mp41")
    entry = box(b"raw ", bytes(6), struct.pack(">H", 1), bytes(16), struct.pack(">2H2I", WIDTH, HEIGHT, 72 << 16, 72 << 16), bytes(4), struct.pack(">H", 1), bytes(32), struct.pack(">Hh", 8, -1))
    chunk = 64  # frames in a chunk
    chunks = -(-frames // chunk)
    runs = [(1, chunk)] * (frames >= chunk) + [(chunks, frames - chunk * (chunks - 1))] * bool(frames % chunk)
    keys = range(1, frames + 1, KEY_EVERY)

    def movie(data_at: int) -> bytes:
        wide = data_at + len(payload) >= 1 << 32
        offsets = [data_at + k * chunk * FRAME for k in range(chunks)]
        table = box(
            b"stbl",
            full(b"stsd", 0, 0, struct.pack(">I", 1), entry),
            full(b"stts", 0, 0, struct.pack(">3I", 1, frames, 1)),
            full(b"stss", 0, 0, struct.pack(f">I{len(keys)}I", len(keys), *keys)),
            full(b"stsc", 0, 0, struct.pack(">I", len(runs)), *(struct.pack(">3I", at, n, 1) for at, n in runs)),
            full(b"stsz", 0, 0, struct.pack(">2I", FRAME, frames)),
            full(b"co64" if wide else b"stco", 0, 0, struct.pack(f">I{chunks}{'Q' if wide else 'I'}", chunks, *offsets)),
        )
        info = box(b"minf", full(b"vmhd", 0, 1, bytes(8)), box(b"dinf", full(b"dref", 0, 0, struct.pack(">I", 1), full(b"url ", 0, 1))), table)
        media = box(b"mdia", full(b"mdhd", 0, 0, struct.pack(">4IHH", 0, 0, RATE, frames, 0x55C4, 0)), full(b"hdlr", 0, 0, bytes(4), b"vide", bytes(12), b"frames\0"), info)
        track = box(b"trak", full(b"tkhd", 0, 3, struct.pack(">5I", 0, 0, 1, 0, frames), bytes(16), UNITY, struct.pack(">2I", WIDTH << 16, HEIGHT << 16)), media)
        head = full(b"mvhd", 0, 0, struct.pack(">4IIH", 0, 0, RATE, frames, 0x10000, 0x100), bytes(10), UNITY, bytes(24), struct.pack(">I", 2))
        return box(b"moov", head, track)

    head = 8 if len(payload) + 8 < 1 << 32 else 16
    size = len(movie(0))
    index = movie(len(start) + size + head)
    if len(index) != size:  # 64-bit chunk offsets made it longer
        index = movie(len(start) + len(index) + head)
    return start + index + box(b"mdat", payload)


def walk(data: bytes | memoryview, at: int = 0, end: int | None = None, path: tuple[bytes, ...] = ()) -> Iterator[tuple[tuple[bytes, ...], int, int]]:
    """(path of box kinds, first and end byte of the body) of every box, parents first; 64-bit sizes and size 0 (to the end) too."""
    end = len(data) if end is None else end
    while at + 8 <= end:
        size, kind = struct.unpack_from(">I4s", data, at)
        body = at + 8
        if size == 1:
            (size,) = struct.unpack_from(">Q", data, body)
            body += 8
        elif size == 0:
            size = end - at
        stop = at + size
        if stop > end or body > stop:
            raise ValueError(f"box {kind!r} at {at} goes beyond its parent")
        here = (*path, kind)
        yield here, body, stop
        if kind in CONTAINERS:
            yield from walk(data, body, stop, here)
        at = stop


def tracks(data: bytes | memoryview) -> list[dict]:
    """Of each track: codec, handler, timescale, duration, sample offsets and sizes, keyframe numbers (from 0), all decoded from its tables."""
    found: list[dict] = []
    for path, at, end in walk(data):
        kind = path[-1]
        if kind == b"trak":
            found.append({"handler": "", "codec": "", "timescale": 0, "duration": 0, "width": 0, "height": 0, "keys": None})
        if not found or b"trak" not in path:
            continue
        one = found[-1]
        u32 = lambda n, o=0: np.frombuffer(data, ">u4", n, at + o).astype(np.int64)
        if kind == b"mdhd":
            one["timescale"], one["duration"] = struct.unpack_from(">IQ" if data[at] else ">II", data, at + (20 if data[at] else 12))
        elif kind == b"tkhd":
            one["width"], one["height"] = (x >> 16 for x in struct.unpack_from(">II", data, end - 8))
        elif kind == b"hdlr":
            one["handler"] = bytes(data[at + 8 : at + 12]).decode("latin1")
        elif kind == b"stsd":
            one["codec"] = bytes(data[at + 12 : at + 16]).decode("latin1").strip()
        elif kind == b"stts":
            one["times"] = u32(2 * int(u32(1, 4)[0]), 8).reshape(-1, 2)
        elif kind == b"stss":
            one["keys"] = u32(int(u32(1, 4)[0]), 8) - 1
        elif kind == b"stsc":
            one["runs"] = u32(3 * int(u32(1, 4)[0]), 8).reshape(-1, 3)
        elif kind == b"stsz":
            size, n = u32(2, 4).tolist()
            one["sizes"] = np.full(n, size) if size else u32(n, 12)
        elif kind == b"stz2":
            width, n = int(data[at + 7]), int(u32(1, 8)[0])
            raw = np.frombuffer(data, ">u2" if width == 16 else np.uint8, n if width != 4 else -(-n // 2), at + 12).astype(np.int64)
            one["sizes"] = np.stack([raw >> 4, raw & 15], 1).ravel()[:n] if width == 4 else raw
        elif kind in (b"stco", b"co64"):
            n = int(u32(1, 4)[0])
            one["chunks"] = u32(n, 8) if kind == b"stco" else np.frombuffer(data, ">u8", n, at + 8).astype(np.int64)
    for one in found:
        sizes, chunks, runs = one.get("sizes", np.zeros(0, np.int64)), one.pop("chunks", np.zeros(0, np.int64)), one.pop("runs", np.zeros((0, 3), np.int64))
        one["sizes"] = sizes
        if not len(runs):
            one["offsets"] = np.zeros(0, np.int64)
            continue
        each = np.repeat(runs[:, 1], np.diff(np.append(runs[:, 0] - 1, len(chunks))))  # samples in every chunk
        first = np.cumsum(each) - each
        of = np.repeat(np.arange(len(chunks)), each)[: len(sizes)]
        before = np.cumsum(sizes) - sizes
        one["offsets"] = chunks[of] + before - before[first[of]]
    return found


def ranges(offsets: np.ndarray, sizes: np.ndarray) -> list[tuple[int, int]]:
    """(offset, length) of byte runs, neighbours joined."""
    if not len(offsets):
        return []
    cut = np.flatnonzero(offsets[1:] != offsets[:-1] + sizes[:-1]) + 1
    starts = np.append(0, cut)
    return list(zip(offsets[starts].tolist(), np.add.reduceat(sizes, starts).tolist()))


def store_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media: each whole text (null: empty) as UTF-8, filled with spaces to a positive multiple of FRAME, in a container."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = [(x or "").encode("utf-8", "surrogatepass") for x in part.column(1).to_pylist()]
                media = [wrap(x.ljust(max(FRAME, -(-len(x) // FRAME) * FRAME), b" ")) for x in texts]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) for x in texts], pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return cols.mapInArrow(write, "doc_id bigint, n_bytes bigint, media binary")


INDEX = "codec string, handler string, width int, height int, timescale bigint, duration bigint, n_samples bigint, keyframes array<struct<offset:bigint,length:bigint>>, samples array<struct<offset:bigint,length:bigint>>"


def media_index(media: DataFrame, digest: bool = False) -> DataFrame:
    """First track of every stored container: codec, size, timescale, duration, keyframe byte ranges and joined sample ranges.

    Reads boxes and sample tables only; with digest=True it also reads the payload by the sample ranges and adds
    payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256. A container without a track gives empty lists.
    """
    extra = ", payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string" * digest
    names = [x.strip().split(" ")[0] for x in ("doc_id bigint, n_bytes bigint, codec string, handler string, width int, height int, timescale bigint, duration bigint, n_samples bigint, keyframes x, samples x" + extra).split(",")]
    spans = pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64())]))
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), spans, spans] + [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string()] * digest

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for name, n, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                data = data.as_py() or b""
                one = next(iter(tracks(data)), None) or {"codec": "", "handler": "", "width": 0, "height": 0, "timescale": 0, "duration": 0, "keys": None, "offsets": np.zeros(0, np.int64), "sizes": np.zeros(0, np.int64)}
                offsets, sizes = one["offsets"], one["sizes"][: len(one["offsets"])]
                keys = np.arange(len(offsets)) if one["keys"] is None else one["keys"]  # no table of keyframes: all are
                every = ranges(offsets, sizes)
                pairs = lambda x: [{"offset": a, "length": b} for a, b in x]
                row = (name, n, one["codec"], one["handler"], one["width"], one["height"], one["timescale"], one["duration"], len(sizes), pairs(ranges(offsets[keys], sizes[keys])), pairs(every))
                if digest:
                    payload = b"".join(data[a : a + b] for a, b in every)
                    row += (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(data), hashlib.sha256(data).hexdigest())
                rows.append(row)
            cols = list(zip(*rows)) or [[]] * len(kinds)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names)

    return media.select("doc_id", "n_bytes", "media").mapInArrow(read, "doc_id bigint, n_bytes bigint, " + INDEX + extra)


def media_features(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """Stores every text as media in the shared folder, reads the stored bytes back and describes them; see media_index().

    Null and empty texts become one frame of spaces. Equal texts give equal media; repeated rows are stored one by one, a null doc_id like any other; an
    empty table gives no rows; other columns are ignored. One text's media is held in memory at a time, however long it is.
    """
    return media_index(materialise(spark, store_media(docs), "media"), digest=True)
