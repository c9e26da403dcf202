import hashlib
import struct
import zlib

import numpy as np
import pytest

from graphschema.llm import media


@pytest.mark.parametrize("frames", [1, 2, 63, 64, 65, 700])
def test_payload_reads_back(frames):
    payload = np.random.default_rng(frames).bytes(frames * media.FRAME)
    data = media.wrap(payload)
    (one,) = media.tracks(data)
    assert b"".join(data[a : a + n] for a, n in media.ranges(one["offsets"], one["sizes"])) == payload
    assert one["codec"] == "raw" and one["duration"] == frames and (one["width"], one["height"]) == (16, 12)
    assert one["keys"].tolist() == list(range(0, frames, media.KEY_EVERY))


def test_tables_of_other_writers():
    u = lambda *x: struct.pack(f">{len(x)}I", *x)
    table = media.box(b"stbl", media.full(b"stsd", 0, 0, u(1), media.box(b"twos", bytes(28))), media.full(b"stsc", 0, 0, u(2, 1, 2, 1, 2, 1, 1)), media.full(b"stsz", 0, 0, u(0, 3, 5, 6, 7)), media.full(b"co64", 0, 0, u(2), struct.pack(">2Q", 1000, 2000)))
    half = media.box(b"stbl", media.full(b"stz2", 0, 0, u(4, 3), bytes([0x56, 0x70])), media.full(b"stsc", 0, 0, u(1, 1, 3, 1)), media.full(b"stco", 0, 0, u(1, 64)))
    head = media.full(b"mdhd", 1, 0, struct.pack(">2QIQ", 0, 0, 600, 1200))
    wide = struct.pack(">I4sQ", 1, b"free", 20) + bytes(4)  # a 64-bit box size
    moov = media.box(b"moov", *(media.box(b"trak", media.box(b"mdia", head, media.box(b"minf", t))) for t in (table, half)))
    a, b = media.tracks(wide + moov + struct.pack(">I4s", 0, b"mdat") + bytes(9))
    assert a["offsets"].tolist() == [1000, 1005, 2000] and a["sizes"].tolist() == [5, 6, 7] and a["keys"] is None and a["timescale"] == 600 and a["duration"] == 1200
    assert b["sizes"].tolist() == [5, 6, 7] and b["offsets"].tolist() == [64, 69, 75]
    with pytest.raises(ValueError):
        list(media.walk(struct.pack(">I4s", 50, b"moov")))


def test_every_row_is_stored(spark, odd_docs, no_docs):
    docs = {r.doc_id: (r.text or "").encode() for r in odd_docs.collect()}
    rows = media.media_features(spark, odd_docs).collect()
    assert len(rows) == odd_docs.count()
    for r in rows:
        text = docs[r.doc_id]
        payload = text.ljust(max(192, -(-len(text) // 192) * 192), b" ")
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert sum(k.length for k in r.samples) == len(payload) and r.media_sha256 == hashlib.sha256(media.wrap(payload)).hexdigest()
    assert media.media_features(spark, no_docs).count() == 0
