import zlib

import numpy as np
from graphschema import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from graphschema.llm import packing, simple8b, tokens
from graphschema.llm.tokens import PieceEncoder

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
LIBRARY, PIECES = Tokenizer.from_file(PATH), PieceEncoder(PATH)


def whole(text):
    return LIBRARY.encode(text or "", add_special_tokens=False).ids


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(alphabet=st.sampled_from(list("ab1.,!'st \n\t\x1c\x85 　é界<|>")), max_size=40), max_size=8))
def test_pieces_give_the_whole_texts_ids(texts):
    assert [np.frombuffer(x, "<u4").tolist() for x in PIECES.encode(texts)] == [whole(t) for t in texts]


def test_kept_pieces_are_bounded(monkeypatch):
    """Also when ids are read by zip(), which leaves the generator at its last one."""
    monkeypatch.setattr(tokens, "PIECES_KEPT", 500)
    own = PieceEncoder(PATH)
    for k in range(40):
        texts = [" ".join(f"w{k}x{j}" for j in range(50)) + " " + "y" * 60]
        assert [np.frombuffer(x, "<u4").tolist() for _, x in zip(texts, own.encode(texts))] == [whole(t) for t in texts]
        assert len(own.inner) <= 600


def test_marks_at_words_need_no_encoding_of_their_own(monkeypatch):
    mine, asked = PieceEncoder(PATH), []
    monkeypatch.setattr(mine, "_inner_ids", lambda x, f=mine._inner_ids: asked.extend(x) or f(x))
    text = "a gar\u00e7onnet, gar\u00e7onnet; gar\u00e7onnet.\nThe gar\u00e7onnet's x\u00b2, \u03b1\u03b2c, cafe\u0301, don't<|endoftext|>a ab\u03b1, a1 \u01c5z! \ud55c, z"
    assert [np.frombuffer(x, "<u4").tolist() for x in mine.encode([text])] == [whole(text)]
    assert sum("gar" in x for x in asked) == 1


def test_released_pieces_are_encoded_again(monkeypatch):
    monkeypatch.setattr(tokens, "_encoders", {})
    first = list(tokens.encoder(PATH).encode(["some words, some words"]))
    tokens.release()
    assert not tokens.encoder(PATH).inner and list(tokens.encoder(PATH).encode(["some words, some words"])) == first


@settings(max_examples=100, deadline=None)
@given(st.lists(st.one_of(st.just(0), st.integers(0, 70), st.integers(0, 50256), st.integers(0, (1 << 64) - 1)), max_size=3000))
def test_words_round_trip(values):
    v = np.array(values, np.uint64)
    words, blocks = simple8b.pack(v)
    assert (simple8b.unpack(words) == v).all()
    for k in range(len(blocks) - 1):
        assert (simple8b.unpack(words[blocks[k] : blocks[k + 1]]) == v[k * simple8b.BLOCK : (k + 1) * simple8b.BLOCK]).all()


@pytest.mark.parametrize("n", [0, 1, 1023, 1024, 1025, 600_000])
def test_zeros_and_escapes(n):
    for v in (np.zeros(n, np.uint64), np.full(n, (1 << 64) - 1, np.uint64), np.where(np.arange(n) % 3 == 0, np.uint64(1 << 61), np.uint64(1))):
        v = v.astype(np.uint64)
        assert (simple8b.unpack(simple8b.pack(v)[0]) == v).all()


def expected(rows, end):
    rows = sorted(rows, key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.text is not None, r.text or ""))
    out, start = [], 0
    for r in rows:
        ids = np.array(whole(r.text) + [end], "<u4")
        out.append((r.doc_id, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


def test_files_hold_every_document(spark, odd_docs, no_docs):
    got = simple8b.encode_corpus(spark, odd_docs, PATH).collect()
    key = lambda x: (x[1],)
    assert sorted([tuple(r) for r in got], key=key) == sorted(expected(odd_docs.collect(), 2), key=key)
    assert simple8b.encode_corpus(spark, no_docs, PATH).count() == 0


def test_shards_read_back_with_ids(spark, odd_docs, folder):
    simple8b.write_ids(odd_docs, folder, PATH, shard_mb=0.001).collect()
    rows = simple8b.read_ids(spark, folder, with_ids=True).collect()
    texts = {r.doc_id: r.text for r in odd_docs.collect()}
    assert len(rows) == odd_docs.count() and all(r.ids == whole(texts[r.doc_id]) + [2] for r in rows)
    assert max(r.part for r in rows) == 0


def test_files_roll_within_a_shard(spark, odd_docs, folder, monkeypatch):
    monkeypatch.setattr(simple8b.ShardWriter, "CHUNK", simple8b.BLOCK)
    files = simple8b.write_ids(odd_docs, folder, PATH, shard_mb=100, file_mb=0.001).collect()
    rows = simple8b.read_ids(spark, folder, with_ids=True).collect()
    texts = {r.doc_id: r.text for r in odd_docs.collect()}
    assert len({(f.shard, f.part) for f in files}) == len(files) > 1 and sum(f.n_docs for f in files) == len(rows) == odd_docs.count()
    assert all(r.ids == whole(texts[r.doc_id]) + [2] for r in rows)


def check_packing(docs, rows, capacity):
    ids = {r.doc_id: whole(r.text) + [0] for r in docs}
    bins, pieces = {}, {}
    for r in rows:
        own = ids[r.doc_id][r.start : r.start + r.length]
        assert len(own) == r.length and zlib.crc32(np.array(own, "<u4").tobytes()) == r.ids_crc32
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
        pieces.setdefault(r.doc_id, []).append((r.piece, r.start, r.length))
    for v in bins.values():
        at = 0
        for offset, n in sorted(v):
            assert offset == at
            at += n
        assert at <= capacity
    return bins, pieces


def test_packing_places_every_piece_once(spark, odd_docs, no_docs):
    rows = packing.pack_corpus(spark, odd_docs, PATH, capacity=256).collect()
    docs = odd_docs.collect()
    bins, pieces = check_packing(docs, rows, 256)
    for d in docs:
        total = len(whole(d.text)) + 1
        copies = sum(x.doc_id == d.doc_id for x in docs)
        own = sorted(pieces[d.doc_id])
        assert sum(x[2] for x in own) == total * copies and len(own) == copies * max(1, -(-total // 256))
    assert len(bins) == -(-sum(r.length for r in rows) // 256)
    assert packing.pack_corpus(spark, no_docs, PATH).count() == 0


def optimum(items, capacity):
    items, best = sorted(items, reverse=True), [len(items)]

    def go(k, room):
        if len(room) >= best[0]:
            return
        if k == len(items):
            best[0] = len(room)
            return
        for i in range(len(room)):
            if room[i] >= items[k] and room[i] not in room[:i]:
                room[i] -= items[k]
                go(k + 1, room)
                room[i] += items[k]
        room.append(capacity - items[k])
        go(k + 1, room)
        room.pop()

    go(0, [])
    return best[0]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=9))
def test_branch_and_bound_reaches_the_optimum(items):
    counts = {s: items.count(s) for s in items}
    plan, said = packing.bin_completion(counts, 20)
    held = {}
    for filling, times in plan:
        assert sum(s * n for s, n in filling) <= 20
        for s, n in filling:
            held[s] = held.get(s, 0) + n * times
    best = optimum(items, 20)
    assert held == counts and said["lower_bound"] <= best == said["sequences"]
    assert said["sequences"] <= sum(n for _, n in packing.best_fit(counts, 20))


def test_sequences_of_five_and_more_pieces_reach_the_optimum():
    import random

    r, better = random.Random(3), 0
    for _ in range(150):
        items = [r.randint(5, 16) for _ in range(r.randint(9, 11))]
        counts = {s: items.count(s) for s in items}
        plan, said = packing.bin_completion(counts, 50)
        assert said["optimal"] and said["sequences"] == optimum(items, 50)
        better += said["sequences"] < sum(n for _, n in packing.best_fit(counts, 50))
    assert better


@pytest.mark.parametrize("capacity,items,best", [(60, [2, 5, 5, 8, 10, 10, 11, 12, 14, 15, 27], 2), (100, [11, 12, 14, 19, 25, 26, 27, 33, 37, 46, 46], 3)])
def test_fillings_of_many_pieces_are_seen(capacity, items, best):
    plan, said = packing.bin_completion({s: items.count(s) for s in items}, capacity)
    assert best == optimum(items, capacity) == said["sequences"] and said["optimal"]


def test_fillings_of_any_number_of_pieces():
    sizes = [11, 12, 13, 14]
    found = list(packing.completions(sizes, dict.fromkeys(sizes, 3), 14, 50, lambda: True))
    assert found and all(14 + 50 - sum(s * n for s, n in f) < 11 for f in found)
    assert max(sum(n for _, n in f) for f in packing.completions([3, 9], {3: 9, 9: 2}, 9, 18, lambda: True)) == 7
