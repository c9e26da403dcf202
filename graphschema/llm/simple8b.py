"""Simple-8b coding of token ids, shard files with per-block offsets, and their Spark writer and reader.

Shard file: MAGIC, then the 64-bit little-endian words of all blocks, then the footer (document ids and a mask of null
ids, ids per document, first word of each block), then a trailer of five 64-bit counts and MAGIC. A block holds BLOCK
ids and starts at a word, so any block decodes alone.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise, new_folder, parts_for
from .tokens import encoder, trim

MAGIC = b"S8BIDS01"
BLOCK = 1024
CHUNK_BLOCKS = 128
MOST_PARTITIONS = 100_000

# Ids in a word by selector; selector 0 is a run of zeros and selector 1 the escape, whose value is the
# next word. Bits of each id by selector.
COUNTS = np.array([120, 1, 60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1], np.int64)
BITS = np.array([0, 64, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60], np.int64)


def pack(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of the ids (any unsigned 64-bit values) and the first word of each block, with the number of words last."""
    n = len(ids)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(1, np.int64)
    top = int(ids.max())
    small = ids.astype(np.uint32) if top < 1 << 32 else ids  # narrow comparisons
    ids = np.ascontiguousarray(ids, np.uint64)
    at = np.arange(n, dtype=np.int32)
    room = np.minimum(n, (at // BLOCK + 1) * BLOCK).astype(np.int32) - at
    selector = np.full(n, 15, np.uint8)
    if top >= 1 << 60:
        selector[ids >= np.uint64(1 << 60)] = 1
    order = (14, 13, 12, 11, 10, 9, 8, 7, 6, 5, 4, 3, 2, 0)  # ever more ids to a word: the last that fits stays
    for s, narrower in zip(order, (*order[1:], 0)):
        bound = 1 << int(BITS[s])
        if top < bound:  # all are that small
            selector[room >= COUNTS[s]] = s
            continue
        stop = np.where(small < small.dtype.type(bound), np.int32(n), at)
        np.minimum.accumulate(stop[::-1], out=stop[::-1])
        stop -= at
        longest = int(stop.max())
        if longest >= COUNTS[s]:
            np.minimum(stop, room, out=stop)
            selector[stop >= COUNTS[s]] = s
        if longest < COUNTS[narrower] and s:  # runs of still smaller ids are no longer
            break
    step = COUNTS[selector].astype(np.int32)
    starts = np.zeros(n, bool)
    lane = np.arange(0, n, BLOCK, dtype=np.int32)
    ends = np.minimum(lane + BLOCK, n)
    while len(lane):  # all blocks advance by one word at a time
        starts[lane] = True
        lane = lane + step[lane]
        going = lane < ends
        if not going.all():
            lane, ends = lane[going], ends[going]
    first = np.flatnonzero(starts)
    kinds = selector[first]
    places = np.arange(len(first)) + np.cumsum(kinds == 1) - (kinds == 1)
    words = np.zeros(len(first) + int((kinds == 1).sum()), np.uint64)
    for s in np.unique(kinds):
        mine = kinds == s
        word = np.full(int(mine.sum()), int(s) << 60, np.uint64)
        if s == 1:
            words[places[mine] + 1] = ids[first[mine]]
        elif s:
            for k in range(int(COUNTS[s])):
                word |= ids[first[mine] + k] << np.uint64(k * int(BITS[s]))
        words[places[mine]] = word
    blocks = np.append(places[np.searchsorted(first, np.arange(0, n, BLOCK))], len(words)).astype(np.int64)
    return words, blocks


def unpack(words: np.ndarray) -> np.ndarray:
    """The ids of a run of whole blocks' words."""
    words = np.ascontiguousarray(words, np.uint64)
    kinds = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    previous = -2
    for i in np.flatnonzero(kinds == 1):  # an escaped value may itself look like an escape
        if i != previous + 1:
            raw[i + 1] = True
            previous = i
    escaped = np.flatnonzero(raw)
    counts = COUNTS[kinds]
    counts[escaped] = 0
    to = np.cumsum(counts) - counts
    out = np.zeros(int(counts.sum()), np.uint64)
    out[to[escaped - 1]] = words[escaped]
    for s in np.unique(kinds[~raw]):
        if s < 2:
            continue
        mine = (kinds == s) & ~raw
        part, place, mask = words[mine], to[mine], np.uint64((1 << int(BITS[s])) - 1)
        for k in range(int(COUNTS[s])):
            out[place + k] = (part >> np.uint64(k * int(BITS[s]))) & mask
    return out


class ShardWriter:
    """Writes one shard file to a stream, packing CHUNK ids at a time; add() takes little-endian unsigned 32-bit ids."""

    CHUNK = CHUNK_BLOCKS * BLOCK

    def __init__(self, out):
        self.out, self.names, self.lengths, self.waiting, self.n_waiting, self.n_words, self.n_ids = out, [], [], [], 0, 0, 0
        self.blocks = [np.zeros(0, np.int64)]
        out.write(MAGIC)

    def add(self, name: int | None, ids: bytes) -> None:
        self.names.append(name)
        self.lengths.append(len(ids) // 4)
        self.waiting.append(ids)
        self.n_waiting += len(ids) // 4
        if self.n_waiting >= self.CHUNK:
            self._pack(self.n_waiting // BLOCK * BLOCK)

    def _pack(self, n: int) -> None:
        data = b"".join(self.waiting)
        words, blocks = pack(np.frombuffer(data, "<u4", n))
        self.out.write(words.astype("<u8").tobytes())
        self.blocks.append(blocks[:-1] + self.n_words)
        self.n_words += len(words)
        self.n_ids += n
        self.waiting, self.n_waiting = [data[4 * n :]], len(data) // 4 - n

    def close(self) -> int:
        """Writes the footer; the number of ids."""
        self._pack(self.n_waiting)
        names = np.array([0 if x is None else x for x in self.names], "<i8")
        null = np.array([x is None for x in self.names], np.uint8)
        blocks = np.append(np.concatenate(self.blocks), self.n_words).astype("<i8")
        trailer = np.array([len(names), self.n_ids, len(blocks), self.n_words, BLOCK], "<i8")
        for x in (names, null, np.array(self.lengths, "<i8"), blocks, trailer):
            self.out.write(x.tobytes())
        self.out.write(MAGIC)
        return self.n_ids


def shard_parts(data: bytes | pa.Buffer) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words, document ids, mask of null ids, ids per document, block offsets of a shard file."""
    data = memoryview(data)
    if data[:8] != MAGIC or data[-8:] != MAGIC:
        raise ValueError("not a shard of token ids, or a truncated one")
    docs, _, blocks, words, _ = np.frombuffer(data, "<i8", 5, len(data) - 48).tolist()
    out, at = [], 8
    for kind, n in (("<u8", words), ("<i8", docs), (np.uint8, docs), ("<i8", docs), ("<i8", blocks)):
        out.append(np.frombuffer(data, kind, n, at))
        at += out[-1].nbytes
    return tuple(out)


def read_block(data: bytes, k: int) -> np.ndarray:
    """Ids of block k alone."""
    words, _, _, _, blocks = shard_parts(data)
    return unpack(words[blocks[k] : blocks[k + 1]])


def write_ids(docs: DataFrame, folder: str, tokenizer: str, end_id: int | None = 2, shard_mb: float = 4, file_mb: float = 8) -> DataFrame:
    """Encodes every whole text (null: empty) and writes shard files in ascending doc_id order (nulls first; equal ids by text).

    Range partitions (MOST_PARTITIONS at most) become shards, and a shard's files end after the document that fills file_mb, so neither tasks nor files grow with the corpus. A task writes under a name of its own
    attempt and then moves the file, so a retried task leaves one good file. Repeated rows are written one by one. Returns shard, part, path, n_docs, n_ids (one
    row for each file; this frame writes when it runs).
    """
    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    cols = cols.repartitionByRange(parts_for(cols, shard_mb, most=MOST_PARTITIONS), "doc_id").sortWithinPartitions("doc_id", "text")
    end = b"" if end_id is None else np.array([end_id], "<u4").tobytes()

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        store, root = pafs.FileSystem.from_uri(folder)
        own, writer, part, rows = f"{root}/_writing-{task.partitionId()}-{task.taskAttemptId()}", None, 0, []

        def finish() -> tuple:
            n = writer.close()
            writer.out.close()
            name = f"{root}/shard-{task.partitionId():06d}-{part:06d}.s8b"
            if store.get_file_info(name).type != pafs.FileType.NotFound:
                store.delete_file(name)  # of an attempt that was lost
            store.move(own, name)
            return task.partitionId(), part, name, len(writer.names), n

        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                some = batch.slice(at, 64)
                for name, ids in zip(some.column(0).to_pylist(), encoder(tokenizer).encode(some.column(1).to_pylist())):
                    if writer is None:
                        store.create_dir(root, recursive=True)
                        writer = ShardWriter(store.open_output_stream(own))
                    writer.add(name, ids + end)
                    if 8 * writer.n_words >= file_mb * 1e6:
                        rows.append(finish())
                        writer, part = None, part + 1
            del batch
            trim()
        if writer is not None:
            rows.append(finish())
        kinds = (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 5, kinds)], ["shard", "part", "path", "n_docs", "n_ids"])

    return cols.mapInArrow(write, "shard int, part int, path string, n_docs bigint, n_ids bigint")


def read_ids(spark: SparkSession, folder: str, with_ids: bool = False) -> DataFrame:
    """Documents of the shard files: shard, part, doc_id, place (in the file), first (ids before it in the file), n_tokens, ids_crc32[, ids]; a file at a time is in memory."""
    kind = "shard int, part int, doc_id bigint, place bigint, first bigint, n_tokens bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, data in zip(batch.column(0).to_pylist(), batch.column(1)):
                data = data.as_buffer()
                words, names, null, lengths, blocks = shard_parts(data)
                ends = np.cumsum(lengths)
                crc, kept, begun, length, k = [], [], 0, lengths.tolist(), 0
                for at in range(0, len(blocks) - 1, CHUNK_BLOCKS):  # some blocks at a time
                    stop = min(at + CHUNK_BLOCKS, len(blocks) - 1)
                    ids = unpack(words[blocks[at] : blocks[stop]]).astype("<u4").tobytes()
                    if with_ids:
                        kept.append(ids)
                    view, here = memoryview(ids), 0
                    while k < len(length) and (need := 4 * length[k] - (begun_bytes := 4 * begun)) <= len(ids) - here:
                        crc.append(zlib.crc32(view[here : here + need], value if begun_bytes else 0))
                        here, begun, k = here + need, 0, k + 1
                    if here < len(ids):
                        value = zlib.crc32(view[here:], value if begun else 0)
                        begun += (len(ids) - here) // 4
                crc += [0] * (len(length) - len(crc))
                shard, part = path[:-4].rsplit("-", 2)[1:]
                cols = [
                    pa.array(np.full(len(names), int(shard), np.int32)),
                    pa.array(np.full(len(names), int(part), np.int32)),
                    pa.array(names, mask=null.astype(bool)),
                    pa.array(np.arange(len(names))),
                    pa.array(ends - lengths),
                    pa.array(lengths),
                    pa.array(crc, pa.int64()),
                ]
                if with_ids:
                    cols.append(pa.ListArray.from_arrays(pa.array(np.append(0, ends).astype(np.int32)), pa.array(np.frombuffer(b"".join(kept), "<u4").astype(np.int32))))
                yield pa.RecordBatch.from_arrays(cols, ["shard", "part", "doc_id", "place", "first", "n_tokens", "ids_crc32"] + ["ids"] * with_ids)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.s8b").load(folder).select("path", "content")
    return files.mapInArrow(read, kind)


def encode_corpus(spark: SparkSession, docs: DataFrame, tokenizer: str, end_id: int | None = 2) -> DataFrame:
    """Writes all documents' ids to shard files, reads the files back, and returns doc_id, start, n_tokens, ids_crc32.

    start counts the ids of all documents before; documents without text have the end id alone; an empty table gives no
    rows; equal doc_ids come in the order of their texts. Other columns of docs are ignored.
    """
    folder = new_folder(spark, "ids")
    files = materialise(spark, write_ids(docs, folder, tokenizer, end_id).select("shard", "part", "n_ids"), "files")
    shards = files.groupBy("shard").agg(F.sum("n_ids").alias("n")).collect()  # MOST_PARTITIONS rows at most
    if not shards:
        return spark.createDataFrame([], "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")
    total, before = 0, []
    for shard, n in sorted((r.shard, r.n) for r in shards):
        before.append((shard, total))
        total += n
    base = F.broadcast(spark.createDataFrame(before, "shard int, base bigint"))
    own = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    begin = files.join(base, "shard").select("shard", "part", (F.col("base") + F.coalesce(F.sum("n_ids").over(own), F.lit(0))).alias("begin"))
    return read_ids(spark, folder).join(begin, ["shard", "part"]).select("doc_id", (F.col("begin") + F.col("first")).alias("start"), "n_tokens", "ids_crc32")
