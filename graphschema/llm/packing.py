"""Best-fit packing of token pieces into sequences by bin completion over a histogram of piece lengths.

A sequence's content matters only through its pieces' lengths, so the search works on counts by length: at most
`capacity` numbers whatever the corpus. The search's result is a list of fillings with multiplicities; a join on
(length, rank among pieces of this length) then deals pieces to sequences without moving texts or collecting rows.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections.abc import Callable, Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import fresh, materialise
from .tokens import encoder, trim

Filling = tuple[tuple[int, int], ...]  # (length, copies), longest first
Plan = list[tuple[Filling, int]]  # fillings and how many sequences get each


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Sequences that any packing needs: over every threshold t, pieces too long to meet others, plus what the rest overflow."""
    sizes = np.zeros(capacity + 1, np.int64)
    for s, n in counts.items():
        sizes[s] = n
    at = np.arange(capacity + 1)
    number, total = np.cumsum(sizes), np.cumsum(sizes * at)
    best = -(-int(total[-1]) // capacity)
    half = capacity // 2
    for t in range(half + 1):  # lengths over capacity - t stand alone; those from t to half fill what the middle leaves
        alone = int(number[capacity] - number[capacity - t])
        mid_n = int(number[capacity - t] - number[half])
        mid_sum = int(total[capacity - t] - total[half])
        small = int(total[half] - (total[t - 1] if t else 0))
        best = max(best, alone + mid_n + max(0, -(-(small - (mid_n * capacity - mid_sum)) // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int) -> Plan:
    """Best-fit decreasing on the histogram: each filling takes the longest piece that still fits, as often as counts allow."""
    left, sizes, plan = dict(counts), sorted(counts), []
    while sizes:
        room, filling, top = capacity, [], len(sizes)
        while top:
            k = bisect_right(sizes, room, 0, top)
            if not k:
                break
            s = sizes[k - 1]
            n = min(left[s], room // s)
            filling.append((s, n))
            room -= s * n
            top = k - 1
        times = min(left[s] // n for s, n in filling)
        plan.append((tuple(filling), times))
        for s, n in filling:
            left[s] -= n * times
            if not left[s]:
                sizes.remove(s)
    return plan


def completions(sizes: list[int], left: dict[int, int], first: int, room: int, tick: Callable[[], bool]) -> Iterator[Filling]:
    """Undominated fillings of any number of pieces beside one piece of length `first`, longest pieces first.

    A filling is dominated if another piece fits in, or if one of its pieces can give way to a longer one: either change leaves a
    packing of no more sequences. tick() is asked at every step; once it says no, nothing more comes.
    """
    have = {s: left[s] - (s == first) for s in sizes}

    def undominated(room: int, bag: Filling) -> bool:
        held = dict(bag)
        for low, high in ((0, room), *((s, s + room) for s, _ in bag)):
            for k in range(bisect_right(sizes, low), bisect_right(sizes, high)):
                if have[sizes[k]] > held.get(sizes[k], 0):
                    return False
        return True

    def go(top: int, room: int, bag: Filling) -> Iterator[Filling]:
        if not tick():
            return
        for k in range(bisect_right(sizes, room, 0, top) - 1, -1, -1):
            s = sizes[k]
            for n in range(min(have[s], room // s), 0, -1):
                yield from go(k, room - s * n, (*bag, (s, n)))
        if undominated(room, bag):
            own = dict(bag)
            own[first] = own.get(first, 0) + 1
            yield tuple(sorted(own.items(), reverse=True))

    return go(len(sizes), room, ())


def bin_completion(counts: dict[int, int], capacity: int, nodes: int = 20_000, width: int = 4) -> tuple[Plan, dict]:
    """Branch and bound by bin completion.

    Works from the longest remaining piece: each node takes one of its undominated fillings, as often as counts allow or less often,
    and is cut once waste so far exceeds what any better packing may waste in all. Fillings come by `width` at a time, least waste first.
    Best-fit decreasing gives the first incumbent; at every node that leaves the leftmost branch the rest is also completed by best
    fit, and better results replace the incumbent. Stops at the lower bound, at the end of the tree (then optimal), or after `nodes`
    nodes or 16 times as many steps of listing fillings. Returns the plan and {sequences, lower_bound, nodes, optimal}.
    """
    counts = {int(s): int(n) for s, n in counts.items() if n > 0}
    bound, total = lower_bound(counts, capacity), sum(s * n for s, n in counts.items())
    best = best_fit(counts, capacity)
    used = lambda plan: sum(n for _, n in plan)
    incumbent, seen, steps = used(best), 0, 0

    def tick() -> bool:
        nonlocal steps
        steps += 1
        return steps <= 16 * nodes

    def children(left: dict[int, int], waste: int) -> Iterator[tuple[Filling, int, int]]:
        sizes = sorted(s for s, n in left.items() if n)
        if not sizes:
            return
        first = sizes[-1]
        room = lambda filling: capacity - sum(s * n for s, n in filling)
        listed = completions(sizes, left, first, capacity - first, tick)
        while some := sorted(islice(listed, width), key=room):
            for filling in some:
                for times in range(min(left[s] // n for s, n in filling), 0, -1):
                    yield filling, times, waste + times * room(filling)

    left, path, waste = dict(counts), [], 0
    stack = [children(left, 0)]
    wastes = [0]
    while stack and incumbent > bound and seen < nodes:
        step = next(stack[-1], None)
        if step is None:
            stack.pop()
            wastes.pop()
            if path:
                filling, times = path.pop()
                for s, n in filling:
                    left[s] += n * times
            continue
        seen += 1
        filling, times, waste = step
        if waste > (incumbent - 1) * capacity - total:
            continue
        for s, n in filling:
            left[s] -= n * times
        path.append((filling, times))
        wastes.append(waste)
        stack.append(children(left, waste))
        if not any(left.values()):
            if used(path) < incumbent:
                best, incumbent = list(path), used(path)
        elif seen % 50 == 0:
            rest = best_fit({s: n for s, n in left.items() if n}, capacity)
            if used(path) + used(rest) < incumbent:
                best, incumbent = path + rest, used(path) + used(rest)
    return best, {"sequences": incumbent, "lower_bound": bound, "nodes": seen, "optimal": incumbent == bound or (not stack and steps <= 16 * nodes)}


def plan_rows(plan: Plan) -> list[tuple[int, int, int, int, int, int]]:
    """Rows (length, rank_from, rank_to, first_sequence, copies, first_offset): which ranks of a length go where."""
    taken: dict[int, int] = {}
    rows, sequence = [], 0
    for filling, times in plan:
        offset = 0
        for s, n in filling:
            rank = taken.get(s, 0)
            rows.append((s, rank, rank + n * times, sequence, n, offset))
            taken[s] = rank + n * times
            offset += s * n
        sequence += times
    return rows


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int = 2048, separator: int = 0, with_ids: bool = False) -> DataFrame:
    """Pieces of every document: its ids and the separator; only longer ones are cut, the first piece taking the remainder.

    Returns doc_id, piece, start, length, ids_crc32[, ids]. Null texts count as empty (one piece with the separator).
    """
    end = np.array([separator], "<u4").tobytes()
    kind = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for first in range(0, whole.num_rows, 256):  # Python's copies of the texts are few at a time
                batch, rows = whole.slice(first, 256), []
                for name, ids in zip(batch.column(0).to_pylist(), encoder(tokenizer).encode(batch.column(1).to_pylist())):
                    ids += end
                    n = len(ids) // 4
                    at, piece = 0, 0
                    while at < n:
                        stop = at + ((n - at) % capacity or capacity)
                        own = ids[4 * at : 4 * stop]
                        rows.append((name, piece, at, stop - at, zlib.crc32(own)) + ((np.frombuffer(own, "<u4").astype(np.int32),) if with_ids else ()))
                        at, piece = stop, piece + 1
                cols = list(zip(*rows)) or [[]] * (5 + with_ids)
                kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: len(cols)])
            whole = batch = None
            trim()

    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return cols.mapInArrow(cut, kind)


def pack_pieces(spark: SparkSession, pieces: DataFrame, capacity: int = 2048, nodes: int = 20_000, chunk_rows: int = 20_000) -> DataFrame:
    """Adds sequence_id and offset to pieces (columns doc_id, piece, length in 1..capacity; others stay, but for columns of the two new names).

    pieces is read three times, so pass a written table. Ranks within a length come from counts by (length, chunk of a hash
    of the ids): a length that holds a third of all rows spreads over all chunks. Ties and repeated rows each get a place
    of their own; null ids are values like others. A null length is an error, like one outside the capacity. An empty table gives no rows.
    """
    others = [c for c in pieces.columns if c.lower() not in ("sequence_id", "offset")]
    pieces = pieces.select(others)
    histogram = {r.length: r.n for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # capacity rows at most
    if not histogram:
        return pieces.withColumn("sequence_id", F.lit(None).cast("bigint")).withColumn("offset", F.lit(None).cast("bigint"))
    if None in histogram or min(histogram) < 1 or max(histogram) > capacity:
        raise ValueError("piece lengths must lie in 1..capacity")
    plan, _ = bin_completion(histogram, capacity, nodes)
    chunk, row, n, base, rank, p_length, rank_from, rank_to, first_sequence, copies, first_offset = fresh(pieces, "chunk", "row", "n", "base", "rank", "p_length", "rank_from", "rank_to", "first_sequence", "copies", "first_offset")
    where = spark.createDataFrame(plan_rows(plan), ", ".join(f"`{c}` bigint" for c in (p_length, rank_from, rank_to, first_sequence, copies, first_offset)))
    chunks = max(16, min(1 << 16, sum(histogram.values()) // chunk_rows))
    keyed = pieces.withColumn(chunk, F.pmod(F.xxhash64("doc_id", "piece"), F.lit(chunks)))
    before = Window.partitionBy("length").orderBy(chunk).rowsBetween(Window.unboundedPreceding, -1)
    bases = keyed.groupBy("length", chunk).agg(F.count("*").alias(n)).withColumn(base, F.coalesce(F.sum(n).over(before), F.lit(0))).drop(n)
    within = Window.partitionBy("length", chunk).orderBy("doc_id", "piece")
    ranked = keyed.withColumn(row, F.row_number().over(within)).join(bases, ["length", chunk]).withColumn(rank, F.col(base) + F.col(row) - 1)
    hit = (F.col("length") == F.col(p_length)) & (F.col(rank) >= F.col(rank_from)) & (F.col(rank) < F.col(rank_to))
    placed = ranked.join(F.broadcast(where), hit)  # a few fillings for each length: bounded by the capacity
    step = F.col(rank) - F.col(rank_from)
    return placed.select(
        *[F.col(c) for c in others],
        (F.col(first_sequence) + F.floor(step / F.col(copies))).cast("bigint").alias("sequence_id"),
        (F.col(first_offset) + F.pmod(step, F.col(copies)) * F.col("length")).cast("bigint").alias("offset"),
    )


def pack_corpus(spark: SparkSession, docs: DataFrame, tokenizer: str, capacity: int = 2048, separator: int = 0, nodes: int = 20_000, with_ids: bool = False) -> DataFrame:
    """Packs all documents: doc_id, piece, start, length, ids_crc32[, ids], sequence_id, offset.

    Null and empty texts are one piece with the separator alone; repeated rows are packed one by one, a null doc_id like any other; an empty table gives no rows;
    other columns are ignored. Very long texts become many pieces of `capacity`.
    """
    pieces = materialise(spark, token_pieces(docs, tokenizer, capacity, separator, with_ids), "pieces")
    return pack_pieces(spark, pieces, capacity, nodes)
