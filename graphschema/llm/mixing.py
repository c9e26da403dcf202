"""Mixing sources to target weights: exact block quotas dealt to output shards by a multivariate-hypergeometric splitting tree.

Each source is one stream: its documents in the order of a hash, cut into blocks of about `block` words (a document lies in the block in which it
begins). A keyed permutation orders a source's blocks. The source's quota is the number of its blocks, in this order and over again where the target
passes the source, that hold the words wanted of it; the last of them is cut to the word. A binary tree over the output shards splits all quotas: each
node draws how many of its blocks of each source go left, by the multivariate hypergeometric law, so shards get exact numbers of blocks. A shard draws its
blocks from the permuted orders; no two shards draw one block of one turn, and a hash orders the blocks within a shard. What the mix takes is what the shards have drawn.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD, discard, fresh, materialise

BROADCAST_ROWS = 300_000
TOP_NODES = 256
EXACT_DRAWS = 1_000_000_000
MOST_PARTITIONS = 100_000


def targets(sizes: dict[str | None, int], weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, ceiling: float = 2.0) -> dict[str | None, float]:
    """Words wanted of each source: share x all words split by weight (repeating over sources by code point, null last).

    A target stops at ceiling x its source's size; the excess goes to the others by weight until none is above. That is the
    level L with sum(min(cap, L x weight)) = total, found by going through sources in the order of cap / weight.
    """
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode("utf-8", "surrogatepass")) + [None] * (None in sizes)
    weight = {s: weights[k % len(weights)] for k, s in enumerate(names)}
    caps = {s: ceiling * sizes[s] for s in names}
    left, rest = share * sum(sizes.values()), sum(weight.values())
    level = math.inf
    for s in sorted(names, key=lambda s: (caps[s] / weight[s], names.index(s))):
        if caps[s] * rest > left * weight[s]:
            level = left / rest
            break
        left -= caps[s]
        rest -= weight[s]
    return {s: min(caps[s], level * weight[s]) for s in names}


def draw_left(rng: np.random.Generator, have: np.ndarray, n: int) -> np.ndarray:
    """How many of n blocks, drawn from all that sources have, come from each source; beyond NumPy's bound source by source, by the law's normal limit."""
    left = int(have.sum())
    if left < EXACT_DRAWS:
        return rng.multivariate_hypergeometric(have, n, method="marginals") if left else have
    out = np.zeros_like(have)
    for k, own in enumerate(have.tolist()):
        share = own / left if left else 0.0
        spread = math.sqrt(max(0.0, n * share * (1 - share) * (left - n) / max(1, left - 1)))
        out[k] = min(max(round(n * share + spread * rng.standard_normal()), 0, n - (left - own)), own, n)
        left, n = left - own, n - int(out[k])
    return out


def _halves(lo: int, hi: int, have: np.ndarray, total: int, shards: int, seed: int) -> tuple[int, np.ndarray]:
    """Middle of the shards lo..hi - 1, and how many of each source's blocks go to those before it."""
    end = lambda k: total * k // shards
    mid = (lo + hi) // 2
    return mid, draw_left(np.random.default_rng([seed, lo, hi]), have, end(mid) - end(lo))


def split_nodes(quotas: list[int], shards: int, seed: int, most: int = TOP_NODES) -> list[tuple[int, int, list[int], list[int]]]:
    """The tree's nodes at a depth with `most` of them at most: first shard, last + 1, blocks of every source, and those dealt before."""
    total, width = int(sum(quotas)), max(1, -(-shards // most))
    out, stack = [], [(0, shards, np.asarray(quotas, np.int64), np.zeros(len(quotas), np.int64))]
    while stack:
        lo, hi, have, before = stack.pop()
        if hi - lo <= width:
            out.append((lo, hi, have.tolist(), before.tolist()))
            continue
        mid, left = _halves(lo, hi, have, total, shards, seed)
        stack += [(mid, hi, have - left, before + left), (lo, mid, left, before)]
    return out


def split_leaves(lo: int, hi: int, have: list[int], before: list[int], total: int, shards: int, seed: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """shard, blocks of every source, and those dealt before, of every shard below a node."""
    stack = [(lo, hi, np.asarray(have, np.int64), np.asarray(before, np.int64))]
    while stack:
        lo, hi, own, past = stack.pop()
        if hi - lo == 1:
            yield lo, own, past
            continue
        mid, left = _halves(lo, hi, own, total, shards, seed)
        stack += [(mid, hi, own - left, past + left), (lo, mid, left, past)]


def split_tree(quotas: list[int], shards: int, seed: int) -> np.ndarray:
    """Blocks of every source (columns) in every shard (rows): columns sum to the quotas, rows differ by one block at most."""
    out = np.zeros((shards, len(quotas)), np.int64)
    for shard, own, _ in split_leaves(0, shards, quotas, [0] * len(quotas), int(sum(quotas)), shards, seed):
        out[shard] = own
    return out


def shard_draws(spark: SparkSession, quotas: list[int], shards: int, seed: int) -> DataFrame:
    """d_source, d_from, d_to, shard: which numbers of a source's draws each shard makes. The tree's top is split on the driver, the rest in tasks."""
    total = int(sum(quotas))

    def leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                rows = [(k, int(b), int(b + n), shard) for shard, own, past in split_leaves(row["lo"], row["hi"], row["have"], row["before"], total, shards, seed) for k, (n, b) in enumerate(zip(own, past)) if n]
                cols = list(zip(*rows)) or [[]] * 4
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int64(), pa.int32()))], ["d_source", "d_from", "d_to", "shard"])

    nodes = spark.createDataFrame(split_nodes(quotas, shards, seed) if quotas else [], "lo int, hi int, have array<bigint>, before array<bigint>")
    return nodes.mapInArrow(leaves, "d_source int, d_from bigint, d_to bigint, shard int")


def sized(docs: DataFrame, seed: str = "mix") -> DataFrame:
    """doc_id, source, size (words of the whole text; null: 0) and the hash that orders a source's documents."""
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("bigint")
    key = F.md5(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))
    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("source").cast("string").alias("source"), size.alias("size"), key.alias("_key"), F.xxhash64(F.col("text").cast("string")).alias("h"))


def place_documents(spark: SparkSession, docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, ceiling: float = 2.0, seed: str = "mix", group_rows: int = 5_000) -> tuple[DataFrame, list[dict]]:
    """Each document's span in its source's stream, and the sources.

    Returns (doc_id, source, h, size, source_no, source_size, target, begin, row) and one dict for each source. A span comes from
    sums by (source, leading digits of the hash) and a window within these groups, so a source that holds a third of all
    rows spreads over many tasks. Repeated rows get spans of their own, told apart by row; sources are few (one row each on the driver).
    """
    rows = materialise(spark, sized(docs, seed), "sizes")
    found = {r.source: (r.size, r.n) for r in rows.groupBy("source").agg(F.sum("size").alias("size"), F.count("*").alias("n")).collect()}
    goal = targets({s: x[0] for s, x in found.items()}, weights, share, ceiling)
    sources = [{"source": s, "source_no": k, "size": found[s][0], "target": goal[s], "wanted": math.floor(goal[s] + 0.5)} for k, s in enumerate(goal)]
    known = spark.createDataFrame([(x["source"], x["source_no"], x["size"], x["target"]) for x in sources], "s_source string, source_no int, source_size bigint, target double")
    most = max((x[1] for x in found.values()), default=0)
    digits = max(1, math.ceil(math.log(max(2, most / group_rows), 16)))
    keyed = rows.withColumn("_group", F.substring("_key", 1, digits))
    groups = keyed.groupBy("source", "_group").agg(F.sum("size").alias("_size"))
    before = Window.partitionBy("source").orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.select(F.col("source").alias("g_source"), F.col("_group").alias("g_group"), F.coalesce(F.sum("_size").over(before), F.lit(0)).alias("_base"))
    own = Window.partitionBy("source", "_group").orderBy("_key", "doc_id", "size", "h")
    inner = keyed.withColumn("_sum", F.sum("size").over(own.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_row", F.row_number().over(own))
    placed = inner.join(groups, F.col("source").eqNullSafe(F.col("g_source")) & (F.col("_group") == F.col("g_group")))
    placed = placed.join(F.broadcast(known), F.col("source").eqNullSafe(F.col("s_source")))  # one row a source
    return placed.select("doc_id", "source", "h", "size", "source_no", "source_size", "target", (F.col("_base") + F.col("_sum") - F.col("size")).alias("begin"), F.concat_ws("/", "_group", "_row").alias("row")), sources


def turn_of(blocks: int, number: int, source_no: int) -> tuple[int, int]:
    """A keyed permutation of a source's blocks: block -> (block * a + b) mod blocks; a is coprime to blocks, near their golden section."""
    a = next(x for x in range(max(1, blocks * 618 // 1000), 2 * blocks + 3) if math.gcd(x, blocks) == 1)
    return a, (number * 7919 + source_no * 104729) % blocks


def ranked_blocks(spark: SparkSession, placed: DataFrame, sources: list[dict], block: int, number: int, group_ranks: int = 4096) -> DataFrame:
    """b_source, b_block, first (where it begins), rank (in the permuted order), past (words of the blocks before it in this order), words, full (whole turns of the source), rest (words wanted of one more turn)."""
    turns = []
    for x in sources:
        n = max(1, -(-x["size"] // block))
        size = max(1, x["size"])
        turns.append((x["source_no"], n, *turn_of(n, number, x["source_no"]), x["wanted"] // size, x["wanted"] % size))
    turn = spark.createDataFrame(turns, "t_source int, t_n bigint, t_a bigint, t_b bigint, full bigint, rest bigint")
    each = placed.where("size > 0").groupBy(F.col("source_no").alias("b_source"), F.floor(F.col("begin") / block).alias("b_block")).agg(F.min("begin").alias("first"), F.sum("size").alias("words"))
    each = each.join(F.broadcast(turn), F.col("b_source") == F.col("t_source"))  # one row a source
    # decimal: the product of two block numbers passes 64 bits on very large sources
    rank = F.pmod(F.col("b_block").cast("decimal(19,0)") * F.col("t_a").cast("decimal(19,0)") + F.col("t_b"), F.col("t_n").cast("decimal(19,0)")).cast("bigint")
    each = each.withColumn("rank", rank).withColumn("g", F.floor(F.col("rank") / group_ranks))
    before = Window.partitionBy("b_source").orderBy("g").rowsBetween(Window.unboundedPreceding, -1)
    sums = each.groupBy("b_source", "g").agg(F.sum("words").alias("w")).select(F.col("b_source").alias("s_source"), F.col("g").alias("s_g"), F.coalesce(F.sum("w").over(before), F.lit(0)).alias("base"))
    own = Window.partitionBy("b_source", "g").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    inner = each.withColumn("upto", F.sum("words").over(own)).join(sums, (F.col("b_source") == F.col("s_source")) & (F.col("g") == F.col("s_g")))
    return inner.select("b_source", "b_block", "first", "rank", (F.col("base") + F.col("upto") - F.col("words")).alias("past"), "words", "full", "rest", F.col("t_n").alias("n_blocks"))


def mix_documents(spark: SparkSession, docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, ceiling: float = 2.0, seed: str = "mix", block: int = 1024, shard_words: int = 4_000_000) -> DataFrame:
    """What the shards draw of every document: a row for each draw of it, and one without a shard for every document that no shard draws.

    Returns doc_id, source, h, row (these four name a row of docs), size, source_size, target, epoch (turn of the source), words (the first so many words of the
    document), shard, place (of the block in its shard's shuffled order: a hash), begin. The draws of a source hold round(target) words; no document
    is taken more than ceil(ceiling) times. Reruns give equal rows. Null texts and texts without words are left out; null sources form one source; ties and repeated rows
    each have their own place; an empty table gives no rows; other columns are ignored.
    """
    placed, sources = place_documents(spark, docs, weights, share, ceiling, seed)
    placed = materialise(spark, placed, "placed")
    number = int.from_bytes(seed.encode(), "little") % (1 << 32)
    blocks = materialise(spark, ranked_blocks(spark, placed, sources, block, number), "blocks")
    # Draws of a source: all its blocks in each whole turn, and those of one more turn up to the words wanted.
    last = {r.b_source: r.n for r in blocks.where("past < rest").groupBy("b_source").agg((F.max("rank") + 1).alias("n")).collect()}  # a row a source
    quotas = [x["wanted"] // max(1, x["size"]) * max(1, -(-x["size"] // block)) + last.get(x["source_no"], 0) for x in sources]
    shards = max(1, -(-sum(x["wanted"] for x in sources) // shard_words))
    draws = shard_draws(spark, quotas, shards, number).select("d_source", "shard", F.explode(F.sequence(F.col("d_from"), F.col("d_to") - 1)).alias("draw"))
    every = draws.join(F.broadcast(spark.createDataFrame([(x["source_no"], max(1, -(-x["size"] // block))) for x in sources], "n_source int, n bigint")), F.col("d_source") == F.col("n_source"))
    every = every.select("d_source", "shard", F.floor(F.col("draw") / F.col("n")).cast("int").alias("epoch"), F.pmod("draw", "n").alias("d_rank"))
    drawn = blocks.join(every, (F.col("b_source") == F.col("d_source")) & (F.col("rank") == F.col("d_rank")))
    cut = F.when(F.col("epoch") < F.col("full"), F.col("words")).otherwise(F.least("words", F.greatest(F.lit(0), F.col("rest") - F.col("past"))))
    place = F.xxhash64(F.lit(seed), "b_source", "b_block", "epoch")
    drawn = drawn.select("b_source", "b_block", "first", cut.alias("cut"), "epoch", "shard", place.alias("place"))
    # Documents without words meet no block; numbers of their own keep them from one task.
    of = placed.withColumn("block", F.when(F.col("size") > 0, F.floor(F.col("begin") / block)).otherwise(-1 - F.pmod(F.xxhash64("row", "doc_id"), F.lit(1 << 40))))
    mix = of.join(drawn, (F.col("source_no") == F.col("b_source")) & (F.col("block") == F.col("b_block")), "left")
    words = F.greatest(F.lit(0), F.least("size", F.col("cut") - (F.col("begin") - F.col("first"))))
    return mix.select("doc_id", "source", "h", "row", "size", "source_size", "target", "epoch", F.when(F.col("shard").isNotNull(), words).otherwise(0).cast("bigint").alias("words"), "shard", "place", "begin")


def mix_report(mix: DataFrame) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, taken (words the shards draw of it, repeats counted)."""
    one = ["doc_id", "source", "h", "row", "size", "source_size", "target"]
    return mix.groupBy(*one).agg(F.sum("words").alias("taken")).drop("h", "row")


def mixed_documents(spark: SparkSession, docs: DataFrame, weights: tuple[int, ...] = (3, 1, 2), share: float = 1.5, ceiling: float = 2.0, seed: str = "mix", shard_words: int = 4_000_000) -> DataFrame:
    """The mix as documents, with all columns of docs: a row for each time a shard draws a document, shard by shard in the shards' shuffled order.

    The document that ends a source's quota keeps its first words only (joined by single spaces). Documents whose texts have no words are left out; repeated
    rows are drawn one by one; an empty table gives no rows. Rows equal in doc_id, source and text stand for each other.
    """
    mix = mix_documents(spark, docs, weights, share, ceiling, seed, shard_words=shard_words).where("words > 0")
    wanted = mix.groupBy(F.col("doc_id").alias("t_id"), F.col("source").alias("t_source"), F.col("h").alias("t_h"), "row").agg(F.collect_list(F.struct("words", "size", "shard", "place", "begin")).alias("times"))
    no, times, h, t_id, t_source, t_h, t_no, one = fresh(docs, "no", "times", "h", "t_id", "t_source", "t_h", "t_no", "one")
    same = Window.partitionBy("t_id", "t_source", "t_h").orderBy("row")  # repeated rows are told apart by a number on both sides
    wanted = wanted.select(F.col("t_id").alias(t_id), F.col("t_source").alias(t_source), F.col("t_h").alias(t_h), F.col("times").alias(times), F.row_number().over(same).alias(t_no))
    wanted = materialise(spark, wanted, "mix")
    repeated = not wanted.where(F.col(t_no) > 1).isEmpty()
    asked = F.broadcast(wanted) if wanted.count() <= BROADCAST_ROWS else wanted  # else both sides are dealt by their keys
    rows = docs.withColumn(h, F.xxhash64(F.col("text").cast("string")))
    number = F.row_number().over(Window.partitionBy("doc_id", "source", h).orderBy(h)) if repeated else F.lit(1)
    rows = rows.withColumn(no, number)
    hit = F.col("doc_id").cast("bigint").eqNullSafe(F.col(t_id)) & F.col("source").cast("string").eqNullSafe(F.col(t_source)) & (F.col(h) == F.col(t_h)) & (F.col(no) == F.col(t_no))
    taken = rows.join(asked, hit).withColumn(one, F.explode(times))
    at = F.col(one)
    words = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(f"({WORD})"), 1), F.lit(1), at["words"].cast("int")), " ")
    taken = taken.withColumn("text", F.when(at["words"] == at["size"], F.col("text")).otherwise(words))
    shards = (wanted.agg(F.max(F.array_max(F.transform(times, lambda x: x["shard"])))).first()[0] or 0) + 1
    return taken.repartition(min(shards, MOST_PARTITIONS), at["shard"]).sortWithinPartitions(at["shard"], at["place"], at["begin"]).select(*[F.col(c) for c in docs.columns])


def _oracle(seed: str = "mix", block: int = 1024) -> str:
    """DuckDB: the same targets, order, blocks and permutation; shards together draw the first blocks of each permuted order."""
    number = int.from_bytes(seed.encode(), "little") % (1 << 32)
    return rf"""
WITH s AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('{seed}' || coalesce(doc_id::VARCHAR, 'null')) AS k
  FROM documents),
g AS (SELECT source, sum(size)::BIGINT AS source_size FROM s GROUP BY source),
w AS (
  SELECT source, source_size, [3, 1, 2][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight,
         row_number() OVER (ORDER BY source NULLS LAST) AS n
  FROM g),
r AS (
  SELECT *, 2.0::DOUBLE * source_size AS cap,
         (1.5::DOUBLE * sum(source_size) OVER ()) - coalesce(sum(2.0::DOUBLE * source_size) OVER (ORDER BY 2.0::DOUBLE * source_size / weight, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS left_over,
         sum(weight) OVER (ORDER BY 2.0::DOUBLE * source_size / weight, n ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest
  FROM w),
l AS (SELECT left_over / rest AS level FROM r WHERE cap * rest > left_over * weight ORDER BY cap / weight, n LIMIT 1),
t AS (SELECT source, source_size, n - 1 AS no, least(cap, coalesce((SELECT level FROM l) * weight, cap)) AS target FROM r),
b AS (
  SELECT *, floor(target + 0.5)::BIGINT // greatest(1, source_size) AS whole, floor(target + 0.5)::BIGINT % greatest(1, source_size) AS more,
         greatest(1, (source_size + {block - 1}) // {block}) AS blocks
  FROM t),
c AS (
  SELECT *, (SELECT min(x) FROM (SELECT unnest(range(greatest(1, blocks * 618 // 1000), blocks * 618 // 1000 + 1000)) AS x) WHERE gcd(x, blocks) = 1) AS a,
         ({number * 7919}::BIGINT + no * 104729) % blocks AS shift
  FROM b),
p AS (
  SELECT s.doc_id, s.source, s.size, (sum(s.size) OVER (PARTITION BY s.source ORDER BY k, s.doc_id, s.size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - s.size)::BIGINT AS st
  FROM s),
d AS (SELECT source, st // {block} AS block, min(st) AS lo, sum(size)::BIGINT AS words FROM p WHERE size > 0 GROUP BY ALL),
e AS (
  SELECT d.*, sum(words) OVER (PARTITION BY d.source ORDER BY (block * a + shift) % blocks ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - words AS past
  FROM d JOIN c ON d.source IS NOT DISTINCT FROM c.source)
SELECT p.doc_id, p.size, c.source_size, c.target,
       (p.size * c.whole + CASE WHEN p.size = 0 THEN 0 ELSE greatest(0, least(p.size, least(e.words, greatest(0, c.more - e.past)) - (p.st - e.lo))) END)::BIGINT AS taken
FROM p JOIN c ON p.source IS NOT DISTINCT FROM c.source
LEFT JOIN e ON p.source IS NOT DISTINCT FROM e.source AND p.st // {block} = e.block
"""


ORACLE_SQL = _oracle()
