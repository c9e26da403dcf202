"""Helpers shared by the corpus operators: table access, shared-folder materialisation, connected components."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words of every operator: maximal runs of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"

_tables: dict[int, list[tuple[SparkSession, str]]] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or a temporary one for local masters (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    key = "graphschema.llm.scratch"
    folder = spark.conf.get(key, None)
    if not folder:
        folder = "file://" + tempfile.mkdtemp(prefix="graphschema-")
        spark.conf.set(key, folder)
    return folder


def new_folder(spark: SparkSession, tag: str) -> str:
    """A fresh folder name in the shared folder, removed when the driver's Python ends or by release()."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    owned = _tables.setdefault(id(spark), [])
    if not owned:
        atexit.register(release, spark)
    owned.append((spark, path))
    return path


def release(spark: SparkSession) -> None:
    """Deletes every table that materialise() wrote for this session; frames read from them are then invalid."""
    for session, path in _tables.pop(id(spark), []):
        try:
            if session.sparkContext._jsc is None:
                return
            _delete(session, path)
        except Exception:  # the JVM may be gone at exit
            return


def _delete(session: SparkSession, path: str) -> None:
    where = session.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(session.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def materialise(spark: SparkSession, df: DataFrame, tag: str, codec: str = "zstd") -> DataFrame:
    """Cuts lineage: writes the frame to the shared folder and reads it again.

    A collection of the driver's garbage then lets Spark delete the shuffle files of what has been written, so a chain of steps
    needs the disk of its largest step, not of all. discard() deletes the table as soon as no later step reads it.
    """
    path = new_folder(spark, tag)
    df.write.option("compression", codec).parquet(path)
    spark.sparkContext._jvm.System.gc()
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def discard(spark: SparkSession, *frames: DataFrame) -> None:
    """Deletes tables of materialise(); no frame that still has to run may read them."""
    for frame in frames:
        path = frame._written
        _tables[id(spark)] = [x for x in _tables.get(id(spark), []) if x[1] != path]
        _delete(spark, path)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names for added columns that no column of df has, whatever its case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def size_estimate(df: DataFrame) -> int:
    """Catalyst's estimate of the frame's bytes; no job runs."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def parts_for(df: DataFrame, mb: float, least: int = 1, most: int = 100_000) -> int:
    """Partitions of about mb MB each by size_estimate()."""
    return max(least, min(most, -(-size_estimate(df) // int(mb * 1e6))))


def connected_components(spark: SparkSession, links: DataFrame, rounds: int = 60) -> DataFrame:
    """Smallest id reachable over undirected links.

    links: columns a, b (bigint). Returns id, component_id for every id that occurs in a link. Hash-min with pointer
    jumping: each round takes the smallest label among the neighbours, then follows label to label twice, so a path of
    length n needs about log n rounds. State is written to the shared folder every round; only counts reach the driver.
    Nulls in a or b are ignored; self links are harmless.
    """
    both = links.select("a", "b").where("a is not null and b is not null")
    both = both.unionByName(both.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    both = materialise(spark, both, "links")
    step = materialise(spark, both.groupBy(F.col("a").alias("id")).agg(F.least(F.col("id"), F.min("b")).alias("c")), "labels")
    written, state = step, step.select("id", "c")
    for _ in range(rounds):
        seen = both.join(state, both.b == state.id).groupBy("a").agg(F.min("c").alias("near"))
        step = state.join(seen, state.id == seen.a, "left").select("id", F.col("c").alias("old"), F.least("c", F.coalesce("near", "c")).alias("c"))
        hop = state.select(F.col("id").alias("hop_id"), F.col("c").alias("hop_c"))
        step = step.join(hop, step.c == F.col("hop_id"), "left").select("id", "old", F.least("c", F.coalesce("hop_c", "c")).alias("c"))
        before, step = written, materialise(spark, step, "labels")
        discard(spark, before)
        written, state = step, step.select("id", "c")
        if step.where("c <> old").isEmpty():
            discard(spark, both)
            return state.select("id", F.col("c").alias("component_id"))
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def merged_components(spark: SparkSession, parts: DataFrame, links: DataFrame) -> DataFrame:
    """connected_components() of the links that made parts (id, component_id) and of links (a, b): works on the parts' names, so on a smaller graph."""
    named = lambda c: parts.select(F.col("id").alias(c), F.col("component_id").alias("c" + c))
    between = links.select("a", "b").join(named("a"), "a", "left").join(named("b"), "b", "left")
    between = between.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")).where("a <> b").distinct()
    between = materialise(spark, between, "links")
    if between.isEmpty():
        return parts
    more = connected_components(spark, between)
    moved = parts.join(more.select(F.col("id").alias("m_id"), F.col("component_id").alias("m_c")), F.col("component_id") == F.col("m_id"), "left")
    moved = moved.select("id", F.coalesce("m_c", "component_id").alias("component_id"))
    return materialise(spark, moved.unionByName(more.join(parts.select("id"), "id", "left_anti").select("id", "component_id")), "parts")
