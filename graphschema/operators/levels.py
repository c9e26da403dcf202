"""Level-synchronous discovery: all clusters of a level are fitted by the same DataFrame rounds, for roots too large for one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.sets import gaussian_log_density
from ..lineage import cut
from ..model import DiscoveryResult
from .mixture import level_em
from .profile import similarities


def split_levels(sig: DataFrame, roots: DataFrame, options) -> DiscoveryResult:
    """Same splits as the local backend for one Dice value, two components and a fixed n; raises for other options.

    One job a level. Clusters are named by paths (root, then a mark for each split) until the end, where they become content hashes.
    """
    if options.k != 2 or options.features != "dice" or options.similarity != "dice" or options.n_policy != "fixed" or set(options.use) != {"labels", "keys"}:
        raise ValueError("the level backend takes the Dice similarity of labels and keys, two components and a fixed n")
    none = F.lit(None).cast("string")
    active = roots.select(F.col("root").alias("name"), F.concat(F.col("root"), F.lit("/")).alias("root"), none.alias("up"), "sig_id", "labels", "keys", "cnt").withColumn("weight", F.lit(1.0))
    levels: list[DataFrame] = []
    leaves: list[DataFrame] = []
    for depth in range(options.max_depth + 1):
        active = cut(active)
        if active.isEmpty():
            break
        scored = similarities(active, options.n)  # clusters are told apart by the path in `root`
        span = scored.groupBy("root").agg(F.min("dice").alias("low"), F.max("dice").alias("high"), F.count("*").alias("n_sigs"), F.sum("cnt").alias("total"))
        scored = scored.join(span, "root").withColumn("x", F.when(F.col("high") - F.col("low") > 1e-12, (F.col("dice") - F.col("low")) / (F.col("high") - F.col("low"))))
        may = (F.col("n_sigs") > 1) & (F.col("total") >= options.min_size) & F.lit(depth < options.max_depth)
        scored = cut(scored.withColumn("may", may).withColumn("can", may & F.col("x").isNotNull()))
        fitted = cut(level_em(scored.where("can").select(F.col("root").alias("cluster"), "x", "cnt"), options.max_iter, options.tol))
        both = scored.where("can").join(fitted, F.col("root") == F.col("cluster"))
        near = F.ln(F.greatest("w1", F.lit(1e-300))) + gaussian_log_density(F.col("x"), F.col("m1"), F.col("v1"))
        far = F.ln(F.greatest(1 - F.col("w1"), F.lit(1e-300))) + gaussian_log_density(F.col("x"), F.col("m2"), F.col("v2"))
        odds = near - far
        if options.contiguous:
            first = F.when(F.col("x") <= (F.col("m1") + F.col("m2")) / 2, F.col("m1") <= F.col("m2")).otherwise(F.col("m1") > F.col("m2"))
        else:
            first = F.when(F.abs(odds) <= 1e-12, F.col("m1") > F.col("m2")).otherwise(odds > 0)
        sided = both.withColumn("side", F.when(first, F.lit("a")).otherwise(F.lit("b"))).withColumn("r", F.when(F.col("side") == "a", 1 / (1 + F.exp(-odds))).otherwise(1 / (1 + F.exp(odds))))
        sided = cut(sided)
        two = cut(sided.groupBy("root").agg(F.count_distinct("side").alias("sides")).where("sides = 2").select("root"))
        stuck = scored.join(two, "root", "left_anti")
        exact = stuck.where("may") if options.exact_leaf else stuck.limit(0)
        stuck = stuck.where(~F.col("may")) if options.exact_leaf else stuck
        leaves.append(cut(stuck.select("name", "root", "sig_id", "weight", F.when(F.col("may"), F.col("dice")).otherwise(1.0).alias("similarity"))))
        why = F.when(F.col("done").isNotNull(), F.lit("split")).when(F.col("n_sigs") == 1, F.lit("one signature")).when(F.lit(depth >= options.max_depth), F.lit("depth")).when(F.col("total") < options.min_size, F.lit("size"))
        why = why.otherwise(F.lit("exact")) if options.exact_leaf else why.when(F.col("high") - F.col("low") <= 1e-12, F.lit("equal similarities")).otherwise(F.lit("one side empty"))
        info = _clusters(active).join(span, "root").join(two.select(F.col("root").alias("done")), F.col("root") == F.col("done"), "left").join(fitted.select(F.col("cluster").alias("f_root"), "it"), F.col("root") == F.col("f_root"), "left")
        info = info.withColumn("reason", why).withColumn("iterations", F.coalesce("it", F.lit(0)))
        if options.parent_from == "labels":
            info = _literal_parents(info, sided.join(two, "root"))
        levels.append(cut(info.withColumn("depth", F.lit(depth)).drop("done", "low", "high", "f_root", "it")))
        active = sided.join(two, "root").select("name", F.concat("root", "side").alias("root"), F.col("root").alias("up"), "sig_id", "labels", "keys", "cnt", (F.col("weight") * F.col("r")).alias("weight"))
        if options.exact_leaf:
            active = active.unionByName(exact.select("name", F.concat("root", F.lit("="), F.hex("sig_id"), F.lit("/")).alias("root"), F.col("root").alias("up"), "sig_id", "labels", "keys", "cnt", F.lit(1.0).alias("weight")))
    every = levels[0]
    for x in levels[1:]:
        every = every.unionByName(x)
    named = every.withColumn("cluster_id", F.substring(F.sha1(F.concat_ws(",", F.sort_array(F.col("sigs").cast("array<string>"))).cast("binary")), 1, 20))
    named = cut(named)
    above = named.select(F.col("root").alias("p_path"), F.col("cluster_id").alias("parent_id"))
    empty = F.array().cast("array<double>")
    splits = named.join(above, F.col("up") == F.col("p_path"), "left").select(
        F.col("name").alias("root"), "cluster_id", "parent_id", F.col("depth").cast("int").alias("depth"), F.lit(options.n).alias("n_used"), F.col("n_sigs").cast("int").alias("n_sigs"), F.col("total").alias("cnt"), "reason", F.col("iterations").cast("int").alias("iterations"), empty.alias("weights"), empty.alias("means"), empty.alias("variances"), "sigs", "labels_union", "labels_common", "keys_all", "keys_any"
    )
    ends = leaves[0]
    for x in leaves[1:]:
        ends = ends.unionByName(x)
    ids = named.select(F.col("root").alias("n_path"), "cluster_id")
    members = ends.join(ids, ends.root == ids.n_path).select(F.col("name").alias("root"), "cluster_id", "sig_id", "weight", "similarity")
    return DiscoveryResult(sig, splits, members, vars(options) | {"backend": "level"})


def _literal_parents(info: DataFrame, sided: DataFrame) -> DataFrame:
    """The labels that both halves of a split cluster have, or its reference type's keys, in place of the common keys."""
    shared = sided.select("root", "side", F.explode("labels").alias("e")).distinct().groupBy("root", "e").agg(F.count("*").alias("sides")).where("sides = 2").groupBy("root").agg(F.array_sort(F.collect_list("e")).alias("halves"))
    ref = sided.groupBy("root").agg(F.first("ref_keys").alias("ref"))
    slot = ref.join(shared, "root", "left").select(F.col("root").alias("s_root"), F.coalesce("halves", F.array_sort("ref")).alias("slot"))
    return info.join(slot, F.col("root") == F.col("s_root"), "left").withColumn("keys_all", F.coalesce("slot", "keys_all")).drop("s_root", "slot")


def _clusters(active: DataFrame) -> DataFrame:
    """Sets of every cluster: a key is in keys_all if as many signatures have it as the cluster has."""
    size = active.groupBy("name", "root", "up").agg(F.count("*").alias("n"), F.sort_array(F.collect_list("sig_id")).alias("sigs"))

    def sets(column: str, some: str, every: str) -> DataFrame:
        each = active.select("root", F.explode(column).alias("e")).groupBy("root", "e").agg(F.count("*").alias("c")).join(size.select("root", "n"), "root")
        return each.groupBy("root").agg(F.array_sort(F.collect_list("e")).alias(some), F.array_sort(F.collect_list(F.when(F.col("c") == F.col("n"), F.col("e")))).alias(every))

    none = F.array().cast("array<string>")
    out = size.join(sets("labels", "labels_union", "labels_common"), "root", "left").join(sets("keys", "keys_any", "keys_all"), "root", "left").drop("n")
    return out.select("name", "root", "up", "sigs", *[F.coalesce(c, none).alias(c) for c in ("labels_union", "labels_common", "keys_any", "keys_all")])
