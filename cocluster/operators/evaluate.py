"""Measures of a clustering against external classes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def confusion(assign: DataFrame, classes: DataFrame, wide: bool = False) -> DataFrame:
    """(cluster, class, n) over documents that have a class; ``wide`` gives one column per class."""
    long = assign.select("doc_id", "cluster").join(classes.select("doc_id", "class").where("class is not null"), "doc_id").groupBy("cluster", "class").agg(F.count(F.lit(1)).alias("n"))
    return long.groupBy("cluster").pivot("class").agg(F.sum("n")).na.fill(0) if wide else long


def unclassed(assign: DataFrame, classes: DataFrame) -> DataFrame:
    """How many documents the measures leave out for want of a class: one row, n."""
    return assign.select("doc_id").join(classes.where("class is not null").select("doc_id"), "doc_id", "left_anti").agg(F.count(F.lit(1)).alias("n"))


def purity(conf: DataFrame) -> DataFrame:
    """One row: the share of documents in their cluster's largest class."""
    rows = conf.groupBy("cluster").agg(F.max("n").alias("top"), F.sum("n").alias("all"))
    return rows.agg((F.sum("top") / F.sum("all")).alias("purity"))


def cluster_entropy(conf: DataFrame) -> DataFrame:
    """(cluster, n_docs, entropy), natural logarithm."""
    share = F.col("n") / F.sum("n").over(Window.partitionBy("cluster"))
    parts = conf.where("n > 0").withColumn("_p", share)
    return parts.groupBy("cluster").agg(F.sum("n").alias("n_docs"), F.sum(-F.col("_p") * F.log("_p")).alias("entropy"))


def total_entropy(conf: DataFrame) -> DataFrame:
    """One row: the mean of the clusters' entropies, weighted by their sizes."""
    return cluster_entropy(conf).agg((F.sum(F.col("n_docs") * F.col("entropy")) / F.sum("n_docs")).alias("entropy"))


def _dominant(conf: DataFrame) -> DataFrame:
    return conf.groupBy("cluster").agg((F.max("n") / F.sum("n")).alias("share"), F.max_by("class", F.struct("n", "class")).alias("class"), F.sum("n").alias("n_docs"))


def dominant_class(conf: DataFrame) -> DataFrame:
    """(cluster, class, share, n_docs)."""
    return _dominant(conf).select("cluster", "class", "share", "n_docs")


def good_clusters(conf: DataFrame, share: float = 0.9) -> DataFrame:
    """One row: how many clusters have a class with at least this share of them."""
    return _dominant(conf).agg(F.count_if(F.col("share") >= share).alias("good_clusters"))


def extracted_classes(conf: DataFrame, recall: float = 0.98) -> DataFrame:
    """One row: how many classes lie with at least this share in one cluster of which they are the largest class."""
    top = conf.withColumn("_top", F.row_number().over(Window.partitionBy("cluster").orderBy(F.desc("n"), "class")))
    held = top.withColumn("_recall", F.col("n") / F.sum("n").over(Window.partitionBy("class")))
    return held.agg(F.count_if((F.col("_recall") >= recall) & (F.col("_top") == 1)).alias("extracted_classes"))


def size_balance(assign: DataFrame) -> DataFrame:
    """One row: clusters, smallest, largest, balance (size entropy over its maximum; 1 for a single cluster)."""
    sizes = assign.groupBy("cluster").agg(F.count(F.lit(1)).alias("n"))
    total = sizes.agg(F.sum("n").alias("all"))
    p = F.col("n") / F.col("all")
    joined = sizes.crossJoin(F.broadcast(total))
    return joined.agg(F.count(F.lit(1)).alias("clusters"), F.min("n").alias("smallest"), F.max("n").alias("largest"), F.when(F.count(F.lit(1)) > 1, F.sum(-p * F.log(p)) / F.log(F.count(F.lit(1)))).otherwise(1.0).alias("balance"))


def run_summary(runs: DataFrame) -> DataFrame:
    """Mean, best and spread of ``purity`` over runs; one row."""
    return runs.agg(F.count(F.lit(1)).alias("runs"), F.avg("purity").alias("purity_mean"), F.max("purity").alias("purity_best"), (F.max("purity") - F.min("purity")).alias("purity_spread"))


def level_purity(cuts: dict[int, DataFrame], leaf_docs: DataFrame, paths: DataFrame) -> DataFrame:
    """(level, n_nodes, purity): each level of the tree against the same level of the classes' own tree.

    ``cuts``: level -> (leaf, node); ``paths``: (doc_id, l1, l2, ...).
    """
    out = None
    for level, cut in sorted(cuts.items()):
        cols = [f"l{i}" for i in range(1, level + 1) if f"l{i}" in paths.columns]
        assign = leaf_docs.join(F.broadcast(cut), "leaf").select("doc_id", F.col("node").alias("cluster"))
        conf = confusion(assign, paths.select("doc_id", F.concat_ws("/", *cols).alias("class")))
        row = conf.groupBy("cluster").agg(F.max("n").alias("top"), F.sum("n").alias("all")).agg(F.lit(level).alias("level"), F.count(F.lit(1)).alias("n_nodes"), (F.sum("top") / F.sum("all")).alias("purity"))
        out = row if out is None else out.union(row)
    return out


def level_node_counts(cuts: dict[int, DataFrame], paths: DataFrame) -> DataFrame:
    """(level, ours, original, diff)."""
    ours, theirs = None, None
    for level, cut in sorted(cuts.items()):
        a = cut.agg(F.lit(level).alias("level"), F.countDistinct("node").alias("ours"))
        ours = a if ours is None else ours.union(a)
    for level in range(1, len([c for c in paths.columns if c.startswith("l")]) + 1):
        b = paths.agg(F.lit(level).alias("level"), F.count_distinct(F.concat_ws("/", *(f"l{i}" for i in range(1, level + 1)))).alias("original"))
        theirs = b if theirs is None else theirs.union(b)
    joined = ours.join(theirs, "level", "full")
    return joined.select("level", F.coalesce("ours", F.lit(0)).alias("ours"), F.coalesce("original", F.lit(0)).alias("original"), (F.coalesce("ours", F.lit(0)) - F.coalesce("original", F.lit(0))).alias("diff"))


def label_alignment(labelled: DataFrame, leaf_docs: DataFrame, paths: DataFrame) -> DataFrame:
    """(node, depth, label, class, consistent): each node's majority class of its depth; consistent if it lies under the parent's."""
    of = labelled.select("node", "parent", "depth", "label", F.explode("leaf_ids").alias("leaf"))
    cols = sorted(c for c in paths.columns if c.startswith("l"))
    name = F.lit("")
    for k in range(len(cols), 0, -1):
        name = F.when(F.col("depth") == k, F.concat_ws("/", *cols[:k])).otherwise(name)
    name = F.when(F.col("depth") > len(cols), F.concat_ws("/", *cols)).otherwise(name)
    counts = of.join(leaf_docs.select("leaf", "doc_id"), "leaf").join(paths, "doc_id").groupBy("node", "parent", "depth", "label", name.alias("class")).agg(F.count(F.lit(1)).alias("n"))
    best = counts.groupBy("node", "parent", "depth", "label").agg(F.max_by("class", F.struct("n", "class")).alias("class"))
    up = best.select(F.col("node").alias("parent"), F.col("class").alias("_up"))
    return best.join(up, "parent", "left").select("node", "depth", "label", "class", F.when(F.col("_up").isNull(), True).otherwise(F.startswith("class", "_up")).alias("consistent"))


def cycle_stats(report: DataFrame) -> DataFrame:
    """One row: leaves, max, mean and median cycles, idle share."""
    return report.agg(F.count(F.lit(1)).alias("leaves"), F.max("cycles").alias("max_cycles"), F.avg("cycles").alias("mean_cycles"), F.percentile("cycles", F.lit(0.5)).alias("median_cycles"), (F.sum("idle_cycles") / F.sum("cycles")).alias("idle_share"))


def work_counters(report: DataFrame, z: int) -> DataFrame:
    """One row: additions of entries made while growing, against leaves * z and leaves^2 * z."""
    m = F.count(F.lit(1))
    return report.agg(m.alias("leaves"), F.sum("additions").alias("additions"), F.sum("cycles").alias("cycles"), (m * F.lit(z)).alias("bound_partition"), (m * m * F.lit(z)).alias("bound_merge"))
