"""Words that describe a cluster."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .matrix import Matrix


def describe_clusters(mat: Matrix, clusters: DataFrame, leaf_words: DataFrame | None = None, top: int | None = None) -> DataFrame:
    """(cluster, rank, word_id, word, description): the words of the cluster's leaves by their density over its documents.

    ``clusters``: (doc_id, cluster, leaf); without ``leaf_words`` every word of
    the cluster's documents counts. Ties go by the word.
    """
    sizes = clusters.groupBy("cluster").agg(F.count(F.lit(1)).alias("n_docs"))
    sums = mat.entries.join(clusters.select("doc_id", "cluster"), "doc_id").groupBy("cluster", "word_id").agg(F.sum("v").alias("s"))
    if leaf_words is not None:
        own = clusters.select("cluster", "leaf").distinct().join(leaf_words.select("leaf", "word_id"), "leaf").select("cluster", "word_id").distinct()
        sums = sums.join(own, ["cluster", "word_id"], "left_semi")
    order = Window.partitionBy("cluster").orderBy(F.desc(F.round("description", 9)), "word")
    ranked = sums.join(F.broadcast(sizes), "cluster").withColumn("description", F.col("s") / F.col("n_docs")).join(mat.features.select("word_id", "word"), "word_id").withColumn("rank", F.row_number().over(order))
    return (ranked if top is None else ranked.where(F.col("rank") <= top)).select("cluster", "rank", "word_id", "word", "description")


def top_words(described: DataFrame, k: int = 7) -> DataFrame:
    """(cluster, words)."""
    best = described.where(F.col("rank") <= k)
    return best.groupBy("cluster").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "word"))), lambda x: x["word"]).alias("words"))
