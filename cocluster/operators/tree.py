"""The labelled hierarchy that merging down to one node leaves behind."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .merge import merge_log, word_sums
from .matrix import Matrix
from .partition import Leaves


@dataclass
class Node:
    """A tree node; a leaf's height is 0."""

    node: int
    height: int
    children: list[Node] = field(default_factory=list)

    def leaves(self) -> list[int]:
        return [self.node] if not self.height else [x for c in self.children for x in c.leaves()]


def tree_of_log(log: list, leaf_ids: list[int]) -> list[Node]:
    """Roots of the tree (one, if the log goes down to one).

    Two nodes of one height become children of a new node one higher; of two
    heights, the lower becomes a child of the higher.
    """
    at = {leaf: Node(leaf, 0) for leaf in leaf_ids}
    for row in sorted(log, key=lambda r: r["step"]):
        a, b = at[row["kept"]], at.pop(row["absorbed"])
        if a.height == b.height:
            at[row["kept"]] = Node(row["new_node"], a.height + 1, [a, b])
        elif a.height > b.height:
            a.children.append(b)
        else:
            b.children.append(a)
            at[row["kept"]] = b
    return [at[k] for k in sorted(at)]


def node_rows(roots: list[Node]) -> list[tuple]:
    """(node, parent, height, depth, leaf_ids), parents first."""
    rows: list[tuple] = []
    stack = [(r, None, 0) for r in roots]
    while stack:
        node, parent, depth = stack.pop()
        rows.append((node.node, parent, node.height, depth, sorted(node.leaves())))
        stack += [(c, node.node, depth + 1) for c in node.children]
    return rows


NODES = "node int, parent int, height int, depth int, leaf_ids array<int>"


def tree_nodes(spark: SparkSession, log: DataFrame, leaf_ids: list[int]) -> DataFrame:
    """The tree as a table. It is built on the driver from one row per leaf."""
    return spark.createDataFrame(node_rows(tree_of_log(log.collect(), leaf_ids)), NODES)


def merge_tree(mat: Matrix, leaves: Leaves, linkage: str = "pooled") -> tuple[DataFrame, DataFrame]:
    """Nodes and merge log."""
    log = merge_log(mat, leaves, linkage)
    ids = sorted(r[0] for r in leaves.docs.select("leaf").distinct().collect())
    return tree_nodes(mat.entries.sparkSession, log, ids), log


def level_cut(nodes: DataFrame, level: int) -> DataFrame:
    """(leaf, node): nodes at depth ``level`` and shallower leaves, so that each level holds every document. The root is depth 0."""
    at = nodes.where((F.col("depth") == level) | ((F.col("depth") < level) & (F.col("height") == 0)))
    return at.select(F.explode("leaf_ids").alias("leaf"), "node")


def node_sizes(nodes: DataFrame, leaf_docs: DataFrame) -> DataFrame:
    """(node, n_docs)."""
    return nodes.select("node", F.explode("leaf_ids").alias("leaf")).join(leaf_docs.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")), "leaf").groupBy("node").agg(F.sum("n").alias("n_docs"))


def label_tree(mat: Matrix, nodes: DataFrame, leaves: Leaves, top: int = 7) -> DataFrame:
    """Nodes with n_docs, label (the most descriptive word) and top_words. Inner nodes draw on the words of all their leaves."""
    of = nodes.select("node", F.explode("leaf_ids").alias("leaf"))
    sums = of.join(word_sums(mat, leaves.docs), "leaf").groupBy("node", "word_id").agg(F.sum("s").alias("s"))
    own = of.join(leaves.words.select("leaf", "word_id"), "leaf").select("node", "word_id").distinct()
    sizes = node_sizes(nodes, leaves.docs)
    ranked = own.join(sums, ["node", "word_id"]).join(sizes, "node").join(mat.features.select("word_id", "word"), "word_id")
    order = Window.partitionBy("node").orderBy(F.desc(F.round(F.col("s") / F.col("n_docs"), 9)), "word")
    best = ranked.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top)
    words = best.groupBy("node").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "word"))), lambda x: x["word"]).alias("top_words"))
    return nodes.join(sizes, "node", "left").join(words, "node", "left").withColumn("label", F.get("top_words", F.lit(0)))


def duplicate_labels(labelled: DataFrame) -> DataFrame:
    """Children that repeat their parent's label: (parent, node, label)."""
    up = labelled.select(F.col("node").alias("parent"), F.col("label").alias("_up"))
    return labelled.join(up, "parent").where(F.col("label") == F.col("_up")).select("parent", "node", "label")


def to_json(labelled: DataFrame) -> str:
    """The tree as nested JSON, children in the order of their numbers."""
    rows = {r["node"]: r for r in labelled.collect()}  # one row per node of the tree
    children: dict[int | None, list[int]] = {}
    for n, r in sorted(rows.items()):
        children.setdefault(r["parent"], []).append(n)

    def nested(n: int) -> dict:
        r = rows[n]
        return {"node": n, "label": r["label"], "n_docs": r["n_docs"], "height": r["height"], "children": [nested(c) for c in children.get(n, [])]}

    return json.dumps([nested(n) for n in children.get(None, [])], ensure_ascii=False)
