"""Agglomeration of leaves from their word sums alone.

``word_sums`` is the last touch of the matrix: G(leaf, word) = sum of the
column over the leaf's documents. Everything that merging and labelling asks
for follows from G, the word sets and the leaf sizes, so the merge loop runs
on m leaves and their words, whatever the number of documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import cut
from .matrix import Matrix
from .partition import Leaves

LINKAGES = ("pooled", "mean", "max", "centroid")
LOG = "step int, kept int, absorbed int, sim double, height_kept int, height_absorbed int, new_node int, n_docs long, n_words long"


def word_sums(mat: Matrix, leaf_docs: DataFrame) -> DataFrame:
    """(leaf, word_id, s)."""
    return mat.entries.join(leaf_docs.select("doc_id", "leaf"), "doc_id").groupBy("leaf", "word_id").agg(F.sum("v").alias("s"))


def cocluster_similarity(sums: DataFrame, leaf_words: DataFrame, sizes: DataFrame) -> DataFrame:
    """(i, j, sim) for i < j: the mean of all elements of the two cross blocks, taken together.

    ``sizes``: (leaf, n_docs). Pairs without a common word have similarity 0.
    """
    cross = sums.withColumnRenamed("leaf", "of").join(leaf_words.select(F.col("leaf").alias("to"), "word_id"), "word_id").where("of <> to")
    halves = cross.groupBy(F.least("of", "to").alias("i"), F.greatest("of", "to").alias("j")).agg(F.sum("s").alias("s"))
    widths = leaf_words.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_words")).join(sizes.select("leaf", "n_docs"), "leaf")
    a, b = (widths.select(F.col("leaf").alias(x), F.col("n_docs").alias(f"r{x}"), F.col("n_words").alias(f"c{x}")) for x in ("i", "j"))
    every = F.broadcast(a).join(F.broadcast(b), F.col("i") < F.col("j"))  # leaves, not documents
    cells = F.col("ri") * F.col("cj") + F.col("rj") * F.col("ci")
    return every.join(halves, ["i", "j"], "left").select("i", "j", (F.coalesce("s", F.lit(0.0)) / cells).alias("sim"))


def merge_arrays(sums: dict[int, dict[int, float]], words: dict[int, set[int]], sizes: dict[int, int], linkage: str = "pooled", down_to: int = 1) -> list[tuple]:
    """Merge log: the most similar pair again and again; ties go to the lowest pair of ids. The lower id lives on.

    Cross sums are updated, not recomputed: rows add up, columns add up less
    what the word sets have in common.
    """
    ids = sorted(words)
    at = {leaf: k for k, leaf in enumerate(ids)}
    m = len(ids)
    g = [dict(sums.get(leaf, {})) for leaf in ids]
    c = [set(words[leaf]) for leaf in ids]
    r = np.array([sizes[leaf] for leaf in ids], np.float64)
    width = np.array([len(x) for x in c], np.float64)
    p = np.array([[sum(g[i].get(w, 0.0) for w in c[j]) for j in range(m)] for i in range(m)]).reshape(m, m)
    dot = np.array([[sum(v * g[j].get(w, 0.0) for w, v in g[i].items()) for j in range(m)] for i in range(m)]).reshape(m, m) if linkage == "centroid" else None
    live = np.ones(m, bool)
    height, nodes = [0] * m, {}
    next_node = (max(ids) + 1) if ids else 0
    node_of = list(ids)
    out: list[tuple] = []

    def similarities() -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            if linkage == "pooled":
                s = (p + p.T) / (np.outer(r, width) + np.outer(width, r))
            elif linkage == "mean":
                s = (p / np.outer(r, width) + (p / np.outer(r, width)).T) / 2
            elif linkage == "max":
                s = np.maximum(p / np.outer(r, width), (p / np.outer(r, width)).T)
            else:
                norm = np.sqrt(np.diag(dot))
                s = dot / np.outer(norm, norm)
        s = np.where(np.isfinite(s), s, 0.0)
        s[~live, :] = -1
        s[:, ~live] = -1
        s[np.tril_indices(m)] = -1
        return s

    step = 0
    while int(live.sum()) > max(1, down_to):
        s = similarities()
        i, j = divmod(int(np.argmax(s)), m)  # the first of equal pairs is the lowest
        sim = float(s[i, j])
        common = c[i] & c[j]
        for t in range(m):
            if live[t]:
                p[t, i] += p[t, j] - sum(g[t].get(w, 0.0) for w in common)
        p[i, :] += p[j, :]
        p[i, i] = 0.0
        for w, v in g[j].items():
            g[i][w] = g[i].get(w, 0.0) + v
        p[i, i] = sum(g[i].get(w, 0.0) for w in c[i] | c[j])
        if dot is not None:
            dot[i, :] += dot[j, :]
            dot[:, i] += dot[:, j]
        c[i] |= c[j]
        r[i] += r[j]
        width[i] = len(c[i])
        live[j] = False
        hi, hj = height[i], height[j]
        new = None
        if hi == hj:
            new, next_node = next_node, next_node + 1
            height[i], node_of[i] = hi + 1, new
        elif hj > hi:
            height[i], node_of[i] = hj, node_of[j]
        out.append((step, ids[i], ids[j], sim, hi, hj, new, int(r[i]), int(width[i])))
        step += 1
    return out


def merge_log(mat: Matrix, leaves: Leaves, linkage: str = "pooled", sums: DataFrame | None = None) -> DataFrame:
    """Every merge down to one cluster, in order. One task holds G, the word sets and the sizes: m leaves and their words.

    Without a feature no document leads, so no leaf is grown and all documents have a null one: there is nothing to merge.
    """
    if linkage not in LINKAGES:
        raise ValueError(linkage)
    g = word_sums(mat, leaves.docs) if sums is None else sums
    sizes = leaves.docs.where("leaf is not null").groupBy("leaf").agg(F.count(F.lit(1)).cast("double").alias("s"))
    rows = g.select("leaf", "word_id", "s", F.lit("g").alias("kind")).union(leaves.words.select("leaf", "word_id", F.lit(0.0), F.lit("c"))).union(sizes.select("leaf", F.lit(-1), "s", F.lit("r")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums_, words, sizes_ = {}, {}, {}
        for batch in batches:
            for leaf, word, s, kind in zip(*(batch.column(k).to_pylist() for k in range(4))):
                if kind == "g":
                    sums_.setdefault(leaf, {})[word] = s
                elif kind == "c":
                    words.setdefault(leaf, set()).add(word)
                else:
                    sizes_[leaf] = int(s)
        for leaf in sizes_:
            words.setdefault(leaf, set())
        log = merge_arrays(sums_, words, sizes_, linkage)
        kinds = [pa.int32()] * 3 + [pa.float64()] + [pa.int32()] * 3 + [pa.int64()] * 2
        columns = list(zip(*log)) or [()] * 9
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(columns, kinds)], [c.split()[0] for c in LOG.split(", ")])

    return cut(rows.repartition(1).mapInArrow(run, LOG), "merge-log")


def clusters_at(log: list, leaf_ids: list[int], k: int) -> dict[int, int]:
    """Cluster of each leaf when ``k`` are left; the log's prefix says it. With k at least the number of leaves nothing is merged."""
    of = {leaf: leaf for leaf in leaf_ids}
    for row in sorted(log, key=lambda r: r["step"])[: max(0, len(leaf_ids) - max(1, k))]:
        for leaf, cluster in of.items():
            if cluster == row["absorbed"]:
                of[leaf] = row["kept"]
    return of


def merge_flat(mat: Matrix, leaves: Leaves, k: int, linkage: str = "pooled", log: DataFrame | None = None) -> DataFrame:
    """(doc_id, cluster, leaf): flat clusters, numbered from 0 by their lowest leaf. Documents without a leaf are in no cluster."""
    rows = (merge_log(mat, leaves, linkage) if log is None else log).collect()  # one row per merge of leaves
    ids = sorted(r[0] for r in leaves.docs.where("leaf is not null").select("leaf").distinct().collect())
    of = clusters_at(rows, ids, k)
    number = {c: n for n, c in enumerate(sorted(set(of.values())))}
    listed = mat.entries.sparkSession.createDataFrame([(leaf, number[c]) for leaf, c in of.items()], "leaf int, cluster int")
    return leaves.docs.select("doc_id", "leaf").join(F.broadcast(listed), "leaf").select("doc_id", "cluster", "leaf")
