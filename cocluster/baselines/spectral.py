"""Bipartite spectral co-clustering.

Documents and words are the vertices of a bipartite graph with the matrix's
entries as weights. The graph is cut into k parts with little weight between
them by the leading singular vectors of the matrix scaled by the square roots
of both degrees, and k-means on the scaled vectors of both sides (the relaxed
normalised cut of the published method).
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.matrix import Matrix
from ..sources.io import cut


def degrees(mat: Matrix) -> tuple[DataFrame, DataFrame]:
    """(doc_id, degree) and (word_id, degree): sums of weights."""
    return mat.entries.groupBy("doc_id").agg(F.sum("v").alias("degree")), mat.entries.groupBy("word_id").agg(F.sum("v").alias("degree"))


def scaled_entries(mat: Matrix) -> DataFrame:
    """(doc_id, word_id, v): each entry over the square roots of its document's and its word's degree."""
    rows = F.sum("v").over(Window.partitionBy("doc_id"))
    by_doc = mat.entries.withColumn("_r", rows)
    words = mat.entries.groupBy("word_id").agg(F.sum("v").alias("_c"))
    return by_doc.join(words, "word_id").select("doc_id", "word_id", (F.col("v") / F.sqrt(F.col("_r") * F.col("_c"))).alias("v"))


def _thin(rows: list, key: str, width: int) -> dict[int, np.ndarray]:
    return {r[key]: np.array([r[f"y{j}"] for j in range(width)]) for r in rows}


def singular_words(scaled: DataFrame, n: int, width: int, iterations: int = 30, seed: int = 0, tolerance: float = 1e-6) -> tuple[np.ndarray, np.ndarray]:
    """Leading right singular vectors (n x width) and values, by subspace iteration.

    The thin block over words lives on the driver: n is bounded by the
    document-frequency floor. One iteration is two sparse-times-thin products.
    """
    spark = scaled.sparkSession
    v, _ = np.linalg.qr(np.random.default_rng(seed).standard_normal((n, width)))
    before = np.zeros(width)
    for _ in range(iterations):
        block = spark.createDataFrame([(w, *map(float, v[w])) for w in range(n)], "word_id int, " + ", ".join(f"x{j} double" for j in range(width)))
        left = scaled.join(F.broadcast(block) if n <= 200_000 else block, "word_id").groupBy("doc_id").agg(*(F.sum(F.col("v") * F.col(f"x{j}")).alias(f"x{j}") for j in range(width)))
        again = scaled.join(left, "doc_id").groupBy("word_id").agg(*(F.sum(F.col("v") * F.col(f"x{j}")).alias(f"y{j}") for j in range(width)))
        out = np.zeros((n, width))
        for w, y in _thin(again.collect(), "word_id", width).items():
            out[w] = y
        values = np.sqrt(np.maximum(np.linalg.eigvalsh(v.T @ out)[::-1], 0))
        # Rayleigh-Ritz, so that vectors come out in order
        _, turn = np.linalg.eigh(v.T @ out)
        v, r = np.linalg.qr(out @ turn[:, ::-1])
        v = v * np.where(np.diag(r) < 0, -1.0, 1.0)
        if np.abs(values - before).max() < tolerance:
            break
        before = values
    return v, values


def _kmeans(x: np.ndarray, weight: np.ndarray, k: int, seed: int, rounds: int = 50) -> np.ndarray:
    """Weighted Lloyd's method with spread-out starts, on the driver's thin block of words and document sums."""
    random = np.random.default_rng(seed)
    best, best_cost = np.zeros(len(x), int), np.inf
    for _ in range(5):
        centres = x[[random.integers(len(x))]]
        while len(centres) < k:
            gap = ((x[:, None] - centres[None]) ** 2).sum(2).min(1)
            if gap.sum() <= 0:
                break
            centres = np.vstack((centres, x[random.choice(len(x), p=gap / gap.sum())]))
        for _ in range(rounds):
            of = ((x[:, None] - centres[None]) ** 2).sum(2).argmin(1)
            moved = np.array([np.average(x[of == c], axis=0, weights=weight[of == c]) if (of == c).any() else centres[c] for c in range(len(centres))])
            if np.allclose(moved, centres):
                break
            centres = moved
        cost = float(((x - centres[of]) ** 2).sum(1) @ weight)
        if cost < best_cost:
            best, best_cost, best_centres = of, cost, centres
    return best_centres


def _gaps(centres: np.ndarray) -> Column:
    """Squared distances to each centre."""
    return F.array(*(sum(((F.col(f"x{j}") - F.lit(float(c[j]))) ** 2 for j in range(centres.shape[1])), F.lit(0.0)) for c in centres))


def _moved(docs: DataFrame, words: np.ndarray, centres: np.ndarray) -> np.ndarray:
    """One of Lloyd's rounds: documents are summed by one aggregate of k rows, words here."""
    use = centres.shape[1]
    nearest = F.array_position(_gaps(centres), F.array_min(_gaps(centres))).cast("int") - 1
    sums, sizes = np.zeros_like(centres), np.zeros(len(centres))
    for r in docs.groupBy(nearest.alias("c")).agg(F.count(F.lit(1)).alias("n"), *(F.sum(f"x{j}").alias(f"x{j}") for j in range(use))).collect():
        sizes[r["c"]] += r["n"]
        sums[r["c"]] += [r[f"x{j}"] for j in range(use)]
    of_word = ((words[:, None] - centres[None]) ** 2).sum(2).argmin(1)
    np.add.at(sums, of_word, words)
    sizes += np.bincount(of_word, minlength=len(centres))
    return np.where(sizes[:, None] > 0, sums / np.maximum(sizes, 1)[:, None], centres)


def bipartite_spectral(mat: Matrix, k: int, seed: int = 0, iterations: int = 30, sample_docs: int = 20_000) -> tuple[DataFrame, np.ndarray]:
    """(kind, id, cluster) for documents and words, and the singular values.

    Lloyd's rounds run over all words and all documents, one aggregate a round;
    a bounded sample of documents only gives the centres to start from. Documents
    without features are not in the graph: they go to cluster 0 as kind
    ``doc-fallback``.
    """
    spark = mat.entries.sparkSession
    use = max(1, int(np.ceil(np.log2(max(2, k)))))
    width = use + 1
    scaled = cut(scaled_entries(mat), "scaled")
    v, values = singular_words(scaled, mat.n, width, iterations, seed)
    doc_degree, word_degree = degrees(mat)
    scale = np.ones(mat.n)
    for r in word_degree.collect():  # one number per feature
        scale[r["word_id"]] = r["degree"]
    words = v[:, 1:width] / np.sqrt(scale)[:, None]
    block = spark.createDataFrame([(w, *map(float, v[w, 1:width])) for w in range(mat.n)], "word_id int, " + ", ".join(f"x{j} double" for j in range(use)))
    left = scaled.join(F.broadcast(block) if mat.n <= 200_000 else block, "word_id").groupBy("doc_id").agg(*(F.sum(F.col("v") * F.col(f"x{j}")).alias(f"x{j}") for j in range(use)))
    inverse = [1 / s if s > 1e-12 else 0.0 for s in values[1:width]]
    docs = cut(left.join(doc_degree, "doc_id").select("doc_id", *((F.col(f"x{j}") * F.lit(float(inverse[j])) / F.sqrt("degree")).alias(f"x{j}") for j in range(use))), "spectral-docs")
    sample = docs.orderBy(F.xxhash64("doc_id", F.lit(seed))).limit(sample_docs).collect()
    points = np.vstack((words, np.array([[r[f"x{j}"] for j in range(use)] for r in sample]).reshape(-1, use)))
    centres = _kmeans(points, np.ones(len(points)), k, seed)
    for _ in range(50):
        moved = _moved(docs, words, centres)
        if np.allclose(moved, centres):
            break
        centres = moved
    nearest = F.array_position(_gaps(centres), F.array_min(_gaps(centres))).cast("int") - 1
    assigned = mat.docs.select("doc_id").join(docs.select("doc_id", nearest.alias("cluster")), "doc_id", "left")
    out = assigned.select(F.when(F.col("cluster").isNull(), "doc-fallback").otherwise("doc").alias("kind"), F.col("doc_id").alias("id"), F.coalesce("cluster", F.lit(0)).alias("cluster"))
    of_word = ((words[:, None] - centres[None]) ** 2).sum(2).argmin(1)
    listed = spark.createDataFrame([("word", w, int(c)) for w, c in enumerate(of_word)], "kind string, id long, cluster int")
    return cut(out.union(listed), "spectral"), values[:width]


def cut_weight(mat: Matrix, clusters: DataFrame) -> DataFrame:
    """One row: total weight of the edges between different clusters; ``clusters`` as ``bipartite_spectral`` returns them."""
    docs = clusters.where("kind <> 'word'").select(F.col("id").alias("doc_id"), F.col("cluster").alias("cd"))
    words = clusters.where("kind = 'word'").select(F.col("id").cast("int").alias("word_id"), F.col("cluster").alias("cw"))
    return mat.entries.join(docs, "doc_id").join(words, "word_id").where("cd <> cw").agg(F.coalesce(F.sum("v"), F.lit(0.0)).alias("cut_weight"))


def spectral_labels(mat: Matrix, clusters: DataFrame, top: int = 7) -> DataFrame:
    """(cluster, rank, word, weight): the words of a cluster by their weight in its own documents."""
    docs = clusters.where("kind <> 'word'").select(F.col("id").alias("doc_id"), "cluster")
    words = clusters.where("kind = 'word'").select(F.col("id").cast("int").alias("word_id"), "cluster")
    sums = mat.entries.join(docs, "doc_id").join(words, ["word_id", "cluster"]).groupBy("cluster", "word_id").agg(F.sum("v").alias("weight")).join(mat.features.select("word_id", "word"), "word_id")
    order = Window.partitionBy("cluster").orderBy(F.desc("weight"), "word")
    return sums.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top).select("cluster", "rank", "word", "weight")
