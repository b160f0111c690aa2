"""Spherical k-means: unit rows, unit centroids, cosine; several runs share each job."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.matrix import Matrix
from ..operators.superstep import arrays, blocks
from ..sources.io import cut

_ENTRIES = 50_000  # of a product with all centroids
#: Numbers in the centroids that one pass takes along; 64 MB.
MOST_CENTROID_ENTRIES = 8_000_000


@dataclass(frozen=True)
class KMeans:
    """``assign`` (run, doc_id, cluster, cosine), ``centroids`` (run, cluster, word_id, v), ``history`` [(run, iteration, moved, objective)]."""

    assign: DataFrame
    centroids: DataFrame
    history: list[tuple[int, int, int, float]]

    def iterations(self, run: int = 0) -> int:
        return max(i for r, i, _, _ in self.history if r == run)


def unit_rows(entries: DataFrame) -> DataFrame:
    norm = F.sqrt(F.sum(F.col("v") * F.col("v")).over(Window.partitionBy("doc_id")))
    return entries.select("doc_id", "word_id", (F.col("v") / norm).alias("v"))


def pick_starts(entries: DataFrame, k: int, runs: int, seed: int) -> DataFrame:
    """(run, cluster, doc_id): k documents with a nonzero row for each run, by a hash of id and seed."""
    ids = entries.select("doc_id").distinct()
    parts = None
    for run in range(runs):
        order = F.xxhash64("doc_id", F.lit(seed * 1000 + run))
        chosen = ids.select("doc_id", order.alias("h")).orderBy("h", "doc_id").limit(k)
        numbered = chosen.select(F.lit(run).alias("run"), (F.row_number().over(Window.orderBy("h", "doc_id")) - 1).cast("int").alias("cluster"), "doc_id")
        parts = numbered if parts is None else parts.union(numbered)
    return parts


def assign_once(rows: DataFrame, docs: DataFrame, centroids: DataFrame) -> DataFrame:
    """(run, doc_id, cluster, cosine): the centroid of greatest cosine, ties to the lower number; rows of zeros go to cluster 0."""
    runs = centroids.select("run").distinct()
    scores = rows.join(centroids.withColumnRenamed("v", "c"), "word_id").groupBy("run", "doc_id", "cluster").agg(F.sum(F.col("v") * F.col("c")).alias("cosine"))
    best = scores.groupBy("run", "doc_id").agg(F.max(F.struct("cosine", (-F.col("cluster")).alias("minus"))).alias("_b"))
    every = docs.select("doc_id").crossJoin(F.broadcast(runs))  # as many rows as runs per document
    return every.join(best, ["run", "doc_id"], "left").select("run", "doc_id", F.coalesce(-F.col("_b.minus"), F.lit(0)).cast("int").alias("cluster"), F.coalesce("_b.cosine", F.lit(0.0)).alias("cosine"))


def move_centroids(rows: DataFrame, assign: DataFrame, before: DataFrame) -> DataFrame:
    """(run, cluster, word_id, v): normalised sums; a cluster without documents keeps its centroid."""
    sums = rows.join(assign.where("cosine > 0").select("run", "doc_id", "cluster"), "doc_id").groupBy("run", "cluster", "word_id").agg(F.sum("v").alias("s"))
    norm = F.sqrt(F.sum(F.col("s") * F.col("s")).over(Window.partitionBy("run", "cluster")))
    moved = sums.select("run", "cluster", "word_id", (F.col("s") / norm).alias("v"))
    kept = before.join(moved.select("run", "cluster").distinct(), ["run", "cluster"], "left_anti")
    return moved.unionByName(kept)


def _normed(ptr: np.ndarray, val: np.ndarray) -> np.ndarray:
    """The values of rows scaled to unit length."""
    sizes = np.diff(ptr)
    some = sizes > 0
    norm = np.ones(len(sizes))
    if some.any():
        norm[some] = np.sqrt(np.add.reduceat(val * val, ptr[:-1][some]))
    return val / np.repeat(norm, sizes)


def _nearest(ptr: np.ndarray, idx: np.ndarray, val: np.ndarray, centroids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cluster and cosine of each unit row in each run, both (rows, runs), for ``centroids`` (runs, k, words); ties to the lower number."""
    runs, k, n = centroids.shape
    by_word = np.ascontiguousarray(centroids.reshape(runs * k, n).T)
    d = len(ptr) - 1
    scores = np.zeros((d, runs * k))
    first = 0
    while first < d:  # some entries at a time
        last = max(first + 1, int(np.searchsorted(ptr, ptr[first] + _ENTRIES, side="right")) - 1)
        a, b = ptr[first], ptr[last]
        some = np.flatnonzero(np.diff(ptr[first : last + 1]))
        if len(some):
            scores[first + some] = np.add.reduceat(by_word[idx[a:b]] * val[a:b, None], ptr[first:last][some] - a)
        first = last
    scores = scores.reshape(d, runs, k)
    cluster = scores.argmax(2)
    return cluster, np.take_along_axis(scores, cluster[:, :, None], 2)[:, :, 0]


def _step(table: DataFrame, centroids: np.ndarray, before: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per run: documents that moved since ``before``, sum of cosines, and the sums of each cluster's rows. One job, whose tasks send sums only."""
    runs, k, n = centroids.shape
    spark = table.sparkSession
    known = spark.sparkContext.broadcast((centroids, before))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, was = known.value
        moved, cosine, sums = np.zeros(runs), np.zeros(runs), np.zeros((runs, k * n))
        for batch in batches:
            _, ptr, idx, val = arrays(batch)
            val = _normed(ptr, val)
            cluster, best = _nearest(ptr, idx, val, now)
            moved += len(cluster) if was is None else (cluster != _nearest(ptr, idx, val, was)[0]).sum(0)
            cosine += best.sum(0)
            sizes = np.diff(ptr)
            for r in range(runs):
                # a row like no centroid moves none
                sums[r] += np.bincount(np.repeat(cluster[:, r], sizes) * n + idx, np.where(np.repeat(best[:, r] > 0, sizes), val, 0.0), k * n)
        flat = sums.ravel()
        at = np.flatnonzero(flat)
        cell = np.concatenate((at, -1 - np.arange(2 * runs)))
        yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(np.concatenate((flat[at], moved, cosine)))], ["cell", "s"])

    parts = table.select("doc_id", "idx", "val").mapInArrow(run, "cell long, s double").groupBy("cell").agg(F.sum("s").alias("s")).toArrow()  # a number per centroid entry
    known.destroy()
    cell, s = parts["cell"].to_numpy(), parts["s"].to_numpy()
    sums, marks = np.zeros(runs * k * n), np.zeros(2 * runs)
    sums[cell[cell >= 0]] = s[cell >= 0]
    marks[-1 - cell[cell < 0]] = s[cell < 0]
    return marks[:runs].astype(int), marks[runs:], sums.reshape(runs, k, n)


def _assigned(table: DataFrame, numbers: list[int], centroids: np.ndarray) -> DataFrame:
    """(run, doc_id, cluster, cosine) of all documents."""
    known = table.sparkSession.sparkContext.broadcast(centroids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, ptr, idx, val = arrays(batch)
            cluster, cosine = _nearest(ptr, idx, _normed(ptr, val), known.value)
            for at, number in enumerate(numbers):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), number, np.int32)), pa.array(ids), pa.array(cluster[:, at].astype(np.int32)), pa.array(np.ascontiguousarray(cosine[:, at]))], ["run", "doc_id", "cluster", "cosine"])

    return cut(table.select("doc_id", "idx", "val").mapInArrow(run, "run int, doc_id long, cluster int, cosine double"), "assign")


def spherical_kmeans(mat: Matrix, k: int, seed: int = 0, max_iter: int = 50, runs: int = 1, starts: DataFrame | None = None) -> KMeans:
    """Assign and move until no document moves; a run that has settled takes no part in later jobs.

    Documents are rows of arrays, and an iteration is one pass over them: a task holds
    the centroids of now and before, at most runs * k * n numbers each, and sends
    sums. Runs share a pass as far as ``MOST_CENTROID_ENTRIES`` lets them.
    """
    spark = mat.entries.sparkSession
    table = cut(blocks(mat), "unit-rows")
    ids = cut(table.where(F.size("idx") > 0).select("doc_id"), "starts")
    first = (starts if starts is not None else pick_starts(ids, k, runs, seed)).select("run", "cluster", "doc_id").collect()  # runs * k rows
    numbers = sorted({r["run"] for r in first})
    width = 1 + (mat.features.agg(F.max("word_id")).head()[0] or 0)
    own = {r["doc_id"]: r for r in table.where(F.col("doc_id").isin([r["doc_id"] for r in first])).select("doc_id", "idx", "val").collect()}
    at_once = max(1, MOST_CENTROID_ENTRIES // (k * width))
    settled, history, fixed = None, [], []
    for group in (numbers[i : i + at_once] for i in range(0, len(numbers), at_once)):
        now = np.zeros((len(group), k, width))
        for r in first:
            if r["run"] in group:
                row = own[r["doc_id"]]
                v = np.array(row["val"])
                now[group.index(r["run"]), r["cluster"], row["idx"]] = v / np.sqrt((v * v).sum())
        assigned, moved_on = now.copy(), now.copy()
        live, before = np.arange(len(group)), None
        for iteration in range(1, max_iter + 1):
            moved, objective, sums = _step(table, now, before)
            history += [(group[r], iteration, int(m), float(o)) for r, m, o in zip(live, moved, objective)]
            assigned[live] = moved_on[live] = now
            still = moved > 0
            if not still.any():
                break
            live, before, sums = live[still], now[still], sums[still]
            norm = np.sqrt((sums * sums).sum(2, keepdims=True))
            now = np.where(norm > 0, sums / np.where(norm > 0, norm, 1.0), before)
            moved_on[live] = now
        part = _assigned(table, group, assigned)
        settled = part if settled is None else settled.unionByName(part)
        r, c, w = np.nonzero(moved_on)
        fixed.append(pa.table({"run": pa.array(np.array(group, np.int32)[r]), "cluster": pa.array(c.astype(np.int32)), "word_id": pa.array(w.astype(np.int32)), "v": pa.array(moved_on[r, c, w])}))
    if settled is None:  # no document has a word
        none = spark.createDataFrame([], "run int, doc_id long, cluster int, cosine double")
        return KMeans(none, spark.createDataFrame([], "run int, cluster int, word_id int, v double"), [])
    history.sort(key=lambda h: (h[1], h[0]))
    return KMeans(settled, spark.createDataFrame(pa.concat_tables(fixed)), history)


def repeat_kmeans(mat: Matrix, k: int, classes: DataFrame, runs: int = 10, seed: int = 0, max_iter: int = 50) -> DataFrame:
    """(run, purity, iterations) of seeded runs."""
    found = spherical_kmeans(mat, k, seed, max_iter, runs)
    conf = found.assign.join(classes.where("class is not null").select("doc_id", "class"), "doc_id").groupBy("run", "cluster", "class").agg(F.count(F.lit(1)).alias("n"))
    each = conf.groupBy("run", "cluster").agg(F.max("n").alias("top"), F.sum("n").alias("all")).groupBy("run").agg((F.sum("top") / F.sum("all")).alias("purity"))
    steps = mat.entries.sparkSession.createDataFrame([(r, found.iterations(r)) for r in range(runs)], "run int, iterations int")
    return each.join(F.broadcast(steps), "run")


def dense_assign(vectors: DataFrame, centroids: DataFrame, id_col: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(id, cluster, cosine) for ready vectors; centroids (cluster, c) are k unit vectors. Null or zero vectors go to cluster 0."""
    unit = F.transform(F.coalesce(F.col(vector), F.array().cast("array<double>")), lambda x: x.cast("double"))
    norm = F.sqrt(F.aggregate(unit, F.lit(0.0), lambda s, x: s + x * x))
    scored = vectors.select(F.col(id_col).alias("id"), unit.alias("u"), norm.alias("norm")).crossJoin(F.broadcast(centroids))  # k rows
    dot = F.aggregate(F.zip_with("u", "c", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + F.coalesce(x, F.lit(0.0)))
    cosine = F.when(F.col("norm") > 0, dot / F.col("norm")).otherwise(F.lit(0.0))
    best = scored.groupBy("id").agg(F.max(F.struct(cosine.alias("cosine"), (-F.col("cluster")).alias("minus"))).alias("b"))
    return best.select("id", (-F.col("b.minus")).alias("cluster"), F.col("b.cosine").alias("cosine"))


def spherical_kmeans_dense(vectors: DataFrame, k: int, seed: int = 0, max_iter: int = 20, id_col: str = "vec_id", vector: str = "embedding") -> tuple[DataFrame, list[tuple[int, float]]]:
    """(id, cluster, cosine) and [(moved, objective)]; k centroids of fixed dimension live on the driver."""
    spark = vectors.sparkSession
    usable = vectors.where(F.col(vector).isNotNull() & F.exists(vector, lambda x: x != 0))
    starts = usable.orderBy(F.xxhash64(id_col, F.lit(seed)), id_col).limit(k).collect()
    as_unit = lambda v: [x / (sum(y * y for y in v) ** 0.5 or 1.0) for x in v]
    centroids = {c: as_unit([float(x) for x in r[vector]]) for c, r in enumerate(starts)}
    before, history = None, []
    for _ in range(max_iter):
        table = spark.createDataFrame(list(centroids.items()), "cluster int, c array<double>")
        now = cut(dense_assign(usable, table, id_col, vector), "dense-assign")
        moved = now.count() if before is None else now.join(before.select("id", F.col("cluster").alias("was")), "id").where("cluster <> was").count()
        history.append((moved, now.agg(F.sum("cosine")).head()[0]))
        before = now
        if not moved:
            break
        long = now.join(usable.select(F.col(id_col).alias("id"), F.posexplode(vector).alias("pos", "x")), "id").groupBy("cluster", "pos").agg(F.sum(F.col("x").cast("double")).alias("s"))
        for c, rows in _by_cluster(long.collect()).items():  # k * dimension numbers
            centroids[c] = as_unit([s for _, s in sorted(rows)])
    return before, history


def _by_cluster(rows: list) -> dict[int, list[tuple[int, float]]]:
    out: dict[int, list[tuple[int, float]]] = {}
    for r in rows:
        out.setdefault(r["cluster"], []).append((r["pos"], r["s"]))
    return out
