"""Exact top-k inner products through vector-approximation files.

The rows are written once, in tiles. Each tile is a small VA-file of its own:
one byte per dimension, the number of the cell that a component lies in, beside
the exact vectors. Queries go to the tiles, in blocks of a bounded size, each
of which is one pass over the tiles without a shuffle of rows. The cells bound
each score from both sides: a scan of them gives the k-th best lower bound, and
vectors whose upper bound reaches it are read exactly, best bound first, until
the k-th score is above every bound that is left. The k-th score of the tiles
that a task has seen is a bound for those that it sees next; a task returns k
rows and one more for each query.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, written

TILE_ROWS = 16_384
TILE_BYTES = 16_000_000
QUERY_BYTES = 16_000_000
_TILES = "dim int, n int, low binary, step binary, cells binary, ids binary, vectors binary"


def usable(vector: Column) -> Column:
    """Whether a vector is there and all its components are finite."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return F.coalesce(vector.isNotNull() & fine, F.lit(False))


def _integers(vectors: np.ndarray, scale: float) -> np.ndarray:
    return np.floor(scale * vectors.astype(np.float64)).astype(np.int64)


def _exact(q: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Integer inner products, through doubles where those are exact."""
    if rows.size and float(np.abs(q).max(initial=0)) * float(np.abs(rows).max()) * len(q) < 2.0**52:
        return (rows.astype(np.float64) @ q.astype(np.float64)).astype(np.int64)
    return rows @ q


def _tiles(scale: float, tile_rows: int):
    """Rows (id, v) to tiles of one dimension each."""

    def tile(ids: list[np.ndarray], parts: list[np.ndarray]) -> pa.RecordBatch:
        keys, vectors = np.concatenate(ids), np.concatenate(parts)
        rows = _integers(vectors, scale)
        low = rows.min(axis=0).astype(np.float64)
        step = np.maximum((rows.max(axis=0) - low) / 255.0, 1e-9)
        cells = np.clip(np.floor((rows - low) / step), 0, 255).astype(np.uint8)
        values = [low, step, cells, keys, vectors.astype(np.float64)]
        if vectors.dtype == np.float32:
            values[-1] = vectors
        columns = [pa.array([vectors.shape[1]], pa.int32()), pa.array([len(keys)], pa.int32()), *(pa.array([v.tobytes()], pa.binary()) for v in values)]
        return pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in _TILES.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: dict[int, tuple[list, list]] = {}
        n_waiting = 0
        for batch in batches:
            keys, sizes = batch.column(0).to_numpy(), batch.column(1).value_lengths().to_numpy()
            flat = batch.column(1).flatten().to_numpy(zero_copy_only=False)
            starts = np.cumsum(sizes) - sizes
            for dim in np.unique(sizes).tolist():
                own = np.flatnonzero(sizes == dim)
                most = max(1, min(tile_rows, TILE_BYTES // max(1, 8 * dim)))
                vectors = flat[starts[own][:, None] + np.arange(dim)]
                for at in range(0, len(own), most):
                    ids, parts = waiting.setdefault(dim, ([], []))
                    ids.append(keys[own[at : at + most]])
                    parts.append(vectors[at : at + most])
                    n_waiting += len(ids[-1])
                    if sum(map(len, ids)) >= most:
                        n_waiting -= sum(map(len, ids))
                        yield tile(*waiting.pop(dim))
            if n_waiting > 4 * tile_rows:  # many dimensions
                for ids, parts in waiting.values():
                    yield tile(ids, parts)
                waiting, n_waiting = {}, 0
        for ids, parts in waiting.values():
            yield tile(ids, parts)

    return run


class Search:
    """The best ``k`` rows so far for each query of a block; tiles come one by one. Integers throughout."""

    def __init__(self, ids: np.ndarray, queries: np.ndarray, k: int):
        self.ids, self.queries, self.k = ids, queries, k
        self.best: list[list[tuple[int, int, bool]]] = [[] for _ in ids]  # (-score, id, not the query's own row)
        self.bound = np.full(len(ids), -np.inf)
        self.rows_read = 0

    def tile(self, low: np.ndarray, step: np.ndarray, cells: np.ndarray, ids: np.ndarray, exact) -> None:
        """``exact`` gives the integer vectors at some places of the tile."""
        k, centres = self.k, low + (cells + 0.5) * step
        for at in range(0, len(self.ids), 128):
            part = self.queries[at : at + 128].astype(np.float64)
            guess = part @ centres.T
            # half a cell in each dimension, and what doubles may lose on the way
            slack = np.abs(part) @ step * 0.5 + 1e-6 * (1.0 + np.abs(guess).max(axis=1))
            for i in np.flatnonzero(guess.max(axis=1) + slack >= self.bound[at : at + 128]).tolist():
                q, scores = at + i, guess[i]
                least = min(k, len(scores))
                floor = max(np.partition(scores, len(scores) - least)[len(scores) - least] - slack[i], self.bound[q])
                near = np.flatnonzero(scores + slack[i] >= floor)
                near = near[np.argsort(-scores[near], kind="stable")]
                best = self.best[q]
                for start in range(0, len(near), 64):
                    if len(best) == k and scores[near[start]] + slack[i] < -best[-1][0]:
                        break
                    take = near[start : start + 64]
                    rows = exact(take)
                    self.rows_read += len(take)
                    own = (ids[take] == self.ids[q]) & (rows == self.queries[q]).all(axis=1)
                    found = zip((-_exact(self.queries[q], rows)).tolist(), ids[take].tolist(), (~own).tolist())
                    best = sorted([*best, *found])[:k]
                self.best[q] = best
                if len(best) == k:
                    self.bound[q] = -best[-1][0]


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, scale: float = 1024.0, vec_id: str = "vec_id", vector: str = "embedding", tile_rows: int = TILE_ROWS, query_bytes: int = QUERY_BYTES) -> DataFrame:
    """The k rows of ``vectors`` with the highest integer inner products, for each row of ``queries``.

    Components become floor(scale * x). Returns query_id, rank (from 1), vec_id,
    score; ties go to the smaller id. All rows are returned if there are fewer
    than k. A query never meets its own row: one row of its id and vector, if
    ``vectors`` has one; other rows of its id are rows like any other. Repeated
    rows of ``vectors`` count as the rows they are, and a query that is repeated
    is answered as often. Null ids, null vectors, vectors with null or non-finite
    components and vectors of another dimension than the query take no part;
    empty tables give no rows. Other columns are not read.
    """

    def sound(df: DataFrame) -> DataFrame:
        return df.where(usable(F.col(vector)) & F.col(vec_id).isNotNull()).select(F.col(vec_id).cast("long").alias("id"), F.col(vector).alias("v"))

    bounded_batches(vectors.sparkSession)
    tiles = written(sound(vectors).mapInArrow(_tiles(scale, tile_rows), _TILES), "va-tiles")
    single = vectors.schema[vector].dataType.elementType.simpleString() == "float"
    asked = written(sound(queries).groupBy("id", "v").agg(F.count(F.lit(1)).alias("times")), "queries")
    n_values = asked.agg(F.sum(F.size("v"))).head()[0] or 0
    blocks = max(1, -(-8 * n_values // query_bytes))
    key = F.xxhash64("v")
    found = None
    for block in range(blocks):
        # bounded by query_bytes, but for the chance of the hash
        rows = asked.where(F.pmod(F.xxhash64("id", key), F.lit(blocks)) == block).select("id", "v", key.alias("mark")).toArrow()
        part = tiles.mapInArrow(_searched(vectors.sparkSession, rows, k + 1, scale, single), "query_id long, mark long, vec_id long, score long, own boolean")
        part = written(part, "tile-results") if blocks > 1 else part
        found = part if found is None else found.union(part)
    order = Window.partitionBy("query_id", "mark").orderBy(F.desc("score"), "vec_id", F.desc("own"))
    met = F.sum(F.col("own").cast("int")).over(order.rowsBetween(Window.unboundedPreceding, 0))
    ranked = found.withColumns({"_met": met, "_at": F.row_number().over(order)}).where(~(F.col("own") & (F.col("_met") == 1)))
    ranked = ranked.withColumn("rank", F.col("_at") - F.when(F.col("_met") > 0, 1).otherwise(0)).where(F.col("rank") <= k)
    times = asked.where("times > 1").select(F.col("id").alias("query_id"), key.alias("mark"), "times")
    copies = F.explode(F.sequence(F.lit(1), F.coalesce("times", F.lit(1)).cast("int")))
    return ranked.join(times.hint("merge"), ["query_id", "mark"], "left").withColumn("_copy", copies).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def _searched(spark, asked: pa.Table, k: int, scale: float, single: bool):
    """Tiles to the best rows for the queries of one block, which is broadcast: it is bounded by bytes."""
    by_dim: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    for dim in sorted({len(v) for v in asked["v"]}):
        own = [i for i, v in enumerate(asked["v"]) if len(v) == dim]
        rows = asked.take(own)
        matrix = np.array(rows["v"].to_pylist(), np.float64).reshape(len(own), dim)
        by_dim[dim] = rows["id"].to_numpy(), rows["mark"].to_numpy(), _integers(matrix, scale)
    shared = spark.sparkContext.broadcast(by_dim)
    kind = np.float32 if single else np.float64

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searches: dict[int, Search] = {}
        for batch in batches:
            for row in range(batch.num_rows):
                dim, n, *data = (batch.column(c)[row].as_py() if c < 2 else batch.column(c)[row].as_buffer() for c in range(7))
                if dim not in shared.value:
                    continue
                low, step, cells, ids, vectors = (np.frombuffer(d, t) for d, t in zip(data, (np.float64, np.float64, np.uint8, np.int64, kind)))
                vectors = vectors.reshape(n, dim)
                search = searches.setdefault(dim, Search(shared.value[dim][0], shared.value[dim][2], k))
                search.tile(low, step, cells.reshape(n, dim), ids, lambda at, v=vectors: _integers(v[at], scale))
        for dim, search in searches.items():
            ids, marks, _ = shared.value[dim]
            out = [(int(ids[q]), int(marks[q]), v, -s, not other) for q, best in enumerate(search.best) for s, v, other in best]
            columns = list(zip(*out)) or [()] * 5
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], ["query_id", "mark", "vec_id", "score", "own"])

    return run
