"""Near-duplicate vectors by an epsilon grid order join.

Unit vectors whose cosine reaches the threshold lie within epsilon of each
other. Vectors are put on a grid of that width along the leading principal
directions and sorted by their cells, equal vectors as one with a weight; runs of the sorted sequence are joined
recursively, leaving out pairs of runs whose boxes are further apart than
epsilon. The sequence is written in blocks; block pairs that may hold links
become tasks, and a task returns counts and a spanning forest of its links,
never the links themselves.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import to_members, written
from .components import connected_components
from .va_file import usable

LEADING = 8
LEAF = 256
MOST_ROWS = 8192
LEAST_BLOCKS = 16
SAMPLE_ROWS = 10_000


def principal_directions(sample: np.ndarray, leading: int) -> np.ndarray:
    """Unit directions of greatest variance, as columns."""
    if len(sample) < 2:
        return np.eye(sample.shape[1])[:, :leading]
    spread = np.cov(sample.T).reshape(sample.shape[1], -1)
    _, directions = np.linalg.eigh(spread)
    return directions[:, ::-1][:, :leading]


class Forest:
    """Union by smallest index over the rows of one task."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def flatten(self) -> np.ndarray:
        while True:
            higher = self.up[self.up]
            if np.array_equal(higher, self.up):
                return self.up
            self.up = higher

    def link(self, i: np.ndarray, j: np.ndarray) -> list[tuple[int, int]]:
        """Those of the links (i, j) that tie two trees."""
        roots = self.flatten()
        apart = np.flatnonzero(roots[i] != roots[j])
        if not len(apart):
            return []
        _, first = np.unique(roots[i[apart]] * len(roots) + roots[j[apart]], return_index=True)
        used: list[tuple[int, int]] = []
        up = self.up
        for u, v in zip(i[apart[first]].tolist(), j[apart[first]].tolist()):
            x, y = u, v
            while up[x] != x:
                x = up[x]
            while up[y] != y:
                y = up[y]
            if x != y:
                up[max(x, y)] = min(x, y)
                up[u] = up[v] = min(x, y)
                used.append((u, v))
        return used


def interval_join(a: np.ndarray, b: np.ndarray, pa_: np.ndarray, pb: np.ndarray, same: bool, cosine: float, weight: np.ndarray, links: np.ndarray, forest: Forest, forest_links: list[tuple[int, int]]) -> None:
    """Join two runs of the sequence; ``links``, the sum of the weights of a row's partners, and the forest number the rows of a, then those of b (or of a alone)."""
    gap = np.sqrt(max(0.0, 2 - 2 * cosine)) + 1e-9
    shift = 0 if same else len(a)

    def near(x: slice, y: slice) -> bool:
        apart = np.maximum(pa_[x].min(0) - pb[y].max(0), pb[y].min(0) - pa_[x].max(0))
        return float((np.maximum(apart, 0) ** 2).sum()) <= gap * gap

    stack = [(slice(0, len(a)), slice(0, len(b)))]
    while stack:
        x, y = stack.pop()
        if same and x.start > y.start or not near(x, y):
            continue
        nx, ny = x.stop - x.start, y.stop - y.start
        if max(nx, ny) > LEAF:
            if same and x == y:
                m = (x.start + x.stop) // 2
                halves = slice(x.start, m), slice(m, x.stop)
                stack += [(halves[0], halves[0]), (halves[0], halves[1]), (halves[1], halves[1])]
            elif nx >= ny:
                m = (x.start + x.stop) // 2
                stack += [(slice(x.start, m), y), (slice(m, x.stop), y)]
            else:
                m = (y.start + y.stop) // 2
                stack += [(x, slice(y.start, m)), (x, slice(m, y.stop))]
            continue
        hit = a[x] @ b[y].T >= cosine
        if same and x == y:
            hit = np.triu(hit, 1)
        i, j = np.nonzero(hit)
        if not len(i):
            continue
        i, j = i + x.start, j + y.start + shift
        links += np.bincount(i, weight[j], len(links)) + np.bincount(j, weight[i], len(links))
        forest_links += forest.link(i, j)


def _unit(rows: np.ndarray) -> np.ndarray:
    rows = rows.astype(np.float64)
    # first by the largest component, so that squares neither overflow nor vanish
    rows = rows / np.maximum(np.abs(rows).max(axis=1, keepdims=True), np.finfo(np.float64).tiny)
    return rows / np.sqrt((rows * rows).sum(axis=1, keepdims=True))


def near_duplicates(vectors: DataFrame, cosine: float = 0.95, vec_id: str = "vec_id", vector: str = "embedding", leading: int = LEADING, most_rows: int = MOST_ROWS) -> DataFrame:
    """One row per id: vec_id, n_links, component_id, kept.

    Two vectors are linked if the cosine in doubles is ``cosine`` or more; equal
    vectors are linked whatever their rounding. Null, zero and empty vectors and
    those with null or non-finite components link with nothing; vectors of
    different dimension never meet. Rows that repeat an id count once (the
    smallest vector of that id speaks for it); a null id comes back with no
    links and no component. An empty table gives no rows; other columns are not
    read. The principal directions are fitted on a bounded sample; every vector
    is joined.
    """
    rows = vectors.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).alias("v"))
    ids = rows.select("vec_id").distinct()
    sound = usable(F.col("v")) & F.exists("v", lambda x: x != 0) & F.col("vec_id").isNotNull()
    ready = written(rows.where(sound).groupBy("vec_id").agg(F.min("v").alias("v")), "vectors")
    classes = written(ready.groupBy("v").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("copies")), "vector-classes")
    wide = "double" in dict(rows.dtypes)["v"]
    found = None
    dims = sorted(r[0] for r in classes.select(F.size("v")).distinct().collect())  # dimensions, not vectors
    for dim in dims:
        part = _joined(classes.where(F.size("v") == dim), dim, cosine, leading, most_rows, wide)
        found = part if found is None else found.union(part)
    if found is None:
        return ids.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.col("vec_id").isNotNull().alias("kept"))
    found = written(found, "vector-links")
    counts = found.where("b is null").groupBy(F.col("a").alias("id")).agg(F.sum("n").alias("others"))
    groups = connected_components(found.where("b is not null"))
    linked = classes.join(counts, "id", "left").join(groups, "id", "left")
    linked = linked.select("v", "copies", (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "id").alias("component"))
    members = to_members(ready, written(linked, "linked-classes"), ["v"]).select("vec_id", "n_links", "component")
    whole = ids.join(members, "vec_id", "left")
    component = F.coalesce("component", "vec_id")
    return whole.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(False)).alias("kept"))


def _joined(classes: DataFrame, dim: int, cosine: float, leading: int, most_rows: int, wide: bool) -> DataFrame:
    """(a, b, n): counts with b null, links of spanning forests with n null."""
    dtype = np.float64 if wide else np.float32
    sample = classes.orderBy(F.xxhash64("id")).limit(SAMPLE_ROWS).select("v").collect()
    axes = principal_directions(_unit(np.array([r[0] for r in sample], dtype)), min(leading, dim))
    width = float(np.sqrt(max(0.0, 2 - 2 * cosine))) + 1e-7  # a hair more than epsilon, for rounding
    total = classes.count()
    size = int(min(most_rows, max(256, -(-total // LEAST_BLOCKS))))
    n_axes = axes.shape[1]

    def to_grid(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                raw = np.ascontiguousarray(batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim).astype(dtype))
                cells = np.floor((_unit(raw) @ axes) / width).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(raw.view(f"V{raw.itemsize * dim}").ravel().tolist(), pa.binary()), *(pa.array(c) for c in cells.T)], ["id", "copies", "raw", *(f"c{i}" for i in range(n_axes))])

    cell_names = [f"c{i}" for i in range(n_axes)]
    grid = classes.select("id", "v", "copies").mapInArrow(to_grid, "id long, copies long, raw binary, " + ", ".join(f"{c} int" for c in cell_names))
    ordered = grid.repartitionByRange(max(1, -(-total // size)), *cell_names, "id").sortWithinPartitions(*cell_names, "id")

    def to_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys: list[int] = []
        copies: list[int] = []
        raws: list[bytes] = []

        def block() -> pa.RecordBatch:
            vectors = np.frombuffer(b"".join(raws), dtype).reshape(-1, dim)
            places = _unit(vectors) @ axes
            low, high = places.min(0), places.max(0)
            columns = [pa.array([min(keys)], pa.int64()), pa.array([np.array([keys, copies], np.int64).tobytes()], pa.binary()), pa.array([vectors.tobytes()], pa.binary()), pa.array([low.tolist()], pa.list_(pa.float64())), pa.array([high.tolist()], pa.list_(pa.float64()))]
            return pa.RecordBatch.from_arrays(columns, ["block", "keys", "vectors", "low", "high"])

        for batch in batches:
            for key, n, raw in zip(*(batch.column(c).to_pylist() for c in range(3))):
                keys.append(key)
                copies.append(n)
                raws.append(raw)
                if len(keys) >= size:
                    yield block()
                    keys.clear()
                    copies.clear()
                    raws.clear()
        if keys:
            yield block()

    blocks = written(ordered.mapInArrow(to_blocks, "block long, keys binary, vectors binary, low array<double>, high array<double>"), "blocks")
    # Blocks whose intervals along the first direction come within epsilon: an equi-join on the cells that they cover.
    reach = F.floor(F.col("low")[0] / width), F.floor(F.col("high")[0] / width)
    boxes = blocks.select("block", "low", "high")
    covers = boxes.select("*", F.explode(F.sequence(reach[0], reach[1])).alias("cell"))
    widened = boxes.select(F.col("block").alias("other"), F.col("low").alias("o_low"), F.col("high").alias("o_high"), F.explode(F.sequence(reach[0] - 1, reach[1] + 1)).alias("cell"))
    apart = F.zip_with(F.zip_with("low", "o_high", lambda x, y: x - y), F.zip_with("o_low", "high", lambda x, y: x - y), lambda x, y: F.greatest(x, y, F.lit(0.0)))
    away = F.aggregate(apart, F.lit(0.0), lambda s, x: s + x * x)
    pairs = covers.join(widened, "cell").where("block <= other").where(away <= width * width + 1e-9).select("block", "other").distinct()
    left = pairs.join(blocks.select("block", "keys", "vectors"), "block")
    right = blocks.select(F.col("block").alias("other"), F.col("keys").alias("o_keys"), F.col("vectors").alias("o_vectors"))

    def joined(pair: pa.Table) -> pa.Table:
        row = {name: pair[name][0].as_py() for name in ("block", "other", "keys", "vectors", "o_keys", "o_vectors")}
        same = row["block"] == row["other"]
        a = _unit(np.frombuffer(row["vectors"], dtype).reshape(-1, dim))
        b = a if same else _unit(np.frombuffer(row["o_vectors"], dtype).reshape(-1, dim))
        keyed = np.frombuffer(row["keys"], np.int64).reshape(2, -1)
        if not same:
            keyed = np.concatenate((keyed, np.frombuffer(row["o_keys"], np.int64).reshape(2, -1)), axis=1)
        keys, copies = keyed
        links, forest, tied = np.zeros(len(keys)), Forest(len(keys)), []
        place_a = a @ axes
        interval_join(a, b, place_a, place_a if same else b @ axes, same, cosine, copies, links, forest, tied)
        hit = np.flatnonzero(links)
        ends = np.array(tied, np.int64).reshape(-1, 2)
        first = np.concatenate((keys[hit], keys[ends[:, 0]]))
        second = pa.concat_arrays([pa.nulls(len(hit), pa.int64()), pa.array(keys[ends[:, 1]], pa.int64())])
        count = pa.concat_arrays([pa.array(links[hit].astype(np.int64)), pa.nulls(len(ends), pa.int64())])
        return pa.table([pa.array(first, pa.int64()), second, count], ["a", "b", "n"])

    # One pair of blocks at a time in a worker's memory.
    tasks = left.join(right, "other").select("block", "other", "keys", "vectors", "o_keys", "o_vectors")
    return tasks.groupBy("other", "block").applyInArrow(joined, "a long, b long, n long")
