"""The distributed engine: one job per cycle of growth, no state outside the driver's small lists.

A row's place in the leaf follows from the history of the growth alone: which
cycle added which word, and each cycle's row threshold. Every task replays
that history on its rows, so nothing is kept between jobs and a lost task is
simply run again. The driver holds the words of one leaf and the column sums,
both bounded by the feature space.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import cut
from .growth import Settings
from .matrix import Matrix
from .partition import ROWS, Leaves, _assembled


def blocks(mat: Matrix) -> DataFrame:
    """(doc_id, length, cum, idx, val), one row per document."""
    rows = mat.entries.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("word_id", "v"))).alias("e"))
    full = mat.docs.select("doc_id", "length").join(rows, "doc_id", "left")
    return full.select("doc_id", "length", F.lit(0.0).alias("cum"), F.coalesce(F.col("e.word_id"), F.array().cast("array<int>")).alias("idx"), F.coalesce(F.col("e.v"), F.array().cast("array<double>")).alias("val"))


def _replay(ids: np.ndarray, ptr: np.ndarray, idx: np.ndarray, val: np.ndarray, leader: int, added: np.ndarray, thresholds: list[float], widths: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Each row's cycle of entry (-1: not in), and its sum over all columns. ``added`` gives each word's cycle or a large number."""
    joined = np.where(ids == leader, 0, -1)
    row_of = np.repeat(np.arange(len(ids)), np.diff(ptr))
    cycle = added[idx]
    sums = np.zeros(len(ids))
    for k, (t, width) in enumerate(zip(thresholds, widths), 1):
        now = cycle == k
        if now.any():
            sums += np.bincount(row_of[now], val[now], len(ids))
        if width:
            joined[(joined < 0) & (sums > 0) & (sums / width >= t)] = k
    return joined, sums


def arrays(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    idx = batch.column("idx")
    ptr = idx.offsets.to_numpy() - idx.offsets[0].as_py()
    return batch.column("doc_id").to_numpy(), ptr, idx.flatten().to_numpy(), batch.column("val").flatten().to_numpy()


def _cycle(table: DataFrame, n: int, leader: int, added: np.ndarray, thresholds: list[float], widths: list[int]) -> tuple[np.ndarray, int, float]:
    """Column sums of the rows that entered in the last cycle, their number, and the greatest sum of a row still outside."""
    last = len(thresholds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, count, best = np.zeros(n), 0, 0.0
        for batch in batches:
            ids, ptr, idx, val = arrays(batch)
            joined, over = _replay(ids, ptr, idx, val, leader, added, thresholds, widths)
            new = joined == last
            count += int(new.sum())
            outside = joined < 0
            best = max(best, float(over[outside].max(initial=0.0)))
            hit = np.repeat(new, np.diff(ptr))
            sums += np.bincount(idx[hit], val[hit], n)
        at = np.flatnonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array([*at.tolist(), -1, -2], pa.int32()), pa.array([*sums[at].tolist(), float(count), best])], ["word_id", "s"])

    parts = table.select("doc_id", "idx", "val").mapInArrow(run, "word_id int, s double")
    rows = parts.groupBy("word_id").agg(F.sum("s").alias("s"), F.max("s").alias("m")).collect()  # one row per feature at most
    sums, count, best = np.zeros(n), 0, 0.0
    for r in rows:
        if r["word_id"] == -1:
            count = int(r["s"])
        elif r["word_id"] == -2:
            best = r["m"]
        else:
            sums[r["word_id"]] = r["s"]
    return sums, count, best


def kth_longest(table: DataFrame, k: int) -> tuple[float, int]:
    """(length, doc_id) of the k-th row by falling length and rising id, by counting in ever narrower intervals."""
    low, high = (float(x or 0.0) for x in table.agg(F.min("length"), F.max("length")).head())
    above = 0  # rows longer than `high`
    for _ in range(12):
        if high <= low:
            break
        width = (high - low) / 512
        bin_ = F.least(F.floor((F.lit(high) - F.col("length")) / width), F.lit(511)).cast("int")
        counts = dict(table.where((F.col("length") >= low) & (F.col("length") <= high)).groupBy(bin_.alias("b")).agg(F.count(F.lit(1))).collect())
        seen = above
        for b in range(512):
            if seen + counts.get(b, 0) >= k:
                break
            seen += counts.get(b, 0)
        bounds = table.where((F.col("length") >= low) & (F.col("length") <= high) & (bin_ == b)).agg(F.min("length"), F.max("length")).head()
        above, low, high = seen, bounds[0], bounds[1]
    at = table.where((F.col("length") >= low) & (F.col("length") <= high)).select("length", "doc_id").orderBy(F.desc("length"), "doc_id").limit(k - above).agg(F.max(F.struct((-F.col("length")).alias("l"), "doc_id")).alias("m")).head()["m"]
    return -at["l"], at["doc_id"]


def superstep_leaves(mat: Matrix, settings: Settings = Settings(), coverage: float = 0.8, pool_fraction: float = 1 / 3) -> Leaves:
    """Leaves by the same rules as the array engine, one job per cycle that is not idle."""
    spark = mat.entries.sparkSession
    table = cut(blocks(mat), "blocks")
    target, n = settings.alpha * mat.density, mat.n
    found: list[DataFrame] = []
    covered = number = 0
    while not number or covered < coverage * mat.d:
        left = mat.d - covered
        if not number:
            pick = table.where("length > 0").agg(F.max(F.struct("length", (-F.col("doc_id")).alias("minus"))).alias("m")).head()["m"]
            leader = None if pick is None else -pick["minus"]
        else:
            length, last_id = kth_longest(table, int(np.ceil(left * pool_fraction - 1e-9)))
            pool = table.where(F.col("length") > 0).where((F.col("length") > length) | ((F.col("length") == length) & (F.col("doc_id") <= last_id)))
            pick = pool.agg(F.min(F.struct("cum", (-F.col("length")).alias("l"), "doc_id")).alias("m")).head()["m"]
            leader = None if pick is None else pick["doc_id"]
        if leader is None:
            break
        own = table.where(F.col("doc_id") == leader).select("idx", "val").head()
        sums = np.zeros(n)
        sums[own["idx"]] = own["val"]
        added = np.full(n, np.iinfo(np.int32).max, np.int64)
        thresholds: list[float] = []
        widths: list[int] = []
        t_row, t_col, n_rows, n_cols, cycles, idle, reason, density = target, target, 1, 0, 0, 0, "", 0.0
        in_col = np.zeros(n, bool)
        while not reason:
            cycles += 1
            cols = np.flatnonzero(~in_col & (sums > 0) & (sums / n_rows >= t_col))
            seeded = cycles == 1 and not len(cols)
            if seeded:
                cols = np.array([own["idx"][int(np.argmax(own["val"]))]])
            in_col[cols] = True
            n_cols += len(cols)
            added[cols] = len(thresholds) + 1
            thresholds.append(t_row)
            widths.append(n_cols)
            more, new, best = _cycle(table, n, leader, added, thresholds, widths)
            sums += more
            n_rows += new
            density = float(sums[in_col].sum()) / (n_rows * n_cols)
            if density < target:
                reason = "seeded" if seeded else "density"
            elif new or len(cols):
                if settings.max_cycles and cycles >= settings.max_cycles:
                    reason = "max_cycles"
            else:
                idle += 1
                col_decay = settings.decay if settings.decay_cols else 1.0
                best_col = float(sums[~in_col].max(initial=0.0)) if settings.decay_cols else 0.0
                if best <= 0 and best_col <= 0:
                    reason = "exhausted"
                    break
                t_row, t_col = t_row * settings.decay, t_col * col_decay
                while best / n_cols < t_row and best_col / n_rows < t_col and not (settings.max_cycles and cycles >= settings.max_cycles):
                    cycles, idle = cycles + 1, idle + 1
                    t_row, t_col = t_row * settings.decay, t_col * col_decay
                if settings.max_cycles and cycles >= settings.max_cycles:
                    reason = "max_cycles"
        members, table = _close(table, leader, added, thresholds, widths, n_cols)
        members = members.select(F.lit("doc").alias("kind"), F.lit(number).alias("leaf"), "doc_id", F.lit(None).cast("int").alias("word_id"), (F.col("doc_id") == leader).alias("flag"), F.lit(None).cast("double").alias("value"), F.lit(None).cast("int").alias("cycles"), F.lit(None).cast("int").alias("idle"), F.lit(None).cast("string").alias("reason"), F.lit(None).cast("long").alias("additions"))
        words = [("word", number, None, int(c), None, float(sums[c] / n_rows), None, None, None, None) for c in np.flatnonzero(in_col)]
        words.append(("report", number, leader, None, None, density, cycles, idle, reason, 0))
        found.append(cut(members.union(spark.createDataFrame(words, ROWS)), "leaf"))
        covered += n_rows
        number += 1
    every = found[0]
    for part in found[1:]:
        every = every.union(part)
    return _assembled(_counted(cut(every, "leaves"), mat), mat)


def _counted(rows: DataFrame, mat: Matrix) -> DataFrame:
    """``rows`` with the entries that growth added up in each report: those of the leaf's rows and of its columns."""
    docs = rows.where("kind = 'doc'").join(mat.docs.select("doc_id", F.col("nnz").cast("long").alias("n")), "doc_id").select("leaf", "n")
    own = rows.where("kind = 'word'").select("leaf", "word_id")
    words = own.join(mat.entries.groupBy("word_id").agg(F.count(F.lit(1)).alias("n")), "word_id").select("leaf", "n")
    sums = docs.union(words).groupBy("leaf").agg(F.sum("n").alias("_n"))
    return rows.join(sums, "leaf").withColumn("additions", F.when(F.col("kind") == "report", F.col("_n"))).select(*rows.columns)


def _close(table: DataFrame, leader: int, added: np.ndarray, thresholds: list[float], widths: list[int], n_cols: int) -> tuple[DataFrame, DataFrame]:
    """Documents of the finished leaf, and the rows left with their cumulative membership grown by it."""

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, ptr, idx, val = arrays(batch)
            joined, sums = _replay(ids, ptr, idx, val, leader, added, thresholds, widths)
            out = pa.Table.from_batches([batch]).to_batches()[0]
            cum = pa.array(batch.column("cum").to_numpy() + sums / n_cols)
            yield pa.RecordBatch.from_arrays([out.column("doc_id"), out.column("length"), cum, out.column("idx"), out.column("val"), pa.array(joined >= 0)], ["doc_id", "length", "cum", "idx", "val", "inside"])

    schema = "doc_id long, length double, cum double, idx array<int>, val array<double>, inside boolean"
    marked = cut(table.mapInArrow(mark, schema), "blocks")
    return marked.where("inside").select("doc_id"), marked.where("not inside").drop("inside")
