"""All documents into leaves: leaders one after another, then the rest by their densest leaf.

Four engines, one result: ``packed`` runs the whole loop on arrays in one
task; ``superstep`` keeps the matrix distributed and runs one job per cycle;
``sampled`` grows leaves on a sample of documents and populates all others;
``sharded`` partitions shards of the documents side by side.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.io import cut
from .density import membership
from .growth import Leaf, Packed, Settings, grow_leaf
from .matrix import Matrix
from .ops import draw

PACKED_ENTRIES = 50_000_000
ROWS = "kind string, leaf int, doc_id long, word_id int, flag boolean, value double, cycles int, idle int, reason string, additions long"


@dataclass(frozen=True)
class Leaves:
    """``docs`` (leaf, doc_id, is_leader, assigned_by), ``words`` (leaf, word_id, col_density), ``report`` (one row per leaf, in order of growth)."""

    docs: DataFrame
    words: DataFrame
    report: DataFrame


def leader_order(length: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """Rows by falling length, then id: the fixed order that pools are cut from."""
    return np.lexsort((ids, -length))


def choose_leader(order: np.ndarray, uncovered: np.ndarray, cumulative: np.ndarray, length: np.ndarray, pool_fraction: float = 1 / 3, strategy: str = "paper", random: np.random.Generator | None = None) -> int:
    """Of the longest ``pool_fraction`` of the uncovered rows, the one with the least cumulative membership; -1 if none can lead.

    Strategies for comparison: ``longest`` alone, ``least`` membership alone,
    ``random``, and ``shortest``, which cuts the pool at the other end. Rows of
    zeros never lead.
    """
    left = order[uncovered[order]]
    able = left[length[left] > 0]
    if not len(able):
        return -1
    if strategy == "longest":
        return int(able[0])
    if strategy == "random":
        return int((random or np.random.default_rng(0)).choice(able))
    size = int(np.ceil(len(left) * pool_fraction - 1e-9))
    pool = {"paper": able[:size], "least": able, "shortest": able[::-1][:size]}[strategy]
    pool = pool if len(pool) else able[:1]
    return int(pool[np.argmin(cumulative[pool])])


def partition_arrays(m: Packed, length: np.ndarray, ids: np.ndarray, settings: Settings = Settings(), coverage: float = 0.8, pool_fraction: float = 1 / 3, strategy: str = "paper", seed: int = 0) -> tuple[list[tuple[int, Leaf]], np.ndarray]:
    """Leaves with their leaders, and each row's leaf or -1, before the rest is populated."""
    order = leader_order(length, ids)
    uncovered, cumulative = np.ones(m.d, bool), np.zeros(m.d)
    of_row = np.full(m.d, -1)
    leaves: list[tuple[int, Leaf]] = []
    random = np.random.default_rng(seed)
    covered = 0
    while not leaves or covered < coverage * m.d:
        leader = choose_leader(order, uncovered, cumulative, length, pool_fraction, strategy if leaves else "longest", random)
        if leader < 0:
            break
        leaf = grow_leaf(m, leader, settings, uncovered)
        of_row[leaf.rows] = len(leaves)
        uncovered[leaf.rows] = False
        covered += len(leaf.rows)
        sums = np.zeros(m.d)
        m.add_cols(sums, leaf.cols)
        cumulative += sums / max(1, len(leaf.cols))
        leaves.append((leader, leaf))
    return leaves, of_row


def _rows_out(leaves: list[tuple[int, Leaf]], m: Packed, ids: np.ndarray, word_ids: np.ndarray, first: int = 0) -> Iterator[pa.RecordBatch]:
    names = [c.split()[0] for c in ROWS.split(", ")]
    kinds = [pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.bool_(), pa.float64(), pa.int32(), pa.int32(), pa.string(), pa.int64()]
    for number, (leader, leaf) in enumerate(leaves, first):
        sums = np.zeros(m.n)
        m.add_rows(sums, leaf.rows)
        rows = [("doc", number, int(ids[r]), None, bool(r == leader), None, None, None, None, None) for r in leaf.rows]
        rows += [("word", number, None, int(word_ids[c]), None, float(sums[c] / len(leaf.rows)), None, None, None, None) for c in leaf.cols]
        rows.append(("report", number, int(ids[leader]), None, None, leaf.density, leaf.cycles, leaf.idle_cycles, leaf.stop_reason, leaf.additions))
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)


def _input(mat: Matrix, keep: Column | None = None) -> DataFrame:
    """Entries and documents as one table for an array engine: (doc_id, word_id, v), word_id null for a document and its length."""
    docs, entries = mat.docs, mat.entries
    if keep is not None:
        docs, entries = docs.where(keep), entries.where(keep)
    return entries.select("doc_id", "word_id", "v").union(docs.select("doc_id", F.lit(None).cast("int"), "length"))


def _unpack(table: pa.Table, full_density: float | None) -> tuple[Packed, np.ndarray, np.ndarray, np.ndarray]:
    is_doc = table["word_id"].is_null().to_numpy()
    doc, value = table["doc_id"].to_numpy(), table["v"].to_numpy()
    ids = np.sort(doc[is_doc])
    length = np.zeros(len(ids))
    length[np.searchsorted(ids, doc[is_doc])] = value[is_doc]
    words = table["word_id"].filter(pa.array(~is_doc)).to_numpy()
    word_ids, cols = np.unique(words, return_inverse=True)
    m = Packed(np.searchsorted(ids, doc[~is_doc]), cols, value[~is_doc], len(ids), len(word_ids), full_density)
    return m, length, ids, word_ids


def _assembled(rows: DataFrame, mat: Matrix) -> Leaves:
    docs = rows.where("kind = 'doc'").select("leaf", "doc_id", F.col("flag").alias("is_leader"), F.lit("grown").alias("assigned_by"))
    words = rows.where("kind = 'word'").select("leaf", "word_id", F.col("value").alias("col_density"))
    sizes = docs.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_docs")).join(words.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_words")), "leaf")
    report = rows.where("kind = 'report'").select("leaf", F.col("doc_id").alias("leader"), F.col("value").alias("density"), "cycles", F.col("idle").alias("idle_cycles"), F.col("reason").alias("stop_reason"), "additions").join(sizes, "leaf")
    order = Window.orderBy("leaf").rowsBetween(Window.unboundedPreceding, 0)  # one row per leaf
    report = report.withColumn("density_ratio", F.col("density") / F.lit(mat.density or 1.0)).withColumn("cum_coverage", F.sum("n_docs").over(order) / F.lit(float(mat.d)))
    return Leaves(docs, words, report)


def partition_documents(mat: Matrix, settings: Settings = Settings(), coverage: float = 0.8, engine: str = "auto", pool_fraction: float = 1 / 3, strategy: str = "paper", seed: int = 0, populate_rest: bool = True, sample: float = 0.1, shards: int = 8) -> Leaves:
    """Every document in one leaf: leaves until ``coverage`` of the documents is in one, then ``populate`` for the rest.

    ``auto`` grows leaves on all documents at every size: ``superstep`` beyond
    ``PACKED_ENTRIES``, or ``packed`` still where a variant of the rules is
    asked for that ``superstep`` has not. Samples are taken on request only.
    """
    if engine == "auto":
        published = strategy == "paper" and settings.overshoot == Settings().overshoot
        engine = "superstep" if published and mat.entries.count() > PACKED_ENTRIES else "packed"
    options = (settings, coverage, pool_fraction, strategy, seed)
    if engine == "superstep":
        from .superstep import superstep_leaves

        leaves = superstep_leaves(mat, settings, coverage, pool_fraction)
    elif engine in ("packed", "sampled"):
        keep = None if engine == "packed" else draw(F.col("doc_id"), seed) < sample
        leaves = _assembled(cut(_input(mat, keep).repartition(1).mapInArrow(_whole_kernel(mat.density, *options), ROWS), "leaves"), mat)
    elif engine == "sharded":
        dealt = _input(mat).withColumn("shard", F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(shards)).cast("int"))
        found = cut(dealt.groupBy("shard").applyInArrow(_shard_kernel(mat.density, shards, *options), ROWS), "leaves")
        dense = found.where("kind = 'report'").select("leaf", (F.row_number().over(Window.orderBy("leaf")) - 1).cast("int").alias("_leaf"))
        leaves = _assembled(found.join(F.broadcast(dense), "leaf").withColumn("leaf", F.col("_leaf")).drop("_leaf"), mat)
    else:
        raise ValueError(engine)
    return populate(mat, leaves) if populate_rest else leaves


def _whole_kernel(density: float, settings: Settings, coverage: float, pool_fraction: float, strategy: str, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if parts:
            m, length, ids, word_ids = _unpack(pa.Table.from_batches(parts), density)
            leaves, _ = partition_arrays(m, length, ids, settings, coverage, pool_fraction, strategy, seed)
            yield from _rows_out(leaves, m, ids, word_ids)

    return run


def _shard_kernel(density: float, shards: int, settings: Settings, coverage: float, pool_fraction: float, strategy: str, seed: int):
    def run(shard: pa.Table) -> pa.Table:
        m, length, ids, word_ids = _unpack(shard, density)
        leaves, _ = partition_arrays(m, length, ids, settings, coverage, pool_fraction, strategy, seed)
        # leaves of all shards in one numbering: first by order of growth, then by shard
        number = shard["shard"][0].as_py()
        out = pa.Table.from_batches(list(_rows_out(leaves, m, ids, word_ids)))
        at = out.column_names.index("leaf")
        return out.set_column(at, "leaf", pa.array(out["leaf"].to_numpy() * shards + number, pa.int32()))

    return run


def densest_leaf(entries: DataFrame, docs: DataFrame, leaf_words: DataFrame, mat: Matrix) -> DataFrame:
    """(doc_id, leaf, density) of the leaf with the greatest row density; ties, and documents that share no word, go to the lowest leaf."""
    part = Matrix(entries, mat.features, docs, mat.d, mat.n, mat.total)
    best = membership(part, leaf_words).groupBy("doc_id").agg(F.max(F.struct("density", (-F.col("leaf")).alias("minus"))).alias("_b"))
    lowest = leaf_words.agg(F.min("leaf").alias("lowest"))
    found = docs.select("doc_id").join(best, "doc_id", "left").crossJoin(F.broadcast(lowest))
    return found.select("doc_id", F.coalesce(-F.col("_b.minus"), F.col("lowest")).cast("int").alias("leaf"), F.coalesce("_b.density", F.lit(0.0)).alias("density"))


def populate(mat: Matrix, leaves: Leaves) -> Leaves:
    """Documents outside the leaves go to the densest one; word sets stay as they are."""
    left = mat.docs.select("doc_id").join(leaves.docs.select("doc_id"), "doc_id", "left_anti")
    entries = mat.entries.join(left, "doc_id", "left_semi")
    put = densest_leaf(entries, left, leaves.words, mat)
    added = put.select("leaf", "doc_id", F.lit(False).alias("is_leader"), F.when(F.col("density") > 0, "populated").otherwise("fallback").alias("assigned_by"))
    return Leaves(cut(leaves.docs.union(added), "leaf-docs"), leaves.words, leaves.report)


def leaf_report(leaves: Leaves) -> DataFrame:
    """Per leaf: leader, growth, and how many documents came in which way."""
    ways = leaves.docs.groupBy("leaf").pivot("assigned_by", ["grown", "populated", "fallback"]).count().na.fill(0)
    return leaves.report.join(ways, "leaf")


def leaf_shapes(leaves: Leaves) -> DataFrame:
    """Words over documents of each leaf as it was grown, and its density over the matrix's."""
    return leaves.report.select("leaf", "n_docs", "n_words", (F.col("n_words") / F.col("n_docs")).alias("shape"), "density_ratio")
