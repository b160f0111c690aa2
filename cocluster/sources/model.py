"""A fitted model: features, leaves, their words and sums, merge log; saved as Parquet and one JSON row."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import stopwords
from ..operators.growth import Settings
from ..operators.matrix import Matrix, build_matrix, sparse_rows
from ..operators.merge import merge_log, word_sums
from ..operators.partition import partition_documents

MOST_LEAF_WORDS = 20_000_000
TABLES = ("features", "leaf_words", "leaf_docs", "sums", "log")


@dataclass(frozen=True)
class Model:
    features: DataFrame
    leaf_words: DataFrame
    leaf_docs: DataFrame
    sums: DataFrame
    log: DataFrame
    d: int
    n: int
    total: float
    weighting: str = "unit_tf_idf"
    listed: tuple[str, ...] = ()


def fit(docs: DataFrame, settings: Settings = Settings(), coverage: float = 0.8, weighting: str = "unit_tf_idf", engine: str = "auto", listed: tuple[str, ...] | None = None) -> Model:
    mat = build_matrix(docs, weighting, listed=listed)
    leaves = partition_documents(mat, settings, coverage, engine)
    return of(mat, leaves, weighting, stopwords() if listed is None else listed)


def of(mat: Matrix, leaves, weighting: str = "unit_tf_idf", listed: tuple[str, ...] = ()) -> Model:
    return Model(mat.features, leaves.words, leaves.docs, word_sums(mat, leaves.docs), merge_log(mat, leaves), mat.d, mat.n, mat.total, weighting, tuple(listed))


def save(model: Model, path: str) -> None:
    spark = model.features.sparkSession
    for name in TABLES:
        getattr(model, name).write.mode("overwrite").parquet(f"{path}/{name}")
    params = {"d": model.d, "n": model.n, "total": model.total, "weighting": model.weighting, "listed": list(model.listed)}
    spark.createDataFrame([(json.dumps(params),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/params")


def load(spark: SparkSession, path: str) -> Model:
    params = json.loads(spark.read.text(f"{path}/params").head()[0])
    tables = {name: spark.read.parquet(f"{path}/{name}") for name in TABLES}
    return Model(**tables, **{**params, "listed": tuple(params["listed"])})


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, leaf, density, assigned_by): arriving documents to the densest leaf. Rows keep their place: no exchange, append only.

    Features and leaf words go to every task. Both are counted first: more of
    them than ``MOST_LEAF_WORDS`` are refused.
    """
    from collections.abc import Iterator

    import numpy as np
    import pyarrow as pa

    words = model.leaf_words.select("leaf", "word_id").limit(MOST_LEAF_WORDS + 1).toArrow()
    if words.num_rows > MOST_LEAF_WORDS:
        raise ValueError("more words of leaves than one task can hold")
    leaf_ids, at = np.unique(words["leaf"].to_numpy(), return_inverse=True)
    order = np.argsort(words["word_id"].to_numpy(), kind="stable")
    of_word, leaf_of = words["word_id"].to_numpy()[order], at[order]
    width = np.bincount(at, minlength=max(1, len(leaf_ids))).astype(np.float64)
    table = docs.sparkSession.sparkContext.broadcast((of_word, leaf_of))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words_, leaves_ = table.value
        most = max(1, 4_000_000 // len(width))  # rows whose sums over all leaves are held at once
        for whole in batches:
            for first in range(0, whole.num_rows, most):
                batch = whole.slice(first, most)
                sizes = batch.column(1).value_lengths().fill_null(0).to_numpy()
                idx, val = (batch.column(c).flatten().to_numpy(zero_copy_only=False) for c in (1, 2))
                row = np.repeat(np.arange(batch.num_rows), sizes)
                # each entry meets the leaves that have its word: a product of two sparse matrices
                low, high = np.searchsorted(words_, idx, "left"), np.searchsorted(words_, idx, "right")
                times = high - low
                place = np.repeat(low - np.cumsum(times) + times, times) + np.arange(int(times.sum()))
                cell = np.repeat(row, times) * len(width) + leaves_[place]
                sums = np.bincount(cell, np.repeat(val, times), batch.num_rows * len(width)).reshape(batch.num_rows, -1) / np.maximum(width, 1)
                best = sums.argmax(axis=1) if batch.num_rows else np.zeros(0, np.int64)
                dens = sums[np.arange(batch.num_rows), best]
                leaf = pa.array(leaf_ids[best], pa.int32()) if len(leaf_ids) else pa.nulls(batch.num_rows, pa.int32())
                yield pa.RecordBatch.from_arrays([batch.column(0), leaf, pa.array(dens), pa.array(np.where(dens > 0, "populated", "fallback"), pa.string())], ["doc_id", "leaf", "density", "assigned_by"])

    rows = sparse_rows(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), model.features, model.weighting, model.listed)
    return rows.mapInArrow(place, "doc_id long, leaf int, density double, assigned_by string")
