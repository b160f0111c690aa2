"""Densities: the average of all entries of a submatrix, zeros included."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .matrix import Matrix


def matrix_density(mat: Matrix) -> DataFrame:
    """One row: density."""
    return mat.entries.agg((F.coalesce(F.sum("v"), F.lit(0.0)) / F.lit(float(mat.d) * mat.n)).alias("density"))


def restrict(entries: DataFrame, rows: DataFrame | None = None, cols: DataFrame | None = None) -> DataFrame:
    """Entries of a submatrix, given as (doc_id) and (word_id)."""
    if rows is not None:
        entries = entries.join(rows.select("doc_id").distinct(), "doc_id", "left_semi")
    if cols is not None:
        entries = entries.join(cols.select("word_id").distinct(), "word_id", "left_semi")
    return entries


def submatrix_density(mat: Matrix, rows: DataFrame, cols: DataFrame) -> DataFrame:
    """One row: density of the submatrix; 0 if it has no rows or columns."""
    cells = rows.agg(F.countDistinct("doc_id").alias("r")).crossJoin(cols.agg(F.countDistinct("word_id").alias("c")))
    total = restrict(mat.entries, rows, cols).agg(F.coalesce(F.sum("v"), F.lit(0.0)).alias("s"))
    return total.crossJoin(cells).select(F.coalesce(F.try_divide("s", F.col("r") * F.col("c")), F.lit(0.0)).alias("density"))


def row_density(mat: Matrix, cols: DataFrame) -> DataFrame:
    """(doc_id, density) over the columns, for every document."""
    width = cols.agg(F.countDistinct("word_id").alias("width"))
    sums = restrict(mat.entries, cols=cols).groupBy("doc_id").agg(F.sum("v").alias("s"))
    return mat.docs.select("doc_id").join(sums, "doc_id", "left").crossJoin(F.broadcast(width)).select("doc_id", F.coalesce(F.try_divide("s", "width"), F.lit(0.0)).alias("density"))


def column_density(mat: Matrix, rows: DataFrame) -> DataFrame:
    """(word_id, density) over the rows, for every word."""
    height = rows.agg(F.countDistinct("doc_id").alias("height"))
    sums = restrict(mat.entries, rows=rows).groupBy("word_id").agg(F.sum("v").alias("s"))
    return mat.features.select("word_id").join(sums, "word_id", "left").crossJoin(F.broadcast(height)).select("word_id", F.coalesce(F.try_divide("s", "height"), F.lit(0.0)).alias("density"))


def membership(mat: Matrix, leaf_words: DataFrame) -> DataFrame:
    """(doc_id, leaf, density) for all documents and leaves with a word in common."""
    widths = leaf_words.groupBy("leaf").agg(F.count(F.lit(1)).alias("width"))
    hits = mat.entries.join(leaf_words.select("leaf", "word_id"), "word_id").groupBy("doc_id", "leaf").agg(F.sum("v").alias("s"))
    return hits.join(F.broadcast(widths), "leaf").select("doc_id", "leaf", (F.col("s") / F.col("width")).alias("density"))
