"""The document x word matrix: counts, dictionary, feature space, weights."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import drop_stopwords, tokenize
from ..sources.io import cut

LOW, HIGH = 0.002, 0.2
WEIGHTINGS = ("unit_tf_idf", "tfidf", "unit_tfidf", "tf", "binary")
#: The document-frequency floor bounds the features by the mean number of distinct words over it; beyond this the join is left to Spark.
MOST_BROADCAST_FEATURES = 2_000_000


@dataclass(frozen=True)
class Matrix:
    """``entries`` (doc_id, word_id, v > 0), ``features`` (word_id, word, df, idf), ``docs`` (doc_id, length, nnz), d rows, n columns, the sum of all entries."""

    entries: DataFrame
    features: DataFrame
    docs: DataFrame
    d: int
    n: int
    total: float

    @property
    def density(self) -> float:
        return self.total / (self.d * self.n) if self.d and self.n else 0.0

    def binarize(self) -> Matrix:
        """The 0/1 matrix that the predecessor of the growth step works on."""
        entries = self.entries.withColumn("v", F.lit(1.0))
        return replace(self, entries=entries, total=float(entries.count()))


def term_counts(tokens: DataFrame) -> DataFrame:
    """(doc_id, word, tf). All tokens of a document lie in one task, so the partial counts are the counts."""
    return tokens.groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("tf"))


def dictionary(tf: DataFrame, mode: str = "exact", floor: float = LOW, d: int | None = None) -> DataFrame:
    """(word, df). ``heavy`` counts only words that can reach the floor: a frequent-items pass over partitions, then exact counts of its candidates."""
    if mode == "exact":
        return tf.groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    if mode != "heavy":
        raise ValueError(mode)
    d = tf.select("doc_id").distinct().count() if d is None else d
    likely = frequent_words(tf, max(1, int(floor * d)))
    return tf.join(likely, "word", "left_semi").groupBy("word").agg(F.count(F.lit(1)).alias("df"))


def frequent_words(tf: DataFrame, least: int, memory: int = 1_000_000) -> DataFrame:
    """A superset of the words with ``least`` documents: each partition keeps a bounded table of counts and their possible error (lossy counting)."""

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[str, int] = {}
        lost = 0  # what any forgotten word may have had here
        for batch in batches:
            for word in batch.column(0).to_pylist():
                if word in counts:
                    counts[word] += 1
                else:
                    counts[word] = 1
                    if len(counts) > memory:
                        least_here = sorted(counts.values())[len(counts) // 2]
                        lost += least_here
                        counts = {w: c - least_here for w, c in counts.items() if c > least_here}
        if counts or lost:
            yield pa.RecordBatch.from_arrays([pa.array([*counts, None]), pa.array([*counts.values(), lost], pa.int64())], ["word", "n"])

    parts = cut(tf.select("word").mapInArrow(sketch, "word string, n long"), "sketch")
    lost = parts.where("word is null").agg(F.coalesce(F.sum("n"), F.lit(0))).head()[0]
    return parts.where("word is not null").groupBy("word").agg(F.sum("n").alias("n")).where(F.col("n") + lost >= least).select("word")


def feature_space(words: DataFrame, d: int, low: float = LOW, high: float = HIGH) -> DataFrame:
    """(word_id, word, df, idf): words of low * d to high * d documents, both ends included. The floor bounds their number, whatever d is."""
    kept = words.where((F.col("df") >= low * d) & (F.col("df") <= high * d))
    numbered = kept.withColumn("word_id", (F.row_number().over(Window.orderBy("word")) - 1).cast("int"))
    return numbered.select("word_id", "word", "df", F.log(F.lit(float(d)) / F.col("df")).alias("idf"))


def small(features: DataFrame, n: int | None) -> DataFrame:
    """Marked for broadcast if the counted number of features allows it."""
    return F.broadcast(features) if n is not None and n <= MOST_BROADCAST_FEATURES else features


def weight(weighting: str) -> Column:
    """Entry of the matrix from tf and idf."""
    tf, idf = F.col("tf").cast("double"), F.col("idf")
    return {"tfidf": tf * idf, "tf": tf, "binary": F.lit(1.0)}[weighting]


def doc_vectors(tf: DataFrame, features: DataFrame, weighting: str = "unit_tf_idf", n: int | None = None) -> DataFrame:
    """(doc_id, word_id, v). ``unit_tf_idf``: counts scaled to unit length over the kept words, then times idf; ``unit_tfidf``: scaled after."""
    if weighting not in WEIGHTINGS:
        raise ValueError(weighting)
    kept = tf.join(small(features.select("word_id", "word", "idf"), n), "word")
    per_doc = Window.partitionBy("doc_id")
    tf_, idf = F.col("tf").cast("double"), F.col("idf")
    if weighting == "unit_tf_idf":
        v = tf_ / F.sqrt(F.sum(tf_ * tf_).over(per_doc)) * idf
    elif weighting == "unit_tfidf":
        v = tf_ * idf / F.sqrt(F.sum(tf_ * idf * tf_ * idf).over(per_doc))
    else:
        v = weight(weighting)
    return kept.select("doc_id", "word_id", v.alias("v")).where("v > 0")


def doc_length(tf: DataFrame, features: DataFrame, n: int | None = None) -> DataFrame:
    """(doc_id, length, nnz): the sum of raw tf * idf. It ranks leaders and is not the length of the document's row.

    Summed as decimals, which no order of the rows changes, and rounded to nine digits: documents with the same counts tie.
    """
    exact = F.sum((F.col("tf") * F.col("idf")).cast("decimal(28,15)"))
    return tf.join(small(features.select("word", "idf"), n), "word").groupBy("doc_id").agg(F.round(exact, 9).cast("double").alias("length"), F.count(F.lit(1)).cast("int").alias("nnz"))


def build_matrix(docs: DataFrame, weighting: str = "unit_tf_idf", low: float = LOW, high: float = HIGH, listed: tuple[str, ...] | None = None, id_col: str = "doc_id", text_col: str = "text") -> Matrix:
    """Matrix of a table of texts. Documents without a kept word are rows of zeros: they count in d and have length 0."""
    ids = docs.select(F.col(id_col).alias("doc_id"))
    return matrix_of_counts(term_counts(drop_stopwords(tokenize(docs, id_col, text_col), listed)), ids, weighting, low, high)


def matrix_of_counts(tf: DataFrame, ids: DataFrame, weighting: str = "unit_tf_idf", low: float = LOW, high: float = HIGH) -> Matrix:
    """The same from ready counts (doc_id, word, tf) of any two entities; ``ids`` names all rows and must not repeat one."""
    counts = cut(tf, "tf")
    size = ids.agg(F.count(F.lit(1)).alias("d"), F.countDistinct("doc_id").alias("own")).head()
    if size["d"] != size["own"]:
        raise ValueError("document ids repeat or are null")
    d = size["d"]
    features = cut(feature_space(dictionary(counts), d, low, high), "features")
    n = features.count()
    entries = cut(doc_vectors(counts, features, weighting, n), "entries")
    lengths = doc_length(counts, features, n)
    rows = cut(ids.join(lengths, "doc_id", "left").select("doc_id", F.coalesce("length", F.lit(0.0)).alias("length"), F.coalesce("nnz", F.lit(0)).alias("nnz")), "docs")
    total = entries.agg(F.coalesce(F.sum("v"), F.lit(0.0))).head()[0]
    return Matrix(entries, features, rows, d, n, float(total))


def matrix_from_entries(entries: DataFrame, docs: DataFrame, features: DataFrame) -> Matrix:
    """A ready matrix: entries (doc_id, word_id, v), docs (doc_id, length), features (word_id, word)."""
    entries = cut(entries, "entries")
    sizes = entries.groupBy("doc_id").agg(F.count(F.lit(1)).cast("int").alias("nnz"))
    docs = cut(docs.select("doc_id", "length").join(sizes, "doc_id", "left").fillna(0, ["nnz"]), "docs")
    total = entries.agg(F.coalesce(F.sum("v"), F.lit(0.0))).head()[0]
    return Matrix(entries, features, docs, docs.count(), features.count(), float(total))


def zero_rows(mat: Matrix) -> DataFrame:
    return mat.docs.select("doc_id").join(mat.entries.select("doc_id").distinct(), "doc_id", "left_anti")


def matrix_stats(mat: Matrix) -> DataFrame:
    """d, n, z, total, density, fill; one row."""
    cells = F.lit(float(mat.d) * mat.n)
    return mat.entries.agg(F.lit(mat.d).cast("long").alias("d"), F.lit(mat.n).cast("long").alias("n"), F.count(F.lit(1)).alias("z"), F.sum("v").alias("total"), (F.sum("v") / cells).alias("density"), (F.count(F.lit(1)) / cells).alias("fill"))


def sparse_rows(docs: DataFrame, features: DataFrame, weighting: str = "unit_tf_idf", listed: tuple[str, ...] = (), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, idx, val): rows of the matrix in one pass over the texts, without an exchange.

    The features go to every task: their number is counted and bounded by the
    document-frequency floor. Words are split as ``tokenize`` splits them.
    """
    rows = features.select("word", "word_id", "idf").limit(MOST_BROADCAST_FEATURES + 1).collect()
    if len(rows) > MOST_BROADCAST_FEATURES:
        raise ValueError("more features than one task can hold: build the matrix from entries")
    known = docs.sparkSession.sparkContext.broadcast({r["word"]: (r["word_id"], r["idf"]) for r in rows if r["word"] not in set(listed)})
    from ..functions.text import words

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = known.value
        for batch in batches:
            ids, values = [], []
            for found in batch.column(1).to_pylist():
                tf = Counter(w for w in found if w in table)
                norm = sum(c * c for c in tf.values()) ** 0.5 or 1.0
                row = sorted((table[w][0], c, table[w][1]) for w, c in tf.items())
                ids.append([i for i, _, _ in row])
                if weighting == "unit_tf_idf":
                    values.append([c / norm * idf for _, c, idf in row])
                elif weighting in ("tfidf", "unit_tfidf"):
                    scale = sum((c * idf) ** 2 for _, c, idf in row) ** 0.5 or 1.0
                    values.append([c * idf / (scale if weighting == "unit_tfidf" else 1.0) for _, c, idf in row])
                else:
                    values.append([float(c) if weighting == "tf" else 1.0 for _, c, _ in row])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array(values, pa.list_(pa.float64()))], ["doc_id", "idx", "val"])

    return docs.select(F.col(id_col).alias("doc_id"), words(F.col(text_col)).alias("w")).mapInArrow(count, "doc_id long, idx array<int>, val array<double>")
