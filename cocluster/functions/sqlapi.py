"""The library for SQL users: views of a model, functions, aggregates, table functions."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@pandas_udf(T.DoubleType())
def cosine_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Cosine of two arrays; null for nulls and zero vectors."""

    def one(x, y):
        if x is None or y is None:
            return None
        x, y = np.asarray(x, float), np.asarray(y, float)
        norm = math.sqrt(float(x @ x) * float(y @ y))
        return float(x @ y) / norm if norm else None

    return pd.Series([one(x, y) for x, y in zip(a, b)])


@pandas_udf(T.DoubleType())
def row_density_udf(idx: pd.Series, val: pd.Series, words: pd.Series) -> pd.Series:
    """Density of a sparse row (idx, val) over a set of word ids."""

    def one(i, v, w):
        if i is None or w is None or not len(w):
            return 0.0
        return float(np.asarray(v, float)[np.isin(np.asarray(i), np.asarray(w))].sum()) / len(w)

    return pd.Series([one(i, v, w) for i, v, w in zip(idx, val, words)])


@pandas_udf(T.DoubleType())
def purity_agg(n: pd.Series) -> float:
    """Share of the largest class, of class counts of one cluster."""
    return float(n.max() / n.sum()) if n.sum() else 0.0


@pandas_udf(T.DoubleType())
def entropy_agg(n: pd.Series) -> float:
    """Entropy (natural logarithm) of class counts of one cluster."""
    p = n[n > 0] / n.sum()
    return float(-(p * np.log(p)).sum())


@udtf(returnType=T.StructType().add("position", "integer").add("word", "string"))
class Tokens:
    """Lower-cased runs of letters of a text, with their positions."""

    def eval(self, text: str) -> Iterator[tuple[int, str]]:
        word, at = [], 0
        for c in [*(text or "").lower(), " "]:
            if c.isalpha():
                word.append(c)
            elif word:
                yield at, "".join(word)
                at, word = at + 1, []


@udtf(returnType=T.StructType().add("node", "integer").add("parent", "integer").add("label", "string").add("n_docs", "long"))
class TreeRows:
    """Nodes of a tree that ``to_json`` wrote."""

    def eval(self, tree: str) -> Iterator[tuple[int, int | None, str | None, int | None]]:
        import json

        stack = [(n, None) for n in json.loads(tree)]
        while stack:
            node, parent = stack.pop()
            yield node["node"], parent, node["label"], node["n_docs"]
            stack += [(c, node["node"]) for c in node["children"]]


def register(spark: SparkSession, model=None, tree=None) -> None:
    """Functions by name, and temporary views of a model's tables and of a labelled tree."""
    for name, f in (("cosine_of", cosine_udf), ("row_density", row_density_udf), ("purity_agg", purity_agg), ("entropy_agg", entropy_agg)):
        spark.udf.register(name, f)
    spark.udtf.register("tokens", Tokens)
    spark.udtf.register("tree_rows", TreeRows)
    if model is not None:
        for name in ("features", "leaf_words", "leaf_docs", "sums", "log"):
            getattr(model, name).createOrReplaceTempView(name)
    if tree is not None:
        tree.withColumn("n_leaves", F.size("leaf_ids")).createOrReplaceTempView("tree")
