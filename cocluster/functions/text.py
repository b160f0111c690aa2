"""From documents to words."""

from __future__ import annotations

import functools
import glob
import os
import zipfile

import pyspark
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LETTERS = r"[^\p{L}]+"
LANGUAGES = ("english", "french", "german", "spanish")


@functools.lru_cache
def stopwords(languages: tuple[str, ...] = LANGUAGES) -> tuple[str, ...]:
    """Spark's own lists, as far as they are words of letters alone; read from its jar, so that no session is needed."""
    found: set[str] = set()
    home = os.environ.get("SPARK_HOME", "")
    jars = [j for top in (os.path.join(os.path.dirname(pyspark.__file__), "jars"), os.path.join(home, "jars")) for j in glob.glob(f"{top}/spark-mllib_*.jar")]
    with zipfile.ZipFile(jars[0]) as jar:
        for language in languages:
            lines = jar.read(f"org/apache/spark/ml/feature/stopwords/{language}.txt").decode("utf-8").split("\n")
            found.update(w.strip().lower() for w in lines if w.strip().isalpha())
    return tuple(sorted(found))


def words(text: Column, pattern: str = LETTERS) -> Column:
    """Lower-cased runs of letters; null text has none."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), pattern), lambda w: w != "")


def tokenize(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", pattern: str = LETTERS) -> DataFrame:
    """(doc_id, word), one row per occurrence."""
    return docs.select(F.col(id_col).alias("doc_id"), F.explode(words(F.col(text_col), pattern)).alias("word"))


def drop_stopwords(tokens: DataFrame, listed: tuple[str, ...] | None = None) -> DataFrame:
    """Tokens that are not in the list; the list is a fixed parameter and stays in the filter."""
    listed = stopwords() if listed is None else listed
    return tokens.where(~F.col("word").isin(*listed)) if listed else tokens


def strip_html(html: Column) -> Column:
    """Readable text of a page: scripts, styles, comments, navigation and tags go, common entities are resolved."""
    text = F.coalesce(html, F.lit(""))
    for tag in ("script", "style", "nav", "header", "footer", "aside"):
        text = F.regexp_replace(text, rf"(?is)<{tag}\b.*?</{tag}\s*>", " ")
    text = F.regexp_replace(text, r"(?s)<!--.*?-->", " ")
    text = F.regexp_replace(text, r"(?s)<[^>]*>", " ")
    for entity, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        text = F.replace(text, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(text, r"[ \t\r\n]+", " "))


def join_turns(turns: DataFrame, id_col: str = "conv_id", order_col: str = "turn", text_col: str = "text") -> DataFrame:
    """One document per conversation, its turns in order: (doc_id, text)."""
    ordered = F.array_sort(F.collect_list(F.struct(F.col(order_col).alias("at"), F.coalesce(text_col, F.lit("")).alias("said"))))
    return turns.groupBy(F.col(id_col).alias("doc_id")).agg(F.array_join(F.transform(ordered, lambda t: t["said"]), "\n").alias("text"))
