"""From raw documents to packed training sequences, in five stages.

Each stage takes (spark, docs, sf_dir) with ``docs`` as the stage before left
them and returns a DataFrame that is written and read again for the next. All
but the last return the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cocluster.llm.bbit_minhash import near_duplicate_groups
from cocluster.llm.common import table, written
from cocluster.llm.line_align import dedup_lines
from cocluster.llm.packing import pack, tokenized_pieces
from cocluster.llm.queries import vocabulary
from cocluster.llm.raking import mix
from cocluster.llm.rule_ensemble import fit_quality, score_quality

KEPT_TOKEN_SHARE = 0.8
#: Targets of the mixture: the shares that there are, to this power.
MIXTURE_POWERS = {"source": 0.8, "lang": 0.9, "topic": 0.9}


def _own() -> str:
    """A beginning of column names that no table has."""
    return "_" + uuid.uuid4().hex[:12] + "_"


def _without(docs: DataFrame, rejected: DataFrame) -> DataFrame:
    """``docs`` but for the ids that were rejected; rows without an id stay."""
    return docs.join(rejected.select("doc_id").distinct().hint("merge"), "doc_id", "left_anti").select(*docs.columns)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rule ensemble does not reject, with all their columns.

    Null and empty texts are judged by their statistics, which are 0; rows
    without an id and repeated rows are judged one by one. Without labels for
    any of the documents the score is a half and nothing is rejected.
    """
    own = _own()
    model = fit_quality(docs, table(spark, sf_dir, "labels"))
    return score_quality(docs, model, prefix=own).where(F.col(own + "predicted") == 1).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages that an earlier document has; a document of which nothing is left goes.

    Texts that lose nothing come back as they are, null and empty ones
    included, as do rows without an id. ``n_chars`` follows a text that was cut;
    no other column changes.
    """
    own = _own()
    cut = dedup_lines(docs, prefix=own)
    changed = F.col(own + "n_words_removed") > 0
    left = cut.where(~changed | F.col("text").rlike(r"\S"))
    if "n_chars" in docs.columns:
        left = left.withColumn("n_chars", F.when(changed, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return left.select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one with the smallest id.

    Texts without words link with nothing and stay, as do rows without an id;
    rows that repeat a kept id stay together.
    """
    return _without(docs, near_duplicate_groups(docs).where("not kept and doc_id is not null"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A sample whose source, language and topic shares are the target weights in expectation, as far as there are tokens.

    Rows without an id stay; rows that repeat an id stay or go together.
    """
    return _without(docs, mix(docs, MIXTURE_POWERS, KEPT_TOKEN_SHARE).where("not kept"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token pieces of all documents and their places in sequences; a null text is one piece, its end. An empty table gives no pieces."""
    return pack(tokenized_pieces(docs, **vocabulary()))


STAGES = [("quality", quality), ("lines", lines), ("near_duplicates", near_duplicates), ("mixture", mixture), ("packed", packed)]

#: The ensemble, the signatures and the tokenizer can't be said in SQL: the stages are tested one by one.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written to the shared folder in between."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
