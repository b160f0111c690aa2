"""What the operators of this subpackage share: tables, written cuts of the lineage, small scalars."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LOWER = "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(col: Column) -> Column:
    """A-Z lower-cased and nothing else, whatever the locale says."""
    return F.translate(col, LOWER.upper(), LOWER)


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see. Only a local session gets one of our own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        sc = spark.sparkContext
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "/tmp/checkpoints"
    return found.rstrip("/")


def written(df: DataFrame, what: str) -> DataFrame:
    """``df`` written to the shared folder and read back: later steps start from files that outlive any executor."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded_batches(spark: SparkSession, most: int = 8_000_000) -> None:
    """Limits what one Arrow batch holds, for operators whose rows are large. A lower limit that is already set stays.

    A setting of the session that may change while it runs; it changes no result.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(name).lower().rstrip("b")
    if not now.isdigit() or not 0 < int(now) <= most:
        spark.conf.set(name, str(most))


def text_bytes(docs: DataFrame, text: str = "text") -> int:
    """Bytes of text in the table, from one aggregate."""
    return docs.agg(F.sum(F.octet_length(text))).head()[0] or 0


def to_members(rows: DataFrame, classes: DataFrame, key: list[str], copies: str = "copies", hot_classes: int = 1000) -> DataFrame:
    """``rows`` with the columns of their class, but for the number of its ``copies``.

    A class with at least 1 in ``hot_classes`` of all rows is hot. There are
    ``hot_classes`` of these at most, so they are broadcast, and rows of a hot
    class never gather in one task; the others meet by a merge join.
    """
    total = classes.agg(F.sum(copies)).head()[0] or 0
    hot = F.col(copies) * hot_classes >= F.lit(total)
    few = F.broadcast(classes.where(hot).drop(copies))
    of_hot = rows.join(few, key)
    others = rows.join(few.select(*key), key, "left_anti").join(classes.where(~hot).drop(copies).hint("merge"), key)
    return of_hot.union(others.select(*of_hot.columns))
