"""Tables in and out."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def load(spark: SparkSession, sf_dir: str, name: str, schema: StructType | str | None = None) -> DataFrame:
    """A Parquet table; with a schema, its columns must be there by name and type."""
    found = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    if schema is not None:
        wanted = spark.createDataFrame([], schema).schema
        have = {f.name: f.dataType for f in found.schema}
        wrong = [f.name for f in wanted if have.get(f.name) != f.dataType]
        if wrong:
            raise ValueError(f"{name}: missing or of another type: {', '.join(wrong)}")
        found = found.select(*wanted.names)
    return found


def read(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options: str) -> DataFrame:
    """csv, json, text, orc or parquet."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def from_rows(spark: SparkSession, rows: list, schema: StructType | str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def stream(spark: SparkSession, sf_dir: str, name: str, files_per_trigger: int = 1) -> DataFrame:
    """The same table as a stream of files."""
    schema = load(spark, sf_dir, name).schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").option("maxFilesPerTrigger", files_per_trigger).parquet(sf_dir.rstrip("/"))


def save(df: DataFrame, path: str, by: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    """Parquet, by partition values; overwriting replaces only the partitions that ``df`` has."""
    writer = df.write.mode(mode)
    if by:
        writer = writer.option("partitionOverwriteMode", "dynamic").partitionBy(*by)
    writer.parquet(path)


def save_bucketed(df: DataFrame, name: str, by: str, buckets: int) -> None:
    """A table whose joins and aggregates on ``by`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)


def scratch_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local session without one gets its own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "/tmp/checkpoints"
    return found.rstrip("/")


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """``df`` written to the shared folder and read back; the lineage before it ends there."""
    path = f"{scratch_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
