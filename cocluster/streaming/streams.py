"""Streams: arriving documents to leaves, windows, late rows, duplicates, running sums, joins, drift."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.io import scratch_dir, stream
from ..sources.model import Model, score


def events_stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """Events with an instant for ``ts``; the files hold wall-clock time, which is read in the session's zone."""
    return stream(spark, sf_dir, name).withColumn("ts", F.col("ts").cast("timestamp"))


def assign_stream(docs: DataFrame, model: Model) -> DataFrame:
    """Arriving documents to the densest leaf of a frozen model; append only, no state."""
    return score(docs, model)


def window_counts(events: DataFrame, key: str, width: str, slide: str | None = None, gap: str | None = None, late: str = "1 day", time: str = "ts") -> DataFrame:
    """Counts per window and key: tumbling, sliding (``slide``) or session (``gap``). Rows later than ``late`` behind are dropped."""
    window = F.session_window(time, gap) if gap else F.window(time, width, slide or width)
    return events.withWatermark(time, late).groupBy(window.alias("window"), key).agg(F.count(F.lit(1)).alias("n"))


def dedup_stream(events: DataFrame, key: str, late: str = "1 day", time: str = "ts") -> DataFrame:
    """First row of each key within the watermark."""
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark([key])


def running_sums(rows: DataFrame, keys: tuple[str, str] = ("leaf", "word_id"), value: str = "v") -> DataFrame:
    """Sums per leaf and word that go on from batch to batch, in Spark's state store: they keep the merge's table fresh."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total, n = state.get if state.exists else (0.0, 0)
        for batch in batches:
            total, n = total + float(batch[value].sum()), n + len(batch)
        state.update((total, n))
        yield pd.DataFrame({keys[0]: [key[0]], keys[1]: [key[1]], "s": [total], "n": [n]})

    kinds = dict(rows.dtypes)
    schema = f"{keys[0]} {kinds[keys[0]]}, {keys[1]} {kinds[keys[1]]}, s double, n long"
    return rows.groupBy(*keys).applyInPandasWithState(step, schema, "s double, n long", "update", GroupStateTimeout.NoTimeout)


def stream_interval_join(left: DataFrame, right: DataFrame, key: str, seconds: int, late: str = "1 hour") -> DataFrame:
    """Rows of two streams with one key, the right one at most ``seconds`` after the left; columns l_ and r_."""
    a = left.select(*(F.col(c).alias(f"l_{c}") for c in left.columns)).withWatermark("l_ts", late)
    b = right.select(*(F.col(c).alias(f"r_{c}") for c in right.columns)).withWatermark("r_ts", late)
    return a.join(b, F.expr(f"l_{key} = r_{key} AND r_ts >= l_ts AND r_ts <= l_ts + interval {int(seconds)} seconds"))


def drift(assigned: DataFrame, width: str, low_density: float, late: str = "1 day", time: str = "ts") -> DataFrame:
    """Per window: documents, and the share that fell back or lies thin in its leaf. A rising share asks for a refit."""
    thin = (F.col("assigned_by") == "fallback") | (F.col("density") < low_density)
    return assigned.withWatermark(time, late).groupBy(F.window(time, width).alias("window")).agg(F.count(F.lit(1)).alias("n"), F.avg(thin.cast("double")).alias("share"))


def run_to_table(df: DataFrame, mode: str = "append") -> DataFrame:
    """All that the stream holds now, through a memory sink (tests and small results)."""
    name = f"sink_{uuid.uuid4().hex}"
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{scratch_dir(df.sparkSession)}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def run_to_files(df: DataFrame) -> DataFrame:
    """All that an append-only stream holds now, through files in the shared scratch folder: for results that grow with the input."""
    path = f"{scratch_dir(df.sparkSession)}/stream-{uuid.uuid4().hex}"
    run_to_parquet(df, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run_to_last(df: DataFrame) -> DataFrame:
    """The whole result after the last batch of a stream in complete mode, through files: for aggregates that grow with the input.

    Batches take turns on two folders, so that a batch never overwrites the one before.
    """
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/stream-{uuid.uuid4().hex}"
    done: list[int] = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number % 2}")
        done.append(number)

    q = df.writeStream.foreachBatch(put).outputMode("complete").option("checkpointLocation", f"{path}/_stream").trigger(availableNow=True).start()
    q.awaitTermination()
    if not done:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(f"{path}/{done[-1] % 2}")


def late_rows(events: DataFrame, key: str, width: str, late: str = "1 day", time: str = "ts") -> DataFrame:
    """One row: how many rows of the stream came in time for their windows (kept), and how many too late (dropped)."""
    spark, name = events.sparkSession, f"sink_{uuid.uuid4().hex}"
    counts = window_counts(events, key, width, late=late, time=time)
    q = counts.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", f"{scratch_dir(spark)}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    came = sum(p["numInputRows"] for p in q.recentProgress)
    # a window's last count is its greatest
    kept = spark.table(name).groupBy("window", key).agg(F.max("n").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("kept"))
    return kept.select("kept", (F.lit(came).cast("long") - F.col("kept")).alias("dropped"))


def run_to_parquet(df: DataFrame, path: str) -> None:
    q = df.writeStream.format("parquet").option("path", path).option("checkpointLocation", f"{path}/_stream").trigger(availableNow=True).start()
    q.awaitTermination()


def upsert(df: DataFrame, path: str) -> None:
    """Each micro-batch to a folder of its own, by its number: a batch that runs again replaces itself."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    q = df.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/_stream").trigger(availableNow=True).start()
    q.awaitTermination()
