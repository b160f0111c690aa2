"""Joins and helpers that Spark lacks as single operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows of two short columns take about 100 bytes in a broadcast, which the driver builds and every executor holds.
MOST_BROADCAST_ROWS = 1_000_000


def broadcast_join(left: DataFrame, right: DataFrame, on: Column, most: int = MOST_BROADCAST_ROWS) -> DataFrame:
    """An inner join that broadcasts ``right`` if its counted rows allow it, and sorts and merges both sides beyond."""
    return left.join(right.hint("broadcast" if right.count() <= most else "merge"), on)


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, bin_width: float) -> DataFrame:
    """Points with the ranges that hold them (low <= value < high): an equi-join on bins, then the exact test.

    A range is listed once for each bin that it touches, so ``bin_width`` should be near the usual width of a range.
    """
    bins = F.sequence(F.floor(F.col(low) / bin_width), F.floor(F.col(high) / bin_width))
    listed = ranges.withColumn("_bin", F.explode(F.when(F.col(low) <= F.col(high), bins).otherwise(F.array().cast("array<bigint>"))))
    return points.withColumn("_bin", F.floor(F.col(value) / bin_width)).join(listed, "_bin").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_bin")


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Rows of one key whose right time is at most ``seconds`` after the left one, itself included.

    Time is cut into slots of that length; a right row can only meet its own
    slot and the one before, so keys with long histories are dealt out.
    """
    slot = lambda t: F.floor(F.unix_timestamp(F.col(t)) / seconds)
    a = left.withColumn("_slot", F.explode(F.array(slot(left_time), slot(left_time) + 1)))
    b = right.withColumn("_slot", slot(right_time))
    joined = a.join(b, [key, "_slot"]).drop("_slot")
    return joined.where((F.col(right_time) >= F.col(left_time)) & (F.col(right_time) <= F.col(left_time) + F.make_interval(secs=F.lit(seconds))))


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, tie: str | None = None) -> DataFrame:
    """``left`` with the latest value of ``right`` at or before its time: one union and one window, no range blow-up."""
    mark = [F.col(c) for c in left.columns]
    a = left.select(*mark, F.lit(1).alias("_side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"))
    b = right.select(*(F.col(c) if c in (key, time) else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in left.columns), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    order = Window.partitionBy(key).orderBy(time, "_side", *([tie] if tie else []))
    last = F.last("_v", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
    return a.union(b).withColumn("asof", last).where("_side = 1").drop("_side", "_v")


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per text, that of the smallest id; null texts all stay."""
    marked = docs.withColumn("_h", F.sha2(F.col(text_col).cast("binary"), 256))
    first = marked.where("_h is not null").groupBy("_h").agg(F.min(id_col).alias(id_col))
    kept = marked.where("_h is not null").join(first, ["_h", id_col], "left_semi")
    return kept.unionByName(marked.where("_h is null")).drop("_h")


def sample_docs(df: DataFrame, rate: float, salt: int = 0, id_col: str = "doc_id") -> DataFrame:
    """A share of the rows that depends on ids alone, the same on every run and in every engine that has md5."""
    return df.where(draw(F.col(id_col), salt) < rate)


def draw(ident: Column, salt: int = 0) -> Column:
    """A number in [0, 1): the first 52 bits of md5 of ``salt:id``."""
    digits = F.substring(F.md5(F.concat(F.lit(f"{salt}:"), ident.cast("string")).cast("binary")), 1, 13)
    return F.conv(digits, 16, 10).cast("double") / F.lit(float(1 << 52))


def sample_strata(df: DataFrame, by: str, rates: dict[str, float], salt: int = 0, id_col: str = "doc_id") -> DataFrame:
    """A share of each stratum's rows; strata without a rate have none."""
    rate = F.lit(0.0)
    for value, share in rates.items():
        rate = F.when(F.col(by) == value, share).otherwise(rate)
    return df.where(draw(F.col(id_col), salt) < rate)


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sums by key in two steps, so that a hot key's rows are dealt over ``salts`` tasks."""
    part = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(key, "_salt").agg(F.sum(value).alias("_s"))
    return part.groupBy(key).agg(F.sum("_s").alias("total"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + F.coalesce(x, F.lit(0.0)))


def cosine(a: Column, b: Column) -> Column:
    """Null if either vector is null or zero."""
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a) * dot(b, b)))
