"""Generic relational operators that the methods and their reports need and Spark lacks as one call."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.sources.tables import shared_folder


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, tie: str | None = None) -> DataFrame:
    """Each left row with the right side's latest ``value`` of its key at or before its time (null if none).

    One union and one window with a running last value; no range join. Of right rows tied in time the one with the largest ``tie`` counts,
    or else the largest value.
    """
    cols = left.columns
    a = left.withColumns({"_side": F.lit(1), "_value": F.lit(None).cast(right.schema[value].dataType), "_tie": F.lit(None).cast(right.schema[tie or value].dataType)})
    b = right.select(F.col(key), F.col(time), F.lit(0).alias("_side"), F.col(value).alias("_value"), F.col(tie or value).alias("_tie"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = W.partitionBy(key).orderBy(time, "_side", F.asc_nulls_first("_tie")).rowsBetween(W.unboundedPreceding, 0)
    seen = both.withColumn("_last", F.last("_value", ignorenulls=True).over(w))
    return seen.where(F.col("_side") == 1).select(*cols, F.col("_last").alias(f"asof_{value}"))


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of a key whose right time lies in (left time, left time + seconds]; the other columns' names must differ.

    Times are cut into steps of the interval, so the join is on key and step and a busy key is dealt over many tasks.
    """
    def micros(c: str) -> Column:
        return F.unix_micros(F.col(c).cast("timestamp"))

    step = F.lit(seconds * 1_000_000)
    first = F.floor(micros(left_time) / step)
    a = left.withColumn("_step", F.explode(F.array(first, first + 1)))
    b = right.withColumn("_step", F.floor(micros(right_time) / step))
    fits = (micros(right_time) > micros(left_time)) & (micros(right_time) <= micros(left_time) + step)
    return a.join(b, [key, "_step"]).where(fits).drop("_step")


def salted_join(left: DataFrame, right: DataFrame, key: str, parts: int = 16, how: str = "inner") -> DataFrame:
    """An equi-join whose skewed left keys are dealt over ``parts`` tasks; the right side is repeated as often.

    Joins that keep unmatched right rows would give the repeated ones, too; they are refused.
    """
    if how not in ("inner", "left", "leftouter", "left_outer", "left_semi", "leftsemi", "left_anti", "leftanti"):
        raise ValueError(f"{how}: only the left side may keep unmatched rows")
    a = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(parts)).cast("int"))
    b = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    return a.join(b, [key, "_salt"], how).drop("_salt")


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Rows dealt by key over all shuffle partitions, for joins that make many rows of few: adaptive planning would judge them by their input and run them in one task."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


def few(df: DataFrame, most: int = 100_000) -> DataFrame:
    """Written once, and broadcast in joins if it has at most so many rows; a larger table is joined as usual."""
    shared_folder(df.sparkSession)
    df = df.checkpoint()
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def hot_join(left: DataFrame, right: DataFrame, key: str, parts: int = 16) -> DataFrame:
    """An inner equi-join that deals the left rows of hot keys over ``parts`` tasks; the right side is repeated for those keys alone.

    A key is hot if it holds over a quarter of a partition's even share of the left rows, so there are fewer than four a partition and their list is broadcast.
    """
    partitions = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counts = left.groupBy(key).agg(F.count(F.lit(1)).alias("_n"))
    total = F.broadcast(counts.agg(F.sum("_n").alias("_total")))
    hot = F.broadcast(counts.crossJoin(total).where(F.col("_n") * 4 * partitions > F.col("_total")).select(key, F.lit(True).alias("_hot")))
    salt = F.when(F.col("_hot"), F.pmod(F.xxhash64(*left.columns), F.lit(parts))).otherwise(F.lit(0)).cast("int")
    salts = F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(parts - 1))).otherwise(F.array(F.lit(0)))
    a = spread(left.join(hot, key, "left").withColumn("_salt", salt).drop("_hot"), key, "_salt")
    b = right.join(hot, key, "left").withColumn("_salt", F.explode(salts)).drop("_hot")
    return a.join(b, [key, "_salt"]).drop("_salt")


def range_join(values: DataFrame, value: str, grid: DataFrame, bound: str) -> DataFrame:
    """(bound, n): how many values exceed each bound, by one sort of both instead of a theta join."""
    both = values.select(F.col(value).alias("v"), F.lit(0).alias("is_bound")).unionByName(grid.select(F.col(bound).alias("v"), F.lit(1).alias("is_bound")))
    steps = both.groupBy("v").agg(F.count_if(F.col("is_bound") == 0).alias("k"), F.max("is_bound").alias("is_bound"))
    summed = running_sum(steps, F.desc("v"), "k", "before")
    return summed.where(F.col("is_bound") == 1).select(F.col("v").alias(bound), F.col("before").alias("n"))


def running_sum(df: DataFrame, order: Column, value: str, name: str) -> DataFrame:
    """The sum of ``value`` over all rows before each one, in two steps: no task holds more than one range of the sorted rows.

    ``order`` must be total. The ranges are written once, since they must stay the same between the two steps.
    """
    shared_folder(df.sparkSession)
    dealt = df.repartitionByRange(order).withColumn("_range", F.spark_partition_id()).checkpoint()
    totals = dealt.groupBy("_range").agg(F.sum(value).alias("_total"))
    offsets = totals.select("_range", F.coalesce(F.sum("_total").over(W.orderBy("_range").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_offset"))
    own = F.coalesce(F.sum(value).over(W.partitionBy("_range").orderBy(order).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return dealt.withColumn("_own", own).join(F.broadcast(offsets), "_range").withColumn(name, F.col("_own") + F.col("_offset")).drop("_own", "_offset", "_range")


def top_k(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; over no group a bounded sort per partition serves."""
    if not by:
        return df.orderBy(*order).limit(k)
    return df.withColumn("nth", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("nth") <= k)


def rollup_measures(df: DataFrame, dims: list[str], measures: dict[str, Column], how: str = "rollup") -> DataFrame:
    """Measures for the groups and subtotals of ``rollup`` or ``cube``; ``level`` tells which columns are summed over."""
    grouped = df.rollup(*dims) if how == "rollup" else df.cube(*dims)
    return grouped.agg(*(c.alias(k) for k, c in measures.items()), F.grouping_id().cast("long").alias("level"))


def moving_sum(df: DataFrame, key: str, order: str, value: str, rows: int) -> DataFrame:
    w = W.partitionBy(key).orderBy(order).rowsBetween(1 - rows, 0)
    return df.withColumn(f"moving_{value}", F.sum(value).over(w))


def sum_within(df: DataFrame, key: str, time: str, value: str, seconds: int) -> DataFrame:
    """The sum of ``value`` over a key's rows of the last so many seconds, rows of the same time included: a frame by range, not by rows."""
    w = W.partitionBy(key).orderBy(F.unix_micros(F.col(time).cast("timestamp"))).rangeBetween(-seconds * 1_000_000, 0)
    return df.withColumn(f"recent_{value}", F.sum(value).over(w))


def common_rows(left: DataFrame, right: DataFrame, every: bool = False) -> DataFrame:
    """Rows that both sides have; with ``every`` as often as both have them."""
    return left.intersectAll(right) if every else left.intersect(right)


def hashed_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """An equi-join that builds hash tables of the right side's partitions instead of sorting both; for a right side whose partitions fit in memory."""
    return left.join(right.hint("shuffle_hash"), on, how)


def sessions(events: DataFrame, key: str, time: str, gap_seconds: int) -> DataFrame:
    """(key, first, last, n) of runs of events with gaps up to ``gap_seconds``; the order of events of the same time makes no difference."""
    w = W.partitionBy(key).orderBy(time)
    wide = F.unix_micros(F.col(time).cast("timestamp")) - F.unix_micros(F.lag(time).over(w).cast("timestamp")) > gap_seconds * 1_000_000
    marked = events.withColumn("_new", F.coalesce(wide, F.lit(True)).cast("int")).withColumn("session", F.sum("_new").over(w.rowsBetween(W.unboundedPreceding, 0)))
    return marked.groupBy(key, "session").agg(F.min(time).alias("first"), F.max(time).alias("last"), F.count(F.lit(1)).alias("n"))


def profile(df: DataFrame, column: str) -> DataFrame:
    """Approximate distinct count and quantiles, for looking at skew before a join."""
    return df.agg(F.approx_count_distinct(column).alias("n_distinct"), F.percentile_approx(column, [0.5, 0.9, 0.99]).alias("quantiles"), F.count(F.lit(1)).alias("n"))
