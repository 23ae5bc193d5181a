"""Operators that a user of the searches needs around them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def bucketize(column: Column | str, edges: list[float]) -> Column:
    """How many edges a value has reached: 0 below the first; null stays null. Makes a category of a number."""
    col = F.col(column) if isinstance(column, str) else column
    out = F.when(col.isNotNull(), F.lit(0))
    for i, e in enumerate(sorted(edges)):
        out = F.when(col >= e, F.lit(i + 1)).otherwise(out)
    return out


def sizes_of_dimensions(df: DataFrame, dims: tuple[str, ...], exact: bool = False) -> DataFrame:
    """One row: distinct values of each dimension, estimated or counted; for planning."""
    count = F.count_distinct if exact else F.approx_count_distinct
    return df.agg(*[count(d).alias(d) for d in dims])


def sweep_changes(sweep: DataFrame, by: str, value: str) -> DataFrame:
    """A sweep's rows (a handful) with the former value, the change, the running total, the quarter and percentile of value."""
    order = Window.orderBy(by)
    so_far = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    former = F.lag(value).over(order)
    return sweep.withColumns({
        f"{value}_former": former, f"{value}_change": F.col(value) - former, f"{value}_total": F.sum(value).over(so_far),
        f"{value}_quarter": F.ntile(4).over(Window.orderBy(value)), f"{value}_percent_rank": F.percent_rank().over(Window.orderBy(value)),
    })


def in_interval(df: DataFrame, column: str, intervals: DataFrame, width: float) -> DataFrame:
    """df joined with intervals (low, high, ...) that hold column's value, low included, high not.

    Intervals are cut into cells of `width`, so the join is by equality and then by range.
    """
    cells = intervals.withColumn("__cell", F.explode(F.sequence(F.floor(F.col("low") / width), F.ceil(F.col("high") / width))))
    rows = df.withColumn("__cell", F.floor(F.col(column) / width))
    return rows.join(cells, "__cell").where((F.col(column) >= F.col("low")) & (F.col(column) < F.col("high"))).drop("__cell")


def as_of(events: DataFrame, states: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """events with the value of the last state of their key at or before their time; null where there is none.

    Both sides meet in one sort by key and time; no pair of rows is formed.
    """
    left = events.select(F.struct(*events.columns).alias("__e"), F.col(key).alias("__k"), F.col(ts).alias("__t"), F.lit(None).cast(states.schema[value].dataType).alias("__v"), F.lit(1).alias("__s"))
    right = states.select(F.lit(None).cast(left.schema["__e"].dataType).alias("__e"), F.col(key).alias("__k"), F.col(ts).alias("__t"), F.col(value).alias("__v"), F.lit(0).alias("__s"))
    order = Window.partitionBy("__k").orderBy("__t", "__s").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    state = F.last(F.when(F.col("__s") == 0, F.struct("__v")), ignorenulls=True).over(order)
    out = left.union(right).withColumn("__w", state).where("__s = 1")
    return out.select("__e.*", F.col("__w.__v").alias(value))
