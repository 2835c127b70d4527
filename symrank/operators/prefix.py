"""Prefix sums and neighbours in two levels: no window spans more than a block of positions, or the blocks of one vector."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK_BITS = 16


def exclusive(df: DataFrame, by: list[str], order: str, value: str | None, out: str, bits: int = BLOCK_BITS) -> DataFrame:
    """df with out = sum of value (1 if none) over rows of the same `by` with a smaller `order`, which is distinct there.

    The block of a row is arithmetic on `order`, so a retried task deals rows the same way.
    """
    v = F.lit(1) if value is None else F.col(value)
    df = df.withColumn("_block", F.shiftright(F.col(order).cast("long"), bits))
    sums = df.groupBy(*by, "_block").agg(F.sum(v).alias("_sum"))
    over = Window.partitionBy(*by).orderBy("_block") if by else Window.orderBy("_block")
    sums = sums.select(*by, "_block", F.coalesce(F.sum("_sum").over(over.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = Window.partitionBy(*by, "_block").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    df = df.join(sums, [*by, "_block"])
    return df.withColumn(out, (F.col("_before") + F.coalesce(F.sum(v).over(inside), F.lit(0))).cast("long")).drop("_block", "_before")


def ordinal(df: DataFrame, by: list[str], order: str, out: str) -> DataFrame:
    return exclusive(df, by, order, None, out)


def previous(df: DataFrame, by: list[str], order: str, value: str, out: str, bits: int = BLOCK_BITS, back: bool = False) -> DataFrame:
    """df with out = value of the nearest row of the same `by` with a smaller `order` whose value isn't null; `back` looks
    the other way. Rows of equal order see the same.

    Windows run inside blocks of orders; what a block hands on is one row, and those are few enough for a window.
    """
    df = df.withColumn("_block", F.shiftright(F.col(order).cast("long"), bits))
    way = F.col(order).desc() if back else F.col(order).asc()
    inside = Window.partitionBy(*by, "_block").orderBy(way).rangeBetween(Window.unboundedPreceding, -1)
    end = F.max_by if not back else F.min_by
    ends = df.where(F.col(value).isNotNull()).groupBy(*by, "_block").agg(end(value, order).alias("_end"))
    # a block without values takes part too, so that its rows find what is before it
    every = df.select(*by, "_block").distinct().join(ends, [*by, "_block"], "left")
    chain = F.col("_block").desc() if back else F.col("_block").asc()
    over = (Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))).orderBy(chain).rowsBetween(Window.unboundedPreceding, -1)
    handed = every.select(*by, "_block", F.last("_end", True).over(over).alias("_handed"))
    df = df.join(handed, [*by, "_block"])
    return df.withColumn(out, F.coalesce(F.last(value, True).over(inside), "_handed")).drop("_block", "_handed")
