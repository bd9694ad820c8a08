"""Relational operators around the condition aggregate, where they add more than one DataFrame call."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, Window, functions as F


def theta_join(left: DataFrame, right: DataFrame, cond: str, how: str = "inner", broadcast_rows: int = 1_000_000) -> DataFrame:
    """Join on any predicate over aliases l and r; the right side is broadcast if it has at most `broadcast_rows` rows."""
    small = right.limit(broadcast_rows + 1).count() <= broadcast_rows
    return left.alias("l").join(F.broadcast(right).alias("r") if small else right.alias("r"), F.expr(cond), how)


def null_safe_join(left: DataFrame, right: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """Equality join in which null equals null; the left side's keys are kept."""
    other = right.select(*(F.col(k).alias(f"__{k}") for k in keys), *(c for c in right.columns if c not in keys))
    on = reduce(lambda a, b: a & b, (F.col(k).eqNullSafe(F.col(f"__{k}")) for k in keys))
    return left.join(other, on, how).drop(*(f"__{k}" for k in keys))


def band_join(left: DataFrame, right: DataFrame, on: str, lo: str, hi: str, bucket: float) -> DataFrame:
    """Rows of left whose number `on` lies in [lo, hi] of a right row. Right rows are repeated for each bucket that they reach, so that
    an equality join on buckets finds the candidates; no pair is found twice, as a left row lies in one bucket."""
    number = lambda c: F.floor(F.col(c).cast("double") / bucket)
    wide = right.where(F.col(lo) <= F.col(hi)).withColumn("__bucket", F.explode(F.sequence(number(lo), number(hi))))
    return left.withColumn("__bucket", number(on)).join(wide, "__bucket").where(F.col(on).between(F.col(lo), F.col(hi))).drop("__bucket")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], values: list[str]) -> DataFrame:
    """Each left row with the values of the latest right row of the same `by` whose `on` is not later; nulls if there is none.

    One sorted sequence of both sides for each `by`; of right rows at one time the greatest values count. Left rows stay as they
    are, repeated ones too; rows with a null `on` find nothing."""
    held = F.struct(*(F.col(v) for v in values))
    r = right.where(F.col(on).isNotNull()).groupBy(*by, on).agg(F.max(held).alias("__v")).withColumn("__side", F.lit(0))
    l = left.withColumn("__row", F.struct(*left.columns)).withColumn("__side", F.lit(1))  # noqa: E741
    both = l.select(*by, on, "__side", "__row").unionByName(r.select(*by, on, "__side", "__v"), allowMissingColumns=True)
    frame = Window.partitionBy(*by).orderBy(F.col(on).asc_nulls_first(), "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = both.withColumn("__v", F.last("__v", ignorenulls=True).over(frame)).where("__side = 1")
    return out.select("__row.*", *(F.when(F.col(f"__row.{on}").isNotNull(), F.col(f"__v.{v}")).alias(f"asof_{v}") for v in values))


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark limits groups before it shuffles."""
    return df.withColumn("rank_in_group", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank_in_group") <= k)


def running(df: DataFrame, by: list[str], order: str, aggs: dict[str, Column], lo: int | None = None, hi: int = 0, rows: bool = False) -> DataFrame:
    """Aggregates over a sliding or running frame, by rows or by the range of a number."""
    w = Window.partitionBy(*by).orderBy(order)
    low = Window.unboundedPreceding if lo is None else lo
    w = w.rowsBetween(low, hi) if rows else w.rangeBetween(low, hi)
    return df.select("*", *(a.over(w).alias(n) for n, a in aggs.items()))


def salted_sum(df: DataFrame, by: list[str], value: str, salts: int = 16) -> DataFrame:
    """Sum and count by keys of which few hold most rows, in two steps: by key and salt, then by key."""
    salt = F.pmod(F.xxhash64(*df.columns), F.lit(salts))
    return df.groupBy(*by, salt.alias("__salt")).agg(F.sum(value).alias("s"), F.count("*").alias("n")).groupBy(*by).agg(F.sum("s").alias(f"sum_{value}"), F.sum("n").alias("n"))


def register_result(name: str, df: DataFrame) -> DataFrame:
    """A temporary view of a result, still lazy."""
    df.createOrReplaceTempView(name)
    return df


def cell_by_pandas(column: str, cells: int, top: float) -> Column:
    """A key expression by a vectorised Python function, for keys that SQL can't say."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("int")
    def cell(x: pd.Series) -> pd.Series:
        return (x * cells / top).astype("int32")

    return cell(F.col(column))


def geometric_mean_by_pandas(df: DataFrame, by: list[str], column: str) -> DataFrame:
    """A grouped aggregate by a vectorised Python function: each group goes to one task whole, so for bounded groups only."""
    import numpy as np
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("double")
    def mean(x: pd.Series) -> float:
        return float(np.exp(np.log(x).mean()))

    return df.groupBy(*by).agg(F.round(mean(F.col(column)), 6).alias("gmean"))


def cell_rows(spark):
    """A table function that gives the cells from 0 up to a number: registers and returns it."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="cell: int")
    class CellRows:
        def eval(self, last: int):
            for i in range(last + 1):
                yield (i,)

    spark.udtf.register("cell_rows", CellRows)
    return CellRows
