"""Operators around the miners: reports, top patterns, diffs, range and as-of joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def top_patterns(df: DataFrame, k: int, by: str = "support", ties: list[str] | None = None) -> DataFrame:
    """The ``k`` strongest patterns, ties broken by the other columns."""
    ties = ties or [c for c in df.columns if c != by]
    return df.orderBy(F.desc(by), *ties).limit(k)


def top_per(df: DataFrame, group: list[str], k: int, by: str = "support") -> DataFrame:
    """The ``k`` strongest patterns of each group; ``rank`` is 1 for the strongest."""
    ties = [c for c in df.columns if c != by and c not in group]
    w = Window.partitionBy(*group).orderBy(F.desc(by), *ties)
    return df.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def ranked(df: DataFrame, group: list[str], by: str = "support", tiles: int = 4) -> DataFrame:
    """Rank with gaps, rank without, and the tile of each pattern in its group, strongest first."""
    ties = [c for c in df.columns if c != by and c not in group]
    strongest = Window.partitionBy(*group).orderBy(F.desc(by))
    return df.withColumns({"rank": F.rank().over(strongest), "dense_rank": F.dense_rank().over(strongest), "tile": F.ntile(tiles).over(Window.partitionBy(*group).orderBy(F.desc(by), *ties))})


def compare_supports(a: DataFrame, b: DataFrame, keys: list[str], by: str = "support") -> DataFrame:
    """Patterns of either result with the measures of both (full outer join; null where one has none)."""
    return a.select(*keys, F.col(by).alias("first")).join(b.select(*keys, F.col(by).alias("second")), keys, "full_outer")


def running_share(df: DataFrame, group: list[str], by: str = "support") -> DataFrame:
    """Running total of support inside each group, strongest first."""
    ties = [c for c in df.columns if c != by and c not in group]
    w = Window.partitionBy(*group).orderBy(F.desc(by), *ties).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return df.withColumn(f"running_{by}", F.sum(by).over(w))


def support_by(df: DataFrame, dims: list[str], counted: str, how: str = "rollup") -> DataFrame:
    """Distinct ``counted`` at every level of a rollup or cube; ``level`` tells totals from NULLs."""
    grouped = df.rollup(*dims) if how == "rollup" else df.cube(*dims)
    return grouped.agg(F.count_distinct(counted).alias("support"), F.grouping_id().alias("level"))


def rule_matrix(df: DataFrame, row: str, column: str, values: list, measure: str = "support") -> DataFrame:
    """Measures of pairs as a matrix over given column values."""
    return df.groupBy(row).pivot(column, values).agg(F.first(measure))


def plan_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one of two results has; empty when two plans agree."""
    return a.exceptAll(b).withColumn("only_in", F.lit("first")).unionByName(b.exceptAll(a).withColumn("only_in", F.lit("second")))


def common_survivors(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def range_join(left: DataFrame, right: DataFrame, point: str, low: str, high: str, width: float, extra: list[str] = ()) -> DataFrame:
    """Rows where ``low <= point < high``, by an equi-join on bins of ``width``.

    Intervals are copied to each bin they touch, points go to one bin; so a pair
    meets exactly once and nothing is a nested loop.
    """
    def bin_of(c: Column) -> Column:
        return F.floor(c.cast("double") / width).cast("long")

    points = left.withColumn("__bin", bin_of(F.col(point)))
    spans = right.filter(F.col(low) < F.col(high)).withColumn("__bin", F.explode(F.sequence(bin_of(F.col(low)), bin_of(F.col(high)))))
    on = ["__bin", *extra]
    return points.join(spans, on).filter((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, on: str, key: str, value: str, tie: str) -> DataFrame:
    """For each left row the last right ``value`` of its ``key`` at or before ``on``.

    One shuffle on the key and one sort: both sides are stacked and the value
    is carried forward.  ``tie`` orders right rows of equal time.
    """
    a = left.select(key, on, F.col(tie).alias("__tie"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"), F.lit(1).alias("__side"), F.struct(*left.columns).alias("__row"))
    b = right.select(key, on, F.col(tie).alias("__tie"), F.col(value).alias("__v"), F.lit(0).alias("__side"), F.lit(None).alias("__row"))
    stacked = a.unionByName(b)
    w = Window.partitionBy(key).orderBy(on, "__side", "__tie").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    carried = stacked.withColumn(f"asof_{value}", F.last("__v", ignorenulls=True).over(w))
    return carried.filter("__side = 1").select("__row.*", f"asof_{value}")


def gaps(df: DataFrame, key: str, on: str, tie: str) -> DataFrame:
    """Seconds since the previous event of the same key."""
    w = Window.partitionBy(key).orderBy(on, tie)
    return df.withColumn("gap_s", F.unix_timestamp(F.col(on).cast("timestamp")) - F.unix_timestamp(F.lag(on).over(w).cast("timestamp")))
