"""Operators that users of the order-based methods need around them, as compositions of Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Rows whose ``point`` lies in [low, high): both sides go to bins of ``width``, equal bins are joined, then refined."""
    a = left.withColumn("__bin", F.floor(F.col(point) / width))
    b = right.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "__bin").filter((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], values: list[str], direction: str = "backward", tolerance: Column | None = None) -> DataFrame:
    """Each left row with the ``values`` of the right row of the same ``by`` that comes last at or before it (or first at or
    after it): one union and one window, no pairs.  Right rows must be unique in (by, on)."""
    tagged = left.select(*left.columns, F.lit(1).alias("__side"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values), F.lit(None).cast(right.schema[on].dataType).alias("__at"))
    other = right.select(*[F.col(c) if c in (on, *by) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(0).alias("__side"), *(F.col(v).alias(f"__{v}") for v in values), F.col(on).alias("__at"))
    back = direction == "backward"
    order = [F.col(on).asc() if back else F.col(on).desc(), F.col("__side").asc()]
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = F.last(F.when(F.col("__side") == 0, F.struct("__at", *(f"__{v}" for v in values))), ignorenulls=True).over(w)
    out = tagged.unionByName(other).withColumn("__seen", seen).filter("__side = 1")
    hit = F.col("__seen")
    if tolerance is not None:
        gap = F.abs(F.col(on).cast("double") - F.col("__seen.__at").cast("double"))
        hit = F.when(gap <= tolerance, F.col("__seen"))
    out = out.withColumn("__hit", hit)
    return out.select(*left.columns, *(F.col(f"__hit.__{v}").alias(v) for v in values))


def top_per_group(df: DataFrame, by: list[str], order: list[Column], n: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= n)


def grouping_sets(df: DataFrame, a: str, b: str, agg: Column) -> DataFrame:
    return df.cube(a, b).agg(agg, F.grouping_id().alias("gid"))


def natural_join(left: DataFrame, right: DataFrame, how: str = "inner") -> DataFrame:
    common = [c for c in left.columns if c in right.columns]
    return left.join(right, common, how)


def sessions(df: DataFrame, by: str, time: str, gap_seconds: int) -> DataFrame:
    """(by, session number, first, last, rows): a new session begins after a gap."""
    w = Window.partitionBy(by).orderBy(time)
    fresh = (F.unix_micros(time) - F.lag(F.unix_micros(time)).over(w) > gap_seconds * 1_000_000).cast("int")
    marked = df.withColumn("session", F.sum(F.coalesce(fresh, F.lit(0))).over(w))
    return marked.groupBy(by, "session").agg(F.min(time).alias("first"), F.max(time).alias("last"), F.count("*").alias("n"))


def bucket_of(value: Column, bounds: list) -> Column:
    """How many of the sorted ``bounds`` lie at or below the value; native, no UDF."""
    return F.aggregate(F.array(*map(F.lit, bounds)), F.lit(0), lambda n, b: n + F.when(b <= value, 1).otherwise(0)) if bounds else F.lit(0)
