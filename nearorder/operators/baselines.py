"""The conventional ways, as Spark runs them; the twins of the near operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearorder.functions.keys import SortKey


def conventional_sort(df: DataFrame, key: SortKey) -> DataFrame:
    """Range exchange of all rows, then a sort in each partition."""
    return df.orderBy(*key.order())


def sort_merge_join(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def shuffled_hash_join(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def broadcast_join(a: DataFrame, b: DataFrame, on: list[str], how: str = "inner", max_rows: int = 1_000_000) -> DataFrame:
    """Hash join with a broadcast side, if a count proves it small; else Spark's choice."""
    small = b.limit(max_rows + 1).count() <= max_rows
    return a.join(F.broadcast(b) if small else b, on, how)


def nested_loop_join(a: DataFrame, b: DataFrame, on: list[str], max_rows: int = 10_000) -> DataFrame:
    """Every row against every row; refuses inputs over ``max_rows`` on the inner side."""
    if b.limit(max_rows + 1).count() > max_rows:
        raise ValueError(f"over {max_rows} rows on the inner side of a nested loop")
    # range conditions leave Spark no equality to hash on
    names = [c for c in b.columns if c not in on]
    inner = b.select(*(F.col(c).alias(f"__r_{c}") for c in on), *names)
    both = [(F.col(c) <= F.col(f"__r_{c}")) & (F.col(c) >= F.col(f"__r_{c}")) for c in on]
    condition = both[0]
    for x in both[1:]:
        condition = condition & x
    return a.join(F.broadcast(inner), condition).select(*a.columns, *names)


def hash_group(df: DataFrame, keys: list[str], aggs: dict[str, tuple[str, str]]) -> DataFrame:
    return df.groupBy(*keys).agg(*(F.count("*").alias(n) if (f, c) == ("count", "*") else getattr(F, f)(c).alias(n) for n, (f, c) in aggs.items()))


def hash_set(a: DataFrame, b: DataFrame, operation: str) -> DataFrame:
    ways = {
        "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll,
        "union": lambda x: a.union(x).distinct(), "union_all": a.union,
    }
    return ways[operation](b)
