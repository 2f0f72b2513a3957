"""Equi-joins that stay even when a key holds a third of all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def join_with_hot_keys(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], n: str, total: int, how: str = "inner") -> DataFrame:
    """left joined to ``right``, which has one row for each key and in ``n`` how many rows of left hold it.

    Keys with over a quarter of a task's even share, so four a task at most, are broadcast; their rows of left stay where
    they are. The other rows meet in a shuffle. No column name is on both sides; those of right but ``n`` come along.
    """
    share = max(1024, 4 * int(left.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    least = max(1, total // share)
    hot, cold = F.broadcast(right.where(F.col(n) > least).drop(n)), right.where(F.col(n) <= least).drop(n)
    same = [F.col(a) == F.col(b) for a, b in on]
    return left.join(hot, same).unionByName(left.join(hot, same, "left_anti").join(cold, same, how))
