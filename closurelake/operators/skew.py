"""Joins whose heavy keys are known to be few."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def join_groups(rows: DataFrame, groups: DataFrame, key: str, total: int, size: str, outer: bool = True) -> DataFrame:
    """Join rows with their group's row on ``key`` when a few groups may hold a large part of all rows.

    ``groups`` has one row a key, with the number of that key's rows in column ``size``. At most 1000 groups can hold a
    thousandth of ``total`` rows each, so these are broadcast; the others have no heavy key and are shuffled.
    """
    hot = F.broadcast(groups.where(F.col(size) * 1000 >= F.lit(total)))
    cold = groups.where(F.col(size) * 1000 < F.lit(total))
    return rows.join(hot, key, "inner").unionByName(rows.join(hot.select(key), key, "left_anti").join(cold, key, "left" if outer else "inner"))
