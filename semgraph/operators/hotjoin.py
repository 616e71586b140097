"""A join with a table of unique keys that no hot key can pile up in one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def join_unique(rows: DataFrame, lookup: DataFrame, keys: list[str], weight: str, share: int = 1000, small: int = 0) -> DataFrame:
    """Inner join of rows with lookup, whose keys are unique and whose `weight` says how many rows have each.

    Keys with over 1 / share of the total weight number fewer than `share`, whatever the data: that part of
    lookup is broadcast, so rows with a hot key are not shuffled. All others are joined by shuffle, where no
    key has more than that share. Both inputs are read more than once and should be staged. Null keys match
    nothing; empty inputs give an empty result. The columns are the keys, those of rows, then those of lookup
    without the weight. A lookup of at most `small` rows is broadcast whole; set it only where rows are short.
    """
    total, n = lookup.agg(F.sum(weight), F.count(F.lit(1))).first()
    total = total or 0
    if n <= small:
        return rows.join(F.broadcast(lookup.drop(weight)), keys)
    hot = F.col(weight) * share > F.lit(total)
    heavy, light = lookup.filter(hot).drop(weight), lookup.filter(~hot).drop(weight)
    fast = rows.join(F.broadcast(heavy), keys)
    rest = rows.join(F.broadcast(heavy.select(*keys)), keys, "left_anti").join(light, keys)
    return fast.unionByName(rest)
