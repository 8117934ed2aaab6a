"""Places that the driver and all executors see, and joins on keys that a third of all rows may share."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.plans.durable import folder, remove, stored

__all__ = ["folder", "hot_join", "remove", "stored"]


def hot_join(left: DataFrame, right: DataFrame, on: list[str], size: str, total: int, how: str = "inner", most: int = 1000) -> DataFrame:
    """left join right, where right has one row a key and its `size`, the number of the key's rows among `total` in left.

    Keys with more than a `most`-th of all rows, at most `most` of them whatever the input, are broadcast, so their rows
    stay where they are; the others are joined by a shuffle in which no key has more than that.  `size` is not returned.
    """
    hot = F.col(size) * most > total
    many, few = right.where(hot).drop(size), right.where(~hot).drop(size)
    there = left.join(F.broadcast(many), on)
    rest = left.join(F.broadcast(many.select(*on)), on, "left_anti").join(few, on, how)
    return there.unionByName(rest)
