"""As-of joins: each left row with the latest right row of its key that is not later."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def asof(left: DataFrame, right: DataFrame, key: str, time: str) -> DataFrame:
    """left's columns and `right`, a struct of the other columns of the right row (null if there is none).

    One shuffle by key and one pass in order of time over both sides together: no range join.  Of right
    rows at one time any but the last in order of their other columns is passed over.
    """
    rest = [c for c in right.columns if c not in (key, time)]
    a = left.select(F.col(key), F.col(time), F.struct(*left.columns).alias("l"), F.lit(None).alias("r"))
    b = right.select(F.col(key), F.col(time), F.lit(None).alias("l"), F.struct(*rest).alias("r"))
    both = a.unionByName(b)
    w = Window.partitionBy(key).orderBy(F.col(time), F.col("l").isNotNull(), F.col("r")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("right", F.last("r", True).over(w)).where("l IS NOT NULL").select("l.*", "right")
