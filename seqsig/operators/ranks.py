"""Numbers in a global order, without gathering rows in one task."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def ranked(df: DataFrame, *columns: str, name: str = "place") -> DataFrame:
    """df with `name`, 0, 1, 2 ... in the order of the columns: ranges are sorted each for itself and numbered on from the sizes of those before."""
    # kept as one struct: kept rows that are known to be sorted by a column break plans that hold them twice (a view used twice)
    row = F.struct(*(F.col(f"`{c}`") for c in df.columns)).alias("__row")
    dealt = df.repartitionByRange(*columns).sortWithinPartitions(*columns).select(row, F.spark_partition_id().alias("__range"), F.monotonically_increasing_id().alias("__at")).persist()
    before, total = [], 0
    for r in sorted(dealt.groupBy("__range").agg(F.count(F.lit(1)).alias("n")).collect()):  # one number a partition
        before.append((r["__range"], total))
        total += r["n"]
    offsets = df.sparkSession.createDataFrame(before, "__range int, __before long")
    place = (F.col("__before") + F.col("__at").bitwiseAND((1 << 33) - 1)).alias(name)
    return dealt.join(F.broadcast(offsets), "__range").select(*(F.col("__row").getField(c).alias(c) for c in df.columns), place)
