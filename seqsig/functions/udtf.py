"""Table functions for the SQL surface."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import ArrayType, IntegerType, StructType

SLIDE = StructType().add("off", IntegerType()).add("seg", ArrayType(IntegerType()))
VERSIONS = StructType().add("version", IntegerType()).add("line", ArrayType(IntegerType()))


class Slide:
    def eval(self, line, width: int, step: int):
        for off in range(0, len(line or []) - width + 1, step):
            yield off, line[off : off + width]


class Versions:
    def eval(self, line, step: int):
        for j in range(step):
            yield j, (line or [])[j:]


def register(spark: SparkSession) -> None:
    """slide(line, width, step) and versions(line, step) as table functions; warp_distance and sub_warp as functions."""
    from ..operators.baselines import sub_warp
    from ..operators.cluster import warp_distance

    spark.udtf.register("slide", udtf(Slide, returnType=SLIDE))
    spark.udtf.register("versions", udtf(Versions, returnType=VERSIONS))
    spark.udf.register("warp_distance", warp_distance)
    spark.udf.register("sub_warp", sub_warp)
