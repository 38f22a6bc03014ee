"""SQL access: table functions for cells and lines, and a temporary view of a result frame."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


@F.udtf(returnType="i int, j int, line int")
class Cells:
    """cells(p_l, p_r): every cell of the grid with its line."""

    def eval(self, p_l: int, p_r: int):
        for i in range(p_l):
            for j in range(p_r):
                yield i, j, i + j


@F.udtf(returnType="line int, cells int")
class Lines:
    """lines(p_l, p_r): every line with the number of its cells."""

    def eval(self, p_l: int, p_r: int):
        for k in range(p_l + p_r - 1):
            yield k, min(k, p_l - 1) - max(0, k - p_r + 1) + 1


def register(spark: SparkSession) -> None:
    """Make ``cells`` and ``lines`` callable from SQL."""
    spark.udtf.register("cells", Cells)
    spark.udtf.register("lines", Lines)
