"""Power-law graphs by recursive quadrants, from draws any engine can repeat."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def edges(spark: SparkSession, scale: int, edge_factor: int = 16, probs: tuple[float, float, float] = (0.57, 0.19, 0.19)) -> DataFrame:
    """2^scale * edge_factor draws; at each level a quadrant gives one bit of either end.  Each draw is a digest, so tasks
    are independent and lost ones repeat alike."""
    a, b, c = probs
    rows = spark.range(edge_factor << scale)
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for level in range(scale):
        x = F.conv(F.substring(F.md5(F.concat(F.col("id").cast("string"), F.lit(f"-{level}"))), 1, 7), 16, 10).cast("long") / F.lit(float(1 << 28))
        low, high = F.lit(round(a + b, 10)), F.lit(round(a + b + c, 10))
        src = src * 2 + F.when(x >= low, 1).otherwise(0)
        dst = dst * 2 + F.when(((x >= a) & (x < low)) | (x >= high), 1).otherwise(0)
    return rows.select(src.alias("src"), dst.alias("dst"))
