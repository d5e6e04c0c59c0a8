"""Where points and answers are written."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.operators import cells


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    writer = df.write.format(fmt).mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def run(df: DataFrame) -> None:
    """Compute everything and keep nothing, for timing."""
    df.write.format("noop").mode("overwrite").save()


def write_tiled(poi: DataFrame, path: str, width: float) -> None:
    """Points laid out by band and height: files hold narrow ranges of x and y, which scans of an area skip by."""
    banded = poi.withColumn("stripe", cells.cell(F.col("x"), width))
    banded.repartitionByRange("stripe", "y").sortWithinPartitions("stripe", "y").write.mode("overwrite").parquet(path)


def write_bucketed(poi: DataFrame, table: str, width: float, buckets: int) -> None:
    """A table bucketed by band: searches by band read it without a shuffle."""
    banded = poi.withColumn("stripe", cells.cell(F.col("x"), width))
    banded.write.mode("overwrite").bucketBy(buckets, "stripe").sortBy("stripe", "y").saveAsTable(table)


def read_tiled(spark: SparkSession, path: str, area: tuple[float, float, float, float], width: float) -> DataFrame:
    """Points of an area from write_tiled, with predicates that the scan can skip files by."""
    x_lo, x_hi, y_lo, y_hi = area
    df = spark.read.parquet(path).where(F.col("stripe").between(int(x_lo // width), int(x_hi // width)))
    return df.where(F.col("x").between(x_lo, x_hi) & F.col("y").between(y_lo, y_hi)).drop("stripe")
