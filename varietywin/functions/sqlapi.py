"""The search in SQL: a table function over bands, and scalar functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.pandas.functions import PandasUDFType
from pyspark.sql.types import DoubleType, FloatType, IntegerType, LongType, StructField, StructType
from pyspark.sql.udtf import AnalyzeResult

from varietywin.operators import cells, groups


@udtf
class VarietyWindows:
    """variety_windows(TABLE(copies) PARTITION BY (stripe, row), a, b, delta): maximal groups that meet the rule (scope any).

    copies: stripe, row, home, id, x, y, cat, as cells.replicate_tiles makes them, and n_rows, the equal points that a
    row stands for (optional); delta null: no rule. Coordinates come out in the type they have in copies.
    """

    @staticmethod
    def analyze(row, a, b, delta):
        kind = row.dataType["x"].dataType
        kind = DoubleType() if isinstance(kind, (DoubleType, FloatType)) else LongType()
        places = [StructField(c, kind) for c in ("x_lo", "x_hi", "y_lo", "y_hi")]
        return AnalyzeResult(StructType([*places, StructField("n_objects", IntegerType()), StructField("n_categories", IntegerType())]))

    def __init__(self):
        self.rows, self.size, self.counted = [], None, None

    def eval(self, row, a: float, b: float, delta: float):
        if self.size is None:
            self.size, self.counted = (a, b, delta), "n_rows" in row
        self.rows.append((row["x"], row["y"], row["cat"], row["home"], row["n_rows"] if self.counted else 1))

    def terminate(self):
        if not self.rows:
            return
        import numpy as np

        from varietywin.operators import kernels

        x, y = (np.array([r[k] for r in self.rows]) for k in range(2))
        _, cat = np.unique(np.array([r[2] for r in self.rows], object), return_inverse=True)
        home = np.array([r[3] for r in self.rows], bool)
        a, b, delta = (None if v is None else float(v) for v in self.size)
        count = np.array([r[4] for r in self.rows], np.int64)
        for found in kernels.Tile(x, y, cat, home, a, b, delta, count=count).chunks():
            yield from zip(*(found[c].tolist() for c in ("x_lo", "x_hi", "y_lo", "y_hi", "n_objects", "n_categories")))


def register(spark: SparkSession) -> None:
    """variety_windows, window_exponent(n, g) and window_penalty(n, g) for SQL; the latter two are plain expressions."""
    spark.udtf.register("variety_windows", VarietyWindows)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION window_exponent(n INT, g DOUBLE) RETURNS DOUBLE RETURN n * (n - 1) / 2 + exp(-g)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION window_penalty(n INT, g DOUBLE) RETURNS DOUBLE RETURN exp(-(n * (n - 1) / 2 + exp(-g)))")


def windows_by_sql(poi: DataFrame, a: float, b: float, delta: float | None, tile: float = 16.0) -> DataFrame:
    """The table function over tiles of a point view."""
    spark = poi.sparkSession
    register(spark)
    sites = poi.groupBy("x", "y", "cat").agg(F.min("id").alias("id"), F.count("*").alias("n_rows"))  # Python sees rows one by one
    copies = cells.replicate_tiles(sites, a, b, tile * a, tile * b)
    copies.createOrReplaceTempView("variety_copies")
    rule = "CAST(NULL AS DOUBLE)" if delta is None else f"{float(delta)}D"
    return spark.sql(f"SELECT * FROM variety_windows(TABLE(variety_copies) PARTITION BY (stripe, row), {float(a)}D, {float(b)}D, {rule})")


def spread_agg():
    """Grouped aggregate pandas UDF: summed least distance between categories, ascending, of (x, y, cat) columns."""
    @F.pandas_udf("double", functionType=PandasUDFType.GROUPED_AGG)
    def spread(x, y, cat):
        import numpy as np

        from varietywin.operators import kernels

        at = np.stack([x.to_numpy(float), y.to_numpy(float)], 1)
        parts = [at[(cat == c).to_numpy()] for c in sorted(cat.unique())]
        least = sorted(kernels.least_distance(p, q) for k, p in enumerate(parts) for q in parts[k + 1 :])
        return float(sum(least))

    return spread
