"""Point views on the given tables, adapters for other sources, and generators.

A point has id, x, y and cat (string). Null or NaN coordinates and null categories drop out.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the integer mix (see mix).
MODULUS, STEP_ONE, STEP_TWO = 2147483647, 48271, 16807
POI_SCHEMA = "id bigint, x double, y double, cat string"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def mix(key: Column, seed: int) -> Column:
    """A 31-bit mix of a long key: affine, square, affine, each modulo a prime; it cannot overflow."""
    m = F.lit(MODULUS)
    u = (F.pmod(key, m) * STEP_ONE + seed) % m
    return ((u * u % m) * STEP_TWO + seed) % m


def as_poi(df: DataFrame, x: Column, y: Column, cat: Column, id: Column, *keep: str) -> DataFrame:
    """Project any source onto (keep, id, x, y, cat); unusable rows drop out.

    Ids only name points in answers and tell equal ones apart where DataFrame forms pair points; the sweep does not
    use them. Views that hash a compound key into 64 bits rest on its being unique, which it is for the given tables.
    """
    poi = df.select(*keep, id.cast("long").alias("id"), x.alias("x"), y.alias("y"), cat.cast("string").alias("cat"))
    poi = poi.dropna()
    for c, kind in poi.dtypes:
        if kind in ("double", "float"):
            poi = poi.where(~F.isnan(c))
    return poi


def in_area(poi: DataFrame, area: tuple[float, float, float, float] | None = None, cats: list[str] | None = None) -> DataFrame:
    """Points of a search extent (x_lo, x_hi, y_lo, y_hi) and of chosen categories."""
    if area:
        poi = poi.where(F.col("x").between(area[0], area[1]) & F.col("y").between(area[2], area[3]))
    return poi.where(F.col("cat").isin(cats)) if cats is not None else poi


def _line_key() -> Column:
    return F.col("l_orderkey") * 1000003 + F.col("l_partkey") * 1009 + F.col("l_suppkey") * 13 + F.col("l_linenumber")


def _line_id() -> Column:
    return F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")


def poi_city(spark: SparkSession, sf_dir: str, labels: str | int = "l_returnflag") -> DataFrame:
    """Evenly spread points in 84,000 x 152,000; labels: a column or a number of mixed labels."""
    key = _line_key()
    cat = mix(key, 5) % labels if isinstance(labels, int) else F.col(labels)
    return as_poi(load(spark, sf_dir, "lineitem"), mix(key, 11) % 84000, mix(key, 77) % 152000, cat, _line_id())


def poi_city_clustered(spark: SparkSession, sf_dir: str, labels: str | int = "l_linenumber") -> DataFrame:
    """The same around supplier centres: dense and skewed."""
    key, supplier = _line_key(), F.col("l_suppkey")
    cat = mix(key, 5) % labels if isinstance(labels, int) else F.col(labels)
    x = mix(supplier, 11) % 84000 + mix(key, 3) % 2000
    y = mix(supplier, 77) % 152000 + mix(key, 9) % 2000
    return as_poi(load(spark, sf_dir, "lineitem"), x, y, cat, _line_id())


def poi_orders(spark: SparkSession, sf_dir: str, labels: str = "o_orderpriority") -> DataFrame:
    """Order days against prices."""
    x = F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long")
    return as_poi(load(spark, sf_dir, "orders"), x, F.floor(F.col("o_totalprice") / 125), F.col(labels), F.col("o_orderkey"))


def poi_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event minutes against values."""
    return events_as_poi(load(spark, sf_dir, "events"))


def events_as_poi(events: DataFrame, *keep: str) -> DataFrame:
    start = F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))
    x = F.floor((F.unix_timestamp("ts") - start) / 60)
    return as_poi(events, x, F.round(F.col("value") * 100).cast("long"), F.col("event_type"), F.col("event_id"), *keep)


def poi_embed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first two components of the vectors: real coordinates."""
    e = F.col("embedding")
    return as_poi(load(spark, sf_dir, "embeddings"), e[0].cast("double"), e[1].cast("double"), F.col("label"), F.col("vec_id"))


def poi_customer(spark: SparkSession, sf_dir: str, labels: str = "c_mktsegment") -> DataFrame:
    """Balances (some negative) against nation and number; labels may be r_name, through two dimension joins."""
    nation, region = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    joined = load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    y = F.col("c_nationkey").cast("long") * 1000 + F.col("c_custkey") % 1000
    return as_poi(joined, F.round("c_acctbal").cast("long"), y, F.col(labels), F.col("c_custkey"))


def poi_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled documents: length against lines."""
    docs = load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_semi")
    lines = F.size(F.split("text", "\n")).cast("long")
    return as_poi(docs, F.col("n_chars"), lines, F.col("lang"), F.col("doc_id"))


def read_points(spark: SparkSession, path: str, fmt: str, schema: str = POI_SCHEMA, **options: str) -> DataFrame:
    """Points from csv, json, orc or parquet files, with a given schema (no inference pass)."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def uniform(spark: SparkSession, n: int, width: int, height: int, n_cat: int, seed: int = 1) -> DataFrame:
    """n mixed points; the same rows whatever the partitions."""
    key = F.col("id") * 1000003 + seed
    return spark.range(n).select("id", (mix(key, 11) % width).alias("x"), (mix(key, 77) % height).alias("y"), (mix(key, 5) % n_cat).cast("string").alias("cat"))


def clustered(spark: SparkSession, n: int, width: int, height: int, n_cat: int, centres: int, spread: int, seed: int = 1) -> DataFrame:
    """n points around mixed centres."""
    return clustered_keys(spark.range(n), width, height, n_cat, centres, spread, seed)


def clustered_keys(keys: DataFrame, width: int, height: int, n_cat: int, centres: int, spread: int, seed: int = 1) -> DataFrame:
    """The same with a point for each id of keys."""
    key, centre = F.col("id") * 1000003 + seed, F.col("id") % centres
    x, y = mix(centre, 11 + seed) % width + mix(key, 3) % spread, mix(centre, 77 + seed) % height + mix(key, 9) % spread
    return keys.select("id", x.alias("x"), y.alias("y"), (mix(key, 5) % n_cat).cast("string").alias("cat"))


def scaled_up(poi: DataFrame, factor: int, width: int) -> DataFrame:
    """factor copies side by side in x, ids kept apart: density stays, size grows."""
    copies = poi.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))))
    return copies.select(F.xxhash64("id", "_k").alias("id"), (F.col("x") + F.col("_k") * width).alias("x"), "y", "cat")
