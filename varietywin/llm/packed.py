"""Packed messages between two kinds of parts: shards of documents and buckets of hashes.

A task packs everything it has for one receiver into one row of binary columns, so that a shuffle moves few rows and
few bytes, and a hot hash or document adds bytes, not rows. Integers are stored plane by plane (all lowest bytes first),
which lets Spark's block compression take out the high bytes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


#: Stands for a null doc_id in packed arrays.
NULL_ID = -(1 << 63)


def planes(values: np.ndarray) -> bytes:
    v = np.ascontiguousarray(values)
    return np.ascontiguousarray(v.view(np.uint8).reshape(-1, v.itemsize).T).tobytes()  # a copy first: tobytes of a transposed view goes byte by byte


def from_planes(raw: bytes, dtype: str) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    by_plane = np.frombuffer(raw, np.uint8).reshape(size, -1)
    out = np.empty((by_plane.shape[1], size), np.uint8)
    for k in range(size):
        out[:, k] = by_plane[k]
    return out.reshape(-1).view(dtype)


def parts_of(keys: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """(key, indices in ascending order) for every key; keys are small non-negative integers."""
    if not len(keys):
        return []
    order = np.argsort(keys.astype(np.uint16 if keys.max() < 1 << 16 else np.uint32), kind="stable")
    ends = np.flatnonzero(np.diff(keys[order])) + 1
    return [(int(keys[part[0]]), part) for part in np.split(order, ends)]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def numbered(docs: DataFrame) -> DataFrame:
    """(doc_id, variant, text): variant tells rows of one doc_id apart (0 where ids are unique).

    Only where some doc_id repeats are texts shuffled for it.
    """
    docs = docs.select("doc_id", "text")
    repeated = docs.select("doc_id").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").limit(1)
    if not repeated.count():
        return docs.select("doc_id", F.lit(0).alias("variant"), "text")
    return docs.withColumn("variant", F.row_number().over(Window.partitionBy("doc_id").orderBy("text")) - 1).select("doc_id", "variant", "text")


def shard_of(doc_id: str, variant: str, shards: int) -> F.Column:
    """The shard of a document; shard_numbers gives the same in numpy."""
    first = F.pmod(F.coalesce(F.col(doc_id), F.lit(NULL_ID)), F.lit(shards))
    return F.pmod(first + F.pmod(F.col(variant), F.lit(shards)), F.lit(shards)).cast("int")  # no sum of two long numbers


def shard_numbers(doc_ids: np.ndarray, variants: np.ndarray, shards: int) -> np.ndarray:
    return np.mod(np.mod(doc_ids, shards) + np.mod(variants, shards), shards)


def by_shard(docs: DataFrame, answers: DataFrame, shards: int, run, schema: str) -> DataFrame:
    """run(docs table, answers table) for every shard: docs (doc_id, variant, text) and answers (shard, ...) meet there."""
    left = docs.withColumn("shard", shard_of("doc_id", "variant", shards)).groupBy("shard")
    return left.cogroup(answers.groupBy("shard")).applyInArrow(run, schema)


#: Bytes of text that one part should stand for.
PART_BYTES = 64_000_000


def parts(docs: DataFrame) -> int:
    """Buckets, and shards, for a corpus: as many as its bytes ask for, and no fewer than shuffles have partitions."""
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-total // PART_BYTES))


def table(schema: list[tuple[str, pa.DataType]], columns: list[list]) -> pa.Table:
    return pa.table([pa.array(c, kind) for (_, kind), c in zip(schema, columns)], names=[n for n, _ in schema])
