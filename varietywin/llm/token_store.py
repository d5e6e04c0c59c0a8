"""Token-id output: concatenated id array in files, document boundaries in Elias-Fano form.

File format (Parquet as the container, so that any store Spark can write serves): one row a segment, with
`shard, segment` (files in ascending doc_id order), `doc_ids` (in order), `n_tokens`, `id_bytes` (2 if the vocabulary
has at most 65,536 ids, else 4), `bounds` (an EliasFano blob of n_docs + 1 boundaries) and `ids` (raw little-endian).
A segment holds whole documents, at least one, and ends at the first boundary past SEGMENT tokens.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from varietywin.llm.elias_fano import EliasFano
from varietywin.llm.scratch import text_slices
from varietywin.llm.word_memo import word_memo

SEGMENT = 1 << 20
#: Starts of so many segments (under 10 MB) may be broadcast.
BROADCAST_SEGMENTS = 200_000
#: Documents read from a segment at a time.
READ_DOCS = 4096
STORE_SCHEMA = "shard int, segment int, doc_ids array<bigint>, n_tokens bigint, id_bytes int, bounds binary, ids binary"
READ_SCHEMA = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"


def _segment(shard: int, number: int, doc_ids: list, parts: list[bytes], id_bytes: int) -> dict:
    ends = np.cumsum([0, *(len(p) // 4 for p in parts)])
    ids = np.frombuffer(b"".join(parts), "<u4")
    return {"shard": shard, "segment": number, "doc_ids": doc_ids, "n_tokens": int(ends[-1]), "id_bytes": id_bytes, "bounds": EliasFano.encode(ends).to_bytes(), "ids": ids.astype("<u2" if id_bytes == 2 else "<u4").tobytes()}


_ARROW = pa.schema([("shard", pa.int32()), ("segment", pa.int32()), ("doc_ids", pa.list_(pa.int64())), ("n_tokens", pa.int64()), ("id_bytes", pa.int32()), ("bounds", pa.binary()), ("ids", pa.binary())])


def write_tokens(docs: DataFrame, path: str, tokenizer_path: str, end_id: int) -> None:
    """Encode every text (null: empty), append end_id, write segments under path in ascending doc_id order.

    Null doc_ids sort first; rows that repeat a doc_id are all written, one after the other. Extra columns are ignored.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = word_memo(tokenizer_path)
        id_bytes = 2 if max(memo.tokenizer.get_vocab_size() - 1, end_id) < 1 << 16 else 4
        end = np.array([end_id], "<u4").tobytes()
        shard, number, doc_ids, parts, size = TaskContext.get().partitionId(), 0, [], [], 0
        for batch in batches:
            texts = batch.column(1).to_pylist()
            ids = batch.column(0).to_pylist()
            for lo, hi in text_slices(texts):
                for doc_id, raw in zip(ids[lo:hi], memo.encode(texts[lo:hi])):
                    doc_ids.append(doc_id)
                    parts.append(raw + end)
                    size += len(raw) // 4 + 1
                    if size >= SEGMENT:
                        yield pa.RecordBatch.from_pylist([_segment(shard, number, doc_ids, parts, id_bytes)], _ARROW)
                        number, doc_ids, parts, size = number + 1, [], [], 0
        if doc_ids:
            yield pa.RecordBatch.from_pylist([_segment(shard, number, doc_ids, parts, id_bytes)], _ARROW)

    ordered = docs.select("doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    ordered.mapInArrow(encode, STORE_SCHEMA).write.parquet(path)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """One row per document from the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32.

    Boundaries are read from the compact form by select; no table of all of them is made.
    """
    store = spark.read.schema(STORE_SCHEMA).parquet(path)
    size = store.select("shard", "segment", "n_tokens")
    # One row a shard is all that the unpartitioned window sees.
    before = size.groupBy("shard").agg(F.sum("n_tokens").alias("n")).withColumn("shard_start", F.sum("n").over(Window.orderBy("shard")) - F.col("n")).drop("n")
    inside = Window.partitionBy("shard").orderBy("segment")
    starts = size.withColumn("base", F.sum("n_tokens").over(inside) - F.col("n_tokens")).join(before, "shard").select("shard", "segment", (F.col("base") + F.col("shard_start")).alias("base"))
    if size.count() <= BROADCAST_SEGMENTS:  # else the ids are shuffled to their starts
        starts = F.broadcast(starts)
    placed = store.join(starts, ["shard", "segment"]).select("base", "doc_ids", "id_bytes", "bounds", "ids")

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                base, doc_ids, id_bytes, bounds, raw = (batch.column(k)[i].as_py() for k in range(5))
                offsets = EliasFano.from_bytes(bounds)
                ids = np.frombuffer(raw, "<u2" if id_bytes == 2 else "<u4")
                for lo in range(0, len(doc_ids), READ_DOCS):
                    own = doc_ids[lo : lo + READ_DOCS]
                    at = [offsets.select(lo + k) for k in range(len(own) + 1)]
                    crc = [zlib.crc32(ids[a:b].astype("<u4")) for a, b in zip(at, at[1:])]
                    columns = [pa.array(own, pa.int64()), pa.array([base + a for a in at[:-1]], pa.int64()), pa.array([b - a for a, b in zip(at, at[1:])], pa.int64()), pa.array(crc, pa.int64())]
                    yield pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "n_tokens", "ids_crc32"])

    return placed.mapInArrow(decode, READ_SCHEMA)


def token_ids(spark: SparkSession, path: str, doc_id: int) -> list[list[int]]:
    """Ids of every row stored for a document: segments are skipped by their doc_ids, boundaries found by select."""
    out = []
    for row in spark.read.schema(STORE_SCHEMA).parquet(path).where(F.array_contains("doc_ids", doc_id)).select("doc_ids", "id_bytes", "bounds", "ids").toLocalIterator():
        offsets, ids = EliasFano.from_bytes(row.bounds), np.frombuffer(row.ids, "<u2" if row.id_bytes == 2 else "<u4")
        out += [ids[offsets.select(k) : offsets.select(k + 1)].tolist() for k, d in enumerate(row.doc_ids) if d == doc_id]
    return out
