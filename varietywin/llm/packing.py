"""Best-two-fit packing of token pieces into fixed-size sequences.

Pieces of one length are interchangeable, so the packing is planned on the histogram of lengths (capacity entries at
most, whatever the corpus) and runs of equal bins are made at once. Actual pieces take their places by rank within
their length; ranks are counted in salted parts, so one very common length is no single task.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from varietywin.llm.scratch import cut, text_slices
from varietywin.llm.word_memo import word_memo

PIECE_SCHEMA = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint"
PACKED_SCHEMA = PIECE_SCHEMA + ", sequence_id bigint, offset bigint"


def cut_pieces(docs: DataFrame, tokenizer_path: str, end_id: int, capacity: int) -> DataFrame:
    """Encode each text (null: empty) plus end_id; documents beyond capacity fall into capacity-sized pieces."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = word_memo(tokenizer_path)
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            texts = batch.column(1).to_pylist()
            ids = batch.column(0).to_pylist()
            for lo, hi in text_slices(texts):
                rows = ([], [], [], [], [])
                for doc_id, raw in zip(ids[lo:hi], memo.encode(texts[lo:hi])):
                    raw += end
                    for piece, at in enumerate(range(0, len(raw), 4 * capacity)):
                        part = raw[at : at + 4 * capacity]
                        for column, value in zip(rows, (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part))):
                            column.append(value)
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(r, k) for r, k in zip(rows, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select("doc_id", "text").mapInArrow(encode, PIECE_SCHEMA)


class _Lengths:
    """Counts by length with the largest available length below a bound."""

    def __init__(self, counts: dict[int, int], capacity: int):
        self.count = np.zeros(capacity + 1, np.int64)
        for length, n in counts.items():
            self.count[length] = n
        self.floor = np.zeros(capacity + 1, np.int64)
        self._refresh(1)

    def _refresh(self, start: int) -> None:
        lengths = np.where(self.count[start:] > 0, np.arange(start, len(self.count)), 0)
        lengths[0] = lengths[0] or self.floor[start - 1]
        self.floor[start:] = np.maximum.accumulate(lengths)

    def take(self, length: int, n: int = 1) -> None:
        self.count[length] -= n
        if self.count[length] == 0 or self.count[length] == -n:
            self._refresh(length)

    def give(self, length: int, n: int = 1) -> None:
        self.count[length] += n
        if self.count[length] == n:
            self._refresh(length)

    def best(self, room: int) -> int:
        return int(self.floor[room]) if room > 0 else 0

    def best_two(self, room: int) -> tuple[int, int]:
        """Available lengths a >= b with the largest sum within room (0, 0 if no two fit)."""
        if room < 2:
            return 0, 0
        a = np.flatnonzero(self.count[:room])
        a = a[2 * a >= self.floor[room - 1]] if len(a) else a
        if not len(a):
            return 0, 0
        limit = np.minimum(a, room - a)
        limit = np.where((limit == a) & (self.count[a] < 2), a - 1, limit)
        b = self.floor[limit]
        total = np.where(b > 0, a + b, 0)
        i = int(total.argmax())
        return (int(a[i]), int(b[i])) if total[i] else (0, 0)


def plan_bins(counts: dict[int, int], capacity: int) -> list[tuple[int, dict[int, int]]]:
    """[(number of equal bins, {length: pieces in each})]: best-two-fit, or plain greedy filling where that takes fewer."""
    plans = [_fill(counts, capacity, exchange) for exchange in (True, False)]
    return min(plans, key=lambda plan: sum(n for n, _ in plan))


def _fill(counts: dict[int, int], capacity: int, exchange: bool) -> list[tuple[int, dict[int, int]]]:
    """Bins filled one by one.

    A bin is filled greedily with the longest piece that fits; then, while it helps, its smallest piece gives way to
    the two unpacked pieces that fill the widened gap best. The same bin is repeated while every length it uses lasts,
    which is what filling bins one by one would do. At most sum(1 + capacity / length) steps.
    """
    lengths, plan = _Lengths(counts, capacity), []
    while first := lengths.best(capacity):
        bin_: dict[int, int] = {}
        room, length = capacity, first
        while length:
            lengths.take(length)
            bin_[length] = bin_.get(length, 0) + 1
            room -= length
            length = lengths.best(room)
        while exchange and room and sum(bin_.values()) > 1:
            smallest = min(bin_)
            a, b = lengths.best_two(room + smallest)
            if a + b <= smallest:
                break
            for x in (a, b):
                lengths.take(x)
                bin_[x] = bin_.get(x, 0) + 1
            lengths.give(smallest)
            bin_[smallest] -= 1
            bin_ = {k: n for k, n in bin_.items() if n}
            room -= a + b - smallest
        for x, n in bin_.items():
            lengths.give(x, n)
        repeat = min(int(lengths.count[x]) // n for x, n in bin_.items())
        for x, n in bin_.items():
            lengths.take(x, n * repeat)
        plan.append((repeat, dict(sorted(bin_.items(), reverse=True))))
    return plan


def _places(plan: list[tuple[int, dict[int, int]]]) -> dict[str, np.ndarray]:
    """Rank intervals of each length: (length, first rank) -> pieces per bin, first bin, offset of the first."""
    used: dict[int, int] = {}
    rows, first_bin = [], 0
    for repeat, bin_ in plan:
        offset = 0
        for length, each in bin_.items():
            rows.append((length, used.get(length, 0), each, first_bin, offset))
            used[length] = used.get(length, 0) + each * repeat
            offset += each * length
        first_bin += repeat
    rows.sort()
    table = np.array(rows, np.int64).reshape(-1, 5)
    return dict(zip(("length", "rank", "each", "bin", "offset"), table.T))


def pack(pieces: DataFrame, capacity: int) -> DataFrame:
    """Give every piece a sequence_id and an offset; pieces must be a stored table (it is read three times).

    No pieces give no rows. Repeated rows are packed as often as they occur. The order within a length is by doc_id,
    then piece; nulls first.
    """
    spark = pieces.sparkSession
    histogram = {int(r["length"]): int(r["n"]) for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    if not histogram:
        return spark.createDataFrame([], PACKED_SCHEMA)
    # Bounded by the capacity: see plan_bins.
    places = spark.sparkContext.broadcast(_places(plan_bins(histogram, capacity)))
    total = sum(histogram.values())
    salts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // 100_000))
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)).cast("int"))
    before = salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = before.withColumn("base", F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).drop("n")
    local = F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = salted.withColumn("local", local).join(before, ["length", "salt"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("local") + F.col("base")).alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = places.value
        keys = p["length"] << 48 | p["rank"]
        for batch in batches:
            length, rank = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            at = np.searchsorted(keys, length << 48 | rank, "right") - 1
            inside = rank - p["rank"][at]
            bins, slot = np.divmod(inside, p["each"][at])
            columns = [*batch.columns[:5], pa.array(p["bin"][at] + bins), pa.array(p["offset"][at] + slot * length)]
            yield pa.RecordBatch.from_arrays(columns, [*batch.schema.names[:5], "sequence_id", "offset"])

    return ranked.mapInArrow(place, PACKED_SCHEMA)


def pack_documents(docs: DataFrame, tokenizer_path: str, end_id: int = 1, capacity: int = 4096) -> DataFrame:
    """Encode, cut and pack whole documents."""
    return pack(cut(cut_pieces(docs, tokenizer_path, end_id, capacity), "pieces"), capacity)
