"""Exact top-k inner products over a bit-sliced index.

Components are quantised to integers; a block of rows keeps, for each dimension, one bitmap per bit of the offset value
(an attribute slice). A query weighs every dimension by its own integer: each signed binary digit of the weight adds a
shifted slice (a negative digit the complemented one). Carry-save adders sum all of them into the slices of the score;
the top rows are chosen from the most significant slice downward, and rows still tied at the boundary after the last
slice are resolved by the smallest id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK_ROWS, QUERY_ROWS = 1 << 15, 512
#: Codes of a usable vector of d components are at most 2 ** 31 / sqrt(d) in size, so that every score fits 63 bits.
MOST_CODE = 2.0**31
CODES = "vec_id bigint, codes binary"
RESULT = "query_id bigint, query_codes bigint, vec_id bigint, score bigint"


def quantise(vectors: DataFrame, scale: int = 64) -> DataFrame:
    """(vec_id, codes): floor(scale * component) as little-endian 64-bit integers, for usable vectors.

    Null vectors, and those with a null or non-finite component, drop out; so do vectors with a code beyond 2 ** 31
    over the root of their length, whose scores a long might not hold; rows with a null vec_id too, as they can
    neither ask nor be named. Vectors of unequal length compare as if padded with zeros.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, codes = [], []
            for vec_id, vector in zip(batch.column(0).to_pylist(), batch.column(1)):
                if vec_id is None or not vector.is_valid or vector.values.null_count:
                    continue
                x = vector.values.to_numpy(zero_copy_only=False).astype(np.float64)
                code = np.floor(scale * x)
                if np.isfinite(code).all() and (np.abs(code) <= MOST_CODE / np.sqrt(max(1, len(code)))).all():
                    ids.append(vec_id)
                    codes.append(code.astype("<i8").tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(codes, pa.binary())], ["vec_id", "codes"])

    return vectors.select("vec_id", "embedding").mapInArrow(run, CODES)


def _bitmap(bits: np.ndarray, words: int) -> np.ndarray:
    out = np.zeros(words * 8, np.uint8)
    packed = np.packbits(bits, bitorder="little")
    out[: len(packed)] = packed
    return out.view("<u8")


class SlicedBlock:
    """Attribute slices of one block of rows, sorted by vec_id."""

    def __init__(self, vec_ids: np.ndarray, codes: np.ndarray):
        self.vec_ids, self.n = vec_ids, len(vec_ids)
        words = -(-self.n // 64)
        self.all = _bitmap(np.ones(self.n, np.uint8), words)
        self.low = codes.min(0) if codes.size else np.zeros(codes.shape[1], np.int64)
        offset = (codes - self.low).astype(np.uint64)
        self.width = [int(x).bit_length() for x in offset.max(0)] if codes.size else []
        self.first = np.cumsum([0, *self.width])
        planes = [_bitmap((offset[:, d] >> np.uint64(b) & np.uint64(1)).astype(np.uint8), words) for d, w in enumerate(self.width) for b in range(w)]
        plain = np.array(planes, "<u8").reshape(-1, words)
        self.slices = np.concatenate([plain, ~plain & self.all])
        self.flip = len(plain)

    def to_bytes(self) -> bytes:
        head = np.array([self.n, len(self.width), self.all.size], "<i8")
        parts = (head, self.vec_ids, self.low, np.array(self.width, "<i8"), self.slices[: self.flip])
        return b"".join(np.ascontiguousarray(p).tobytes() for p in parts)

    @classmethod
    def from_bytes(cls, raw: bytes) -> SlicedBlock:
        self = cls.__new__(cls)
        self.n, dims, words = np.frombuffer(raw, "<i8", 3).tolist()
        at = 24
        self.vec_ids = np.frombuffer(raw, "<i8", self.n, at)
        self.low = np.frombuffer(raw, "<i8", dims, at + 8 * self.n)
        self.width = np.frombuffer(raw, "<i8", dims, at + 8 * (self.n + dims)).tolist()
        self.first = np.cumsum([0, *self.width])
        self.flip = int(self.first[-1])
        self.all = _bitmap(np.ones(self.n, np.uint8), words)
        plain = np.frombuffer(raw, "<u8", -1, at + 8 * (self.n + 2 * dims)).reshape(self.flip, words)
        self.slices = np.concatenate([plain, ~plain & self.all])
        return self

    def score_slices(self, query: np.ndarray) -> tuple[list[np.ndarray], int]:
        """Slices of the inner product, least significant first, and the constant to add."""
        columns: dict[int, list[int]] = {}
        constant = int(sum(int(q) * int(m) for q, m in zip(query, self.low)))
        for d, q in enumerate(query.tolist()):
            place, w, at = 0, self.width[d], int(self.first[d])
            if not w:
                continue
            while q:  # signed digits, no two neighbours nonzero
                if q & 1:
                    digit = 2 - (q & 3)
                    q -= digit
                    start = at if digit > 0 else at + self.flip
                    if digit < 0:
                        constant -= ((1 << w) - 1) << place
                    for b in range(w):
                        columns.setdefault(place + b, []).append(start + b)
                q >>= 1
                place += 1
        out, carried, place = [], [], 0
        top = max(columns, default=-1)
        while place <= top or carried:
            rows = [self.slices[columns[place]]] if place in columns else []
            stack, carried = np.concatenate([*rows, *carried]) if rows or carried else None, []
            if stack is None:
                out.append(np.zeros_like(self.all))
                place += 1
                continue
            while len(stack) > 2:
                k = len(stack) // 3
                a, b, c = stack[:k], stack[k : 2 * k], stack[2 * k : 3 * k]
                half = a ^ b
                carried.append((a & b) | (half & c))
                stack = np.concatenate([half ^ c, stack[3 * k :]])
            if len(stack) == 2:
                carried.append((stack[0] & stack[1])[None])
                stack = stack[:1] ^ stack[1:]
            out.append(stack[0])
            place += 1
        return out, constant

    def top(self, query_id: int, query: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(vec_ids, scores) of the k best rows but those named query_id, ties to the smallest vec_id."""
        dims = len(self.width)
        query = query[:dims]
        slices, constant = self.score_slices(query)
        tied = self.all.copy()
        lo, hi = np.searchsorted(self.vec_ids, [query_id, query_id + 1])
        if hi > lo:
            own = np.zeros(self.n, np.uint8)
            own[lo:hi] = 1
            tied &= ~_bitmap(own, len(tied))
        sure, need = np.zeros_like(tied), k
        for s in reversed(slices):
            high = tied & s
            n = int(np.bitwise_count(high).sum())
            if n > need:
                tied = high
            else:
                sure, need, tied = sure | high, need - n, tied & ~s
                if not need:
                    break
        places = lambda x: np.flatnonzero(np.unpackbits(x.view(np.uint8), bitorder="little"))
        rows = np.concatenate([places(sure), places(tied)[:need]])
        scores = np.full(len(rows), constant & (1 << 64) - 1, np.uint64)  # parts may wrap round, scores fit
        for b, s in enumerate(slices[:64]):
            scores += (s[rows >> 6] >> (rows & 63).astype(np.uint64) & np.uint64(1)) << np.uint64(b)
        return self.vec_ids[rows], scores.view(np.int64)


def _matrix(codes: list[bytes]) -> np.ndarray:
    rows = [np.frombuffer(c, "<i8") for c in codes]
    out = np.zeros((len(rows), max(map(len, rows), default=0)), np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def build_index(codes: DataFrame, blocks: int) -> DataFrame:
    """One row a block: (rb, block binary). Rows are dealt by a hash of vec_id; repeated rows are all indexed."""

    def build(table: pa.Table) -> pa.Table:
        table = table.sort_by("vec_id")
        block = SlicedBlock(table["vec_id"].to_numpy().astype("<i8"), _matrix(table["codes"].to_pylist()))
        return pa.table({"rb": table["rb"][:1].cast(pa.int32()), "block": pa.array([block.to_bytes()], pa.binary())})

    keyed = codes.withColumn("rb", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    return keyed.groupBy("rb").applyInArrow(build, "rb int, block binary")


def search(codes: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score: the k best other rows of each query, exactly.

    codes and queries are stored (vec_id, codes) tables. A row is never its own candidate; rows that repeat a vec_id
    are each candidates of others and none of their own; equal query rows are answered once. Every tile (row block,
    query block) is a task of bounded size; k rows a query and block are shuffled.
    """
    spark = codes.sparkSession
    blocks = max(1, -(-codes.count() // BLOCK_ROWS))
    queries = queries.dropDuplicates(["vec_id", "codes"])
    query_blocks = max(1, -(-queries.count() // QUERY_ROWS))
    grid = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    index = build_index(codes, blocks).select("rb", grid(query_blocks).alias("qb"), "block")
    asked = queries.select(grid(blocks).alias("rb"), F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(query_blocks)).cast("int").alias("qb"), "vec_id", "codes", F.xxhash64("codes").alias("digest"))

    def tile(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[tuple] = []
        if len(left) and len(right):
            block = SlicedBlock.from_bytes(left["block"][0].as_py())
            for query_id, codes, digest in zip(right["vec_id"].to_pylist(), right["codes"].to_pylist(), right["digest"].to_pylist()):
                ids, scores = block.top(query_id, np.frombuffer(codes, "<i8"), k)
                out += [(query_id, digest, v, s) for v, s in zip(ids.tolist(), scores.tolist())]
        columns = zip(*out) if out else [[]] * 4
        return pa.table([pa.array(c, pa.int64()) for c in columns], names=["query_id", "query_codes", "vec_id", "score"])

    best = index.groupBy("rb", "qb").cogroup(asked.groupBy("rb", "qb")).applyInArrow(tile, RESULT)
    order = Window.partitionBy("query_id", "query_codes").orderBy(F.desc("score"), "vec_id")
    ranked = best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")
