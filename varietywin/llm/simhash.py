"""SimHash near-duplicates, linked by bit-sliced comparison of fingerprints.

Fingerprints at most RADIUS bits apart agree in at least three of five bit blocks, so each distinct fingerprint enters
ten tables keyed by three blocks. Rows that share a key are compared vertically: one long integer per bit plane, the
plane shifted against itself, so that one exclusive-or compares every row with its s-th successor; carry-save counters
hold all distances at once, and a shift is abandoned once none is within the radius. Keys with very many distinct
fingerprints are cut into chunks whose pairs become tasks of their own.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from varietywin.llm.components import components
from varietywin.llm.scratch import cut

_EDGES = (0, 13, 26, 39, 52, 64)
_MASKS = [sum(((1 << _EDGES[k + 1]) - (1 << _EDGES[k])) for k in kept) for kept in combinations(range(5), 3)]
#: Distinct fingerprints under one key beyond which the key is cut into chunks.
CHUNK = 1024


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """64-bit SimHash of word shingles (ASCII letters lower-cased; fewer words: one shingle; none: zero)."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    h = xxhash.xxh64_intdigest
    hashes = np.fromiter((h(joined[a:b], 42) for a, b in zip(starts, ends[-n:].tolist())), np.uint64, n)
    total = np.zeros(64, np.int64)
    for at in range(0, n, 8192):
        part = hashes[at : at + 8192]
        total += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return sum(1 << i for i in np.flatnonzero(2 * total > n).tolist())


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, fp) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = [_signed(fingerprint(t.as_py(), shingle)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp, pa.int64())], ["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, fp bigint")


class _Sets:
    """Union-find with numpy roots."""

    def __init__(self, n: int):
        self.root = list(range(n))

    def find(self, i: int) -> int:
        root = self.root
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.find(i), self.find(j)
        self.root[max(i, j)] = min(i, j)
        return i != j


def _ones(x: int) -> list[int]:
    """Places of the set bits."""
    if not x:
        return []
    raw = np.frombuffer(x.to_bytes((x.bit_length() + 7) // 8, "little"), np.uint8)
    return np.flatnonzero(np.unpackbits(raw, bitorder="little")).tolist()


def close_pairs(fps: np.ndarray, run: np.ndarray, radius: int = 2) -> list[tuple[int, int]]:
    """A spanning set of the pairs within radius (at most 2) among rows of equal, consecutive run numbers."""
    n = len(fps)
    if n < 2:
        return []
    bits = np.unpackbits(fps.astype("<i8").view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    planes = [int.from_bytes(np.packbits(bits[:, b], bitorder="little").tobytes(), "little") for b in range(64)]
    sets, found = _Sets(n), []
    for s in range(1, n):
        same = run[s:] == run[:-s]
        if not same.any():
            break
        valid = int.from_bytes(np.packbits(same, bitorder="little").tobytes(), "little")
        ones = twos = over = 0
        alive = valid
        for b, plane in enumerate(planes):
            d = plane ^ (plane >> s)
            carry = ones & d
            ones ^= d
            over |= twos & carry
            twos ^= carry
            over |= (ones & twos) if radius == 2 else twos if radius == 1 else ones | twos
            if b & 7 == 7:
                alive = valid & ~over
                if not alive:
                    break
        for i in _ones(alive):
            if sets.join(i, i + s):
                found.append((i, i + s))
    return found


def _links(batches: Iterator[pa.RecordBatch], radius: int) -> Iterator[pa.RecordBatch]:
    """Batches sorted by (table, key, cell): links among rows that share all three. A run is held whole (2 CHUNK rows at most)."""
    rest = None
    for batch in batches:
        if not batch.num_rows:
            continue
        part = pa.Table.from_batches([batch])
        rest = part if rest is None else pa.concat_tables([rest, part])
        columns = [rest.column(k).to_numpy() for k in range(4)]
        new = np.ones(len(rest), bool)
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns[:3]])
        last = int(np.flatnonzero(new)[-1])
        yield _links_of(columns, new, last, radius)
        rest = rest.slice(last).combine_chunks()
    if rest is not None and len(rest):
        columns = [rest.column(k).to_numpy() for k in range(4)]
        new = np.zeros(len(rest), bool)
        new[0] = True
        yield _links_of(columns, new, len(rest), radius)


def _links_of(columns: list[np.ndarray], new: np.ndarray, until: int, radius: int) -> pa.RecordBatch:
    fps, run = columns[3][:until], np.cumsum(new[:until])
    sizes = np.bincount(run) if until else np.zeros(1, np.int64)
    each = sizes[run]
    pairs: list[tuple[int, int]] = []
    # Rows of runs of like length go together; a long run stands alone, so that shifts touch only rows that need them.
    for lo, hi in ((2, 8), (9, 64)):
        at = np.flatnonzero((each >= lo) & (each <= hi))
        for k in range(0, len(at), 1 << 16):
            edge = at[k : k + (1 << 16) + hi]
            pairs += [(int(edge[i]), int(edge[j])) for i, j in close_pairs(fps[edge], run[edge], radius)]
    for r in np.flatnonzero(sizes > 64).tolist():
        at = np.flatnonzero(run == r)
        pairs += [(int(at[i]), int(at[j])) for i, j in close_pairs(fps[at], run[at], radius)]
    a = np.array([fps[i] for i, _ in pairs], np.int64)
    b = np.array([fps[j] for _, j in pairs], np.int64)
    return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def link(distinct: DataFrame, radius: int = 2) -> DataFrame:
    """Links (a, b) that span every group of fingerprints within radius; distinct has one row a fingerprint in column fp."""
    keys = F.array(*(F.struct(F.lit(t).alias("table"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("key")) for t, m in enumerate(_MASKS)))
    rows = distinct.select("fp", F.explode(keys).alias("k")).select("k.table", "k.key", "fp")
    shared = rows.groupBy("table", "key").agg(F.count("*").alias("n")).where("n > 1")
    # Keys of one fingerprint drop out here; long ones get the cells (i, j) of a grid of chunks.
    rows = rows.join(shared, ["table", "key"])
    chunks = F.ceil(F.col("n") / CHUNK).cast("int")
    own = F.pmod(F.xxhash64("fp"), chunks).cast("int")
    grid = F.transform(F.sequence(F.lit(0), chunks - 1), lambda j: F.least(own, j) * chunks + F.greatest(own, j))
    cells = F.when(chunks > 1, F.filter(grid, lambda c: c != own * chunks + own)).otherwise(F.array(F.lit(0)))
    rows = rows.select("table", "key", F.explode(cells).alias("cell"), "fp")
    rows = rows.repartition("table", "key", "cell").sortWithinPartitions("table", "key", "cell")
    return rows.mapInArrow(lambda batches: _links(batches, radius), "a bigint, b bigint").distinct()


def simhash_components(docs: DataFrame, radius: int = 2, shingle: int = 3) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: the smallest doc_id reachable over links within radius.

    Null and empty texts have fingerprint zero and are linked like any other. Repeated rows each give a row; null
    doc_ids are members but never name a component unless it has no other. Extra columns are ignored.
    """
    rows = cut(fingerprints(docs, shingle), "fingerprints")
    distinct = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("rep")), "distinct")
    roots = components(link(distinct.select("fp"), radius))
    rooted = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "rep", F.coalesce("root", "fp").alias("root"))
    rooted = cut(rooted, "rooted")
    first = rooted.groupBy("root").agg(F.min("rep").alias("component_id"))
    named = cut(rooted.join(first, "root").select("fp", "component_id"), "named")
    return rows.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def simhash_dedup(docs: DataFrame, radius: int = 2, shingle: int = 3) -> DataFrame:
    """docs with one document of each component: the one with the smallest doc_id; rows that repeat it stay.

    Rows with a null doc_id cannot be told apart and stay.
    """
    keep = simhash_components(docs, radius, shingle).where("doc_id = component_id").select("doc_id").distinct()
    return docs.join(keep, "doc_id", "left_semi").select(docs.columns).unionByName(docs.where("doc_id is null"))
