"""Near copies: documents whose sets of word shingles have a Jaccard similarity of NUM / DEN or more.

Two such sets share one of the first n - ceil(n * NUM / DEN) + 1 shingles in hash order: those are the block keys of sets
of up to SMALL shingles, and no pair is missed by them. Larger sets, and small ones within their reach, have KEYS least
hashes under as many mixes as keys: two sets at the limit share none of them once in DEN ** KEYS (2.4e8) pairs, and the
keys of a document do not grow with its length. Rows under one key are compared by size and, bit-sliced, by SimHash fingerprint: a radius of
26 of 64 bits is five standard deviations beyond what sets at the limit differ by. Every candidate is then verified by
the exact sizes of both sets' meet and union. First a chain of candidates a key is verified. Then rows that have a
candidate outside their component bring their sets to the key, which counts all meets at once as a product of incidence
matrices and gives a spanning set of links: no group, linked or only similar, ever brings its pairs as rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from varietywin.llm import packed
from varietywin.llm.components import components
from varietywin.llm.scratch import cut, text_slices
from varietywin.llm.simhash import CHUNK, _ones, _Sets

NUM, DEN = 4, 5
RADIUS, SHINGLE = 26, 5
KEYS, SMALL = 12, 56
_SET_SCHEMA = "doc_id bigint, node bigint, n int, fp bigint, tokens array<bigint>"


def shingle_set(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of word shingles (ASCII letters lower-cased; fewer words: one shingle; none: an empty one)."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.array([xxhash.xxh64_intdigest(b"", 42)], np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    h = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((h(joined[a:b], 42) for a, b in zip(starts, ends[-n:].tolist())), np.uint64, n))


def _fingerprint(hashes: np.ndarray) -> int:
    total = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 8192):
        part = hashes[at : at + 8192]
        total += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > len(hashes), bitorder="little").view("<i8")[0])


def block_keys(hashes: np.ndarray) -> np.ndarray:
    """Keys of a sorted shingle set, one of which every near copy shares."""
    n = len(hashes)
    prefix = hashes[: n - (NUM * n + DEN - 1) // DEN + 1] if n <= SMALL else hashes[:0]
    if DEN * n < NUM * SMALL:
        return prefix
    seeds = packed.mixed(np.arange(1, KEYS + 1, dtype=np.uint64))
    least = np.full(KEYS, ~np.uint64(0))
    for at in range(0, n, 8192):
        v = (hashes[None, at : at + 8192] ^ seeds[:, None]) * np.uint64(0x9E3779B97F4A7C15)
        least = np.minimum(least, (v ^ (v >> np.uint64(29))).min(axis=1))
    return np.concatenate([prefix, packed.mixed(least ^ seeds[::-1])])


def _sets(docs: DataFrame, shingle: int, prefix: bool) -> DataFrame:
    """Each row's node (equal sets: one node), size, fingerprint and shingles: all, or block keys (prefix)."""
    import xxhash

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for lo, hi in text_slices(texts, 2_000_000):
                sets = [shingle_set(t, shingle) for t in texts[lo:hi]]
                nodes = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
                tokens = [block_keys(s) if prefix else s for s in sets]
                edges = np.cumsum([0, *map(len, tokens)]).astype(np.int32)
                flat = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(np.concatenate(tokens).view(np.int64)))
                fps = pa.array([_fingerprint(s) for s in sets] if prefix else [0] * len(sets), pa.int64())
                columns = [batch.column(0).slice(lo, hi - lo), pa.array(nodes), pa.array(list(map(len, sets)), pa.int32()), fps, flat]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "node", "n", "fp", "tokens"])

    return docs.select("doc_id", "text").mapInArrow(run, _SET_SCHEMA)


def close(fps: np.ndarray, radius: int, may: Callable[[int], np.ndarray]) -> Iterator[tuple[int, list[int]]]:
    """(s, places i) with rows i and i + s at most radius (below 32) bits apart, among those that may(s) marks; ends once it gives None."""
    n = len(fps)
    bits = np.unpackbits(fps.astype("<i8").view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    planes = [int.from_bytes(np.packbits(bits[:, b], bitorder="little").tobytes(), "little") for b in range(64)]
    for s in range(1, n):
        marked = may(s)
        if marked is None:
            return
        if not marked.any():
            continue
        alive = int.from_bytes(np.packbits(marked, bitorder="little").tobytes(), "little")
        count, over = [0] * 5, 0
        for b, plane in enumerate(planes):
            carry = plane ^ (plane >> s)
            for k in range(5):
                count[k], carry = count[k] ^ carry, count[k] & carry
                if not carry:
                    break
            over |= carry
            if b & 7 == 7 and b >= radius:
                more, equal = 0, -1  # counts above radius, from the highest bit down
                for k in (4, 3, 2, 1, 0):
                    if radius >> k & 1:
                        equal &= count[k]
                    else:
                        more |= equal & count[k]
                        equal &= ~count[k]
                alive &= ~(over | more)
                if not alive:
                    break
        yield s, _ones(alive)


def _found(columns: list[np.ndarray], run: np.ndarray, radius: int) -> Iterator[tuple[int, list[int]]]:
    """(s, places i): rows i and i + s are candidates, of equal, consecutive run numbers and different roots."""
    fps, sizes, roots = columns
    sizes = sizes.astype(np.int64)

    def may(s: int) -> np.ndarray | None:
        same = run[s:] == run[:-s]
        if not same.any():
            return None
        a, b = sizes[s:], sizes[:-s]
        return same & (DEN * np.minimum(a, b) >= NUM * np.maximum(a, b)) & (roots[s:] != roots[:-s])

    return close(fps, radius, may)


def _over_runs(batches: Iterator[pa.RecordBatch], radius: int, judge: Callable[[pa.Table, Iterator], pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """judge(rows, [(places, candidates among them)]) of batches sorted by (token, cell). A run is held whole (2 CHUNK rows at most)."""
    rest = None

    def parts(table: pa.Table) -> Iterator[tuple[np.ndarray, Iterator]]:
        token, cell, _, fp, n, root = (table.column(k).to_numpy() for k in range(6))
        new = np.ones(len(token), bool)
        new[1:] = (token[1:] != token[:-1]) | (cell[1:] != cell[:-1])
        first = np.flatnonzero(new)
        count = np.diff(np.append(first, len(token)))
        mixed = np.minimum.reduceat(root, first) != np.maximum.reduceat(root, first)  # a run of one root has nothing to find
        run = np.cumsum(new) - 1
        own = lambda part: (part, _found([fp[part], n[part], root[part]], run[part], radius))
        for lo, hi in ((2, 8), (9, 64)):  # runs of like length go together, so that shifts touch only rows that need them
            at = np.flatnonzero(((count >= lo) & (count <= hi) & mixed)[run])
            for k in range(0, len(at), 1 << 16):
                yield own(at[k : k + (1 << 16) + hi])
        for r in np.flatnonzero((count > 64) & mixed).tolist():
            yield own(np.arange(first[r], first[r] + count[r]))

    for batch in batches:
        if not batch.num_rows:
            continue
        part = pa.Table.from_batches([batch])
        rest = part if rest is None else pa.concat_tables([rest, part])
        token, cell = rest.column(0).to_numpy(), rest.column(1).to_numpy()
        last = int(np.flatnonzero((token != token[-1]) | (cell != cell[-1]))[-1]) + 1 if (token[0], cell[0]) != (token[-1], cell[-1]) else 0
        if last:
            head = rest.slice(0, last)
            yield judge(head, parts(head))
            rest = rest.slice(last).combine_chunks()
    if rest is not None and len(rest):
        yield judge(rest, parts(rest))


def _chained(rows: pa.Table, parts: Iterator) -> pa.RecordBatch:
    """A spanning set of the candidates of every run."""
    node, pairs = rows.column(2).to_numpy(), []
    for part, found in parts:
        sets = _Sets(len(part))
        pairs += [(part[i], part[i + s]) for s, places in found for i in places if sets.join(i, i + s)]
    i, j = np.array(pairs, np.int64).reshape(-1, 2).T
    a, b = np.minimum(node[i], node[j]), np.maximum(node[i], node[j])
    return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def _open_rows(rows: pa.Table, parts: Iterator) -> pa.RecordBatch:
    """Rows that have a candidate of another root in their run, once each."""
    marked = np.zeros(len(rows), bool)
    for part, found in parts:
        for s, places in found:
            at = np.asarray(places, np.int64)
            marked[part[at]] = marked[part[at + s]] = True
    chosen = np.flatnonzero(marked)
    return pa.RecordBatch.from_arrays([rows.column(k).combine_chunks().take(pa.array(chosen)) for k in (0, 1, 2, 5)], ["token", "cell", "node", "root"])


#: Cells of a dense incidence block.
DENSE = 1 << 24


def _spanned(rows: pa.Table) -> pa.Table:
    """Links (a, b) that span the components of near copies among the sets of one run."""
    node, lists = rows["node"].to_numpy(), rows["tokens"].combine_chunks()
    sizes = np.diff(lists.offsets.to_numpy()).astype(np.int64)
    r = len(node)
    owner, token = np.repeat(np.arange(r), sizes), lists.flatten().to_numpy()
    _, column, times = np.unique(token, return_inverse=True, return_counts=True)
    shared = times[column] > 1
    column = (np.cumsum(times > 1) - 1)[column[shared]]
    by = np.argsort(column, kind="stable")
    owner, column = owner[shared][by], column[by]
    linked, width = np.zeros((r, r), bool), max(64, DENSE // r)
    for lo in range(0, r, max(1, DENSE // r)):
        hi = min(r, lo + max(1, DENSE // r))
        meet = np.zeros((hi - lo, r), np.float32)
        for first in range(0, int(column[-1]) + 1 if len(column) else 0, width):
            a, b = np.searchsorted(column, [first, first + width])
            block = np.zeros((r, width), np.float32)
            block[owner[a:b], column[a:b] - first] = 1
            meet += block[lo:hi] @ block.T
        # Sizes are below 2 ** 24 / NUM, so that these sums are exact.
        linked[lo:hi] = (DEN + NUM) * meet >= NUM * (sizes[lo:hi, None] + sizes[None]).astype(np.float64)
    label, before = np.arange(r), None
    while before is None or (label != before).any():
        before = label
        label = np.array([before[linked[i]].min(initial=before[i]) for i in range(r)])
        label = label[label]
    other = np.flatnonzero(label != np.arange(r))
    return pa.table({"a": pa.array(node[label[other]]), "b": pa.array(node[other])})


def _keyed(distinct: DataFrame) -> DataFrame:
    """(token, cell, node, fp, n) of tokens that more nodes have; the rows of long ones in the cells (i, j) of a grid of chunks."""
    rows = distinct.select(F.explode("tokens").alias("token"), "node", "fp", "n")
    shared = rows.groupBy("token").agg(F.count("*").alias("many")).where("many > 1")
    rows = rows.join(shared, "token")
    chunks = F.ceil(F.col("many") / CHUNK).cast("int")
    own = F.pmod(F.xxhash64("node"), chunks).cast("int")
    grid = F.transform(F.sequence(F.lit(0), chunks - 1), lambda j: F.least(own, j) * chunks + F.greatest(own, j))
    cells = F.when(chunks > 1, F.filter(grid, lambda c: c != own * chunks + own)).otherwise(F.array(F.lit(0)))
    return rows.select("token", F.explode(cells).alias("cell"), "node", "fp", "n")


def _sets_of(docs: DataFrame, distinct: DataFrame, nodes: DataFrame, shingle: int) -> DataFrame:
    """(node, tokens) of the nodes, made again from their documents alone."""
    nodes = cut(nodes, "candidate-nodes")
    ids = distinct.join(nodes, "node").select(F.col("rep").alias("doc_id")).distinct()
    some = docs.join(ids, "doc_id", "left_semi").select("doc_id", "text").unionByName(docs.where("doc_id is null").select("doc_id", "text"))
    sets = _sets(some, shingle, False).select("node", "tokens").join(nodes, "node", "left_semi")
    return cut(sets.dropDuplicates(["node"]), "candidate-sets")


def _verified(docs: DataFrame, distinct: DataFrame, pairs: DataFrame, shingle: int) -> DataFrame:
    """The pairs whose sets are at NUM / DEN or more."""
    sets = _sets_of(docs, distinct, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), shingle)
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("tokens").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("tokens").alias("y")), "b")
    meet = F.size(F.array_intersect("x", "y"))
    return both.where(DEN * meet >= NUM * (F.size("x") + F.size("y") - meet)).select("a", "b")


def near_dedup(docs: DataFrame, radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """docs with one document of each component of near copies: the one with the smallest doc_id; rows that repeat it stay.

    Documents without a word are copies of each other. Rows with a null doc_id link others, cannot be told apart and stay.
    """
    spark = docs.sparkSession
    rows = cut(_sets(docs, shingle, True), "shingle-prefixes")
    distinct = cut(rows.groupBy("node").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("tokens").alias("tokens")), "distinct-sets")
    keyed = cut(_keyed(distinct), "keyed")

    def over(rooted: DataFrame, judge: Callable, schema: str) -> DataFrame:
        rooted = rooted.select("token", "cell", "node", "fp", "n", "root").repartition("token", "cell").sortWithinPartitions("token", "cell")
        return rooted.mapInArrow(lambda batches: _over_runs(batches, radius, judge), schema)

    tried = cut(over(keyed.withColumn("root", F.col("node")), _chained, "a bigint, b bigint").distinct(), "chained")
    links = cut(_verified(docs, distinct, tried, shingle), "near-links")
    roots = components(links).withColumnRenamed("root", "found")
    rooted = keyed.join(roots, "node", "left").withColumn("root", F.coalesce("found", "node"))
    left = cut(over(rooted, _open_rows, "token bigint, cell int, node bigint, root bigint"), "open-rows")
    sets = _sets_of(docs, distinct, left.select("node").distinct(), shingle)
    more = left.join(sets, "node").groupBy("token", "cell").applyInArrow(_spanned, "a bigint, b bigint")
    links = cut(links.unionByName(more.distinct()), "near-links")
    named = distinct.select("node", "rep").join(components(links), "node", "left").select(F.coalesce("root", "node").alias("root"), "rep")
    keep = named.groupBy("root").agg(F.min("rep").alias("doc_id")).where("doc_id is not null").select("doc_id").distinct()
    return docs.join(cut(keep, "kept"), "doc_id", "left_semi").select(docs.columns).unionByName(docs.where("doc_id is null"))
