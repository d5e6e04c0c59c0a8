"""Substring dedup on bytes: threshold-bounded Burrows-Wheeler repeats inside groups that share an anchor.

Every window of WINDOW bytes names an anchor: of the GRAM-byte strings inside it the one with the least hash (the last
of equals). Equal windows name equal anchors at the same place, so windows with one anchor form a segment, and only
segments whose anchors have equal hashes can hold a common window. Segments that occur twice as a whole are repeats at
once; what is left of a shared anchor, with one copy of each whole repeat, goes through suffix_bwt. Nothing else of the
corpus is compared, and both exchanges are packed (see packed).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from varietywin.llm import packed
from varietywin.llm.scratch import cut
from varietywin.llm.suffix_bwt import repeated_starts

GRAM = 32
#: Bytes that one transform takes in, unless a single anchor has more.
TRANSFORM_BYTES = 1_000_000
_FACTOR = 0x9E3779B97F4A7C15
_ANCHOR_SCHEMA = "bucket int, doc_ids binary, variants binary, lo binary, span binary, grams binary, left binary, right binary"
_ANSWER_SCHEMA = "shard int, open int, doc_ids binary, variants binary, lo binary, span binary, grams binary"
_SEGMENT_SCHEMA = "bucket int, doc_ids binary, variants binary, lo binary, span binary, grams binary, asks binary, bytes binary"
RESULT_SCHEMA = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string"
_TYPES = {"doc_ids": "<i8", "variants": "<i4", "lo": "<u4", "span": "<u4", "grams": "<u8", "left": "<u8", "right": "<u8", "asks": "u1"}


def _raw(text: str | None) -> bytes:
    return (text or "").encode("utf-8", "surrogatepass")


def _arrow(schema: str) -> pa.Schema:
    kinds = {"int": pa.int32(), "binary": pa.binary()}
    return pa.schema([(name, kinds[kind]) for name, kind in (f.split() for f in schema.split(", "))])


def _rows(rows: list[tuple], schema: str) -> pa.Table:
    arrow = _arrow(schema)
    return pa.table([pa.array(c, f.type) for c, f in zip(list(zip(*rows)) or [[]] * len(arrow), arrow)], schema=arrow)


def _flat(table: pa.Table, names: list[str]) -> dict[str, np.ndarray]:
    return {n: np.concatenate([packed.from_planes(x, _TYPES[n]) for x in table[n].to_pylist()] or [np.zeros(0, _TYPES[n])]) for n in names}


def segments(raw: np.ndarray, sizes: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(first window, last window, anchor place, anchor hash) of every segment in documents laid end to end.

    At most 2**24 bytes at a time.
    """
    n = len(raw)
    spread = packed.mixed(np.arange(1, 257, dtype=np.uint64))
    h, factor, size = spread[raw], _FACTOR, 1
    while size < GRAM:
        h = h[:-size] + np.uint64(factor) * h[size:]
        factor = factor * factor & (1 << 64) - 1
        size *= 2
    h = packed.mixed(h)
    place = np.arange(len(h), dtype=np.uint64)
    least = (h & np.uint64(~0xFFFFFF & (1 << 64) - 1)) | (np.uint64(0xFFFFFF) - place)
    wide, size = window - GRAM + 1, 1
    while 2 * size <= wide:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < wide:
        least = np.minimum(least[: len(least) - (wide - size)], least[wide - size :])
    anchor = (np.uint64(0xFFFFFF) - (least & np.uint64(0xFFFFFF))).astype(np.int64)
    ends = np.cumsum(sizes)
    valid = np.ones(n - window + 1, bool)
    step = np.zeros(n + 1, np.int32)
    np.add.at(step, np.maximum(ends - window + 1, ends - sizes), 1)
    np.add.at(step, ends, -1)
    valid = np.cumsum(step[: len(valid)]) == 0
    at = np.flatnonzero(valid)
    if not len(at):
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),)
    a = anchor[at]
    new = np.ones(len(at), bool)
    new[1:] = (a[1:] != a[:-1]) | (at[1:] != at[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(at)) - 1
    return at[first], at[last], a[first], h[a[first]]


def _pieces(ids: list, kinds: list, texts: list, window: int) -> Iterator[list[tuple]]:
    """Lists of (doc_id, variant, bytes, place in the document), 2 MB a list; longer documents in overlapping pieces."""
    most, out, held = 1 << 21, [], 0
    for d, v, text in zip(ids, kinds, texts):
        raw = _raw(text)
        for at in range(0, len(raw) - window + 1, most):
            part = raw[at : at + most + window - 1]
            out.append((d if d is not None else packed.NULL_ID, v, part, at))
            held += len(part)
            if held >= most:
                yield out
                out, held = [], 0
    if out:
        yield out


def _anchors(use: list[tuple], window: int, buckets: int) -> pa.Table:
    import xxhash

    doc_ids, variants = np.array([u[0] for u in use], np.int64), np.array([u[1] for u in use], np.int32)
    sizes, base = np.array([len(u[2]) for u in use], np.int64), np.array([u[3] for u in use], np.int64)
    joined = b"".join(u[2] for u in use)
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1]
    lo, hi, _, gram = segments(np.frombuffer(joined, np.uint8), sizes, window)
    digest = xxhash.xxh3_128_digest
    whole = np.frombuffer(b"".join([digest(joined[a:b]) for a, b in zip(lo.tolist(), (hi + window).tolist())]), "<u8").reshape(-1, 2)
    doc = np.searchsorted(starts, lo, "right") - 1
    rows = []
    for bucket, part in packed.parts_of(((gram >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)):
        d = doc[part]
        columns = (doc_ids[d], variants[d], (lo[part] - starts[d] + base[d]).astype(np.uint32), (hi[part] - lo[part]).astype(np.uint32), gram[part], whole[part, 0], whole[part, 1])
        rows.append((bucket, *map(packed.planes, columns)))
    return _rows(rows, _ANCHOR_SCHEMA)


def _answers(got: dict[str, np.ndarray], chosen: np.ndarray, open_: int, shards: int) -> list[tuple]:
    names = ("doc_ids", "variants", "lo", "span", "grams")
    c = {n: got[n][chosen] for n in names}
    return [(shard, open_, *(packed.planes(c[n][part]) for n in names)) for shard, part in packed.parts_of(packed.shard_numbers(c["doc_ids"], c["variants"], shards))]


def _sort_out(messages: pa.Table, shards: int) -> pa.Table:
    """Whole repeats (open 0); and where an anchor has more than one segment, all single ones and one of each repeat (open 1; grams' lowest bit tells which)."""
    got = _flat(messages, ["doc_ids", "variants", "lo", "span", "grams", "left", "right"])
    order = np.lexsort((got["lo"], got["doc_ids"], got["right"], got["left"], got["grams"]))
    g, a, b = got["grams"][order], got["left"][order], got["right"][order]
    n = len(order)
    if not n:
        return _rows([], _ANSWER_SCHEMA)
    new_gram, new = np.ones(n, bool), np.ones(n, bool)
    new_gram[1:] = g[1:] != g[:-1]
    new[1:] = new_gram[1:] | (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    gram_no, seg_no = np.cumsum(new_gram) - 1, np.cumsum(new) - 1
    copies = np.bincount(seg_no)[seg_no]
    kinds = np.bincount(gram_no[new])[gram_no]
    whole = order[copies > 1]
    look = (kinds > 1) & new
    got["grams"] = got["grams"] & np.uint64((1 << 64) - 2)
    out = _answers(got, whole, 0, shards)
    got["grams"][order] |= (copies == 1).astype(np.uint64)
    return _rows(out + _answers(got, order[look], 1, shards), _ANSWER_SCHEMA)


def _bring(docs: pa.Table, answers: pa.Table, window: int, buckets: int) -> pa.Table:
    """The bytes of the segments asked for, to the bucket of their anchor."""
    got = _flat(answers, ["doc_ids", "variants", "lo", "span", "grams"])
    texts = {(d if d is not None else packed.NULL_ID, v): i for i, (d, v) in enumerate(zip(docs["doc_id"].to_pylist(), docs["variant"].to_pylist()))}
    order = np.lexsort((got["variants"], got["doc_ids"]))
    got = {k: v[order] for k, v in got.items()}
    parts, last, raw = [], None, b""
    for d, v, lo, span in zip(*(got[k].tolist() for k in ("doc_ids", "variants", "lo", "span"))):
        if (d, v) != last:
            last, raw = (d, v), _raw(docs["text"][texts[d, v]].as_py())
        parts.append(raw[lo : lo + span + window])
    rows = []
    for bucket, part in packed.parts_of(((got["grams"] >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)):
        names = ("doc_ids", "variants", "lo", "span", "grams")
        asks = (got["grams"][part] & np.uint64(1)).astype(np.uint8)
        rows.append((bucket, *(packed.planes(got[n][part]) for n in names), packed.planes(asks), b"".join(parts[i] for i in part.tolist())))
    return _rows(rows, _SEGMENT_SCHEMA)


def _transform(messages: pa.Table, window: int, shards: int) -> pa.Table:
    """Runs of windows of single segments that start elsewhere too."""
    got = _flat(messages, ["doc_ids", "variants", "lo", "span", "grams", "asks"])
    joined = b"".join(messages["bytes"].to_pylist())
    sizes = got["span"].astype(np.int64) + window
    starts = np.concatenate(([0], np.cumsum(sizes)))[:-1]
    grams = got["grams"] & np.uint64((1 << 64) - 2)
    order = np.argsort(grams, kind="stable")
    found = {k: [] for k in ("doc", "lo", "span")}
    batch: list[int] = []
    held = 0

    def flush() -> None:
        strings = [joined[starts[i] : starts[i] + sizes[i]] for i in batch]
        for i, at in zip(batch, repeated_starts(strings, window)):
            if got["asks"][i] and len(at):
                cuts = np.flatnonzero(np.diff(at) > 1)
                first, last = at[np.append(0, cuts + 1)], at[np.append(cuts, len(at) - 1)]
                found["doc"] += [i] * len(first)
                found["lo"] += (first + int(got["lo"][i])).tolist()
                found["span"] += (last - first).tolist()

    for k, i in enumerate(order.tolist()):
        if batch and held >= TRANSFORM_BYTES and grams[i] != grams[order[k - 1]]:
            flush()
            batch, held = [], 0
        batch.append(i)
        held += int(sizes[i])
    if batch:
        flush()
    doc = np.array(found["doc"], np.int64)
    out = {"doc_ids": got["doc_ids"][doc], "variants": got["variants"][doc], "lo": np.array(found["lo"], np.uint32), "span": np.array(found["span"], np.uint32), "grams": np.zeros(len(doc), np.uint64)}
    return _rows(_answers(out, np.arange(len(doc)), 0, shards), _ANSWER_SCHEMA)


def repeated_runs(docs: DataFrame, window: int) -> tuple[DataFrame, int]:
    """Answers by shard: runs of window starts (lo, lo + span) that also start anywhere else; docs as of packed.numbered."""
    spark = docs.sparkSession
    buckets = shards = packed.parts(docs)

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, kinds, texts = (batch.column(k).to_pylist() for k in range(3))
            for use in _pieces(ids, kinds, texts, window):
                yield from _anchors(use, window, buckets).to_batches()

    sorted_out = docs.mapInArrow(anchors, _ANCHOR_SCHEMA).groupBy("bucket").applyInArrow(lambda t: _sort_out(t, shards), _ANSWER_SCHEMA)
    sorted_out = cut(sorted_out, "anchors")
    asked = packed.by_shard(docs, sorted_out.where("open = 1"), shards, lambda d, a: _bring(d, a, window, buckets), _SEGMENT_SCHEMA)
    more = cut(asked.groupBy("bucket").applyInArrow(lambda t: _transform(t, window, shards), _ANSWER_SCHEMA), "runs")
    return sorted_out.where("open = 0").unionByName(more), shards


def _runs(answers: pa.Table) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray]]:
    got = _flat(answers, ["doc_ids", "variants", "lo", "span"])
    order = np.lexsort((got["lo"], got["variants"], got["doc_ids"]))
    d, v = got["doc_ids"][order], got["variants"][order]
    lo = got["lo"][order].astype(np.int64)
    hi = lo + got["span"][order]
    ends = np.append(np.flatnonzero((d[1:] != d[:-1]) | (v[1:] != v[:-1])) + 1, len(d))
    out, a = {}, 0
    for b in ends.tolist():
        if b > a:
            out[int(d[a]), int(v[a])] = (lo[a:b], hi[a:b])
        a = b
    return out


def repeated_bytes(docs: DataFrame, window: int = 200) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256: bytes in a window that also starts anywhere else go.

    Null texts are empty; texts shorter than the window keep all. Rows that repeat a doc_id are separate documents, so
    that equal long rows lose all they have. Null doc_ids are documents too. Extra columns are ignored.
    """
    docs = packed.numbered(docs)
    runs, shards = repeated_runs(docs, window)

    def judge(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        found, rows = _runs(answers), []
        for doc_id, variant, text in zip(*(key_docs[c].to_pylist() for c in ("doc_id", "variant", "text"))):
            raw = _raw(text)
            run = found.get((doc_id if doc_id is not None else packed.NULL_ID, variant))
            kept, removed, spans = hashlib.sha256(), 0, 0
            if run is None:
                kept.update(raw)
            else:
                done = 0
                for lo, hi in zip(run[0].tolist(), (run[1] + window).tolist()):
                    if lo > done or not spans:
                        kept.update(raw[done:lo])
                        spans += 1
                        removed += hi - lo
                        done = hi
                    elif hi > done:
                        removed += hi - done
                        done = hi
                kept.update(raw[done:])
            rows.append((doc_id, len(raw), removed, spans, kept.hexdigest()))
        kinds = (pa.int64(),) * 4 + (pa.string(),)
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 5, kinds)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return packed.by_shard(docs, runs, shards, judge, RESULT_SCHEMA)
