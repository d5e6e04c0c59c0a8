"""Line dedup by an exact set-similarity join over line tokens.

A line is the set of its words. It goes if an earlier line of the input (by doc_id, then place) has a Jaccard
similarity of at least NUM / DEN with it. Equal lines are settled first by a hash of the line. Each line that is left
orders its tokens by rarity (from hashed counts over all lines, a table of fixed size), and its prefix tokens find
partners; length, positional and parity-bitmap filters leave few candidates, which are verified on the words.
A line needs one partner only: each bucket first offers its nearest few, and lines that fail with those but had more
are joined again with all of theirs. So a group of like lines makes no square of pairs, and no link is lost.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from varietywin.llm import packed
from varietywin.llm.scratch import cut, text_slices
from varietywin.llm.word_memo import forget

NUM, DEN = 4, 5
#: Hashed token counts: so many bits of the hash, in so many parts.
COUNT_BITS, COUNT_PARTS = 18, 16
#: Candidates that a bucket offers a line at first.
OFFERED = 2
#: So many lines left open may be broadcast by their marks (under 4 MB); more are asked for in the buckets of their tokens.
BROADCAST_LINES = 400_000
#: Bits by which documents without an asked line are told before the shuffle of the texts (2 MB, whatever the corpus).
ASKED_BITS = 1 << 24
_KEY = ("doc_ids", "variants", "lines")
_LINE_SCHEMA = "bucket int, doc_ids binary, variants binary, lines binary, one binary, two binary"
_POST_SCHEMA = "bucket int, doc_ids binary, variants binary, lines binary, codes binary, sizes binary, places binary, one binary, two binary"
_GONE_SCHEMA = "shard int, doc_ids binary, variants binary, lines binary"
_ASK_SCHEMA = "shard int, doc_ids binary, variants binary, lines binary, pairs binary, later binary, more binary"
_VERIFY_SCHEMA = "bucket int, doc_ids binary, variants binary, lines binary, pairs binary, later binary, more binary, ends binary, words binary"
_TYPES = {"doc_ids": "<i8", "variants": "<i4", "lines": "<u4", "one": "<u8", "two": "<u8", "codes": "<u4", "sizes": "<u4", "places": "<u4", "pairs": "<u8", "later": "u1", "more": "u1", "ends": "<i8"}
RESULT_SCHEMA = "doc_id bigint, n_lines bigint, n_removed bigint, kept_sha256 string"


def _pack(to: np.ndarray, columns: dict[str, np.ndarray], schema: str) -> pa.Table:
    """One row for each value of to; columns in the schema's order."""
    names = [f.split()[0] for f in schema.split(", ")][1:]
    rows = [(key, *(packed.planes(columns[n][part].astype(_TYPES[n])) for n in names)) for key, part in packed.parts_of(to)]
    fields = pa.schema([(f.split()[0], pa.int32() if f.endswith(" int") else pa.binary()) for f in schema.split(", ")])
    return pa.table([pa.array(c, f.type) for c, f in zip(list(zip(*rows)) or [[]] * len(fields), fields)], schema=fields)


def _open(table: pa.Table, *names: str) -> dict[str, np.ndarray]:
    return {n: np.concatenate([packed.from_planes(x, _TYPES[n]) for x in table[n].to_pylist()] or [np.zeros(0, _TYPES[n])]) for n in names}


#: Masks of the lowest so many bytes.
_MASKS = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def _word_hashes(buffer: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the words of a buffer that goes on for 16 bytes behind the last of them and has whole eights.

    Up to 16 bytes a word is its first and its last eight bytes and its length, mixed; longer ones are hashed one by one.
    """
    import xxhash

    eights = np.frombuffer(buffer, "<u8")

    def eight(at: np.ndarray) -> np.ndarray:
        whole, bits = at >> 3, (at & 7).astype(np.uint64) << np.uint64(3)
        return eights[whole] >> bits | eights[whole + 1] << np.uint64(1) << (np.uint64(63) - bits)

    sizes = ends - starts
    out = packed.mixed((eight(starts) & _MASKS[np.minimum(sizes, 8)]) + sizes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    over = np.flatnonzero(sizes > 8)
    out[over] = packed.mixed(out[over] ^ eight(ends[over] - 8))
    for k in np.flatnonzero(sizes > 16).tolist():
        out[k] = xxhash.xxh3_64_intdigest(buffer[starts[k] : ends[k]])
    return out


class _Lines:
    """Hashes of the words of lines, repeats included: of all lines with a word but those in dropped, or only of those in chosen."""

    def __init__(self, ids: list, kinds: list, texts: list, dropped: dict[tuple[int, int], set[int]], chosen: dict[tuple[int, int], set[int]] | None = None):
        raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        body = b"\n".join((b"", *raw, b""))
        self.buffer = body + bytes(24 - len(body) % 8)
        letters = np.frombuffer(self.buffer, np.uint8, len(body))
        feeds = np.flatnonzero(letters == 10)
        space = (letters == 32) | (letters - np.uint8(9) < 5)  # as bytes.split() has it
        edges = np.flatnonzero(space[1:] != space[:-1]) + 1
        starts, ends = edges[::2], edges[1::2]
        counts = np.diff(np.searchsorted(starts, feeds))
        text_ends = np.cumsum([len(r) + 1 for r in raw])
        doc = np.searchsorted(text_ends, feeds[:-1], side="right")
        firsts = np.searchsorted(doc, np.arange(len(raw)))  # the first line of each text
        taken = counts > 0
        asked = dropped if chosen is None else chosen
        named = np.zeros(len(counts), bool)
        for i, key in enumerate(zip(ids, kinds)):
            if key in asked:
                named[firsts[i] + np.fromiter(asked[key], np.int64)] = True
        taken &= ~named if chosen is None else named
        words = np.repeat(taken, counts)
        self.hashes = _word_hashes(self.buffer, starts[words], ends[words])
        self.counts = counts[taken]
        self.begins, self.ends = feeds[:-1][taken] + 1, feeds[1:][taken]
        at = doc[taken]
        self.key = {"doc_ids": np.array(ids, np.int64)[at], "variants": np.array(kinds, np.int32)[at], "lines": (np.arange(len(counts)) - firsts[doc])[taken].astype(np.uint32)}


def _distinct(hashes: np.ndarray, counts: np.ndarray, steps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of each line once: line number, rarity and upper hash in one integer, ascending; and how many there are by line.

    Upper hashes that collide inside a line stay apart as repeats.
    """

    def codes(number: np.ndarray, hashes: np.ndarray) -> np.ndarray:
        rare = steps[(hashes >> np.uint64(64 - COUNT_BITS)).astype(np.int64)].astype(np.uint64)
        return np.sort(number << np.uint64(48) | rare << np.uint64(42) | hashes >> np.uint64(22))

    def by_line(ordered: np.ndarray, new: np.ndarray) -> np.ndarray:
        return np.bincount((ordered[new] >> np.uint64(48)).astype(np.int64), minlength=len(counts))

    number = np.repeat(np.arange(len(counts), dtype=np.uint64), counts)
    code, lower = codes(number, hashes), np.sort(number << np.uint64(48) | hashes & np.uint64((1 << 48) - 1))
    new, other = (np.append(True, x[1:] != x[:-1]) for x in (code, lower))
    sizes = by_line(code, new)
    if (sizes == by_line(lower, other)).all():
        return code[new], sizes
    order = np.lexsort((hashes, number))
    number, hashes = number[order], hashes[order]
    new = np.append(True, (number[1:] != number[:-1]) | (hashes[1:] != hashes[:-1]))
    return codes(number[new], hashes[new]), np.bincount(number[new].astype(np.int64), minlength=len(counts))


def _ids(column: list) -> list[int]:
    return [packed.NULL_ID if d is None else d for d in column]


def _survey(docs: DataFrame, buckets: int) -> DataFrame:
    """Hashes of all lines by bucket, and hashed token counts (negative buckets), in one pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        whole = xxhash.xxh3_128_digest
        forget()
        counts = np.zeros(1 << COUNT_BITS, np.int64)
        for batch in batches:
            ids, kinds, texts = _ids(batch.column(0).to_pylist()), batch.column(1).to_pylist(), batch.column(2).to_pylist()
            for lo, hi in text_slices(texts, 2_000_000):
                lines = _Lines(ids[lo:hi], kinds[lo:hi], texts[lo:hi], {})
                counts += np.bincount((lines.hashes >> np.uint64(64 - COUNT_BITS)).astype(np.int64), minlength=1 << COUNT_BITS)
                digests = [whole(lines.buffer[a:b]) for a, b in zip(lines.begins.tolist(), lines.ends.tolist())]
                hashed = np.frombuffer(b"".join(digests), "<u8").reshape(-1, 2)
                columns = lines.key | {"one": hashed[:, 0], "two": hashed[:, 1]}
                yield from _pack((hashed[:, 0] % np.uint64(buckets)).astype(np.int64), columns, _LINE_SCHEMA).to_batches()
        if counts.any():
            empty = [b""] * COUNT_PARTS
            parts = [packed.planes(p) for p in np.split(counts, COUNT_PARTS)]
            numbers = pa.array(list(range(-COUNT_PARTS, 0)), pa.int32())
            columns = [numbers, *(pa.array(c, pa.binary()) for c in (empty, empty, empty, parts, empty))]
            yield pa.RecordBatch.from_arrays(columns, [f.split()[0] for f in _LINE_SCHEMA.split(", ")])

    return docs.mapInArrow(run, _LINE_SCHEMA)


def _rarity(spark: SparkSession, survey: DataFrame):
    """Hashed token counts on a scale of 64 steps, broadcast: 2**COUNT_BITS bytes, whatever the corpus."""

    def total(table: pa.Table) -> pa.Table:
        sums = sum(packed.from_planes(x, "<i8") for x in table["one"].to_pylist())
        return pa.table([table["bucket"][:1], pa.array([packed.planes(sums)], pa.binary())], names=["bucket", "one"])

    rows = survey.where("bucket < 0").select("bucket", "one").groupBy("bucket").applyInArrow(total, "bucket int, one binary").collect()
    counts = np.zeros((COUNT_PARTS, (1 << COUNT_BITS) // COUNT_PARTS), np.int64)
    for row in rows:
        counts[row["bucket"]] = packed.from_planes(bytes(row["one"]), "<i8")
    steps = np.minimum(np.log2(np.maximum(counts.ravel(), 1)) * 2, 63).astype(np.uint8)
    return spark.sparkContext.broadcast(steps)


def _repeats(table: pa.Table, shards: int) -> pa.Table:
    """Lines that an earlier line equals, byte for byte."""
    got = _open(table, *_KEY, "one", "two")
    order = np.lexsort((got["lines"], got["variants"], got["doc_ids"], got["two"], got["one"]))
    a, b = got["one"][order], got["two"][order]
    later = np.zeros(len(order), bool)
    later[1:] = (a[1:] == a[:-1]) & (b[1:] == b[:-1])
    return _gone({n: got[n][order[later]] for n in _KEY}, shards)


def _gone(key: dict[str, np.ndarray], shards: int) -> pa.Table:
    return _pack(packed.shard_numbers(key["doc_ids"], key["variants"], shards), key, _GONE_SCHEMA)


def _open_lines(verified: DataFrame, shards: int) -> DataFrame:
    """Line answers of lines that matched nothing so far but had more candidates than were offered."""

    def run(table: pa.Table) -> pa.Table:
        got = _open(table, *_KEY, "later")
        keys = np.stack([got[n].astype(np.int64) for n in _KEY], 1)
        unique, number = np.unique(keys, axis=0, return_inverse=True)
        matched = np.zeros(len(unique), bool)
        matched[number[got["later"] == 1]] = True
        left = unique[~matched]
        return _gone({n: left[:, k] for k, n in enumerate(_KEY)}, shards)

    return verified.groupBy("shard").applyInArrow(run, _GONE_SCHEMA)


def _line_sets(answers: pa.Table) -> dict[tuple[int, int], set[int]]:
    got, out = _open(answers, *_KEY), {}
    for d, v, k in zip(*(got[n].tolist() for n in _KEY)):
        out.setdefault((d, v), set()).add(k)
    return out


def _row_slices(texts: pa.ChunkedArray, most_bytes: int) -> list[tuple[int, int]]:
    """Ranges of rows of about most_bytes, found without taking the texts out of Arrow."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy().astype(np.int64)) // most_bytes
    edges = (np.flatnonzero(np.diff(ends)) + 1).tolist()
    return list(zip([0, *edges], [*edges, len(ends)])) if len(ends) else []


def _post(docs: pa.Table, answers: pa.Table, steps: np.ndarray, buckets: int, only: bool) -> pa.Table:
    """Prefix tokens by bucket of the token, of every line but the answered ones, or only of those."""
    forget()
    out, answered = [], _line_sets(answers)
    ids, kinds = _ids(docs["doc_id"].to_pylist()), docs["variant"].to_pylist()
    for lo, hi in _row_slices(docs["text"], 2_000_000):
        lines = _Lines(ids[lo:hi], kinds[lo:hi], docs["text"][lo:hi].to_pylist(), {} if only else answered, answered if only else None)
        ends = np.append(0, np.cumsum(lines.counts))
        for at in range(0, len(lines.counts), 1 << 16):
            counts = lines.counts[at : at + (1 << 16)]
            code, sizes = _distinct(lines.hashes[ends[at] : ends[at + len(counts)]], counts, steps)
            number = (code >> np.uint64(48)).astype(np.int64)
            code &= np.uint64((1 << 48) - 1)
            first = np.append(0, np.cumsum(sizes))[:-1]
            bit = np.uint64(1) << (code & np.uint64(63))
            upper = (code & np.uint64(64)) != 0
            one = np.bitwise_xor.reduceat(np.where(upper, np.uint64(0), bit), first)
            two = np.bitwise_xor.reduceat(np.where(upper, bit, np.uint64(0)), first)
            place = np.arange(len(code)) - first[number]
            in_prefix = place < (sizes - (NUM * sizes + DEN - 1) // DEN + 1)[number]
            own = number[in_prefix]
            token = packed.mixed(code[in_prefix])  # tokens that meet in its lower half only bring more candidates
            columns = {n: lines.key[n][at + own] for n in _KEY} | {"codes": token & np.uint64(0xFFFFFFFF), "sizes": sizes[own], "places": place[in_prefix], "one": one[own], "two": two[own]}
            out.append(_pack(((token >> np.uint64(32)) % np.uint64(buckets)).astype(np.int64), columns, _POST_SCHEMA))
    return pa.concat_tables(out) if out else _pack(np.zeros(0, np.int64), {n: np.zeros(0, _TYPES[n]) for n in _TYPES}, _POST_SCHEMA)


def _overlap(total: np.ndarray) -> np.ndarray:
    """Least common tokens of two sets with so many tokens together."""
    return (NUM * total + NUM + DEN - 1) // (NUM + DEN)


def _marks(got: dict[str, np.ndarray]) -> np.ndarray:
    return packed.mixed(packed.mixed(got["doc_ids"].astype(np.uint64)) + got["variants"].astype(np.uint64) * np.uint64(1 << 32) + got["lines"].astype(np.uint64))


def _may_be_in(values: np.ndarray, some: np.ndarray) -> np.ndarray:
    """True for all values that are in some, and for a few others."""
    low = values.dtype.type((1 << 22) - 1)
    seen = np.zeros(1 << 22, bool)
    seen[some & low] = True
    return seen[values & low]


def _posting_order(got: dict[str, np.ndarray]) -> np.ndarray:
    """By code, size and line; lines are compared only where both others are equal."""
    both = got["codes"].astype(np.uint64) << np.uint64(32) | got["sizes"].astype(np.uint64)
    order = np.argsort(both)
    both = both[order]
    same = both[1:] == both[:-1]
    tied = np.flatnonzero(np.append(same, False) | np.append(False, same))
    own = order[tied]
    order[tied] = own[np.lexsort((got["lines"][own], got["variants"][own], got["doc_ids"][own], both[tied]))]
    return order


def _earlier(key: dict[str, np.ndarray]):
    """Tells whether lines a come before lines b."""
    doc, variant, line = (key[n] for n in _KEY)

    def earlier(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        inside = (variant[a] < variant[b]) | (variant[a] == variant[b]) & (line[a] < line[b])
        return (doc[a] < doc[b]) | (doc[a] == doc[b]) & inside

    return earlier


def _line_numbers(key: dict[str, np.ndarray]) -> np.ndarray:
    """Equal numbers for equal lines, ascending in the order of lines."""
    out = np.zeros(len(key["lines"]), np.int64)
    order = np.lexsort(tuple(key[n] for n in reversed(_KEY)))
    out[order[1:]] = np.cumsum(np.logical_or.reduce([np.diff(key[n][order]) != 0 for n in _KEY]))
    return out


def _candidates(table: pa.Table, shards: int, offered: int | None, asking: pa.Table | np.ndarray | None = None) -> pa.Table:
    """Requests for both lines of candidate pairs that share a prefix token.

    Each later line gets `offered` partners; or the later lines that asking names, by prefix tokens or by marks, get all
    of theirs.
    """
    got = _open(table, *_KEY, "codes", "sizes", "places", "one", "two")
    if asking is not None:
        wanted = asking if isinstance(asking, np.ndarray) else _marks(_open(asking, *_KEY))
        marks = _marks(got)
        asks = _may_be_in(marks, wanted)
        asks[asks] = np.isin(marks[asks], wanted)
        some = _may_be_in(got["codes"], got["codes"][asks])
        got = {n: v[some] for n, v in got.items()} | {"asks": asks[some]}
    else:
        got["asks"] = np.ones(len(got["codes"]), bool)
    order = _posting_order(got)
    same = np.diff(got["codes"][order]) == 0
    shared = np.zeros(len(order), bool)
    shared[1:] = same
    shared[:-1] |= same
    order = order[shared]
    code, size, place, one, two, asks = (got[n][order].astype(np.int64) if n in ("sizes", "places") else got[n][order] for n in ("codes", "sizes", "places", "one", "two", "asks"))
    key = {m: got[m][order] for m in _KEY}
    earlier = _earlier(key)
    n = len(order)
    count = np.zeros(n, np.int64)
    early, late = [], []
    live, shift = np.arange(n - 1) if n else np.zeros(0, np.int64), 1
    while len(live):
        live = live[live + shift < n]
        j = live + shift
        near = (code[live] == code[j]) & (NUM * size[j] <= DEN * size[live])
        live, j = live[near], j[near]
        total = size[live] + size[j]
        least = _overlap(total)
        bound = np.minimum(place[live], place[j]) + 1 + np.minimum(size[live] - place[live], size[j] - place[j]) - 1
        differ = np.bitwise_count(one[live] ^ one[j]).astype(np.int64) + np.bitwise_count(two[live] ^ two[j])
        fit = (bound >= least) & (differ <= total - 2 * least)
        a, b = live[fit], j[fit]
        forth, back = earlier(a, b), earlier(b, a)
        a, b = np.concatenate((a[forth], b[back])), np.concatenate((b[forth], a[back]))  # no line with itself
        wanted = asks[b]
        if offered is not None:
            wanted &= count[b] < offered
        a, b = a[wanted], b[wanted]
        np.add.at(count, b, 1)
        early.append(a)
        late.append(b)
        shift += 1
    a, b = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (early, late))
    more = (count[b] >= offered if offered is not None else np.zeros(len(b), bool)).astype(np.uint8)
    # The lines of the pairs are numbered. A pair found under several tokens keeps the flag of the one with further candidates.
    lines, number = np.unique(np.concatenate((a, b)), return_inverse=True)
    own = _line_numbers({m: v[lines] for m, v in key.items()})[number].reshape(2, -1)
    found = np.lexsort((1 - more, own[1], own[0]))
    a, b, more = a[found], b[found], more[found]
    first = np.ones(len(a), bool)
    first[1:] = (np.diff(own[:, found]) != 0).any(0)
    a, b, more = a[first], b[first], more[first]
    both = np.concatenate((a, b))
    mark = _marks({m: v[both] for m, v in key.items()})
    pair = packed.mixed(mark[: len(a)] * np.uint64(3) + mark[len(a) :])
    columns = {m: key[m][both] for m in _KEY} | {"pairs": np.tile(pair, 2), "later": np.repeat(np.array([0, 1], np.uint8), len(a)), "more": np.tile(more, 2)}
    return _pack(packed.shard_numbers(columns["doc_ids"], columns["variants"], shards), columns, _ASK_SCHEMA)


def _bits(doc_ids: np.ndarray, variants: np.ndarray, shards: int) -> np.ndarray:
    """The bit of a document among those of its shard."""
    return (packed.mixed(doc_ids.astype(np.uint64) + variants.astype(np.uint64)) % np.uint64(max(ASKED_BITS // shards, 1))).astype(np.int64)


def _asked_bits(asks: pa.Table, shards: int) -> pa.Table:
    """Bits of the documents of one shard that have an asked line."""
    got = _open(asks, "doc_ids", "variants")
    seen = np.zeros(max(ASKED_BITS // shards, 1), bool)
    seen[_bits(got["doc_ids"], got["variants"], shards)] = True
    return pa.table([asks["shard"][:1], pa.array([np.packbits(seen).tobytes()], pa.binary())], names=["shard", "bits"])


def _may_have(bits: dict[int, np.ndarray], doc_ids: np.ndarray, variants: np.ndarray, shards: int) -> np.ndarray:
    """True for every document with an asked line, and for a few others."""
    shard, bit = packed.shard_numbers(doc_ids, variants, shards), _bits(doc_ids, variants, shards)
    out = np.zeros(len(doc_ids), bool)
    for number, part in packed.parts_of(shard):
        if number in bits:
            out[part] = bits[number][bit[part] >> 3] >> (7 - (bit[part] & 7)).astype(np.uint8) & 1
    return out


def _with_asked(docs: DataFrame, asks: DataFrame, shards: int) -> DataFrame:
    """docs without most of those that no request names; only their ids go through Python for it."""
    rows = asks.select("shard", "doc_ids", "variants").groupBy("shard").applyInArrow(lambda t: _asked_bits(t, shards), "shard int, bits binary").collect()
    bits = docs.sparkSession.sparkContext.broadcast({r["shard"]: np.frombuffer(bytes(r["bits"]), np.uint8) for r in rows})

    @F.arrow_udf("boolean")
    def asked(doc_id: pa.Array, variant: pa.Array) -> pa.Array:
        return pa.array(_may_have(bits.value, doc_id.to_numpy(zero_copy_only=False), variant.to_numpy(zero_copy_only=False), shards))

    return docs.where(asked(F.coalesce("doc_id", F.lit(packed.NULL_ID)), F.col("variant")))


def _bring(docs: pa.Table, asks: pa.Table, buckets: int) -> pa.Table:
    """The words of the lines asked for, to the bucket of their pair."""
    got = _open(asks, *_KEY, "pairs", "later", "more")
    # Several tokens may have found a pair; a partner offered by one of them may be one of many for another.
    order = np.lexsort((1 - got["more"], got["later"], got["pairs"], got["lines"], got["variants"], got["doc_ids"]))
    got = {n: v[order] for n, v in got.items()}
    new = np.ones(len(order), bool)
    new[1:] = (got["later"][1:] != got["later"][:-1]) | (got["pairs"][1:] != got["pairs"][:-1]) | (got["lines"][1:] != got["lines"][:-1]) | (got["doc_ids"][1:] != got["doc_ids"][:-1]) | (got["variants"][1:] != got["variants"][:-1])
    got = {n: v[new] for n, v in got.items()}
    texts = {key: i for i, key in enumerate(zip(_ids(docs["doc_id"].to_pylist()), docs["variant"].to_pylist()))}
    words, last, lines = [], None, []
    for d, v, k in zip(*(got[n].tolist() for n in _KEY)):
        if (d, v) != last:
            last, lines = (d, v), (docs["text"][texts[d, v]].as_py() or "").encode("utf-8", "surrogatepass").split(b"\n")
        words.append(b" ".join(sorted(set(lines[k].split()))))
    rows = []
    for bucket, part in packed.parts_of((packed.mixed(got["pairs"]) % np.uint64(buckets)).astype(np.int64)):
        own = [words[i] for i in part.tolist()]
        ends = np.cumsum(list(map(len, own)))
        rows.append((bucket, *(packed.planes(got[n][part]) for n in (*_KEY, "pairs", "later", "more")), packed.planes(ends), b"".join(own)))
    fields = pa.schema([(f.split()[0], pa.int32() if f.endswith(" int") else pa.binary()) for f in _VERIFY_SCHEMA.split(", ")])
    return pa.table([pa.array(c, f.type) for c, f in zip(list(zip(*rows)) or [[]] * len(fields), fields)], schema=fields)


def _verify(table: pa.Table, shards: int) -> pa.Table:
    """Later lines with a partner; and (in pairs) the later lines that failed here but had more candidates than offered."""
    got = _open(table, *_KEY, "pairs", "later", "more")
    words = []
    for ends, raw in zip(table["ends"].to_pylist(), table["words"].to_pylist()):
        e = packed.from_planes(ends, "<i8").tolist()
        words += [raw[a:b] for a, b in zip([0, *e], e)]
    order = np.lexsort((got["later"], got["pairs"]))
    hit, open_ = [], []
    edges = np.flatnonzero(np.append(np.diff(got["pairs"][order]) != 0, True)) + 1 if len(order) else []
    keys = list(zip(*(got[n].tolist() for n in _KEY)))
    lo = 0
    for hi in map(int, edges):
        # Two lines as a rule; pairs of equal number meet here with all their lines.
        rows = order[lo:hi].tolist()
        lo = hi
        for j in rows:
            if not got["later"][j]:
                continue
            b, matched = set(words[j].split(b" ")), False
            for i in rows:
                if not matched and not got["later"][i] and keys[i] < keys[j]:
                    a = set(words[i].split(b" "))
                    both = len(a & b)
                    matched = DEN * both >= NUM * (len(a) + len(b) - both)
            if matched:
                hit.append(j)
            elif got["more"][j]:
                open_.append(j)
    at = np.array(hit + open_, np.int64)
    columns = {n: got[n][at] for n in _KEY} | {"pairs": got["pairs"][at], "later": np.repeat(np.array([1, 0], np.uint8), (len(hit), len(open_))), "more": got["more"][at]}
    return _pack(packed.shard_numbers(columns["doc_ids"], columns["variants"], shards), columns, _ASK_SCHEMA)


def _judged(docs: DataFrame) -> tuple[DataFrame, int]:
    """Answers by shard: (doc_id, variant, line) of lines with an earlier match; docs as of packed.numbered."""
    spark = docs.sparkSession
    buckets = shards = packed.parts(docs)
    survey = cut(_survey(docs, buckets), "survey")
    steps = _rarity(spark, survey)
    equal = cut(survey.where("bucket >= 0").groupBy("bucket").applyInArrow(lambda t: _repeats(t, shards), _GONE_SCHEMA), "equal")

    def posts_of(answers: DataFrame, only: bool) -> DataFrame:
        return packed.by_shard(docs, answers, shards, lambda d, a: _post(d, a, steps.value, buckets, only), _POST_SCHEMA)

    def checked(asks: DataFrame) -> DataFrame:
        asks = cut(asks, "candidates")
        lines = packed.by_shard(_with_asked(docs, asks, shards), asks, shards, lambda d, a: _bring(d, a, buckets), _VERIFY_SCHEMA)
        out = cut(lines.groupBy("bucket").applyInArrow(lambda t: _verify(t, shards), _ASK_SCHEMA), "verified")
        del lines
        return out

    def part_of(verified: DataFrame) -> DataFrame:
        """Only rows with a match, as line answers."""

        def run(table: pa.Table) -> pa.Table:
            got = _open(table, *_KEY, "later")
            return _gone({n: got[n][got["later"] == 1] for n in _KEY}, shards)

        return verified.groupBy("shard").applyInArrow(run, _GONE_SCHEMA)

    posts = cut(posts_of(equal, False), "posts")
    first = checked(posts.groupBy("bucket").applyInArrow(lambda t: _candidates(t, shards, OFFERED), _ASK_SCHEMA))
    gone = equal.unionByName(part_of(first))
    left = cut(_open_lines(first, shards), "open-lines")
    n_left = left.agg(F.coalesce(F.sum(F.length("lines") / 4), F.lit(0))).first()[0]
    if n_left:
        # Those had more candidates than were offered, and none of those held: now all of theirs.
        if n_left <= BROADCAST_LINES:
            marks = spark.sparkContext.broadcast(np.unique(_marks(_open(pa.table({n: [bytes(r[n]) for r in left.select(*_KEY).collect()] for n in _KEY}), *_KEY))))
            again = posts.groupBy("bucket").applyInArrow(lambda t: _candidates(t, shards, None, marks.value), _ASK_SCHEMA)
        else:
            asking = cut(posts_of(left, True), "asking").groupBy("bucket")
            again = posts.groupBy("bucket").cogroup(asking).applyInArrow(lambda t, a: _candidates(t, shards, None, a), _ASK_SCHEMA)
        gone = gone.unionByName(part_of(checked(again)))
    return gone, shards


def repeated_lines(docs: DataFrame) -> DataFrame:
    """doc_id, n_lines, n_removed, kept_sha256 (of the kept lines, joined by line feeds, UTF-8) of every row.

    Lines are parted by line feeds; a line without a word matches none and stays. Null texts are empty and have one
    such line. Rows that repeat a doc_id are documents of their own, in order of their text; null doc_ids come first.
    """
    docs = packed.numbered(docs)
    gone, shards = _judged(docs)

    def judge(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        dropped, rows = _line_sets(answers), []
        for doc_id, own, variant, text in zip(key_docs["doc_id"].to_pylist(), _ids(key_docs["doc_id"].to_pylist()), key_docs["variant"].to_pylist(), key_docs["text"].to_pylist()):
            lines, less = (text or "").split("\n"), dropped.get((own, variant), ())
            kept = [x for k, x in enumerate(lines) if k not in less]
            rows.append((doc_id, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode("utf-8", "surrogatepass")).hexdigest()))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 4, kinds)], names=["doc_id", "n_lines", "n_removed", "kept_sha256"])

    return packed.by_shard(docs, gone, shards, judge, RESULT_SCHEMA)


def remove_repeated_lines(docs: DataFrame) -> DataFrame:
    """docs with later matches cut from the text; documents left without a word go, other texts stay as they are."""
    from varietywin.llm.word_substrings import TEXT_SCHEMA, _replaced

    slim = packed.numbered(docs)
    gone, shards = _judged(slim)

    def rewrite(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        dropped, rows = _line_sets(answers), []
        for doc_id, own, variant, text in zip(key_docs["doc_id"].to_pylist(), _ids(key_docs["doc_id"].to_pylist()), key_docs["variant"].to_pylist(), key_docs["text"].to_pylist()):
            if less := dropped.get((own, variant)):
                rows.append((doc_id, variant, len(less), "\n".join(x for k, x in enumerate(text.split("\n")) if k not in less)))
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.string())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 4, kinds)], names=["doc_id", "variant", "n_removed", "text"])

    return _replaced(docs, slim, packed.by_shard(slim, gone, shards, rewrite, TEXT_SCHEMA), docs.columns)
