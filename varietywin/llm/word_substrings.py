"""Cross-document substring dedup on words, anchored at fixed blocks.

A repeat of WINDOW words contains, in the earlier document, a whole block of the grid 0, B, 2B, ... with 2B - 1 = WINDOW.
So the blocks of the grid are the index, every rolling block of B words probes it, and a hit against an earlier document
opens the windows around it on both sides. Opened windows then meet by the 128-bit hash of all their words, which
extends hits to exact repeats; runs of repeated windows are the maximal ones. Both exchanges are packed by bucket and
answered by shard, with one row for each pair, whatever the size of a group of copies.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from varietywin.llm import packed
from varietywin.llm.scratch import cut, text_slices
from varietywin.llm.word_memo import forget

_FACTORS = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_MESSAGE = [("bucket", pa.int32()), ("doc_ids", pa.binary()), ("variants", pa.binary()), ("sizes", pa.binary()), ("at", pa.binary()), ("low", pa.binary()), ("high", pa.binary())]
_ANSWER = [("shard", pa.int32()), ("doc_ids", pa.binary()), ("variants", pa.binary()), ("at", pa.binary())]
_MESSAGE_SCHEMA = "bucket int, doc_ids binary, variants binary, sizes binary, at binary, low binary, high binary"
_ANSWER_SCHEMA = "shard int, doc_ids binary, variants binary, at binary"
RESULT_SCHEMA = "doc_id bigint, variant int, n_words bigint, n_removed bigint, kept_sha256 string"
TEXT_SCHEMA = "doc_id bigint, variant int, n_removed bigint, text string"


def _split(text: str | None) -> list[bytes]:
    """Words [^\\x20\\x09-\\x0D]+ of a text (null: none)."""
    return (text or "").encode("utf-8", "surrogatepass").split()


class _Words:
    """Word hashes of a few documents, end to end."""

    def __init__(self, doc_ids: list[int], variants: list[int], texts: list[str | None], least: int):
        import xxhash

        digest, raw, ids, kinds, sizes = xxhash.xxh3_128_digest, [], [], [], []
        for doc_id, variant, text in zip(doc_ids, variants, texts):
            words = _split(text)
            if doc_id is not None and len(words) >= least:
                raw.append(b"".join(map(digest, words)))
                ids.append(doc_id)
                kinds.append(variant)
                sizes.append(len(words))
        self.codes = np.frombuffer(b"".join(raw), "<u8").reshape(-1, 2)
        self.doc_ids, self.variants, self.sizes = np.array(ids, np.int64), np.array(kinds, np.int32), np.array(sizes, np.uint32)
        self.starts = np.cumsum([0, *sizes])

    def windows(self, size: int, half: int) -> np.ndarray:
        """64-bit hashes of the windows that start at each place but the last size - 1."""
        codes, n = self.codes[:, half], len(self.codes) - size + 1
        out = np.zeros(max(n, 0), np.uint64)
        for k in range(size):
            out = out * np.uint64(_FACTORS[half]) + codes[k : k + n]
        return packed.mixed(out)

    def inside(self, size: int) -> np.ndarray:
        """Places where a window of size starts and stays within its document."""
        ok = np.ones(max(len(self.codes) - size + 1, 0), bool)
        for k in range(1, size):
            cuts = self.starts[1:-1] - k
            ok[cuts[cuts < len(ok)]] = False
        return np.flatnonzero(ok)

    def messages(self, at: np.ndarray, low: np.ndarray, high: np.ndarray | None, buckets: int) -> pa.RecordBatch:
        """One row a bucket for windows at the ascending places, known by low (its upper part picks the bucket) and high."""
        rows: list[tuple] = []
        n_low = np.uint32 if high is None else np.uint64
        for bucket, part in packed.parts_of(((low >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)):
            where = at[part]
            docs = np.searchsorted(self.starts, where, "right") - 1
            some = np.unique(docs)
            # Places run on over the documents of this row alone.
            first = np.cumsum([0, *self.sizes[some]])
            local = first[np.searchsorted(some, docs)] + where - self.starts[docs]
            gaps = np.diff(local, prepend=0).astype(np.uint32)
            columns = (np.diff(self.doc_ids[some], prepend=0), self.variants[some], self.sizes[some], gaps, low[part].astype(n_low))
            rows.append((bucket, *map(packed.planes, columns), b"" if high is None else packed.planes(high[part])))
        return packed.table(_MESSAGE, [list(c) for c in zip(*rows)] or [[]] * len(_MESSAGE)).combine_chunks().to_batches()


class _Received:
    """All messages of a bucket as flat arrays; a document is known by its number here."""

    def __init__(self, messages: pa.Table, wide: bool):
        ids, kinds, docs, places, low, high = [], [], [], [], [], []
        n = 0
        for row in messages.select(["doc_ids", "variants", "sizes", "at", "low", "high"]).to_pylist():
            own = np.cumsum(packed.from_planes(row["doc_ids"], "<i8"))
            starts = np.cumsum(packed.from_planes(row["sizes"], "<u4").astype(np.int64))
            at = np.cumsum(packed.from_planes(row["at"], "<u4").astype(np.int64))
            doc = np.searchsorted(starts, at, "right")
            ids.append(own)
            kinds.append(packed.from_planes(row["variants"], "<i4"))
            docs.append((doc + n).astype(np.int32))
            places.append((at - np.concatenate(([0], starts))[doc]).astype(np.uint32))
            low.append(packed.from_planes(row["low"], "<u8" if wide else "<u4"))
            if wide:
                high.append(packed.from_planes(row["high"], "<u8"))
            n += len(own)
        self.doc_ids, self.variants = np.concatenate(ids), np.concatenate(kinds)
        self.doc, self.at, self.low = np.concatenate(docs), np.concatenate(places), np.concatenate(low)
        self.high = np.concatenate(high) if wide else None

    def answers(self, chosen: np.ndarray, shards: int) -> pa.Table:
        """One row a shard with (doc_id, variant, place) of the chosen windows."""
        ids, kinds, at = self.doc_ids[self.doc[chosen]], self.variants[self.doc[chosen]], self.at[chosen]
        rows = [(shard, *(packed.planes(c[part]) for c in (ids, kinds, at))) for shard, part in packed.parts_of(packed.shard_numbers(ids, kinds, shards))]
        return packed.table(_ANSWER, [list(c) for c in zip(*rows)] or [[]] * len(_ANSWER))


def _hits(messages: pa.Table, block: int, shards: int) -> pa.Table:
    """Rolling blocks that a grid block of an earlier document equals, and the grid blocks that they hit."""
    got = _Received(messages, wide=False)
    ids = got.doc_ids[got.doc]
    grid = np.flatnonzero(got.at % block == 0)
    grid = grid[np.lexsort((ids[grid], got.low[grid]))]
    keys, first = np.unique(got.low[grid], return_index=True)
    if not len(keys):
        return packed.table(_ANSWER, [[]] * len(_ANSWER))
    earliest = ids[grid[first]]
    slot = np.minimum(np.searchsorted(keys, got.low), len(keys) - 1)
    known = keys[slot] == got.low
    later = known & (ids > earliest[slot])
    hit = np.zeros(len(keys), bool)
    hit[slot[later]] = True
    return got.answers(np.flatnonzero(later | known & hit[slot] & (got.at % block == 0)), shards)


def _repeats(messages: pa.Table, shards: int) -> pa.Table:
    """Opened windows that also start in a document with a smaller doc_id."""
    got = _Received(messages, wide=True)
    ids = got.doc_ids[got.doc]
    order = np.lexsort((ids, got.high, got.low))
    low, high = got.low[order], got.high[order]
    new = np.ones(len(order), bool)
    new[1:] = (low[1:] != low[:-1]) | (high[1:] != high[:-1])
    first = np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))
    return got.answers(np.sort(order[ids[order] > ids[order[first]]]), shards)


def _places(answers: pa.Table) -> dict[tuple[int, int], np.ndarray]:
    """{(doc_id, variant): places} of a shard."""
    if not len(answers):
        return {}
    rows = answers.select(["doc_ids", "variants", "at"]).to_pylist()
    ids = np.concatenate([packed.from_planes(r["doc_ids"], "<i8") for r in rows])
    kinds = np.concatenate([packed.from_planes(r["variants"], "<i4") for r in rows])
    at = np.concatenate([packed.from_planes(r["at"], "<u4") for r in rows]).astype(np.int64)
    order = np.lexsort((kinds, ids))
    ids, kinds, at = ids[order], kinds[order], at[order]
    ends = np.flatnonzero((ids[1:] != ids[:-1]) | (kinds[1:] != kinds[:-1])) + 1
    return {(int(ids[a]), int(kinds[a])): at[a:b] for a, b in zip(np.r_[0, ends], np.r_[ends, len(ids)]) if b > a}


def _covered(starts: np.ndarray, width: int, n: int, lead: int = 0) -> np.ndarray:
    """Which of n places lie in [start - lead, start + width) of some start."""
    step = np.zeros(n + 1, np.int64)
    np.add.at(step, np.maximum(starts - lead, 0), 1)
    np.add.at(step, np.minimum(starts + width, n), -1)
    return np.cumsum(step[:-1]) > 0


def _columns(docs: pa.Table) -> tuple[list, list, list]:
    return tuple(docs[c].to_pylist() for c in ("doc_id", "variant", "text"))


def _repeated_windows(docs: DataFrame, window: int) -> tuple[DataFrame, int]:
    """Answers (by shard) with the places of every window that also starts in a document with a smaller doc_id."""
    spark, block = docs.sparkSession, (window + 1) // 2
    buckets = shards = packed.parts(docs)

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for batch in batches:
            ids, kinds, texts = (batch.column(k).to_pylist() for k in range(3))
            for lo, hi in text_slices(texts, 8_000_000):
                words = _Words(ids[lo:hi], kinds[lo:hi], texts[lo:hi], window)
                at = words.inside(block)
                if len(at):
                    yield from words.messages(at, words.windows(block, 0)[at], None, buckets)

    def open_windows(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        ids, kinds, texts = _columns(key_docs)
        places, out = _places(answers), []
        mine = [i for i, key in enumerate(zip(ids, kinds)) if key in places]
        for lo, hi in text_slices([texts[i] for i in mine], 8_000_000):
            part = mine[lo:hi]
            words = _Words([ids[i] for i in part], [kinds[i] for i in part], [texts[i] for i in part], window)
            opened = [start + places[int(d), int(v)] for d, v, start in zip(words.doc_ids, words.variants, words.starts)]
            near = _covered(np.concatenate(opened), 1, len(words.codes), window - block) if opened else np.zeros(0, bool)
            at = words.inside(window)
            at = at[near[at]]
            if len(at):
                out += words.messages(at, words.windows(window, 0)[at], words.windows(window, 1)[at], buckets)
        return pa.Table.from_batches(out, pa.schema(_MESSAGE))

    hits = docs.mapInArrow(probe, _MESSAGE_SCHEMA).groupBy("bucket").applyInArrow(lambda t: _hits(t, block, shards), _ANSWER_SCHEMA)
    hits = cut(hits, "hits")
    opened = packed.by_shard(docs, hits, shards, open_windows, _MESSAGE_SCHEMA)
    repeats = cut(opened.groupBy("bucket").applyInArrow(lambda t: _repeats(t, shards), _ANSWER_SCHEMA), "repeats")
    return repeats, shards


def _removed(docs: pa.Table, answers: pa.Table, window: int) -> Iterator[tuple]:
    places = _places(answers)
    for doc_id, variant, text in zip(*_columns(docs)):
        at = places.get((doc_id, variant))
        yield doc_id, variant, text, at


def repeated_words(docs: DataFrame, window: int = 13) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256: words in a window that also starts in a document with a smaller doc_id go.

    window must be odd. Documents with a null doc_id or fewer words than the window keep all their words and remove
    none elsewhere; null and empty texts have no words. Rows that repeat a doc_id are separate documents, neither
    smaller than the other. Extra columns are ignored; every row gives a row.
    """
    docs = packed.numbered(docs)
    repeats, shards = _repeated_windows(docs, window)

    def judge(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        for doc_id, variant, text, at in _removed(key_docs, answers, window):
            words = _split(text)
            kept = words
            if at is not None:
                gone = _covered(at, window, len(words))
                kept = [w for w, g in zip(words, gone.tolist()) if not g]
            rows.append((doc_id, variant, len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()))
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 5, kinds)], names=["doc_id", "variant", "n_words", "n_removed", "kept_sha256"])

    return packed.by_shard(docs, repeats, shards, judge, RESULT_SCHEMA).drop("variant")


def remove_repeated_words(docs: DataFrame, window: int = 13) -> DataFrame:
    """docs with the text changed where words repeat an earlier document; a text without repeats stays as it is.

    Removed words go with the white space after them, so lines survive. Documents left without a word go.
    """
    import re

    columns = docs.columns
    slim = packed.numbered(docs)
    repeats, shards = _repeated_windows(slim, window)
    word = re.compile(rb"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*")

    def rewrite(key_docs: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        for doc_id, variant, text, at in _removed(key_docs, answers, window):
            if at is None:
                continue
            raw = text.encode("utf-8", "surrogatepass")
            pieces = list(word.finditer(raw))
            gone = _covered(at, window, len(pieces))
            lead = raw[: pieces[0].start()]
            kept = lead + b"".join(p.group() for p, g in zip(pieces, gone.tolist()) if not g)
            rows.append((doc_id, variant, int(gone.sum()), kept.decode("utf-8", "surrogatepass")))
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.string())
        return pa.table([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [[]] * 4, kinds)], names=["doc_id", "variant", "n_removed", "text"])

    return _replaced(docs, slim, packed.by_shard(slim, repeats, shards, rewrite, TEXT_SCHEMA), columns)


def _replaced(docs: DataFrame, slim: DataFrame, changed: DataFrame, columns: list[str]) -> DataFrame:
    """docs with the texts of changed (doc_id, variant, text); rows whose changed text has no word go."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    own = [F.col(f"`{c.replace('`', '``')}`") for c in columns]
    # The row travels as one struct, so that columns of any name pass unharmed.
    keyed = docs.select(F.struct(*own).alias("row"), F.col("doc_id").alias("id"), F.col("text").alias("old"))
    if slim.select("variant").where("variant > 0").limit(1).count():
        keyed = keyed.withColumn("v", F.row_number().over(Window.partitionBy("id").orderBy("old")) - 1)
    else:
        keyed = keyed.withColumn("v", F.lit(0))
    new = cut(changed, "changed").select(F.col("doc_id").alias("new_id"), F.col("variant").alias("new_v"), F.col("text").alias("new"))
    joined = keyed.join(new, F.col("id").eqNullSafe(F.col("new_id")) & (F.col("v") == F.col("new_v")), "left")
    kept = joined.where(F.col("new").isNull() | (F.translate("new", " \t\n\x0b\x0c\r", "") != ""))
    return kept.select(*((F.coalesce("new", "old") if c == "text" else F.col("row")[c]).alias(c) for c in columns))
