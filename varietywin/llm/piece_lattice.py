"""N-best SentencePiece segmentation: forward Viterbi scores guide an exact backward A-star search over the piece lattice.

No piece of a usual model crosses a word mark, so the lattice of a text falls apart at word marks: the N best of each
chunk are found once and kept in a bounded memo, and the N best of the text are sums of theirs. Only the N - 1 chunks
with the least loss for their second choice can differ from the best in any of the N. Models with pieces across word
marks are searched over whole texts. Scores are the model's; a character without a piece becomes byte pieces, at ten
below the least score. Ties in a chunk go to the smaller ids, compared from the last one back; ties between chunks to
the earlier choice in the earlier chunk.
"""

from __future__ import annotations

import gc
import re
import zlib
from bisect import insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from varietywin.llm.scratch import text_slices

MARK = "▁"
_UNKNOWN_PENALTY = 10.0
RESULT_SCHEMA = "doc_id bigint, rank int, n_pieces bigint, score double, ids_crc32 bigint, ids binary"
Ranked = list[tuple[float, bytes]]
_NEVER = float("inf")


class PieceModel:
    """Pieces and scores of a SentencePiece model file."""

    def __init__(self, path: str, entries: int = 1_000_000):
        import sentencepiece

        p = self.processor = sentencepiece.SentencePieceProcessor(model_file=path)
        n = p.vocab_size()
        self.pieces = {p.id_to_piece(i): (i, p.get_score(i)) for i in range(n) if not (p.is_unknown(i) or p.is_control(i) or p.is_unused(i) or p.is_byte(i))}
        self.byte_ids = {int(p.id_to_piece(i)[3:5], 16): i for i in range(n) if p.is_byte(i)}
        self.raw = [bytes([int(p.id_to_piece(i)[3:5], 16)]) if p.is_byte(i) else b"" if p.is_control(i) else p.id_to_piece(i).encode() for i in range(n)]
        self.unknown = p.unk_id()
        # A trie of (further letters, id bytes, score); id bytes are null where no piece ends.
        self.trie: dict[str, tuple] = self._grown(self.pieces)
        # Marks that only separate runs of spaces carry placeholder scores far below all others.
        self.unknown_score = min((s for _, s in self.pieces.values() if s > -1e8), default=0.0) - _UNKNOWN_PENALTY
        self.parts = all(MARK not in x.lstrip(MARK) for x in self.pieces)
        self.entries = entries
        self.memo: dict[str, tuple[float, float, bytes]] = {}
        self.lists: dict[int, dict[str, Ranked]] = {}
        self.letters: dict[str, bytes] = {}

    @staticmethod
    def _grown(pieces: dict[str, tuple[int, float]]) -> dict[str, tuple]:
        kids: dict[str, dict] = {}
        for x, own in pieces.items():
            kids.setdefault(x[0], {})[x[1:]] = own
        out = {}
        for letter, rest in kids.items():
            number, score = rest.pop("", (None, 0.0))
            out[letter] = (PieceModel._grown(rest), None if number is None else number.to_bytes(4, "big"), score)
        return out

    def _fallback(self, letter: str) -> bytes:
        """Ids of a letter without a piece, the last one first, as big-endian integers."""
        if letter in self.letters:
            return self.letters[letter]
        ids = [self.byte_ids[b] for b in letter.encode()] if self.byte_ids else [self.unknown]
        own = b"".join(i.to_bytes(4, "big") for i in reversed(ids))
        if len(self.letters) < 1 << 16:
            self.letters[letter] = own
        return own

    def _forward(self, chunk: str) -> tuple[list[float], list[list[tuple[int, float, bytes]]]]:
        """Best score up to each place, and the pieces that end there as (start, score, id bytes)."""
        size = len(chunk)
        into: list[list[tuple[int, float, bytes]]] = [[] for _ in range(size + 1)]
        best = [0.0] + [float("-inf")] * size
        trie = self.trie
        for i in range(size):
            here = best[i]
            found = trie.get(chunk[i])
            if found is None or found[1] is None:  # a letter without a piece of its own
                into[i + 1].append((i, self.unknown_score, self._fallback(chunk[i])))
                if here + self.unknown_score > best[i + 1]:
                    best[i + 1] = here + self.unknown_score
            j = i
            while found is not None:
                kids, own, score = found
                j += 1
                if own is not None:
                    into[j].append((i, score, own))
                    if here + score > best[j]:
                        best[j] = here + score
                if not kids or j == size:
                    break
                found = kids.get(chunk[j])
        return best, into

    @staticmethod
    def _backward(best: list[float], into: list, n: int) -> Ranked:
        """A-star from the end: the n best (score, ids).

        A state is a place with the ids from the end back to it; what is left costs exactly best[place]. States stand
        for disjoint sets of paths, each with one at its cost, so only as many as are still wanted need be kept. Ids
        grow from the end as big-endian bytes, which compare as the ids do; reversed, they are little-endian in order.
        """
        size = len(best) - 1
        live = [(-best[size], b"", size, 0.0)]
        out: Ranked = []
        room = n
        while live and room:
            cost, back, at, done = live.pop(0)
            if not at:
                out.append((-cost, back[::-1]))
                room -= 1
                continue
            for i, score, own in into[at]:
                c = -(best[i] + score + done)
                if len(live) < room:
                    insort(live, (c, back + own, i, score + done))
                elif c <= live[-1][0]:
                    insort(live, (c, back + own, i, score + done))
                    live.pop()
        return out

    def lattice_best(self, chunk: str, n: int) -> Ranked:
        """The n best (score, ids) of one chunk, ids as little-endian unsigned 32-bit integers."""
        return self._backward(*self._forward(chunk), n)

    def _first(self, chunk: str) -> tuple[float, float, bytes]:
        """(best score, loss of the second or infinity, ids of the best) of one chunk."""
        # With exact costs of what is left the search for one path never turns back: it follows the least cost (ties: the
        # smaller id), and the least cost that it passes by is the second path's.
        best, into = self._forward(chunk)
        at, done, back, second = len(chunk), 0.0, [], _NEVER
        while at:
            least = None
            for i, score, own in into[at]:
                c = -(best[i] + score + done)
                if least is None or c < least or c == least and own < ids:
                    if least is not None and least < second:
                        second = least
                    least, ids, start, step = c, own, i, score
                elif c < second:
                    second = c
            back.append(ids)
            at, done = start, done + step
        return done, second + done, b"".join(back)[::-1]

    def _all(self, chunk: str, n: int) -> Ranked:
        """lattice_best, kept for chunks that were asked for lately."""
        memo = self.lists.setdefault(n, {})
        if chunk not in memo:
            if len(memo) >= self.entries // 16:
                memo.clear()
            memo[chunk] = self.lattice_best(chunk, n)
        return memo[chunk]

    def n_best(self, text: str, n: int) -> list[tuple[float, bytes]]:
        """The n best segmentations of a whole text, best first, ids as little-endian unsigned 32-bit integers."""
        marked = self.processor.normalize(text)
        chunks = _CHUNK.findall(marked) if self.parts else [marked]
        memo = self.memo
        # The first chunks seen are mostly the common ones: a full memo stays as it is.
        new = {c: self._first(c) for c in set(chunks).difference(memo)}
        ranked = [new[c] if r is None else r for c, r in zip(chunks, map(memo.get, chunks))] if new else list(map(memo.__getitem__, chunks))
        if len(memo) < self.entries:
            memo.update((c, r) for c, r in new.items() if len(c) <= 64)
        if not ranked:
            return [(0.0, b"")]
        scores, loss, first = zip(*ranked)
        top, loss, free = sum(scores), list(loss), []
        for _ in range(min(n - 1, len(loss))):
            least = min(loss)
            if least == _NEVER:
                break
            free.append(loss.index(least))
            loss[free[-1]] = _NEVER
        free.sort()
        choices: list[tuple[float, tuple[int, ...]]] = [(0.0, ())]
        lists = {k: self._all(chunks[k], n) for k in free}
        for k in free:
            best = lists[k][0][0]
            choices = sorted((lost + best - x, picks + (c,)) for lost, picks in choices for c, (x, _) in enumerate(lists[k]))[:n]
        parts, out = list(first), []
        for lost, picks in choices:
            for k, c in zip(free, picks):
                parts[k] = lists[k][c][1]
            out.append((top - lost, b"".join(parts)))
        return out

    def decode(self, ids) -> str:
        """The text of ids: bytes joined, marks as spaces, the dummy prefix taken off."""
        text = b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace").replace(MARK, " ")
        return text[1:] if text.startswith(" ") else text


_CHUNK = re.compile(f"{MARK}+[^{MARK}]*|^[^{MARK}]+")
_OF_PROCESS: dict[str, PieceModel] = {}


def piece_model(path: str) -> PieceModel:
    """The model of this Python worker, which outlives a task."""
    if path not in _OF_PROCESS:
        _OF_PROCESS[path] = PieceModel(path)
    return _OF_PROCESS[path]


def encode_n_best(docs: DataFrame, model_path: str, n: int = 4) -> DataFrame:
    """doc_id, rank (from 1), n_pieces, score, ids_crc32 and ids (little-endian unsigned 32-bit) for the n best of each text.

    Null texts are empty; an empty text has one segmentation. Texts with fewer than n segmentations give what they
    have. Repeated rows each give theirs; extra columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = piece_model(model_path)
        gc.disable()  # nothing here makes cycles, and looking for them walks the whole memo
        for batch in batches:
            ids, texts = (batch.column(k).to_pylist() for k in range(2))
            for lo, hi in text_slices(texts):
                rows = [(d, rank, len(x) // 4, s, zlib.crc32(x), x) for d, t in zip(ids[lo:hi], texts[lo:hi]) for rank, (s, x) in enumerate(model.n_best(t or "", n), 1)]
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], ["doc_id", "rank", "n_pieces", "score", "ids_crc32", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, RESULT_SCHEMA)
