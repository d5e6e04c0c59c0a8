"""Whole-text encoding by the tokenizers library with a bounded memo of white-space chunks.

The vocabulary's pre-tokenizer never lets a token cross white space, so a text's ids are those of its chunks in
order; chunks seen before come from the memo. The memo is emptied at a fixed number of entries, which changes speed only.
"""

from __future__ import annotations

import os
import re

import numpy as np

#: White space for str.split() but not for the tokenizer: texts with these go to the library whole.
_ODD_SPACE = re.compile("[\x1c-\x1f]")
_LONGEST = 64


_OF_PROCESS: dict[str, WordMemo] = {}


def word_memo(path: str) -> WordMemo:
    """The memo of this Python worker, which outlives a task."""
    if path not in _OF_PROCESS:
        _OF_PROCESS[path] = WordMemo(path)
    return _OF_PROCESS[path]


def forget() -> None:
    """Free the memos of this Python worker; other operators call it, as they may run in the same process."""
    _OF_PROCESS.clear()


class WordMemo:
    def __init__(self, path: str, entries: int = 1_500_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.entries = entries
        self.memo: dict[str, bytes] = {}
        special = [(t.content, i) for i, t in self.tokenizer.get_added_tokens_decoder().items() if t.special]
        self.mark, self.mark_id = special[0] if special else (None, None)
        suffix, self.word_end = getattr(self.tokenizer.model, "end_of_word_suffix", None), None
        if suffix:
            vocabulary = self.tokenizer.get_vocab()
            self.word_end = np.zeros(max(vocabulary.values()) + 1, bool)
            self.word_end[[i for token, i in vocabulary.items() if token.endswith(suffix)]] = True

    def _whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _learn(self, chunks: set[str]) -> None:
        """One call for many chunks.

        A chunk of letters is one pre-token and ends at its first end-of-word id; others are parted by a special token,
        which the library matches before all else. Where the count of ends is not that of chunks, they go one by one.
        """
        letters = [c for c in chunks if c.isalpha()] if self.word_end is not None else []
        rest = chunks.difference(letters)
        odd = [c for c in rest if self.mark is None or "<|" in c or self.mark in c]
        self.memo.update((c, self._whole(c)) for c in odd)
        self._learn_joined(letters, " ")
        self._learn_joined(list(rest.difference(odd)), self.mark)

    def _learn_joined(self, chunks: list[str], between: str | None) -> None:
        memo = self.memo
        for k in range(0, len(chunks), 1024):
            part = chunks[k : k + 1024]
            ids = np.array(self.tokenizer.encode_batch_fast([between.join(part)], add_special_tokens=False)[0].ids, "<u4")
            if between == self.mark:
                ends = np.append(np.flatnonzero(ids == self.mark_id), len(ids))
                starts = np.append(0, ends[:-1] + 1)
            else:
                ends = np.flatnonzero(self.word_end[ids]) + 1
                starts = np.append(0, ends[:-1])
            if len(ends) != len(part):
                memo.update((c, self._whole(c)) for c in part)
                continue
            raw = ids.tobytes()
            for c, lo, hi in zip(part, (4 * starts).tolist(), (4 * ends).tolist()):
                memo[c] = raw[lo:hi]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers (null: none)."""
        memo = self.memo
        if len(memo) > self.entries:
            memo.clear()
        get, unseen, rows = memo.get, set(), []
        for text in texts:
            if text and _ODD_SPACE.search(text):
                rows.append((text, None))
                continue
            words = (text or "").split()
            ids = list(map(get, words))
            if None in ids:
                unseen.update([w for w, i in zip(words, ids) if i is None])
                rows.append((words, ids))
            else:
                rows.append((None, b"".join(ids)))
        self._learn(unseen)
        out = [i if w is None else self._whole(w) if i is None else b"".join([memo[c] if x is None else x for c, x in zip(w, i)]) for w, i in rows]
        for c in unseen:
            if len(c) > _LONGEST:
                memo.pop(c, None)
        return out
