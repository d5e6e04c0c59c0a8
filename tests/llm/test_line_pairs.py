"""The exact way behind the offered partners, inside one bucket."""

import timeit

import numpy as np
import pyarrow as pa

from varietywin.llm import line_join as lj
from varietywin.llm import packed


def _asks(rows):
    """rows of (doc, code); all lines alike in size and words."""
    doc, code = (np.array(c, np.int64) for c in zip(*rows))
    same = np.zeros(len(rows), np.int64)
    table = lj._pack(same, {"doc_ids": doc, "variants": same, "lines": same, "codes": code, "sizes": same + 9, "places": same, "one": same, "two": same}, lj._POST_SCHEMA)
    return lj._open(lj._candidates(table, 1, lj.OFFERED), *lj._KEY, "pairs", "later", "more")


def test_further_candidates_stay_known():
    # Line 9 has partners 1, 2 and 3 under token 20, one of them cut off; tokens 10 and 30 offer it 3 and 2 alone.
    got = _asks([(3, 10), (9, 10), (1, 20), (2, 20), (3, 20), (9, 20), (2, 30), (9, 30)])
    last = (got["later"] == 1) & (got["doc_ids"] == 9)
    assert last.sum() == lj.OFFERED and got["more"][last].tolist() == [1] * lj.OFFERED


def test_no_line_is_its_own_partner():
    got = _asks([(1, 10), (1, 10), (1, 10), (2, 10)])
    assert sorted(zip(got["doc_ids"].tolist(), got["later"].tolist())) == [(1, 0), (2, 1)]


def test_pairs_of_equal_number_are_verified_apart():
    same = np.zeros(4, np.int64)
    words = [b"a b c", b"x y z", b"a b c", b"q r s"]
    columns = {"doc_ids": np.array([1, 2, 3, 4]), "variants": same, "lines": same, "pairs": same + 7, "later": np.array([0, 0, 1, 1]), "more": np.array([1, 1, 1, 1]), "ends": np.cumsum(list(map(len, words)))}
    table = lj._pack(same, columns, lj._VERIFY_SCHEMA.removesuffix(", words binary")).append_column("words", [[b"".join(words)]])
    got = lj._open(lj._verify(table, 1), "doc_ids", "later")
    assert dict(zip(got["doc_ids"].tolist(), got["later"].tolist())) == {3: 1, 4: 0}


def test_planes_keep_their_layout_and_take_no_more_than_a_copy():
    values = np.random.default_rng(1).integers(0, 1 << 40, 200_000).astype("<u8")
    view = values.view(np.uint8).reshape(-1, 8).T
    assert packed.planes(values) == view.tobytes()
    for kind in ("<u8", "<i4", "u1"):
        some = values[:1000].astype(kind)
        assert (packed.from_planes(packed.planes(some), kind) == some).all() and not len(packed.from_planes(b"", kind))

    def least(f, *args):
        return min(timeit.repeat(lambda: f(*args), number=1, repeat=7))

    assert least(packed.planes, values) < 4 * least(lambda: np.ascontiguousarray(view).tobytes())
    raw = packed.planes(values)
    assert least(packed.from_planes, raw, "<u8") < 5 * least(lambda: np.ascontiguousarray(view).tobytes())


def test_suffixes_are_sorted_by_several_symbols_at_first(monkeypatch):
    from varietywin.llm import suffix_bwt

    sorts = []
    argsort = np.argsort
    monkeypatch.setattr(suffix_bwt.np, "argsort", lambda *a, **b: sorts.append(1) or argsort(*a, **b))
    symbols = np.array([a for x in range(8) for y in range(8) for a in (x, y, 8 + x)], np.int64)  # no six of them come twice
    order, rank = suffix_bwt.suffix_array(symbols)
    assert len(sorts) == 1
    assert order.tolist() == sorted(range(len(symbols)), key=lambda i: symbols[i:].tolist()) and (rank[order] == np.arange(len(symbols))).all()
    for n in (1, 2, 5, 40):
        few = np.random.default_rng(n).integers(0, 2, n).astype(np.int64)
        assert suffix_bwt.suffix_array(few)[0].tolist() == sorted(range(n), key=lambda i: few[i:].tolist())


def _split_hashes(texts):
    ids = list(range(len(texts)))
    lines = lj._Lines(ids, [0] * len(ids), texts, {})
    ends = np.append(0, np.cumsum(lines.counts))
    return {(int(d), int(k)): lines.hashes[ends[n] : ends[n + 1]].tolist() for n, (d, k) in enumerate(zip(lines.key["doc_ids"], lines.key["lines"]))}


def test_words_of_a_slice_are_hashed_as_split_has_them():
    texts = [None, "", "\n", "a b\n\n  \x0b\nc\td", "\x1c x\x00 x\u2028y\r\n", "e", "12345678 123456789 1234567890123456 12345678901234567 123456789 é" + "é" * 30, "last"]
    texts += ["w" * k + " " + "w" * k for k in range(1, 40)]
    got, of = _split_hashes(texts), {}
    for d, text in enumerate(texts):
        for k, line in enumerate((text or "").encode().split(b"\n")):
            words = line.split()
            assert len(got.pop((d, k), [])) == len(words)
            for word, h in zip(words, _split_hashes(texts).get((d, k), [])):
                assert of.setdefault(word, h) == h
    assert not got and len(set(of.values())) == len(of)


def test_words_whose_upper_hashes_collide_stay_two():
    one = np.uint64(5 << 40)
    hashes, counts = np.array([one, one + np.uint64(1), one, 7, 7, 9, 7], np.uint64), np.array([4, 3])
    code, sizes = lj._distinct(hashes, counts, np.zeros(1 << lj.COUNT_BITS, np.uint8))
    assert sizes.tolist() == [3, 2] and len(code) == 5 and (np.diff(code.astype(np.int64)) >= 0).all()
    code, sizes = lj._distinct(hashes << np.uint64(22), counts, np.zeros(1 << lj.COUNT_BITS, np.uint8))
    assert sizes.tolist() == [3, 2] and len(code) == 5


def test_documents_with_an_asked_line_pass_and_few_others():
    r = np.random.default_rng(3)
    docs = np.append(r.integers(-(1 << 62), 1 << 62, 5000), packed.NULL_ID)
    kinds, asked = r.integers(0, 3, len(docs)), np.append(r.random(5000) < 0.1, True)
    for shards in (1, 7):
        shard = packed.shard_numbers(docs, kinds, shards)
        asks = lj._pack(shard[asked], {n: np.zeros(asked.sum(), np.int64) for n in lj._TYPES} | {"doc_ids": docs[asked], "variants": kinds[asked]}, lj._ASK_SCHEMA)
        rows = [lj._asked_bits(asks.slice(k, 1), shards).to_pylist()[0] for k in range(asks.num_rows)]
        got = lj._may_have({x["shard"]: np.frombuffer(x["bits"], np.uint8) for x in rows}, docs, kinds, shards)
        assert got[asked].all() and got.sum() < asked.sum() + 20


def test_slices_of_rows_hold_every_row_once():
    for texts in ([], [None], ["a" * 9, None, "é" * 5, "", "b" * 30, "c"], ["a"] * 100):
        got = lj._row_slices(pa.chunked_array([texts[:2], texts[2:]], pa.string()), 10)
        assert [k for lo, hi in got for k in range(lo, hi)] == list(range(len(texts))) and all(lo < hi for lo, hi in got)
        assert all(sum(len((t or "").encode()) for t in texts[lo : hi - 1]) <= 20 for lo, hi in got)


def test_words_cost_less_than_a_split_and_a_hash_each():
    import xxhash

    r = np.random.default_rng(4)
    words = [f"w{k}" for k in r.integers(0, 1 << 30, 50_000)]
    texts = ["\n".join(" ".join(words[k] for k in r.integers(0, len(words), 40)) for _ in range(50)) for _ in range(50)]

    def least(f):
        return min(timeit.repeat(f, number=1, repeat=15))

    def singly():
        return [b"".join(map(xxhash.xxh3_64_digest, set(line.split()))) for t in texts for line in t.encode().split(b"\n")]

    assert least(lambda: lj._Lines([0] * 50, [0] * 50, texts, {})) < 0.8 * least(singly)
