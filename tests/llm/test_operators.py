"""Operators against brute force, libraries and round trips, on small tables with every odd case."""

import collections
import hashlib
import random
import zlib

import numpy as np
import pytest

from varietywin.llm import bit_sliced_topk, byte_substrings, components, entries, line_join, packing, piece_lattice, quality_rules, simhash, token_store, word_substrings, wrapper_induction
from varietywin.llm.elias_fano import EliasFano
from varietywin.llm.scratch import cut, new_path
from varietywin.llm.suffix_bwt import repeated_starts

SCHEMA = "doc_id long, text string"
ODD = [(1, "one two three " * 40), (2, None), (3, ""), (4, " \n\t"), (5, "one two three " * 40), (5, "other words here"), (5, None), (6, "ünï çødé ☃ " * 30), (7, "x"), (None, "one two three " * 20), (8, "a\x1cb c\xa0d <|endoftext|> e"), (9, "z" * 3000), (10, "ünï çødé ☃ " * 31), (10, "ünï çødé ☃ " * 31)]


def table(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def some(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    return [(r.doc_id, r.text) for r in docs.select("doc_id", "text").orderBy("doc_id").limit(120).collect()]


def by_id(df):
    out = collections.defaultdict(list)
    for r in df.collect():
        out[r.doc_id].append(tuple(r)[1:])
    return {k: sorted(v) for k, v in out.items()}


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(entries.word_bpe_path())


def encoded(tokenizer, text, end):
    return np.array(tokenizer.encode(text or "", add_special_tokens=False).ids + [end], "<u4")


def test_top_k(spark):
    r = np.random.default_rng(2)
    rows = [(i, [float(x) for x in r.normal(0, 0.2, 8)]) for i in range(300)]
    rows += [(300 + i, rows[0][1]) for i in range(40)] + [(400, None), (401, [float("nan")] * 8), (402, [None] * 8), (403, rows[5][1]), (403, rows[5][1]), (None, rows[1][1]), (404, [0.0] * 8), (405, [0.5, -0.5])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    codes = cut(bit_sliced_topk.quantise(df), "codes")
    got = bit_sliced_topk.search(codes, codes.where("vec_id % 20 = 0"), 7).collect()
    usable = [(i, np.pad(np.floor(64 * np.array(v, np.float32).astype(float)).astype(int), (0, 8 - len(v)))) for i, v in rows if i is not None and v is not None and None not in v and np.isfinite(v).all()]
    for q, vector in ((i, v) for i, v in usable if i % 20 == 0):
        want = sorted((-int(vector @ v), i) for i, v in usable if i != q)[:7]
        assert [(-x.score, x.vec_id) for x in sorted((x for x in got if x.query_id == q), key=lambda x: x["rank"])] == want
    empty = codes.where("false")
    assert bit_sliced_topk.search(empty, empty, 3).count() == 0


PAGE = '<html><head><title>t</title><script>var a="</p>";</script></head><body><header>Site</header><nav><a href=x>Home</a></nav><div class="cookie-notice">ok?</div><div id=main><article><h1>{0}</h1><p>{1} &amp; <b>bold\n text</b><br>more<p>{2}<p>Share this page</article><div class="user-comments"><p>I disagree</p></div></div><aside>side</aside><form>f</form><footer>&copy;</footer></body></html>'


def test_wrapper(spark):
    rows = [(k, f"http://h{k % 2}.example.com/{k}", PAGE.format(f"Title {k}", f"First {k}", f"Second {k} words")) for k in range(300)]
    rows += [(900, None, "<p>lone"), (901, "http://q/", None), (902, "http://q/", ""), (903, "bad", "a < b <p>c</p> <!-- x"), (903, "bad", "a < b <p>c</p> <!-- x")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({"host": entries.F.lit(1), "part": entries.F.lit(2)})
    got = wrapper_induction.extract_pages(df).collect()
    assert len(got) == len(rows)
    text = {r.page_id: r.text for r in got}
    # The sharing line is the same on all pages of a host: template, not content.
    assert all(text[k] == f"Title {k}\n\nFirst {k} & bold text more\n\nSecond {k} words" for k in range(300))
    assert (text[900], text[901], text[902], text[903]) == ("lone", "", "", "a < b\n\nc")
    assert all(r.n_chars == len(r.text) for r in got)


def test_tree_match_aligns_in_order():
    a, b = wrapper_induction.Page("<div><h1>x</h1><p>y</p><ul><li>z</ul></div>"), wrapper_induction.Page("<div><p>y</p><table><tr><td>q</table><ul><li>z</ul></div>")
    size, pairs = wrapper_induction.tree_match(a.root, b.root)
    assert size == 5 and [x.label for x, _ in pairs].count("li") == 1


@pytest.mark.parametrize("n,step", [(0, 1), (1, 5), (2, 0), (700, 3), (1000, 5000)])
def test_elias_fano(n, step):
    v = np.cumsum(np.random.default_rng(n).integers(0, step + 1, n))
    e = EliasFano.from_bytes(EliasFano.encode(v).to_bytes())
    assert e.decode().tolist() == v.tolist() == [e.select(i) for i in range(n)]
    with pytest.raises(ValueError):
        EliasFano.encode(np.array([2, 1]))


def test_token_store(spark, some, tokenizer):
    for rows in (some, ODD, []):
        path = new_path(spark, "t")
        token_store.write_tokens(table(spark, rows), path, entries.word_bpe_path(), 2)
        got = sorted(token_store.read_tokens(spark, path).collect(), key=lambda r: r.start)
        assert [r.doc_id for r in got] == sorted((i for i, _ in rows), key=lambda i: (i is not None, i))
        starts = np.cumsum([0] + [r.n_tokens for r in got])[:-1].tolist()
        assert [r.start for r in got] == starts
        want = collections.Counter((i, len(e := encoded(tokenizer, t, 2)), zlib.crc32(e.tobytes())) for i, t in rows)
        assert collections.Counter((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want


def test_packing(spark, some, tokenizer):
    for rows, capacity in ((some, 4096), (ODD, 64), ([], 64)):
        got = packing.pack_documents(table(spark, rows), entries.word_bpe_path(), 1, capacity).collect()
        want = collections.Counter()
        for i, t in rows:
            ids = encoded(tokenizer, t, 1)
            for k, at in enumerate(range(0, len(ids), capacity)):
                want[i, k, at, len(ids[at : at + capacity]), zlib.crc32(ids[at : at + capacity].tobytes())] += 1
        assert collections.Counter(tuple(r)[:5] for r in got) == want
        bins = collections.defaultdict(list)
        for r in got:
            bins[r.sequence_id].append((r.offset, r.length))
        for places in bins.values():
            ends = np.cumsum([0] + [n for _, n in sorted(places)])
            assert [o for o, _ in sorted(places)] == ends[:-1].tolist() and ends[-1] <= capacity


def test_two_replace_one():
    # Greedy leaves 6 + 3 of 10; the 3 gives way to 2 + 2.
    assert (1, {6: 1, 2: 2}) in packing._fill({6: 1, 3: 1, 2: 2}, 10, True)
    counts = dict(collections.Counter(random.Random(1).choices(range(1, 101), k=3000)))
    plan = packing.plan_bins(counts, 100)
    used = collections.Counter()
    for n, bin_ in plan:
        assert sum(k * c for k, c in bin_.items()) <= 100
        used.update({k: c * n for k, c in bin_.items()})
    assert used == counts and sum(n for n, _ in plan) <= 1.02 * sum(k * c for k, c in counts.items()) / 100 + 1


def _segmentations(model, text):
    found = []

    def walk(i, score, ids):
        if i == len(text):
            found.append((-score, ids))
            return
        single = False
        for j in range(i + 1, len(text) + 1):
            if piece := model.pieces.get(text[i:j]):
                single = single or j == i + 1
                walk(j, score + piece[1], ids + (piece[0],))
        if not single:
            walk(i + 1, score + model.unknown_score, ids + tuple(np.frombuffer(model._fallback(text[i]), '>u4')[::-1].tolist()))

    walk(0, 0.0, ())
    return sorted(found)


def test_n_best(spark):
    model = piece_lattice.PieceModel(entries.piece_bpe_path())
    for text in ("the cat", "a  b", "été ☃x", "to be or", "xx\ny", "hello"):
        got = [(-s, tuple(np.frombuffer(x, "<u4").tolist())) for s, x in model.n_best(text, 5)]
        every = _segmentations(model, model.processor.normalize(text))
        assert [s for s, _ in got] == [s for s, _ in every[:5]] and len(set(got)) == len(got) and set(got) <= set(every)
        assert model.decode(got[0][1]) == text
    for chunk in ("▁the", "▁aaaaaaa", "▁===="):
        every = sorted(_segmentations(model, chunk), key=lambda x: (x[0], x[1][::-1]))
        assert [(-s, tuple(np.frombuffer(ids, "<u4").tolist())) for s, ids in model.lattice_best(chunk, 6)] == every[:6]
    assert len(model.lattice_best("▁" + "=" * 400, 4)) == 4  # very many equal paths
    rows = piece_lattice.encode_n_best(table(spark, ODD), entries.piece_bpe_path(), 3).collect()
    assert {r.doc_id for r in rows if r["rank"] == 1} == {i for i, _ in ODD}
    for i, t in ODD:
        for _, x in model.n_best(t or "", 3):
            assert model.decode(np.frombuffer(x, "<u4").tolist()) == (t or "")
    assert piece_lattice.encode_n_best(table(spark, []), entries.piece_bpe_path(), 3).count() == 0


def _lines(rows):
    everything = [(i, t, k, set(line.encode().split())) for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")) for k, line in enumerate((t or "").split("\n"))]
    gone = collections.Counter()
    dead = set()
    for n, (i, t, k, w) in enumerate(everything):
        if w and any(5 * len(w & o) >= 4 * len(w | o) for *_, o in everything[:n] if o):
            dead.add(n)
    at, out = 0, collections.defaultdict(list)
    for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")):
        lines = (t or "").split("\n")
        kept = [x for k, x in enumerate(lines) if at + k not in dead]
        at += len(lines)
        out[i].append((len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return {k: sorted(v) for k, v in out.items()}


def test_line_join(spark, some):
    r = random.Random(5)
    words = [f"w{i}" for i in range(40)]
    near = [(1000 + i, "\n".join(" ".join(r.sample(words[: r.choice([8, 40])], r.randint(1, 8))) for _ in range(4))) for i in range(60)]
    base = [f"x{i}" for i in range(20)]
    for i in range(80):  # a group of like lines around the limit
        b = list(base)
        for _ in range(3):
            b[r.randrange(20)] = f"y{r.randrange(60)}"
        near.append((2000 + i, " ".join(b)))
    for rows in (near, some[:60], ODD):
        assert by_id(line_join.repeated_lines(table(spark, rows))) == _lines(rows)
    assert line_join.repeated_lines(table(spark, [])).count() == 0


def _repeated_words(rows, window=13):
    first = {}
    for i, t in rows:
        w = (t or "").encode().split()
        for k in range(len(w) - window + 1):
            g = tuple(w[k : k + window])
            if i is not None:
                first[g] = min(first.get(g, i), i)
    out = collections.defaultdict(list)
    for i, t in rows:
        w = (t or "").encode().split()
        gone = {k + s for k in range(len(w) - window + 1) if i is not None and first[tuple(w[k : k + window])] < i for s in range(window)}
        out[i].append((len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return {k: sorted(v) for k, v in out.items()}


def test_word_substrings(spark, some):
    for rows in (some, ODD):
        assert by_id(word_substrings.repeated_words(table(spark, rows))) == _repeated_words(rows)
    assert word_substrings.repeated_words(table(spark, [])).count() == 0


def test_bounded_transform():
    for seed in range(60):
        r = random.Random(seed)
        length = r.randint(1, 6)
        strings = [bytes(r.choice(b"abc") for _ in range(r.randint(0, 25))) for _ in range(r.randint(1, 5))]
        seen = collections.Counter(s[i : i + length] for s in strings for i in range(len(s) - length + 1))
        assert [g.tolist() for g in repeated_starts(strings, length)] == [[i for i in range(len(s) - length + 1) if seen[s[i : i + length]] > 1] for s in strings]


def _repeated_bytes(rows, window):
    seen = collections.Counter(b[k : k + window] for _, t in rows for b in [(t or "").encode()] for k in range(len(b) - window + 1))
    out = collections.defaultdict(list)
    for i, t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for k in range(len(b) - window + 1):
            if seen[b[k : k + window]] > 1:
                gone[k : k + window] = b"\1" * window
        spans = sum(1 for k in range(len(b)) if gone[k] and (not k or not gone[k - 1]))
        out[i].append((len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest()))
    return {k: sorted(v) for k, v in out.items()}


def test_byte_substrings(spark, some):
    for rows, window in ((some, 200), (ODD, 200), (ODD, 64)):
        assert by_id(byte_substrings.repeated_bytes(table(spark, rows), window)) == _repeated_bytes(rows, window)
    assert byte_substrings.repeated_bytes(table(spark, [])).count() == 0


def _fingerprint(text):
    import xxhash

    w = (text or "").encode().lower().split()
    grams = [b" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def _components(rows):
    fps = [_fingerprint(t) for _, t in rows]
    root = list(range(len(rows)))
    find = lambda i: i if root[i] == i else find(root[i])
    for i in range(len(rows)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                root[max(find(i), find(j))] = min(find(i), find(j))
    least = collections.defaultdict(lambda: None)
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[find(k)] = i if least[find(k)] is None else min(i, least[find(k)])
    out = collections.defaultdict(list)
    for k, (i, _) in enumerate(rows):
        out[i].append((f"{fps[k]:016x}", least[find(k)]))
    return {k: sorted(v) for k, v in out.items()}


def test_simhash(spark, some):
    for rows in (some, ODD):
        assert by_id(simhash.simhash_components(table(spark, rows))) == _components(rows)
    assert simhash.simhash_components(table(spark, [])).count() == 0


def test_chained_links_and_long_runs(spark, monkeypatch):
    r = random.Random(7)
    fps, now = set(), 0x0123456789ABCDEF
    for _ in range(150):  # a chain: ends far apart, all one component
        now ^= 1 << r.randrange(40)
        fps.add(now)
    base = r.getrandbits(64)
    fps |= {base ^ (1 << a) ^ (1 << b) for a in range(26) for b in range(26)} | {r.getrandbits(64) for _ in range(200)}
    fps = sorted(simhash._signed(x) for x in fps)
    monkeypatch.setattr(simhash, "CHUNK", 50)
    links = simhash.link(spark.createDataFrame([(x,) for x in fps], "fp long"))
    got = {r.node: r.root for r in components.components(links).collect()}
    root = {x: x for x in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, x in enumerate(fps):
        for y in fps[:k]:
            if ((x ^ y) & (1 << 64) - 1).bit_count() <= 2:
                a, b = sorted((find(x), find(y)))
                root[b] = a
    assert all(got.get(x, x) == find(x) for x in fps)


def test_quality(spark):
    clean = " ".join(f"word{k}" for k in range(60))
    rows = [(1, clean), (2, None), (3, ""), (4, "few words"), (5, "a b c d e f g h " * 10), (6, "one ### two *** " * 2 + clean.replace(" ", " ## ")), (7, "\n".join(["same line"] * 40) + clean), (8, "é" * 10 + " " + clean), (9, " ".join(["x" * 30 + str(k) for k in range(40)]))]
    got = {r.doc_id: r for r in quality_rules.quality_report(table(spark, rows)).collect()}
    assert (got[1].n_words, got[1].word_chars, got[1].n_repeat_words, got[1].kept) == (60, len(clean.replace(" ", "")), 0, True)
    assert [got[i].base_failed for i in (2, 3, 4, 5)] == [True] * 4
    assert got[5].n_repeat_words == 80 and got[7].n_dup_lines == 38
    assert [got[i].kept for i in (6, 7, 8, 9)] == [False, False, True, False]
    wide = table(spark, rows).withColumns({"_row": entries.F.lit(1), "_words": entries.F.lit(2), "n_words": entries.F.lit("z")})
    kept = quality_rules.quality_filter(wide)
    assert kept.columns == wide.columns and sorted(r.doc_id for r in kept.collect()) == [1, 8]
    assert quality_rules.quality_report(table(spark, [])).count() == 0 == quality_rules.quality_filter(table(spark, [])).count()
    for order in (quality_rules.RULES, quality_rules.RULES[::-1]):
        assert sorted(r.doc_id for r in quality_rules.cascade(table(spark, rows), order).collect()) == [1, 8]


def test_short_lines_are_kept_and_order_is_steady(spark):
    """A song with a refrain and short lines of a dialogue stay; lines of which most repeat go."""
    song = "\n".join(w for k in range(12) for w in (f"verse {k} goes on {k}", f"so {k} we sing", *(["la la oh"] if k % 3 == 0 else [])))
    spam = "\n".join([f"line {k}" for k in range(10)] + ["buy now at once"] * 30)
    rows = [(1, song), (2, spam)]
    assert {r.doc_id: r.kept for r in quality_rules.quality_report(table(spark, rows)).collect()}[1]
    assert [r.doc_id for r in quality_rules.cascade(table(spark, rows), quality_rules.RULES[2:3]).collect()] == [1]
    order = [r.name for r in quality_rules.order_rules(table(spark, rows * 50))]
    assert sorted(order) == sorted(r.name for r in quality_rules.RULES)


def test_huge_components(spark):
    """Vectors whose scores no long holds take no part; nothing fails."""
    rows = [(1, [1e30, 0.0]), (2, [1.0, 2.0]), (3, [-3.0, 4.5]), (4, [float("inf"), 1.0]), (5, [3e7, -3e7])]
    codes = cut(bit_sliced_topk.quantise(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")), "huge")
    assert sorted(r.vec_id for r in codes.collect()) == [2, 3]
    rows = [(k, [2.3e7 * (-1) ** (k >> b) for b in range(2)]) for k in range(4)]
    codes = cut(bit_sliced_topk.quantise(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")), "large")
    got = bit_sliced_topk.search(codes, codes, 3).collect()
    assert len(got) == 12 and max(r.score for r in got) == 0 and min(r.score for r in got) == -2 * (64 * 23_000_000) ** 2


def test_ids_of_one_document(spark, tokenizer):
    path = new_path(spark, "some-tokens")
    rows = [(7, "one two"), (3, ""), (9, None), (3, "again and again")]
    token_store.write_tokens(table(spark, rows), path, entries.word_bpe_path(), 2)
    want = lambda t: [*tokenizer.encode(t or "", add_special_tokens=False).ids, 2]
    assert token_store.token_ids(spark, path, 7) == [want("one two")]
    assert sorted(token_store.token_ids(spark, path, 3)) == sorted([want(""), want("again and again")])
    assert token_store.token_ids(spark, path, 8) == []


def test_bins_against_the_lower_bound(spark, some):
    """Within two per cent of the bound that total length sets, and no more sequences than plain greedy filling."""
    counts: dict[int, int] = {}
    for r in packing.cut_pieces(table(spark, some), entries.word_bpe_path(), 1, 4096).collect():
        counts[r.length] = counts.get(r.length, 0) + 1
    bins = sum(n for n, _ in packing.plan_bins(counts, 4096))
    least = -(-sum(k * n for k, n in counts.items()) // 4096)
    greedy = sum(n for n, _ in packing._fill(counts, 4096, False))
    assert least <= bins <= min(greedy, 1.02 * least + 1)


def test_changed_texts(spark):
    copied = " ".join(f"c{k}" for k in range(60))
    rows = [(1, "alpha\n" + copied), (2, "beta gamma\n" + copied + "\ndelta"), (3, copied), (4, None), (None, "epsilon")]
    df = table(spark, rows).withColumns({"v": entries.F.lit(1), "row": entries.F.lit("r"), "new": entries.F.lit(None).cast("string")})
    words = {r.doc_id: r.text for r in word_substrings.remove_repeated_words(df).collect()}
    assert words == {1: rows[0][1], 2: "beta gamma\ndelta", 4: None, None: "epsilon"}
    lines = line_join.remove_repeated_lines(df)
    assert lines.columns == df.columns
    assert {r.doc_id: r.text for r in lines.collect()} == {1: rows[0][1], 2: "beta gamma\ndelta", 4: None, None: "epsilon"}
