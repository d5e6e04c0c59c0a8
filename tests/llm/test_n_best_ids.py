"""the operator gives out the segmentations themselves, and the query's digests come from them."""

import zlib

import numpy as np

from varietywin.llm import entries, piece_lattice


def test_ids_decode_to_the_text(spark, sf):
    model = piece_lattice.PieceModel(entries.piece_bpe_path())
    texts = {1: "the cat", 2: "été ☃x", 3: None}
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    found = piece_lattice.encode_n_best(docs, entries.piece_bpe_path(), 3).collect()
    assert {r.doc_id for r in found} == {1, 2, 3}
    for r in found:
        assert model.decode(np.frombuffer(r.ids, "<u4").tolist()) == (texts[r.doc_id] or "")
        assert r.ids_crc32 == zlib.crc32(r.ids) and r.n_pieces == len(r.ids) // 4
    assert entries.op4_n_best_pieces(spark, sf).columns == ["doc_id", "rank", "n_pieces", "score", "ids_crc32"]
