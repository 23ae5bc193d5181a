"""Texts are encoded as arrays: the same ids, with few calls of the tokenizer's model and in bounded parts."""

import numpy as np
from minorlens import _tokenizer_assets
import pyarrow as pa
from tokenizers import Tokenizer

from minorlens.llm import packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")
TEXTS = ["One two, three... it's (one) two", None, "", "İ Σας　é", "two. TWO! two?\ttwo;", "a<|endoftext|>b", "  été,été  "] * 5


def wanted(text):
    return [*Tokenizer.from_file(PATH).encode(text or "", add_special_tokens=False).ids, packing.CLOSING_ID]


def test_many_texts_at_once_equal_the_tokenizer():
    ids, bounds = packing.TextEncoder(PATH).encode_all(pa.array(TEXTS))
    assert [ids[a:b].tolist() for a, b in zip(bounds[:-1], bounds[1:])] == [wanted(t) for t in TEXTS[:7]] * 5


def test_a_word_is_merged_once_whatever_stands_behind_it():
    class Counted:
        def __init__(self, model):
            self.model, self.asked = model, []

        def tokenize(self, piece):
            self.asked.append(piece)
            return self.model.tokenize(piece)

    encoder = packing.TextEncoder(PATH)
    encoder.model = Counted(encoder.model)
    encoder.encode("Word word, word. word! word?")
    assert encoder.model.asked.count("word") == 1


def test_slices_hold_all_rows_in_order(monkeypatch):
    monkeypatch.setattr(packing, "SLICE", 40)
    batch = pa.RecordBatch.from_arrays([pa.array(TEXTS), pa.array(range(len(TEXTS)))], ["text", "at"])
    parts = list(packing.slices(batch, "text"))
    assert len(parts) > 5 and [x for p in parts for x in p.column("at").to_pylist()] == list(range(len(TEXTS)))
    assert list(packing.slices(batch.slice(0, 0), "text")) == []


def test_term_counts():
    for ids in (np.array([5, 1, 5, 5, 0], "<u2"), np.array([3]), np.array([70_000, 2, 70_000], "<u4")):
        want = np.unique(ids, return_counts=True)
        assert all(np.array_equal(a, b) for a, b in zip(packing.term_counts(ids), want))


def test_keys_of_any_type_and_null_ids(spark):
    """A null key among longs beyond 2^53 leaves the others as they are."""
    big = (1 << 60) + 1
    rows = spark.createDataFrame([(big, "a b"), (None, "c"), (big + 2, None)], "doc_id long, text string")
    assert {r.doc_id for r in packing.pack(rows, PATH).collect()} == {big, None, big + 2}
    names = rows.selectExpr("named_struct('a', doc_id) AS doc_id", "text")
    assert {tuple(r.doc_id) for r in packing.pack(names, PATH).collect()} == {(big,), (None,), (big + 2,)}
