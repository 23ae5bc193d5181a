"""New words are merged together: the same ids as the tokenizer's, without asking its model, in a bounded table."""

import numpy as np
from minorlens import _tokenizer_assets
import pyarrow as pa
from tokenizers import Tokenizer

from minorlens.llm import common, packing

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def words(n, seed=5):
    """Words of 1 to 40 letters, plain and with accents; some of more bytes than are merged together."""
    rng = np.random.default_rng(seed)
    letters = list("etaoinshrdlu" * 4 + "bcfgjkmpqvwxyzéèüñßªǆ")
    return ["".join(rng.choice(letters, k)) for k in rng.integers(1, 41, n)] + ["é" * 40, "th" * 32, "th" * 33, "a", "é"]


def wanted(model, text):
    return [*model.encode(text, add_special_tokens=False).ids, packing.CLOSING_ID]


def parts(found):
    ids, bounds = found
    return [ids[a:b].tolist() for a, b in zip(bounds[:-1], bounds[1:])]


def test_words_merged_together_equal_the_tokenizer():
    model, some = Tokenizer.from_file(PATH), words(3000)
    texts = [" ".join(some[i:i + 7]) for i in range(0, len(some), 7)] + ["", "it's 12th, the end."]
    assert parts(packing.TextEncoder(PATH).encode_all(pa.array(texts))) == [wanted(model, t) for t in texts]


def test_the_model_is_not_asked_for_many_words():
    class Counted:
        def __init__(self, model):
            self.model, self.asked = model, 0

        def tokenize(self, piece):
            self.asked += 1
            return self.model.tokenize(piece)

    encoder = packing.TextEncoder(PATH)
    encoder.model = Counted(encoder.model)
    encoder.encode(" ".join(words(2000)))
    assert encoder.model.asked <= 2  # the two words that are too long


def test_a_full_table_changes_no_ids(monkeypatch):
    monkeypatch.setattr(packing, "CACHE_SIZE", 300)
    model, encoder, some = Tokenizer.from_file(PATH), packing.TextEncoder(PATH), words(1200)
    texts = [" ".join(some[i:i + 200]) for i in range(0, 1200, 200)] * 2
    for t in texts:
        assert np.frombuffer(encoder.encode(t), encoder.dtype).tolist() == wanted(model, t)
    assert len(encoder.pieces) == len(encoder.start) == len(encoder.count) <= 300 and encoder.count.sum() == len(encoder.flat)


def test_maps_give_memory_back_and_keep_their_batches(monkeypatch):
    calls = []
    monkeypatch.setattr(common, "give_back", lambda: calls.append(1))
    assert list(common.giving_back(lambda batches: (2 * b for b in batches))(iter([1, 2, 3]))) == [2, 4, 6] and len(calls) == 2
