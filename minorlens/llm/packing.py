"""Retrieval packing: windows filled with lexically close documents.

Documents are tokenised once and routed by their vocabulary into shards of about equal
token mass: projections of their BM25 weights descend a tree of two-way splits. Each
shard builds a BM25 inverted index whose document frequencies are those of the whole
corpus (terms are vocabulary ids, so that table has a fixed bound). A seed document
opens a window; its unused BM25 neighbours in the shard fill it, best first. A document
that does not fit is cut, and its rest is the seed of the next window, so only the last
window of a shard can have padding.
"""

from __future__ import annotations

import json
import math
import re
import unicodedata
from collections.abc import Iterator
from functools import cached_property, lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.llm.common import batches_of, give_back, giving_back, stage, unstage

#: Found in no text whose characters the tokenizer's normaliser leaves alone once they are in lower case (RE2).
NOT_PLAIN = r"[^\t\n\r -~\x{a1}-\x{24f}]"
#: Besides these, what may spell a special token, and the capital that is two characters in lower case.
NOT_LOOKED_UP = NOT_PLAIN + r"|<\||\x{130}"
#: No pre-token has a letter before one of these, so a space there changes none.
WORD_ENDS = r"(\p{L})([^\s\p{L}\p{N}])"
_letters = "".join(re.escape(c) for c in map(chr, range(0x250)) if unicodedata.category(c)[0] == "L")
_numbers = "".join(re.escape(c) for c in map(chr, range(0x250)) if unicodedata.category(c)[0] == "N")
# The endings and the order of kinds in the pattern that the tokenizer file states.
PRETOKEN = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{_letters}]+|[{_numbers}]|[^\s{_letters}{_numbers}]+")

#: Window length, tokens and documents of a shard, terms of a query, entries of a worker's table, their mean length at most, closing id.
WINDOW, SHARD_TOKENS, SHARD_DOCS, QUERY_TERMS, CACHE_SIZE, CACHE_CHARS, CLOSING_ID = 2048, 1 << 22, 4096, 24, 250_000, 64, 1
#: New pre-tokens from which the table of merges is made.
LEAST_WORDS = 64
#: Bytes of text that are encoded at once, but for a longer text alone.
SLICE = 4 << 20
#: Dimensions of a projection, documents that the splits are learned from, passes of a split, excess from which a shard is dealt again.
SKETCH, LEARN_FROM, PASSES, EXCESS = 64, 1 << 15, 6, 1.5
#: BM25 saturation and length weight.
K1, LENGTH_WEIGHT = 1.2, 0.75


def _byte_marks() -> list[str]:
    """The visible character that stands for each byte in a byte-level vocabulary."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return [chr(b if b in shown else next(rest)) for b in range(256)]


class Merges:
    """The merges of a byte-level vocabulary, done for many words at a time.

    Every round merges each word's pair of least rank, the leftmost of equal ones, until no
    word has a pair that the vocabulary merges. Ranks are looked up in a table with open addresses.
    """

    #: Bytes of the longest word, words at a time, bits of a place in a word; rank of no pair.
    LONGEST, AT_ONCE, BITS, NEVER = 64, 1 << 14, 6, np.int32((1 << 31) - 1)

    def __init__(self, model: dict):
        vocab, suffix, marks = model["vocab"], model.get("end_of_word_suffix") or "", _byte_marks()
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        #: Of each byte inside a word and at its end.
        self.first = np.array([[vocab.get(m, -1) for m in marks], [vocab.get(m + suffix, -1) for m in marks]], np.int32)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.usable = bool((self.first >= 0).all()) and len(pairs) < 1 << 31 - self.BITS and not model.get("continuing_subword_prefix") and not model.get("ignore_merges") and not model.get("dropout")
        pair = np.array([vocab[a] << 32 | vocab[b] for a, b in pairs], np.int64)
        self.bits = max(4, (4 * len(pair)).bit_length())
        self.pairs, self.ranks = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, -1, np.int32)
        rank, slot = np.arange(len(pair)), self._slot(pair)
        while len(rank):
            free = np.flatnonzero(self.pairs[slot] == -1)
            taken, which = np.unique(slot[free], return_index=True)
            put = free[which]
            self.pairs[taken], self.ranks[taken] = pair[rank[put]], rank[put]
            rank, slot = np.delete(rank, put), self._next(np.delete(slot, put))

    def _slot(self, pair: np.ndarray) -> np.ndarray:
        return (pair.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).view(np.int64)

    def _next(self, slot: np.ndarray) -> np.ndarray:
        return (slot + 1) & ((1 << self.bits) - 1)

    def order(self, left: np.ndarray, right: np.ndarray, place: np.ndarray | int) -> np.ndarray:
        """Rank and place of each pair in one number, NEVER where it is not merged."""
        pair = left.astype(np.int64) << 32 | right
        slot = self._slot(pair)
        there = self.pairs[slot]
        rank = np.where(there == pair, self.ranks[slot], -1)
        todo = np.flatnonzero((there != pair) & (there != -1))
        while len(todo):
            slot[todo] = self._next(slot[todo])
            there = self.pairs[slot[todo]]
            hit = there == pair[todo]
            rank[todo[hit]] = self.ranks[slot[todo[hit]]]
            todo = todo[~hit & (there != -1)]
        return np.where(rank >= 0, rank << self.BITS | place, self.NEVER)

    def ids(self, data: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words of 1 to LONGEST bytes that lie in data, and how many each has."""
        by_size = np.argsort(size, kind="stable")
        parts = [by_size[a:a + self.AT_ONCE] for a in range(0, len(size), self.AT_ONCE)]
        count, found = np.zeros(len(size), np.int64), []
        for rows in parts:
            ids = self._merged(data, start[rows], size[rows]).T
            count[rows] = (ids >= 0).sum(axis=1)
            found.append(ids[ids >= 0])
        # from the order of sizes back to that of the words
        flat, n = np.concatenate(found), count[by_size]
        begin = np.empty(len(size), np.int64)
        begin[by_size] = np.cumsum(n) - n
        return _gathered(flat, begin, count), count

    def _merged(self, data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """One column a word: its ids, and -1 where there is none."""
        n, most = len(size), int(size.max())
        place = np.arange(most, dtype=np.int32)[:, None]
        byte = data[np.minimum(start + place, len(data) - 1)]
        ids = np.where(place < size, np.where(place == size - 1, self.first[1][byte], self.first[0][byte]), -1)
        order = np.full((most, n), self.NEVER, np.int32)
        for k in range(most - 1):
            on = np.flatnonzero(size > k + 1)
            order[k, on] = self.order(ids[k, on], ids[k + 1, on], k)
        after, before = np.repeat(place + 1, n, axis=1), np.repeat(place - 1, n, axis=1)
        word, least = np.arange(n), order.min(axis=0)
        while True:
            on = least != self.NEVER
            word, least = word[on], least[on]
            if not len(word):
                return ids
            at, new = least & ((1 << self.BITS) - 1), self.made[least >> self.BITS]
            gone = after[at, word]
            follower = after[gone, word]
            ids[at, word], ids[gone, word] = new, -1
            order[at, word] = order[gone, word] = self.NEVER
            after[at, word] = follower
            on = np.flatnonzero(follower < size[word])
            w, a, b = word[on], at[on], follower[on]
            before[b, w] = a
            order[a, w] = self.order(new[on], ids[b, w], a)
            b = before[at, word]
            on = np.flatnonzero(b >= 0)
            w, b = word[on], b[on]
            order[b, w] = self.order(ids[b, w], new[on], b)
            least = order[:, word].min(axis=0)


def _gathered(flat: np.ndarray, start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """count values of flat from each start on, one run after the other."""
    upto = np.cumsum(count)
    total = int(upto[-1]) if len(upto) else 0
    kind = np.int32 if max(total, len(flat)) < 1 << 31 else np.int64
    return flat[np.arange(total, dtype=kind) + np.repeat((start - (upto - count)).astype(kind), count)]


class TextEncoder:
    """Ids of whole texts, from a table of the ids of what stands between white space.

    The tokenizer lower-cases, drops white space, cuts the rest into pre-tokens and merges
    within each, so what stands between white space has the same ids in any text. Texts
    of characters that its normaliser leaves alone but for case are split as arrays, many at a
    time, words parted from the marks behind them, and looked up in a table that is an Arrow array
    and its ids. New pieces are cut by the same pattern and merged together, or, as long as there
    were few, by the tokenizer's model; all other texts, and those that may spell a special token, go to
    it as they are. The tokenizer is loaded only for these. A full table is kept as it is, and what it
    lacks is merged for each slice.
    """

    def __init__(self, path: str):
        self.path, self.marks, self.merges = path, _byte_marks(), None
        self.dtype = np.dtype(id_type(path))
        # the closing id is a piece that no text has
        self.pieces, self.flat, self.start, self.count = pa.array([" "]), np.array([CLOSING_ID], self.dtype), np.zeros(1, np.int32), np.ones(1, np.int32)

    @property
    def closing(self) -> bytes:
        """What encode() puts at a text's end."""
        return np.array([CLOSING_ID], self.dtype).tobytes()

    @cached_property
    def tokenizer(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    @cached_property
    def model(self):
        return self.tokenizer.model

    def _ids(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each piece, and how many it has."""
        whole = pc.utf8_is_alpha(pieces)
        cut = [PRETOKEN.findall(p) for p in pieces.filter(pc.invert(whole)).to_pylist()]
        whole = whole.to_numpy(zero_copy_only=False)
        held = np.ones(len(pieces), np.int64)
        held[~whole] = [len(c) for c in cut]
        # the words, then what the others were cut into
        words = pa.concat_arrays([pieces.filter(pa.array(whole)), pa.array([p for c in cut for p in c], pa.string())])
        first = np.empty(len(pieces), np.int64)
        first[whole] = np.arange(whole.sum())
        first[~whole] = whole.sum() + np.cumsum(held[~whole]) - held[~whole]
        flat, count = self._merged(words)
        upto = np.concatenate([[0], np.cumsum(count)])
        n = upto[first + held] - upto[first]
        return _gathered(flat, upto[first], n), n

    def _merged(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each pre-token, and how many it has."""
        if self.merges is None and len(words) >= LEAST_WORDS:
            with open(self.path, encoding="utf-8") as f:
                self.merges = Merges(json.load(f)["model"])
        bounds, data = np.frombuffer(words.buffers()[1], np.int32)[words.offset:][:len(words) + 1], np.frombuffer(words.buffers()[2] or b"", np.uint8)
        size = np.diff(bounds)
        together = np.full(len(words), self.merges is not None and self.merges.usable) & (size <= Merges.LONGEST)
        alone = [[t.id for t in self.model.tokenize("".join([self.marks[b] for b in p.encode()]))] for p in words.filter(pa.array(~together)).to_pylist()]
        flat, count = np.array([i for x in alone for i in x], self.dtype), np.zeros(len(words), np.int64)
        count[~together] = [len(x) for x in alone]
        if not together.any():
            return flat, count
        start = np.zeros(len(words), np.int64)
        start[~together] = np.cumsum(count[~together]) - count[~together]
        ids, n = self.merges.ids(data, bounds[:-1][together].astype(np.int64), size[together])
        count[together], start[together] = n, len(flat) + np.cumsum(n) - n
        return _gathered(np.concatenate([flat, ids.astype(self.dtype)]), start, count), count

    def _looked_up(self, pieces: pa.Array) -> tuple[np.ndarray, tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Each piece's place in a table, and that table: all ids, where each entry starts and how many it has."""
        at = pc.index_in(pieces, value_set=self.pieces)
        table = self.flat, self.start, self.count
        if at.null_count:
            lacking = at.is_null()
            new = pieces.filter(lacking).dictionary_encode()
            place = pc.fill_null(at, 0).to_numpy().copy()
            place[lacking.to_numpy(zero_copy_only=False)] = new.indices.to_numpy() + len(self.pieces)
            ids, n = self._ids(new.dictionary)
            table = np.concatenate([self.flat, ids]), np.concatenate([self.start, (len(self.flat) + np.cumsum(n) - n).astype(np.int32)]), np.concatenate([self.count, n.astype(np.int32)])
            if len(self.pieces) + len(n) <= CACHE_SIZE and len(new.dictionary) * CACHE_CHARS >= new.dictionary.nbytes:
                self.pieces = pa.concat_arrays([self.pieces, new.dictionary])
                self.flat, self.start, self.count = table
            return place, table
        return at.to_numpy(), table

    def encode(self, text: str | None) -> bytes:
        """Little-endian ids of dtype, the closing id at the end."""
        return self.encode_all(pa.array([text], pa.string()))[0].tobytes()

    def encode_all(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, each with the closing id at its end, and len(texts) + 1 bounds."""
        texts = texts.fill_null("")
        low = pc.utf8_lower(texts)
        odd = pc.or_(pc.match_substring_regex(texts, NOT_LOOKED_UP), pc.match_substring_regex(low, NOT_PLAIN))
        pieces = pc.ascii_split_whitespace(pc.replace_substring_regex(pc.if_else(odd, "", low), WORD_ENDS, r"\1 \2"))
        ends = pieces.offsets.to_numpy()
        place, (flat, start, count) = self._looked_up(pieces.values)
        low = pieces = None
        place = np.insert(place, ends[1:], 0)
        ends = np.concatenate([[0], np.cumsum(count[place])])[ends + np.arange(len(ends))]
        ids = _gathered(flat, start[place], count[place])
        if pc.any(odd).as_py():
            each = [ids[a:b] for a, b in zip(ends[:-1], ends[1:])]
            for i in np.flatnonzero(odd.to_numpy(zero_copy_only=False)):
                each[i] = np.array([*self.tokenizer.encode(texts[i].as_py(), add_special_tokens=False).ids, CLOSING_ID], self.dtype)
            ids, ends = np.concatenate(each), np.cumsum([0, *map(len, each)])
        return ids, ends


@lru_cache(maxsize=2)
def id_type(path: str) -> str:
    """Two bytes for an id where the vocabulary allows, else four."""
    with open(path, encoding="utf-8") as f:
        said = json.load(f)
    return "<u2" if max([*said["model"]["vocab"].values(), *(t["id"] for t in said["added_tokens"])]) < 1 << 16 else "<u4"


@lru_cache(maxsize=2)
def encoder_of(path: str) -> TextEncoder:
    """One table for all tasks of a worker process."""
    return TextEncoder(path)


def forget_texts() -> None:
    """Give the table's memory back: all texts are encoded by now, and it takes more room than a shard."""
    if encoder_of.cache_info().currsize:
        encoder_of.cache_clear()
        give_back()


def slices(batch: pa.RecordBatch, text_col: str) -> Iterator[pa.RecordBatch]:
    """The batch in parts of about SLICE bytes of text."""
    part = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text_col)), 0).to_numpy(zero_copy_only=False).astype(np.int64)) // SLICE
    bounds = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(part)]
    for a, b in zip(bounds[:-1], bounds[1:]):
        if a < b:
            yield batch.slice(a, b - a)


def id_lists(column: pa.Array | pa.ChunkedArray, dtype: str) -> list[np.ndarray]:
    """The ids of each row, without copying them."""
    return [np.frombuffer(x.as_buffer(), dtype) for x in column]


def as_binary(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """A binary column of values between bounds."""
    at = bounds * values.itemsize
    small = at[-1] < 1 << 31
    column = pa.Array.from_buffers(pa.binary() if small else pa.large_binary(), len(at) - 1, [None, pa.py_buffer(at.astype(np.int32 if small else np.int64)), pa.py_buffer(values)])
    return column if small else column.cast(pa.binary())


def tokenised(docs: DataFrame, tokenizer_path: str, text_col: str, id_col: str) -> DataFrame:
    """at: the row's number, n, ids (little-endian, of the tokenizer's id_type), and key: the id column."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(tokenizer_path)
        for batch in batches:
            for t in slices(batch, "text"):
                ids, bounds = encoder.encode_all(t.column("text"))
                yield pa.RecordBatch.from_arrays([t.column("at"), t.column("key"), pa.array(np.diff(bounds)), as_binary(ids, bounds)], ["at", "key", "n", "ids"])

    rows = docs.select(F.monotonically_increasing_id().alias("at"), F.col(id_col).alias("key"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(giving_back(encode), f"at long, key {docs.schema[id_col].dataType.simpleString()}, n long, ids binary")


def document_frequencies(tokens: DataFrame, dtype: str = "<u4") -> np.ndarray:
    """In how many documents each id occurs; as long as the largest id, so bounded by the vocabulary."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget_texts()
        seen = np.zeros(1 << 16, np.int64)
        for batch in batches:
            for terms in id_lists(batch.column("ids"), dtype):
                if (top := int(terms.max())) >= len(seen):
                    seen = np.concatenate([seen, np.zeros(top + 1 - len(seen), np.int64)])
                seen[terms] += 1  # repeated indices count once
        terms = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(terms), pa.array(seen[terms])], ["term", "df"])

    rows = tokens.select("ids").mapInArrow(local, "term long, df long").groupBy("term").agg(F.sum("df").alias("df")).collect()
    out = np.zeros(max((r["term"] for r in rows), default=0) + 1, np.int64)
    for r in rows:
        out[r["term"]] = r["df"]
    return out


def bm25(tf: np.ndarray, length: np.ndarray | int, mean_length: float) -> np.ndarray:
    return tf * (K1 + 1) / (tf + K1 * (1 - LENGTH_WEIGHT + LENGTH_WEIGHT * length / mean_length))


def term_counts(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different ids and how often each occurs."""
    ordered = np.sort(ids, kind="stable")  # ids of two bytes are sorted by their digits
    first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
    return ordered[first], np.diff(first, append=len(ordered))


@lru_cache(maxsize=1)
def _directions(terms: int) -> np.ndarray:
    """A fixed random direction of each term."""
    return np.random.Generator(np.random.Philox(17)).standard_normal((terms, SKETCH), np.float32)


def sketch(ids: np.ndarray, idf: np.ndarray, mean_length: float) -> np.ndarray:
    """Projection of a document's BM25 weights, of length 1; equal documents have equal ones."""
    terms, tf = term_counts(ids)
    out = (idf[terms] * bm25(tf, len(ids), mean_length)).astype(np.float32) @ _directions(len(idf)).take(terms, axis=0)
    return out / max(float(np.linalg.norm(out)), 1e-9)


def learn_splits(sketches: np.ndarray, mass: np.ndarray, ties: np.ndarray, n_shards: int) -> list[tuple]:
    """Nodes (direction, bar, tie bar, left, right); a child below 0 is shard -1 - child.

    Each split runs between two means of its documents and halves their mass; equal
    documents at the bar are parted by their tie numbers.
    """
    nodes: list[tuple] = []
    next_shard = 0

    def grow(rows: np.ndarray, shards: int) -> int:
        nonlocal next_shard
        if shards == 1:
            next_shard += 1
            return -next_shard
        x = sketches[rows]
        direction, bar, tie = np.zeros(sketches.shape[1], np.float32), 0.0, 0.5
        if len(rows):
            a = x[0]
            b = x[int(np.argmin(x @ a))]
            for _ in range(PASSES):
                near = x @ (a - b) >= 0
                if near.all() or not near.any():
                    break
                a, b = x[near].mean(axis=0), x[~near].mean(axis=0)
            direction = (b - a).astype(np.float32)
            along = _along(x, direction)
            order = np.lexsort((ties[rows], along))
            upto = np.cumsum(mass[rows][order])
            cut = min(int(np.searchsorted(upto, upto[-1] * (shards // 2) / shards)), len(rows) - 1)
            bar, tie = float(along[order[cut]]), float(ties[rows][order[cut]])
            left = np.zeros(len(rows), bool)
            left[order[:cut + 1]] = True
        else:
            left = np.zeros(0, bool)
        at = len(nodes)
        nodes.append(())
        nodes[at] = (direction, bar, tie, grow(rows[left], shards // 2), grow(rows[~left], shards - shards // 2))
        return at

    grow(np.arange(len(sketches)), n_shards)
    return nodes


def _along(x: np.ndarray, direction: np.ndarray) -> np.ndarray:
    """Places along a direction, coarse enough for equal sketches to be equal in any batch."""
    return np.round((x @ direction).astype(np.float64), 4)


def routed(sketches: np.ndarray, ties: np.ndarray, nodes: list[tuple]) -> np.ndarray:
    """The shard of each document."""
    out = np.zeros(len(sketches), np.int64)
    todo = [(0, np.arange(len(sketches)))] if nodes else []
    while todo:
        at, rows = todo.pop()
        if at < 0:
            out[rows] = -1 - at
            continue
        direction, bar, tie, a, b = nodes[at]
        along = _along(sketches[rows], direction)
        left = (along < bar) | ((along == bar) & (ties[rows] <= tie))
        todo += [(a, rows[left]), (b, rows[~left])]
    return out


class ShardIndex:
    """BM25 over the documents of one shard, with the corpus's frequencies."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean_length: float):
        self.terms, tfs = zip(*map(term_counts, docs))
        doc = np.repeat(np.arange(len(docs)), [len(t) for t in self.terms])
        term, tf = np.concatenate(self.terms), np.concatenate(tfs).astype(np.float32)
        length = np.array([len(d) for d in docs], np.float32)[doc]
        weight = idf[term] * bm25(tf, length, mean_length)
        order = np.argsort(term, kind="stable")
        self.doc, self.weight = doc[order], weight[order].astype(np.float32)
        self.bounds = np.concatenate([[0], np.cumsum(np.bincount(term, minlength=len(idf)))])
        self.tfs, self.idf, self.n = tfs, idf, len(docs)

    def query(self, i: int) -> np.ndarray:
        """The document's heaviest terms."""
        value = self.idf[self.terms[i]] * np.log1p(self.tfs[i])
        if len(value) > QUERY_TERMS:
            return self.terms[i][np.argpartition(value, len(value) - QUERY_TERMS)[-QUERY_TERMS:]]
        return self.terms[i]

    def scores(self, i: int) -> np.ndarray:
        out = np.zeros(self.n, np.float32)
        for t in self.query(i):
            a, b = self.bounds[t], self.bounds[t + 1]
            out[self.doc[a:b]] += self.weight[a:b]
        return out


def fill_windows(lengths: list[int], scores, window: int = WINDOW) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of every piece.

    scores(i): similarity of all documents to document i. Sequences are full but for
    the last one.
    """
    n = len(lengths)
    out, used = [], np.zeros(n, bool)
    sequence, offset, cursor = 0, 0, 0
    current, ranking = -1, None

    def put(i: int, start: int) -> int:
        """As much of the document from start as fits; where it stopped."""
        nonlocal sequence, offset
        take = min(window - offset, lengths[i] - start)
        out.append((i, start, take, sequence, offset))
        offset += take
        if offset == window:
            sequence, offset = sequence + 1, 0
        return start + take

    while True:
        if offset == 0 or ranking is None:
            while cursor < n and used[cursor]:
                cursor += 1
            if cursor == n:
                return out
            current, ranking = cursor, None
        else:
            current = int(np.argmax(ranking))
            if ranking[current] == -np.inf:
                return out
        used[current] = True
        if ranking is not None:
            ranking[current] = -np.inf
        at = put(current, 0)
        cut = at < lengths[current]
        while at < lengths[current]:
            at = put(current, at)
        if offset and (cut or ranking is None):  # it opened this window, so it is the window's query
            ranking = scores(current).astype(np.float64)
            ranking[used] = -np.inf


def in_shards(tokens: DataFrame, dtype: str, idf: np.ndarray, mean_length: float, n_shards: int, rows: int, shard_tokens: int) -> DataFrame:
    """(key, at, ids, shard): documents of like vocabulary in one shard.

    The splits are learned from LEARN_FROM documents at most and hold for all. A shard
    that comes out beyond EXCESS times its bounds is dealt into several by position.
    """
    if n_shards == 1:
        return tokens.select("key", "at", "ids", F.lit(0).cast("long").alias("shard"))
    spark = tokens.sparkSession
    tie = (F.pmod(F.xxhash64("at", F.lit(1)), F.lit(1 << 30)) / (1 << 30)).alias("tie")
    given = spark.sparkContext.broadcast((idf, mean_length))

    def sketched(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for t in batches:
            yield pd.DataFrame({"sketch": [sketch(np.frombuffer(x, dtype), *given.value).tobytes() for x in t["ids"]], "n": t["n"], "tie": t["tie"]})

    some = tokens.where(F.pmod(F.xxhash64("at"), F.lit(rows)) < LEARN_FROM)
    learned = some.select("ids", "n", tie).mapInPandas(sketched, "sketch binary, n long, tie double").toPandas()
    mean_tokens = float(learned["n"].mean())  # splits balance tokens and documents alike
    vectors = np.frombuffer(b"".join(learned["sketch"]), np.float32).reshape(-1, SKETCH)
    splits = spark.sparkContext.broadcast(learn_splits(vectors, learned["n"].to_numpy() + mean_tokens, learned["tie"].to_numpy(), n_shards))

    @F.pandas_udf("long")
    def route(ids: pd.Series, ties: pd.Series) -> pd.Series:
        if not len(ids):
            return pd.Series([], dtype="int64")
        forget_texts()
        return pd.Series(routed(np.stack([sketch(np.frombuffer(x, dtype), *given.value) for x in ids]), ties.to_numpy(), splits.value))

    dealt = stage(tokens.select("key", "at", "n", "ids", route("ids", tie).alias("shard")), "routed")
    unstage(tokens)
    held = dealt.groupBy("shard").agg(F.sum("n"), F.count("*")).collect()
    over = [(s, math.ceil(max(n / shard_tokens, k / SHARD_DOCS))) for s, n, k in held if max(n / shard_tokens, k / SHARD_DOCS) > EXCESS]
    if over:  # at most one row a shard
        again = spark.createDataFrame(over, "shard long, pieces long")
        dealt = dealt.join(F.broadcast(again), "shard", "left")
        dealt = dealt.withColumn("shard", F.col("shard") + n_shards * F.pmod(F.xxhash64("at"), F.coalesce("pieces", F.lit(1))))
    return dealt.select("key", "at", "ids", "shard")


def pack(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, shard_tokens: int = SHARD_TOKENS,
         text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per piece: id_col, start, length, ids (binary), doc_tokens, sequence_id, offset.

    Each id of each row, closed by CLOSING_ID, lies in exactly one piece. Null and empty
    texts have the closing id alone; repeated rows are packed each for itself; ties
    in the score go to the row that came first; an empty table packs to nothing; a text
    longer than a window fills several. Other columns are not read.
    """
    spark = docs.sparkSession
    with batches_of(spark, SLICE):
        tokens = stage(tokenised(docs, tokenizer_path, text_col, id_col), "tokens")
    total, rows = tokens.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    dtype = id_type(tokenizer_path)
    frequencies = document_frequencies(tokens, dtype)
    idf = np.log1p((rows - frequencies + 0.5) / (frequencies + 0.5)).astype(np.float32)
    n_shards = max(1, math.ceil(total / shard_tokens), math.ceil(rows / SHARD_DOCS))
    dealt = in_shards(tokens, dtype, idf, total / max(rows, 1), n_shards, rows, shard_tokens)
    shared = spark.sparkContext.broadcast((idf, total / max(rows, 1)))
    key_type = docs.schema[id_col].dataType.simpleString()

    def packed(group: pa.Table) -> pa.Table:
        forget_texts()
        order = np.argsort(group["at"].to_numpy(), kind="stable")
        idf, mean_length = shared.value
        given = id_lists(group["ids"], dtype)
        ids = [given[i] for i in order]
        lengths = [len(x) for x in ids]
        doc, start, length, sequence, offset = np.array(fill_windows(lengths, ShardIndex(ids, idf, mean_length).scores, window), np.int64).T
        cut = np.concatenate([ids[i][s:s + k] for i, s, k in zip(doc, start, length)]).astype("<u4")
        columns = {
            "key": group["key"].take(pa.array(order[doc])), "start": start, "length": length, "ids": as_binary(cut, np.concatenate([[0], np.cumsum(length)])),
            "doc_tokens": np.array(lengths)[doc], "sequence_id": (group["shard"][0].as_py() << 32) + sequence, "offset": offset,
        }
        return pa.table(columns)

    out = dealt.groupBy("shard").applyInArrow(packed, f"key {key_type}, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long")
    return out.withColumnRenamed("key", id_col)
