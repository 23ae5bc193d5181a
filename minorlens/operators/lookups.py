"""Cells looked up in sets of cells, on arrays.

A cell meets a coarser one in the task of an item, a dimension and its value, that both fix: the
coarser cell's first. So a cell goes to as many tasks as it fixes dimensions, not to one for each
of the group-bys above its own, and all its projections are made and looked up there.

Group-bys of so few possible cells that all have a bit each meet the cells where those are: their
bits are sent to all tasks, whatever the number of cells that occur.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.operators.model import Layout
from minorlens.sources.staging import stage, unstage

#: Cells that a task looks up about, and a batch at least; cells of one item at most, which meet in one task.
TASK_CELLS, BATCH, MOST_OF_ITEM = 1 << 20, 1 << 18, 1 << 22


#: Bits of the sets that are sent to all tasks; bytes of a part of them that tasks bring together; cells looked up in them at a time.
DENSE_BITS, PART_BYTES, DENSE_BATCH = 1 << 28, 1 << 12, 1 << 19


def star_masks(words: np.ndarray, layout: Layout) -> np.ndarray:
    out = np.zeros(len(words), np.int64)
    for i, f in enumerate(layout.fields):
        out += np.where(words[:, f.word] & f.mask == 0, layout.bit(i), 0)
    return out


def by_mask(words: np.ndarray, layout: Layout) -> Iterator[tuple[int, np.ndarray]]:
    """Group-bys that occur, each with the places of its cells."""
    at, masks = pd.factorize(star_masks(words, layout))
    order = np.argsort(at.astype(np.int16) if len(masks) < 1 << 15 else at, kind="stable")
    ends = np.cumsum(np.bincount(at, minlength=len(masks)))
    for k, m in enumerate(masks):
        yield int(m), order[ends[k - 1] if k else 0 : ends[k]]


class Table:
    """Cells of one group-by, sorted by a hash that no two of them share; what is found by it is compared word by word."""

    def __init__(self, cells: np.ndarray):
        for seed in count():
            self.odd = np.random.default_rng(seed).integers(-(1 << 62), 1 << 62, cells.shape[1]) * 2 + 1
            hashed = self._hash(list(cells.T))
            order = np.argsort(hashed)
            self.hashed, self.cells = hashed[order], cells[order]
            again = np.flatnonzero(self.hashed[1:] == self.hashed[:-1]) + 1
            if (self.cells[again] == self.cells[again - 1]).all():
                break
        if len(again):
            self.hashed, self.cells = np.delete(self.hashed, again), np.delete(self.cells, again, axis=0)

    def _hash(self, words: list[np.ndarray]) -> np.ndarray:
        out = words[0] * self.odd[0]
        for w, o in zip(words[1:], self.odd[1:]):
            out += w * o
        return out

    def holds(self, words: list[np.ndarray]) -> np.ndarray:
        hashed = self._hash(words)
        at = np.minimum(np.searchsorted(self.hashed, hashed), len(self.hashed) - 1)
        met = np.flatnonzero(self.hashed[at] == hashed)
        same = np.ones(len(met), bool)
        for k, w in enumerate(words):
            same &= self.cells[at[met], k] == w[met]
        return met[same]


class Known:
    """Sets of cells by group-by."""

    def __init__(self, layout: Layout, cells: np.ndarray):
        self.layout = layout
        self.tables = {m: Table(cells[at]) for m, at in by_mask(cells, layout)}

    def below(self, cells: np.ndarray) -> np.ndarray:
        """Places of the cells that a known one of a coarser group-by generalises."""
        out = np.zeros(len(cells), bool)
        for own, at in by_mask(cells, self.layout):
            coarser = [m for m in self.tables if m != own and m & own == own]
            if not coarser:
                continue
            words, found = list(cells[at].T), np.zeros(len(at), bool)
            for m in coarser:
                found[self.tables[m].holds([w & k for w, k in zip(words, self.layout.keep(m))])] = True
            out[at] = found
        return np.flatnonzero(out)


def first(star_mask: int, layout: Layout) -> int:
    """The first dimension, in the layout's sequence, that a group-by fixes; n for none."""
    return next((i for i in range(layout.n) if not star_mask & layout.bit(i)), layout.n)


def below_sent(cells: DataFrame, sent: np.ndarray, layout: Layout) -> DataFrame:
    """Cells (w0..) that one of few cells, sent to all tasks, generalises."""
    names = layout.names()
    shared = cells.sparkSession.sparkContext.broadcast(sent)

    def look(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        known = Known(layout, shared.value)
        for t in _joined(batches):
            yield t.iloc[known.below(t.to_numpy())]

    return cells.select(*names).mapInPandas(look, ", ".join(f"{w} long" for w in names))


def _joined(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    held, size = [], 0
    for t in batches:
        held.append(t)
        size += len(t)
        if size >= BATCH:
            yield pd.concat(held, ignore_index=True)
            held, size = [], 0
    if size:
        yield pd.concat(held, ignore_index=True)


def dense_width(layout: Layout) -> int:
    """Bits of a cell's codes up to which group-bys are held as bits: all of those have DENSE_BITS possible cells at most together."""
    most = DENSE_BITS.bit_length()
    counts = [1] + [0] * most
    for f in layout.fields:
        counts = [c + (counts[w - f.bits] if w >= f.bits else 0) for w, c in enumerate(counts)]
    total = 0
    for w, c in enumerate(counts):
        total += c << w
        if total > DENSE_BITS:
            return w - 1
    return most


def fixed(star_mask: int, layout: Layout) -> list[int]:
    return [i for i in range(layout.n) if not star_mask & layout.bit(i)]


def places(codes: dict[int, np.ndarray], dims: list[int], layout: Layout, k: int) -> np.ndarray:
    """Each of k cells' bit among the possible cells of a group-by, from the codes of the dimensions that it fixes."""
    out = np.zeros(k, np.int32)  # no group-by has over DENSE_BITS
    for i in dims:
        out = out << layout.fields[i].bits | codes[i]
    return out


def _codes(words: np.ndarray, dims: list[int], layout: Layout) -> dict[int, np.ndarray]:
    of = lambda f: words[:, f.word] >> f.shift & (1 << f.bits) - 1
    return {i: of(layout.fields[i]).astype(np.int32) for i in dims if layout.fields[i].bits < 32}


def survey(above: DataFrame, layout: Layout) -> tuple[dict[int, int], int, dict[int, bytes]]:
    """census(), and for each group-by of few possible cells a bit for each of them, set if the cell is there; in one pass."""
    wide = dense_width(layout)
    size = lambda dims: max(1, 1 << sum(layout.fields[i].bits for i in dims) >> 3)

    def mark(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sets: dict[int, np.ndarray] = {}
        for t in _joined(batches):
            words, out = t.to_numpy(), []
            for i, f in enumerate(layout.fields):
                at, key = pd.factorize(words[:, f.word] & f.mask)
                out.append((key, np.full(len(key), -2 - i), np.bincount(at, minlength=len(key))))
            for m, at in by_mask(words, layout):
                out.append(([m], [-1], [len(at)]))
                dims = fixed(m, layout)
                if sum(layout.fields[i].bits for i in dims) <= wide:
                    at = places(_codes(words[at], dims, layout), dims, layout, len(at))
                    mine = sets.setdefault(m, np.zeros(size(dims), np.uint8))
                    np.bitwise_or.at(mine, at >> 3, np.left_shift(1, at & 7).astype(np.uint8))
            sm, k, n = (np.concatenate(x) for x in zip(*out))
            yield pd.DataFrame({"sm": sm, "k": k, "n": n, "part": None})
        for m, mine in sets.items():
            parts = [k for k in range(0, len(mine), PART_BYTES) if mine[k : k + PART_BYTES].any()]
            yield pd.DataFrame({"sm": m, "k": parts, "n": 0, "part": [mine[k : k + PART_BYTES].tobytes() for k in parts]})

    # staged, so that both sums read one pass; parts have buffers of their own, which counts must not have
    made = stage(above.select(*layout.names()).mapInPandas(mark, "sm long, k long, n long, part binary"), "survey")
    counts = made.where("k < 0").groupBy("sm", "k").agg(F.sum("n").alias("n"))
    item = F.col("k") < -1
    fixed_item = F.when(~item | (F.col("sm") != 0), F.col("n"))  # not the stars
    own, most, sets = {}, 0, {}
    for r in counts.groupBy(item.alias("item"), F.when(~item, F.col("sm")).alias("sm")).agg(F.max(fixed_item).alias("n")).collect():  # 2^n group-bys at most
        if r["item"]:
            most = r["n"] or 0
        else:
            own[r["sm"]] = r["n"]
    for r in made.where("k >= 0").groupBy("sm", "k").agg(F.bitmap_or_agg("part").alias("part")).collect():  # DENSE_BITS at most
        mine = sets.setdefault(r["sm"], np.zeros(size(fixed(r["sm"], layout)), np.uint8))[r["k"] : r["k"] + PART_BYTES]
        mine[:] = np.frombuffer(bytes(r["part"]), np.uint8)[: len(mine)]
    unstage(made)
    return dict(sorted(own.items(), key=lambda x: (x[1], x[0]))), most, {m: x.tobytes() for m, x in sets.items()}


class Dense:
    """Sets of cells by group-by, as survey() gives them."""

    def __init__(self, layout: Layout, sets: dict[int, bytes]):
        self.layout, self.coarser = layout, {}
        self.known = {m: np.frombuffer(x, np.uint8) for m, x in sets.items()}
        self.dims = {m: fixed(m, layout) for m in sets}

    def below(self, words: np.ndarray, own: int) -> np.ndarray:
        """Which of the cells of one group-by a known one of a coarser group-by generalises."""
        if own not in self.coarser:
            self.coarser[own] = [m for m in self.known if m != own and m & own == own]
        codes, out = _codes(words, fixed(own, self.layout), self.layout), np.zeros(len(words), bool)
        for m in self.coarser[own]:
            place = places(codes, self.dims[m], self.layout, len(words))
            out |= (self.known[m][place >> 3] >> (place & 7).astype(np.uint8) & 1).astype(bool)
        return out


def without_dense(cells: DataFrame, layout: Layout, sets: dict[int, bytes]) -> DataFrame:
    """Cells (w0.., any more columns) that none of the sets' cells properly generalises, looked up where they are."""
    names, shared = layout.names(), cells.sparkSession.sparkContext.broadcast(sets)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dense = Dense(layout, shared.value)
        for t in _tables(batches):
            words = np.stack([t.column(w).to_numpy() for w in names], axis=1)
            found = np.zeros(len(words), bool)
            for own, at in by_mask(words, layout):
                found[at] = dense.below(words[at], own)
            yield from t.filter(pa.array(~found)).to_batches(max_chunksize=1 << 16)

    return cells.mapInArrow(look, cells.schema)


def asked_and_left(cells: DataFrame, layout: Layout, sets: dict[int, bytes], asking: set[int], count_all: bool) -> DataFrame:
    """(w0.., left): the cells of the group-bys asking that no cell of the sets generalises, with left -1; how many of all cells, if
    count_all, none of the sets generalises, in rows of no cell."""
    names, shared = layout.names(), cells.sparkSession.sparkContext.broadcast(sets)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dense = Dense(layout, shared.value)
        for t in _tables(batches):
            words, left, out = np.stack([t.column(w).to_numpy() for w in names], axis=1), 0, [np.zeros((0, layout.words), np.int64)]
            for own, at in by_mask(words, layout):
                if count_all or own in asking:
                    here = words[at]
                    here = here[~dense.below(here, own)]
                    left += len(here)
                    if own in asking:
                        out.append(here)
            out = np.concatenate([np.zeros((1, layout.words), np.int64), *out])
            marks = np.full(len(out), -1, np.int64)
            marks[0] = left
            yield pa.RecordBatch.from_arrays([*(pa.array(out[:, k]) for k in range(layout.words)), pa.array(marks)], names=[*names, "left"])

    return cells.select(*names).mapInArrow(look, ", ".join(f"{w} long" for w in names) + ", left long")


def _tables(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    held, size = [], 0
    for b in batches:
        held.append(b)
        size += b.num_rows
        if size >= DENSE_BATCH:
            yield pa.Table.from_batches(held)
            held, size = [], 0
    if size:
        yield pa.Table.from_batches(held)


def census(cells: DataFrame, layout: Layout) -> tuple[dict[int, int], int]:
    """Group-bys that occur, 2^n at most, and how many cells each has, rare ones first; how many cells the commonest item has."""
    names = layout.names()

    def counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for t in _joined(batches):
            words = t.to_numpy()
            for i, keys in enumerate([*(words[:, f.word] & f.mask for f in layout.fields), star_masks(words, layout)]):
                at, key = pd.factorize(keys)
                yield pd.DataFrame({"i": i, "key": key, "k": np.bincount(at, minlength=len(key))})

    counted = cells.select(*names).mapInPandas(counts, "i int, key long, k long").groupBy("i", "key").agg(F.sum("k").alias("k"))
    mask = F.col("i") == layout.n
    rows = counted.groupBy(mask.alias("mask"), F.when(mask, F.col("key")).alias("sm")).agg(F.max(F.when(mask | (F.col("key") != 0), F.col("k"))).alias("k")).collect()
    own = sorted(((r["sm"], r["k"]) for r in rows if r["mask"]), key=lambda x: (x[1], x[0]))
    return dict(own), max((r["k"] or 0 for r in rows if not r["mask"]), default=0)


#: What a dealt row is: a cell that asks, one that is known, one that is below a cell sent to all tasks.
ASKS, KNOWN, FOUND = 0, 1, 2


def below_by_items(cells: DataFrame, above: DataFrame, layout: Layout, own: dict[int, int], masks: list[int], sent: np.ndarray, most: int) -> list[DataFrame]:
    """Cells (w0..) below those of `above`: one table for each of several passes of about `most` dealt rows.

    own: how many of the cells each group-by has. sent: the cells of `above` outside the group-bys masks; they are
    sent to all tasks of the first pass.
    """
    names, spark = layout.names(), cells.sparkSession
    begins = {m: first(m, layout) for m in masks}
    # the dimensions by whose items cells of a group-by have something to look up
    asking = {o: sorted({i for m, i in begins.items() if m != o and m & o == o}) for o in own}
    sizes = {i: sum(own[o] for o, dims in asking.items() if i in dims) for i in sorted({i for dims in asking.values() for i in dims})}
    if not sizes:
        return [below_sent(cells, sent, layout)] if len(sent) else []
    shared = spark.sparkContext.broadcast(sent)

    def rows(df: DataFrame, dims: frozenset[int], asks: bool, knows: bool, meets: bool) -> DataFrame:
        def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            few = Known(layout, shared.value) if meets else None
            for t in _joined(batches):
                words, out = t.to_numpy(), []
                found = np.zeros(len(words), bool)
                if few:
                    at = few.below(words)
                    found[at] = True
                    if asks:
                        out.append((at, -1, words[at, 0], FOUND))
                for o, at in by_mask(words, layout):
                    at = at[~found[at]]  # what lies below a found cell is found by the same
                    to = [(i, ASKS) for i in asking.get(o, []) if i in dims] if asks else []
                    if knows and begins.get(o) in dims:
                        to.append((begins[o], KNOWN))
                    for i, kind in to if len(at) else []:
                        out.append((at, i, words[at, layout.fields[i].word] & layout.fields[i].mask, kind))
                if out:
                    at, count_ = np.concatenate([x[0] for x in out]), [len(x[0]) for x in out]
                    yield pd.DataFrame({w: words[at, k] for k, w in enumerate(names)} | {"i": np.repeat([x[1] for x in out], count_), "v": np.concatenate([x[2] for x in out]), "kind": np.repeat([x[3] for x in out], count_)})

        return df.select(*names).mapInPandas(deal, ", ".join(f"{w} long" for w in names) + ", i int, v long, kind int")

    def look(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = list(batches)
        if not parts:
            return
        t = pd.concat(parts, ignore_index=True)
        parts.clear()
        words, kind, dim = t[names].to_numpy(), t["kind"].to_numpy(), t["i"].to_numpy()
        for i in np.unique(dim):
            here = dim == i
            found = words[here & (kind == FOUND)]
            if not len(found):
                asked = words[here & (kind == ASKS)]
                found = asked[Known(layout, words[here & (kind == KNOWN)]).below(asked)]
            yield pd.DataFrame(found, columns=names)

    passes: list[list[int]] = []
    for i, size in sizes.items():
        if not passes or sum(sizes[j] for j in passes[-1]) + size > most:
            passes.append([])
        passes[-1].append(i)
    out = []
    for k, some in enumerate(passes):
        dims, meets = frozenset(some), k == 0 and len(sent) > 0
        both = rows(cells, dims, True, True, meets) if cells is above else rows(cells, dims, True, False, meets).union(rows(above, dims, False, True, False))
        tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-sum(sizes[i] for i in some) // TASK_CELLS))
        out.append(both.repartition(tasks, "i", "v").select(*names, "i", "kind").mapInPandas(look, ", ".join(f"{w} long" for w in names)))
    return out
