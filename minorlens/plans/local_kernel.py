"""Whole branches of a search inside one task, a level of many branches at a time.

What a search visits below a cell depends on the base cells that the cell covers and on the
dimensions that are open to each of them. So branches are dealt to tasks as they are, once, and
finished there on arrays: no copy of a base cell below them goes through a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.functions.threshold import LONG, Bar
from minorlens.operators.model import Encoded, Layout

#: Base cells that a batch holds about, and a task.
BATCH, TASK_ROWS = 1 << 18, 1 << 16
#: Levels of the rows that hold counts: n cells generated and pos searched; n probable ones.
COUNTED, PROBABLE = -1, -2

#: How siblings compare, as search.ORDERS does.
RANKS = {
    "probability": lambda n, pos: pos / n, "probability_asc": lambda n, pos: -(pos / n),
    "support": lambda n, pos: n.astype(float), "fixed": lambda n, pos: np.zeros(len(n)),
}


class Branches:
    """Base cells (r: rows x words, n, pos, reached) and the cells that the search visits over them.

    order None is the look-ahead search: children right of the last dimension only. keep all
    gives every generated cell, probable only those that reach the bar, count none; counts are exact with each.
    """

    def __init__(self, layout: Layout, bar: Bar, order: str | None, live_only: bool, prune: bool, keep: str):
        self.lay, self.bar, self.order, self.live_only, self.prune, self.keep = layout, bar, order, live_only, prune, keep
        self.plain = max(bar.num, bar.den) * max(bar.total, 1) < LONG
        self.float_sums = bar.total < 1 << 53

    def _sum(self, at: np.ndarray, values: np.ndarray, k: int) -> np.ndarray:
        if self.float_sums:
            return np.bincount(at, values, k).astype(np.int64)
        out = np.zeros(k, np.int64)
        np.add.at(out, at, values)
        return out

    def _reached(self, n: np.ndarray, pos: np.ndarray) -> np.ndarray:
        return self.bar.passes(n, pos) if self.plain else self.bar.passes(n.astype(object), pos.astype(object)).astype(bool)

    def run(self, r: np.ndarray, n: np.ndarray, pos: np.ndarray, reached: np.ndarray, cells: np.ndarray, of: np.ndarray, items: np.ndarray) -> Iterator[pd.DataFrame]:
        """cells: the branches' words; of: each row's branch; items: bits of the dimensions open to it."""
        lay, words = self.lay, self.lay.words
        codes, places = [], []
        for f in lay.fields:  # codes of this chunk alone, so that they are small
            code, place = pd.factorize(r[:, f.word] & f.mask)
            codes.append(code)
            places.append(place)
        generated = searched = probable = 0
        level = sum(bool((cells[0] & [f.mask if f.word == k else 0 for k in range(words)]).any()) for f in lay.fields) if len(cells) else 0
        todo = [(np.arange(len(n)), of, items, cells, level)]
        while todo:
            row, at, items, cells, level = todo.pop()
            kids, ranks = {}, np.full((lay.n, len(row)), np.nan) if self.order else None
            for j, f in enumerate(lay.fields):
                sel = np.flatnonzero(items >> j & 1)
                if not len(sel):
                    continue
                size = len(places[j])
                child, key = pd.factorize(at[sel] * size + codes[j][row[sel]])
                k, hit = self._sum(child, n[row[sel]], len(key)), self._sum(child, pos[row[sel]], len(key))
                live = np.zeros(len(key), bool)
                live[child[reached[row[sel]]]] = True
                good = self._reached(k, hit)
                made = live if self.live_only else np.ones(len(key), bool)
                cell = cells[key // size]
                cell[:, f.word] |= places[j][key % size]
                go = live & ~good if self.prune else made.copy()
                if self.keep == "count" and not self.order and not self.prune and self.live_only:
                    alone = made & (np.bincount(child, minlength=len(key)) == 1)  # all cells below are those of its one row
                    whole = int(alone.sum()) << (lay.n - 1 - j)
                    generated, searched, probable = generated + whole, searched + whole, probable + whole
                    made, go = made & ~alone, go & ~alone
                generated += int(made.sum())
                searched += int((made & (good | (level + 1 < lay.n))).sum())
                probable += int((made & good).sum())
                out = np.flatnonzero(made & good if self.keep == "probable" else made) if self.keep != "count" else []
                if len(out):
                    yield self._frame(cell[out], k[out], hit[out], good[out], live[out], level + 1)
                if self.order:
                    rank = RANKS[self.order](k, hit)
                    ranks[j, sel] = np.where(made, rank, np.nan)[child]
                kids[j] = (sel, child, go, cell)
            grown, held = [], 0
            for j, (sel, child, go, cell) in kids.items():
                on = go[child]
                sel, child = sel[on], child[on]
                if self.order:
                    own, rest = ranks[j, sel], np.zeros(len(sel), np.int64)
                    for i in kids:
                        if i != j:
                            there = ranks[i, sel]
                            rest |= ((there < own) | ((there == own) if i > j else False)).astype(np.int64) << i
                else:
                    rest = np.full(len(sel), (1 << lay.n) - (2 << j), np.int64)
                on = rest != 0
                if not on.any():
                    continue
                # only cells that go on are kept
                used, child = np.unique(child[on], return_inverse=True)
                if held and held + on.sum() > BATCH:
                    todo.append(self._merged(grown, level + 1))
                    grown, held = [], 0
                grown.append((row[sel[on]], child, rest[on], cell[used]))
                held += int(on.sum())
            if grown:
                todo.append(self._merged(grown, level + 1))
        zero = np.zeros((2, words), np.int64)
        yield self._frame(zero, np.array([generated, probable]), np.array([searched, 0]), np.zeros(2, bool), np.zeros(2, bool), np.array([COUNTED, PROBABLE]))

    def _merged(self, parts: list[tuple], level: int) -> tuple:
        moves = np.cumsum([0] + [len(p[3]) for p in parts])
        return (*(np.concatenate(x) for x in ([p[0] for p in parts], [p[1] + m for p, m in zip(parts, moves)], [p[2] for p in parts], [p[3] for p in parts])), level)

    def _frame(self, cells, n, pos, good, live, level) -> pd.DataFrame:
        return pd.DataFrame({w: cells[:, k] for k, w in enumerate(self.lay.names())} | {"n": n, "pos": pos, "probable": good, "live": live, "level": level})


def finish_locally(carry: DataFrame, rows: int, data: Encoded, bar: Bar, order: str | None = None, live_only: bool = False, prune: bool = True, keep: str = "all") -> DataFrame:
    """All that the search visits strictly below the cells of carry (w0.., items, r0.., n, pos, bp), which are of one level.

    rows: how many carry has at most. Two rows of counts (levels COUNTED and PROBABLE) come with each chunk of branches.
    """
    lay = data.layout
    names, own = lay.names(), lay.names("r")
    schema = ", ".join(f"{w} long" for w in names) + ", n long, pos long, probable boolean, live boolean, level int"
    kernel = Branches(lay, bar, order, live_only, prune, keep)

    def chunk(parts: list[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = pd.concat(parts, ignore_index=True)
        cells = t[names].to_numpy()
        new = np.concatenate([[True], (cells[1:] != cells[:-1]).any(axis=1)])
        yield from kernel.run(t[own].to_numpy(), t["n"].to_numpy(), t["pos"].to_numpy(), t["bp"].to_numpy(), cells[new], np.cumsum(new) - 1, t["items"].to_numpy())

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size = [], 0
        for t in batches:
            if not len(t):
                continue
            if size >= BATCH:  # close the chunk where a cell ends
                last = held[-1][names].iloc[-1].to_numpy()
                other = np.flatnonzero((t[names].to_numpy() != last).any(axis=1))
                if len(other):
                    yield from chunk([*held, t.iloc[:other[0]]])
                    held, size, t = [], 0, t.iloc[other[0]:]
            held.append(t)
            size += len(t)
        if held:
            yield from chunk(held)

    tasks = max(int(data.spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // TASK_ROWS))
    dealt = carry.select(*names, "items", *own, "n", "pos", "bp").repartition(tasks, *names).sortWithinPartitions(*names)
    return dealt.mapInPandas(local, schema).withColumn("level", F.col("level").cast("int"))


def opened(met: DataFrame, lay: Layout) -> DataFrame:
    """Rows of children (w0.., items) from rows of cells (p0.., r0.., n, pos, bp) with their children's ranks (k0.., null for none).

    which: bits of the dimensions whose children are made. items are the dimensions of right siblings that cover the row.
    """
    names, own, parents, slots = lay.names(), lay.names("r"), lay.names("p"), [f"k{j}" for j in range(lay.n)]

    def children(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for t in batches:
            ranks, which = t[slots].to_numpy(float), t["which"].to_numpy()
            base = {c: t[c].to_numpy() for c in (*own, "n", "pos", "bp")}
            above = {p: t[p].to_numpy() for p in parents}
            for j, f in enumerate(lay.fields):
                sel = np.flatnonzero((which >> j & 1 == 1) & ~np.isnan(ranks[:, j]))
                here, items = ranks[sel], np.zeros(len(sel), np.int64)
                for i in range(lay.n):
                    if i != j:
                        right = here[:, i] <= here[:, j] if i > j else here[:, i] < here[:, j]
                        items |= right.astype(np.int64) << i
                on = items != 0
                sel, items = sel[on], items[on]
                if len(sel):
                    cell = {w: above[p][sel] | (base[r][sel] & (f.mask if f.word == k else 0)) for k, (w, p, r) in enumerate(zip(names, parents, own))}
                    yield pd.DataFrame({c: v[sel] for c, v in base.items()} | cell | {"items": items})

    longs = lambda cols: ", ".join(f"{c} long" for c in cols)
    return met.select(*own, "n", "pos", "bp", *parents, *slots, "which").mapInPandas(children, f"{longs([*own, 'n', 'pos'])}, bp boolean, {longs([*names, 'items'])}")
