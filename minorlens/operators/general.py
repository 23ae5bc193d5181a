"""The generality filter: cells without a proper ancestor in the same set."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.operators.lookups import MOST_OF_ITEM, asked_and_left, below_by_items, below_sent, census, survey, without_dense
from minorlens.operators.model import Layout
from minorlens.sources.staging import stage


def keep_most_general(cells: DataFrame, layout: Layout, strategy: str = "submask") -> DataFrame:
    """Cells (w0.., any more columns) that no other cell of the set generalises.

    theta compares all pairs (the yardstick). submask projects each cell to the
    group-bys that occur among the cells and are coarser than its own, and looks the
    projections up by equality, where cells with an item in common meet; with few fixed
    dimensions that is a handful of keys a cell. levels does the same from the coarsest level down, against kept cells alone.
    """
    if strategy == "theta":
        return _theta(cells, layout)
    if strategy == "submask":
        return _without_descendants(cells, cells, layout)
    if strategy == "levels":
        return _by_levels(cells, layout)
    raise ValueError(f"strategy {strategy}: theta, submask or levels")


def _theta(cells: DataFrame, layout: Layout) -> DataFrame:
    names = layout.names()
    fixed = lambda k: reduce(lambda a, b: a.bitwiseOR(b), [F.when(layout.is_star(i), F.lit(0)).otherwise(F.lit(f.mask)).cast("long") for i, f in enumerate(layout.fields) if f.word == k])
    above = cells.select(*[F.col(w).alias(f"a{k}") for k, w in enumerate(names)], *[fixed(k).alias(f"f{k}") for k in range(layout.words)])
    agree = reduce(lambda a, b: a & b, [F.col(w).bitwiseAND(F.col(f"f{k}")) == F.col(f"a{k}") for k, w in enumerate(names)])
    same = reduce(lambda a, b: a & b, [F.col(w) == F.col(f"a{k}") for k, w in enumerate(names)])
    return cells.join(above, agree & ~same, "left_anti")


#: Cells of rare group-bys that are sent to all tasks; pairs of group-bys that are; projections that a pass shuffles, or as many as there are cells.
MOST_SENT, MOST_PAIRS, PASS_KEYS = 1 << 16, 1 << 20, 1 << 22


def projections_above(cells: DataFrame, layout: Layout, star_masks: list[int], own_masks: list[int] | None = None) -> DataFrame:
    """(w0.., a0..): each cell with its proper ancestors in the given group-bys.

    own_masks: the cells' own group-bys, where known. Each cell then meets the group-bys
    above its own alone, and not all of them.
    """
    names = layout.names()
    rows = cells.select(*names, layout.star_mask().alias("own"))
    pairs = [(own, sm) for own in own_masks or [] for sm in star_masks if sm != own and sm & own == own] if len(own_masks or []) * len(star_masks) <= MOST_PAIRS else None
    if own_masks is None or pairs is None:
        rows = rows.withColumn("m", F.explode(layout.masks(star_masks)))
        rows = rows.where((F.col("m.sm") != F.col("own")) & (F.col("m.sm").bitwiseAND(F.col("own")) == F.col("own")))
        return rows.select(*names, *layout.projected("m", "w", "a"))
    kept = [f"k{i}" for i in range(layout.words)]
    table = cells.sparkSession.createDataFrame([(own, *layout.keep(sm)) for own, sm in pairs], ", ".join(f"{c} long" for c in ("own", *kept)))
    rows = rows.join(F.broadcast(table), "own")
    return rows.select(*names, *[F.col(w).bitwiseAND(F.col(k)).alias(f"a{i}") for i, (w, k) in enumerate(zip(names, kept))])


def _passes(star_masks: list[int], own: dict[int, int]) -> list[list[int]]:
    """The group-bys above some cell's own, in parts of about as many projections as there are cells, PASS_KEYS at least."""
    most, out, size = max(PASS_KEYS, sum(own.values())), [], 0
    for m in star_masks:
        keys = sum(n for o, n in own.items() if o != m and m & o == o)
        if not keys:
            continue
        if not out or size + keys > most:
            out.append([])
            size = 0
        out[-1].append(m)
        size += keys
    return out


def _below(cells: DataFrame, above: DataFrame, layout: Layout, masks: dict[int, int], most: int, own: dict[int, int], send: bool = True) -> DataFrame | None:
    """Keys of the cells with a proper ancestor among `above`, maybe more than once; None if there can be none.

    Group-bys of few cells are sent to where the cells are, and looked up there on arrays. Cells meet the others
    by the items that they share. Where too many group-bys or cells of one item are to meet, projections
    are shuffled and joined instead. Passes shuffle about as many keys at a time as there are cells.
    masks: the group-bys of `above` that count; own: those of the cells; most: how many cells an item has at most;
    send: whether any are sent.
    """
    names = layout.names()
    if not masks or not own:
        return None
    own_masks = list(own)
    apart = sum(own.values()) > PASS_KEYS  # then no two shuffles lie on disk at a time
    rare, sent = [], 0
    for m, n in masks.items():
        sent += n
        if sent > MOST_SENT or not send:
            break
        rare.append(m)
    whole = (1 << layout.n) - 1  # the apex has no item
    if whole in masks and whole not in rare:
        rare.append(whole)
    few = set(rare)
    rest = [m for m in masks if m not in few]
    kept = lambda df: stage(df, "below") if apart else df
    known = above.select(*names, layout.star_mask().alias("__sm"))
    table = known.where(F.col("__sm").isin(rare)).select(*names).toPandas().to_numpy() if rare else np.zeros((0, layout.words), np.int64)  # at most MOST_SENT cells and the apex
    if len(own) * len(masks) <= MOST_PAIRS and most <= MOST_OF_ITEM:
        found = [kept(df) for df in below_by_items(cells, above, layout, own, rest, table, max(PASS_KEYS, sum(own.values())))]
    else:
        found = [kept(below_sent(cells, table, layout))] if rare else []
        ancestors = [f"a{k}" for k in range(layout.words)]
        known = known.withColumnsRenamed(dict(zip(names, ancestors)))
        for some in _passes(rest, own):
            keys = projections_above(cells, layout, some, own_masks)
            found.append(kept(keys.join(known.where(F.col("__sm").isin(some)).drop("__sm"), ancestors, "left_semi").select(*names)))
    return reduce(DataFrame.union, found) if found else None


def _parted(cells: DataFrame, above: DataFrame, layout: Layout, count: bool) -> tuple[DataFrame | int, DataFrame | None]:
    """Cells without a proper ancestor in the group-bys of few possible cells, or how many; of those, keys of the ones with another, maybe more than once.

    The first are bits that are sent to where the cells are. What is left of the finer group-bys' cells meets the others.
    """
    masks, most, sets = survey(above, layout)
    if not masks:
        return cells.count() if count else cells, None
    own, most_own = (masks, most) if cells is above else census(cells, layout)
    if len(own) * len(masks) > MOST_PAIRS:
        sets = {}
    if not sets:
        return cells.count() if count else cells, _below(cells, above, layout, masks, max(most, most_own), own)
    rest = {m: n for m, n in masks.items() if m not in sets}
    asking = {o: n for o, n in own.items() if any(m != o and m & o == o for m in rest)}
    left, below = None if count else without_dense(cells, layout, sets), None
    if asking or count:
        marked = stage(asked_and_left(cells, layout, sets, set(asking), count), "asked")
        left = marked.agg(F.coalesce(F.sum(F.when(F.col("left") >= 0, F.col("left"))), F.lit(0))).first()[0] if count else left
    if asking:
        below = _below(marked.where("left < 0").select(*layout.names()), above, layout, rest, max(most, most_own), asking, send=False)
    return left, below


def _without_descendants(cells: DataFrame, above: DataFrame, layout: Layout) -> DataFrame:
    """Cells without a proper ancestor among `above`."""
    left, below = _parted(cells, above, layout, False)
    return left if below is None else left.join(below.distinct(), layout.names(), "left_anti")


def count_most_general(cells: DataFrame, layout: Layout) -> int:
    """How many cells keep_most_general keeps of cells that differ: all but those found to lie below another."""
    left, below = _parted(cells, cells, layout, True)
    return left - (0 if below is None else below.distinct().count())


def _by_levels(cells: DataFrame, layout: Layout) -> DataFrame:
    cells = stage(cells, "found")
    levels = sorted(r[0] for r in cells.select(layout.level().alias("l")).distinct().collect())
    kept: DataFrame | None = None
    for level in levels:
        here = cells.where(layout.level() == level)
        new = here if kept is None else _without_descendants(here, kept, layout)
        kept = stage(new if kept is None else kept.union(new), "general")
    return cells if kept is None else kept
