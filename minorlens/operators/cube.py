"""Complete and iceberg cubes, and probable group queries."""

from __future__ import annotations

import itertools
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.functions.threshold import Bar, Threshold, prob
from minorlens.operators.model import Encoded, encode
from minorlens.sources.staging import stage


#: Dimensions up to which all 2^n group-bys may be listed.
LISTED = 20


def check_listed(n: int) -> None:
    if n > LISTED:
        raise ValueError(f"{n} dimensions have 2^{n} group-bys: a complete cube takes {LISTED} at most; search for the most general cells instead")


def apex_stats(base: DataFrame) -> DataFrame:
    """One row: n, pos and prob of the cell that generalises everything."""
    total = base.agg(F.coalesce(F.sum("n"), F.lit(0).cast("long")).alias("n"), F.coalesce(F.sum("pos"), F.lit(0).cast("long")).alias("pos"))
    return total.select("n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"))


def resolve(base: DataFrame, threshold: Threshold) -> Bar:
    r = apex_stats(base).first()
    return threshold.resolve(r["n"], r["pos"])


def base_probable(base: DataFrame, threshold: Threshold) -> DataFrame:
    """Base cells that reach the bar."""
    return base.where(resolve(base, threshold).test(F.col("n"), F.col("pos")))


def expanded_cube(base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """All cells by one cube aggregation: each base cell is copied 2^n times before the shuffle."""
    check_listed(len(dims))
    out = base.cube(*dims).agg(F.grouping_id().cast("long").alias("star_mask"), F.sum("n").alias("n"), F.sum("pos").alias("pos"))
    return out.where("n IS NOT NULL").select(*dims, "star_mask", "n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"))


def _below(layout, level: int) -> dict[int, list[int]]:
    """star_mask with `level` fixed dimensions -> those of one less that are computed from it.

    Each group-by comes from the finer one that adds its leftmost missing dimension.
    """
    out: dict[int, list[int]] = {}
    whole = (1 << layout.n) - 1
    for fixed in itertools.combinations(range(layout.n), level - 1):
        mask = whole - sum(layout.bit(i) for i in fixed)
        first = next(i for i in range(layout.n) if mask & layout.bit(i))
        out.setdefault(mask & ~layout.bit(first), []).append(mask)
    return out


def lattice_cube(data: Encoded) -> DataFrame:
    """All cells level by level, each group-by from one that is a dimension finer: w0.., n, pos."""
    check_listed(data.layout.n)
    lay = data.layout
    names = lay.names()
    cells = data.rows.select(*[F.col(r).alias(w) for r, w in zip(lay.names("r"), names)], "n", "pos")
    levels = [cells]
    for level in range(lay.n, 0, -1):
        children = _below(lay, level)
        targets = F.create_map(*[x for parent, masks in sorted(children.items()) for x in (F.lit(parent).cast("long"), lay.masks(masks))])
        up = cells.withColumn("m", F.explode(F.element_at(targets, lay.star_mask())))
        cells = stage(up.select(*lay.projected("m", "w"), "n", "pos").groupBy(*names).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")), "cuboids")
        levels.append(cells)
    return reduce(DataFrame.union, levels)


def bottom_up_cells(data: Encoded, min_n: int = 0, min_pos: int = 0) -> tuple[DataFrame, int]:
    """Cells that meet the conditions, and how many were touched.

    Rows are dealt to the cells of one more dimension, left to right; below a cell that
    fails a condition nothing is computed.
    """
    lay = data.layout
    names = lay.names()
    carry = data.rows.withColumns({w: F.lit(0).cast("long") for w in names} | {"last": F.lit(-1)})
    kept, touched = [], 0
    for level in range(lay.n + 1):
        nodes = stage(carry.groupBy(*names, "last").agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")), "cells")
        good = nodes.where((F.col("n") >= min_n) & (F.col("pos") >= min_pos))
        kept.append(good.select(*names, "n", "pos"))
        touched += nodes.count()
        if level == lay.n:
            break
        carry = expand(carry.join(good.where(F.col("last") < lay.n - 1).select(*names), names, "left_semi"), lay)
    return reduce(DataFrame.union, kept), touched


def expand(carry: DataFrame, layout) -> DataFrame:
    """Rows r0.. in cells w0.. to the cells that fix one more dimension right of `last`."""
    names, own = layout.names(), layout.names("r")
    rest = [c for c in carry.columns if c not in (*names, "last")]
    rows = carry.select(*rest, *names, F.explode(F.sequence(F.col("last") + 1, F.lit(layout.n - 1))).alias("j"))
    one = layout.single(F.col("j"))
    return rows.select(*rest, *[F.col(w).bitwiseOR(F.col(r).bitwiseAND(m)).alias(w) for w, r, m in zip(names, own, one)], F.col("j").alias("last"))


def bottom_up_cube(base: DataFrame, dims: tuple[str, ...], min_n: int = 0, min_pos: int = 0) -> DataFrame:
    """The cube, or its part that meets monotone conditions on population and positives."""
    data = encode(base, dims)
    return data.decode(bottom_up_cells(data, min_n, min_pos)[0])


def full_cube(base: DataFrame, dims: tuple[str, ...], strategy: str = "expand") -> DataFrame:
    if strategy == "expand":
        return expanded_cube(base, dims)
    if strategy == "lattice":
        data = encode(base, dims)
        return data.decode(lattice_cube(data))
    raise ValueError(f"strategy {strategy}: expand or lattice")


def iceberg_cube(base: DataFrame, dims: tuple[str, ...], min_n: int = 0, min_pos: int = 0) -> DataFrame:
    """Cells of at least min_n rows and min_pos of the class."""
    return bottom_up_cube(base, dims, min_n, min_pos)


def candidate_cells(data: Encoded, bar: Bar, star_masks: list[int] | None = None) -> DataFrame:
    """All cells at or above some base cell that reaches the bar; no other cell can reach it."""
    lay = data.layout
    if star_masks is None:
        check_listed(lay.n)
        star_masks = list(range(1 << lay.n))
    masks = lay.masks(star_masks)
    rows = data.rows.where(bar.test(F.col("n"), F.col("pos"))).withColumn("m", F.explode(masks))
    return rows.select(*lay.projected("m", "r")).distinct()


def with_statistics(data: Encoded, cells: DataFrame) -> DataFrame:
    """Cells w0.. with n and pos summed over all base cells they cover.

    The group-bys that occur among the cells are listed (2^n at most), base cells are
    projected to each, and only those that meet a cell are aggregated.
    """
    lay = data.layout
    names = lay.names()
    cells = stage(cells.select(*names), "wanted")
    star_masks = [r[0] for r in cells.select(lay.star_mask().alias("sm")).distinct().collect()]
    if not star_masks:
        return cells.withColumns({"n": F.lit(0).cast("long"), "pos": F.lit(0).cast("long")})
    rows = data.rows.withColumn("m", F.explode(lay.masks(sorted(star_masks)))).select(*lay.projected("m", "r"), "n", "pos")
    return rows.join(cells, names, "left_semi").groupBy(*names).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos"))


def probable_groups(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, strategy: str = "expand") -> DataFrame:
    """All cells whose probability reaches the bar.

    strategy: expand, lattice and bottom_up filter a complete cube; pruned computes
    only cells above base cells that reach the bar themselves.
    """
    bar = resolve(base, threshold)
    reached = bar.test(F.col("n"), F.col("pos"))
    if strategy == "expand":
        return expanded_cube(base, dims).where(reached)
    data = encode(base, dims)
    if strategy == "lattice":
        return data.decode(lattice_cube(data).where(reached))
    if strategy == "bottom_up":
        return data.decode(bottom_up_cells(data)[0].where(reached))
    if strategy == "pruned":
        return data.decode(with_statistics(data, candidate_cells(data, bar)).where(reached))
    raise ValueError(f"strategy {strategy}: expand, lattice, bottom_up or pruned")
