"""Order between cells, covers, and the weak monotonicity of probable cells.

All functions work on result columns: dimensions, star_mask, n, pos.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from minorlens.functions.threshold import Bar, prob


def bit(dims: tuple[str, ...], dim: str) -> int:
    return 1 << (len(dims) - 1 - dims.index(dim))


def generalised(dims: tuple[str, ...], dim: str, mask: Column | str = "star_mask") -> Column:
    mask = F.col(mask) if isinstance(mask, str) else mask
    return mask.bitwiseAND(F.lit(bit(dims, dim))) != 0


def is_ancestor(dims: tuple[str, ...], above: str, below: str) -> Column:
    """Whether struct column `above` is a proper ancestor of struct column `below`."""
    a, b = F.col(f"{above}.star_mask"), F.col(f"{below}.star_mask")
    agree = [generalised(dims, d, a) | F.col(f"{above}.{d}").eqNullSafe(F.col(f"{below}.{d}")) for d in dims]
    return reduce(lambda x, y: x & y, agree, (a != b) & (a.bitwiseAND(b) == b))


def is_parent(dims: tuple[str, ...], above: str, below: str) -> Column:
    a, b = F.col(f"{above}.star_mask"), F.col(f"{below}.star_mask")
    return is_ancestor(dims, above, below) & (F.bit_count(a.bitwiseXOR(b)) == 1)


def join_of_siblings(dims: tuple[str, ...], one: str, two: str) -> Column:
    """The cell that two sibling cells make: a struct of dims and star_mask, null if undefined.

    Siblings are children of one parent: each fixes one dimension more. In the same
    dimension they make nothing; in two dimensions they make the cell fixing both.
    """
    a, b = F.col(f"{one}.star_mask"), F.col(f"{two}.star_mask")
    shared = [generalised(dims, d, a) | generalised(dims, d, b) | F.col(f"{one}.{d}").eqNullSafe(F.col(f"{two}.{d}")) for d in dims]
    defined = (F.bit_count(a.bitwiseXOR(b)) == 2) & (F.bit_count(a) == F.bit_count(b))
    both = [F.when(generalised(dims, d, a), F.col(f"{two}.{d}")).otherwise(F.col(f"{one}.{d}")).alias(d) for d in dims]
    return F.when(reduce(lambda x, y: x & y, shared, defined), F.struct(*both, a.bitwiseAND(b).alias("star_mask")))


def cover(df: DataFrame, cell: dict[str, object]) -> DataFrame:
    """Rows that have the values given for some dimensions; the filters reach the scan."""
    test = [F.col(d).isNull() if v is None else F.col(d) == F.lit(v) for d, v in cell.items()]
    return df.where(reduce(lambda x, y: x & y, test)) if test else df


def cell_probability(base: DataFrame, cell: dict[str, object]) -> DataFrame:
    """n, pos and prob of one cell; no row if it covers nothing."""
    out = cover(base, cell).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")).where("n IS NOT NULL")
    return out.select("n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"))


def parents(cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Each cell's parents: dims and star_mask of the parent, and child_mask."""
    rows = cells.select(*dims, F.col("star_mask").alias("child_mask"), F.explode(F.array(*[F.lit(bit(dims, d)).cast("long") for d in dims])).alias("__b"))
    rows = rows.where(F.col("child_mask").bitwiseAND(F.col("__b")) == 0)
    return rows.select(*[F.when(F.col("__b") != bit(dims, d), F.col(d)).alias(d) for d in dims], F.col("child_mask").bitwiseOR(F.col("__b")).alias("star_mask"), "child_mask")


def covers(cells: DataFrame, base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Base cells with each cell that covers them: struct cell, dims of the base cell, n, pos.

    One projection of base cells for each group-by that occurs among the cells (2^n at
    most), then joins by equality.
    """
    masks = sorted(r[0] for r in cells.select("star_mask").distinct().collect())
    if not masks:
        return base.select(F.struct(*dims, F.lit(0).cast("long").alias("star_mask")).alias("cell"), *dims, "n", "pos").limit(0)
    rows = base.select(*dims, "n", "pos", F.explode(F.array(*[F.lit(m).cast("long") for m in masks])).alias("__m"))
    key = lambda d: F.when(F.col("__m").bitwiseAND(F.lit(bit(dims, d))) == 0, F.col(d))
    rows = rows.select("__m", *dims, "n", "pos", *[key(d).alias(f"__k{i}") for i, d in enumerate(dims)])
    wanted = cells.select(F.struct(*dims, "star_mask").alias("cell")).distinct()
    on = [F.col("__m") == F.col("cell.star_mask")] + [F.col(f"__k{i}").eqNullSafe(F.col(f"cell.{d}")) for i, d in enumerate(dims)]
    return rows.join(wanted, reduce(lambda x, y: x & y, on)).select("cell", *dims, "n", "pos")


def children(cells: DataFrame, base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Non-empty children of each cell: struct cell (the parent), dims, star_mask, n, pos, prob."""
    rows = covers(cells, base, dims).withColumn("__b", F.explode(F.array(*[F.lit(bit(dims, d)).cast("long") for d in dims])))
    own = F.col("cell.star_mask")
    rows = rows.where(own.bitwiseAND(F.col("__b")) != 0).withColumn("star_mask", own.bitwiseAND(F.bitwise_not("__b")))
    kept = [F.when(F.col("star_mask").bitwiseAND(F.lit(bit(dims, d))) == 0, F.col(d)).alias(d) for d in dims]
    out = rows.select("cell", *kept, "star_mask", "n", "pos").groupBy("cell", *dims, "star_mask").agg(F.sum("n").alias("n"), F.sum("pos").alias("pos"))
    return out.withColumn("prob", prob(F.col("n"), F.col("pos")))


def best_child(cells: DataFrame, base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """The child of the highest probability (ties: smaller star_mask, then values); it is probable if the cell is."""
    order = Window.partitionBy("cell").orderBy(F.desc("prob"), "star_mask", *dims)
    return children(cells, base, dims).withColumn("__r", F.row_number().over(order)).where("__r = 1").drop("__r")


def probable_path(cell: DataFrame, base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """From each cell down to a base cell along best children: struct start, step, dims, star_mask, n, pos, prob."""
    at = cell.select(F.struct(*dims, "star_mask").alias("start"), *dims, "star_mask")
    found = []
    for step in range(1, len(dims) + 1):
        best = best_child(at, base, dims)
        above = at.select("start", F.struct(*dims, "star_mask").alias("cell"))
        at = above.join(best, reduce(lambda x, y: x & y, [above[f"cell.{c}"].eqNullSafe(best[f"cell.{c}"]) for c in (*dims, "star_mask")])).select("start", *dims, "star_mask", "n", "pos", "prob")
        found.append(at.withColumn("step", F.lit(step)))
    return reduce(DataFrame.union, found)


def non_monotone_chains(cube: DataFrame, dims: tuple[str, ...], bar: Bar) -> DataFrame:
    """Probable cells with an improbable parent that has a probable parent itself.

    Columns low_, mid_, high_ + dims and star_mask: the chain from below.
    """
    flagged = cube.select(*dims, "star_mask", bar.test(F.col("n"), F.col("pos")).alias("__good"))
    good, bad = flagged.where("__good").drop("__good"), flagged.where("NOT __good").drop("__good")
    names = (*dims, "star_mask")

    def linked(lower: DataFrame, tag: str, upper: DataFrame, tag2: str) -> DataFrame:
        keyed = lower.withColumns({f"{tag}_{c}": F.col(c) for c in names})
        rows = keyed.withColumn("__b", F.explode(F.array(*[F.lit(bit(dims, d)).cast("long") for d in dims]))).where(F.col("star_mask").bitwiseAND(F.col("__b")) == 0)
        held = [c for c in keyed.columns if c not in names]
        rows = rows.select(*held, *[F.when(F.col("__b") != bit(dims, d), F.col(d)).alias(f"{tag2}_{d}") for d in dims], F.col("star_mask").bitwiseOR(F.col("__b")).alias(f"{tag2}_star_mask"))
        test = reduce(lambda x, y: x & y, [rows[f"{tag2}_{c}"].eqNullSafe(upper[c]) for c in names])
        return rows.join(upper, test)

    one = linked(good, "low", bad, "mid")
    two = linked(one, "mid", good, "high")
    return two.select(*[f"{t}_{c}" for t in ("low", "mid", "high") for c in names])
