"""The data model: dimensions and a class over a table, and cells as packed keys.

A cell is a value or a star for each dimension. Inside the engine it is a few longs:
every dimension has a bit field in one of them, holding the value's dictionary code
from 1 on, or 0 for the star. Projecting a row to a cell's dimensions is one bitwise
and; keys never collide. Outside it is the dimension columns, null where
generalised, with star_mask (leftmost dimension: most significant bit; 1: star), so
that a real null stays a value.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from minorlens.functions.threshold import prob
from minorlens.sources.staging import stage, without_leftovers

#: Bits of one long that fields may use; dimensions at most.
WORD_BITS, MOST_DIMS = 62, 62


@dataclass(frozen=True)
class GroupSpec:
    """Dimensions and class of a table.

    target: a boolean column or condition (null counts as false). population and
    positives name measures of a table that is aggregated already; population with
    probability is a table of base cells, positives = population * probability
    rounded to millionths of a unit and scaled.
    """

    dims: tuple[str, ...]
    target: Column | str | None = None
    population: str | None = None
    positives: str | None = None
    probability: str | None = None

    def bind(self, df: DataFrame) -> None:
        """Raise on missing columns and on dimensions that are not categorical."""
        if not 1 <= len(self.dims) <= MOST_DIMS:
            raise ValueError(f"between 1 and {MOST_DIMS} dimensions are needed")
        if len(set(self.dims)) < len(self.dims):
            raise ValueError("dimensions repeat")
        if taken := {"n", "pos", "prob", "star_mask", "kind", "cell"} & set(self.dims):
            raise ValueError(f"these names are those of results: {sorted(taken)}")
        for c in (*self.dims, *filter(None, (self.population, self.positives, self.probability))):
            if c not in df.columns:
                raise ValueError(f"no column {c}")
        for d in self.dims:
            kind = df.schema[d].dataType
            if isinstance(kind, (T.MapType, T.ArrayType, T.StructType, T.FloatType, T.DoubleType, T.BinaryType)):
                raise ValueError(f"{d} is {kind.simpleString()}: bucket or cast it to a categorical type first")
        if self.target is None and not (self.population and (self.positives or self.probability)):
            raise ValueError("a target, or population with positives or probability, is needed")

    def measures(self) -> tuple[Column, Column]:
        """(n, pos) of a row, as longs."""
        if self.population and self.probability:
            scale = F.lit(1_000_000).cast("decimal(20,0)")
            exact = F.col(self.population).cast("decimal(18,0)") * F.col(self.probability).cast("decimal(9,6)")
            return (F.col(self.population).cast("decimal(18,0)") * scale).cast("long"), (exact * scale).cast("long")
        if self.population and self.positives:
            return F.col(self.population).cast("long"), F.col(self.positives).cast("long")
        hit = F.expr(self.target) if isinstance(self.target, str) else self.target
        return F.lit(1).cast("long"), F.coalesce(hit.cast("boolean"), F.lit(False)).cast("long")


def base_cells(df: DataFrame, spec: GroupSpec) -> DataFrame:
    """The group-by on all dimensions: dims, n, pos. The one scan of the raw table."""
    spec.bind(df)
    n, pos = spec.measures()
    rows = df.select(*spec.dims, n.alias("n"), pos.alias("pos"))
    return rows.groupBy(*spec.dims).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos"))


def as_cells(base: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Base cells in the form of results: no stars."""
    return base.select(*dims, F.lit(0).cast("long").alias("star_mask"), "n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"))


@dataclass(frozen=True)
class Field:
    word: int
    shift: int
    bits: int

    @property
    def mask(self) -> int:
        return ((1 << self.bits) - 1) << self.shift


@dataclass
class Layout:
    """Which bits of which long hold each dimension's code."""

    fields: list[Field]
    #: Where each dimension stands in results, which have the user's sequence.
    places: list[int]

    @staticmethod
    def of(sizes: list[int], places: list[int] | None = None) -> Layout:
        fields, word, used = [], 0, 0
        for size in sizes:
            bits = max(1, size.bit_length())
            if used + bits > WORD_BITS:
                word, used = word + 1, 0
            fields.append(Field(word, used, bits))
            used += bits
        return Layout(fields, places or list(range(len(sizes))))

    @property
    def n(self) -> int:
        return len(self.fields)

    @property
    def words(self) -> int:
        return self.fields[-1].word + 1

    def names(self, prefix: str = "w") -> list[str]:
        return [f"{prefix}{k}" for k in range(self.words)]

    def bit(self, dim: int) -> int:
        """The dimension's bit in star_mask."""
        return 1 << (self.n - 1 - self.places[dim])

    def keep(self, star_mask: int) -> list[int]:
        """For each word, the bits of the dimensions that star_mask leaves fixed."""
        out = [0] * self.words
        for i, f in enumerate(self.fields):
            if not star_mask & self.bit(i):
                out[f.word] |= f.mask
        return out

    def code(self, dim: int, prefix: str = "w") -> Column:
        f = self.fields[dim]
        return F.shiftright(F.col(f"{prefix}{f.word}").bitwiseAND(F.lit(f.mask)), f.shift)

    def is_star(self, dim: int, prefix: str = "w") -> Column:
        f = self.fields[dim]
        return F.col(f"{prefix}{f.word}").bitwiseAND(F.lit(f.mask)) == 0

    def star_mask(self, prefix: str = "w") -> Column:
        bits = [F.when(self.is_star(i, prefix), F.lit(self.bit(i)).cast("long")).otherwise(F.lit(0).cast("long")) for i in range(self.n)]
        return reduce(lambda a, b: a + b, bits)

    def level(self, prefix: str = "w") -> Column:
        """How many dimensions are fixed."""
        return reduce(lambda a, b: a + b, [(~self.is_star(i, prefix)).cast("int") for i in range(self.n)])

    def masks(self, star_masks: list[int]) -> Column:
        """A literal array of (sm: star_mask, m0, m1...: bits it keeps); at most 2^n long."""
        return F.array(*[F.struct(F.lit(s).cast("long").alias("sm"), *[F.lit(k).cast("long").alias(f"m{i}") for i, k in enumerate(self.keep(s))]) for s in star_masks])

    def projected(self, mask: str, prefix: str, out: str = "w") -> list[Column]:
        """The words of prefix, projected by a struct column of masks()."""
        return [F.col(f"{prefix}{k}").bitwiseAND(F.col(f"{mask}.m{k}")).alias(f"{out}{k}") for k in range(self.words)]

    def single(self, dim: Column) -> list[Column]:
        """For each word, the bits of one dimension given by a column."""
        return [F.element_at(F.array(*[F.lit(f.mask if f.word == k else 0).cast("long") for f in self.fields]), dim + 1) for k in range(self.words)]


@dataclass
class Encoded:
    """Base cells as packed keys r0.., with n and pos; and the way back to values."""

    dims: tuple[str, ...]
    shown: tuple[str, ...]
    layout: Layout
    rows: DataFrame
    dictionaries: list[DataFrame] = field(repr=False)
    n: int
    pos: int

    @property
    def spark(self) -> SparkSession:
        return self.rows.sparkSession

    def decode(self, cells: DataFrame, *extra: str) -> DataFrame:
        """Cells w0.. with n and pos as result columns; extra columns are kept."""
        out = cells.select(*self.layout.names(), self.layout.star_mask().alias("star_mask"), "n", "pos", *extra)
        for i, (d, words) in enumerate(zip(self.dims, self.dictionaries)):
            out = out.withColumn(f"__c{i}", self.layout.code(i)).join(words.select(F.col("code").alias(f"__c{i}"), F.col("value").alias(f"__v{i}")), f"__c{i}", "left")
        at = {d: F.col(f"__v{i}").alias(d) for i, d in enumerate(self.dims)}
        return out.select(*[at[d] for d in self.shown], "star_mask", "n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"), *extra)

    def pack(self, cells: DataFrame, *extra: str) -> DataFrame:
        """Result columns back to words; cells with values that the base lacks are left out."""
        out = cells
        for i, (d, words) in enumerate(zip(self.dims, self.dictionaries)):
            star = F.col("star_mask").bitwiseAND(F.lit(self.layout.bit(i))) != 0
            known = words.select(F.col("code").alias(f"__c{i}"), F.col("value").alias(f"__v{i}"))
            out = out.join(known, F.col(d).eqNullSafe(F.col(f"__v{i}")) & ~star, "left").drop(f"__v{i}")
            out = out.where(star | F.col(f"__c{i}").isNotNull()).withColumn(f"__c{i}", F.coalesce(f"__c{i}", F.lit(0)))
        words = []
        for k in range(self.layout.words):
            parts = [F.shiftleft(F.col(f"__c{i}").cast("long"), f.shift) for i, f in enumerate(self.layout.fields) if f.word == k]
            words.append(reduce(lambda a, b: a.bitwiseOR(b), parts).alias(f"w{k}"))
        return out.select(*words, *extra)


#: Values of a dimension from which its codes are given in more than one task; dimensions staged at a time.
MANY_VALUES, AT_A_TIME = 1_000_000, 4


def numbered(values: DataFrame) -> DataFrame:
    """(value, code): codes from 1 on in the order of values, given partition by partition of a sorted table."""
    ordered = values.select("value").orderBy("value").withColumn("part", F.spark_partition_id()).withColumn("at", F.monotonically_increasing_id())
    ordered = stage(ordered, "ordered")
    offsets, total = [], 0
    for part, first, n in sorted(map(tuple, ordered.groupBy("part").agg(F.min("at"), F.count("*")).collect())):  # a row a task
        offsets.append((part, total - first + 1))
        total += n
    moved = values.sparkSession.createDataFrame(offsets, "part int, move long")
    return ordered.join(F.broadcast(moved), "part").select("value", (F.col("at") + F.col("move")).alias("code"))


def _each(spark: SparkSession, tables: list[DataFrame], make: Callable[[int, DataFrame], DataFrame]) -> list[DataFrame]:
    """make(i, table) of each, some at a time: most are too small to keep all cores busy."""
    with without_leftovers(spark), ThreadPoolExecutor(AT_A_TIME) as pool:
        return list(pool.map(make, range(len(tables)), tables))


def encode(base: DataFrame, dims: tuple[str, ...], order: tuple[str, ...] | None = None) -> Encoded:
    """Dictionary-encode base cells (dims, n, pos), and total them.

    order: the sequence in which searches take the dimensions; the result's columns
    keep the sequence of dims either way. Codes follow the natural order of values.
    """
    if order is not None and sorted(order) != sorted(dims):
        raise ValueError("order must hold each dimension once")
    shown, dims = tuple(dims), tuple(order or dims)
    base = stage(base.select(*dims, "n", "pos"), "base")
    # one row per value: sizes are those of categorical domains, not of the data
    values = _each(base.sparkSession, [base.select(F.col(d).alias("value")).distinct() for d in dims], lambda i, d: stage(d, f"values{i}"))
    sizes = reduce(DataFrame.union, [d.select(F.lit(i).alias("i")) for i, d in enumerate(values)]).groupBy("i").agg(F.count("*").alias("k"))
    counted = {r["i"]: r["k"] for r in sizes.collect()}
    coded = lambda d: d.withColumn("code", F.row_number().over(Window.orderBy("value")).cast("long"))
    dictionaries = _each(base.sparkSession, values, lambda i, d: stage(numbered(d) if counted.get(i, 0) > MANY_VALUES else coded(d), f"codes{i}"))
    layout = Layout.of([counted.get(i, 0) for i in range(len(dims))], [shown.index(d) for d in dims])
    rows = base
    for i, (d, words) in enumerate(zip(dims, dictionaries)):
        rows = rows.join(words.select(F.col("value").alias(f"__v{i}"), F.col("code").alias(f"__c{i}")), F.col(d).eqNullSafe(F.col(f"__v{i}"))).drop(f"__v{i}")
    words = []
    for k in range(layout.words):
        parts = [F.shiftleft(F.col(f"__c{i}"), f.shift) for i, f in enumerate(layout.fields) if f.word == k]
        words.append(reduce(lambda a, b: a.bitwiseOR(b), parts).alias(f"r{k}"))
    rows = stage(rows.select(*words, "n", "pos"), "rows")
    total = rows.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("pos"), F.lit(0))).first()
    return Encoded(dims, shown, layout, rows, dictionaries, int(total[0]), int(total[1]))
