"""Uniform shuffle into shards of exact size by a hypergeometric communication matrix.

How many rows of each input partition go to each shard is drawn on the driver from
the exact law of a uniform shuffle (a matrix of partitions x shards, never of rows).
Each partition permutes its rows locally and deals them out by its row of the
matrix, and places are permuted again inside small buckets of each shard, so no task
holds a whole shard. All this is settled on numbers of the rows, written once with them;
the rows themselves are exchanged once. Shard sizes differ by one row at most.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from minorlens.llm.common import fresh, stage

#: Rows from which numpy's own sampler refuses and the windowed inversion is used.
NUMPY_LIMIT = 10**9


def _hypergeometric(rng: np.random.Generator, good: int, bad: int, drawn: int) -> int:
    """Good ones among `drawn` of good + bad, for populations of any size."""
    total = good + bad
    if not good or not drawn:
        return 0
    if not bad or drawn == total:
        return min(good, drawn)
    if total < NUMPY_LIMIT:
        return int(rng.hypergeometric(good, bad, drawn))
    low, high = max(0, drawn - bad), min(drawn, good)
    share = good / total
    mode = min(high, max(low, (drawn + 1) * (good + 1) // (total + 2)))
    reach = int(14 * math.sqrt(drawn * share * (1 - share) + 1)) + 20
    k = np.arange(max(low, mode - reach), min(high, mode + reach) + 1, dtype=np.float64)
    step = np.log(good - k[:-1]) + np.log(drawn - k[:-1]) - np.log(k[:-1] + 1) - np.log(bad - drawn + k[:-1] + 1)
    log_p = np.concatenate([[0.0], np.cumsum(step)])
    p = np.cumsum(np.exp(log_p - log_p.max()))
    return int(k[np.searchsorted(p, rng.random() * p[-1])])


def communication_matrix(sizes: list[int], targets: list[int], seed: int) -> np.ndarray:
    """Rows of each source for each target; row sums are sizes, column sums targets."""
    if sum(sizes) != sum(targets):
        raise ValueError("sizes and targets must have one sum")
    rng = np.random.Generator(np.random.Philox(seed))
    left = list(targets)
    out = np.zeros((len(sizes), len(targets)), dtype=np.int64)
    for i, size in enumerate(sizes):
        need, rest = size, sum(left)
        for j, room in enumerate(left):
            rest -= room
            out[i, j] = got = _hypergeometric(rng, room, rest, need)
            need -= got
        left = [a - int(b) for a, b in zip(left, out[i])]
    return out


def even_targets(total: int, n_shards: int) -> list[int]:
    return [total // n_shards + (j < total % n_shards) for j in range(n_shards)]


def uniform_shards(df: DataFrame, n_shards: int = 8, seed: int = 20_231, shard_col: str = "shard", slot_col: str = "slot") -> DataFrame:
    """df, dealt uniformly at random into shards 0..n-1, with gapless slots from 0 in each.

    Any rows do: nulls, repeated rows and ties are dealt by position, not by value.
    An empty table gives an empty result; with fewer rows than shards some shards
    are empty. Columns called shard_col or slot_col are replaced. Rows are first
    written to shared storage with their partition and position, so that every later
    reading meets the same numbers however it is cut into tasks.
    """
    df = df.drop(shard_col, slot_col)
    spark = df.sparkSession
    part, at, rank, cum, sub, base, tie = fresh(df, "part", "at", "rank", "cum", "sub", "base", "tie")
    rows = stage(df.withColumn(part, F.spark_partition_id()).withColumn(at, F.monotonically_increasing_id()), "shards")
    sizes = {r[0]: r[1] for r in rows.groupBy(part).count().collect()}
    parts = sorted(sizes)
    total = sum(sizes.values())
    targets = even_targets(total, n_shards)
    matrix = communication_matrix([sizes[p] for p in parts], targets, seed)
    edges = [(p, [int(x) for x in np.cumsum(row)]) for p, row in zip(parts, matrix)]
    edge_table = spark.createDataFrame(edges, T.StructType([T.StructField(part, T.IntegerType()), T.StructField(cum, T.ArrayType(T.LongType()))]))
    n_sub = max(1, math.ceil(len(parts) / n_shards))

    within = Window.partitionBy(part).orderBy(tie, at)
    keys = rows.select(part, at, F.xxhash64(F.lit(seed), F.col(at)).alias(tie)).withColumn(rank, F.row_number().over(within) - 1)
    # partitions x shards numbers: bounded by the scan's own task list
    keys = keys.join(F.broadcast(edge_table), part, "left")
    keys = keys.withColumn(shard_col, F.size(F.filter(cum, lambda c: c <= F.col(rank))).cast("int"))
    keys = stage(keys.select(at, shard_col, F.pmod(F.xxhash64(F.lit(seed + 1), F.col(at)), F.lit(n_sub)).cast("int").alias(sub)), "dealt")
    offsets, held = [], [0] * n_shards
    for shard, bucket, n in sorted(map(tuple, keys.groupBy(shard_col, sub).count().collect())):
        if not 0 <= shard < n_shards:
            raise RuntimeError(f"a row was dealt to shard {shard} of {n_shards}")
        offsets.append((shard, bucket, held[shard]))
        held[shard] += n
    if held != targets:
        raise RuntimeError(f"shards hold {held} rows, not {targets}")
    offset_table = spark.createDataFrame(offsets, f"`{shard_col}` int, `{sub}` int, `{base}` long")
    order = Window.partitionBy(shard_col, sub).orderBy(F.xxhash64(F.lit(seed + 2), F.col(at)), at)
    slots = keys.withColumn(rank, F.row_number().over(order)).join(F.broadcast(offset_table), [shard_col, sub])
    slots = slots.select(at, shard_col, (F.col(base) + F.col(rank) - 1).cast("long").alias(slot_col))
    return rows.join(slots, at).select(*df.columns, shard_col, slot_col)
