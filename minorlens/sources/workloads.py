"""The workload views: dimensions and a class over the given tables.

Each view exists twice: as a DataFrame for the engine, and as DuckDB SQL, from which
the oracle queries are built. Both give dims, n, pos, one row per raw row.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minorlens.operators.model import GroupSpec
from minorlens.sources.tables import load_table

# The running example's base cells, as (a, b, c, tuples, tuples in the class).
EXAMPLE = [
    ("a1", "b1", "c1", 7, 1), ("a1", "b1", "c2", 9, 2), ("a1", "b2", "c1", 4, 1), ("a1", "b2", "c2", 7, 3),
    ("a1", "b3", "c1", 10, 2), ("a1", "b3", "c2", 8, 3), ("a2", "b1", "c1", 5, 0), ("a2", "b1", "c2", 11, 1),
    ("a2", "b2", "c1", 7, 2), ("a2", "b2", "c2", 15, 3), ("a2", "b3", "c1", 4, 0), ("a2", "b3", "c2", 12, 3),
]


@dataclass(frozen=True)
class Workload:
    """view gives the raw rows; spec says what they are grouped by; sql gives dims, n, pos."""

    name: str
    dims: tuple[str, ...]
    view: Callable[[SparkSession, str], DataFrame]
    sql: str
    lift: str = "1.5"
    population: bool = False

    @property
    def spec(self) -> GroupSpec:
        if self.population:
            return GroupSpec(self.dims, population="n", positives="pos")
        return GroupSpec(self.dims, target="hit")


def example(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    return spark.createDataFrame(EXAMPLE, "a string, b string, c string, n long, pos long")


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = load_table(spark, sf_dir, "documents"), load_table(spark, sf_dir, "labels")
    length = F.when(F.col("n_chars") < 500, "S").when(F.col("n_chars") < 3000, "M").otherwise("L")
    rows = docs.select("doc_id", "lang", "source", length.alias("len_bucket")).join(labels, "doc_id")
    return rows.select("lang", "source", "len_bucket", "quality", (F.col("toxic") == 1).alias("hit"))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load_table(spark, sf_dir, "events")
    return e.select(*event_dims(), (F.col("event_type") == "error").alias("hit"))


def event_dims() -> list[Column]:
    """hour, day of week (Monday: 1), user and payload buckets of an event."""
    k = F.get_json_object("props", "$.k").cast("int")
    return [F.hour("ts").alias("hour"), (F.weekday("ts") + 1).alias("dow"), (F.col("user_id") % 10).cast("int").alias("user_bucket"), F.floor(k / 10).cast("int").alias("k_bucket")]


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_returnflag", "l_linestatus", "l_linenumber", F.round(F.col("l_discount") * 100).cast("int").alias("discount_pct"), F.round(F.col("l_tax") * 100).cast("int").alias("tax_pct"))
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_orderpriority") == "1-URGENT").alias("hit"))
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).drop("l_orderkey", "o_orderkey")


def _star(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda name: load_table(spark, sf_dir, name)
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_linestatus", (F.col("l_returnflag") == "R").alias("hit"))
    orders = t("orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    places = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    customers = t("customer").join(places, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "r_name")
    rows = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(t("part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.select("c_mktsegment", "r_name", "o_orderpriority", "p_type", "l_linestatus", "hit")


def _poor(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda name: load_table(spark, sf_dir, name)
    rows = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select("n_name", "r_name", "c_mktsegment", (F.col("c_acctbal") < 0).alias("hit"))


def _signs(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load_table(spark, sf_dir, "embeddings")
    return e.select(*[(F.get("embedding", F.lit(i)) > 0).cast("int").alias(f"s{i}") for i in range(8)], (F.col("label") == 3).alias("hit"))


def _turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    length = F.length("text")
    bucket = F.when(length < 100, "S").when(length < 400, "M").otherwise("L")
    return load_table(spark, sf_dir, "conversations").select("turn", bucket.alias("len_bucket"), (F.col("role") == "system").alias("hit"))


def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    url = F.col("url")
    return load_table(spark, sf_dir, "pages").select(
        F.regexp_extract("html", 'lang="([a-z]+)"', 1).alias("page_lang"), F.regexp_extract(url, "^([a-z]+)://", 1).alias("scheme"),
        F.regexp_extract(url, r"^[a-z]+://[^/?#]*?([a-z]+\.[a-z]+)(?:[/?#]|$)", 1).alias("domain"), url.contains("?").cast("int").alias("has_query"),
        (F.length("html") < 1300).alias("hit"),
    )


def _parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda name: load_table(spark, sf_dir, name)
    places = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    suppliers = t("supplier").join(places, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "r_name")
    parts = t("part").select("p_partkey", "p_brand", F.floor(F.col("p_size") / 10).cast("int").alias("size_bucket"), (F.col("p_retailprice") >= 980).alias("hit"))
    lines = t("lineitem").select("l_partkey", "l_suppkey")
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
    return rows.select("r_name", "p_brand", "size_bucket", "hit")


def _leaked(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents")
    items = load_table(spark, sf_dir, "benchmark").select(F.col("text").alias("passage")).where(F.length("passage") > 0).distinct()
    # a semi join by containment: each document is read once against the benchmark's passages
    held = docs.join(items, F.contains(docs["text"], items["passage"]), "left_semi").select("doc_id").distinct().withColumn("hit", F.lit(True))
    length = F.when(F.col("n_chars") < 500, "S").when(F.col("n_chars") < 3000, "M").otherwise("L")
    return docs.select("doc_id", "lang", "source", length.alias("len_bucket")).join(held, "doc_id", "left").select("lang", "source", "len_bucket", F.coalesce("hit", F.lit(False)).alias("hit"))


# Multipliers and modulus of the synthetic measure, portable between engines.
MODULUS, SPREAD, MULTIPLIERS = 2147483647, 397204094, (48271, 69621, 1566083941, 630360016, 742938285, 950706376, 1226874159, 62089911, 1343714438, 16807)


def half_normal_permille(theta: float = 1.0) -> list[int]:
    """For u in 0..999, the per mille quantile of a half-normal law of scale 1 / theta cut off at 1."""
    law = NormalDist()
    return [int(1000 * law.inv_cdf(0.5 + (u + 0.5) / 1000 * (law.cdf(theta) - 0.5)) / theta) for u in range(1000)]


def half_normal(dims: int = 10, values: int = 100, one_in: int = 1, theta: float = 1.0) -> Callable[[SparkSession, str], DataFrame]:
    """Lineitem rows as base cells of population 1000 with half-normal positives."""

    def view(spark: SparkSession, sf_dir: str) -> DataFrame:
        lines = load_table(spark, sf_dir, "lineitem")
        mixed = F.col("l_orderkey") * 1000003 + F.col("l_partkey") * 10007 + F.col("l_suppkey") * 101 + F.col("l_linenumber") * 7 + F.col("l_quantity").cast("long")
        seed = (mixed % MODULUS * 40692 + F.round(F.col("l_extendedprice") * 100).cast("long")) % MODULUS
        rows = lines.select(seed.alias("seed")).where(F.col("seed") % one_in == 0)
        levels = F.array(*[F.lit(x).cast("long") for x in half_normal_permille(theta)])
        at = F.expr(f"cast((seed * {SPREAD}L % {MODULUS}L) div 2147484 as int)")
        codes = [F.expr(f"(seed * {m}L % {MODULUS}L) div 21474837").alias(f"d{i + 1}") for i, m in enumerate(MULTIPLIERS[:dims])]
        rows = rows.select(*codes, F.lit(1000).cast("long").alias("n"), F.get(levels, at).alias("pos"))
        return rows.select(*[(F.col(f"d{i + 1}") % values).alias(f"d{i + 1}") for i in range(dims)], "n", "pos")

    return view


def half_normal_sql(dims: int = 10, values: int = 100, one_in: int = 1, theta: float = 1.0) -> str:
    levels = ",".join(map(str, half_normal_permille(theta)))
    codes = ", ".join(f"CAST((seed * {m} % {MODULUS}) // 21474837 % {values} AS BIGINT) AS d{i + 1}" for i, m in enumerate(MULTIPLIERS[:dims]))
    seed = (
        f"((l_orderkey * 1000003 + l_partkey * 10007 + l_suppkey * 101 + l_linenumber * 7 + CAST(l_quantity AS BIGINT)) % {MODULUS} * 40692"
        f" + CAST(round(l_extendedprice * 100) AS BIGINT)) % {MODULUS}"
    )
    return f"SELECT {codes}, CAST(1000 AS BIGINT) AS n, CAST([{levels}][(seed * {SPREAD} % {MODULUS}) // 2147484 + 1] AS BIGINT) AS pos FROM (SELECT {seed} AS seed FROM lineitem) WHERE seed % {one_in} = 0"


_ONE = "CAST(1 AS BIGINT) AS n"
_LENGTH = "CASE WHEN n_chars < 500 THEN 'S' WHEN n_chars < 3000 THEN 'M' ELSE 'L' END AS len_bucket"
_hit = lambda condition: f"CAST({condition} AS BIGINT) AS pos"

WORKLOADS = {
    w.name: w
    for w in (
        Workload("example", ("a", "b", "c"), example, "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', '{c}', CAST({n} AS BIGINT), CAST({p} AS BIGINT))" for a, b, c, n, p in EXAMPLE) + ") t(a, b, c, n, pos)", population=True),
        Workload("toxic", ("lang", "source", "len_bucket", "quality"), _docs, f"SELECT lang, source, {_LENGTH}, quality, {_ONE}, {_hit('toxic = 1')} FROM documents JOIN labels USING (doc_id)"),
        Workload("events", ("hour", "dow", "user_bucket", "k_bucket"), _events, f"SELECT CAST(hour(ts) AS INT) AS hour, CAST(isodow(ts) AS INT) AS dow, CAST(user_id % 10 AS INT) AS user_bucket, CAST(floor(CAST(json_extract_string(props, '$.k') AS INT) / 10) AS INT) AS k_bucket, {_ONE}, CAST(event_type = 'error' AS BIGINT) AS pos FROM events"),
        Workload("urgent", ("l_returnflag", "l_linestatus", "l_linenumber", "discount_pct", "tax_pct"), _lines, f"SELECT l_returnflag, l_linestatus, l_linenumber, CAST(round(l_discount * 100) AS INT) AS discount_pct, CAST(round(l_tax * 100) AS INT) AS tax_pct, {_ONE}, CAST(o_orderpriority = '1-URGENT' AS BIGINT) AS pos FROM lineitem JOIN orders ON l_orderkey = o_orderkey", lift="1.2"),
        Workload("star", ("c_mktsegment", "r_name", "o_orderpriority", "p_type", "l_linestatus"), _star, f"SELECT c_mktsegment, r_name, o_orderpriority, p_type, l_linestatus, {_ONE}, CAST(l_returnflag = 'R' AS BIGINT) AS pos FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey", lift="1.1"),
        Workload("half_normal", ("d1", "d2", "d3", "d4"), half_normal(4, 20), half_normal_sql(4, 20), lift="1.1", population=True),
        Workload("synthetic", tuple(f"d{i + 1}" for i in range(10)), half_normal(), half_normal_sql(), lift="1.1", population=True),
        Workload("poor", ("n_name", "r_name", "c_mktsegment"), _poor, f"SELECT n_name, r_name, c_mktsegment, {_ONE}, {_hit('c_acctbal < 0')} FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
        Workload("signs", tuple(f"s{i}" for i in range(8)), _signs, "SELECT " + ", ".join(f"CAST(embedding[{i + 1}] > 0 AS INT) AS s{i}" for i in range(8)) + f", {_ONE}, {_hit('label = 3')} FROM embeddings"),
        Workload("turns", ("turn", "len_bucket"), _turns, f"SELECT turn, CASE WHEN length(text) < 100 THEN 'S' WHEN length(text) < 400 THEN 'M' ELSE 'L' END AS len_bucket, {_ONE}, CAST(role = 'system' AS BIGINT) AS pos FROM conversations"),
        Workload("pages", ("page_lang", "scheme", "domain", "has_query"), _pages, f"SELECT regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS page_lang, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://[^/?#]*?([a-z]+\\.[a-z]+)(?:[/?#]|$)', 1) AS domain, CAST(contains(url, '?') AS INT) AS has_query, {_ONE}, {_hit('length(html) < 1300')} FROM pages"),
        Workload("parts", ("r_name", "p_brand", "size_bucket"), _parts, f"SELECT r_name, p_brand, CAST(floor(p_size / 10) AS INT) AS size_bucket, {_ONE}, {_hit('p_retailprice >= 980')} FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
        Workload("leaked", ("lang", "source", "len_bucket"), _leaked, f"SELECT lang, source, {_LENGTH}, {_ONE}, CAST(EXISTS (SELECT 1 FROM benchmark b WHERE length(b.text) > 0 AND contains(d.text, b.text)) AS BIGINT) AS pos FROM documents d"),
    )
}
