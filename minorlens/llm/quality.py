"""Document quality by hierarchical empirical Bayes.

A document's own evidence is a logistic model of telling words and of the make-up of
its bytes. Grouped aggregation sums that evidence per site and per section of a site;
the posterior rate of a section shrinks toward its site's, a site's toward the global
one, the more the fewer documents there are. A document's final probability combines
its own odds with those of its section, its own share taken out.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minorlens.llm.common import fresh, give_back, giving_back, stage

LETTERS = re.compile(r"[^\W\d_]+")
#: Labelled rows fitted on at most, telling words at most and their least z-score, ridge penalty.
SAMPLE_ROWS, WORDS, LEAST_Z, RIDGE = 12_000, 400, 5.0, 1.0
#: Upper limits of the bins of a share, and of the length in bytes; the probability from which a document stays.
SHARES, LENGTHS, KEEP_FROM = (0.0, 0.005, 0.02, 0.04, 0.06, 0.09, 0.14, 0.22, 0.35, 0.6), (64, 256, 1024, 4096, 16384), 0.5
#: Weight of a parent's rate in documents: least and most.
PRIOR_LEAST, PRIOR_MOST = 2.0, 10_000.0

_BYTES = np.arange(256)
_CLASSES = {
    "upper": (_BYTES >= 65) & (_BYTES <= 90),
    "digit": (_BYTES >= 48) & (_BYTES <= 57),
    "stop": np.isin(_BYTES, list(b".,;:?\"'()-")),
    "sign": (_BYTES > 32) & (_BYTES < 127) & ~np.isin(_BYTES, list(b".,;:?\"'()-")) & ~((_BYTES >= 48) & (_BYTES <= 57)) & ~((_BYTES >= 65) & (_BYTES <= 90)) & ~((_BYTES >= 97) & (_BYTES <= 122)),
    "space": np.isin(_BYTES, list(b" \t")),
    "line": _BYTES == 10,
}
MAKE_UP = [f"{c}{i}" for c in (*_CLASSES, "lines_again", "words_again") for i in range(len(SHARES) + 1)] + [f"length{i}" for i in range(len(LENGTHS) + 1)]
_WEIGHTS = np.stack([m.astype(float) for m in _CLASSES.values()], axis=1)


def make_up(text: str, said: list[str]) -> list[int]:
    """Which of MAKE_UP hold for a text of these words: one bin of each share, one of the length."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    shares = np.bincount(data, minlength=256) @ _WEIGHTS / max(len(data), 1)
    lines = [x for x in text.split("\n") if x]
    lines_again = 1 - len(set(lines)) / len(lines) if lines else 0.0
    words_again = sum(map(eq, said, said[1:])) / len(said) if said else 0.0
    step = len(SHARES) + 1
    bins = [k * step + int(np.searchsorted(SHARES, s)) for k, s in enumerate((*shares, lines_again, words_again))]
    return [*bins, len(bins) * step + int(np.searchsorted(LENGTHS, len(data)))]


def words(text: str) -> list[str]:
    return LETTERS.findall(text.lower())


@dataclass
class Model:
    """Log odds of a good document."""

    bias: float
    made: np.ndarray
    words: dict[str, float]

    def probability(self, text: str | None) -> float:
        text = text or ""
        said = words(text)
        odds = self.bias + self.made[make_up(text, said)].sum() + sum(self.words[w] for w in self.words.keys() & said)
        return float(1 / (1 + np.exp(-np.clip(odds, -30, 30))))


def sample_of(labelled: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """At most `rows` of the labelled ids, those of the least hashes."""
    return labelled.orderBy(F.xxhash64("id"), "id").limit(rows)


def fit(docs: DataFrame, labels: DataFrame, good: Column, text_col: str = "text", id_col: str = "doc_id", rows: int = SAMPLE_ROWS) -> Model:
    """The text model, from at most `rows` labelled documents.

    Rows without id or label teach nothing; an id labelled twice is good if all its
    labels say so, and an id of several texts teaches by the least of them, so the bound holds
    however often rows repeat; without labelled rows every text has probability one half.
    """
    marks = labels.select(F.col(id_col).alias("id"), good.cast("int").alias("y")).dropna().groupBy("id").agg(F.min("y").alias("y"))
    # at most SAMPLE_ROWS ids and marks
    some = F.broadcast(sample_of(marks, rows))
    texts = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).join(some, "id")
    train = texts.groupBy("id", "y").agg(F.min("text").alias("text")).select("y", "text")

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen = (Counter(), Counter())
        n = [0, 0]
        for batch in batches:
            for y, text in zip(batch["y"], batch["text"]):
                seen[y].update(set(words(text)))
                n[y] += 1
        found = [(w, y, k) for y in (0, 1) for w, k in seen[y].items()] + [("", y, n[y]) for y in (0, 1)]
        yield pd.DataFrame(found, columns=["word", "y", "n"])

    counts = train.mapInPandas(giving_back(local), "word string, y int, n long").groupBy("word").agg(
        F.sum(F.when(F.col("y") == 0, F.col("n")).otherwise(0)).alias("bad"), F.sum(F.when(F.col("y") == 1, F.col("n")).otherwise(0)).alias("good"),
    )
    counts = counts.persist()
    total = counts.where("word = ''").first()
    if total is None or not total["bad"] or not total["good"]:
        counts.unpersist()
        share = 0.0 if total is None or not (total["bad"] or total["good"]) else 4.0 if total["good"] else -4.0
        return Model(share, np.zeros(len(MAKE_UP)), {})
    n0, n1 = float(total["bad"]), float(total["good"])
    both = (F.col("bad") + F.col("good")) / (n0 + n1)
    z = (F.col("good") / n1 - F.col("bad") / n0) / F.sqrt(both * (1 - both) * (1 / n0 + 1 / n1) + 1e-12)
    telling = counts.where("word <> '' AND bad + good >= 5").withColumn("z", F.abs(z)).where(F.col("z") >= LEAST_Z)
    chosen = [r["word"] for r in telling.orderBy(F.desc("z"), "word").limit(WORDS).collect()]
    counts.unpersist()
    at = {w: i + len(MAKE_UP) for i, w in enumerate(chosen)}

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            said = [words(t) for t in batch["text"]]
            yield pd.DataFrame({"y": batch["y"], "x": [make_up(t, w) + [at[v] for v in at.keys() & w] for t, w in zip(batch["text"], said)]})

    found = train.mapInPandas(giving_back(features), "y int, x array<int>").collect()
    x = np.zeros((len(found), len(MAKE_UP) + len(at) + 1), np.float32)
    x[:, -1] = 1
    for i, r in enumerate(found):
        x[i, r["x"]] = 1
    w = logistic(x, np.array([r["y"] for r in found], np.float32))
    return Model(float(w[-1]), w[:len(MAKE_UP)], dict(zip(chosen, map(float, w[len(MAKE_UP):-1]))))


def logistic(x: np.ndarray, y: np.ndarray, rounds: int = 12) -> np.ndarray:
    """Ridge logistic regression by Newton's method; the last column is the bias."""
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], RIDGE)
    penalty[-1] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        slope = x.T @ (p - y) + penalty * w
        bend = (x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty)
        step = np.linalg.solve(bend, slope)
        w -= step
        if np.abs(step).max() < 1e-4:
            break
    return w


def text_probability(spark: SparkSession, model: Model, text: Column) -> Column:
    """The model's probability that a whole text is good."""
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        model = shared.value
        for texts in batches:
            yield pd.Series([model.probability(t) for t in texts], dtype="float64")
        give_back()

    return score(text)


def _moments(rates: DataFrame, n: str, mean: str, parent: str) -> float:
    """Documents that a parent's rate is worth: by the spread of rates beyond chance."""
    own = F.col(mean) * (1 - F.col(mean)) / F.greatest(F.col(n), F.lit(1))
    r = rates.where(F.col(n) > 1).agg(
        F.count("*").alias("k"), F.avg((F.col(mean) - F.col(parent)) ** 2).alias("spread"), F.avg(own).alias("chance"),
        F.avg(F.col(parent) * (1 - F.col(parent))).alias("most"),
    ).first()
    if not r["k"] or r["k"] < 2:
        return PRIOR_MOST
    between = max(r["spread"] - r["chance"], 1e-9)
    return float(min(PRIOR_MOST, max(PRIOR_LEAST, r["most"] / between - 1)))


def site_posteriors(scored: DataFrame, p: str, site: str, section: str) -> tuple[DataFrame, float, float]:
    """((site, section) with n, s, site_rate; the global rate; documents that site_rate is worth).

    Sums and counts are combined in each task before the shuffle, so a site with any
    share of the rows is one row per task.
    """
    sections = scored.groupBy(F.col(site).alias("site"), F.col(section).alias("section")).agg(F.count("*").alias("n"), F.sum(p).alias("s"))
    sections = sections.persist()
    total = sections.agg(F.sum("n"), F.sum("s")).first()
    mean = (total[1] or 0.0) / total[0] if total[0] else 0.5
    sites = sections.groupBy("site").agg(F.sum("n").alias("site_n"), F.sum("s").alias("site_s"))
    sites = sites.withColumn("site_mean", F.col("site_s") / F.col("site_n")).withColumn("mean", F.lit(mean))
    worth = _moments(sites, "site_n", "site_mean", "mean")
    sites = sites.withColumn("site_rate", (F.col("site_s") + worth * mean) / (F.col("site_n") + worth))
    out = sections.join(sites.select(F.col("site").alias("site_"), "site_rate"), F.col("site").eqNullSafe(F.col("site_"))).drop("site_")
    below = _moments(out.withColumn("rate", F.col("s") / F.col("n")), "n", "rate", "site_rate")
    return out, mean, below


def with_posterior(scored: DataFrame, sites: tuple[DataFrame, float, float], p: str, site: str, section: str,
                   rate_col: str = "site_rate", quality_col: str = "quality") -> DataFrame:
    """scored with the shrunken rate of its section, its own part taken out, and the combined probability."""
    posteriors, mean, worth = sites
    a, b, n, s, r = fresh(scored, "site_", "section_", "n_", "s_", "r_")
    small = posteriors.select(F.col("site").alias(a), F.col("section").alias(b), F.col("n").alias(n), F.col("s").alias(s), F.col("site_rate").alias(r))
    out = scored.join(small, F.col(site).eqNullSafe(F.col(a)) & F.col(section).eqNullSafe(F.col(b)), "left")
    rate = (F.col(s) - F.col(p) + worth * F.col(r)) / (F.col(n) - 1 + worth)
    odds = lambda x: F.log(x / (1 - x))
    inside = lambda x: F.least(F.greatest(x, F.lit(1e-6)), F.lit(1 - 1e-6))
    combined = odds(inside(F.col(p))) + odds(inside(rate)) - odds(inside(F.lit(mean)))
    return out.withColumn(rate_col, rate).withColumn(quality_col, 1 / (1 + F.exp(-combined))).drop(a, b, n, s, r)


def with_quality(docs: DataFrame, model: Model, site: str = "source", section: str = "lang", text_col: str = "text") -> DataFrame:
    """docs with p_text, site_rate, quality and keep.

    Null and empty texts are judged as texts without words; null sites and sections
    are a site and a section each; repeated rows get equal answers; an empty table
    stays empty; long texts are judged whole; columns with the output's names are replaced.
    Texts are scored once, and what was scored is written before the sites are summed.
    """
    scored = docs.drop("p_text", "site_rate", "quality", "keep").withColumn("p_text", text_probability(docs.sparkSession, model, F.col(text_col)))
    scored = stage(scored, "scored")
    sites = site_posteriors(scored, "p_text", site, section)
    return with_posterior(scored, sites, "p_text", site, section).withColumn("keep", F.col("quality") >= KEEP_FROM)


def without_rejected(docs: DataFrame, model: Model, site: str = "source", section: str = "lang", text_col: str = "text") -> DataFrame:
    """The documents that with_quality keeps, with their own columns, whatever those are called."""
    own = {c: f"own{i}" for i, c in enumerate(docs.columns)}
    out = with_quality(docs.select(*[F.col(f"`{c}`").alias(name) for c, name in own.items()]), model, own[site], own[section], own[text_col])
    return out.where("keep").select(*[F.col(name).alias(c) for c, name in own.items()])
