"""Language identification by rank-order profiles of character n-grams.

A language's profile is the ranking of its most frequent n-grams over all training
texts; a document gets the language whose ranking is the least out of place against
the ranking of the document's own most frequent n-grams.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from minorlens.llm.common import fresh, give_back, giving_back

#: Ranks in a profile; n-gram counts of texts gathered before they are merged.
RANKS, GATHERED = 300, 1_000_000
UNDETERMINED = "und"
#: Training rows of a length from which its bar is taken, quartile ranges that a bar lies over the upper quartile, least such range.
CALIBRATION, FENCE, LEAST_RANGE = 30, 3.0, 0.02
#: Stands for the ends of words; no letter has this code. A character takes 21 bits of an n-gram's key.
BLANK, BITS = 1, 21


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def gram_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Keys (ascending) and counts of the n-grams of 1 to 3 characters of a whole text's words.

    Words are runs of letters, lower-cased, with a blank at either end; n-grams reach
    across no word's end. No letters: nothing.
    """
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int64)
    c = np.full(len(codes) + 2, BLANK, np.int64)
    letter = _letters()[codes]
    c[1:-1][letter] = codes[letter]
    word = c != BLANK
    c = c[np.concatenate([[True], word[1:] | word[:-1]])]
    word = c != BLANK
    if not word.any():
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    two = (c[:-1] << BITS) | c[1:]
    three = ((two[:-1] << BITS) | c[2:])[word[1:-1]]
    return np.unique(np.concatenate([c[word], two, three]), return_counts=True)


def ranking(grams: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The RANKS most frequent n-grams, most frequent first; ties by key."""
    if len(grams) > RANKS:
        least = np.partition(counts, len(counts) - RANKS)[-RANKS]
        over = counts > least
        over[np.flatnonzero(counts == least)[: RANKS - int(over.sum())]] = True
        grams, counts = grams[over], counts[over]
    return grams[np.argsort(-counts, kind="stable")]


def learn_profiles(train: DataFrame, lang_col: str = "lang", text_col: str = "text") -> dict[str, list[int]]:
    """language -> keys of its RANKS most frequent n-grams, most frequent first, over all rows.

    Rows without language or text teach nothing. Counts are summed in each task and
    then per (language, n-gram); ties go to the smaller key.
    """

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}

        def merged(lang: str) -> tuple[np.ndarray, np.ndarray]:
            keys, counts = (np.concatenate(x) for x in zip(*held[lang]))
            grams, where = np.unique(keys, return_inverse=True)
            return grams, np.bincount(where, weights=counts).astype(np.int64)

        size = 0
        for batch in batches:
            for lang, text in zip(batch["lang"], batch["text"]):
                found = gram_counts(text)
                held.setdefault(lang, []).append(found)
                size += len(found[0])
                if size > GATHERED:
                    held = {x: [merged(x)] for x in held}
                    size = 0
        for lang in held:
            grams, counts = merged(lang)
            yield pd.DataFrame({"lang": lang, "gram": grams, "n": counts})

    rows = train.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).dropna()
    counts = rows.mapInPandas(giving_back(local), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "gram")
    top = counts.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= RANKS)
    out: dict[str, list[int]] = {}
    for r in sorted(top.collect(), key=lambda r: (r["lang"], r["rank"])):
        out.setdefault(r["lang"], []).append(r["gram"])
    return out


class Identifier:
    """Out-of-place distances of texts to profiles."""

    def __init__(self, profiles: dict[str, list[int]]):
        self.langs = sorted(profiles)
        self.places = []
        for lang in self.langs:
            keys = np.array(profiles[lang], np.int64)
            order = np.argsort(keys)
            self.places.append((keys[order], order))

    def distances(self, text: str | None) -> np.ndarray | None:
        """Per language, 0 (in place) to 1 (nothing in common); None without letters."""
        grams, counts = gram_counts(text or "")
        if not len(grams):
            return None
        grams = ranking(grams, counts)
        own, off = np.arange(len(grams)), np.zeros(len(self.langs))
        for k, (keys, order) in enumerate(self.places):
            at = np.minimum(np.searchsorted(keys, grams), len(keys) - 1)
            off[k] = np.where(keys[at] == grams, np.abs(order[at] - own), RANKS).sum()
        return off / (RANKS * len(grams))

    def predict(self, text: str | None) -> tuple[str, float]:
        d = self.distances(text) if self.langs else None
        if d is None:
            return UNDETERMINED, 0.0
        order = np.argsort(d, kind="stable")
        if len(order) == 1:
            return self.langs[0], float(1 - d[0])
        a, b = float(d[order[0]]), float(d[order[1]])
        return self.langs[order[0]], b / (a + b) if a + b else 0.5


def language(spark: SparkSession, profiles: dict[str, list[int]], text: Column) -> Column:
    """struct(lang, score) of a whole text; (und, 0) without letters.

    The score compares the runner-up's distance with the winner's: 0.5 is a tie.
    """
    shared = spark.sparkContext.broadcast(profiles)

    @F.pandas_udf("lang string, score double")
    def identify(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        model = Identifier(shared.value)
        for texts in batches:
            yield pd.DataFrame([model.predict(t) for t in texts], columns=["lang", "score"])

    return identify(text)


def with_language(docs: DataFrame, train: DataFrame, lang_col: str = "lang", text_col: str = "text",
                  pred_col: str = "lang_pred", score_col: str = "score") -> DataFrame:
    """docs with the predicted language and a score of 0 to 1.

    Null, empty and letterless texts are `und` with score 0, as is every text if
    nothing was learned. Repeated rows get equal answers, an empty table none;
    columns with the output's names are replaced.
    """
    profiles = learn_profiles(train, lang_col, text_col)
    (tmp,) = fresh(docs, "guess")
    out = docs.withColumn(tmp, language(docs.sparkSession, profiles, F.col(text_col)))
    return out.withColumn(pred_col, F.col(f"{tmp}.lang")).withColumn(score_col, F.col(f"{tmp}.score")).drop(tmp)


def evidence(spark: SparkSession, profiles: dict[str, list[int]], text: Column) -> Column:
    """struct(distance, size): the least out-of-place distance, and the doublings of the n-grams it rests on; nulls without letters."""
    shared = spark.sparkContext.broadcast(profiles)

    @F.pandas_udf("distance double, size int")
    def measure(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        model = Identifier(shared.value)
        for texts in batches:
            rows = []
            for t in texts:
                d = model.distances(t)
                rows.append((None, None) if d is None else (float(d.min()), min(len(gram_counts(t)[0]), RANKS).bit_length()))
            yield pd.DataFrame({"distance": [r[0] for r in rows], "size": pd.array([r[1] for r in rows], "Int32")})
        give_back()

    return measure(text)


def distance_bars(train: DataFrame, profiles: dict[str, list[int]], lang_col: str = "lang", text_col: str = "text") -> list[float]:
    """For each size of evidence, the distance beyond which a text is in no learned language.

    FENCE quartile ranges over the upper quartile of the training rows of that size, so
    that stray texts among them do not lift it. Sizes with few rows take the bar of the
    next size that has enough, shorter ones first, or their own if that is wider.
    """
    rows = train.where(F.col(lang_col).isNotNull()).select(evidence(train.sparkSession, profiles, F.col(text_col)).alias("e")).where("e.size IS NOT NULL")
    found = rows.groupBy("e.size").agg(F.count("*").alias("n"), F.percentile_approx("e.distance", [0.25, 0.75], 10_000).alias("q")).collect()
    own = {r["size"]: r["q"][1] + FENCE * max(r["q"][1] - r["q"][0], LEAST_RANGE) for r in found}
    known = {r["size"]: own[r["size"]] for r in found if r["n"] >= CALIBRATION}
    if not known:
        return [1.0] * (RANKS.bit_length() + 1)
    bars = [known[max((k for k in known if k <= size), default=min(known))] for size in range(RANKS.bit_length() + 1)]
    return [b if size in known else max(b, own.get(size, b)) for size, b in enumerate(bars)]


def in_learned_languages(docs: DataFrame, train: DataFrame, lang_col: str = "lang", text_col: str = "text") -> DataFrame:
    """docs without texts that have no letters or are too far out of place in every profile.

    Where nothing was learned there is nothing to reject by, and all rows stay.
    """
    profiles = learn_profiles(train, lang_col, text_col)
    if not profiles:
        return docs
    bars = F.array(*[F.lit(b) for b in distance_bars(train, profiles, lang_col, text_col)])
    (tmp,) = fresh(docs, "evidence")
    out = docs.withColumn(tmp, evidence(docs.sparkSession, profiles, F.col(text_col)))
    return out.where(F.col(f"{tmp}.distance") <= F.get(bars, F.col(f"{tmp}.size"))).drop(tmp)
