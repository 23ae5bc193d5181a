"""Token counts by a map-side two-tier lookup.

A sentencepiece model without pieces that continue across a space after other
characters encodes each pre-token (a run of spaces and what follows up to the
next space) on its own. Texts that hold the model's own space mark are encoded whole,
as the model reads that mark as a space too. Tier one is a broadcast table of the lengths of frequent
pre-tokens, counted over all texts; tier two a cache in each worker, filled by encoding misses.
What is shuffled is counts of different pre-tokens, never the texts' own ones.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PRETOKEN = re.compile(" +[^ ]*")
SPACE_MARK = "\u2581"
#: Entries of the broadcast table, entries of a worker's cache, longest cached pre-token.
TABLE_SIZE, CACHE_SIZE, CACHE_CHARS = 32_768, 400_000, 64
#: Different pre-tokens that a task counts before it sends their counts.
HELD = 262_144


def splits_at_spaces(pieces: list[str]) -> bool:
    """No piece holds a space mark after another character."""
    return not any(a != SPACE_MARK and b == SPACE_MARK for p in pieces for a, b in zip(p, p[1:]))


class Lengths(dict):
    """pre-token -> number of tokens; encodes what it has not met."""

    def __init__(self, model_path: str):
        import sentencepiece

        super().__init__()
        self.known: dict[str, int] = {}
        self.model = sentencepiece.SentencePieceProcessor(model_file=model_path)
        self.whole = not splits_at_spaces([self.model.id_to_piece(i) for i in range(self.model.get_piece_size())])

    def know(self, table: dict[str, int]) -> None:
        """The broadcast tier: what stays when the cache is emptied."""
        self.known = table
        self.update(table)

    def __missing__(self, pretoken: str) -> int:
        # encode() puts one space mark in front itself; a lone closing space is one mark
        n = len(self.model.encode(pretoken[1:], num_threads=1)) if pretoken != " " else len(self._lone())
        if len(pretoken) <= CACHE_CHARS:
            if len(self) >= CACHE_SIZE + len(self.known):
                self.clear()
                self.update(self.known)
            self[pretoken] = n
        return n

    def _lone(self) -> list[int]:
        return self.model.encode("a ", num_threads=1)[len(self.model.encode("a", num_threads=1)):]

    def count(self, text: str | None) -> int:
        if not text:
            return 0
        if self.whole or SPACE_MARK in text:
            return len(self.model.encode(text, num_threads=1))
        return sum(map(self.__getitem__, PRETOKEN.findall(" " + text)))


@lru_cache(maxsize=2)
def lengths_of(model_path: str) -> Lengths:
    """One cache for all tasks of a worker process."""
    return Lengths(model_path)


def frequent_pretokens(docs: DataFrame, text_col: str = "text", size: int = TABLE_SIZE) -> list[str]:
    """The most frequent pre-tokens of all texts, but for those that no cache takes or that occur once.

    They only decide which lengths are ready before the first miss; counts are the
    same for any choice. A task sends its counts whenever it holds many, so what it holds is
    bounded and nothing is dropped; they are summed per pre-token.
    """

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: Counter[str] = Counter()
        for batch in batches:
            for text in batch["t"]:
                seen.update(PRETOKEN.findall(" " + text))
                if len(seen) > HELD:
                    yield counted(seen)
                    seen.clear()
        yield counted(seen)

    def counted(seen: Counter[str]) -> pd.DataFrame:
        short = [p for p in seen if len(p) <= CACHE_CHARS]
        return pd.DataFrame({"p": pd.Series(short, dtype=object), "n": pd.Series([seen[p] for p in short], dtype="int64")})

    t = F.col(text_col)
    counts = docs.select(t.alias("t")).where(t.isNotNull()).mapInPandas(local, "p string, n long").groupBy("p").agg(F.sum("n").alias("n"))
    # eight partitions, so the driver gets eight top-lists at most
    return [r["p"] for r in counts.where("n > 1").repartition(8, "p").orderBy(F.desc("n"), "p").limit(size).collect()]


def token_count(spark: SparkSession, model_path: str, text: Column, frequent: list[str] = ()) -> Column:
    """Tokens of each whole text (null and empty: 0), as the model's library counts them."""
    lengths = Lengths(model_path)
    shared = spark.sparkContext.broadcast({p: lengths[p] for p in frequent})

    @F.pandas_udf("long")
    def count(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        lookup = lengths_of(model_path)
        lookup.know(shared.value)
        for texts in batches:
            yield pd.Series([lookup.count(t) for t in texts], dtype="int64")

    return count(text)


def with_token_counts(docs: DataFrame, model_path: str, text_col: str = "text", out_col: str = "n_tokens") -> DataFrame:
    """docs and one more column of token counts.

    Null and empty texts count 0; repeated rows and ties count alike; an empty
    table gives an empty result; a column that has out_col's name is replaced.
    """
    frequent = frequent_pretokens(docs, text_col)
    return docs.withColumn(out_col, token_count(docs.sparkSession, model_path, F.col(text_col), frequent))
