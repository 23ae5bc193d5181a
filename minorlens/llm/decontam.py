"""Benchmark decontamination by exact token windows, in DataFrame functions alone.

Any occurrence of a window of k words holds a run of g words that starts at a multiple
of k - g + 1. So the scan hashes one run of every few words of a document, and probes a
table of all such runs of the benchmark's windows, broadcast if its size allows. What
meets is joined back to its document, where the words of the whole window are compared.
Only numbers of words that meet are shuffled on the way.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minorlens.llm.common import fresh

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Words are runs of ASCII letters and digits and of everything beyond ASCII.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
WORD_ANY_CASE = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
BETWEEN = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: Words of a window; windows up to which the tables are broadcast (about 800 bytes each); a document is contaminated from one hit word in so many.
WINDOW, BROADCAST_WINDOWS, ONE_IN = 13, 200_000, 20
#: Tasks that documents of one text are dealt to when what was found is joined to them.
SALT = 8


def _words(text: Column) -> Column:
    return F.array_remove(F.split(text, BETWEEN, -1), "")


def words_of(text: Column) -> Column:
    """Words of a text, A-Z in lower case; null texts have none."""
    text = F.coalesce(text.cast("string"), F.lit(""))
    return _words(F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER)))


def run_length(window: int) -> int:
    """Words of the runs that are probed for windows of so many words; they start window - run_length + 1 words apart."""
    return (window + 1) // 2


def _run(words: Column, at: Column, n: int) -> Column:
    return F.xxhash64(F.lit(n), *[F.get(words, at + i) for i in range(run_length(n))])


def _places(n_words: Column, n: int) -> Column:
    """(len, at): where runs of windows of n words are probed; null for too short a text."""
    g = run_length(n)
    at = F.sequence(F.lit(0), n_words - g, F.lit(n - g + 1))
    return F.when(n_words >= n, F.transform(at, lambda x: F.struct(F.lit(n).alias("len"), x.alias("at"))))


def _gram(words: Column, at: Column, n: Column | int) -> Column:
    return F.array_join(F.slice(words, at + 1, n), " ")


def benchmark_windows(benchmark: DataFrame, window: int, text_col: str, item_col: str) -> DataFrame:
    """(gram, n, items): each distinct window with the items that hold it; shorter items are one window."""
    item = F.coalesce(F.col(item_col).cast("string"), F.lit(""))
    w = F.col("words")
    n = F.least(F.size(w), F.lit(window))
    rows = benchmark.select(item.alias("item"), words_of(F.col(text_col)).alias("words")).where(F.size("words") > 0)
    rows = rows.select("item", "words", n.alias("n"), F.explode(F.sequence(F.lit(0), F.size(w) - n)).alias("at"))
    return rows.select("item", "n", _gram(w, F.col("at"), F.col("n")).alias("gram")).groupBy("gram", "n").agg(F.collect_set("item").alias("items"))


def _digest(text: Column) -> list[Column]:
    """Identity of a text: what a result depends on, whatever the row's id."""
    return [F.xxhash64(text), F.crc32(text), F.octet_length(text)]


def window_candidates(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, text_col: str = "text",
                      bench_text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """Per distinct text of which a run meets a window's: (d0, d1, d2) its identity, may: list of (at, len, gram, items) to compare."""
    grams = benchmark_windows(benchmark, window, bench_text_col, item_col)
    shape = {r["n"]: r["count"] for r in grams.groupBy("n").count().collect()}  # at most `window` rows
    sizes = sorted(shape, reverse=True) or [window]
    known = F.broadcast if sum(shape.values()) <= BROADCAST_WINDOWS else (lambda table: table)
    one_of = lambda length, by: F.coalesce(*[F.when(length == n, by(n)) for n in sizes])
    step = one_of(F.col("n"), lambda n: F.lit(n - run_length(n)))
    grams = grams.withColumn("id", F.xxhash64("gram", "n"))
    runs = grams.select("id", "n", F.split("gram", " ").alias("w"), F.explode(F.sequence(F.lit(0), step)).alias("into"))
    runs = runs.select("id", "n", "into", one_of(F.col("n"), lambda n: _run(F.col("w"), F.col("into"), n)).alias("h"))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    d0, d1, d2 = _digest(text)
    scan = docs.select(d0.alias("d0"), d1.alias("d1"), d2.alias("d2"), words_of(text).alias("words"))
    places = [_places(F.size("words"), n) for n in sizes]
    # the outer form keeps the optimizer from computing the words twice for a filter on their number
    scan = scan.select("*", F.explode_outer(places[0] if len(places) == 1 else F.flatten(F.array_compact(F.array(*places)))).alias("p"))
    scan = scan.select("d0", "d1", "d2", "p.at", one_of(F.col("p.len"), lambda n: _run(F.col("words"), F.col("p.at"), n)).alias("h"))
    met = scan.join(known(runs), "h").select("d0", "d1", "d2", "id", "n", (F.col("at") - F.col("into")).alias("at")).where("at >= 0")
    met = met.join(known(grams.select("id", "n", "gram", "items")), ["id", "n"])
    return met.groupBy("d0", "d1", "d2").agg(F.collect_set(F.struct("at", F.col("n").alias("len"), "gram", "items")).alias("may"))


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, text_col: str = "text",
                  bench_text_col: str = "text", item_col: str = "item_id") -> DataFrame:
    """docs with n_words, hit_words (positions from 0), items, contaminated, clean_text.

    clean_text lacks the hit words and the separators after them. Null texts have no
    words and stay null; empty texts, empty tables and items without words hit
    nothing; repeated rows get equal answers; items with one id count once, a null
    id as the empty string. Columns with the output's names are replaced.
    """
    outputs = ["n_words", "hit_words", "items", "contaminated", "clean_text"]
    docs = docs.drop(*outputs)
    may = window_candidates(docs, benchmark, window, text_col, bench_text_col, item_col)
    k0, k1, k2, salt, found, own, hit = fresh(docs, "k0", "k1", "k2", "salt", "found", "own", "hit")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    keys = dict(zip((k0, k1, k2), _digest(text)))
    left = docs.withColumns(keys | {salt: F.pmod(F.monotonically_increasing_id(), F.lit(SALT)).cast("int")})
    may = may.select(F.col("d0").alias(k0), F.col("d1").alias(k1), F.col("d2").alias(k2), F.col("may").alias(found), F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))).alias(salt))
    out = left.join(may, [k0, k1, k2, salt], "left")
    out = out.withColumn(own, F.when(F.col(found).isNotNull(), words_of(text)))
    out = out.withColumn(found, F.filter(found, lambda m: _gram(F.col(own), m["at"], m["len"]) == m["gram"]))
    spans = F.array_sort(F.array_distinct(F.flatten(F.transform(found, lambda m: F.sequence(m["at"], m["at"] + m["len"] - 1)))))
    out = out.withColumn(hit, F.when(F.size(found) > 0, spans))
    items = F.array_sort(F.array_distinct(F.flatten(F.transform(found, lambda m: m["items"]))))
    n = F.size(_words(text))
    n_hit = F.coalesce(F.size(hit), F.lit(0))
    separators, words = F.split(text, WORD_ANY_CASE, -1), F.regexp_extract_all(text, F.lit(WORD_ANY_CASE), F.lit(0))
    kept = F.transform(words, lambda w, i: F.when(F.array_contains(F.col(hit), i), F.lit("")).otherwise(F.concat(w, F.get(separators, i + 1))))
    clean = F.when(F.col(hit).isNull(), F.col(text_col)).otherwise(F.concat(F.get(separators, F.lit(0)), F.array_join(kept, "")))
    return out.select(
        *docs.columns, n.cast("long").alias("n_words"), F.coalesce(F.col(hit), F.array().cast("array<int>")).alias("hit_words"),
        F.coalesce(items, F.array().cast("array<string>")).alias("items"),
        (F.col(hit).isNotNull() & (n_hit * ONE_IN >= n)).alias("contaminated"), clean.alias("clean_text"),
    )


def without_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents that are not contaminated, with their own columns."""
    flag, = fresh(docs, "leaked")
    out = contamination(docs.withColumns({f"{flag}{i}": F.col(c) for i, c in enumerate(docs.columns)}), benchmark, **options)
    return out.where(~F.col("contaminated")).select(*[F.col(f"{flag}{i}").alias(c) for i, c in enumerate(docs.columns)])
