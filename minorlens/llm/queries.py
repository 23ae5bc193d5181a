"""The registered queries of the training-data operators, and their DuckDB SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from minorlens import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from minorlens.llm import chat, decontam, langid, media, neardup, packing, quality, shards, tokens, urls
from minorlens.llm.common import stage, table, utf8_size


def op1_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    extra = spark.sql(f"SELECT -1L conv_id, explode(array(named_struct('turn', 0L, 'role', 'user', 'text', '{said}'), named_struct('turn', 1L, 'role', 'assistant', 'text', '{said}'))) t").select("conv_id", "t.*")
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    return chat.digests(chat.windows(turns))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shards.uniform_shards(table(spark, sf_dir, "documents"), n_shards=8)
    return out.select(
        "doc_id", (utf8_size(F.col("text")) + 1).alias("size"), F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"),
        F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"),
    )


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = neardup.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"), per_cent=85)
    return out.select("doc_id", "n_shingles", "component_id", "kept")


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontam.contamination(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return out.select(
        "doc_id", "n_words", F.size("hit_words").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated",
    )


#: Side of the images that stand for the vectors.
SIDE = 64


def rendered(vectors: DataFrame) -> DataFrame:
    """embeddings with a column media: each vector as a grey picture, a sum of 64 fixed textures.

    The given tables have no pictures. Near vectors make near pictures, so copies
    among vectors are edited copies among pictures.
    """

    def local(batches):
        noise = np.random.Generator(np.random.Philox(5)).normal(size=(64, SIDE, SIDE))
        base = np.stack([media._blur(media._blur(n)) for n in noise]).reshape(64, -1)
        for t in batches:
            out = []
            for v in t["embedding"]:
                if v is None or len(v) != 64:
                    out.append(None)
                    continue
                grey = np.nan_to_num(np.asarray(v, np.float64)) @ base
                grey = np.clip(128 + 40 * grey / (grey.std() + 1e-9), 0, 255).astype(np.uint8)
                out.append(b"P5 %d %d 255\n" % (SIDE, SIDE) + grey.tobytes())
            yield pd.DataFrame({"vec_id": t["vec_id"], "media": out})

    return vectors.select("vec_id", "embedding").mapInPandas(local, "vec_id long, media binary")


def op5_media_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.image_copies(rendered(table(spark, sf_dir, "embeddings")), "media", "vec_id")


def is_good() -> Column:
    return (F.col("quality") == 1) & (F.col("toxic") == 0)


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    model = quality.fit(docs, table(spark, sf_dir, "labels"), is_good())
    scored = stage(docs.select("doc_id", "source", "lang", quality.text_probability(spark, model, F.col("text")).alias("p_text")), "scores")
    out = quality.with_posterior(scored, quality.site_posteriors(scored, "p_text", "source", "lang"), "p_text", "source", "lang")
    return out.select("doc_id", "p_text", "site_rate", "quality", (F.col("quality") >= quality.KEEP_FROM).alias("keep"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = tokens.with_token_counts(docs, _tokenizer_assets.path("piece_bpe_32k.model"))
    return out.select("doc_id", utf8_size(F.col("text")).alias("n_bytes"), "n_tokens", (F.col("n_tokens") > 4096).alias("over_limit"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", held_out.alias("held_out"))
    out = langid.with_language(docs, docs.where(~F.col("held_out")))
    return out.select("doc_id", "held_out", "lang_pred", "score")


URL_RULES = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = urls.judge(table(spark, sf_dir, "pages").select("page_id", "url", "html"), URL_RULES)
    return out.select("page_id", "host", "path", "rule", "verdict")


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = packing.pack(table(spark, sf_dir, "documents").select("doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"))
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


QUERIES = {f.__name__: f for f in (op1_chat_formatting, op2_sharding, op3_minhash_near_dedup, op4_decontamination, op5_media_copies, op6_quality_classifier, op7_token_counts, op8_language_id, op9_url_filter, op10_packing)}

_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

#: All pairs that share a shingle, then everything reachable over links.
NEAR_DEDUP_SQL = rf"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
 ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM w),
n AS (SELECT doc_id, CAST(len(s) AS BIGINT) AS n FROM s), u AS (SELECT doc_id, len(s) AS n, unnest(s) AS h FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS x, b.n AS y, count(*) AS k FROM u a JOIN u b ON a.h = b.h AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n) GROUP BY ALL),
m AS (SELECT a, b FROM p WHERE 100 * k >= 85 * (x + y - k)), l AS (SELECT a, b FROM m UNION ALL SELECT b, a FROM m),
r(a, b) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT n.doc_id, n.n AS n_shingles, min(r.b) AS component_id, n.doc_id = min(r.b) AS kept FROM n JOIN r ON r.a = n.doc_id GROUP BY n.doc_id, n.n"""

_WORDS = rf"regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

DECONTAMINATION_SQL = f"""WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents), b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
g AS (SELECT DISTINCT item, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT *, least(13, len(w)) AS k, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)),
x AS (SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS g FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM g) WHERE len(w) >= k)),
h AS (SELECT doc_id, item, i, k FROM x JOIN g USING (g, k)),
c AS (SELECT doc_id, count(DISTINCT place) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS place FROM h) GROUP BY doc_id),
t AS (SELECT doc_id, count(DISTINCT item) AS n_items, array_to_string(list_sort(list(DISTINCT item)), ',') AS items FROM h GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
 coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated FROM d LEFT JOIN c USING (doc_id) LEFT JOIN t USING (doc_id)"""

ORACLES: dict[str, str] = {"op3_minhash_near_dedup": NEAR_DEDUP_SQL, "op4_decontamination": DECONTAMINATION_SQL}
