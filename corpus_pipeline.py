"""The corpus pipeline: quality, language, near copies, benchmark leaks, packing.

Every stage works on all that its predecessor kept; each but the last returns the
columns of documents, written to shared storage and read again.
"""

from __future__ import annotations

from minorlens import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minorlens.llm import decontam, langid, neardup, packing, quality
from minorlens.llm.common import stage, table
from minorlens.llm.queries import is_good


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without documents that the quality classifier rejects.

    Null and empty texts are judged as texts without words, null sources and languages as
    one each; long texts are judged whole; repeated rows and ties at the bar go the same
    way (at the bar they stay); an empty table stays empty; own columns keep their
    values whatever they are called.
    """
    model = quality.fit(docs, table(spark, sf_dir, "labels"), is_good())
    return quality.without_rejected(docs, model)


def keep_identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without documents in none of the languages that the corpus teaches.

    Null, empty and letterless texts go, unless no row has a language to teach, when all
    stay; long texts are judged whole; repeated rows and ties go the same way (at the bar
    they stay); an empty table stays empty; own columns keep their values.
    """
    return langid.in_learned_languages(docs, docs)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component: that of the least id.

    Null, empty and wordless texts are copies of nothing and stay, unless the whole id and
    text repeat; of repeated rows one stays; long texts are compared whole; a component
    without any id stays; an empty table stays empty; own columns keep their values.
    """
    return neardup.one_of_each(docs)


def keep_clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without documents that leak benchmark items.

    Null, empty and wordless texts leak nothing and stay; long texts are read whole;
    repeated rows go the same way, and a twentieth of the words, exactly, is too much; an empty
    table, of documents or of items, takes nothing away; own columns keep their values.
    """
    return decontam.without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the training sequences.

    Null and empty texts are their closing id alone; long texts fill several sequences;
    repeated rows are packed each for itself; an empty table packs to nothing; columns but
    doc_id and text are not read.
    """
    out = packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return out.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES = [
    ("quality", keep_good),
    ("language", keep_identified),
    ("near_copies", keep_one_of_near_copies),
    ("decontamination", keep_clean),
    ("packing", packed),
]

#: Fitted models and greedy packing have no SQL; tests/llm/test_pipeline.py holds the stages that have one right answer against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table."""
    docs = table(spark, sf_dir, "documents")
    for k, (name, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stage(docs, name)
    return docs
