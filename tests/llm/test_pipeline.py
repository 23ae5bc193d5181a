"""The pipeline: each stage's decisions take effect, and what is left is packed whole."""

import zlib

import corpus_pipeline
import numpy as np
from pyspark.sql import functions as F

from minorlens.llm import quality, queries
from minorlens.llm.common import table
from minorlens.llm.packing import TextEncoder
from test_operators import LOW, WORD, expected_components


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    columns, sizes, seen = docs.columns, [docs.count()], {}
    for name, step in corpus_pipeline.STAGES[:-1]:
        before = {r.doc_id: r.text for r in docs.collect()}
        docs = corpus_pipeline.stage(step(spark, docs, sf), name)
        assert docs.columns == columns
        seen[name] = before, {r.doc_id: r.text for r in docs.collect()}
        assert seen[name][1].items() <= before.items()
        sizes.append(docs.count())
    assert all(a >= b for a, b in zip(sizes, sizes[1:])) and sizes[-1] > 0.5 * sizes[0]

    # near copies: one of each component of all pairs
    before, after = seen["near_copies"]
    want = {int(c) for _, _, c in expected_components(list(before.items()), 80)}
    assert set(after) == want

    # benchmark leaks: the contract's rule over all windows of all items
    before, after = seen["decontamination"]
    grams = set()
    for r in table(spark, sf, "benchmark").collect():
        w = WORD.findall((r.text or "").translate(LOW))
        k = min(13, len(w))
        grams |= {tuple(w[i:i + k]) for i in range(len(w) - k + 1)} if k else set()
    leaks = set()
    for i, t in before.items():
        w = WORD.findall((t or "").translate(LOW))
        hit = {p for k in {len(g) for g in grams} for a in range(len(w) - k + 1) if tuple(w[a:a + k]) in grams for p in range(a, a + k)}
        if hit and 20 * len(hit) >= len(w):
            leaks.add(i)
    assert set(after) == set(before) - leaks and leaks

    # quality: the documents whose combined probability reaches the bar
    before, after = seen["quality"]
    first = table(spark, sf, "documents")
    model = quality.fit(first, table(spark, sf, "labels"), queries.is_good())
    scores = {r.doc_id: r.quality for r in quality.with_quality(first, model).collect()}
    assert set(after) == {i for i, q in scores.items() if q >= quality.KEEP_FROM}

    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf).toPandas()
    encoder = TextEncoder(corpus_pipeline._tokenizer_assets.path("word_bpe_49k.json"))
    assert pieces.groupby("doc_id").length.sum().to_dict() == {r.doc_id: len(encoder.encode(r.text)) // len(encoder.closing) for r in docs.collect()}


def test_stages_keep_odd_rows_and_columns(spark, sf):
    """Own columns that clash with working ones keep their values; nulls, empty texts, repeated rows and empty tables pass."""
    clash = ["quality", "score", "lang_pred", "p_text", "site_rate", "keep", "items", "n_words", "rk", "shard", "evidence"]
    docs = table(spark, sf, "documents").withColumns({c: F.concat(F.lit(c), F.col("doc_id")) for c in clash})
    odd = docs.limit(1).select(*[F.lit(None).cast(docs.schema[c].dataType).alias(c) if c != "doc_id" else F.lit(-5).cast("long").alias(c) for c in docs.columns])
    blank = docs.limit(1).withColumns({"text": F.lit(""), "doc_id": F.lit(-6).cast("long")})
    docs = docs.union(odd).union(blank).union(docs.limit(3)).cache()
    for name, step in corpus_pipeline.STAGES[:-1]:
        out = step(spark, docs, sf)
        assert out.columns == docs.columns
        rows = out.where("doc_id >= 0").collect()
        assert rows and all(r[c] == f"{c}{r.doc_id}" for r in rows for c in clash), name
        assert step(spark, docs.limit(0), sf).count() == 0, name
    assert corpus_pipeline.STAGES[-1][1](spark, docs.limit(0), sf).count() == 0


def test_sharding_query(spark, sf):
    """Every row once, with its size and checksum; counts one apart at most; gapless slots."""
    docs = {r.doc_id: (r.text or "").encode() for r in table(spark, sf, "documents").collect()}
    out = queries.op2_sharding(spark, sf).toPandas()
    assert sorted(out.doc_id) == sorted(docs) and (out.law == "rows").all()
    assert all(s == len(docs[d]) + 1 and c == zlib.crc32(docs[d]) for d, s, c in zip(out.doc_id, out["size"], out.text_crc32))
    counts = out.groupby("shard").size()
    assert list(counts.index) == list(range(8)) and counts.max() - counts.min() <= 1
    assert all(sorted(g) == list(range(len(g))) for _, g in out.groupby("shard").slot)
    order = np.argsort(out.shard * 10**6 + out.slot)
    assert abs(np.corrcoef(np.arange(len(out)), out.doc_id.to_numpy()[order])[0, 1]) < 0.3
