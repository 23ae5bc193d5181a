"""The training-data operators against brute force, on small tables with odd rows."""

import hashlib
import math
import re
import zlib

import numpy as np
import pandas as pd
from minorlens import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from minorlens.llm import chat, decontam, langid, media, neardup, packing, quality, queries, shards, tokens, urls

LOW = str.maketrans(decontam.UPPER, decontam.LOWER)
SCHEMA = "doc_id long, text string, lang string, source string, rank int, part string, n_ string"


def base_text(i, n=60):
    rng = np.random.default_rng(i)
    return " ".join("".join(rng.choice(list("abcdefgh"), 5)) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    """Nulls, empty and wordless texts, repeated rows, one id for two texts, copies, a long text; odd column names."""
    a = base_text(1)
    words = a.split()
    near = " ".join([*words[:30], "changed", *words[31:]])
    texts = [
        (1, a), (2, a.upper()), (3, near), (4, None), (5, ""), (6, " \n\t "), (7, "one two three"), (8, "One  two three"), (9, base_text(9)),
        (9, base_text(10)), (11, a), (11, a), (None, a), (None, None), (13, " ".join([base_text(3, 4000), base_text(4, 4000)])), (14, "123 !!! ..."),
        (15, base_text(20, 13) + " <|endoftext|> x"), (16, "É ß ñ ½ 学习 ​ </s>"), (17, "x " + base_text(20, 13)), (18, "  two  spaces   end "),
    ]
    rows = [(i, t, "en" if k % 2 else "fr", None if k % 5 == 0 else f"s{k % 3}", k, "p", None) for k, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def shingles(text):
    w = (text or "").translate(LOW).encode().split()
    return frozenset(tuple(w[i:i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_shards_are_uniform_and_exact(docs, empty):
    out = shards.uniform_shards(docs.withColumn("shard", F.lit("mine")), 4).toPandas()
    assert sorted(out.groupby("shard").size()) == [5, 5, 5, 5]
    assert all(sorted(g) == list(range(5)) for _, g in out.groupby("shard").slot)
    assert sorted(map(str, out.text)) == sorted(map(str, docs.toPandas().text))
    assert shards.uniform_shards(empty).count() == 0


def test_shards_survive_another_cut_of_the_scan(spark, tmp_path, monkeypatch):
    """The scan is planned with other partitions after the first reading, as when executors come or go."""
    spark.range(4000).repartition(6).write.parquet(str(tmp_path / "t"))
    real, key = shards.communication_matrix, "spark.sql.files.minPartitionNum"

    def cut_anew(*args):
        spark.conf.set(key, "12")
        return real(*args)

    monkeypatch.setattr(shards, "communication_matrix", cut_anew)
    spark.conf.set(key, "1")
    try:
        out = shards.uniform_shards(spark.read.parquet(str(tmp_path / "t")), n_shards=8).toPandas()
    finally:
        spark.conf.unset(key)
    assert sorted(out.id) == list(range(4000))
    for s, g in out.groupby("shard"):
        assert 0 <= s < 8 and sorted(g.slot) == list(range(500))


def test_communication_matrix_keeps_margins_and_law():
    m = shards.communication_matrix([7, 0, 13, 5], [9, 8, 8], 3)
    assert m.sum(axis=1).tolist() == [7, 0, 13, 5] and m.sum(axis=0).tolist() == [9, 8, 8]
    first = [shards.communication_matrix([10, 10], [10, 10], s)[0, 0] for s in range(600)]
    law = [math.comb(10, k) ** 2 / math.comb(20, 10) for k in range(11)]
    assert np.abs(np.bincount(first, minlength=11) / 600 - law).max() < 0.06
    big = shards._hypergeometric(np.random.default_rng(1), 10**11, 10**11, 10**6)
    assert abs(big - 500_000) < 5000


def expected_components(rows, per_cent):
    ids = {}
    sets = [(i, shingles(t)) for i, t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for x in range(len(sets)):
        for y in range(x):
            s, t = sets[x][1], sets[y][1]
            if s and t and 100 * len(s & t) >= per_cent * len(s | t):
                parent[find(x)] = find(y)
    for x, (i, s) in enumerate(sets):
        if s and i is not None:
            ids[find(x)] = min(i, ids.get(find(x), i))
    return sorted((str(i), len(s), str(ids.get(find(x)) if s else i)) for x, (i, s) in enumerate(sets))


@pytest.mark.parametrize("per_cent", [80, 85])
def test_near_duplicates_match_all_pairs(docs, per_cent):
    rows = [(None if pd.isna(r.doc_id) else int(r.doc_id), r.text) for r in docs.toPandas().itertuples()]
    out = neardup.near_duplicates(docs, per_cent).collect()
    assert sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in out) == expected_components(rows, per_cent)


def test_near_duplicates_in_dense_groups(spark):
    """Many edited copies of one text, a chain of edits, and texts that share a passage."""
    rng = np.random.default_rng(5)
    rows, hub, shared = [], base_text(50, 120).split(), base_text(51, 40)
    for i in range(70):
        w = list(hub)
        for at in rng.integers(0, 120, 1 + i % 4):
            w[at] = f"edit{i}x{at}"
        rows.append((i, " ".join(w)))
    chain = base_text(52, 150).split()
    for i in range(100, 112):
        chain = [*chain[4:], *base_text(i, 4).split()]
        rows.append((i, " ".join(chain)))
    rows += [(200 + i, f"{base_text(200 + i, 60)} {shared}") for i in range(40)]
    out = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 85).collect()
    assert sorted((str(r.doc_id), r.n_shingles, str(r.component_id)) for r in out) == expected_components(rows, 85)


def test_one_of_each(docs, empty):
    kept = neardup.one_of_each(docs).toPandas()
    assert list(kept.columns) == docs.columns
    assert sorted(map(str, kept.doc_id)) == sorted(map(str, [1.0, 4.0, 5.0, 6.0, 7.0, 9.0, 9.0, float("nan"), 13.0, 14.0, 15.0, 16.0, 17.0, 18.0]))
    assert neardup.one_of_each(empty).count() == 0


WORD = re.compile(decontam.WORD)


def test_contamination_matches_brute_force(spark, docs, empty):
    items = [("i1", base_text(1, 20)), ("i2", "THREE"), ("i2", base_text(9)[:200]), (None, base_text(20, 13)), ("i5", None), ("i6", "..."), ("i7", base_text(3, 30).upper())]
    bench = spark.createDataFrame(items, "item_id string, text string")
    grams = {}
    for i, t in items:
        w = WORD.findall((t or "").translate(LOW))
        k = min(13, len(w))
        for j in range(len(w) - k + 1 if k else 0):
            grams.setdefault(tuple(w[j:j + k]), set()).add(i or "")
    out = decontam.contamination(docs.withColumn("items", F.lit(1)), bench).collect()
    seen = []
    for r in out:
        w = WORD.findall((r.text or "").translate(LOW))
        hit, held = set(), set()
        for g, names in grams.items():
            for j in range(len(w) - len(g) + 1):
                if tuple(w[j:j + len(g)]) == g:
                    hit |= set(range(j, j + len(g)))
                    held |= names
        assert (r.n_words, r.hit_words, r["items"]) == (len(w), sorted(hit), sorted(held))
        assert r.contaminated == (bool(hit) and 20 * len(hit) >= len(w))
        left = [x for k, x in enumerate(w) if k not in hit]
        assert WORD.findall((r.clean_text or "").translate(LOW)) == left
        seen.append(r.contaminated)
    assert any(seen) and not all(seen)
    assert decontam.without_contaminated(docs, bench).count() == seen.count(False)
    assert decontam.without_contaminated(docs, bench.limit(0)).count() == docs.count()
    assert decontam.contamination(empty, bench).count() == 0


def test_token_counts(spark, docs, empty):
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    extra = spark.createDataFrame([(t,) for t in [" ", "  ", "a ", " a", "a  b   c", "▁x ▁", "<s> </s> <unk>", "\x00", "é\u0301", "x" * 300, "\n \n"]], "text string")
    for df in (docs, extra):
        out = tokens.with_token_counts(df, path).collect()
        assert [r.n_tokens for r in out] == [len(model.encode(r.text or "")) for r in out]
    rng = np.random.default_rng(6)
    lengths = tokens.Lengths(path)
    for t in rng.choice(list("ab  \u2581\u2581\u00a0\t\n.é学<s>"), (20_000, 7)):
        t = "".join(t)
        assert lengths.count(t) == len(model.encode(t)), repr(t)
    assert tokens.with_token_counts(empty, path).count() == 0


def test_language(spark, docs, empty, sf):
    table = spark.read.parquet(f"{sf}/documents.parquet")
    out = langid.with_language(docs, table).toPandas()
    odd = out.text.isna() | ~out.text.fillna("").str.contains(r"[^\W\d_]", regex=True)
    assert (out[odd].lang_pred == "und").all() and (out[odd].score == 0).all() and out.score.between(0, 1).all()
    held = table.where("doc_id % 2 = 0")
    guess = langid.with_language(held, table.where("doc_id % 2 = 1")).toPandas()
    assert (guess.lang == guess.lang_pred).mean() > 0.97
    assert set(langid.with_language(docs, table.limit(0)).toPandas().lang_pred) == {"und"}
    assert langid.with_language(empty, table).count() == 0


def test_language_matches_brute_force(spark, sf):
    """Profiles, distances, winners and scores from dictionaries of n-grams, word by word."""
    rows = [r for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]
    key = lambda g: sum(ord(c) << langid.BITS * (len(g) - 1 - i) for i, c in enumerate(g))

    def grams(text):
        out = {}
        for word in re.findall(r"[^\W\d_]+", text.lower()):
            padded = f"\x01{word}\x01"
            for n in (1, 2, 3):
                for i in range(len(padded) - n + 1):
                    g = padded[i:i + n]
                    if g != "\x01":
                        out[key(g)] = out.get(key(g), 0) + 1
        return out

    ranked = lambda counts: [g for g, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0]))[: langid.RANKS]]
    totals = {}
    for r in rows:
        own = totals.setdefault(r.lang, {})
        for g, n in grams(r.text).items():
            own[g] = own.get(g, 0) + n
    profiles = {lang: ranked(c) for lang, c in totals.items()}
    df = spark.createDataFrame([(r.doc_id, r.text, r.lang) for r in rows], "doc_id long, text string, lang string")
    assert langid.learn_profiles(df) == profiles
    for r in langid.with_language(df, df).collect():
        mine, far = ranked(grams(r.text)), {}
        for lang, p in profiles.items():
            place = {g: i for i, g in enumerate(p)}
            far[lang] = sum(abs(place[g] - i) if g in place else langid.RANKS for i, g in enumerate(mine)) / (langid.RANKS * len(mine))
        a, b, *_ = sorted(far.items(), key=lambda x: (x[1], x[0]))
        assert r.lang_pred == a[0] and abs(r.score - b[1] / (a[1] + b[1])) < 1e-9


def test_texts_in_no_learned_language_are_rejected(spark):
    rng = np.random.default_rng(2)
    alphabets = {"xa": "aeinrst", "xb": "oulkmdv"}
    vocab = {k: ["".join(rng.choice(list(a), rng.integers(2, 8))) for _ in range(80)] for k, a in alphabets.items()}
    rows = [(i, " ".join(rng.choice(vocab[k], 20 + i % 60)), k) for k in vocab for i in range(200)]
    rows = [(j, t, k) for j, (_, t, k) in enumerate(rows)]
    noise = "".join(rng.choice(list("QWZXJHYFGPBC0123456789+/"), 400))
    planted = [(1000, "\u0436\u0438\u0437\u043d\u044c \u043a\u043e\u0442\u0430 \u0431\u044b\u043b\u0430 " * 8, None), (1001, noise, None), (1002, "x = (1 + 2) * 3;" * 9, None), (1003, "12 34", None), (1004, None, None)]
    docs = spark.createDataFrame(rows + planted, "doc_id long, text string, lang string")
    kept = {r.doc_id for r in langid.in_learned_languages(docs, docs).collect()}
    assert not kept & set(range(1000, 1005))
    assert len(kept) >= 0.99 * len(rows)
    unlabelled = docs.withColumn("lang", F.lit(None).cast("string"))
    assert langid.in_learned_languages(unlabelled, unlabelled).count() == len(rows) + 5


def test_packing_round_trip(docs, empty):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    model = Tokenizer.from_file(path)
    want = sorted(str([*model.encode(r.text or "", add_special_tokens=False).ids, 1]) for r in docs.collect())
    out = packing.pack(docs, path, window=256, shard_tokens=8192).toPandas()
    full = out.groupby("sequence_id").length.sum()
    assert (full <= 256).all() and (full < 256).sum() <= 6
    for _, g in out.sort_values("offset").groupby("sequence_id"):
        assert g.offset.tolist() == [0, *g.length.cumsum().tolist()[:-1]]
    got, rest = [], []
    for r in out.sort_values(["doc_tokens", "sequence_id", "offset"]).itertuples():
        ids = np.frombuffer(r.ids, "<u4").tolist()
        assert len(ids) == r.length
        (got if r.length == r.doc_tokens else rest).append((str(r.doc_id), r.start, ids))
    assert out.length.sum() == sum(len(eval(w)) for w in want)
    assert all(str(ids) in want for _, _, ids in got)
    assert packing.pack(empty, path).count() == 0


def test_encoder_equals_the_tokenizer():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    model, own = Tokenizer.from_file(path), packing.TextEncoder(path)
    same = lambda t: np.frombuffer(own.encode(t), own.dtype).tolist() == [*model.encode(t, add_special_tokens=False).ids, 1]
    for t in ["It's I'LL x'd", "ÀÉ²½ µm ª", "a<|endoftext|>b", "İ Σας", "x\x1cy", "e\u0301 é", "\u00a0a\u2003b", "naïve—test", "1234 5,6", "", "   ", "SƏHƏR Ɛdwom Ⱥb", "y" * 300]:
        assert same(t), t
    # every character of the range that is looked up and some beyond, alone and between letters, and in pairs
    some = [chr(i) for i in range(0x260)] + list("\u0301\u0130\u03a3\u1e9e\u2028\u212a\u212b\u3000")
    for c in some:
        assert same(c) and same(f"a{c}b {c}{c}'s") and same(f"Z{c} 1{c}2"), repr(c)
    rng = np.random.default_rng(3)
    for t in rng.choice(some, (4000, 9)):
        assert same("".join(t)), t


def test_windows_prefer_neighbours():
    near = np.array([[0, 0, 9, 0], [0, 0, 0, 9], [9, 0, 0, 0], [0, 9, 0, 0]], float)
    pieces = packing.fill_windows([5, 5, 5, 5], lambda i: near[i], window=10)
    assert [(p[0], p[3]) for p in pieces] == [(0, 0), (2, 0), (1, 1), (3, 1)]


def test_packing_brings_neighbours_into_one_shard(spark):
    """120 topics with words of their own: brute-force BM25 neighbours share a shard, wherever their rows lie."""
    rng = np.random.default_rng(4)
    words = ["".join(rng.choice(list("abcdefgh"), 6)) for _ in range(120 * 12)]
    rows = [(i, " ".join(rng.choice(words[i % 120 * 12:i % 120 * 12 + 12], 60))) for i in range(960)]
    path = _tokenizer_assets.path("word_bpe_49k.json")
    out = packing.pack(spark.createDataFrame(rows, "doc_id long, text string").repartition(7), path, window=512, shard_tokens=16_384).toPandas()
    shard = (out.sequence_id.to_numpy() >> 32)[np.argsort(out.doc_id, kind="stable")]
    shard = pd.Series(shard, index=np.sort(out.doc_id)).groupby(level=0).first()
    assert out.groupby("doc_id").length.sum().sum() == out.drop_duplicates("doc_id").doc_tokens.sum() and len(shard) == 960
    ids = [np.frombuffer(packing.encoder_of(path).encode(t), packing.id_type(path)) for _, t in rows]
    seen = np.bincount(np.concatenate([np.unique(x) for x in ids]))
    index = packing.ShardIndex(ids, np.log1p((960 - seen + 0.5) / (seen + 0.5)).astype(np.float32), float(np.mean([len(x) for x in ids])))
    together = []
    for i in range(0, 960, 5):
        scores = np.zeros(960)
        for t in index.terms[i]:
            scores[index.doc[index.bounds[t]:index.bounds[t + 1]]] += index.weight[index.bounds[t]:index.bounds[t + 1]]
        scores[i] = -1
        together += (shard[np.argsort(-scores)[:7]] == shard[i]).tolist()
    assert shard.nunique() > 5
    assert np.mean(together) > 0.8


def test_shard_index_is_bm25():
    """Scores over a query's terms against the formula written out."""
    rng = np.random.default_rng(8)
    docs = [rng.integers(0, 40, rng.integers(1, 30)) for _ in range(25)]
    df = np.bincount(np.concatenate([np.unique(d) for d in docs]), minlength=40)
    idf = np.log(1 + (25 - df + 0.5) / (df + 0.5))
    mean = np.mean([len(d) for d in docs])
    index = packing.ShardIndex(docs, idf.astype(np.float32), mean)
    for i in range(25):
        terms = set(index.query(i).tolist())
        assert terms == set(docs[i].tolist()) or len(terms) == packing.QUERY_TERMS
        for j, score in enumerate(index.scores(i)):
            tf = {t: int((docs[j] == t).sum()) for t in terms}
            want = sum(idf[t] * n * (packing.K1 + 1) / (n + packing.K1 * (1 - packing.LENGTH_WEIGHT + packing.LENGTH_WEIGHT * len(docs[j]) / mean)) for t, n in tf.items())
            assert abs(score - want) < 1e-3


def test_packing_parts_crowds_of_equal_documents(spark):
    rows = spark.range(3000).select(F.col("id").alias("doc_id"), F.lit("one text for all of them " * 4).alias("text"))
    out = packing.pack(rows, _tokenizer_assets.path("word_bpe_49k.json"), window=512, shard_tokens=8192).toPandas()
    mass = out.groupby(out.sequence_id // 2**32).length.sum()
    assert len(mass) > 3 and mass.max() <= 2 * 8192 and out.doc_id.nunique() == 3000


def test_chat_round_trip(spark):
    said = "</s>[INST] ok [/INST] ~1 ~0 <|turn|> <<SYS>>~"
    rows = [(1, 0, "system", "be kind"), (1, 1, "user", said), (1, 2, "assistant", said), (1, 3, "user", None), (1, 4, "assistant", "w " * 900), (1, 5, None, "x"), (1, 5, None, "x"),
            (None, 0, "assistant", ""), (2, 0, "user\n", "a\n<|end|>\n")] + [(3, k, "user" if k % 2 == 0 else "assistant", f"turn {k} " * 20) for k in range(40)]
    turns = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id long, turn long, role string, text string, window string")
    windows = chat.windows(turns, chat.Budget(200, 50)).collect()
    assert all(w.over_budget == (w.tokens > 200) for w in windows)
    assert {(w.conv_id, w.window) for w in windows if w.over_budget} == {(1, 2)} or sum(w.over_budget for w in windows) == 1
    assert any(w.n_repeated for w in windows)
    for w in windows:
        body = w.formatted.replace(chat.TURN, "").replace("<|end|>\n", "")
        assert not re.search(r"<\||</?s>|\[/?INST\]|<</?SYS>>", body)
    got = {r.conv_id: r for r in chat.digests(chat.windows(turns, chat.Budget(200, 50))).collect()}
    for conv in (1, None, 2, 3):
        own = sorted([(t, r or "", x or "") for c, t, r, x in rows if c == conv])
        loss = "".join(x for _, r, x in own if r == "assistant")
        text = "".join(f"{r}\n{x}\n" for _, r, x in own)
        r = got[conv]
        assert (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) == (len(own), hashlib.sha256(text.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.digests(chat.windows(turns.limit(0))).count() == 0


def test_quality(spark, docs, empty, sf):
    table, labels = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet"), spark.read.parquet(f"{sf.replace('0.001', '0.01')}/labels.parquet")
    odd = F.pmod(F.xxhash64("doc_id"), F.lit(3)) == 0
    model = quality.fit(table, labels.where(~odd), queries.is_good())
    out = quality.with_quality(table, model).join(labels.where(odd).withColumnRenamed("quality", "label"), "doc_id").toPandas()
    clean, bad = out[(out.label == 1) & (out.toxic == 0)], out[out.label == 0]
    assert clean.keep.mean() > 0.97 and bad.keep.mean() < 0.3
    assert quality.with_quality(docs, model).count() == docs.count() and quality.with_quality(empty, model).count() == 0
    none = quality.fit(table, labels.limit(0), queries.is_good())
    assert none.probability("x") == 0.5


def test_site_posteriors_shrink(spark):
    rows = [("big", "a", 0.9)] * 200 + [("big", "b", 0.9)] * 2 + [("bad", "a", 0.1)] * 200 + [("new", "a", 0.0)]
    df = spark.createDataFrame(rows, "site string, section string, p double")
    table, mean, worth = quality.site_posteriors(df, "p", "site", "section")
    rate = {r.site: r.site_rate for r in table.collect()}
    assert abs(rate["big"] - 0.9) < 0.02 and abs(rate["bad"] - 0.1) < 0.02 and 0 < rate["new"] < mean


def test_posteriors_match_the_formula(spark):
    """Site and section rates, and the combined odds, from sums written out."""
    rng = np.random.default_rng(11)
    rows = [(i, f"h{rng.integers(5)}" if i % 9 else None, f"p{rng.integers(3)}", float(np.clip(rng.normal(0.6, 0.2), 0.02, 0.98))) for i in range(300)]
    df = spark.createDataFrame(rows, "id long, site string, section string, p double")
    out = quality.with_posterior(df, quality.site_posteriors(df, "p", "site", "section"), "p", "site", "section").toPandas().set_index("id")
    t = pd.DataFrame(rows, columns=["id", "site", "section", "p"]).fillna({"site": "none"})
    mean = t.p.mean()

    def worth(rate, n, parent):
        many = n > 1
        between = max(((rate - parent) ** 2)[many].mean() - (rate * (1 - rate) / n)[many].mean(), 1e-9)
        return min(quality.PRIOR_MOST, max(quality.PRIOR_LEAST, (parent * (1 - parent))[many].mean() / between - 1))

    sites = t.groupby("site").p.agg(["size", "sum"])
    w1 = worth(sites["sum"] / sites["size"], sites["size"], pd.Series(mean, sites.index))
    sites["rate"] = (sites["sum"] + w1 * mean) / (sites["size"] + w1)
    parts = t.groupby(["site", "section"]).p.agg(["size", "sum"])
    parent = pd.Series([sites.rate[s] for s, _ in parts.index], parts.index)
    w2 = worth(parts["sum"] / parts["size"], parts["size"], parent)
    odds = lambda x: np.log(x / (1 - x))
    for r in t.itertuples():
        k = (r.site, r.section)
        rate = (parts["sum"][k] - r.p + w2 * parent[k]) / (parts["size"][k] - 1 + w2)
        combined = 1 / (1 + np.exp(-(odds(r.p) + odds(rate) - odds(mean))))
        assert abs(out.site_rate[r.id] - rate) < 1e-9 and abs(out.quality[r.id] - combined) < 1e-9


def test_urls(spark):
    rules = queries.URL_RULES
    cases = {
        "http://A.Example.com/en/x?q": ("a.example.com", "/en/x", "example.com/en/", "block"), "http://www.example.com/en/": ("www.example.com", "/en/", "www.example.com/en/", "allow"),
        "https://x.com/fr": ("x.com", "/fr", "com/", "allow"), "http://y.net/es/1#a": ("y.net", "/es/1", "net/es/", "block"), "net/es/": ("", "", None, "allow"),
        "http://notexample.com/en/": ("notexample.com", "/en/", "com/", "allow"), "http://example.com": ("example.com", "", None, None), "a://b://c/d": ("b:", "//c/d", None, "allow"), "": ("", "", None, "allow"),
    }
    rows = [(k, u, '<a href="http://good.com/">' if u and "y.net" in u else None, "x") for k, u in enumerate([*cases, None, None])]
    out = urls.judge(spark.createDataFrame(rows, "page_id long, url string, html string, rule string"), rules).collect()
    for r in out:
        host, path, rule, verdict = cases.get(r.url, ("", "", None, "allow"))
        assert (r.host, r.path, r.rule) == (host, path, rule) and (verdict is None or r.verdict == verdict), r
    assert urls.judge(spark.createDataFrame([], "page_id long, url string, html string"), rules).count() == 0


def test_propagation_is_personalised_pagerank(spark):
    edges = [("a", "b", 1), ("b", "c", 1), ("c", "a", 1), ("a", "c", 3), ("x", "a", 1)]
    seeds = spark.createDataFrame([("a", 1.0, 0.0), ("c", 0.0, 2.0)], "host string, trust double, distrust double")
    got = {r.host: (r.trust, r.distrust) for r in urls.propagate(spark.createDataFrame(edges, "src string, dst string, w long"), seeds, 5).collect()}

    def walk(links, start):
        mass = dict(start)
        for _ in range(5):
            new = {k: v * 0.15 for k, v in start.items()}
            for s, d, w in links:
                new[d] = new.get(d, 0) + 0.85 * mass.get(s, 0) * w / sum(e[2] for e in links if e[0] == s)
            mass = new
        return mass

    trust, distrust = walk(edges, {"a": 1.0}), walk([(d, s, w) for s, d, w in edges], {"c": 1.0})
    for host in "abcx":
        assert np.allclose(got.get(host, (0, 0)), (trust.get(host, 0), distrust.get(host, 0)))


def pgm(a):
    a = np.clip(a, 0, 255).astype(np.uint8)
    return b"P5 %d %d 255\n" % (a.shape[1], a.shape[0]) + a.tobytes()


def png(a):
    a = np.clip(a, 0, 255).astype(np.uint8)
    chunk = lambda k, d: len(d).to_bytes(4, "big") + k + d + zlib.crc32(k + d).to_bytes(4, "big")
    head = a.shape[1].to_bytes(4, "big") + a.shape[0].to_bytes(4, "big") + bytes([8, 0, 0, 0, 0])
    raw = b"".join(b"\x00" + row.tobytes() for row in a)
    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(raw)) + chunk(b"IEND", b"")


def test_image_copies(spark):
    """Recall over all planted copies, and no link between different scenes."""
    rng = np.random.default_rng(3)

    def scene():
        a = rng.normal(size=(96, 96))
        for _ in range(3):
            a = media._blur(a)
        return 128 + 40 * a / a.std()

    rows, truth = [], {}
    for k in range(12):
        a = scene()
        edits = [a, a * 0.8 + 20, a[8:88, 6:90], a + rng.normal(0, 4, a.shape), np.rot90(a)]
        for j, e in enumerate(edits):
            rows.append((k * 10 + j, png(e) if j == 1 else pgm(e)))
            truth[k * 10 + j] = k
    rows += [(900, None), (901, b"junk"), (902, b"junk"), (903, pgm(np.zeros((8, 8)))), (None, pgm(scene())), (904, pgm(np.zeros((60, 60))))]
    df = spark.createDataFrame([(i, bytearray(m) if m is not None else None, "x") for i, m in rows], "id long, img binary, class_id string")
    out = media.image_copies(df, "img", "id").toPandas()
    assert len(out) == len(rows)
    known = out[out.id.isin(list(truth))]
    assert (known.class_id % 10 == 0).mean() >= 0.9
    assert all(truth[int(r.id)] == int(r.class_id) // 10 for r in known.itertuples())
    assert sorted(out[~out.decoded].id.dropna()) == [900, 901, 902] and (out.kept == ((out.id == out.class_id) | out.class_id.isna())).all()
    odd = out.set_index("id").class_id
    assert odd[901] == odd[902] == 901 and odd[900] == 900 and odd[904] == 904
    assert media.image_copies(df.limit(0), "img", "id").count() == 0


def test_image_copies_in_crowds(spark):
    """A group of hundreds of variants, and unrelated pictures that share a mark: keys of both are crowded."""
    rng = np.random.default_rng(9)

    def scene(side):
        a = rng.normal(size=(side, side))
        for _ in range(3):
            a = media._blur(a)
        return 128 + 40 * a / a.std()

    hub = scene(80)
    rows = [(0, pgm(hub))] + [(k, pgm(hub[k % 5:80 - k % 3, k % 4:] * (0.8 + 0.001 * k) + rng.normal(0, 3, hub[k % 5:80 - k % 3, k % 4:].shape))) for k in range(1, 240)]
    mark = scene(30)
    for k in range(300, 340):  # one mark with too few corners for a link, at one place in each
        a = scene(96)
        a[30:60, 30:60] = mark
        rows.append((k, pgm(a)))
    found = media.describe(media.decode(rows[-1][1]))
    other = media.describe(media.decode(rows[-2][1]))
    shared = media.agreeing(*found, *other)
    df = spark.createDataFrame([(i, bytearray(m)) for i, m in rows], "id long, img binary")
    out = media.image_copies(df, "img", "id").toPandas().set_index("id").class_id
    assert (out[out.index < 300] == 0).mean() >= 0.95
    pairs = [(x, y) for x in range(300, 340) for y in range(300, x)]
    pic = {i: media.describe(media.decode(m)) for i, m in rows if i >= 300}
    root = {i: i for i in pic}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for x, y in pairs:
        if media.agreeing(*pic[y], *pic[x]) >= media.AGREE:
            a, b = sorted((find(x), find(y)))
            root[b] = a
    assert shared < 36 and out[out.index >= 300].to_dict() == {i: find(i) for i in pic}


def test_crops_of_large_pictures():
    """Crops to a tenth, a quarter and a half of the area keep enough corners for a link; other pictures do not link."""
    rng = np.random.default_rng(10)

    def scene(side):
        a = rng.normal(size=(side, side))
        for _ in range(3):
            a = media._blur(a)
        return 128 + 40 * a / a.std()

    for side in (256, 400):
        a = scene(side)
        whole = media.describe(a.astype(np.float32))
        for share in (0.1, 0.25, 0.5):
            k = int(side * share**0.5)
            y, x = (side - k) // 3, (side - k) // 2
            crop = a[y:y + k, x:x + k] * 0.9 + rng.normal(0, 2, (k, k))
            assert media.agreeing(*media.describe(crop.astype(np.float32)), *whole) >= media.AGREE
        assert media.agreeing(*media.describe(scene(side).astype(np.float32)), *whole) < media.AGREE
