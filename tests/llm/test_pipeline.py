"""The corpus pipeline against a brute-force version over the smallest tables."""

import hashlib
import re
from collections import Counter

from narrowjoin import _tokenizer_assets
from tokenizers import Tokenizer

import corpus_pipeline
from narrowjoin.llm import mixing
from tests.llm.test_operators import brute_near, brute_quality


def test_run(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    good = {}
    for i, t in rows.items():
        n, chars, symbols, lines, dup, rep = brute_quality(t)
        if not (n < 50 or 100 * rep > 50 * n or 10 * symbols > n or 2 * dup > lines or chars < 2 * n or chars > 15 * n):
            good[i] = t
    best = {}
    for i, t in good.items():
        k = re.sub(r"[\x20\x09-\x0D]", "", t)
        best[k] = min(best.get(k, (1, 0)), (-len(t), i))
    left = sorted(i for _, i in best.values())
    near = [i for i, _, _, kept in brute_near([good[i] for i in left], left, percent=80) if kept]
    mixed = mixing.replicate(docs.where(docs.doc_id.isin(near)))
    copies = Counter(r[0] for r in mixed.select("doc_id").collect())
    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = Counter()
    for i, k in copies.items():
        ids = lib.encode(good[i], add_special_tokens=False).ids
        want[i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()] += k
    got = corpus_pipeline.run(spark, sf_dir)
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_sha256"]) for r in got.collect()) == want
    assert len(good) > 0.5 * len(rows) and len(near) <= len(left) < len(good)


def test_stages_keep_columns(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, step in corpus_pipeline.STAGES[:-1]:
        assert step(spark, docs, sf_dir).columns == docs.columns
        assert step(spark, docs.limit(0), sf_dir).count() == 0


def test_near_copies_from_similarity_80(spark):
    words = [f"w{k}" for k in range(120)]
    edited = lambda *at: " ".join("x" + w if k in at else w for k, w in enumerate(words))
    # 116 shingles, five changed by each edit: similarities to the first are 106 / 126 = 0.84 and 101 / 131 = 0.77
    texts = [edited(), edited(30, 70), edited(20, 50, 90)]
    assert [kept for _, _, _, kept in brute_near(texts, range(3), percent=80)] == [True, False, True]
    assert all(kept for _, _, _, kept in brute_near(texts, range(3), percent=85))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in corpus_pipeline.near_copies(spark, docs, "").collect()) == [0, 2]
