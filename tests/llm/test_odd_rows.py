"""Nulls, empty and very long texts, repeated rows and clashing columns through whole queries and the whole pipeline."""

import hashlib
import math
import re
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from narrowjoin.llm import mixing, quality_rules, secrets_scan, tokens, toxicity, warc
from narrowjoin.llm.queries import QUERIES
from tests.llm.test_operators import BYTE, WORDS, brute_near, brute_quality, collect, distance, docs_of, odd_texts, toxic_corpus

LONG = "word " * 100_000


def plain_pipeline(spark, docs):
    """What the stages keep of ``docs``, row by row and pair by pair; then the mix's own copies, and the library's ids."""
    rows = docs.collect()
    kept = []
    for r in rows:
        n, chars, symbols, lines, dup, rep = brute_quality(r["text"])
        if not (n < 50 or 100 * rep > 50 * n or 10 * symbols > n or 2 * dup > lines or chars < 2 * n or chars > 15 * n):
            kept.append(r)
    bare = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t)
    stays = {}
    for r in kept:
        rank = (r["doc_id"] is None, -len(r["text"]), r["doc_id"] or 0, r["doc_id"])
        stays[bare(r["text"])] = min(stays.get(bare(r["text"]), rank), rank)
    kept = [r for r in kept if stays[bare(r["text"])][-1] == r["doc_id"]]
    named = [r for r in kept if r["doc_id"] is not None]
    near = brute_near([r["text"] for r in named], [r["doc_id"] for r in named], percent=80)
    gone = {i for i, _, _, stay in near if not stay}
    kept = [r for r in kept if r["doc_id"] not in gone]
    lib, want = Tokenizer.from_file(WORDS), Counter()
    for r in mixing.replicate(spark.createDataFrame(kept, docs.schema)).select("doc_id", "text").collect():
        ids = lib.encode(r["text"], add_special_tokens=False).ids
        want[r["doc_id"], len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()] += 1
    return want, len(rows), len(kept)


def test_pipeline_of_odd_documents(spark, tmp_path):
    texts = odd_texts(3)
    alone = " ".join(f"alone{k}" for k in range(70))
    texts += [texts[5], texts[5], alone, texts[12], texts[12], None, LONG + alone]
    ids = [*range(len(texts) - 7), None, 5, None, 900, 900, 901, 902]
    docs = docs_of(spark, texts, ids)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    want, n, left = plain_pipeline(spark, docs)
    got = corpus_pipeline.run(spark, str(tmp_path))
    assert Counter((r["doc_id"], r["n_tokens"], r["ids_sha256"]) for r in got.collect()) == want
    assert 5 < left < n and want
    for name, step in corpus_pipeline.STAGES[:-1]:
        assert step(spark, docs, str(tmp_path)).columns == docs.columns, name


def test_pipeline_of_an_empty_table(spark, tmp_path):
    docs_of(spark, ["x"]).limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_toxicity_of_odd_rows(spark):
    docs, labels = toxic_corpus(spark)
    odd = spark.createDataFrame([(6000, "you are a wretch"), (6000, "you are a wretch"), (6001, LONG + "wretch"), (6002, " \n "), (None, None)], "doc_id long, text string")
    wide = docs.union(odd).withColumns({c: F.lit(None).cast("string") for c in ("toxic", "score", "l_id", "held_out", "term", "f0")})
    noted = labels.union(labels).withColumns({c: F.lit("x") for c in ("text", "l_id", "yes")}).union(
        spark.createDataFrame([(None, 1, 1, "", "", ""), (6001, 1, None, "", "", ""), (-9, 1, 1, "", "", "")], "doc_id long, quality int, toxic int, text string, l_id string, yes string"))
    got = toxicity.score(wide, noted).collect()
    plain = {r["doc_id"]: r for r in toxicity.score(docs, labels).collect()}
    by_id = {}
    for r in got:
        by_id.setdefault(r["doc_id"], []).append(r)
    assert len(got) == docs.count() + 5 and all(0 <= r["score"] <= 1 for r in got)
    assert all(by_id[i][0]["score"] == pytest.approx(r["score"]) for i, r in plain.items() if i is not None)
    assert by_id[6000][0] == by_id[6000][1] and by_id[6000][0]["predicted"] == 1
    assert by_id[6001][0]["n_matches"] == 1 and by_id[6002][0]["n_matches"] == 0
    assert {r["held_out"] for r in by_id[None]} == {None}


def test_toxicity_query_against_plain_passes(spark, sf_dir):
    """Terms against plain counts over the training rows; matches of the held-out texts against distances to all terms."""
    sf_dir = sf_dir.replace("sf0.001", "sf0.01")  # the smallest tables have too few toxic rows for any term
    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    toxic = {}
    for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect():
        if r["toxic"] is not None and r["doc_id"] in docs and zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2:
            toxic[r["doc_id"]] = max(r["toxic"], toxic.get(r["doc_id"], 0))
    train = toxicity.training_rows(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    assert collect(train) == sorted(((i, docs[i], t) for i, t in toxic.items()), key=str)
    terms = toxicity.learn_terms(train)
    words_of = {i: [toxicity.bare(w) for w in t.encode().split()] for i, t in docs.items()}
    bad = sum(map(bool, toxic.values()))
    for term, stem, weight in terms:
        with_it = [i for i in toxic if any(w.startswith(term) and len(w) > len(term) if stem else w == term for w in words_of[i])]
        yes = sum(bool(toxic[i]) for i in with_it)
        no = len(with_it) - yes
        assert yes >= 4 and yes >= 0.85 * (yes + no)
        assert weight == pytest.approx(math.log(((yes + 0.5) / (bad + 1)) / ((no + 0.5) / (len(toxic) - bad + 1))))
    known = {}

    def matches(w):
        if w not in known:
            known[w] = any(w.startswith(t) if stem else abs(len(w) - len(t)) <= (e := toxicity.TermAutomaton.edits_for(t)) and distance(w, t) <= e for t, stem, _ in terms)
        return known[w]

    got = {r["doc_id"]: r for r in QUERIES["op1_toxicity"](spark, sf_dir).collect()}
    assert terms and got.keys() == docs.keys()
    for i in (i for i, r in got.items() if r["held_out"]):
        assert got[i]["n_matches"] == sum(map(matches, words_of[i])), i


def test_toxicity_query_on_held_out_labels(spark, sf_dir):
    sf_dir = sf_dir.replace("sf0.001", "sf0.1")  # enough labels for figures
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    held = [(r["score"], r["predicted"], labels[r["doc_id"]]) for r in QUERIES["op1_toxicity"](spark, sf_dir).collect() if r["held_out"] and labels.get(r["doc_id"]) is not None]
    toxic = [h for h in held if h[2] == 1]
    clean = [h for h in held if h[2] == 0]
    above = sum((a[0] > b[0]) + 0.5 * (a[0] == b[0]) for a in toxic for b in clean) / (len(toxic) * len(clean))
    flagged = [h for h in held if h[1] == 1]
    figures = {"held": len(held), "toxic": len(toxic), "area": above, "recall": sum(h[1] for h in toxic) / len(toxic), "precision": sum(h[2] for h in flagged) / max(1, len(flagged))}
    assert len(toxic) > 20 and above > 0.9 and figures["recall"] > 0.8 and figures["precision"] > 0.8, figures


def test_secrets_beside_clashing_columns(spark):
    key = hashlib.sha1(b"k").hexdigest()
    texts, ids = [f"token={key}", f"token={key}", None, " \n ", LONG + f'api_key = "{key}"'], [3, 3, 4, None, 5]
    docs = docs_of(spark, texts, ids).withColumns({c: F.lit(1) for c in ("start_byte", "found", "is_secret")})
    rows = [r for r in secrets_scan.scan(docs, vocabulary=WORDS).collect() if r["is_secret"]]
    assert sorted(r["doc_id"] for r in rows) == [3, 3, 5] and {r["found"] for r in rows} == {key}


def test_quality_beside_clashing_columns(spark):
    docs = docs_of(spark, odd_texts()).withColumns({c: F.lit(1) for c in ("c0", "c1", "m_n_words", "fail_bits")})
    good, bare = quality_rules.keep_good(docs), quality_rules.keep_good(docs.select("doc_id", "text"))
    assert good.columns == docs.columns and collect(good.select("doc_id", "text")) == collect(bare)
    assert {tuple(r) for r in good.select("c0", "c1", "m_n_words", "fail_bits", "replica").distinct().collect()} == {(1, 1, 1, 1, 7)}


def test_tokens_beside_clashing_columns(spark):
    texts, ids = [None, "", "a b", "a b", LONG], [1, 2, 3, 3, None]
    docs = docs_of(spark, texts, ids).withColumns({c: F.lit(1) for c in ("n_tokens", "n_bytes", "ids_sha256", "token_ids")})
    byte, word = Tokenizer.from_file(BYTE), Tokenizer.from_file(WORDS)
    counts = Counter((i, len((t or "").encode()), len(byte.encode(t or "", add_special_tokens=False).ids)) for i, t in zip(ids, texts, strict=True))
    assert Counter(tuple(r)[:3] for r in tokens.count_tokens(docs, BYTE).collect()) == counts
    sizes = Counter((i, len(word.encode(t or "", add_special_tokens=False).ids)) for i, t in zip(ids, texts, strict=True))
    assert Counter(tuple(r)[:2] for r in tokens.round_trip(docs, WORDS).collect()) == sizes


def test_archives_beside_clashing_columns(spark):
    rows = [(1, "u", "<p>"), (2, "u\r\nX: y", "<p>"), (2, "u", "<p>"), (3, None, None), (None, "", "<p>"), (4, " ", LONG)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit("x") for c in ("sha", "s", "refers", "n", "again", "path", "payload")})
    got = collect(warc.read_archives(warc.write_archives(pages), with_payload=False).select("page_id", "payload_bytes", "record_type", "refers_to"))
    assert got == sorted([(1, 3, "response", None), (2, 3, "revisit", 1), (2, 3, "revisit", 1), (3, 0, "response", None), (None, 3, "revisit", 1), (4, len(LONG), "response", None)], key=str)
