"""Each operator against a brute-force version or the public library, over small tables with every odd case."""

import base64
import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
from narrowjoin import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from narrowjoin.llm import bpe, common, exact_dedup, minhash_dedup, mixing, quality_rules, secrets_scan, substring_dedup, tokens, toxicity, warc
from narrowjoin.llm.queries import ORACLES, QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")
BYTE, WORDS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string, kept boolean, score int, replica int, band long"


def docs_of(spark, texts, ids=None):
    """Documents with extra columns whose names clash with those that operators use."""
    rows = [(i, t, "en", "s" + str(k % 2) if k % 5 else None, None, "x", None, 1, 7, 3) for k, (i, t) in enumerate(zip(ids or range(len(texts)), texts, strict=True))]
    return spark.createDataFrame(rows, SCHEMA)


def odd_texts(seed=0):
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choices("abcdeéß", k=rnd.randint(1, 6)))
    base = [word() for _ in range(120)]
    passage = [word() for _ in range(60)]
    texts = [None, "", " \n\t ", "one", "One  ONE\none", " ".join(base), " ".join(base), "\n".join(base) + " ", " ".join(base).upper()]
    for k in range(12):
        edited = list(base)
        for _ in range(k % 5):
            edited[rnd.randrange(len(edited))] = word()
        texts.append(" ".join(edited))
    for _ in range(8):
        texts.append(" ".join([word() for _ in range(rnd.randint(0, 40))] + passage + [word() for _ in range(rnd.randint(0, 40))]))
    texts += [" ".join(passage[:49]), " ".join(passage[:50]), " ".join(passage * 3), " ".join([word()] * 70), " ".join(word() for _ in range(4)), " nbsp wide", " ".join(word() for _ in range(4000))]
    texts += [texts[-1] + " tail", "# $ % " * 40, "same line\n" * 30]
    return texts


def collect(df):
    return sorted(map(tuple, df.collect()), key=str)


# ---- exact dedup

def brute_exact(texts, ids):
    norm = [re.sub(r"[\x20\x09-\x0D]", "", t or "") for t in texts]
    out = []
    for i, n in zip(ids, norm, strict=True):
        group = [(-len(t or ""), d) for t, d, m in zip(texts, ids, norm, strict=True) if m == n]
        keep = min(group)[1]
        out.append((i, keep, len(group), i == keep, hashlib.sha256(n.encode()).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("bits", [64, 2])
def test_exact_groups(spark, bits):
    texts = odd_texts()
    docs = docs_of(spark, texts)
    got = collect(exact_dedup.exact_groups(docs, key_bits=bits, capacity=3))
    assert got == brute_exact(texts, list(range(len(texts))))
    kept = exact_dedup.drop_exact_copies(docs, key_bits=bits)
    assert kept.columns == docs.columns and sorted(r[0] for r in kept.select("doc_id").collect()) == [r[0] for r in sorted(got) if r[3]]


def test_exact_groups_odd(spark):
    assert exact_dedup.exact_groups(docs_of(spark, []).limit(0)).count() == 0
    got = {(r["doc_id"], r["keep_id"], r["kept"]) for r in exact_dedup.exact_groups(docs_of(spark, ["a", "a", "b", "a"], [None, 5, None, 5])).collect()}
    assert got == {(None, 5, False), (5, 5, True), (None, None, True)}


def test_directory_splits(spark):
    rnd = random.Random(4)
    keys = {rnd.getrandbits(64) - (1 << 63) for _ in range(300)} | {(0x3A << 56) + k - (1 << 63) for k in range(200)}  # many share their first bits
    entries = spark.createDataFrame([(k,) for k in keys], "key long")
    slots, depth = exact_dedup.directory(entries, capacity=8)
    point = {r["slot"]: (r["prefix"], r["local_depth"]) for r in slots.collect()}
    load = Counter()
    for k in keys:
        u = k & (1 << 64) - 1
        bucket = point[u >> (64 - depth)]
        assert bucket[0] == u >> (64 - bucket[1])
        load[bucket] += 1
    assert max(load.values()) <= 8 and depth > 56 and min(d for _, d in load) < 12
    for (prefix, d), n in load.items():
        buddy = sum((k & (1 << 64) - 1) >> (65 - d) == prefix >> 1 for k in keys)
        assert n and buddy > 8  # nothing split that would have fitted
    assert exact_dedup.directory(entries.limit(0))[0].count() == 0
    assert exact_dedup.directory(entries.limit(5))[1] == 0


def test_verdicts_come_through_the_index(spark):
    texts = odd_texts()
    rows = docs_of(spark, texts).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    key_of = lambda norm: F.xxhash64(norm)
    norm = exact_dedup.normalised(F.col("text"))
    keyed = rows.select("doc_id", key_of(norm).alias("key"), F.sha2(norm.cast("binary"), 256).alias("text_sha256"))
    index = exact_dedup.build_index(keyed, 3)
    links = exact_dedup.chains(rows, index, key_of)
    assert collect(exact_dedup.look_up(keyed, index, links)) == brute_exact(texts, list(range(len(texts))))
    assert exact_dedup.look_up(keyed, index.limit(0), links.limit(0)).count() == 0
    assert exact_dedup.look_up(keyed, index, links.limit(0)).count() == index.where("n_rows = 1").count() < len(texts)
    assert links.count() < exact_dedup.chains(rows, index.withColumn("n_rows", F.lit(2)), key_of).count()


@pytest.mark.parametrize("limit", [0, 500_000])
def test_drop_exact_copies_keeps_clashing_columns(spark, monkeypatch, limit):
    monkeypatch.setattr(exact_dedup, "sent_if_few", lambda t: common.sent_if_few(t, limit))
    rows = [(1, "a b", 7, "x", "p"), (2, "ab", 8, "y", "q"), (3, "c", 9, "z", "r"), (3, "c", 9, "z", "r")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, id long, SHA string, _h string")
    out = exact_dedup.drop_exact_copies(docs)
    assert out.columns == docs.columns and collect(out) == [rows[0], rows[2], rows[3]]


# ---- quality rules

def brute_quality(t):
    t = t or ""
    ws = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    c = Counter(zip(ws, ws[1:], ws[2:], strict=False))
    rep = {j for i in range(len(ws) - 2) if c[tuple(ws[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    return len(ws), sum(map(len, ws)), sum(t.count(x) for x in "#*$%&|<>"), len(lines), len(lines) - len(set(lines)), len(rep)


def test_quality_ledger(spark):
    texts = odd_texts()
    docs = docs_of(spark, texts)
    led = quality_rules.ledger(docs)
    got = {r["doc_id"]: r for r in led.collect()}
    for i, t in enumerate(texts):
        m = brute_quality(t)
        assert tuple(got[i][k] for k in quality_rules.MEASURES) == m
        assert bool(got[i]["fail_bits"] & 1) == (m[0] < 50) and bool(got[i]["fail_bits"] & 2) == (100 * m[5] > 50 * m[0])
    for policy in quality_rules.POLICIES:
        mask = quality_rules.mask(policy)
        kept = {i for i, r in got.items() if not r["fail_bits"] & mask}
        assert {r[0] for r in quality_rules.keep_good(docs, policy).select("doc_id").collect()} == kept
        for r in quality_rules.ablation(led, policy).collect():
            bit = 1 << quality_rules.RULES[r["rule"]][0]
            assert r["n_failed"] == sum(bool(x["fail_bits"] & bit) for x in got.values())
            assert r["n_only_this"] == sum(x["fail_bits"] & mask == bit for x in got.values())
            assert r["n_kept_without"] == sum(not x["fail_bits"] & mask & ~bit for x in got.values())
    assert quality_rules.keep_good(docs).columns == docs.columns
    kept = {r["doc_id"]: r for r in quality_rules.verdicts(led).collect()}
    assert all(kept[i][f"kept_{p}"] == (not r["fail_bits"] & quality_rules.mask(p)) for i, r in got.items() for p in quality_rules.POLICIES)
    stored = quality_rules.write_ledger(docs, f"{common.shared_dir(spark)}/ledger")
    assert collect(stored) == collect(led)
    assert quality_rules.ledger(docs.limit(0)).count() == 0


# ---- near dedup

def brute_near(texts, ids, percent=85):
    sets = []
    for t in texts:
        ws = [w.translate({c: c + 32 for c in range(65, 91)}) for w in WORD.findall(t or "")]
        sets.append({tuple(ws[i : i + 5]) for i in range(max(1, len(ws) - 4))} if ws else set())
    at = list(ids)
    changed = True
    while changed:
        changed = False
        for x in range(len(ids)):
            for y in range(len(ids)):
                k = len(sets[x] & sets[y])
                if k and 100 * k >= percent * len(sets[x] | sets[y]) and at[x] != at[y]:
                    at[x] = at[y] = min(at[x], at[y])
                    changed = True
    return sorted(((i, len(s), a, i == a) for i, s, a in zip(ids, sets, at, strict=True)), key=str)


@pytest.mark.parametrize("block", [128, 4])
def test_near_components(spark, block):
    texts = odd_texts(1)
    ids = random.Random(3).sample(range(1000), len(texts))
    docs = docs_of(spark, texts, ids)
    got = collect(minhash_dedup.components(docs, block=block))
    assert got == brute_near(texts, ids)
    kept = minhash_dedup.drop_near_copies(docs, block=block)
    assert kept.columns == docs.columns and {r[0] for r in kept.select("doc_id").collect()} == {r[0] for r in got if r[3]}


def templates(n=60, seed=7):
    """Pages of one template: pairwise similar by about a half, sharing bands, with a few true near copies among them."""
    rnd = random.Random(seed)
    word = lambda: "".join(rnd.choices("abcdefghij", k=5))
    frame = [word() for _ in range(160)]
    texts = []
    for k in range(n):
        body = [word() for _ in range(60 + 3 * (k % 5))]
        texts.append(" ".join(frame[:80] + body + frame[80:]))
        if k % 9 == 0:
            texts.append(" ".join(frame[:80] + body[:-2] + [word(), word()] + frame[80:]))
    return texts


def test_half_similar_documents_make_no_families(spark, monkeypatch):
    """A chain of documents, each similar to the next by a half: buckets meet, but only verified links are followed."""
    rnd = random.Random(2)
    words = ["".join(rnd.choices("abcdefgh", k=6)) for _ in range(4000)]
    chain = [" ".join(words[35 * k : 35 * k + 100]) for k in range(100)]
    texts = chain + [chain[3] + " tail", *templates()]
    docs = docs_of(spark, texts)
    seen = []
    real = minhash_dedup.bucket_links
    monkeypatch.setattr(minhash_dedup, "bucket_links", lambda open_, *a: seen.append(open_.groupBy("band").count().agg(F.max("count")).first()[0]) or real(open_, *a))
    for bands, rows in ((40, 7), (30, 2)):
        got = collect(minhash_dedup.components(docs, bands=bands, rows=rows, block=8))
        assert got == brute_near(texts, list(range(len(texts))))
    assert max(seen, default=0) < len(texts)


def test_hot_hub_is_copied(spark):
    texts = [" ".join(f"w{j}" for j in range(60)) + (f" x{k}" if k else "") for k in range(40)]
    pairs = spark.createDataFrame([(k, 0) for k in range(1, 40)], "node long, hub long")
    rows = spark.createDataFrame(list(enumerate(texts)), "node long, text string")
    assert collect(minhash_dedup.hub_links(pairs, rows, 5, 85, share=4)) == sorted(((k, 0) for k in range(1, 40)), key=str)


def test_drop_near_copies_keeps_clashing_columns(spark):
    text = " ".join(f"w{k}" for k in range(40))
    docs = spark.createDataFrame([(1, text, 5, 6), (2, text + " x", 7, 8), (3, None, 9, 9)], "doc_id long, text string, id long, _k long")
    out = minhash_dedup.drop_near_copies(docs)
    assert out.columns == docs.columns and sorted(tuple(r)[0] for r in out.collect()) == [1, 3]


def test_near_odd(spark):
    assert minhash_dedup.components(docs_of(spark, []).limit(0)).count() == 0
    got = collect(minhash_dedup.components(docs_of(spark, ["a b", "a b", "a b", ""], [None, 4, 4, 9])))
    assert got == sorted([(None, 1, None, True), (4, 1, 4, True), (4, 1, 4, True), (9, 0, 9, True)], key=str)


def test_superminhash_estimates_with_less_variance():
    rng = np.random.default_rng(5)
    found = []
    for _ in range(80):
        pool = rng.integers(0, 2**63, 300).astype(np.uint64)
        a, b = minhash_dedup.superminhash(pool[:240], 128), minhash_dedup.superminhash(pool[60:], 128)
        found.append((a == b).mean())
    assert abs(np.mean(found) - 0.6) < 0.02 and np.std(found) < (0.6 * 0.4 / 128) ** 0.5
    small = rng.integers(0, 2**63, 20).astype(np.uint64)
    one = minhash_dedup._one_by_one(small, 64)
    assert len(one) == 64 and np.isfinite(one).all() and (minhash_dedup.superminhash(small[::-1].copy(), 64) == one).all()


def test_signature_forms_agree():
    s = np.random.default_rng(2).integers(0, 2**63, 150).astype(np.uint64)
    assert (minhash_dedup.superminhash(s, 70) == minhash_dedup._one_by_one(s, 70)).all()


def test_connected(spark):
    rnd = random.Random(4)
    edges = [(i, i + 1) for i in range(40)] + [(100, k) for k in range(101, 130)] + [(rnd.randrange(200, 260), rnd.randrange(200, 260)) for _ in range(50)] + [(7, 7)]
    up = {v: v for e in edges for v in e}
    for _ in range(200):
        for a, b in edges:
            up[a] = up[b] = min(up[a], up[b])
    got = {r["node"]: r["root"] for r in minhash_dedup.connected(spark.createDataFrame(edges, "a long, b long"), "t").collect()}
    assert got == {v: r for v, r in up.items() if v in got} and {v for e in edges for v in e if e[0] != e[1]} == set(got)


# ---- substring dedup

def brute_substrings(texts, ids, length=50):
    words = [WORD.findall(t or "") for t in texts]
    first = {}
    for i, ws in sorted(((i, w) for i, w in zip(ids, words, strict=True) if i is not None), key=lambda x: x[0]):
        for s in range(len(ws) - length + 1):
            first.setdefault(tuple(ws[s : s + length]), i)
    out = []
    for i, ws in zip(ids, words, strict=True):
        gone = set()
        if i is not None:
            for s in range(len(ws) - length + 1):
                if first[tuple(ws[s : s + length])] < i:
                    gone.update(range(s, s + length))
        kept = " ".join(w for k, w in enumerate(ws) if k not in gone)
        out.append((i, len(ws), len(gone), hashlib.sha256(kept.encode()).hexdigest(), kept))
    return out


@pytest.mark.parametrize(("group", "length", "prefix"), [(256, 50, 25), (2, 50, 25), (256, 8, 3), (1, 8, 8)])
def test_removals(spark, group, length, prefix):
    texts = odd_texts(2)
    ids = random.Random(6).sample(range(500), len(texts))
    docs = docs_of(spark, texts, ids)
    want = brute_substrings(texts, ids, length)
    assert collect(substring_dedup.removals(docs, length, prefix, group)) == sorted((w[:4] for w in want), key=str)
    assert collect(substring_dedup.without_repeats(docs, length, prefix, group)) == sorted(((w[0], w[4]) for w in want), key=str)


def test_removals_with_a_passage_of_many_documents(spark):
    """Partitions beyond every bound: all documents share a passage, half of them also what stands before it."""
    rnd = random.Random(12)
    passage = [f"p{k}" for k in range(30)]
    texts = [" ".join([f"{rnd.random()}" for _ in range(9)] + (["q"] * (k % 7)) * (k % 2) + passage + [f"{rnd.random()}" if k % 3 else "r" for _ in range(9)]) for k in range(80)]
    want = sorted((w[:4] for w in brute_substrings(texts, list(range(80)), 12)), key=str)
    for group in (5, 30):
        assert collect(substring_dedup.removals(docs_of(spark, texts), 12, 5, group)) == want
    assert substring_dedup.ladder(12, 5) == [5, 6, 7, 8, 9, 10, 11, 12] and substring_dedup.ladder(50, 25) == [25, 30, 35, 40, 45, 50]


def test_removals_odd(spark):
    assert substring_dedup.removals(docs_of(spark, []).limit(0)).count() == 0
    long = " ".join(f"w{k}" for k in range(60))
    got = {(r["doc_id"], r["n_removed"]) for r in substring_dedup.removals(docs_of(spark, [long, long, long + " x", long], [None, 3, 3, 9])).collect()}
    assert got == {(None, 0), (3, 0), (9, 60)}


def test_suffix_tree_nodes():
    text = [b"%08d" % c for c in b"banana$"]
    tree = substring_dedup.SuffixTree([b"".join(text[k:]) for k in range(7)])
    found = {(d, frozenset(tree.order[x:y])) for d, x, y in tree.nodes}
    assert found == {(1, frozenset({1, 3, 5})), (3, frozenset({1, 3})), (2, frozenset({2, 4}))}
    assert [d for d, _, _ in tree.deep(2)] == [2, 3] and [d for d, _, _ in tree.deep(1)] == [2, 1]


def test_suffix_tree_against_common_prefixes():
    rnd = random.Random(5)
    words = [b"".join(rnd.choices([b"aaaaaaaa", b"bbbbbbbb"], k=rnd.randint(1, 12))) for _ in range(300)]
    tree = substring_dedup.SuffixTree(words)
    for depth in (1, 3, 6):
        got = {tree.order[k]: x for _, x, y in tree.deep(depth) for k in range(x, y)}
        for i in range(300):
            same = {j for j in range(300) if len(words[j]) >= 8 * depth <= len(words[i]) and words[j][: 8 * depth] == words[i][: 8 * depth]}
            assert {j for j in got if i in got and got[j] == got[i]} == (same if len(same) > 1 else set())


def test_passages(spark):
    words = [f"w{k}" for k in range(200)]
    texts = [" ".join(words[:120]), " ".join(["x"] * 7 + words[20:110] + ["y"] * 5 + words[60:115]), " ".join(words[:49])]
    got = {(r["doc_id"], r["first_word"], r["n_words"]) for r in substring_dedup.passages(docs_of(spark, texts)).collect()}
    assert got == {(1, 7, 90), (1, 102, 55)}


# ---- tokens

def strange(n=400):
    rnd = random.Random(9)
    alphabet = list("aaeeinthrs   '''\n\t.,;!?019-_") + ["é", "ß", "Σ", "İ", "中", "한", "😀", "́", " ", "　", "²", "<|endoftext|>", "<|startoftext|>", "'s", "'LL", "\x1c", "\x85"]
    return ["", " ", "a" * 50, "abab" * 30, "hello world's  end ", "<|endoftext|>"] + ["".join(rnd.choices(alphabet, k=rnd.randint(1, 60))) for _ in range(n)]


def test_counts_equal_the_library(spark):
    texts = [None, *strange(), *[t for t in odd_texts() if t]]
    lib = Tokenizer.from_file(BYTE)
    got = {r["doc_id"]: tuple(r)[1:] for r in tokens.count_tokens(docs_of(spark, texts), BYTE).collect()}
    for i, t in enumerate(texts):
        n = len(lib.encode(t or "", add_special_tokens=False).ids)
        assert got[i] == (len((t or "").encode()), n, n > 512)


def test_classes_equal_the_library():
    """Every assigned code point of one block in seven, and those that other tables class otherwise."""
    word, byte, codec, counter = Tokenizer.from_file(WORDS), Tokenizer.from_file(BYTE), tokens.Codec(WORDS), tokens.Counter(BYTE)
    points = [c for c in range(0x34000) if not 0xD800 <= c < 0xE000 and ((c >> 8) % 7 == 0 or c in (0x558, 0x58B, 0x88F, 0xC5C, 0x1C89, 0x209D, 0xA7CB, 0x105C0))]
    for at in range(0, len(points), 16):
        text = "".join(f"a{chr(c)}b {chr(c)}1 " for c in points[at : at + 16])
        assert codec.encode(text) == word.encode(text, add_special_tokens=False).ids, hex(points[at])
        assert counter.count(text) == len(byte.encode(text, add_special_tokens=False).ids), hex(points[at])


def test_memo_is_bounded(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE", 10)
    memo = tokens.Memo(lambda k: k + "!")
    for k in range(200):
        assert memo[str(k % 37)] == f"{k % 37}!" and len(memo) <= 10 and len(memo.older) <= 10


def test_very_long_pretokens():
    rnd = random.Random(3)
    word, byte, codec, counter = Tokenizer.from_file(WORDS), Tokenizer.from_file(BYTE), tokens.Codec(WORDS), tokens.Counter(BYTE)
    for text in ("a" * 20_000, "".join(rnd.choices("abcdeinrst", k=30_000)), "-" * 5_000 + "é" * 5_000):
        assert codec.encode(text) == word.encode(text, add_special_tokens=False).ids
        assert counter.count(text) == len(byte.encode(text, add_special_tokens=False).ids)


def test_codec_equals_the_library(spark):
    texts = [None, *strange(), *[t for t in odd_texts() if t]]
    lib = Tokenizer.from_file(WORDS)
    docs = docs_of(spark, texts)
    got = {r["doc_id"]: r for r in tokens.round_trip(docs, WORDS, with_ids=True).collect()}
    back = {r["doc_id"]: r["text"] for r in tokens.decode(tokens.encode(docs, WORDS), WORDS).collect()}
    for i, t in enumerate(texts):
        ids = lib.encode(t or "", add_special_tokens=False).ids
        text = lib.decode(ids, skip_special_tokens=False)
        assert got[i]["token_ids"] == ids and got[i]["n_tokens"] == len(ids) and back[i] == text
        assert got[i]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert tokens.round_trip(docs.limit(0), WORDS).count() == tokens.count_tokens(docs.limit(0), BYTE).count() == 0


def test_byte_level_round_trip():
    codec, lib = tokens.Codec(BYTE), Tokenizer.from_file(BYTE)
    for t in strange(150):
        ids = codec.encode(t)
        assert ids == lib.encode(t, add_special_tokens=False).ids and codec.decode(ids).decode() == t


def test_backtracking_equals_merging():
    rnd = random.Random(1)
    v = bpe.Vocabulary(BYTE)
    coder, (ranks, first) = bpe.Backtracker(v), v.ranks
    for _ in range(1500):
        s = "".join(rnd.choices("aeinrst ĠÃ©", k=rnd.randint(1, 30)))
        raw = s.encode()
        assert len(coder.encode(v.word(s))) == bpe.merge_count(list(raw), ranks, first)


# ---- WARC

def pages_of(spark):
    html = [None, "", "<p>x</p>", "<p>x</p>", "é" * 10, "a\r\n\r\nb", "<p>x</p>", "", "z" * 300_000]
    return [(i, f"http://h/{i}", h) for i, h in zip([9, 3, 5, 2, 11, -4, 7, 1, 12], html, strict=True)] + [(None, None, "<p>n</p>"), (None, " ", "<p>x</p>")]


def test_archives(spark, monkeypatch):
    monkeypatch.setattr(warc, "ARCHIVE_BYTES", 2000)
    rows = pages_of(spark)
    manifest = warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2))
    got = {(r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.read_archives(manifest).drop("payload").collect()}
    want = set()
    for i, _, h in rows:
        body = (h or "").encode()
        same = min((j for j, _, g in rows if (g or "") == (h or "") and j is not None), default=None)
        again = same is not None and same != i
        want.add((i, len(body), base64.b32encode(hashlib.sha1(body).digest()).decode(), "revisit" if again else "response", same if again else None))
    assert got == want
    body = {r["page_id"]: bytes(r["payload"]) for r in warc.read_archives(manifest).where("record_type = 'response'").collect()}
    assert body[11] == "é".encode() * 10 and body[-4] == b"a\r\n\r\nb"
    assert manifest.agg(F.sum("n_records")).first()[0] == len(rows) and manifest.count() > 2
    empty = spark.createDataFrame([], "page_id long, url string, html string")
    assert warc.read_archives(warc.write_archives(empty)).count() == 0
    few = warc.read_archives(warc.write_archives(spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab"), (3, "u", "abcd"), (4, "u", "abcd")], "page_id long, url string, html string"), least_bytes=3))
    assert {r["page_id"]: r["record_type"] for r in few.collect()} == {1: "response", 2: "response", 3: "response", 4: "revisit"}


def test_damage_is_told():
    one = warc.page_record(1, "http://h", b"payload", warc.base32_sha1(b"payload"), None, False)
    assert len(list(map(warc.parse, warc.members(iter([one[:7], one[7:], one]))))) == 2
    with pytest.raises(warc.Damaged):
        list(warc.members(iter([one, one[:-9]])))
    raw = zlib.decompress(one, 31)
    for bad in (raw.replace(b"payload\r\n\r\n", b"paylaod\r\n\r\n"), raw[:-2], raw.replace(b"Content-Length: ", b"Content-Length: 9", 1), raw.replace(b"WARC/1.1", b"HTTP/1.1")):
        with pytest.raises(warc.Damaged):
            warc.parse(bad)


# ---- mixing

def test_mixing(spark):
    n = 4000
    docs = spark.range(n).select(F.col("id").alias("doc_id"), F.lit("abcde").alias("text"), F.when(F.col("id") % 4 == 0, "small").otherwise("big").alias("source"), F.lit(1).alias("replica"))
    out = mixing.mixed(docs, weights={"small": 1.0, "big": 1.0})
    rates = {r["source"]: r["rate"] for r in mixing.source_rates(docs, {"small": 1.0, "big": 1.0}).collect()}
    assert rates == {"small": 2.0, "big": pytest.approx(2 / 3)}
    got = out.groupBy("source").count().collect()
    assert {r["source"]: r["count"] for r in got} == {"small": pytest.approx(n / 2, rel=0.1), "big": pytest.approx(n / 2, rel=0.1)}
    keys = [r["shuffle_key"] for r in out.collect()]
    assert keys == sorted(keys) and out.columns == ["doc_id", "text", "source", "replica", "n_copies", "shuffle_key"]
    per = Counter(r[0] for r in out.select("doc_id").collect())
    assert all(r["n_copies"] == per[r["doc_id"]] for r in out.collect())
    assert mixing.mixed(docs.limit(0)).count() == 0
    odd = docs_of(spark, [None, "", "a", "b"], [None, 1, 1, None])
    rates = {r["source"]: r["rate"] for r in mixing.source_rates(odd, epochs=3.0).collect()}
    got = Counter((r["doc_id"], r["source"]) for r in mixing.mixed(odd, epochs=3.0).collect())
    drawn = {u: spark.range(1).select(mixing.hashed_unit(F.lit("42"), F.lit(u))).first()[0] for u in ("null", "1")}
    want = Counter()
    for i, source in ((None, None), (1, "s1"), (1, "s0"), (None, "s1")):
        cdf, p, k = np.exp(-rates[source]), np.exp(-rates[source]), 0
        while drawn["null" if i is None else "1"] >= cdf:
            k, p = k + 1, p * rates[source] / (k + 1)
            cdf += p
        want[i, source] += k
    assert got == +want and rates.keys() == {None, "s0", "s1"}
    clash = docs.withColumn("_source", F.lit("a")).withColumn("_rate", F.lit(2)).withColumn("its_rate", F.lit(3))
    assert mixing.mixed(clash).columns == [*clash.columns[:3], "_source", "_rate", "its_rate", "replica", "n_copies", "shuffle_key"]


def test_poisson_inversion(spark):
    import math

    for lam in (0.1, 1.0, 7.5, 60.0):
        got = [tuple(r) for r in spark.range(200).select(((F.col("id") + 0.5) / 200).alias("u")).select("u", mixing.poisson_count(F.lit(lam), F.col("u"))).collect()]
        for u, k in got:
            cdf = lambda m: sum(math.exp(-lam + i * math.log(lam) - math.lgamma(i + 1)) for i in range(m + 1))
            assert cdf(k) > u - 1e-9 and (k == 0 or cdf(k - 1) <= u + 1e-9)


def test_mixing_rates_above_64(spark):
    rows = [(i, "ab" if i < 50 else "abcd" * 500 if i < 100 else "", "small" if i < 50 else "big" if i < 100 else "blank") for i in range(110)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    weights = {"small": 1.0, "big": 1.0, "blank": 1.0}
    rates = {r["source"]: r["rate"] for r in mixing.source_rates(docs, weights).collect()}
    assert rates == {"small": pytest.approx(100_100 / 200), "big": pytest.approx(0.5005), "blank": 0}
    got = [r for r in mixing.mixed(docs, weights=weights).select("doc_id", "source", "n_copies", "replica").collect() if r["source"] == "small"]
    per = {r["doc_id"]: r["n_copies"] for r in got}
    assert len(per) == 50 and len(got) == pytest.approx(50 * 500.5, rel=0.03) and len(set(per.values())) > 10
    assert {(r["doc_id"], r["replica"]) for r in got} == {(i, k) for i, n in per.items() for k in range(1, n + 1)}
    capped = {r["source"]: r["rate"] for r in mixing.source_rates(docs, weights, max_rate=8.0).collect()}
    assert capped["small"] == 8.0


def test_poisson_draw_has_mean_and_variance(spark):
    for lam in (64.5, 1000.0, 5000.0):
        n, mean, var = spark.range(2000).select(mixing.poisson_draw(F.lit(lam), F.lit("1"), F.col("id").cast("string")).alias("k")).agg(F.count("k"), F.avg("k"), F.var_samp("k")).first()
        assert n == 2000 and abs(mean - lam) < 5 * (lam / n) ** 0.5 and var == pytest.approx(lam, rel=0.17)
    one, many = spark.range(1).select(mixing.poisson_draw(F.lit(3.0), F.lit("1")), mixing.poisson_count(F.lit(3.0), mixing.hashed_unit(F.lit("1")))).first()
    assert one == many
    assert spark.createDataFrame([(1, "x", "s")], "doc_id long, text string, source string").transform(lambda d: mixing.replicate(d, epochs=10_000.0)).agg(F.max("replica") == F.max("n_copies"), F.countDistinct("replica") == F.max("n_copies")).first() == (True, True)


# ---- toxicity

def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        prev, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            prev, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, prev + (x != y))
    return row[-1]


def test_term_automaton_against_distances():
    rnd = random.Random(2)
    terms = [("moron", False, 3.0), ("worthless", False, 4.0), ("pig", False, 2.0), ("disgust", True, 2.5), ("morons", False, 1.0)]
    auto = toxicity.TermAutomaton(terms)
    for _ in range(4000):
        t = list(rnd.choice(terms)[0])
        for _ in range(rnd.randint(0, 3)):
            k = rnd.randrange(len(t) + 1)
            t[k : k + rnd.randint(0, 1)] = rnd.choice(["", "x", "o", "rs"])
        w = "".join(t)
        found = [(e, -x, k) for k, (m, stem, x) in enumerate(terms) if (e := 0 if stem and w.startswith(m) else 99 if stem else distance(w, m)) <= auto.budget[k]]
        assert auto.match(w) == ((min(found)[2], min(found)[0]) if found else None), w


def toxic_corpus(spark):
    rnd = random.Random(8)
    word = lambda: "".join(rnd.choices("etaoinshr", k=rnd.randint(2, 7)))
    docs, labels = [], []
    for i in range(1200):
        ws = [word() for _ in range(rnd.randint(20, 80))]
        toxic = i % 6 == 0
        if toxic:
            for _ in range(3):
                t = rnd.choice(["wretch", "villain", "scoundrel"])
                if rnd.random() < 0.3:
                    k = rnd.randrange(1, len(t))
                    t = t[:k] + rnd.choice("xz1") + t[k + 1 :]
                ws.insert(rnd.randrange(len(ws)), t)
        docs.append((i, " ".join(ws)))
        labels.append((i, 1, int(toxic)))
    docs += [(5000, None), (5001, ""), (5002, "you are a vxllain and a wretch"), (None, "x")]
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_toxicity_on_held_out_rows(spark):
    docs, labels = toxic_corpus(spark)
    got = {r["doc_id"]: r for r in toxicity.score(docs, labels).collect()}
    assert len(got) == 1204 and got[5000]["score"] == got[5001]["score"] < 0.3 and got[5002]["predicted"] == 1
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in range(1200))
    held = [r for i, r in got.items() if i is not None and i < 1200 and r["held_out"]]
    right = sum(r["predicted"] == (r["doc_id"] % 6 == 0) for r in held) / len(held)
    assert len(held) > 200 and right > 0.97
    none = toxicity.score(docs, labels.limit(0)).agg(F.max("score")).first()[0]
    assert none < 1e-9 and toxicity.score(docs.limit(0), labels).count() == 0


def test_quotation_scores_below_abuse():
    s = toxicity.Scorer([("villain", False, 3.0)])
    abuse, quote = s.features(b"you are such a villain indeed"), s.features(b'he said "villain" was the word')
    assert quote[0] < abuse[0] and quote[2] > 0 == abuse[2]


# ---- secrets

def test_forest_on_fresh_findings():
    forest, words = secrets_scan.trained(None, WORDS), secrets_scan.dictionary(WORDS)
    fresh = secrets_scan.sample_findings(1000, seed=99)
    marked = [(forest.score(secrets_scan.features(v, b, a, words)) >= 0.5, bool(y)) for v, b, a, y in fresh]
    true = sum(m and y for m, y in marked)
    assert true / sum(y for _, y in marked) > 0.93 and true / sum(m for m, _ in marked) > 0.93
    planted = [(t, v) for t, v, y in secrets_scan.sample_texts(1000, seed=98) if y]
    assert sum(any(f == v for _, _, f, _, _ in secrets_scan.candidates(t.encode())) for t, v in planted) / len(planted) > 0.9
    assert len(words) > 10_000 and secrets_scan.covered("xxpasswordq1server", words) == 14


def test_common_forms_of_secrets():
    forest, words = secrets_scan.trained(None, WORDS), secrets_scan.dictionary(WORDS)
    key, tail = hashlib.sha1(b"k").hexdigest(), "abcDEF123456ghiJKL7890mnoPQR123456stU"
    for text, value in ((f'password = "ghp_{tail}"', "ghp_" + tail), (f"password=ghp_{tail}", "ghp_" + tail), (f"api_key={key}", key), (f"TOKEN={tail}", tail), (f"export DB_PASSWORD={key}", key),
                        ("password: Tr0ub4dor&3!x", "Tr0ub4dor&3!x"), ('pwd="S3rver!2024"', "S3rver!2024"), (f"aws_secret_access_key = {tail}", tail)):
        found = {f: forest.score(secrets_scan.features(f, b, a, words)) for _, _, f, b, a in secrets_scan.candidates(f"the lines {text} and others".encode())}
        assert found.get(value, 0) >= 0.5, (text, found)
    for text in (f"see commit {key} for more", f"sha1={key}", "password=********", "token: your_token_here", "mail@mail2.example.com", "http://host/index/page.html?code=main_module_config"):
        assert all(forest.score(secrets_scan.features(f, b, a, words)) < 0.5 for _, _, f, b, a in secrets_scan.candidates(f"the lines {text} and others".encode())), text


def test_secret_scan(spark):
    key = hashlib.sha1(b"k").hexdigest()
    texts = [None, "", f'x token = "{key}" y', f"see commit {key} for more", "é" * 30 + f' api_key: "{key}"', f"token={key}", f"token={key}", ("word " * 60_000) + f"token={key}"]
    rows = collect(secrets_scan.scan(docs_of(spark, texts, [0, 1, 2, 3, 4, 5, 5, 7]), vocabulary=WORDS))
    assert {(r[0], r[5]) for r in rows} == {(2, True), (3, False), (4, True), (5, True), (7, True)} and sum(r[0] == 5 for r in rows) == 2
    for doc, a, e, found, *_ in rows:
        assert texts[doc].encode()[a:e].decode() == key == found
    assert secrets_scan.scan(docs_of(spark, texts).limit(0)).count() == 0


def test_names_are_looked_at_once():
    """The same values as a search that tries every place of a word as the name's start, in time that follows the length."""
    plain = re.compile(secrets_scan.NAMED.pattern.replace(rb"(?<![\w.\-])(?=[\w.\-]*?", rb"[\w.\-]*").replace(rb"_key))[\w.\-]++", rb"_key)[\w.\-]*"))
    assert plain.pattern != secrets_scan.NAMED.pattern
    rnd = random.Random(1)
    parts = [b"password", b"tok", b"token", b"_key", b"api_key", b"abcdefgh1", b"=", b"=>", b":", b" ", b"\n", b".", b"-", b",", b'"', b"'", "\u00e9".encode()]
    for _ in range(20_000):
        text = b"".join(rnd.choices(parts, k=rnd.randint(1, 14)))
        assert [m.span(2) for m in secrets_scan.NAMED.finditer(text)] == [m.span(2) for m in plain.finditer(text)], text
    for long in (b"a" * 2_000_000, b"pass" * 500_000):  # hours if every place were tried
        assert [v for _, _, v, _, _ in secrets_scan.candidates(long + b" token=abcDEF123456")] == ["abcDEF123456"]


def test_planted_secrets_of_the_documents(spark, sf_dir):
    """The query's rows against a plain pass over the whole table; every planted token is found, and little else is."""
    sf_dir = sf_dir.replace("sf0.001", "sf0.01")
    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}
    got = {(r["doc_id"], r["start_byte"], r["end_byte"]): r for r in QUERIES["op4_secret_scan"](spark, sf_dir).collect()}
    forest, words, want = secrets_scan.trained(None, WORDS), secrets_scan.dictionary(WORDS), {}
    for i, t in docs.items():
        for a, e, found, before, after in secrets_scan.candidates(t.encode()):
            want[i, a, e] = (hashlib.sha256(found.encode()).hexdigest(), forest.score(secrets_scan.features(found, before, after, words)))
    assert {k: (r["found_sha256"], r["score"]) for k, r in got.items()} == want
    planted = {(i, len(t[: m.start(1)].encode()), len(t[: m.end(1)].encode())) for i, t in docs.items() for m in re.finditer(r'token = "([0-9a-f]{40})"', t)}
    flagged = {k for k, r in got.items() if r["is_secret"]}
    assert planted and planted <= flagged and len(planted) / len(flagged) > 0.9


# ---- shared parts

def test_grouped_cuts_at_keys():
    import pyarrow as pa

    keys = [1] * 5 + [2] * 1 + [3] * 9 + [4]
    for size in (1, 2, 3, 7, 16):
        batches = [pa.RecordBatch.from_arrays([pa.array(keys[i : i + size])], names=["k"]) for i in range(0, len(keys), size)]
        out = [t.column("k").to_pylist() for t in common.grouped(iter([pa.RecordBatch.from_arrays([pa.array([], pa.int64())], names=["k"]), *batches]), ["k"])]
        assert [k for part in out for k in part] == keys
        assert all(not set(a) & set(b) for a, b in zip(out, out[1:], strict=False))


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_oracles(spark, sf_dir, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "labels"):
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    df = QUERIES[name](spark, sf_dir)
    cols = sorted(df.columns)
    want = con.execute(f"select {', '.join(cols)} from ({ORACLES[name]}) q").fetchall()
    assert sorted(map(str, want)) == sorted(map(str, (tuple(r) for r in df.select(*cols).collect())))
