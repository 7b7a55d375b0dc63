"""Secret scans: candidates by pattern, false positives removed by a random forest.

Candidates are the values behind a name that goes with secrets, whatever they are made of, and other long runs of key
characters; ``name=value`` is cut at its sign, so that a value is scored alone however it stands. The forest looks at a
candidate's length, its character transitions, how much of it dictionary words cover, the paths in and beside it and its
neighbouring words. It learns from labelled findings, always in the form in which the scan comes upon them: those given here
are drawn by a seeded generator of texts with keys and passwords (true) and with digests, identifiers, paths, encoded words
and placeholders (false), and a caller may pass findings of their own. The dictionary is the whole words of a public
vocabulary file.
"""

from __future__ import annotations

import json
import math
import random
import re
import string
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import mapped, utf8

#: Fixed word lists: names that go with secrets, and names that go with harmless digests.
SECRET_WORDS = "token secret password passwd pwd pass key apikey api_key auth bearer credential credentials private access".split()
HARMLESS_WORDS = "commit sha md5 sha1 sha256 digest checksum hash etag revision rev uuid guid version integrity build example sample test dummy placeholder".split()
#: Fixed lists of file endings beside which settings, or built and tested files, are named.
SETTINGS_FILES = ("env", "ini", "conf", "cfg", "yaml", "yml", "toml", "properties", "pem", "tfvars")
BUILT_FILES = ("lock", "svg", "map", "css", "html", "png", "jpg", "sum", "snap", "patch")
#: Least length of a value behind a name, and of a run without one.
NAMED_LENGTH, RUN_LENGTH = 8, 16
RUN = re.compile(rb"[A-Za-z0-9+/_=.\-]{%d,}" % RUN_LENGTH)
#: The name is looked at once, where it begins, and never given back: time follows the length of the text, however long a word is.
NAMED = re.compile(rb"(?i)(?<![\w.\-])(?=[\w.\-]*?(?:pass|pwd|secret|token|api_?-?key|auth|credential|private|access|bearer|_key))[\w.\-]++[\"']?(?:[ \t]*(?::=|=>|=|:)[ \t]*|[ \t]+(?=[\"'`]))([\"'`]?)([^\s\"'`,;]{%d,})" % NAMED_LENGTH)
_NAME = re.compile(rb"[A-Za-z_][\w.\-]*=")
#: Findings to learn from at most, and the forest's size.
TRAIN_FINDINGS, TREES, DEPTH = 4000, 25, 10
#: Context in bytes on each side.
NEAR = 48
_KINDS = {c: k for k, cs in (("d", string.digits), ("u", string.ascii_uppercase), ("l", string.ascii_lowercase)) for c in cs}
FEATURES = ("length", "digits", "upper", "lower", "marks", "transitions", "entropy", "hex", "covered", "slashes", "path_before", "quoted", "assigned", "secret_name", "secret_near", "harmless_near", "settings_file", "built_file", "longest_run", "distinct")


@lru_cache(maxsize=2)
def dictionary(path: str | None) -> frozenset[str]:
    """Whole words of four letters and more of a tokenizer file with word ends; without a file the fixed lists above."""
    own = {w for w in SECRET_WORDS + HARMLESS_WORDS if len(w) > 3}
    if path is None:
        return frozenset(own)
    with open(path, encoding="utf-8") as f:
        model = json.load(f)["model"]
    end = model.get("end_of_word_suffix") or ""
    return frozenset(own | {w for t in model["vocab"] if t.endswith(end) and len(w := t.removesuffix(end)) > 3 and w.isascii() and w.isalpha()})


def covered(low: str, words: frozenset[str]) -> int:
    """Characters under dictionary words, taken from the left, longest first."""
    at = total = 0
    while at + 4 <= len(low):
        size = next((m for m in range(min(14, len(low) - at), 3, -1) if low[at : at + m] in words), 0)
        total += size
        at += size or 1
    return total


def features(found: str, before: str, after: str, words: frozenset[str]) -> list[float]:
    n = len(found)
    kind = [_KINDS.get(c, "m") for c in found]
    counts = [found.count(c) for c in set(found)]
    low = found.lower()
    near = re.findall(r"[a-z0-9_]+", (before + " " + after).lower())
    parts = {p for w in near for p in (w, *w.split("_"))}
    name = re.search(r"([\w.-]+)[\"']?\s*(?::=|=>|=|:)?\s*[\"'`]?$", before)
    own = {p for w in re.findall(r"[a-z0-9]+", name[1].lower()) for p in (w,)} | {name[1].lower()} if name else set()
    ends = set(re.findall(r"\.([a-z]{2,10})\b", (before + " " + after).lower()))
    same = longest = 1
    for a, b in zip(found, found[1:], strict=False):
        same = same + 1 if a == b else 1
        longest = max(longest, same)
    return [
        float(n), kind.count("d") / n, kind.count("u") / n, kind.count("l") / n, kind.count("m") / n,
        sum(a != b for a, b in zip(kind, kind[1:], strict=False)) / n,
        -sum(c / n * math.log2(c / n) for c in counts),
        sum(c in "0123456789abcdef" for c in low) / n,
        covered(low, words) / n,
        float(found.count("/") + found.count(".")), float(before[-1:] in ("/", "@", "\\") or "://" in before[-12:]),
        float(before[-1:] in ("\"", "'", "`") and after[:1] in ("\"", "'", "`")),
        float(bool(re.search(r"(?::=|=>|=|:)\s*[\"'`]?$", before))),
        float(any(w in own or any(w in o for o in own if len(w) > 3) for w in SECRET_WORDS)),
        float(any(w in parts for w in SECRET_WORDS)), float(any(w in parts for w in HARMLESS_WORDS)),
        float(any(e in ends for e in SETTINGS_FILES)), float(any(e in ends for e in BUILT_FILES)),
        float(longest), float(len(counts)) / n,
    ]


def candidates(text: bytes) -> Iterator[tuple[int, int, str, str, str]]:
    """(start, end, value, text before, text after), in order and apart from each other."""
    spans: list[tuple[int, int]] = []
    for m in NAMED.finditer(text):
        a, e = m.span(2)
        while e > a and text[e - 1 : e] in b")]}>.":  # marks that end a sentence or a call
            e -= 1
        if e - a >= NAMED_LENGTH:
            spans.append((a, e))
    for m in RUN.finditer(text):
        a, e = m.span()
        name = _NAME.match(text, a, e)
        if name and text[name.end() : e].strip(b"="):
            a = name.end()
        found = text[a:e]
        if e - a >= NAMED_LENGTH and (len(set(found)) > 9 or any(48 <= c < 58 for c in found)):
            spans.append((a, e))
    last = 0
    for a, e in sorted(spans, key=lambda s: (s[0], -s[1])):
        if a >= last:
            last = e
            yield a, e, text[a:e].decode(errors="replace"), text[max(0, a - NEAR) : a].decode(errors="ignore"), text[e : e + NEAR].decode(errors="ignore")


def sample_texts(n: int = TRAIN_FINDINGS, seed: int = 7) -> list[tuple[str, str, int]]:
    """(text, planted value, is_secret), half of them secrets, in the forms that files, settings, calls and prose have."""
    rnd = random.Random(seed)
    pick = lambda chars, k: "".join(rnd.choices(chars, k=k))
    hexes, alnum = "0123456789abcdef", string.ascii_letters + string.digits
    plain = "data user name file path code page site home index admin value class module main config server client error table image query field print local".split()
    word = lambda: pick("etaoinshrdlu", rnd.randint(2, 9))
    signs = [(' = "', '"'), ('="', '"'), (": ", ""), ("=", ""), (' : "', '"'), ("='", "'"), (" = ", ""), ('": "', '"'), (" := `", "`"), ("=", "")]
    shapes = [
        lambda: pick(hexes, rnd.choice([32, 40, 64])), lambda: pick(hexes, 40).upper(), lambda: pick(alnum, rnd.randint(20, 64)), lambda: pick(alnum + "+/", 40) + "=" * rnd.randint(0, 2),
        lambda: pick(string.ascii_uppercase, 4) + pick(string.ascii_uppercase + string.digits, 16), lambda: pick("abcdefghij", 3) + "_" + pick(alnum, 36),
        lambda: ".".join(pick(alnum + "-_", rnd.randint(20, 60)) for _ in range(3)),
        lambda: rnd.choice(plain).capitalize() + rnd.choice("!@#$%&*") + pick(string.digits, rnd.randint(2, 5)) + pick(alnum + "!@#$%&*", rnd.randint(2, 9)),
        lambda: pick(string.ascii_letters, rnd.randint(4, 8)) + pick(string.digits + "!@$%&*?", rnd.randint(4, 8)),
    ]
    harmless = [
        lambda: (pick(hexes, rnd.choice([32, 40, 64])), f"{rnd.choice(HARMLESS_WORDS)}{rnd.choice([' ', ': ', '='])}"),
        lambda: ("-".join(pick(hexes, m) for m in (8, 4, 4, 4, 12)), f"{rnd.choice(['uuid', 'id', 'guid'])}{rnd.choice([': ', '=', ' '])}"),
        lambda: ("/".join(rnd.choice(plain) + word() for _ in range(rnd.randint(3, 6))), rnd.choice(["http://", "/usr/lib/", "see "])),
        lambda: (rnd.choice("_-.").join(rnd.choice(plain) for _ in range(rnd.randint(3, 7))), f"{rnd.choice(SECRET_WORDS)}{rnd.choice([' = ', ': ', '='])}"),
        lambda: (rnd.choice(["x", "X", "0", "*", "-", "="]) * rnd.randint(8, 40), f"{rnd.choice(SECRET_WORDS)}{rnd.choice([' = ', '=', ': '])}"),
        lambda: (rnd.choice(["your", "my", "the", "some", "change"]) + rnd.choice("_-") + rnd.choice(SECRET_WORDS) + rnd.choice(["", "_here", "-here", "_" + word()]), f"{rnd.choice(SECRET_WORDS)}{rnd.choice([' = ', '=', ': '])}"),
        lambda: ("".join(word().capitalize() for _ in range(rnd.randint(4, 7))), ""),
        lambda: (word() + pick("etaoinshrdlu", rnd.randint(12, 18)), ""),
        lambda: (word() + pick("etaoinshrdlu", rnd.randint(8, 14)), f"{rnd.choice(SECRET_WORDS)}{rnd.choice([' = ', ': '])}"),
        lambda: (pick(string.digits, rnd.randint(16, 22)), ""),
        lambda: (f"mail{rnd.randint(0, 99)}.{rnd.choice(plain)}.{rnd.choice(['com', 'org', 'net'])}", word() + "@"),
        lambda: (f"{rnd.choice(plain)}.{rnd.choice(plain)}({word()})", f"{rnd.choice(SECRET_WORDS)} = "),
    ]
    out = []
    for k in range(n):
        filler, tail = " ".join(word() for _ in range(4)), " ".join(word() for _ in range(3))
        if rnd.random() < 0.25:
            filler = f"{rnd.choice(plain)}.{rnd.choice(SETTINGS_FILES if k % 2 else BUILT_FILES)} {filler}"
        if k % 2:
            name, (sign, end) = rnd.choice(SECRET_WORDS[:12]), rnd.choice(signs)
            name = rnd.choice([name, name.upper(), f"{rnd.choice(plain)}_{name}", f"{rnd.choice(plain)}_{name}".upper(), f"{name}_{rnd.choice(plain)}", "api_key"])
            value = rnd.choice(shapes)()
            out.append((f"{filler} {name}{sign}{value}{end} {tail}", value, 1))
        else:
            value, before = rnd.choice(harmless)()
            quote = rnd.choice(["", "", '"', "'"]) if before else ""
            out.append((f"{filler} {before}{quote}{value}{quote} {tail}", value, 0))
    return out


def sample_findings(n: int = TRAIN_FINDINGS, seed: int = 7) -> list[tuple[str, str, str, int]]:
    """Labelled findings (candidate, before, after, is_secret): what :func:`candidates` makes of the sample texts.

    A candidate that shares no character with the planted value is a false one.
    """
    out = []
    for text, value, secret in sample_texts(n, seed):
        raw = text.encode()
        at = raw.index(value.encode())
        for a, e, found, before, after in candidates(raw):
            out.append((found, before, after, int(secret and a < at + len(value.encode()) and at < e)))
    return out


class Forest:
    """Random forest of binary trees grown on bootstrap samples with random feature subsets, by Gini impurity."""

    def __init__(self, x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH, seed: int = 1):
        rng = np.random.default_rng(seed)
        self.trees = []
        for _ in range(trees):
            pick = rng.integers(0, len(x), len(x))
            self.trees.append(self._grow(x[pick], y[pick], depth, rng))

    def _grow(self, x: np.ndarray, y: np.ndarray, depth: int, rng: np.random.Generator):
        share = float(y.mean())
        if not depth or len(y) < 8 or share in (0.0, 1.0):
            return share
        best = (1e9, -1, 0.0)
        for f in rng.choice(x.shape[1], max(1, int(math.sqrt(x.shape[1])) + 1), replace=False):
            order = np.argsort(x[:, f], kind="stable")
            v, t = x[order, f], np.cumsum(y[order])
            cut = np.flatnonzero(v[1:] > v[:-1])
            if not len(cut):
                continue
            left, n, total = cut + 1.0, len(y), t[-1]
            p, q = t[cut] / left, (total - t[cut]) / (n - left)
            cost = left * p * (1 - p) + (n - left) * q * (1 - q)
            k = int(cost.argmin())
            if cost[k] < best[0]:
                best = (float(cost[k]), int(f), float((v[cut[k]] + v[cut[k] + 1]) / 2))
        if best[1] < 0:
            return share
        low = x[:, best[1]] <= best[2]
        return (best[1], best[2], self._grow(x[low], y[low], depth - 1, rng), self._grow(x[~low], y[~low], depth - 1, rng))

    def score(self, row: list[float]) -> float:
        total = 0.0
        for t in self.trees:
            while isinstance(t, tuple):
                t = t[2] if row[t[0]] <= t[1] else t[3]
            total += t
        return total / len(self.trees)


@lru_cache(maxsize=4)
def trained(findings: tuple[tuple[str, str, str, int], ...] | None = None, vocabulary: str | None = None) -> Forest:
    rows, words = list(findings) if findings is not None else sample_findings(), dictionary(vocabulary)
    return Forest(np.array([features(*r[:3], words) for r in rows]), np.array([r[3] for r in rows], float))


def scan(docs: DataFrame, findings: tuple[tuple[str, str, str, int], ...] | None = None, threshold: float = 0.5, vocabulary: str | None = None) -> DataFrame:
    """doc_id, start_byte, end_byte (exclusive, UTF-8), found, score, is_secret of each candidate in the whole texts.

    Null and empty texts have no candidate; rows that repeat give their findings again. The forest is grown on the driver
    from findings out of at most :data:`TRAIN_FINDINGS` generated texts, or those passed, and sent to the tasks (a few KB).
    ``vocabulary``: a tokenizer file, present on every executor, whose whole words are the dictionary.
    """
    forest = trained(findings, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = dictionary(vocabulary)
        for b in batches:
            rows = [(doc, a, e, found, forest.score(features(found, before, after, words))) for doc, text in zip(b.column(0).to_pylist(), utf8(b.column(1)), strict=True) for a, e, found, before, after in candidates(text)]
            if rows:
                types = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["doc_id", "start_byte", "end_byte", "found", "score"])

    out = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, run, "doc_id long, start_byte long, end_byte long, found string, score double")
    return out.withColumn("is_secret", F.col("score") >= threshold)
