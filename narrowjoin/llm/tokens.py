"""Token counts, encoding and decoding of whole documents with public tokenizer files."""

from __future__ import annotations

import hashlib
import re
import unicodedata
from array import array
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Regex, normalizers, pre_tokenizers

from narrowjoin.llm.bpe import Backtracker, Vocabulary, merge_count
from narrowjoin.llm.common import mapped, utf8

#: White space as the tokenizer files' patterns have it, as a set of a regular expression (fixed values).
SPACE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: Pre-token patterns, fixed by the tokenizer files; L and N stand for letters and numbers, S for white space.
BYTE_LEVEL = "'s|'t|'re|'ve|'m|'ll|'d| ?[L]+| ?[N]+| ?[^SLN]+|[S]+(?![^S])|[S]+"
WORD_LEVEL = "'s|'t|'re|'ve|'m|'ll|'d|[L]+|[N]|[^SLN]+"
#: The same over characters of :func:`plain` texts, by short sets; the order of exclusive choices differs.
BYTE_LEVEL_PLAIN = re.compile(r" ?[^\W\d_]+|'(?:s|t|re|ve|m|ll|d)| ?[0-9]+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
WORD_LEVEL_PLAIN = re.compile(r"[^\W\d_]+|'(?:s|t|re|ve|m|ll|d)|[0-9]|(?:[^\s\w]|_)+")
#: Pre-tokens whose results a worker keeps in each of two generations (about 25 MB each); results don't depend on it.
CACHE = 120_000
#: Longer pre-tokens are not kept.
CACHED_LENGTH = 40
#: Code points from here on have no character in any version of the standard but tags and private use.
PLANES = 0x40000
_known = {chr(c): chr(c) in "\t\n\x0b\x0c\r" or chr(c).isprintable() for c in range(128)}


def plain(text: str) -> bool:
    """Only ASCII without control characters, and letters: there short sets of the standard engine agree with every class."""
    for c in set(text):
        known = _known.get(c)
        if known is None:
            known = _known[c] = unicodedata.category(c)[0] == "L" and c.isalpha()
        if not known:
            return False
    return True


@lru_cache(maxsize=2)
def members(kind: str) -> str:
    """Letters (L) or numbers (N) as ranges of a set.

    Characters that Python's tables know have one class in all later versions; the tokenizers library is asked about
    the code points that they do not know, as its tables may be of another version.
    """
    have, unknown = [], []
    for c in range(PLANES):
        category = unicodedata.category(chr(c))
        if category[0] == kind:
            have.append(c)
        elif category == "Cn":
            unknown.append(c)
    found = pre_tokenizers.Split(Regex(rf"\p{{{kind}}}+"), "removed", invert=True).pre_tokenize_str("".join(map(chr, unknown)))
    at = np.array(sorted(have + [unknown[k] for _, (a, b) in found for k in range(a, b)]))
    cuts = np.flatnonzero(np.r_[True, np.diff(at) > 1, True])
    return "".join(f"\\U{at[a]:08x}-\\U{at[b - 1]:08x}" for a, b in zip(cuts[:-1], cuts[1:], strict=True))


@lru_cache(maxsize=2)
def pattern(text: str) -> re.Pattern:
    """A pre-token pattern with its sets written out."""
    return re.compile(re.sub("[SLN]", lambda m: SPACE if m[0] == "S" else members(m[0]), text))


@lru_cache(maxsize=1)
def _library_form():  # noqa: ANN202
    return normalizers.Sequence([normalizers.NFC(), normalizers.Lowercase()])


def normal(text: str) -> str:
    """Composed and in lower case, as the word-level file has it; white space is left to the pattern."""
    if text.isascii():
        return text.lower()
    if not plain(text) and any(unicodedata.category(c) == "Cn" for c in set(text)):
        return _library_form().normalize_str(text)  # characters newer than Python's tables
    return unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()  # lower case of a character alone, not by its place


class Memo(dict):
    """Results by pre-token in two generations: when the younger is full it takes the place of the older."""

    def __init__(self, make: Callable[[str], object]):
        self.make, self.older = make, {}

    def __missing__(self, key: str):
        value = self.older.get(key)
        if value is None:
            value = self.make(key)
        if len(key) <= CACHED_LENGTH:
            if len(self) >= CACHE:
                self.older = dict(self)
                self.clear()
            self[key] = value
        return value


def pieces(text: str, added: list[str]) -> Iterator[tuple[str, bool]]:
    """The text cut at added tokens; True marks one of these."""
    if not any(a in text for a in added):
        yield text, False
        return
    for k, part in enumerate(re.split("(" + "|".join(re.escape(a) for a in sorted(added, key=len, reverse=True)) + ")", text)):
        if part:
            yield part, bool(k % 2)


def byte_level(text: str) -> list[str]:
    return (BYTE_LEVEL_PLAIN if plain(text) else pattern(BYTE_LEVEL)).findall(text)


class Counter:
    """Tokens of a text by heap merging; no identifiers."""

    def __init__(self, path: str):
        self.vocabulary = v = Vocabulary(path)
        self.added = list(v.added)
        if v.suffix:
            raise ValueError("a byte-level vocabulary is wanted")
        ranks, first = v.ranks
        self.count_of = Memo(lambda piece: merge_count(list(piece.encode()), ranks, first))

    def count(self, text: str) -> int:
        total = 0
        for part, special in pieces(text, self.added):
            total += 1 if special else sum(map(self.count_of.__getitem__, byte_level(part)))
        return total


class Codec:
    """Text to ids by the backtracking encoder, ids to text by the offset table."""

    def __init__(self, path: str):
        self.vocabulary = v = Vocabulary(path)
        encoder = Backtracker(v)
        self.added = v.added
        self.ids_of = Memo(lambda piece: tuple(encoder.encode(v.word(piece))))
        written = v.written
        size = max(written) + 1
        #: All tokens' bytes one after another; token i lies from offsets[i] to offsets[i + 1].
        self.bytes = b"".join(written.get(i, b"") for i in range(size))
        self.offsets = np.cumsum([0, *(len(written.get(i, b"")) for i in range(size))])
        self.token_bytes = [self.bytes[a:b] for a, b in zip(self.offsets[:-1].tolist(), self.offsets[1:].tolist(), strict=True)]

    def pretokens(self, text: str) -> list[str]:
        if not self.vocabulary.suffix:
            return byte_level(text)
        text = normal(text)
        return (WORD_LEVEL_PLAIN if plain(text) else pattern(WORD_LEVEL)).findall(text)

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        for part, special in pieces(text, list(self.added)):
            if special:
                ids.append(self.added[part])
            else:
                for x in map(self.ids_of.__getitem__, self.pretokens(part)):
                    ids += x
        return ids

    def decode(self, ids: list[int]) -> bytes:
        out = (b" " if self.vocabulary.spaced else b"").join(map(self.token_bytes.__getitem__, ids))
        return out if self.vocabulary.spaced else out.decode(errors="replace").encode()


@lru_cache(maxsize=2)
def counter(path: str) -> Counter:
    return Counter(path)


@lru_cache(maxsize=2)
def codec(path: str) -> Codec:
    return Codec(path)


def count_tokens(docs: DataFrame, path: str, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row; null text counts as empty (0 tokens), a null id stays null.

    ``path``: a byte-level tokenizer file, present on every executor. Rows are counted alone, so repeated rows agree;
    other columns are not read.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path).count
        for b in batches:
            texts = utf8(b.column(1))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(map(len, texts), pa.int64()), pa.array([count(t.decode()) for t in texts], pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    out = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, run, "doc_id long, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, token_ids (array<int>) for each row; null text gives an empty array."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        to_ids = codec(path).encode
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([to_ids(t.decode()) for t in utf8(b.column(1))], pa.list_(pa.int32()))], names=["doc_id", "token_ids"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, run, "doc_id long, token_ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text for each row of (doc_id, token_ids); a null array decodes to the empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        to_text = codec(path).decode
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([to_text(x or []).decode() for x in b.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long"), "token_ids").transform(mapped, run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 (and token_ids): :func:`encode`, then :func:`decode`, with only the digests leaving the task.

    Null text counts as empty; each row is taken alone.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both = codec(path)
        names = [str(i) for i in range(len(both.token_bytes))]
        for b in batches:
            rows, kept = [], []
            for text in utf8(b.column(1)):
                ids = both.encode(text.decode())
                if with_ids:
                    kept.append(array("i", ids))
                rows.append((len(ids), hashlib.sha256(" ".join(map(names.__getitem__, ids)).encode()).hexdigest(), hashlib.sha256(both.decode(ids)).hexdigest()))
            n, sha, back = zip(*rows, strict=True) if rows else ((), (), ())
            cols = [b.column(0), pa.array(n, pa.int64()), pa.array(sha, pa.string()), pa.array(back, pa.string())]
            if with_ids:
                flat = np.frombuffer(b"".join(x.tobytes() for x in kept), np.int32)
                cols.append(pa.ListArray.from_arrays(pa.array(np.cumsum([0, *n]), pa.int32()), pa.array(flat, pa.int32())))
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "token_ids"][: len(cols)])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", token_ids array<int>" * with_ids)
