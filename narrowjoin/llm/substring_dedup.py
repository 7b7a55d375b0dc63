"""Passages that repeat across documents, by prefix-partitioned suffix trees over words.

A repeat is a window of ``length`` consecutive words that also starts in a document with a smaller id. Windows are the
suffixes of a document, as far as they reach.

1. *Anchors.* Of the runs of ``prefix`` words inside a window, the leftmost with the smallest hash is its anchor; equal
   windows have equal anchors at equal places. So windows are told apart only among those of one run, and a run that one
   document alone has holds no repeat. Neighbouring windows mostly have one anchor: together they are a *member*, the words
   from the first of them to the end of the last.
2. *Leaves.* Members of the same words are one leaf, by map-side aggregation. A leaf of several documents is itself a node
   deeper than the window: all but its smallest document lose all its windows.
3. *Prefix partitions.* The leaves of one run are a partition. One with more than ``group`` leaves is dealt anew by the
   prefixes of its suffixes, and a partition that is still too large by longer prefixes, a few words at a time
   (:func:`ladder`), until it fits into memory. A prefix that one document alone has ends there. One that has grown to the
   window's length is a node of that depth, whatever hangs below it.
4. *Trees.* Each partition's suffixes, to the ends of their members and so beyond the window, make a suffix tree. A node
   of depth ``length`` or more is a repeat: all suffixes below it but those of its smallest document go.
5. Removed windows are brought together for each document, and words under them are taken out.

Words are compared by 64-bit codes, prefixes by 64-bit hashes and those of a window's length by 128 bits.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import grouped, mapped, stage, utf8
from narrowjoin.llm.hashing import BASES, window_hashes, word_codes

LENGTH, PREFIX = 50, 25
#: Members whose suffixes one task holds in a tree: about 40 MB of words and their table at these lengths.
GROUP = 2048
#: Words by which prefixes grow, as a share of what lies between PREFIX and LENGTH.
STEPS = 5
#: Bytes of members that a task hands on at once.
FLUSH = 8 << 20
_MEMBER = "run long, doc_id long, digest long, first int, last int, codes binary"


def anchors(codes: np.ndarray, length: int, prefix: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each anchor its place, the hash of its run, and the first and last window start that has it."""
    runs = window_hashes(codes, prefix)
    span = length - prefix + 1
    if len(runs) < span:
        none = np.zeros(0, np.int64)
        return none, runs[:0], none, none
    views = np.lib.stride_tricks.sliding_window_view(runs, span)
    at = np.arange(len(views)) + views.argmin(axis=1)
    first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
    last = np.r_[first[1:], len(at)] - 1
    return at[first], runs[at[first]], first, last


def _spans(codes: np.ndarray, lo: np.ndarray, hi: np.ndarray, at: np.ndarray, base: int) -> np.ndarray:
    """A hash of the words from lo to hi, and of the anchor's place in them, by differences of prefix hashes."""
    with np.errstate(over="ignore"):
        power = np.multiply.accumulate(np.full(len(codes) + 1, np.uint64(base | 1)))
        total = np.r_[np.uint64(0), np.add.accumulate(codes * power[:-1])]
        # bring every span to the same power: multiply by what the later starts already have
        inverse = np.uint64(pow(base | 1, -1, 1 << 64))
        down = np.multiply.accumulate(np.r_[np.uint64(1), np.full(len(codes), inverse)])
        h = (total[hi] - total[lo]) * down[lo]
        return h + (at - lo).astype(np.uint64) * np.uint64(0x632BE59BD9B4E019) + (hi - lo).astype(np.uint64) * np.uint64(0x2545F4914F6CDD1D)


def _marks(length: int, prefix: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            parts: list[tuple[np.ndarray, ...]] = []
            for doc, digest, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), utf8(b.column(2)), strict=True):
                codes = word_codes(text.split())
                at, runs, first, last = anchors(codes, length, prefix)
                if len(at):
                    words = _spans(codes, first, last + length, at, BASES[1])
                    parts.append((runs.view(np.int64), words.view(np.int64), np.full(len(at), doc), np.full(len(at), digest), first.astype(np.int32), last.astype(np.int32)))
            if parts:
                cols = [np.concatenate(c) for c in zip(*parts, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["run", "words", "doc_id", "digest", "first", "last"])

    return run


def _rows_out(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["run", "doc_id", "digest", "first", "last", "codes"])


def _contents(length: int):
    """Members with the codes of their words, handed on whenever :data:`FLUSH` bytes have come together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, held = [], 0
        for b in batches:
            for k, text in enumerate(utf8(b.column(2))):
                doc, digest = b.column(0)[k].as_py(), b.column(1)[k].as_py()
                raw = word_codes(text.split()).byteswap().tobytes()
                for m in b.column(3)[k].as_py():
                    first, last = m["first"], m["last"]
                    rows.append((m["run"], doc, digest, first, last, raw[8 * first : 8 * (last + length)]))
                    held += len(rows[-1][5])
                    if held >= FLUSH:
                        yield _rows_out(rows)
                        rows, held = [], 0
        if rows:
            yield _rows_out(rows)

    return run


def ladder(length: int, prefix: int) -> list[int]:
    """Lengths that prefixes grow through, the window's last."""
    step = max(1, (length - prefix) // STEPS)
    return [*range(prefix, length, step), length]


def _prefixes(length: int, lengths: list[int]):
    """One row for each suffix of a member, with the hashes of its prefixes; the last length has two."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            parts = []
            for r, doc, digest, first, last, codes in zip(*(b.column(k).to_pylist() for k in range(6)), strict=True):
                words = np.frombuffer(codes, ">u8").astype(np.uint64)
                n = last - first + 1
                hashes = [window_hashes(words, m)[:n].view(np.int64) for m in lengths] + [window_hashes(words, length, BASES[1])[:n].view(np.int64)]
                parts.append((np.full(n, r), np.full(n, doc), np.full(n, digest), np.full(n, first, np.int32), np.arange(first, last + 1, dtype=np.int32), *hashes))
            if parts:
                cols = [np.concatenate(c) for c in zip(*parts, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["run", "doc_id", "digest", "first", "start", *(f"p{k}" for k in range(len(lengths) + 1))])

    return run


class SuffixTree:
    """Suffix tree of suffixes over symbols of eight bytes, each as long as it is.

    ``nodes`` lists the internal nodes as (depth in symbols, from, to): places in the sorted list of suffixes, children
    before parents. It is built from sorted suffixes and their common prefixes with a stack of open nodes, so a node is
    written when its last suffix has been seen.
    """

    def __init__(self, suffixes: list[bytes]):
        self.order = sorted(range(len(suffixes)), key=suffixes.__getitem__)
        self.nodes: list[tuple[int, int, int]] = []
        open_: list[tuple[int, int]] = []
        for k, d in enumerate([*self._shared(suffixes), 0]):
            start = k
            while open_ and open_[-1][0] > d:
                deep, start = open_.pop()
                self.nodes.append((deep, start, k + 1))
            if d and (not open_ or open_[-1][0] < d):
                open_.append((d, start))

    def _shared(self, suffixes: list[bytes], block: int = 4096) -> list[int]:
        """Symbols that neighbours in the order have in common, over tables of bounded size."""
        out: list[int] = []
        for at in range(0, len(self.order) - 1, block):
            rows = [suffixes[k] for k in self.order[at : at + block + 1]]
            sizes = np.array([len(r) for r in rows]) // 8
            wide = int(sizes.max())
            table = np.frombuffer(b"".join(r.ljust(8 * wide, b"\0") for r in rows), np.uint64).reshape(len(rows), wide)
            differ = table[1:] != table[:-1]
            found = np.where(differ.any(axis=1), differ.argmax(axis=1), wide)
            out += np.minimum(found, np.minimum(sizes[1:], sizes[:-1])).tolist()
        return out

    def deep(self, depth: int) -> list[tuple[int, int, int]]:
        """The highest nodes of at least ``depth`` symbols; none of them lies below another."""
        out: list[tuple[int, int, int]] = []
        for node in reversed(self.nodes):  # parents come first, from the last suffixes to the first
            if node[0] >= depth and not (out and out[-1][1] <= node[1] and node[2] <= out[-1][2]):
                out.append(node)
        return out


def _ranges(found: list[tuple[int, int, int]]) -> list[tuple[int, int, int, int]]:
    """Consecutive starts of one row as a range."""
    out: list[list[int]] = []
    for doc, digest, start in sorted(set(found)):
        if out and out[-1][0] == doc and out[-1][1] == digest and out[-1][3] == start - 1:
            out[-1][3] = start
        else:
            out.append([doc, digest, start, start])
    return [tuple(r) for r in out]


def _trees(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = 8 * length
        for t in grouped(batches, ["run"]):
            runs = t.column("run").to_numpy()
            cuts = np.flatnonzero(np.r_[True, runs[1:] != runs[:-1], True]).tolist()
            out: list[tuple[int, int, int, int]] = []
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if b - a < 2:
                    continue
                part = t.slice(a, b - a)
                owner, suffixes = [], []
                for doc, digest, first, c in zip(*(part.column(x).to_pylist() for x in ("doc_id", "digest", "first", "codes")), strict=True):
                    for s in range(0, len(c) - size + 1, 8):
                        owner.append((doc, digest, first + s // 8))
                        suffixes.append(c[s:])
                tree = SuffixTree(suffixes)
                gone: list[tuple[int, int, int]] = []
                for _, x, y in tree.deep(length):
                    held = [owner[k] for k in tree.order[x:y]]
                    least = min(h[0] for h in held)
                    gone += [h for h in held if h[0] > least]
                out += _ranges(gone)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, ty) for c, ty in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.int32(), pa.int32()), strict=True)], names=["doc_id", "digest", "first", "last"])

    return run


def _rows(docs: DataFrame) -> DataFrame:
    """doc_id, digest, text: the digest tells rows that repeat an id with another text apart."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.col("text").cast("string")).alias("digest"), F.col("text").cast("string").alias("text"))


def _in_trees(members: DataFrame, length: int) -> DataFrame:
    """Ranges that the trees of the partitions in column ``run`` take out."""
    dealt = members.select("run", "doc_id", "digest", "first", "codes").repartition("run").sortWithinPartitions("run")
    return mapped(dealt, _trees(length), "doc_id long, digest long, first int, last int", text=4)


def _split(members: DataFrame, length: int, prefix: int, group: int) -> list[DataFrame]:
    """The same for members of partitions that no task can hold: their suffixes are dealt by longer and longer prefixes."""
    lengths = ladder(length, prefix)
    top = len(lengths)
    hashes = ", ".join(f"p{k} long" for k in range(top + 1))
    open_ = stage(mapped(members, _prefixes(length, lengths), f"run long, doc_id long, digest long, first int, start int, {hashes}", text=5), "prefixes")
    out: list[DataFrame] = []
    for k in range(top - 1):
        sizes = stage(open_.groupBy(f"p{k}").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo <> hi").select(F.col(f"p{k}").alias("prefix"), "n"), "prefix-sizes")
        shared = stage(open_.join(sizes, F.col(f"p{k}") == F.col("prefix")).drop("prefix"), "shared-prefixes")
        fits = shared.where(F.col("n") <= group).select(F.col(f"p{k}").alias("part"), "run", "doc_id", "digest", "first", "start")
        if not fits.isEmpty():
            words = F.expr("substring(codes, 8 * (start - first) + 1)")
            out.append(_in_trees(fits.join(members, ["run", "doc_id", "digest", "first"]).select(F.col("part").alias("run"), "doc_id", "digest", F.col("start").alias("first"), words.alias("codes")), length))
        open_ = shared.where(F.col("n") > group).drop("n")
        if open_.isEmpty():
            return out
    nodes = stage(open_.groupBy(f"p{top - 1}", f"p{top}").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least <> most").select(F.col(f"p{top - 1}").alias("w1"), F.col(f"p{top}").alias("w2"), "least"), "window-nodes")
    below = open_.join(nodes, (F.col(f"p{top - 1}") == F.col("w1")) & (F.col(f"p{top}") == F.col("w2"))).where("doc_id > least")
    out.append(below.select("doc_id", "digest", F.col("start").alias("first"), F.col("start").alias("last")))
    return out


def repeats(docs: DataFrame, length: int = LENGTH, prefix: int = PREFIX, group: int = GROUP) -> DataFrame:
    """doc_id, digest, first, last: starts of windows (a range, both ends included) that a smaller doc_id also has.

    Rows with a null doc_id or fewer than ``length`` words have none and give none to others.
    """
    rows = _rows(docs).where("doc_id is not null")
    marks = stage(mapped(rows, _marks(length, prefix), "run long, words long, doc_id long, digest long, first int, last int", text=2), "anchors")
    # each aggregate that is joined back is written first: both sides of the join then come from plain exchanges, and Spark
    # can split the rows of a run that very many documents have
    common = stage(marks.groupBy("run").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo <> hi").select("run"), "common-runs")
    shared = stage(marks.join(common, "run"), "shared-anchors")
    leaves = stage(shared.groupBy("run", "words").agg(F.min("doc_id").alias("least")), "leaves")
    known = stage(shared.join(leaves, ["run", "words"]).select("run", "doc_id", "digest", "first", "last", (F.col("doc_id") > F.col("least")).alias("again")), "known-anchors")
    forks = stage(leaves.groupBy("run").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "forks")
    found = [known.where("again").select("doc_id", "digest", "first", "last")]
    need = known.where("not again").join(forks, "run").groupBy("doc_id", "digest").agg(F.collect_list(F.struct("run", "first", "last")).alias("members"))
    members = stage(mapped(rows.join(need, ["doc_id", "digest"]).select("doc_id", "digest", "text", "members"), _contents(length), _MEMBER, text=2), "members")
    large = stage(forks.where(F.col("n") > group).select("run"), "large-runs")
    if large.isEmpty():
        found.append(_in_trees(members, length))
    else:
        found.append(_in_trees(members.join(large, "run", "left_anti"), length))
        found += _split(stage(members.join(large, "run", "left_semi"), "large-members"), length, prefix, group)
    out = found[0]
    for f in found[1:]:
        out = out.union(f)
    return out


def _taken(length: int, ranges: list[dict] | None, n: int) -> np.ndarray:
    cover = np.zeros(n + 1, np.int32)
    for r in ranges or ():
        cover[r["first"]] += 1
        cover[min(r["last"] + length, n)] -= 1
    return np.cumsum(cover[:-1]) > 0


def with_ranges(docs: DataFrame, length: int = LENGTH, prefix: int = PREFIX, group: int = GROUP) -> DataFrame:
    """doc_id, text, ranges (array of first, last; null where nothing repeats, no longer than the text) of each row."""
    found = stage(repeats(docs, length, prefix, group), "repeats")
    lists = found.groupBy("doc_id", "digest").agg(F.collect_list(F.struct("first", "last")).alias("ranges")).select(F.col("doc_id").alias("r_id"), F.col("digest").alias("r_digest"), "ranges")
    rows = _rows(docs)
    return rows.join(lists, (F.col("doc_id") == F.col("r_id")) & (F.col("digest") == F.col("r_digest")), "left").select("doc_id", "text", "ranges")


def removals(docs: DataFrame, length: int = LENGTH, prefix: int = PREFIX, group: int = GROUP) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for each row; null text has no words, and a null doc_id loses none.

    Rows that repeat a doc_id and text get equal results (an equal id is not a smaller one).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for k, text in enumerate(utf8(b.column(1))):
                words = text.split()
                gone, kept, ranges = 0, words, b.column(2)[k].as_py()
                if ranges:
                    taken = _taken(length, ranges, len(words))
                    gone = int(taken.sum())
                    kept = [w for w, t in zip(words, taken.tolist(), strict=True) if not t]
                out.append((len(words), gone, hashlib.sha256(b" ".join(kept)).hexdigest()))
            n, gone, sha = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return mapped(with_ranges(docs, length, prefix, group), run, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def without_repeats(docs: DataFrame, length: int = LENGTH, prefix: int = PREFIX, group: int = GROUP) -> DataFrame:
    """doc_id, text: the kept words joined by one space."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for k, text in enumerate(utf8(b.column(1))):
                words = text.split()
                taken = _taken(length, b.column(2)[k].as_py(), len(words)).tolist()
                out.append(b" ".join(w for w, t in zip(words, taken, strict=True) if not t).decode())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], names=["doc_id", "text"])

    return mapped(with_ranges(docs, length, prefix, group), run, "doc_id long, text string")


def passages(docs: DataFrame, length: int = LENGTH, prefix: int = PREFIX, group: int = GROUP) -> DataFrame:
    """doc_id, first_word, n_words, passage: each longest stretch of words that repeated windows cover; rows without one have none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for k, text in enumerate(utf8(b.column(1))):
                words = text.split()
                taken = _taken(length, b.column(2)[k].as_py(), len(words))
                edges = np.flatnonzero(np.diff(np.r_[0, taken.astype(np.int8), 0])).reshape(-1, 2)
                out += [(b.column(0)[k].as_py(), int(x), int(y - x), b" ".join(words[x:y]).decode()) for x, y in edges]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True)], names=["doc_id", "first_word", "n_words", "passage"])

    return mapped(with_ranges(docs, length, prefix, group).where("ranges is not null"), run, "doc_id long, first_word long, n_words long, passage string")
