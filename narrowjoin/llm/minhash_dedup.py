"""Near-duplicate documents: SuperMinHash signatures, banding, verification on the full sets, union-find grouping.

1. Each document becomes the set of its distinct five-word shingles (64-bit hashes), a 128-bit key of the set and a
   SuperMinHash signature, hashed band by band.
2. Documents with the same set are one class, by map-side aggregation; only class representatives go on.
3. Representatives that share a band are a bucket; buckets of the same members in several bands are one. Each member is
   verified on the full sets against the bucket's smallest, its hub. Only verified links are ever followed.
4. A bucket whose members are not all connected by these links is compared in full: its members are dealt to classes of
   size, as a link needs sizes that differ by a bounded factor, and classes to blocks; each pair of blocks of one class or
   of neighbouring ones is a group of bounded size, in which intersections of all pairs come from a product of incidence
   matrices, and only a spanning forest of the links leaves it.
5. Connected parts of the verified links are the components, by star contraction over tables.

With 40 bands of 7 rows a pair at similarity 0.85 shares no band with probability 2e-7, at 0.80 with 8e-5 (and less above).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh128_intdigest

from narrowjoin.llm.common import fresh, grouped, mapped, sent_if_few, stage, utf8
from narrowjoin.llm.hashing import mix, window_hashes, word_codes

WORDS, BANDS, ROWS = 5, 40, 7
#: Links: 100 * intersection >= PERCENT * union. The contract of op5_minhash_dedup; the pipeline's stage passes its own.
PERCENT = 85
#: Members of a block; a group holds two blocks, so its memory is bounded by this and the length of texts.
BLOCK = 128
#: Members that one task verifies against its copy of a hub.
SHARE = 2048
_STEP = np.uint64(0x9E3779B97F4A7C15)


def shingles(text: bytes, width: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the shingles; A-Z count as a-z. Fewer words than the width make one shingle, no words none."""
    codes = word_codes(text.lower().split())
    if not len(codes):
        return codes
    return np.unique(window_hashes(codes, min(width, len(codes)), 0x9E3779B97F4A7C15 if len(codes) >= width else 0xC2B2AE3D27D4EB4F + 2 * len(codes)))


def superminhash(elements: np.ndarray, size: int) -> np.ndarray:
    """Signature of a non-empty set of 64-bit hashes.

    Each element walks through its own random permutation of the registers and offers, at step j, a value in [j, j + 1):
    ranks of one element are correlated over the registers, which lowers the variance against independent minima. Once
    every register is below j, no later step can win, so most elements stop after a few. Elements walk side by side.
    """
    if len(elements) <= 100:
        return _one_by_one(elements, size)
    h = np.full(size, np.inf)
    with np.errstate(over="ignore"):
        for at in range(0, len(elements), 1024):
            x = elements[at : at + 1024]
            rows = np.arange(len(x))
            places = None
            for j in range(size):
                if h.max() < j:
                    break
                z = mix(x + np.uint64(j + 1) * _STEP)
                k = j + ((z & np.uint64(0xFFFFFFFF)) * np.uint64(size - j) >> np.uint64(32)).astype(np.int64)
                value = (z >> np.uint64(32)).astype(np.float64) * 2.0**-32 + j
                if places is None:
                    places = np.empty((len(x), size), np.int16)
                    places[:] = np.arange(size, dtype=np.int16)
                to = places[rows, k]
                places[rows, k] = places[rows, j]
                np.minimum.at(h, to, value)
    return h


def _one_by_one(elements: np.ndarray, size: int) -> np.ndarray:
    """The same for few elements, which walk far: scalar steps over random numbers drawn in advance."""
    h, open_ = [np.inf] * size, size
    places = [list(range(size)) for _ in elements]
    for start in range(0, size, 32):
        steps = np.arange(start, min(start + 32, size), dtype=np.uint64)
        with np.errstate(over="ignore"):
            z = mix(elements[None, :] + (steps[:, None] + np.uint64(1)) * _STEP)
        ks = (steps[:, None] + ((z & np.uint64(0xFFFFFFFF)) * (np.uint64(size) - steps[:, None]) >> np.uint64(32))).tolist()
        values = ((z >> np.uint64(32)).astype(np.float64) * 2.0**-32 + steps[:, None].astype(np.float64)).tolist()
        for at, (row_k, row_v) in enumerate(zip(ks, values, strict=True)):
            j = start + at
            if not open_ and max(h) < j:
                return np.array(h)
            for p, k, v in zip(places, row_k, row_v, strict=True):
                to = p[k]
                p[k] = p[j]
                if v < h[to]:
                    open_ -= h[to] == np.inf
                    h[to] = v
    return np.array(h)


def band_keys(signature: np.ndarray, bands: int, rows: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        acc = np.arange(bands, dtype=np.uint64)
        for column in signature.view(np.uint64).reshape(bands, rows).T:
            acc = mix(acc * _STEP + column)
    return acc.view(np.int64)


def signatures(docs: DataFrame, width: int = WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, set_hi, set_lo (128 bits of the set), bands (array<long>, empty for the empty set)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            size, hi, lo, keys = [], [], [], []
            for text in utf8(b.column(1)):
                s = shingles(text, width)
                key = xxh128_intdigest(s.tobytes())
                size.append(len(s))
                hi.append((key >> 64) - (1 << 63))
                lo.append((key & (2**64 - 1)) - (1 << 63))
                keys.append(band_keys(superminhash(s, bands * rows), bands, rows) if len(s) else [])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(size, pa.int64()), pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.array(keys, pa.list_(pa.int64()))], names=["doc_id", "n_shingles", "set_hi", "set_lo", "bands"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, run, "doc_id long, n_shingles long, set_hi long, set_lo long, bands array<long>")


def connected(edges: DataFrame, name: str) -> DataFrame:
    """node, root (smallest node of its part) of each node in ``edges`` (a, b); every node of an edge has one row.

    Alternating star contraction: nodes hang their larger neighbours on the smallest one, then their smaller neighbours.
    Rounds grow with the logarithm of the longest path, each round is a written table, and nothing but two sums leaves
    the executors.
    """
    now = stage(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), f"{name}-0")
    seen = None
    for turn in range(1, 64):
        both = now.union(now.select("b", "a"))
        # written, so that both sides of the join come from exchanges and Spark can split a hub with very many neighbours
        small = stage(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m")), f"{name}-least-{turn}")
        hung = both.join(small, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        least = hung.groupBy("a").agg(F.min("b").alias("m"))
        now = stage(hung.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b").distinct(), f"{name}-{turn}")
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    else:
        raise RuntimeError("star contraction did not settle")
    roots = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots.union(roots.select(F.col("root").alias("node"), "root").distinct())


def links(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Places (i, j), i in ``left`` and j in ``right``, whose sets link. Counts are exact: 0/1 products in float32 stay below 2**24."""
    sizes = np.array([len(s) for s in sets], np.int64)
    which, column = np.unique(np.concatenate(sets), return_inverse=True)
    row = np.repeat(np.arange(len(sets)), sizes)
    often = np.bincount(column, minlength=len(which)) > 1
    keep = often[column]
    new = np.cumsum(often) - 1
    row, column = row[keep], new[column[keep]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    both = np.zeros((len(left), len(right)))
    where_l, where_r = np.full(len(sets), -1), np.full(len(sets), -1)
    where_l[left], where_r[right] = np.arange(len(left)), np.arange(len(right))
    wide = 8192
    for at in range(0, int(often.sum()), wide):
        a, b = np.searchsorted(column, (at, at + wide))
        r, c = row[a:b], column[a:b] - at
        width = int(c.max()) + 1 if len(c) else 0
        one, two = np.zeros((len(left), width), np.float32), np.zeros((len(right), width), np.float32)
        l, m = where_l[r], where_r[r]
        one[l[l >= 0], c[l >= 0]] = 1
        two[m[m >= 0], c[m >= 0]] = 1
        both += one @ two.T
    union = sizes[left][:, None] + sizes[right][None, :] - both
    i, j = np.nonzero((100 * both >= percent * union) & (both > 0))
    return [(x, y) for x, y in zip(left[i].tolist(), right[j].tolist(), strict=True) if x != y]


def forest(n: int, pairs: list[tuple[int, int]]) -> list[int]:
    """Union-find: the smallest place linked with each place."""
    up = list(range(n))

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for x, y in pairs:
        a, b = top(x), top(y)
        if a != b:
            up[max(a, b)] = min(a, b)
    return [top(x) for x in range(n)]


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Do two sets (sorted, distinct) link?"""
    if not len(a) or not len(b) or 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = np.concatenate((a, b))
    both.sort(kind="stable")
    same = int((both[1:] == both[:-1]).sum())
    return same > 0 and 100 * same >= percent * (len(a) + len(b) - same)


def _against_hubs(width: int, percent: int):
    """Rows sorted so that a hub comes before its members; one hub's set is held, members pass by."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hub, its = None, np.zeros(0, np.uint64)
        for b in batches:
            out_a, out_b = [], []
            for h, node, is_hub, text in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), b.column(3).to_pylist(), utf8(b.column(4)), strict=True):
                s = shingles(text, width)
                if is_hub:
                    hub, its = h, s
                elif h == hub and linked(its, s, percent):
                    out_a.append(node)
                    out_b.append(h)
            if out_a:
                yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["a", "b"])

    return run


def _verified(width: int, percent: int):
    """Groups of two blocks (sides 0 and 1; a group of one block has side 2 alone): the spanning forest of their links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in grouped(batches, ["group"]):
            group, side, node = (t.column(c).to_numpy() for c in ("group", "side", "node"))
            texts = t.column("text").combine_chunks()
            cuts = np.flatnonzero(np.r_[True, group[1:] != group[:-1], True])
            out_a, out_b = [], []
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                order = a + np.argsort(node[a:b], kind="stable")
                held = utf8(texts.slice(a, b - a))
                sets = [shingles(held[k - a], width) for k in order]
                left, right = np.flatnonzero(side[order] != 1), np.flatnonzero(side[order] != 0)
                root = forest(len(sets), links(sets, left, right, percent))
                for k, r in enumerate(root):
                    if r != k:
                        out_a.append(node[order[k]])
                        out_b.append(node[order[r]])
            if out_a:
                yield pa.RecordBatch.from_arrays([pa.array(out_a, pa.int64()), pa.array(out_b, pa.int64())], names=["a", "b"])

    return run


def hub_links(pairs: DataFrame, texts: DataFrame, width: int, percent: int, share: int = SHARE) -> DataFrame:
    """The pairs (node, hub) that link. A hub with very many members is copied, once for each ``share`` of them."""
    shares = stage(pairs.groupBy("hub").agg(F.ceil(F.count(F.lit(1)) / share).cast("int").alias("shares")), "hub-shares")
    dealt = pairs.join(shares, "hub").select("hub", F.pmod(F.xxhash64("node"), F.col("shares")).cast("int").alias("part"), "node", F.lit(False).alias("is_hub"))
    hubs = shares.select("hub", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)).alias("part"), F.col("hub").alias("node"), F.lit(True).alias("is_hub"))
    # written, so that Spark can split the copies of a hub when its text is joined
    wanted = stage(dealt.union(hubs), "hub-members")
    rows = wanted.join(texts.hint("merge"), "node").select("hub", "part", "node", "is_hub", "text")
    return rows.repartition("hub", "part").sortWithinPartitions("hub", "part", F.desc("is_hub")).transform(mapped, _against_hubs(width, percent), "a long, b long", text=4)


def bucket_links(open_: DataFrame, texts: DataFrame, width: int, percent: int, block: int) -> DataFrame:
    """All links within buckets (band, node, n_shingles), through blocks; see step 4 of the module."""
    size = F.floor(F.log(F.col("n_shingles").cast("double")) / F.lit(float(np.log(100 / percent)) if percent < 100 else 1e-9) + 1e-9).cast("long")
    classed = open_.select("band", "node", size.alias("size"))
    sizes = classed.groupBy("band", "size").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("n_blocks"))
    sizes = stage(sizes, "bucket-blocks")
    above = sizes.select("band", (F.col("size") - 1).alias("size"), F.col("n_blocks").alias("n_above"))
    below = sizes.select("band", (F.col("size") + 1).alias("size"), F.col("n_blocks").alias("n_below"))
    around = stage(sizes.join(above, ["band", "size"], "left").join(below, ["band", "size"], "left").fillna(0, ["n_above", "n_below"]), "bucket-neighbours")
    mine = classed.join(around, ["band", "size"]).withColumn("own", F.pmod(F.xxhash64("node"), F.col("n_blocks")).cast("int"))
    places = lambda n: F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))
    one = lambda size, i, j, kind, side: F.struct(size.alias("size"), i.alias("i"), j.alias("j"), F.lit(kind).alias("kind"), side.alias("side"))
    within = F.transform(places(F.col("n_blocks")), lambda j: one(F.col("size"), F.least("own", j), F.greatest("own", j), 0, F.when(j == F.col("own"), 2).when(F.col("own") < j, 0).otherwise(1)))
    up = F.transform(places(F.col("n_above")), lambda j: one(F.col("size"), F.col("own"), j, 1, F.lit(0)))
    down = F.transform(places(F.col("n_below")), lambda j: one(F.col("size") - 1, j, F.col("own"), 1, F.lit(1)))
    dealt = mine.select("band", "node", F.explode(F.concat(within, up, down)).alias("g")).select(F.xxhash64("band", "g.size", "g.i", "g.j", "g.kind").alias("group"), F.col("g.side").alias("side"), "node")
    rows = stage(dealt, "bucket-groups").join(texts.hint("merge"), "node").select("group", "side", "node", "text")
    return rows.repartition("group").sortWithinPartitions("group").transform(mapped, _verified(width, percent), "a long, b long", text=3)


def components(docs: DataFrame, width: int = WORDS, percent: int = PERCENT, bands: int = BANDS, rows: int = ROWS, block: int = BLOCK) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of ``docs`` (doc_id, text; other columns are not read).

    component_id is the smallest doc_id reachable over links. Documents without words have no shingle and no link. Null
    text counts as empty. A row with a null doc_id is linked with nothing and kept. An id is one document: rows that repeat
    it share its component, whatever their texts.
    """
    signed = stage(signatures(docs, width, bands, rows), "signatures")
    alive = signed.where("n_shingles > 0 and doc_id is not null")
    classes = stage(alive.groupBy("set_hi", "set_lo").agg(F.min("doc_id").alias("rep"), F.any_value("n_shingles").alias("n_shingles"), F.any_value("bands").alias("bands")), "set-classes")
    banded = classes.select(F.col("rep").alias("node"), "n_shingles", F.explode("bands").alias("band"))
    members = [F.bit_xor(F.xxhash64("node", F.lit(k))) for k in (1, 2)]
    buckets = banded.groupBy("band").agg(F.min("node").alias("hub"), F.count(F.lit(1)).alias("n"), members[0].alias("x"), members[1].alias("y")).where("n > 1")
    buckets = stage(buckets.groupBy("hub", "n", "x", "y").agg(F.min("band").alias("band")).select("band", "hub", "n"), "buckets")
    # both sides follow the input, so they are merged at every size: no switch of plan with the size of the table
    held = stage(banded.join(buckets.hint("merge"), "band"), "bucket-members")
    texts = docs.select(F.col("doc_id").cast("long").alias("node"), F.col("text").cast("string").alias("text"))
    pairs = held.where("node <> hub").select("node", "hub").distinct()
    first = stage(hub_links(pairs, texts, width, percent), "hub-links")
    parts = stage(connected(first, "hub-components"), "hub-parts")
    rooted = held.where("n > 2").join(parts.hint("merge"), "node", "left").select("band", "node", "n_shingles", F.coalesce("root", "node").alias("root"))
    apart = stage(rooted.groupBy("band").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("band"), "open-buckets")
    if not apart.isEmpty():
        open_ = stage(held.select("band", "node", "n_shingles").join(apart, "band"), "open-members")
        more = bucket_links(open_, texts, width, percent, block)
        parts = stage(connected(stage(more.union(parts.select(F.col("node").alias("a"), F.col("root").alias("b"))), "all-links"), "components"), "component-members")
    of_class = classes.select("set_hi", "set_lo", "rep").join(parts, F.col("rep") == F.col("node"), "left").select(
        F.col("set_hi").alias("hi"), F.col("set_lo").alias("lo"), F.coalesce("root", "rep").alias("root"))
    joined = signed.select("doc_id", "n_shingles", "set_hi", "set_lo").join(
        of_class, (F.col("set_hi") == F.col("hi")) & (F.col("set_lo") == F.col("lo")) & (F.col("n_shingles") > 0), "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
    return joined.select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def drop_near_copies(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one document of each component, the smallest doc_id; columns unchanged. An id is one document (see above)."""
    id_ = fresh(docs, "id")
    dropped = stage(components(docs, **options).where("not kept").select(F.col("doc_id").alias(id_)).distinct(), "near-dropped")
    return docs.join(sent_if_few(dropped), docs["doc_id"].cast("long") == F.col(id_), "left_anti")
