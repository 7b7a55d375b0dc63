"""Exact dedup through an extendible-hash index in the shared folder, with DataFrame functions only.

1. *Entries.* A text's key is a 64-bit hash of its normalised form (ASCII white space deleted). An entry is a key with the
   number of its rows, made by map-side aggregation, so a text that a third of all rows hold is one entry.
2. *Directory.* It addresses buckets by the leading bits of a key. A bucket that holds more entries than its capacity
   splits on its next bit, and the directory doubles where a split needs a bit that it has not yet; there is no last depth.
   Directory and entries are tables on shared files; the driver sees counts.
3. *Owner tasks.* Rows of an entry with several rows come as *pieces*: equal bytes folded on the map side, a hot text into
   a few pieces. Each bucket, a range of keys, has one owner task that gets all its pieces, compares their whole texts and
   makes one link for each different text of a key: its size and the row that stays. Texts that collide in the key are
   links of one chain.
4. *Look-up.* Every row finds its verdict in the index: its key's entry, or the link of its text in the key's chain.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import SPACES, fresh, sent_if_few, stage

#: Entries of a bucket.
CAPACITY = 20_000
#: Bits that the directory gains at once.
GROWTH = 3
#: Pieces that a hot text comes in at most.
PIECES = 16
_OFFSET, _SPAN = 1 << 63, 1 << 64


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), SPACES, "")


def leading(key: Column | str, bits: int) -> Column:
    """The first bits of a key as a number; none of them is 0."""
    return F.shiftrightunsigned(key, 64 - bits).cast("long") if bits else F.lit(0).cast("long")


def directory(entries: DataFrame, capacity: int = CAPACITY) -> tuple[DataFrame, int]:
    """Slot -> bucket (slot, prefix, local_depth), and the number of bits that address a slot.

    From one bucket on, each bucket with more than ``capacity`` entries is split on its next bit. A depth at which every
    slot fits is looked for from the one that evenly spread keys need; a bucket's own depth is then the least at which its
    entries fit, so slots that needed no split point to one bucket. Only slots that hold entries are listed.
    """
    n = entries.count()
    depth = max(0, (max(1, n) - 1) // capacity).bit_length()
    while True:
        slots = stage(entries.groupBy(leading("key", depth).alias("slot")).agg(F.count(F.lit(1)).alias("n")), "hash-slots")
        if depth == 64 or slots.where(F.col("n") > capacity).isEmpty():
            break
        depth = min(64, depth + GROWTH)
    if not depth:
        return slots.select("slot", F.col("slot").alias("prefix"), F.lit(0).alias("local_depth")), depth
    # the load of every bucket that a slot could point to; the least depth whose bucket fits is its own
    shift = F.lit(depth) - F.col("d")
    above = slots.select("slot", "n", F.explode(F.sequence(F.lit(0), F.lit(depth - 1))).alias("d")).withColumn(
        "up", F.when(shift < 64, F.expr(f"shiftrightunsigned(slot, {depth} - d)")).otherwise(F.lit(0)))
    fits = above.groupBy("d", "up").agg(F.sum("n").alias("load")).where(F.col("load") <= capacity).drop("load")
    least = above.join(fits, ["d", "up"]).groupBy("slot").agg(F.min("d").alias("least"))
    local = F.coalesce("least", F.lit(depth))
    table = slots.join(least, "slot", "left").select("slot", F.when(local > 0, F.expr(f"shiftrightunsigned(slot, {depth} - coalesce(least, {depth}))")).otherwise(F.lit(0)).alias("prefix"), local.alias("local_depth"))
    return stage(table, "hash-directory"), depth


def build_index(rows: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Entries (key, n_rows, only_id, prefix, local_depth) of ``rows`` (key, doc_id) on shared files; the last two name the bucket."""
    entries = stage(rows.groupBy("key").agg(F.count(F.lit(1)).alias("n_rows"), F.min("doc_id").alias("only_id")), "hash-entries")
    slots, depth = directory(entries, capacity)
    slots = slots.withColumnRenamed("slot", "d_slot")
    return stage(entries.join(slots, leading("key", depth) == F.col("d_slot")).drop("d_slot"), "hash-index")


def _best(text: Column | str) -> Column:
    """Most code points first, then the smallest id: one decimal number, so that aggregates stay in hash maps."""
    return F.expr(f"cast(cast(char_length({text}) as decimal(18,0)) * {_SPAN}BD + ({_OFFSET}BD - coalesce(cast(doc_id as decimal(20,0)), {_OFFSET}BD)) as decimal(38,0))")


def chains(docs: DataFrame, index: DataFrame, key_of) -> DataFrame:  # noqa: ANN001
    """Links (key, sha, group_size, best) of the keys with several rows, made by the owner tasks of their buckets."""
    several = stage(index.where("n_rows > 1").select(F.col("key").alias("i_key"), "prefix", "local_depth"), "hash-several")
    keyed = docs.withColumn("key", key_of(normalised(F.col("text"))))
    # where these keys can be sent, only rows of several move; else texts are dealt once, without their normalised form
    mine = keyed.join(sent_if_few(several), F.col("key") == F.col("i_key")).drop("i_key").withColumn("norm", normalised(F.col("text")))
    piece = F.pmod(F.xxhash64("doc_id"), F.lit(PIECES))
    pieces = stage(mine.groupBy("prefix", "local_depth", "key", "norm", piece.alias("piece")).agg(F.count(F.lit(1)).alias("n"), F.max(_best("text")).alias("best")), "hash-pieces")
    # one owner task for each bucket: the grouping below needs no exchange of its own
    owned = pieces.repartition("prefix", "local_depth")
    links = owned.groupBy("prefix", "local_depth", "key", "norm").agg(F.sum("n").alias("group_size"), F.max("best").alias("best"))
    return stage(links.select("prefix", "local_depth", "key", F.sha2(F.col("norm").cast("binary"), 256).alias("sha"), "group_size", "best"), "hash-chains")


def look_up(rows: DataFrame, index: DataFrame, links: DataFrame) -> DataFrame:
    """Each row of ``rows`` (doc_id, key, text_sha256) with what the index has of its text; a row that it lacks is lost."""
    kept = F.expr(f"{_OFFSET}BD - best % {_SPAN}BD")
    single = index.where("n_rows = 1").select(F.col("key").alias("i_key"), F.lit(None).cast("string").alias("sha"), F.lit(1).cast("long").alias("group_size"), F.col("only_id").alias("keep_id"))
    chain = links.select(F.col("key").alias("i_key"), "sha", "group_size", F.when(kept < F.expr(f"{_OFFSET}BD"), kept.cast("long")).alias("keep_id"))
    own = (F.col("key") == F.col("i_key")) & (F.col("sha").isNull() | (F.col("sha") == F.col("text_sha256")))
    return rows.join(single.union(chain), own).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def exact_groups(docs: DataFrame, key_bits: int = 64, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for each row of ``docs`` (doc_id, text; other columns are ignored).

    Of equal normalised texts the row with most code points stays, then the smallest doc_id. Null text counts as empty.
    A null doc_id sorts last and is kept only if no other id has its text. Rows that repeat an id with the same text share
    its verdict. ``key_bits`` shortens the key, to make collisions happen in tests.
    """
    def key_of(norm: Column) -> Column:
        return F.shiftleft(F.shiftrightunsigned(F.xxhash64(norm), 64 - key_bits), 64 - key_bits)

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    norm = normalised(F.col("text"))
    rows = stage(texts.select("doc_id", key_of(norm).alias("key"), F.sha2(norm.cast("binary"), 256).alias("text_sha256")), "hash-rows")
    index = build_index(rows, capacity)
    return look_up(rows, index, chains(texts, index, key_of))


def drop_exact_copies(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the rows that :func:`exact_groups` drops; columns unchanged. Rows of one id are told apart by digest."""
    id_, sha = fresh(docs, "id"), fresh(docs, "sha")
    dropped = stage(exact_groups(docs, **options).where("not kept").select(F.col("doc_id").alias(id_), F.col("text_sha256").alias(sha)).distinct(), "hash-dropped")
    own = F.sha2(normalised(docs["text"].cast("string")).cast("binary"), 256)
    return docs.join(sent_if_few(dropped), docs["doc_id"].cast("long").eqNullSafe(F.col(id_)) & (own == F.col(sha)), "left_anti")

