"""Quality rules as a bitmask ledger: measure and evaluate every rule once, decide by versioned policies afterwards.

The ledger holds the measurements and one long of failure bits for each document. A policy is a set of rules, that is a
mask; a document passes when none of the mask's bits is set. Ablations (what a policy would keep without one rule, what one
rule alone rejects) come from the bits by bitwise aggregation, with no second look at a text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import SPACES, mapped, utf8

MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")
SYMBOLS = b"#*$%&|<>"
#: Rule -> (bit, SQL condition of failing over the measurements). A bit never changes its meaning.
RULES = {
    "few_words": (0, "n_words < 50"),
    "repeated_trigrams": (1, "100 * n_repeat_words > 50 * n_words"),
    "many_symbols": (2, "10 * n_symbols > n_words"),
    "repeated_lines": (3, "2 * n_dup_lines > n_lines"),
    "short_words": (4, "word_chars < 2 * n_words"),
    "long_words": (5, "word_chars > 15 * n_words"),
}
#: Version -> rules. A policy, once used, is never changed; a new version is added.
POLICIES = {
    "base": ("few_words", "repeated_trigrams"),
    "v1": ("few_words", "repeated_trigrams", "many_symbols", "repeated_lines"),
    "v2": tuple(RULES),
}
CURRENT = "v2"


def repeated_words(words: list[bytes]) -> int:
    """Words inside three-word windows that occur twice or more in the text; the first occurrence counts too."""
    n = len(words) - 2
    if n < 2:
        return 0
    seen: dict[bytes, int] = {}
    code = np.fromiter((seen.setdefault(w, len(seen)) for w in words), np.int64, n + 2)
    k = len(seen)
    if k <= 1 << 21:
        window = (code[:-2] * k + code[1:-1]) * k + code[2:]
    else:
        pair = np.unique(code[:-1] * k + code[1:], return_inverse=True)[1]
        window = pair[:-1] * k + code[2:]
    order = np.argsort(window, kind="stable")
    same = window[order[1:]] == window[order[:-1]]
    if not same.any():
        return 0
    twice = np.zeros(n, bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    covered = np.zeros(n + 2, bool)
    covered[:-2] |= twice
    covered[1:-1] |= twice
    covered[2:] |= twice
    return int(covered.sum())


def measure(text: bytes) -> tuple[int, ...]:
    words = text.split()
    spaces = sum(text.count(c) for c in SPACES.encode())
    points = len(text) if text.isascii() else len(text.decode())
    lines = [x for x in text.split(b"\n") if x.strip()]
    return (len(words), points - spaces, sum(text.count(c) for c in SYMBOLS), len(lines), len(lines) - len(set(lines)), repeated_words(words))


def _measures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = np.array([measure(x) for x in utf8(batch.column(1))], np.int64).reshape(-1, len(MEASURES))
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(rows[:, k]) for k in range(len(MEASURES)))], names=["doc_id", *MEASURES])


def ledger(docs: DataFrame) -> DataFrame:
    """doc_id, the measurements and ``fail_bits`` (long) for each row; null text counts as empty, a null id stays null.

    A document without words fails ``few_words`` only. Each row is judged alone, so repeated rows get equal results; other
    columns of ``docs`` are not read.
    """
    measured = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, _measures, "doc_id long, " + ", ".join(f"{m} long" for m in MEASURES))
    return measured.withColumn("fail_bits", fail_bits())


def fail_bits(prefix: str = "") -> Column:
    """The failure bits from columns of the measures' names, each with a prefix."""
    bits = F.lit(0).cast("long")
    for bit, fails in RULES.values():
        named = re.sub("|".join(MEASURES), lambda m: prefix + m[0], fails)
        bits = bits.bitwiseOR(F.when(F.expr(named), F.lit(1 << bit)).otherwise(F.lit(0)).cast("long"))
    return bits


def write_ledger(docs: DataFrame, path: str) -> DataFrame:
    """The ledger as a table, to be read for any policy of any later run."""
    ledger(docs).write.mode("overwrite").parquet(path)
    return docs.sparkSession.read.parquet(path)


def verdicts(entries: DataFrame, policies: Sequence[str] = tuple(POLICIES)) -> DataFrame:
    """doc_id and for each policy whether the document passes, from the ledger alone."""
    return entries.select("doc_id", *(passes(p).alias(f"kept_{p}") for p in policies))


def mask(policy: str) -> int:
    return sum(1 << RULES[r][0] for r in POLICIES[policy])


def passes(policy: str) -> Column:
    return F.col("fail_bits").bitwiseAND(F.lit(mask(policy))) == 0


def ablation(entries: DataFrame, policy: str) -> DataFrame:
    """For each rule of the policy: rejected in all, rejected by it alone, and kept by the policy without it.

    One pass: the ledger folds to a histogram of its bit patterns (at most 2**rules rows), all counts come from that.
    """
    whole = mask(policy)
    shapes = entries.groupBy(F.col("fail_bits").bitwiseAND(F.lit(whole)).alias("bits")).agg(F.count(F.lit(1)).alias("n"))
    rules = F.explode(F.array(*(F.struct(F.lit(r).alias("rule"), F.lit(1 << RULES[r][0]).cast("long").alias("bit")) for r in POLICIES[policy]))).alias("r")
    hit, only = F.col("bits").bitwiseAND(F.col("r.bit")) != 0, F.col("bits") == F.col("r.bit")
    return shapes.select("bits", "n", rules).groupBy(F.col("r.rule").alias("rule")).agg(
        F.sum(F.when(hit, F.col("n")).otherwise(0)).alias("n_failed"),
        F.sum(F.when(only, F.col("n")).otherwise(0)).alias("n_only_this"),
        F.sum(F.when(only | (F.col("bits") == 0), F.col("n")).otherwise(0)).alias("n_kept_without"),
    )


def keep_good(docs: DataFrame, policy: str = CURRENT) -> DataFrame:
    """``docs`` without the rows that fail the policy; columns unchanged. The text stays beside its measurements, so no join."""
    names = docs.columns
    types = {f.name: f.dataType for f in docs.schema.fields}

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = names.index("text")
        for batch in batches:
            rows = np.array([measure(x) for x in utf8(batch.column(at))], np.int64).reshape(-1, len(MEASURES))
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(rows[:, k]) for k in range(len(MEASURES)))], names=[*(f"c{i}" for i in range(len(names))), *(f"m_{m}" for m in MEASURES)])

    schema = ", ".join([*(f"c{i} {types[c].simpleString()}" for i, c in enumerate(names)), *(f"m_{m} long" for m in MEASURES)])
    out = docs.transform(mapped, judged, schema, text=names.index("text"))
    ok = fail_bits("m_").bitwiseAND(F.lit(mask(policy))) == 0
    return out.where(ok).select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(names)))
