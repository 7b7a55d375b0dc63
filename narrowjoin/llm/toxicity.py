"""Toxicity scores: a lexicon trie intersected with Levenshtein automata, and windows that tell quotation from abuse.

The lexicon is learned from labelled documents: words and word beginnings that toxic documents hold far more often than
others. All terms share one trie; walking it with an edit budget is the intersection with each term's Levenshtein
automaton. That product is made deterministic while it is used: a state is a set of (trie node, edits) pairs, and each
transition is computed once, so a text's word costs one table look-up for each letter until no term is left.

Each match gets a strength from its context window: its term's weight, less for edits, less inside quotation marks or beside
words of reporting, more beside words of address. A logistic model over the sums gives the score.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowjoin.llm.common import mapped, stage, utf8

#: Labelled training rows at most, by smallest hash of the id: the bound on fitting, which is of the terms, their weights and
#: the logistic model. Scoring reads all rows.
TRAIN_ROWS = 8000
#: Terms at most; bounds what is sent to the tasks.
MAX_TERMS = 2000
#: Context words on each side of a match.
WINDOW = 5
THRESHOLD = 0.3
STEMS = range(4, 8)
QUOTES = "\"'“”„«»‘’`"
#: Fixed word lists: reporting beside a term speaks for quotation, address for abuse.
REPORTING = frozenset("said says say called calls wrote word words term quote quoted quotes example sagte genannt wort dit appelé mot dijo llamó palabra".split())
ADDRESS = frozenset("you your you're u du dich dir dein ihr tu toi ton te vous votre usted tú ti tus".split())


class TermAutomaton:
    """Deterministic product of a term trie and the Levenshtein automata of its terms, built as it is walked."""

    def __init__(self, terms: list[tuple[str, bool, float]]):
        """Terms as (letters, is_stem, weight). A stem matches any word that begins with it, without edits."""
        self.children: list[dict[str, int]] = [{}]
        self.ends: list[list[int]] = [[]]
        self.reach = [0]
        self.terms = terms
        self.budget = [0 if stem else self.edits_for(t) for t, stem, _ in terms]
        for k, (t, _, _) in enumerate(terms):
            node = 0
            self.reach[0] = max(self.reach[0], self.budget[k])
            for c in t:
                if c not in self.children[node]:
                    self.children[node][c] = len(self.children)
                    self.children.append({})
                    self.ends.append([])
                    self.reach.append(0)
                node = self.children[node][c]
                self.reach[node] = max(self.reach[node], self.budget[k])
            self.ends[node].append(k)
        self.states: dict[frozenset, int] = {}
        self.sets: list[frozenset] = []
        self.moves: list[dict[str, int]] = []
        self.stem_of: list[int] = []
        self.start = self._state(self._closed({(0, 0)}))

    @staticmethod
    def edits_for(term: str) -> int:
        return 0 if len(term) < 5 else 1 if len(term) < 9 else 2

    def _closed(self, pairs: set[tuple[int, int]]) -> frozenset:
        """With letters of the term left out, and without pairs that another of the same node and fewer edits covers."""
        best: dict[int, int] = {}
        todo = list(pairs)
        while todo:
            node, e = todo.pop()
            if e > self.reach[node] or best.get(node, 99) <= e:
                continue
            best[node] = e
            todo += [(m, e + 1) for m in self.children[node].values()]
        return frozenset(best.items())

    def _state(self, pairs: frozenset) -> int:
        if pairs not in self.states:
            self.states[pairs] = len(self.sets)
            self.sets.append(pairs)
            self.moves.append({})
            stems = [k for node, e in pairs if e == 0 for k in self.ends[node] if self.terms[k][1]]
            self.stem_of.append(max(stems, key=lambda k: self.terms[k][2], default=-1))
        return self.states[pairs]

    def _move(self, state: int, letter: str) -> int:
        out: set[tuple[int, int]] = set()
        for node, e in self.sets[state]:
            kids = self.children[node]
            if letter in kids:
                out.add((kids[letter], e))
            if e < self.reach[node]:
                out.add((node, e + 1))
                out.update((m, e + 1) for m in kids.values())
        to = self.moves[state][letter] = self._state(closed) if (closed := self._closed(out)) else -1
        return to

    def match(self, word: str) -> tuple[int, int] | None:
        """The best term as (place in the list, edits): fewest edits, then most weight."""
        state, stem, moves = self.start, -1, self.moves
        for c in word:
            to = moves[state].get(c)
            state = self._move(state, c) if to is None else to
            if state < 0:
                return (stem, 0) if stem >= 0 else None
            if self.stem_of[state] >= 0:
                stem = self.stem_of[state]
        found = [(e, -self.terms[k][2], k) for node, e in self.sets[state] for k in self.ends[node] if e <= self.budget[k] and (not self.terms[k][1] or e == 0)]
        if stem >= 0:
            found.append((0, -self.terms[stem][2], stem))
        return (min(found)[2], min(found)[0]) if found else None


def bare(raw: bytes) -> str:
    """A word without marks at its ends, in lower case."""
    w = raw.decode().lower()
    if w.isalpha():
        return w
    a, b = 0, len(w)
    while a < b and not w[a].isalnum():
        a += 1
    while b > a and not w[b - 1].isalnum():
        b -= 1
    return w[a:b]


class Scorer:
    """Features of a text, from the terms; and its score, given a model."""

    KEPT = 500_000

    def __init__(self, terms: list[tuple[str, bool, float]]):
        self.terms, self.auto, self.seen = terms, TermAutomaton(terms), {}

    def _look(self, raw: bytes) -> tuple[int, int] | None:
        found = self.auto.match(bare(raw))
        if len(raw) <= 40:
            if len(self.seen) >= self.KEPT:
                self.seen.clear()
            self.seen[raw] = found
        return found

    def features(self, text: bytes) -> tuple[float, ...]:
        words = text.split()
        seen, look = self.seen, self._look
        hits = [(i, f) for i, w in enumerate(words) if (f := seen[w] if w in seen else look(w)) is not None]
        if not hits:
            return (0.0,) * 6
        abuse = quoted = most = fuzzy = 0.0
        for i, (k, edits) in hits:
            strength = self.terms[k][2] * 0.7**edits
            before = [w.decode() for w in words[max(0, i - WINDOW) : i]]
            after = [w.decode() for w in words[i + 1 : i + 1 + WINDOW]]
            own = words[i].decode()
            opened = sum(c in QUOTES for w in [*before, own[:1]] for c in (w[:1], w[-1:])) if before else own[:1] in QUOTES
            closed = any(w[-1:] in QUOTES or w.rstrip(".,;:!?")[-1:] in QUOTES for w in [own, *after])
            near = {bare(w.encode()) for w in before + after}
            if (opened and closed) or near & REPORTING:
                quoted += strength
                strength *= 0.5
            if near & ADDRESS:
                strength *= 1.25
            abuse += strength
            most = max(most, strength)
            fuzzy += edits > 0
        return (most, math.log1p(abuse), math.log1p(quoted), math.log1p(len(hits)), math.log1p(1000 * len(hits) / len(words)), fuzzy / len(hits))


def _terms_in(text: bytes) -> set[str]:
    """Words, and marked beginnings (with a trailing *) of longer words."""
    words = {bare(w) for w in set(text.split())}
    return {w for w in words if 3 < len(w) < 25} | {w[:n] + "*" for w in words for n in STEMS if len(w) > n}


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def training_rows(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS) -> DataFrame:
    """doc_id, text, toxic of the labelled rows to learn from: ``bound`` at most, by smallest hash of the id.

    Held-out ids never enter. Rows without a label are left out. If a document has several labels, the largest counts.
    """
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy(F.col("doc_id").cast("long").alias("l_id")).agg(F.max("toxic").alias("toxic"))
    chosen = usable.orderBy(F.xxhash64("l_id"), "l_id").limit(bound)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return stage(texts.join(chosen, F.col("doc_id") == F.col("l_id")).select("doc_id", "text", "toxic"), "toxic-training")


def learn_terms(train: DataFrame, least: int = 4, precision: float = 0.85, evidence: float = 16.0, most: int = MAX_TERMS) -> list[tuple[str, bool, float]]:
    """Terms as (letters, is_stem, weight) whose documents are mostly toxic, far beyond chance."""
    base = train.agg(F.count(F.lit(1)), F.sum(F.col("toxic").cast("long"))).first()
    n, bad = int(base[0]), int(base[1] or 0)
    if not bad or bad == n:
        return []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yes: Counter = Counter()
        no: Counter = Counter()
        for b in batches:
            for text, toxic in zip(utf8(b.column(0)), b.column(1).to_pylist(), strict=True):
                (yes if toxic else no).update(_terms_in(text))
        terms = list(yes.keys() | no.keys())
        for a in range(0, len(terms), 50_000):
            part = terms[a : a + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([yes[t] for t in part], pa.int64()), pa.array([no[t] for t in part], pa.int64())], names=["term", "yes", "no"])

    counts = train.select("text", F.col("toxic").cast("int")).transform(mapped, run, "term string, yes long, no long", text=0).groupBy("term").agg(F.sum("yes").alias("yes"), F.sum("no").alias("no"))
    chance = F.log(F.lit(n / bad))
    strong = counts.where((F.col("yes") >= least) & (F.col("yes") >= precision * (F.col("yes") + F.col("no")))).withColumn("gain", 2 * F.col("yes") * chance - 2 * F.col("no") * F.lit(5.0)).where(F.col("gain") >= evidence)
    rows = strong.orderBy(F.desc("gain"), "term").limit(8 * most).collect()
    best = {r["term"]: (r["yes"], r["no"]) for r in rows}
    words = {t: c for t, c in best.items() if not t.endswith("*")}
    weigh = lambda c: math.log(((c[0] + 0.5) / (bad + 1)) / ((c[1] + 0.5) / (n - bad + 1)))
    terms: list[tuple[str, bool, float]] = []
    covered: list[str] = []
    for t in sorted((x[:-1] for x in best if x.endswith("*")), key=lambda x: (len(x), x)):
        if any(t.startswith(c) for c in covered):
            continue
        covered.append(t)
        main = max((w for w in words if w.startswith(t)), key=lambda w: (words[w][0], w), default=None)
        if main and 2 * words[main][0] >= best[t + "*"][0]:
            terms.append((main, False, weigh(words[main])))  # one word stands behind the stem
        else:
            terms.append((t, True, weigh(best[t + "*"])))
    have = {t for t, _, _ in terms}
    terms += [(w, False, weigh(c)) for w, c in sorted(words.items()) if w not in have and not any(stem and w.startswith(t) for t, stem, _ in terms)]
    return sorted(terms, key=lambda t: (-t[2], t[0]))[:most]


def fit_logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1.0, steps: int = 50) -> np.ndarray:
    """Weights with the intercept first, by Newton steps with an L2 penalty (not on the intercept)."""
    z = np.c_[np.ones(len(x)), x]
    w = np.zeros(z.shape[1])
    ridge = np.diag([1e-6, *[penalty] * x.shape[1]])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        grad = z.T @ (y - p) - ridge @ w
        move = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + ridge, grad)
        w += np.clip(move, -5, 5)
        if np.abs(move).max() < 1e-8:
            break
    return w


def _feature_rows(terms: list[tuple[str, bool, float]], model: list[float] | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(terms)
        for b in batches:
            f = np.array([scorer.features(t) for t in utf8(b.column(1))], np.float64).reshape(-1, 6)
            if model is None:
                yield pa.RecordBatch.from_arrays([b.column(2), *(pa.array(f[:, k]) for k in range(6))], names=["toxic", *(f"f{k}" for k in range(6))])
            else:
                z = model[0] + f @ np.array(model[1:])
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(1 / (1 + np.exp(-np.clip(z, -30, 30)))), pa.array(np.rint(np.expm1(f[:, 3])).astype(np.int64))], names=["doc_id", "score", "n_matches"])

    return run


def score(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted, n_matches for each row of ``docs``; labels teach, and are never an input.

    Null and empty texts score as a text without matches. Without toxic training rows every score is the share of toxic
    rows (0 without labels). A null doc_id has held_out null. Other columns are not read.
    """
    train = training_rows(docs, labels, bound)
    terms = learn_terms(train)
    rows = train.select("doc_id", "text", F.col("toxic").cast("int").alias("toxic")).transform(mapped, _feature_rows(terms, None), "toxic int, " + ", ".join(f"f{k} double" for k in range(6)))
    got = np.array([tuple(r) for r in rows.collect()], np.float64).reshape(-1, 7)  # at most ``bound`` rows
    if len(got) and 0 < got[:, 0].sum() < len(got):
        model = fit_logistic(got[:, 1:], (got[:, 0] > 0).astype(float)).tolist()
    else:
        share = float(got[:, 0].mean()) if len(got) else 0.0
        model = [30.0 if share == 1 else -30.0] + [0.0] * 6
    scored = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).transform(mapped, _feature_rows(terms, model), "doc_id long, score double, n_matches long")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= threshold, 1).otherwise(0).alias("predicted"), "n_matches")
