"""Byte-pair encoding: a vocabulary read from a tokenizer file, a heap-and-linked-list merger, and a backtracking encoder.

Both work on *symbols*: one character for each byte (the usual printable byte alphabet), and, where the vocabulary marks
word ends, a second character for a byte that ends a word. The marker is thereby no text, and merges are plain
concatenations.
"""

from __future__ import annotations

import heapq
import json
from functools import cached_property

import ahocorasick


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself where it prints, the next one from 256 up otherwise."""
    shown = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    chars, spare = {b: chr(b) for b in shown}, 256
    for b in range(256):
        if b not in chars:
            chars[b], spare = chr(spare), spare + 1
    return [chars[b] for b in range(256)]


#: Added to a symbol's code point when it ends a word.
END = 0x10000


class Vocabulary:
    """Tokens as symbol strings, merges by rank, and added tokens of a tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        #: without a decoder the library joins the tokens by spaces
        self.spaced = spec.get("decoder") is None
        self.suffix = model.get("end_of_word_suffix") or ""
        self.symbols = byte_alphabet()
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.ids = {self.inner(t): i for t, i in model["vocab"].items()}
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.merges: dict[tuple[str, str], int] = {}
        for rank, (a, b) in enumerate(pairs):
            self.merges.setdefault((self.inner(a), self.inner(b)), rank)

    def inner(self, token: str) -> str:
        """A token as it is written in the file, in symbols."""
        if self.suffix and token.endswith(self.suffix) and token != self.suffix:
            body = token[: -len(self.suffix)]
            return body[:-1] + chr(ord(body[-1]) + END)
        return token

    @cached_property
    def ranks(self) -> tuple[dict[int, int], int]:
        """Merges over small integers for :func:`merge_count`: the table and the id of the first merge; bytes are their own ids."""
        base = [self.symbols[b] for b in range(256)] + ([chr(ord(c) + END) for c in self.symbols] if self.suffix else [])
        number = {c: k for k, c in enumerate(base)}
        first = len(base)
        ordered = sorted(self.merges.items(), key=lambda x: x[1])
        for (a, b), rank in ordered:
            number.setdefault(a + b, first + rank)
        return {number[a] << 32 | number[b]: rank for (a, b), rank in ordered}, first

    def word(self, text: str) -> str:
        """The symbols of one pre-token."""
        out = "".join(map(self.symbols.__getitem__, text.encode()))
        return out[:-1] + chr(ord(out[-1]) + END) if self.suffix and out else out

    @cached_property
    def written(self) -> dict[int, bytes]:
        """The bytes of each id in a decoded text: its own with a byte-level decoder, else the token as the file writes it."""
        value = {c: b for b, c in enumerate(self.symbols)}
        out = {i: s.encode() for s, i in self.added.items()}
        for t, i in self.ids.items():
            if self.spaced:
                out[i] = "".join(chr(ord(c) - END) + self.suffix if ord(c) >= END else c for c in t).encode()
            else:
                out[i] = bytes(value[c] for c in t)
        return out


def merge_count(part: list[int], ranks: dict[int, int], first: int) -> int:
    """Tokens of one pre-token, given as a list of symbol ids (changed in place): initial symbols less merges.

    ``ranks``: left id << 32 | right id -> rank; the merge of rank r makes the symbol ``first + r``, so no vocabulary is
    asked and no token id is made. A heap holds the mergeable neighbour pairs by rank, then place; symbols form a doubly
    linked list. An entry is stale when the pair at its place is another one by now.
    """
    n = len(part)
    get = ranks.get
    heap = []
    for i in range(n - 1):
        rank = get(part[i] << 32 | part[i + 1])
        if rank is not None:
            heap.append(rank << 32 | i)
    if not heap:
        return n
    heapq.heapify(heap)
    left, right = list(range(-1, n - 1)), list(range(1, n + 1))
    part.append(-1)
    pop, push, count = heapq.heappop, heapq.heappush, n
    while heap:
        entry = pop(heap)
        rank, i = entry >> 32, entry & 0xFFFFFFFF
        j = right[i]
        if part[i] < 0 or part[j] < 0 or get(part[i] << 32 | part[j]) != rank:
            continue
        count -= 1
        made = part[i] = first + rank
        part[j] = -1
        after = right[i] = right[j]
        if after < n:
            left[after] = i
            rank = get(made << 32 | part[after])
            if rank is not None:
                push(heap, rank << 32 | i)
        before = left[i]
        if before >= 0:
            rank = get(part[before] << 32 | made)
            if rank is not None:
                push(heap, rank << 32 | before)
    return count


class Backtracker:
    """Exact BPE of a symbol string without running its merges.

    Longest matches of all places come from one Aho-Corasick pass. Tokens are laid down left to right, longest first; a
    token is accepted when it may stand beside its left neighbour, else shortened, else the neighbour is taken back. Two
    tokens may stand side by side when no merge across their border would have come before the merges that made them;
    that is decided once for each pair and kept. Each place fails at most once, so the work is linear.
    """

    def __init__(self, vocabulary: Vocabulary, keep: int = 1 << 17):
        v = vocabulary
        self.made: dict[str, int] = {}
        self.parts: dict[str, tuple[str, str]] = {}
        for (a, b), rank in v.merges.items():
            if a + b in self.made:
                raise ValueError("two merges give one token; the pair table needs one history for each token")
            self.made[a + b] = rank
            self.parts[a + b] = (a, b)
        self.merges = v.merges
        self.ids = v.ids
        self.known: dict[tuple[str, str], bool] = {}
        self.keep = keep
        #: tokens whose own symbols merge to something else never appear; leaving them out keeps the table exact
        self.tokens = {t for t in v.ids if len(t) == 1}
        for t, (a, b) in self.parts.items():
            if a in self.tokens and b in self.tokens and self.compatible(a, b, self.made[t]):
                self.tokens.add(t)
        self.auto = ahocorasick.Automaton()
        for t in self.tokens:
            self.auto.add_word(t, len(t))
        self.auto.make_automaton()

    def compatible(self, a: str, b: str, before: int | None = None) -> bool:
        """May ``a`` and ``b`` stand side by side? ``before``: only merges of a smaller rank count as happening."""
        if before is None:
            found = self.known.get((a, b))
            if found is not None:
                return found
        # Walk back in time from the finished pair. The pieces that touch the border are undone latest first; a merge of
        # the two touching pieces whose rank is below everything undone so far would have happened instead.
        x, y, limit = a, b, before if before is not None else 1 << 60
        side = 0
        ok = True
        while True:
            rank = self.merges.get((x, y))
            if rank is not None and (rank < limit or (rank == limit and side == 2)):
                ok = False
                break
            mx, my = self.made.get(x, -1), self.made.get(y, -1)
            if mx < 0 and my < 0:
                break
            # of equal ranks the left one is merged first, so the right one is undone first
            if mx > my:
                limit, x, side = mx, self.parts[x][1], 1
            else:
                limit, y, side = my, self.parts[y][0], 2
        if before is None:
            if len(self.known) >= self.keep:
                self.known.clear()
            self.known[a, b] = ok
        return ok

    def encode(self, symbols: str) -> list[int]:
        n = len(symbols)
        if symbols in self.tokens:
            return [self.ids[symbols]]
        longest = [1] * n
        for end, size in self.auto.iter(symbols):
            at = end + 1 - size
            if size > longest[at]:
                longest[at] = size
        tokens, failed = self.tokens, bytearray(n + 1)
        out: list[str] = []
        at, size = 0, longest[0] if n else 0
        while at < n:
            while size:
                t = symbols[at : at + size]
                if t in tokens and not failed[at + size] and (not out or self.compatible(out[-1], t)):
                    break
                size -= 1
            if size:
                out.append(t)
                at += size
                size = longest[at] if at < n else 0
            else:
                if not out:
                    raise ValueError("a symbol is missing from the vocabulary")
                failed[at] = 1
                size = len(out[-1])
                at -= size
                out.pop()
                size -= 1
        return [self.ids[t] for t in out]
