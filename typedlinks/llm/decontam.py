"""Benchmark decontamination by pigeonhole pieces and bit-parallel edit distance."""

from __future__ import annotations

import re
import uuid
from collections import defaultdict
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty, with_answers

_NOT_WORD = re.compile(r"[\W_]+")
_built: dict[str, Finder] = {}


def plain(text: str | None) -> str:
    """Lower case, with each run of anything but letters and digits as one space."""
    return _NOT_WORD.sub(" ", (text or "").lower()).strip()


@dataclass(frozen=True)
class Item:
    key: int  # place in the block
    text: str
    budget: int

    def leaves(self) -> Iterator[tuple[int, int, list[tuple[int, int, int]]]]:
        """Its budget + 1 pieces as (from, to, nodes above it, the nearest first), each node (from, to, its own budget).

        A node with k edits to spend is halved, with k - 1 shared between the halves: if neither half is within its
        share, the node has k + 1 edits at least. So one leaf is free of edits and all nodes above it keep their budget.
        """

        def split(a: int, b: int, k: int, above: list[tuple[int, int, int]]) -> Iterator[tuple[int, int, list[tuple[int, int, int]]]]:
            if k == 0:
                yield a, b, above
                return
            left = (k - 1) // 2
            mid = a + (b - a) * (left + 1) // (k + 1)
            here = [(a, b, k), *above]
            yield from split(a, mid, left, here)
            yield from split(mid, b, k - 1 - left, here)

        return split(0, len(self.text), self.budget, [])


def budget_of(n: int, rate: float, least_piece: int) -> int:
    """``rate`` of the length, but no more than leaves pieces of ``least_piece`` characters (1 by default in ``leaks``)."""
    return max(0, min(int(rate * n), n // least_piece - 1))


def myers(pattern: str, text: str, most: int) -> tuple[int, int]:
    """Least edit distance of ``pattern`` to a substring of ``text``, and where the first such substring ends.

    Columns of the edit matrix are two bit vectors of the pattern's length; gives up (most + 1, -1) beyond ``most``.
    """
    m = len(pattern)
    if not m:
        return 0, 0
    eq: dict[str, int] = defaultdict(int)
    for i, c in enumerate(pattern):
        eq[c] |= 1 << i
    whole, top = (1 << m) - 1, 1 << (m - 1)
    up, down, score = whole, 0, m
    best, end = (m, 0) if m <= most else (most + 1, -1)
    for j, c in enumerate(text):
        e = eq.get(c, 0)
        same = e | down
        diag = (((e & up) + up) ^ up) | e
        plus, minus = down | (whole & ~(diag | up)), up & diag
        score += bool(plus & top) - bool(minus & top)
        plus, minus = (plus << 1) & whole, (minus << 1) & whole  # a match may start anywhere: the first row stays 0
        up, down = minus | (whole & ~(same | plus)), plus & same
        if score < best:
            best, end = score, j + 1
    return best, end


class Finder:
    """An automaton over the pieces of a block of items."""

    def __init__(self, items: list[Item]):
        import ahocorasick

        self.items, self.pieces = items, ahocorasick.Automaton()
        owners: dict[str, list[tuple]] = defaultdict(list)
        for x in items:
            for a, b, above in x.leaves():
                owners[x.text[a:b]].append((x.key, a, above, *self.first_test(x.text, a, b, above)))
        for part, own in owners.items():
            self.pieces.add_word(part, (len(part), own))
        if owners:
            self.pieces.make_automaton()

    @staticmethod
    def first_test(text: str, a: int, b: int, above: list[tuple[int, int, int]]) -> tuple[int, int, str, str]:
        """What a substring test can refuse: with one edit to spend beside a free piece, half of the rest is free too.

        Gives where to look, from the piece's start, and the two halves; empty halves refuse nothing.
        """
        if not above or above[0][2] != 1:
            return 0, 0, "", ""
        lo, hi, _ = above[0]
        lo, hi = (b, hi) if lo == a else (lo, a)
        mid = (lo + hi) // 2
        return lo - a - 1, hi - a + 1, text[lo:mid], text[mid:hi]

    def matches(self, text: str) -> list[tuple[int, int]]:
        """(item, distance) of each item that occurs in ``text`` within its budget."""
        if not len(self.pieces):
            return []
        spots: dict[int, list[tuple[int, list]]] = defaultdict(list)
        for end, (size, own) in self.pieces.iter(text):
            at = end + 1 - size
            for key, a, above, lo, hi, one, two in own:
                if one:
                    near = text[max(0, at + lo) : at + hi]
                    if one not in near and two not in near:
                        continue
                spots[key].append((at - a, above))
        out = []
        for key, where in sorted(spots.items()):
            x = self.items[key]
            best = 0 if x.text in text else min((d for d in (self.verified(x, text, at, above) for at, above in where) if d is not None), default=None)
            if best is not None:
                out.append((key, best))
        return out

    @staticmethod
    def verified(x: Item, text: str, at: int, above: list[tuple[int, int, int]]) -> int | None:
        """The distance around a place, if each node above the piece found there keeps its budget."""
        got = 0
        for a, b, k in above:
            got, _ = myers(x.text[a:b], text[max(0, at + a - k) : max(0, at + b + k)], k)
            if got > k:
                return None
        return got


def finder_of(shared) -> Finder:
    """Built once in each worker process for a broadcast block."""
    token, items = shared.value
    if token not in _built:
        while len(_built) >= 4:
            _built.pop(next(iter(_built)))
        _built[token] = Finder(items)
    return _built[token]


def blocks_of(benchmark: DataFrame, rate: float, least_piece: int, block_chars: int) -> Iterator[tuple[list, list[Item]]]:
    """The benchmark in blocks of about ``block_chars`` characters, so that no broadcast grows with it."""
    texts = benchmark.select("item_id", text_or_empty().alias("text")).distinct()
    chars = texts.agg(F.sum(F.length("text"))).first()[0] or 0
    n = -(-chars // block_chars) or 1
    for b in range(n):
        rows = texts.filter(F.pmod(F.xxhash64("item_id"), F.lit(n)) == b).orderBy("item_id", "text").collect()
        ids, items = [], []
        for r in rows:
            t = plain(r["text"])
            if t:
                items.append(Item(len(ids), t, budget_of(len(t), rate, least_piece)))
                ids.append(r["item_id"])
        if items:
            yield ids, items


def leaks(docs: DataFrame, benchmark: DataFrame, rate: float = 0.1, least_piece: int = 1, block_chars: int = 4_000_000) -> DataFrame:
    """doc_id, item_id and edit distance for each item that occurs in a text within ``rate`` edits of its length.

    Both are compared as ``plain``. One row for each row of ``docs`` and item (the least distance, for repeated items
    too). Null, empty and wordless texts and items match nothing; repeated rows each give their rows; an empty table on
    either side gives none.
    """
    spark = docs.sparkSession
    out = []
    id_type = docs.schema["doc_id"].dataType.simpleString()
    item_type = benchmark.schema["item_id"].dataType.simpleString()
    for ids, items in blocks_of(benchmark, rate, least_piece, block_chars):
        shared = spark.sparkContext.broadcast((uuid.uuid4().hex, items))
        first: dict = {}
        owner = [first.setdefault(i, n) for n, i in enumerate(ids)]  # items of one id are told apart by their first one alone
        found = with_answers(docs.select("doc_id", "text"), "text", {"found": "string"}, found_in(shared, owner))
        names = spark.createDataFrame(list(enumerate(ids)), f"key int, item_id {item_type}")
        hits = found.filter(F.length("found") > 0).select("doc_id", F.explode(F.split("found", ",")).alias("hit"))
        keyed = hits.select("doc_id", F.split("hit", ":")[0].cast("int").alias("key"), F.split("hit", ":")[1].cast("long").alias("distance"))
        out.append(keyed.join(F.broadcast(names), "key").select("doc_id", "item_id", "distance"))
    if not out:
        return spark.createDataFrame([], f"doc_id {id_type}, item_id {item_type}, distance long")
    return reduce(DataFrame.unionByName, out)


def without_leaks(docs: DataFrame, benchmark: DataFrame, rate: float = 0.1, least_piece: int = 1, block_chars: int = 4_000_000) -> DataFrame:
    """Rows of ``docs`` in which no benchmark item occurs; columns and clean rows stay as they were."""
    spark = docs.sparkSession
    for _, items in blocks_of(benchmark, rate, least_piece, block_chars):
        shared = spark.sparkContext.broadcast((uuid.uuid4().hex, items))

        docs = docs.filter(clean_test(shared)("text"))
    return docs


def found_in(shared, owner: list[int]) -> Callable[[list[str | None]], list]:
    """For texts, the items found as ``key:distance``, comma-joined."""

    def answer(texts: list[str | None]) -> list:
        out = []
        for t in texts:
            best: dict[int, int] = {}
            for k, d in finder_of(shared).matches(plain(t)):
                best[owner[k]] = min(d, best.get(owner[k], d))
            out.append(",".join(f"{k}:{d}" for k, d in best.items()))
        return [out]

    return answer


def clean_test(shared):
    @F.pandas_udf("boolean")
    def clean(text: pd.Series) -> pd.Series:
        return pd.Series([not finder_of(shared).matches(plain(t if isinstance(t, str) else "")) for t in text], index=text.index, dtype=bool)

    return clean
