"""Places of regular-expression matches, in code points, with built-in functions alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = "array<struct<s:int,e:int,v:string,b:string>>"
#: Matches that are summed up one after another; blocks of them get their offsets in a second step.
BLOCK = 128


def found(text: Column, pattern: str) -> Column:
    """All leftmost, non-overlapping matches as strings."""
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, which is computed once however often the body's functions look at it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def in_blocks(items: Column, block: int = BLOCK) -> Column:
    """``items``, which isn't empty, as an array of arrays of ``block`` of them."""
    count = F.size(items)
    each = lambda b: F.transform(F.sequence(b * block, F.least(b * block + block, count) - 1), lambda i: F.get(items, i))
    return F.transform(F.sequence(F.lit(0), F.floor((count - 1) / block).cast("int")), each)


def placed(text: Column, hits: Column, pattern: str, around: int = 0) -> Column:
    """``hits`` (from ``found``) with start, end and the ``around`` characters before each.

    What lies between matches is what a split by the same pattern leaves, so running sums of lengths give the places:
    of blocks of matches, then of the matches of each block. So the work is near linear in the number of matches.
    """
    pieces = F.split(text, pattern, -1)
    before = (lambda p: F.substring(p, -around, around)) if around else (lambda p: F.lit(""))
    pairs = F.zip_with(F.slice(pieces, 1, F.size(hits)), hits, lambda p, v: F.struct(F.length(p).alias("gap"), F.length(v).alias("size"), v.alias("v"), before(p).alias("b")))

    def offset(acc: Column, block: Column) -> Column:
        whole = F.aggregate(block, acc["at"], lambda n, x: n + x["gap"] + x["size"])
        return F.struct(whole.alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        s = acc["at"] + x["gap"]
        e = s + x["size"]
        return F.struct(e.alias("at"), F.concat(acc["out"], F.array(F.struct(s.alias("s"), e.alias("e"), x["v"].alias("v"), x["b"].alias("b")))).alias("out"))

    def summed(blocks: Column) -> Column:
        offsets = F.aggregate(blocks, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out")), offset, lambda acc: acc["out"])
        inside = lambda block, at: F.aggregate(block, F.struct(at.alias("at"), F.array().cast(SPAN).alias("out")), step, lambda acc: acc["out"])
        return F.flatten(F.zip_with(blocks, offsets, inside))

    every = bound(pairs, lambda p: bound(in_blocks(p), summed))
    return F.when(F.size(hits) > 0, every).otherwise(F.array().cast(SPAN))


def apart_from(spans: Column, others: Column) -> Column:
    """``spans`` (s, e, ...) that overlap none of ``others``, which are in order and don't overlap each other."""

    def clear(blocks: Column) -> Column:
        meets = lambda y, x: (y["s"] < x["e"]) & (x["s"] < y["e"])
        near = lambda block, x: (F.get(block, F.lit(0))["s"] < x["e"]) & (x["s"] < F.element_at(block, -1)["e"]) & F.exists(block, lambda y: meets(y, x))
        return F.filter(spans, lambda x: ~F.exists(blocks, lambda block: near(block, x)))

    held = bound(others, lambda o: F.when(F.size(o) > 0, bound(in_blocks(o), clear)).otherwise(spans))
    return F.when(F.size(spans) > 0, held).otherwise(spans)


def joined(spans: Column) -> Column:
    """``kind:start:end`` of an array of (s, rank, e, kind) structs, sorted and comma-joined."""
    return F.array_join(F.transform(F.array_sort(spans), lambda x: F.concat_ws(":", x["kind"], x["s"], x["e"])), ",")
