"""Mask frontiers: antichains of label sets, each set a bit mask in a bigint.

All are column expressions, so plans that use them stay in the JVM. Most edges of real graphs carry one mask; those take
a short path without lambdas.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

#: Labels that a word of a mask holds.
WORD = 62


def let(value: Column, body) -> Column:
    """body(x) with x bound to ``value``, which is evaluated once even where body uses it in lambdas."""
    return F.transform(F.array(value), body)[0]


def subset(a: Column, b: Column) -> Column:
    """Whether mask a lies within mask b."""
    return a.bitwiseAND(F.bitwise_not(b)) == 0


def minimal(masks: Column) -> Column:
    """The inclusion-minimal masks, ascending, each once."""
    antichain = lambda d: F.array_sort(F.filter(d, lambda x: ~F.exists(d, lambda y: (y != x) & subset(y, x))))
    return F.when(F.size(masks) <= 1, masks).otherwise(let(F.array_distinct(masks), antichain))


def cross(a: Column, b: Column) -> Column:
    """Frontier of two edges in a row: minimal unions of a mask of each."""
    one = F.array(a[0].bitwiseOR(b[0]))
    every = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x.bitwiseOR(y))))
    return F.when((F.size(a) == 1) & (F.size(b) == 1), one).otherwise(minimal(every))


def merge(*frontiers: Column) -> Column:
    """Frontier of parallel edges."""
    return minimal(F.concat(*frontiers))


def merge_agg(phi: Column) -> Column:
    """Aggregate form of merge. Distinct masks of a group are at most 2**labels, and far fewer in practice, so the set
    that a group gathers is bounded by the alphabet and not by its rows when ``phi`` is exploded; see merge_rows."""
    return minimal(F.flatten(F.collect_set(phi)))


def admits(phi: Column, delta: Column) -> Column:
    """Whether some mask lies within delta."""
    return F.when(F.size(phi) == 1, subset(phi[0], delta)).otherwise(F.exists(phi, lambda x: subset(x, delta)))


def covers(a: Column, b: Column) -> Column:
    """Whether every mask of b contains some mask of a."""
    return F.forall(b, lambda y: F.exists(a, lambda x: subset(x, y)))


def common(phi: Column) -> Column:
    """The labels that all masks of a frontier share. A frontier covers another only if its common labels lie within the
    other's; for frontiers of one mask each, just then."""
    return F.when(F.size(phi) == 1, phi[0]).otherwise(F.aggregate(phi, F.lit(-1).cast("bigint"), lambda m, x: m.bitwiseAND(x)))


def mask_of(bits: Column) -> Column:
    """Mask of an array of bit numbers."""
    return F.aggregate(bits, F.lit(0).cast("bigint"), lambda m, b: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), b.cast("int"))))


# Wide masks: arrays of bigint words, for alphabets beyond 62 labels. A frontier is an array of wide masks.


def wide_or(a: Column, b: Column) -> Column:
    zero = F.lit(0).cast("bigint")
    return F.zip_with(a, b, lambda x, y: F.coalesce(x, zero).bitwiseOR(F.coalesce(y, zero)))


def wide_subset(a: Column, b: Column) -> Column:
    zero = F.lit(0).cast("bigint")
    return F.forall(F.zip_with(a, b, lambda x, y: subset(F.coalesce(x, zero), F.coalesce(y, zero))), lambda x: x)


def wide_minimal(masks: Column) -> Column:
    return let(F.array_distinct(masks), lambda d: F.array_sort(F.filter(d, lambda x: ~F.exists(d, lambda y: (y != x) & wide_subset(y, x)))))


def wide_cross(a: Column, b: Column) -> Column:
    return wide_minimal(F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: wide_or(x, y)))))


def wide_merge(*frontiers: Column) -> Column:
    return wide_minimal(F.concat(*frontiers))


def wide_admits(phi: Column, delta: Column) -> Column:
    return F.exists(phi, lambda x: wide_subset(x, delta))


def wide_covers(a: Column, b: Column) -> Column:
    return F.forall(b, lambda y: F.exists(a, lambda x: wide_subset(x, y)))


def wide_common(phi: Column) -> Column:
    """The same with the words of each mask laid over one another: one word, for the first half of the rule alone."""
    laid = lambda mask: F.aggregate(mask, F.lit(0).cast("bigint"), lambda m, w: m.bitwiseOR(w))
    return F.aggregate(phi, F.lit(-1).cast("bigint"), lambda m, x: m.bitwiseAND(laid(x)))


def wide_of(bits: Column, words: int) -> Column:
    """Wide mask of bit numbers, 62 to a word."""
    within = lambda w: F.filter(bits, lambda b: F.floor(b / WORD) == w)
    return F.array(*[mask_of(F.transform(within(w), lambda b: b % WORD)) for w in range(words)])


def wide_merge_agg(phi: Column) -> Column:
    return wide_minimal(F.flatten(F.collect_set(phi)))


@dataclass(frozen=True)
class Algebra:
    """What frontiers of one kind of mask are worked with; ``words`` counts the words that a frontier holds."""

    minimal: Callable
    cross: Callable
    merge_agg: Callable
    admits: Callable
    covers: Callable
    common: Callable
    words: Callable
    nothing: Callable


NARROW = Algebra(minimal, cross, merge_agg, admits, covers, common, F.size, lambda: F.lit(0).cast("bigint"))
WIDE = Algebra(wide_minimal, wide_cross, wide_merge_agg, wide_admits, wide_covers, wide_common, lambda phi: F.size(F.flatten(phi)), lambda: F.array().cast("array<bigint>"))


def is_wide(frame: DataFrame, phi: str = "phi") -> bool:
    return isinstance(frame.schema[phi].dataType.elementType, ArrayType)


def algebra(frame: DataFrame, phi: str = "phi") -> Algebra:
    """The algebra of a frame's frontiers, by their type."""
    return WIDE if is_wide(frame, phi) else NARROW


# The same masks outside of Spark: Python integers and numpy words.


def whole(mask) -> int:
    """A mask of either kind as one integer."""
    return int(mask) if np.ndim(mask) == 0 else sum(int(w) << (WORD * i) for i, w in enumerate(mask))


def words_of(mask, width: int) -> np.ndarray:
    """A mask of either kind as ``width`` words; words that it lacks are empty."""
    given = np.atleast_1d(np.asarray(mask, np.int64))[:width]
    return np.concatenate([given, np.zeros(width - len(given), np.int64)])


def mask_rows(masks) -> np.ndarray:
    """A column of masks as a matrix of a row each."""
    rows = list(masks)
    return np.array([np.atleast_1d(np.asarray(x, np.int64)) for x in rows], np.int64) if rows else np.zeros((0, 1), np.int64)


def bits_mask(bits: list[int], labels: int) -> int | list[int]:
    """Mask of bit numbers as graphs with so many labels hold it."""
    if labels <= WORD:
        return sum(1 << b for b in set(bits))
    return [sum(1 << (b % WORD) for b in set(bits) if b // WORD == w) for w in range(-(-labels // WORD))]
