"""Feature sets as bits of a LONG, in expressions that stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bit(fid: Column) -> Column:
    """The mask of one feature."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), fid.cast("int"))


def members(mask: Column, n: int) -> Column:
    """The feature numbers below ``n`` in a mask, ascending."""
    return F.filter(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.call_function("getbit", mask, i) == 1)


def submasks(mask: Column, n: int) -> Column:
    """All non-empty submasks, each once: 2**bit_count(mask) - 1 of them."""
    everything = F.aggregate(
        members(mask, n), F.array(F.lit(0).cast("long")), lambda found, i: F.concat(found, F.transform(found, lambda s: s.bitwiseOR(bit(i))))
    )
    return F.filter(everything, lambda s: s != 0)


def contains(mask: Column, part: Column) -> Column:
    return mask.bitwiseAND(part) == part


def disjoint(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b) == 0


def size(mask: Column) -> Column:
    return F.bit_count(mask)


def without(mask: Column, part: Column) -> Column:
    return mask.bitwiseAND(F.bitwise_not(part))


def array_to_mask(fids: Column) -> Column:
    """The mask of an array of feature numbers; null and repeated ones change nothing."""
    return F.aggregate(F.filter(fids, lambda i: i.isNotNull()), F.lit(0).cast("long"), lambda m, i: m.bitwiseOR(bit(i)))
