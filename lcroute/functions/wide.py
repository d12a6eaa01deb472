"""Masks for alphabets beyond 63 labels: arrays of 32-bit words in BIGINTs, equal lengths."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

WORD = 32


def wide_mask(labels: Column, alphabet: int) -> Column:
    words = -(-alphabet // WORD)
    return F.transform(
        F.sequence(F.lit(0), F.lit(words - 1)),
        lambda i: F.aggregate(
            F.filter(labels, lambda x: F.floor(x / WORD) == i), F.lit(0).cast("bigint"), lambda m, x: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), (x % WORD).cast("int")))
        ),
    )


def wide_subset(a: Column, b: Column) -> Column:
    return F.forall(F.zip_with(a, b, lambda x, y: x.bitwiseAND(F.bitwise_not(y))), lambda x: x == 0)


def wide_union(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def wide_count(a: Column) -> Column:
    return F.aggregate(a, F.lit(0), lambda n, x: n + F.bit_count(x))
