"""Size of a form's search space, batch size, distances, and the diagonal walk through the space."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from math import gcd

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def space_size(sizes: list[int]) -> int:
    """Number of combinations (a Python int: no overflow)."""
    out = 1
    for size in sizes:
        out *= size
    return out


def batch_size(sizes: list[int]) -> int:
    """The larger of the largest factor and the bits that number the combinations; at least 1."""
    return max([1, *sizes, (space_size(sizes) - 1).bit_length()])


def with_space(factors: DataFrame) -> DataFrame:
    """Adds n_combinations, c, batch and cycles to rows with ``sizes array<int>``.

    The bit length of N - 1 is taken from its binary digits: a floating logarithm is off at large powers of two.
    """
    n = F.aggregate("sizes", F.lit(1).cast("long"), lambda x, y: x * y)
    bits = F.when(F.col("n_combinations") <= 1, 0).otherwise(F.length(F.bin(F.col("n_combinations") - 1)))
    return (
        factors.withColumn("n_combinations", n)
        .withColumn("c", F.coalesce(F.array_max("sizes"), F.lit(1)))
        .withColumn("batch", F.greatest(F.lit(1), "c", bits))
        .withColumn("cycles", F.ceil(F.col("n_combinations") / F.col("batch")).cast("long"))
    )


def hamming(a: Column | str, b: Column | str) -> Column:
    """Number of differing coordinates of two int arrays."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 0).otherwise(1)), F.lit(0), lambda s, x: s + x)


def seeded_order(size: int, *seed: object) -> list[int]:
    """Choices 0..size-1 in the order of md5(seed:...:choice), a repeatable permutation."""
    lead = ":".join(map(str, seed))
    return sorted(range(size), key=lambda v: hashlib.md5(f"{lead}:{v}".encode()).hexdigest())


@dataclass(frozen=True)
class Walk:
    """Diagonal walk: combination number k of the space as arithmetic on k.

    All factors advance by one at each step, each modulo its size. After ``period`` steps (the least common
    multiple) the walk would repeat; so blocks of that length are told apart by shifting the factors by the
    mixed-radix digits of the block's number. Every prefix uses the choices of each factor evenly (a gap of
    one at most inside a block) and no combination comes twice.
    """

    sizes: tuple[int, ...]
    radices: tuple[int, ...]
    period: int

    @staticmethod
    def of(sizes: list[int]) -> Walk:
        period, radices = 1, []
        for size in sizes:
            shared = gcd(period, size)
            radices.append(shared)
            period = period * size // shared
        return Walk(tuple(sizes), tuple(radices), period)

    def at(self, k: int, orders: list[list[int]] | None = None, shifts: list[list[int]] | None = None) -> list[int]:
        """Combination k on the driver (any size of space)."""
        block, out = k // self.period, []
        for j, size in enumerate(self.sizes):
            block, digit = divmod(block, self.radices[j])
            place = (k + (shifts[j][digit] if shifts else digit)) % size
            out.append(orders[j][place] if orders else place)
        return out

    def columns(self, k: Column, orders: list[list[int]] | None = None, shifts: list[list[int]] | None = None) -> list[Column]:
        """The same as expressions of a column of numbers; permutations are literal arrays as long as the factors."""
        pick = lambda values, i: F.element_at(F.array(*[F.lit(v) for v in values]), i.cast("int") + 1)
        block, out = F.call_function("div", k, F.lit(self.period)), []
        for j, size in enumerate(self.sizes):
            digit = block % F.lit(self.radices[j])
            block = F.call_function("div", block, F.lit(self.radices[j]))
            place = (k + (pick(shifts[j], digit) if shifts else digit)) % F.lit(size)
            out.append((pick(orders[j], place) if orders else place).cast("int"))
        return out
