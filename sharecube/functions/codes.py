"""Sets of dimensions as integers: dimension i is bit i, a set the sum of its bits."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def encode(dims: Sequence[str], subset: Sequence[str]) -> int:
    return sum(1 << dims.index(name) for name in subset)


def decode(code: int, dims: Sequence[str]) -> tuple[str, ...]:
    return tuple(name for i, name in enumerate(dims) if code >> i & 1)


def parent(code: int) -> int:
    """The set without its last dimension."""
    return code ^ (1 << code.bit_length() - 1) if code else 0


def level(code: int) -> int:
    return code.bit_count()


def is_subset(a: int, b: int) -> bool:
    return a & ~b == 0


def pairs_in_cuboid(size: int) -> int:
    return 2**size - 1


def pairs_in_cube(d: int) -> int:
    return 3**d - 2**d


def enumerate_pairs(d: int, include_grand_total: bool = True) -> Iterator[tuple[int, int]]:
    """(cuboid, whole key) for every cuboid and every proper subset of it."""
    for g in range(1, 1 << d):
        rest = g
        while rest:
            rest = (rest - 1) & g
            if rest or include_grand_total:
                yield g, rest


def level_column(code: Column) -> Column:
    return F.bit_count(code)


def parent_column(code: Column, d: int) -> Column:
    """The same as :func:`parent` in an expression."""
    return F.coalesce(*[F.when(code >= (1 << i), code.bitwiseXOR(F.lit(1 << i))) for i in range(d - 1, -1, -1)], F.lit(0)).cast("int")
