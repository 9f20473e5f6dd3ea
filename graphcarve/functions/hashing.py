"""Integer hash that Spark and DuckDB compute alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2**31 - 1
#: Fixed values of the quadratic generator.
A, B = 48271, 16807


def mix(value: Column | str, seed: Column | int = 0) -> Column:
    """In [0, PRIME). Quadratic, since a linear generator gives neighbouring ids correlated bits; every product stays below 2^63."""
    value = F.col(value) if isinstance(value, str) else value
    seed = F.lit(seed) if isinstance(seed, int) else seed
    x = F.pmod(value.cast("long"), F.lit(PRIME))
    return (((x * x) % PRIME) * A + x * B + seed) % PRIME


def mix_sql(value: str, seed: str | int = 0) -> str:
    x = f"(CAST({value} AS BIGINT) % {PRIME})"
    return f"((({x} * {x}) % {PRIME}) * {A} + {x} * {B} + {seed}) % {PRIME}"


def mix_int(value: int, seed: int = 0) -> int:
    x = value % PRIME
    return ((x * x) % PRIME * A + x * B + seed) % PRIME


#: Fixed value: how far apart the seeds of spread() lie; a seed that is only added would leave every id on its side for ever.
STRIDE = 1_000_003


def spread(value: Column | str, seed: int = 0) -> Column:
    """In [0, 2^21): the upper bits, which also differ between small neighbouring values."""
    value = F.col(value) if isinstance(value, str) else value
    return F.floor(mix(value + F.lit(seed * STRIDE)) / 1024)


def spread_sql(value: str, seed: int = 0) -> str:
    return f"(({mix_sql(f'({value} + {seed * STRIDE})')}) // 1024)"


def coin(value: Column | str, seed: int) -> Column:
    """True for about half of all values, another half for each seed."""
    return spread(value, seed) % 2 == 0


def coin_sql(value: str, seed: int) -> str:
    return f"({spread_sql(value, seed)} % 2 = 0)"
