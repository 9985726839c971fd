"""Secret sharing of integers between two servers, as two frames; nothing on one side alone tells the values.

Kinds: "sum" (a value is the sum of its shares modulo 2 ** 32), "xor" (32 bits) and "xor64" (all 64 bits of a long, negative ones too). A row is known by
one key column or several, such as a store's node and position.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemark.functions.lineage import cut

RING = 1 << 32
Keys = str | list[str]


def _keys(key: Keys) -> list[str]:
    return [key] if isinstance(key, str) else list(key)


def _digits(seed, keys: list[str], column: str, first: int) -> Column:
    """32 bits of a digest, from hex digit `first` on."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *[F.col(k).cast("string") for k in keys], F.lit(column))), first, 8), 16, 10).cast("long")


def _mask(seed, keys: list[str], column: str, kind: str) -> Column:
    """A ring element; with seed None a random one, else fixed by (seed, row, column)."""
    part = (lambda first: F.floor(F.rand() * F.lit(float(RING))).cast("long")) if seed is None else (lambda first: _digits(seed, keys, column, first))
    return F.shiftleft(part(9), 32).bitwiseOR(part(1)) if kind == "xor64" else part(1)


def split_shares(df: DataFrame, key: Keys, columns: list[str], kind: str = "sum", seed=1) -> tuple[DataFrame, DataFrame]:
    """(server 0's frame, server 1's frame): key and a share of each column (integers in the ring, wrapped)."""
    keys = _keys(key)
    masked = df.select(*keys, *[_mask(seed, keys, c, kind).alias(f"_{c}") for c in columns], *columns)
    if seed is None:
        # Random masks must be the same for both frames.
        masked = cut(masked)
    whole = lambda c: F.col(c).cast("long")
    ring = lambda c: F.pmod(whole(c), F.lit(RING))
    other = {
        "sum": lambda c: F.pmod(ring(c) - F.col(f"_{c}"), F.lit(RING)), "xor": lambda c: ring(c).bitwiseXOR(F.col(f"_{c}")), "xor64": lambda c: whole(c).bitwiseXOR(F.col(f"_{c}")),
    }[kind]
    return masked.select(*keys, *[F.col(f"_{c}").alias(c) for c in columns]), masked.select(*keys, *[other(c).alias(c) for c in columns])


def join_shares(a: DataFrame, b: DataFrame, key: Keys, columns: list[str], kind: str = "sum") -> DataFrame:
    """The values again: what an analyst does with what both servers sent."""
    keys = _keys(key)
    both = a.select(*keys, *[F.col(c).alias(f"_{c}") for c in columns]).join(b, keys)
    value = (lambda c: F.pmod(F.col(f"_{c}") + F.col(c), F.lit(RING))) if kind == "sum" else (lambda c: F.col(f"_{c}").bitwiseXOR(F.col(c)))
    return both.select(*keys, *[value(c).alias(c) for c in columns])


def add_shares(a: DataFrame, b: DataFrame, key: Keys, columns: list[str]) -> DataFrame:
    """Shares of sums, from one server's shares of the terms: nothing is exchanged."""
    keys = _keys(key)
    both = a.join(b.select(*keys, *[F.col(c).alias(f"_{c}") for c in columns]), keys)
    return both.select(*keys, *[F.pmod(F.col(c) + F.col(f"_{c}"), F.lit(RING)).alias(c) for c in columns])


def sum_shares(df: DataFrame, by: list[str], columns: list[str]) -> DataFrame:
    """One server's shares of group sums."""
    return df.groupBy(*by).agg(*[F.pmod(F.sum(c), F.lit(RING)).alias(c) for c in columns])
