"""Positions in an order, without pulling all rows of a key into one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.functions.lineage import stored

#: Rows of a frame up to which it is broadcast: keys of a rank are bins, of which a domain has few. Beyond, the join is shuffled.
MOST_BROADCAST = 200_000
_INSIDE = (1 << 33) - 1


def sharded_rank(df: DataFrame, order: list[Column | str], keys: list[str] | tuple = (), out: str = "rank", chunks: int | None = None) -> DataFrame:
    """Adds `out`, the row's place (from 0) in `order` within `keys`; ties need a total order to be told apart.

    One exchange puts rows into sorted ranges of (keys, order), in which each row is numbered as it is written. Everything after reads that
    one table, so that rows, their ranges and the counts of ranges can't disagree, whatever columns a later plan wants: a
    range's rows stand behind those of all ranges before it (a row for each range), a key's behind the place of its first row (a row for
    each key). A key of any size spreads over many ranges, and no row moves a second time.

    An empty table gives no rows; null keys are one key; null order values come first, as in Spark's sorts.
    """
    keys = list(keys)
    by = [*[F.col(k) for k in keys], *order]
    spread = (df.repartitionByRange(chunks, *by) if chunks else df.repartitionByRange(*by)).sortWithinPartitions(*by)
    at = _fresh(df, "_at")
    placed = numbered(spread, at)
    if not keys:
        return placed.select(*df.columns, F.col(at).alias(out))
    start, own = _fresh(df, "_start"), {k: _fresh(df, f"_of_{k}") for k in keys}
    starts = small(stored(placed.groupBy(*[F.col(k).alias(own[k]) for k in keys]).agg(F.min(at).alias(start)), "rank-starts"))
    same = F.lit(True)
    for k in keys:
        same = same & F.col(k).eqNullSafe(F.col(own[k]))
    return placed.join(starts, same).select(*df.columns, (F.col(at) - F.col(start)).alias(out))


def _fresh(df: DataFrame, name: str) -> str:
    """A name that df has no column of."""
    while name in df.columns:
        name += "_"
    return name


def numbered(df: DataFrame, out: str) -> DataFrame:
    """Adds `out`, the row's place (from 0) in df as it stands: partition after partition. df is written once, and numbered as it is written."""
    # The number of the partition in the upper bits, that of the row in the lower 33.
    at, of, before, n = (_fresh(df, name) for name in ("_number", "_chunk", "_before", "_n"))
    made = stored(df.withColumn(at, F.monotonically_increasing_id()), "numbered")
    chunk = F.shiftright(at, 33)
    sizes = made.groupBy(chunk.alias(of)).agg(F.count("*").alias(n))
    earlier = Window.orderBy(of).rowsBetween(Window.unboundedPreceding, -1)  # one row for each partition
    offsets = sizes.select(of, F.coalesce(F.sum(n).over(earlier), F.lit(0)).alias(before))
    met = made.join(F.broadcast(offsets), chunk == F.col(of))  # one row for each partition
    return met.select(*[F.col(f"`{c}`") for c in df.columns], (F.col(before) + F.col(at).bitwiseAND(F.lit(_INSIDE))).alias(out))


def small(df: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """df with a hint to broadcast it, if it is counted to have at most `most` rows; df as it is beyond that. Use it on what is cheap to count."""
    return F.broadcast(df) if df.count() <= most else df


def cell_join(rows: DataFrame, place: str, spans: DataFrame, low: str, high: str, keys: list[str], cell: int = 1024) -> DataFrame:
    """rows with the span [low, high) of equal keys that holds their place: an equality join on cells of `cell` places, then a filter."""
    first, last = F.floor(F.col(low) / cell), F.floor((F.col(high) - 1) / cell)
    cut = spans.where(F.col(high) > F.col(low)).withColumn("_cell", F.explode(F.sequence(first, last)))
    return rows.withColumn("_cell", F.floor(F.col(place) / cell)).join(cut, [*keys, "_cell"]).where((F.col(place) >= F.col(low)) & (F.col(place) < F.col(high))).drop("_cell")
