"""Column expressions: seeded draws, binomials, set operations."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Range of a draw: 13 hexadecimal digits.
DRAW_BITS = 52
DRAW_RANGE = 1 << DRAW_BITS


def draw(seed: int, stream: str, *key: Column) -> Column:
    """A 52-bit integer that depends on seed, stream and key alone, so partitioning changes no graph."""
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(stream), *[k.cast("string") for k in key])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")


def below(share: float) -> int:
    """The draws under this bound are the given share of all."""
    return int(share * DRAW_RANGE)


def draw_sql(seed: int, stream: str, *key: str) -> str:
    """draw() in DuckDB."""
    return f"('0x' || substr(md5(concat_ws('|', '{seed}', '{stream}', {', '.join(f'CAST({k} AS VARCHAR)' for k in key)})), 1, 13))::BIGINT"


def binomial(n: Column, k: int) -> Column:
    """n over k as DECIMAL(38,0); 0 if n < k. Each factor divides without remainder before the next is multiplied."""
    out = F.lit(1).cast("decimal(38,0)")
    for x in range(1, k + 1):
        step = (n - (x - 1)).cast("decimal(18,0)")
        out = F.floor((out * step).cast("decimal(38,0)") / F.lit(x).cast("decimal(18,0)")).cast("decimal(38,0)")
    return F.when(n < k, F.lit(0).cast("decimal(38,0)")).otherwise(out)


def jaccard(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)) / F.greatest(F.size(F.array_union(a, b)), F.lit(1))


def subsets(items: Column, k: int) -> Column:
    """All k-subsets of a sorted array, each sorted; grown element by element."""
    sets = F.transform(items, lambda x: F.array(x))
    for _ in range(k - 1):
        sets = F.flatten(F.transform(sets, lambda s: F.transform(F.filter(items, lambda x: x > F.element_at(s, -1)), lambda x: F.concat(s, F.array(x)))))
    return sets
