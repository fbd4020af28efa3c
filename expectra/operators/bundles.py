"""Monte-Carlo baseline: every base row carries one presence bit per sampled world, and a query is run once over all worlds.

A bit is a 16-bit slice of a hash of (seed, table, variable, world), so a repeated variable has equal bits. Bits are made once
per base row, 64 worlds to a number; rows absent from all worlds are dropped before any join; a join ands the numbers.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Base, UncertainFrame

#: Worlds whose bits come from one md5 value, 16 bits each.
PER_HASH = 8


def _slices(b: Base, seed: int, worlds: int) -> Column:
    """md5 texts of a row, one for each ``PER_HASH`` worlds."""
    name = F.concat(F.lit(f"{seed}:{b.relation}:"), F.col(b.v).cast("string"), F.lit(":"))
    return F.transform(F.sequence(F.lit(0), F.lit((worlds - 1) // PER_HASH)), lambda c: F.md5(F.concat(name, c.cast("string")).cast("binary")))


def _threshold(p: Column) -> Column:
    """The 16-bit number below which a draw means present, in the hash's own digits, which order as numbers do."""
    return F.when(p >= 1, F.lit("g")).otherwise(F.lpad(F.lower(F.hex(F.ceil(p * 65536))), 4, "0"))


def with_bits(uf: UncertainFrame, worlds: int, seed: int) -> UncertainFrame:
    """A base table with its bits. Its joins drop the rows that no world has, after the query's own conditions."""
    (b,) = uf.lineage

    def eight(text, least, c):
        """The bits of one hash's worlds; worlds past the last one are absent."""
        bits = [F.when((F.substring(text, 4 * j + 1, 4) < least) & (c * PER_HASH + j < worlds), 1 << j).otherwise(0) for j in range(PER_HASH)]
        return reduce(lambda x, y: x + y, bits).cast("bigint")

    def word(parts, w):
        shifted = [F.call_function("shiftleft", F.coalesce(F.get(parts, w * 8 + j), F.lit(0).cast("bigint")), F.lit(8 * j)) for j in range(8)]
        return reduce(lambda x, y: x.bitwiseOR(y), shifted)

    once = lambda value, body: F.get(F.transform(F.array(value), body), F.lit(0))  # noqa: E731  worked out once, used many times
    parts = once(_threshold(F.col(b.p)), lambda least: F.transform(_slices(b, seed, worlds), lambda t, c: eight(t, least, c)))
    bits = once(parts, lambda x: F.transform(F.sequence(F.lit(0), F.lit((worlds - 1) // 64)), lambda w: word(x, w)))
    return UncertainFrame(uf.df.withColumn(b.b, bits), uf.lineage)


def expected(uf: UncertainFrame, by: list[str], worlds: int) -> DataFrame:
    """Mean count over the worlds, for a query whose base tables carry bits; answers in no world are not listed."""
    bits = reduce(lambda x, y: F.zip_with(x, y, lambda a, b: a.bitwiseAND(b)), [F.col(b.b) for b in uf.lineage])
    rows = uf.df.withColumn("__bits", bits).where(F.exists("__bits", lambda x: x != 0))
    count = F.aggregate("__bits", F.lit(0).cast("bigint"), lambda a, x: a + F.bit_count(x))
    return rows.groupBy(*by).agg((F.coalesce(F.sum(count), F.lit(0)) / worlds).alias("em_hat"))


def base_with(base: Callable[..., UncertainFrame], worlds: int, seed: int) -> Callable[..., UncertainFrame]:
    """A maker of base tables, from one that makes them without bits."""
    return lambda *args: with_bits(base(*args), worlds, seed)


def expected_rows(uf: UncertainFrame, by: list[str], worlds: int, seed: int) -> DataFrame:
    """The same estimate with one row per world, as reference for tests: any query's lineage, no bits needed."""
    df = uf.df.withColumn("__w", F.explode(F.sequence(F.lit(0), F.lit(worlds - 1))))
    for b in uf.lineage:
        name = F.concat(F.lit(f"{seed}:{b.relation}:"), F.col(b.v).cast("string"), F.lit(":"), F.floor(F.col("__w") / PER_HASH).cast("string"))
        number = F.conv(F.substring(F.md5(name.cast("binary")), (F.col("__w") % PER_HASH) * 4 + 1, F.lit(4)), 16, 10).cast("bigint")
        df = df.where(F.col(b.v).isNull() | (number < F.col(b.p) * 65536))
    return df.groupBy(*by).agg((F.count(F.lit(1)) / worlds).alias("em_hat"))
