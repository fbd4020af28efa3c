"""Self-joins without their pairs, and inputs beyond independent 0/1 tuples."""

from __future__ import annotations

from functools import reduce
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.prob import hash52
from .model import Base, UncertainFrame


def power_of_key(uf: UncertainFrame, key: list[str], m: int) -> DataFrame:
    """Expected multiplicity per key of the m-fold self-join on that key (m up to 4), from one aggregate.

    A key's count is a sum of independent 0/1 variables, whose cumulants add; the m-th moment follows from them.
    """
    (b,) = uf.lineage
    p = F.col(b.p)
    kinds = [p, p - p * p, p * (1 - p) * (1 - 2 * p), p * (1 - p) * (1 - 6 * p + 6 * p * p)]
    if not 1 <= m <= len(kinds):
        raise ValueError("m must be from 1 to 4")
    sums = uf.df.groupBy(*key).agg(*[F.sum(k).alias(f"__k{i}") for i, k in enumerate(kinds[:m], 1)])
    moments: list[Column] = [F.lit(1.0)]
    for n in range(1, m + 1):
        moments.append(reduce(lambda a, c: a + c, [comb(n - 1, k - 1) * F.col(f"__k{k}") * moments[n - k] for k in range(1, n + 1)]))
    return sums.select(*key, moments[m].alias("em"))


def power_beside(center: UncertainFrame, arms: UncertainFrame, on: tuple[str, str], m: int, by: list[str]) -> DataFrame:
    """Expected multiplicity of ``center`` joined with ``m`` aliases of one other table, without their m-tuples: the moment of each
    key's count is worked out before the join. ``on`` has the columns of ``center`` and of ``arms``; ``by`` is of ``center``."""
    if {b.relation for b in center.lineage} & {b.relation for b in arms.lineage}:
        raise ValueError("both sides use one table")
    sums = power_of_key(arms, [on[1]], m).select(F.col(on[1]).alias("__key"), F.col("em").alias("__m"))
    rows = center.df.withColumn("__x", center.monomial()).join(sums, F.col(on[0]) == F.col("__key"))
    return rows.groupBy(*by).agg(F.sum(F.col("__x") * F.col("__m")).alias("em"))


def annotate_block(df: DataFrame, relation: str, block: str, alternative: str, p: str, alias: str | None = None) -> UncertainFrame:
    """Alternatives of one block exclude each other; the variable is (block, alternative)."""
    base = Base(alias or relation, relation)
    v = F.struct(F.col(block).alias("block"), F.col(alternative).alias("alt"))
    return UncertainFrame(df.select("*", v.alias(base.v), F.col(p).cast("double").alias(base.p)), (base,))


def block_monomial(uf: UncertainFrame) -> Column:
    """Zero where two alternatives of a block meet, else the product over distinct blocks."""
    factors = []
    for i, b in enumerate(uf.lineage):
        v, x = F.col(b.v), F.col(b.p)
        for a in [a for a in uf.lineage[:i] if a.relation == b.relation]:
            u = F.col(a.v)
            x = F.when(v.eqNullSafe(u), 1.0).when(v["block"] == u["block"], 0.0).otherwise(x)
        factors.append(x)
    return reduce(lambda x, y: x * y, factors, F.lit(1.0))


def raw_moment(dist: Column, power: Column | int) -> Column:
    """E[X^power] of a multiplicity X whose chance of being i is ``dist[i]``."""
    at = F.transform(dist, lambda p, i: p * F.pow(i.cast("double"), power))
    return F.aggregate(at, F.lit(0.0), lambda a, x: a + x)


def count_monomial(uses: list[tuple[str, str]]) -> Column:
    """Expectation of a row's monomial from (variable, distribution) column pairs of one table: each distinct variable
    gives the moment of its exponent."""
    factors = []
    for i, (v, d) in enumerate(uses):
        seen = reduce(lambda a, c: a | c, [F.col(v).eqNullSafe(F.col(w)) for w, _ in uses[:i]], F.lit(False))
        power = reduce(lambda a, c: a + c, [F.col(v).eqNullSafe(F.col(w)).cast("int") for w, _ in uses])
        factors.append(F.when(seen, 1.0).otherwise(raw_moment(F.col(d), power)))
    return reduce(lambda x, y: x * y, factors, F.lit(1.0))


def make_alternatives(df: DataFrame, key: str, column: str, share: float, most: int, seed: int = 42) -> DataFrame:
    """Attribute-level uncertainty: that share of rows gets 2 to ``most`` equally likely values of an integer column.

    Adds ``alt_id`` and ``alt_p``; alternative 0 keeps the value. All numbers are hashes of the key.
    """
    h = lambda tag: F.pmod(hash52(F.concat_ws(":", F.lit(str(seed)), F.lit(tag), F.col(key).cast("string"))), F.lit(1_000_000))
    n = F.when(h("pick") < int(share * 1_000_000), 2 + F.pmod(h("many"), F.lit(most - 1))).otherwise(1)
    rows = df.withColumn("__n", n).withColumn("alt_id", F.explode(F.sequence(F.lit(0), (F.col("__n") - 1).cast("int"))))
    moved = F.when(F.col("alt_id") == 0, F.col(column)).otherwise(F.col(column) + F.col("alt_id"))
    return rows.withColumn(column, moved).withColumn("alt_p", 1.0 / F.col("__n")).drop("__n")
