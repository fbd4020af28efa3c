"""Uncertain tables: a row exists independently with a probability. A frame carries, beside its ordinary columns, one
(variable, probability) pair of columns per base table it came from; that is its lineage as a sum of products, one
product per row. Select, project, join and bag union are ordinary DataFrame operations on such frames."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import prob as P


class UnsupportedQueryError(ValueError):
    """The query is outside positive relational algebra under bags."""


@dataclass(frozen=True)
class Base:
    """One use of a base table: its alias in the query and the table's name (equal for self-joins)."""

    alias: str
    relation: str

    @property
    def v(self) -> str:
        return f"__v_{self.alias}"

    @property
    def p(self) -> str:
        return f"__p_{self.alias}"

    @property
    def b(self) -> str:
        """Presence bits, where the frame carries sampled worlds."""
        return f"__b_{self.alias}"


@dataclass(frozen=True)
class UncertainFrame:
    df: DataFrame
    lineage: tuple[Base, ...]

    @property
    def columns(self) -> list[str]:
        hidden = {x for b in self.lineage for x in (b.v, b.p, b.b)}
        return [c for c in self.df.columns if c not in hidden]

    def where(self, condition: Column | str) -> UncertainFrame:
        return UncertainFrame(self.df.where(condition), self.lineage)

    def project(self, *columns: Column | str) -> UncertainFrame:
        """Lineage columns, and presence bits where there are any, always stay."""
        hidden = [x for b in self.lineage for x in (b.v, b.p, b.b) if x != b.b or b.b in self.df.columns]
        return UncertainFrame(self.df.select(*columns, *hidden), self.lineage)

    def join(self, other: UncertainFrame, on) -> UncertainFrame:
        if {b.alias for b in self.lineage} & {b.alias for b in other.lineage}:
            raise ValueError("aliases must differ")
        return UncertainFrame(self._present().join(other._present(), on), self.lineage + other.lineage)

    def _present(self) -> DataFrame:
        """A base table that carries sampled worlds, without the rows that none of them has."""
        if len(self.lineage) == 1 and self.lineage[0].b in self.df.columns:
            return self.df.where(F.exists(self.lineage[0].b, lambda x: x != 0))
        return self.df

    def natural_join(self, other: UncertainFrame) -> UncertainFrame:
        """Join on all common visible columns, kept once; without any it is the product."""
        common = [c for c in self.columns if c in other.columns]
        if {b.alias for b in self.lineage} & {b.alias for b in other.lineage}:
            raise ValueError("aliases must differ")
        return UncertainFrame(self.df.join(other.df, common) if common else self.df.crossJoin(other.df), self.lineage + other.lineage)

    def cross(self, other: UncertainFrame) -> UncertainFrame:
        """The product, as the query asks for it."""
        return self.join(other, F.lit(True))

    def lookup(self, certain: DataFrame, on, how: str = "inner") -> UncertainFrame:
        """Join with a certain table: no lineage is added, so inner, left, semi and anti joins are all right."""
        if how not in ("inner", "left", "left_semi", "left_anti"):
            raise UnsupportedQueryError(f"{how} join with a certain table")
        return UncertainFrame(self.df.join(certain, on, how), self.lineage)

    def _refuse(self, name: str):
        raise UnsupportedQueryError(f"{name} of uncertain rows is not monotone under bags; only select, project, join and bag union are")

    def distinct(self):
        self._refuse("distinct")

    def except_all(self, other):
        self._refuse("difference")

    def intersect(self, other):
        self._refuse("intersection")

    def outer_join(self, other, on):
        self._refuse("outer join")

    def anti_join(self, other, on):
        self._refuse("anti join")

    def union(self, other: UncertainFrame) -> UncertainFrame:
        """Bag union; the side that lacks a base table has a null variable of probability 1 there."""
        every = tuple(dict.fromkeys(self.lineage + other.lineage))

        def padded(uf: UncertainFrame, peer: UncertainFrame) -> DataFrame:
            kinds = dict(peer.df.dtypes)
            gaps = [b for b in every if b not in uf.lineage]
            pads = [c for b in gaps for c in (F.lit(None).cast(kinds[b.v]).alias(b.v), F.lit(1.0).alias(b.p))]
            return uf.df.select("*", *pads)

        return UncertainFrame(padded(self, other).unionByName(padded(other, self)), every)

    def monomial(self) -> Column:
        """Product of the probabilities of a row's distinct variables. Only uses of one table can share a variable, so
        only these are compared; the expression stays inside generated code."""
        factors = []
        for i, b in enumerate(self.lineage):
            same = [F.col(b.v).eqNullSafe(F.col(a.v)) for a in self.lineage[:i] if a.relation == b.relation]
            seen = reduce(lambda x, y: x | y, same) if same else None
            factors.append(F.col(b.p) if seen is None else F.when(seen, 1.0).otherwise(F.col(b.p)))
        return reduce(lambda x, y: x * y, factors) if factors else F.lit(1.0)


def assert_key_unique(df: DataFrame, key: list[str]) -> None:
    """Variables must name one tuple each."""
    if not df.groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty():
        raise ValueError(f"{key} is not a key")


def annotate(df: DataFrame, relation: str, key: list[str], alias: str | None = None, mode: str = "grid", seed: int = 42, column: str | float | None = None, unique: bool = False) -> UncertainFrame:
    """A base table with its variable and probability (``grid``, ``uniform``, ``constant`` or ``column``); no shuffle.

    The key must name one row each, else rows would share a variable. It is tested here, by one aggregate over the table;
    ``unique`` states that it is known.
    """
    if not unique:
        assert_key_unique(df, key)
    base = Base(alias or relation, relation)
    text = P.key_text(df, key)
    p = {"grid": lambda: P.grid(seed, relation, text), "uniform": lambda: P.uniform(seed, relation, text), "constant": lambda: F.lit(float(column)), "column": lambda: F.col(column).cast("double")}[mode]()
    number = len(key) == 1 and dict(df.dtypes)[key[0]] in ("tinyint", "smallint", "int", "bigint")
    v = F.col(key[0]).cast("bigint") if number else text
    return UncertainFrame(df.select("*", v.alias(base.v), p.alias(base.p)), (base,))
