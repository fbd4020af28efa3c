"""Lineage polynomials as tables: one row per answer and monomial, with its coefficient."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import UncertainFrame


def standard(uf: UncertainFrame, by: list[str]) -> DataFrame:
    """(by, monomial, coeff): equal monomials merged; a monomial is a sorted array of (v, p), repeats kept."""
    factors = [F.when(F.col(b.v).isNotNull(), F.struct(F.concat_ws(":", F.lit(b.relation), F.col(b.v).cast("string")).alias("v"), F.col(b.p).alias("p"))) for b in uf.lineage]
    monomial = F.sort_array(F.array_compact(F.array(*factors)))
    return uf.df.select(*by, monomial.alias("monomial")).groupBy(*by, "monomial").agg(F.count(F.lit(1)).cast("decimal(38,0)").alias("coeff"))


def reduced(poly: DataFrame) -> DataFrame:
    """Exponents become one; monomials that turn equal merge."""
    by = [c for c in poly.columns if c not in ("monomial", "coeff")]
    return poly.withColumn("monomial", F.array_distinct("monomial")).groupBy(*by, "monomial").agg(F.sum("coeff").cast("decimal(38,0)").alias("coeff"))


def _value(poly: DataFrame, factor, name: str) -> DataFrame:
    by = [c for c in poly.columns if c not in ("monomial", "coeff")]
    x = F.aggregate("monomial", F.lit(1.0), lambda a, m: a * factor(m))
    return poly.groupBy(*by).agg(F.sum(F.col("coeff").cast("double") * x).alias(name))


def at_probabilities(poly: DataFrame, name: str = "em") -> DataFrame:
    """The polynomial's value at the probabilities; of a reduced one, the expected multiplicity."""
    return _value(poly, lambda m: m["p"], name)


def at_world(poly: DataFrame, present: list[str]) -> DataFrame:
    """Multiplicities in the world that has just these variables (a bounded list)."""
    return _value(poly, lambda m: m["v"].isin(present).cast("double"), "multiplicity")


def monomial_stats(poly: DataFrame) -> DataFrame:
    """(degree, distinct, monomials): expansions by degree and number of distinct variables."""
    names: Column = F.array_distinct(F.transform("monomial", lambda m: m["v"]))
    return poly.groupBy(F.size("monomial").cast("long").alias("degree"), F.size(names).cast("long").alias("n_distinct")).agg(F.sum("coeff").cast("long").alias("monomials"))
