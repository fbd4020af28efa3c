"""Exact evaluators: deterministic counts, expectation from flat lineage, the eager form without self-joins, sums of
values, and the definition itself over all possible worlds of a small table."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import UncertainFrame


def deterministic_count(uf: UncertainFrame, by: list[str]) -> DataFrame:
    return uf.df.groupBy(*by).agg(F.count(F.lit(1)).alias("multiplicity"))


def expected_multiplicity(uf: UncertainFrame, by: list[str]) -> DataFrame:
    """One partial and one final hash aggregate over the lineage rows."""
    return uf.df.groupBy(*by).agg(F.sum(uf.monomial()).alias("em"))


def expected_sum(uf: UncertainFrame, by: list[str], value: str) -> DataFrame:
    return uf.df.groupBy(*by).agg(F.sum(F.col(value) * uf.monomial()).alias("esum"))


def is_multilinear(uf: UncertainFrame) -> bool:
    """No base table occurs twice: no monomial repeats a variable."""
    names = [b.relation for b in uf.lineage]
    return len(set(names)) == len(names)


def eager_side(uf: UncertainFrame, keys: list[str], name: str) -> DataFrame:
    """Sum of probabilities per join and group key, to be multiplied after the join instead of before."""
    if not is_multilinear(uf):
        raise ValueError("a table occurs twice; use expected_multiplicity")
    return uf.df.groupBy(*keys).agg(F.sum(uf.monomial()).alias(name))


def expected_rollup(uf: UncertainFrame, by: list[str], how: str = "rollup", sets: list[list[str]] | None = None) -> DataFrame:
    """Expectations of all prefixes (``rollup``), subsets (``cube``) or the given ``sets`` of the grouping columns, with ``level``,
    the grouping id: expectation is linear, so totals are sums of the same monomials."""
    total = [F.sum(uf.monomial()).alias("em"), F.grouping_id().cast("long").alias("level")]
    if how == "sets":
        grouped = uf.df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in by])
    else:
        grouped = getattr(uf.df, how)(*by)
    return grouped.agg(*total).select(*by, "level", "em")


def push_expectation(parts: list[UncertainFrame], on: list[tuple[str, str]], by: list[str]) -> DataFrame:
    """Eager evaluation of a tree of joins without self-joins: from the last table to the first, each is summed per join key and
    answer columns before it is joined, so no join makes more rows than its keys and answers ask for. ``on[i]`` has a column of one
    earlier table and one of table ``i + 1``. The first table is not summed before its joins: let it be the largest."""
    names = [b.relation for p in parts for b in p.lineage]
    if len(set(names)) != len(names):
        raise ValueError("a table occurs twice; use expected_multiplicity")
    below: dict[int, list[int]] = {}
    for i, (a, _) in enumerate(on, 1):
        owners = [j for j in range(i) if a in parts[j].columns]
        if len(owners) != 1:
            raise ValueError(f"{a} must be a column of one earlier table")
        below.setdefault(owners[0], []).append(i)
    if len(on) != len(parts) - 1:
        raise ValueError("every table but the first needs one join")

    def summed(i: int, enter: list[str]) -> DataFrame:
        df, keep = parts[i].df.withColumn("__x", parts[i].monomial()), [c for c in by if c in parts[i].columns]
        for j in below.get(i, []):
            a, b = on[j - 1]
            side = summed(j, [b])
            keep += [c for c in by if c in side.columns and c not in keep]
            side = side.select(F.col(b).alias("__key"), F.col("__x").alias("__y"), *[c for c in by if c in side.columns])
            df = df.join(side, F.col(a) == F.col("__key")).withColumn("__x", F.col("__x") * F.col("__y")).drop("__key", "__y")
        return df.groupBy(*dict.fromkeys(enter + keep)).agg(F.sum("__x").alias("__x"))

    return summed(0, []).select(*by, F.col("__x").alias("em"))


def expected_by_worlds(uf: UncertainFrame, by: list[str], max_vars: int = 16) -> DataFrame:
    """The definition, for any query: every world's count of each answer, weighted by the world's probability. For up to
    ``max_vars`` variables. ``p_any`` is the chance that the answer is there at all (set semantics)."""
    pairs = [uf.df.select(F.lit(b.relation).alias("r"), F.col(b.v).cast("string").alias("v"), F.col(b.p).alias("p")) for b in uf.lineage]
    every = reduce(DataFrame.unionByName, pairs).where("v is not null").dropDuplicates(["r", "v"]).collect()
    if len(every) > max_vars:
        raise ValueError(f"{len(every)} variables, at most {max_vars}")
    bit = {(x["r"], x["v"]): i for i, x in enumerate(sorted(every))}
    spark = uf.df.sparkSession
    w = spark.range(1 << len(bit)).withColumnRenamed("id", "world_id")
    factors = [F.when(F.expr(f"(world_id >> {bit[x['r'], x['v']]}) & 1 = 1"), F.lit(x["p"])).otherwise(F.lit(1 - x["p"])) for x in every]
    w = w.withColumn("world_prob", reduce(lambda a, b: a * b, factors, F.lit(1.0)))
    names = F.create_map(*[F.lit(x) for (r, v), i in bit.items() for x in (f"{r}:{v}", 1 << i)]) if bit else F.create_map(F.lit(""), F.lit(0))
    need = reduce(lambda a, b: a.bitwiseOR(b), [F.coalesce(names[F.concat_ws(":", F.lit(b.relation), F.col(b.v).cast("string"))], F.lit(0)) for b in uf.lineage])
    rows = uf.df.select(*by, need.alias("need"))
    per = rows.join(F.broadcast(w), F.expr("world_id & need = need")).groupBy(*by, "world_id", "world_prob").agg(F.count(F.lit(1)).alias("__n"))
    return per.groupBy(*by).agg(F.sum(F.col("__n") * F.col("world_prob")).alias("em"), F.sum("world_prob").alias("p_any"))


MONOMIAL_SQL = (
    "create or replace temporary function monomial_prob(m array<struct<rel: string, var: string, prob: double>>) returns double "
    "return aggregate(array_distinct(m), 1.0D, (a, x) -> a * x.prob)"
)


def register_sql(spark) -> None:
    """The SQL function ``monomial_prob`` of a monomial's (rel, var, prob) entries; a repeated variable counts once."""
    spark.sql(MONOMIAL_SQL)


def monomial_array(uf: UncertainFrame):
    """A row's monomial as the SQL function takes it."""
    return F.array(*[F.struct(F.lit(b.relation).alias("rel"), F.col(b.v).cast("string").alias("var"), F.col(b.p).alias("prob")) for b in uf.lineage])


def expected_by_union(branches: list[UncertainFrame], by: list[str]) -> DataFrame:
    """Each branch is aggregated alone; only answers meet."""
    parts = [expected_multiplicity(b, by) for b in branches]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy(*by).agg(F.sum("em").alias("em"))


def worlds(rows: DataFrame, v: str, p: str, n: int) -> DataFrame:
    """(world_id, v, world probability) of the rows present in each of 2^n worlds; variables are numbered 0 to n-1."""
    if n > 16:
        raise ValueError("at most 16 variables")
    spark = rows.sparkSession
    w = spark.range(1 << n).withColumnRenamed("id", "world_id")
    bit = F.expr(f"(world_id >> cast({v} as int)) & 1")
    every = w.join(F.broadcast(rows.select(v, p))).withColumn("__in", bit == 1)
    weight = every.groupBy("world_id").agg(F.product(F.when(F.col("__in"), F.col(p)).otherwise(1 - F.col(p))).alias("world_prob"))
    return every.where("__in").select("world_id", v).join(weight, "world_id", "right")
