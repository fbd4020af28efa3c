"""Cost and accuracy measures of evaluators, and the choice among them."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce
from statistics import median

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import exact, walk
from ..operators.model import UncertainFrame


def median_seconds(make: Callable[[], DataFrame], runs: int = 10) -> float:
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return median(took)


def slowdown(make: Callable[[], DataFrame], yardstick: Callable[[], DataFrame], runs: int = 10) -> float:
    return median_seconds(make, runs) / median_seconds(yardstick, runs)


def relative_error(est: DataFrame, truth: DataFrame, by: list[str]) -> DataFrame:
    """(by, rel_error): answers never drawn have error 1."""
    both = truth.join(est.select(*by, "em_hat"), by, "left") if by else truth.join(est.select("em_hat"))
    hat = F.coalesce("em_hat", F.lit(0.0))
    return both.select(*by, F.when(F.col("em") == 0, F.abs(hat)).otherwise(F.abs(hat - F.col("em")) / F.col("em")).alias("rel_error"))


def error_summary(errors: DataFrame) -> DataFrame:
    return errors.agg(F.percentile("rel_error", 0.5).alias("median"), F.stddev_pop("rel_error").alias("spread"), F.max("rel_error").alias("worst"))


def violation_rate(estimates: list[float], truth: float, monomials: float, eps: float) -> float:
    """Share of repeated estimates off by more than eps times the monomial count."""
    return sum(abs(x - truth) > eps * monomials for x in estimates) / len(estimates)


def walk_rates(trace: DataFrame, n: int) -> DataFrame:
    """(step, dead, rejected, accepted): shares of all walks that found no partner at a step, that failed its condition, and that
    went on, from ``walk.walks(..., trace=True)``."""
    before = F.coalesce(F.lag("passed").over(Window.orderBy("step")), F.lit(n))  # one row a table
    return trace.select("step", ((before - F.col("reached")) / n).alias("dead"), ((F.col("reached") - F.col("passed")) / n).alias("rejected"), (F.col("passed") / n).alias("accepted"))


def sample_counts(samples: DataFrame, n: int, by: list[str]) -> DataFrame:
    """Draws asked for, and accepted for each answer."""
    return samples.groupBy(*by).agg(F.count(F.lit(1)).alias("accepted")).withColumn("requested", F.lit(n).cast("long"))


def error_spread(estimates: list[DataFrame], truth: DataFrame, by: list[str]) -> DataFrame:
    """Median, standard deviation and largest relative error over repeated estimates (seeds) of every answer."""
    every = reduce(DataFrame.unionByName, [relative_error(e, truth, by).withColumn("run", F.lit(i)) for i, e in enumerate(estimates)])
    return every.groupBy(*by).agg(F.percentile("rel_error", 0.5).alias("median"), F.stddev_pop("rel_error").alias("spread"), F.max("rel_error").alias("worst"))


def coverage(estimates: list[DataFrame], truth: DataFrame, by: list[str]) -> DataFrame:
    """Share of repeated intervals that hold the exact value."""
    rows = [e.select(*by, "lo", "hi") for e in estimates]
    both = [truth.join(r, by) if by else truth.join(r) for r in rows]
    inside = F.avg(((F.col("em") >= F.col("lo")) & (F.col("em") <= F.col("hi"))).cast("double"))
    return reduce(DataFrame.unionByName, both).agg(inside.alias("coverage"), F.count(F.lit(1)).alias("intervals"))


def efficiency(a: list[DataFrame], b: list[DataFrame], truth: DataFrame, by: list[str]) -> float:
    """How many times smaller the median error of ``a`` is than that of ``b`` at equal numbers of draws."""
    mid = [reduce(DataFrame.unionByName, [relative_error(e, truth, by) for e in x]).agg(F.percentile("rel_error", 0.5)).first()[0] for x in (a, b)]
    return mid[1] / mid[0] if mid[0] else float("inf")


def deterministic_cost(steps: list[UncertainFrame], joined: UncertainFrame) -> DataFrame:
    """Cost of the deterministic query as rows read and made: the inputs of every table and the rows of the result."""
    parts = [s.df.agg(F.count(F.lit(1)).alias("n")) for s in steps] + [joined.df.agg(F.count(F.lit(1)).alias("n"))]
    return reduce(DataFrame.unionByName, parts).agg(F.sum("n").alias("t_det"))


def lineage_size(uf: UncertainFrame) -> DataFrame:
    """Rows and bytes of the flat lineage."""
    hidden = [F.col(x).cast("string") for b in uf.lineage for x in (b.v, b.p)]
    return uf.df.agg(F.count(F.lit(1)).alias("n_rows"), F.sum(sum((F.coalesce(F.length(h), F.lit(0)) for h in hidden), F.lit(0))).alias("n_bytes"))


#: Evaluator, representation of the lineage, exact, variance, asymptotically as fast as the deterministic query.
CAPABILITIES = [
    ("possible worlds", "none", "yes", "none", False), ("flat lineage", "sum of monomials", "yes", "none", False), ("eager sums", "none", "without self-joins", "none", True),
    ("uniform flat sample", "sum of monomials", "no", "low", False), ("circuit expansion", "circuit", "yes", "none", False), ("circuit draws", "circuit", "no", "low", True),
    ("index walks", "none", "no", "by the skew of join keys", True), ("world bundles", "none", "no", "high", False),
]


#: Rows of an answer whose possible worlds are still enumerated.
WORLD_ROWS = 20


def capability_matrix(rows: DataFrame, key: str) -> DataFrame:
    """The evaluators' traits beside their measure on the self-join of ``rows`` on ``key``: the answers that each gives exactly (for
    possible worlds those of at most ``WORLD_ROWS`` rows), and the items of lineage that its representation keeps for all answers,
    which are every pair of rows as a monomial, or every row once a side in a circuit."""
    n = F.col("count")
    sizes = rows.where(F.col(key).isNotNull()).groupBy(key).count()
    total = sizes.agg(
        F.count(F.lit(1)).alias("answers"), F.count(F.when(n <= WORLD_ROWS, 1)).alias("small"),
        F.coalesce(F.sum(n * n), F.lit(0)).alias("monomials"), F.coalesce(F.sum(2 * n), F.lit(0)).alias("inputs"),
    )
    traits = rows.sparkSession.createDataFrame(CAPABILITIES, "evaluator string, representation string, exact string, variance string, fast boolean")
    exact_answers = F.when(F.col("evaluator") == "possible worlds", F.col("small")).when(F.col("exact") == "yes", F.col("answers")).otherwise(F.lit(0))
    items = F.when(F.col("representation") == "sum of monomials", F.col("monomials")).when(F.col("representation") == "circuit", F.col("inputs")).otherwise(F.lit(0))
    return total.crossJoin(F.broadcast(traits)).select(*traits.columns, exact_answers.cast("long").alias("exact_answers"), items.cast("long").alias("lineage_items"))


def choose(uf: UncertainFrame, hit_rate: float, expected_rows: float, budget_rows: float = 1e7) -> str:
    """``eager`` without self-joins, ``flat`` where the lineage fits the budget, ``circuit`` where walks mostly fail, else ``walk``."""
    if exact.is_multilinear(uf):
        return "eager"
    if expected_rows <= budget_rows:
        return "flat"
    return "circuit" if hit_rate < 0.01 else "walk"


def choose_by_trial(steps: list[walk.Step], trial: int = 400, seed: int = 11, budget_rows: float = 1e7) -> tuple[str, dict[str, float]]:
    """The evaluator for a join, from a trial of walks: its hit rate and the size of the lineage are estimated, not given."""
    plan = walk.prepare(steps)
    got = walk.walks(plan, trial, seed).agg(F.count(F.lit(1)).alias("hits"), F.coalesce(F.sum("inv_prob"), F.lit(0.0)).alias("rows")).first()
    facts = {"hit_rate": got["hits"] / trial, "rows": got["rows"] / trial}
    return choose(plan.lineage, facts["hit_rate"], facts["rows"], budget_rows), facts


def top_answers(answers: DataFrame, by: list[str], k: int, at_least: float = 0.0) -> DataFrame:
    """The k answers of highest expectation, ties by answer."""
    return answers.where(F.col("em") >= at_least).orderBy(F.desc("em"), *by).limit(k)
