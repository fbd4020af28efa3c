"""Reports that improve with time: seeded batches of walks, whose per-answer state (sum, sum of squares, hits) merges."""

from __future__ import annotations

import time
from collections.abc import Iterator
from math import ceil, log, sqrt
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.prob import hash52
from . import exact
from .model import UncertainFrame
from .walk import Prepared, Step, interval, prepare, walks

STATE = ("sx", "sxx", "hits")


def batch_states(samples: DataFrame, monomial: Column, by: list[str], batch: int) -> DataFrame:
    """(batch, by, sx, sxx, hits): the mergeable state of every batch that met the answer."""
    x = monomial * F.col("inv_prob")
    return samples.groupBy(F.expr(f"walk_id div {batch}").alias("batch"), *by).agg(F.sum(x).alias("sx"), F.sum(x * x).alias("sxx"), F.count(F.lit(1)).alias("hits"))


def reports(samples: DataFrame, monomial: Column, by: list[str], batch: int, batches: int, confidence: float = 0.97, digits: int | None = None) -> DataFrame:
    """Every report in one plan: after each batch, the estimate from all batches so far, for every answer met in any of them. An
    answer that no batch has met so far is 0 with an unknown (null) interval."""
    st = batch_states(samples, monomial, by, batch)
    numbers = samples.sparkSession.range(batches).select(F.col("id").alias("batch"))
    grid = st.select(*by).distinct().crossJoin(F.broadcast(numbers)) if by else numbers  # answers x reports
    full = grid.join(st, ["batch", *by], "left").na.fill(0, list(STATE))
    w = Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))  # without answers: one row a report
    w = w.orderBy("batch").rowsBetween(Window.unboundedPreceding, 0)
    run = full.select("batch", *by, *[F.sum(c).over(w).alias(c) for c in STATE])
    cols = interval(F.col("sx"), F.col("sxx"), (F.col("batch") + 1) * batch, confidence, digits)
    known = [c if i == 0 else F.when(F.col("hits") > 0, c).alias(n) for i, (c, n) in enumerate(zip(cols, ("em_hat", "se", "lo", "hi")))]
    return run.select(F.col("batch").alias("report"), *by, ((F.col("batch") + 1) * batch).alias("s"), "hits", *known)


def report_interval(batch_s: float, budget_s: float) -> float:
    """Report frequency from the first batch's length: about ten reports a run, none more often than a batch."""
    return max(batch_s, budget_s / 10)


def run(
    plan: Prepared | list[Step], by: list[str], seed: int, budget_s: float = 7.0, every_s: float | str = 1.0, batch: int = 4096, target: float | None = None,
    confidence: float = 0.97, min_hits: int = 30, upper: float | None = None,
) -> Iterator[tuple[float, DataFrame]]:
    """(elapsed, answers) once per reporting interval until the budget ends or the target is met.

    The target is met when two reports in a row have, for at least one answer and for all of them, ``min_hits`` hits or more and
    a half-width within ``target`` of the estimate. An answer without hits has no interval, or with ``upper``, a bound on a
    draw's value, the distribution-free one. ``every_s`` may be "auto". Indexes are those of ``plan``; the state, one row per
    answer met, is checkpointed between reports so that lineage stays short.
    """
    plan = plan if isinstance(plan, Prepared) else prepare(plan)
    began = last = time.monotonic()
    done, state, good = 0, None, 0
    while True:
        st = batch_states(walks(plan, batch, seed, first=done), plan.monomial, by, batch).drop("batch")
        state = st if state is None else state.unionByName(st)
        state = state.groupBy(*by).agg(*[F.sum(c).alias(c) for c in STATE]).checkpoint()
        done += batch
        now = time.monotonic()
        if every_s == "auto":
            every_s = report_interval(now - began, budget_s)
        over = now - began >= budget_s
        if now - last >= every_s or over:
            last = now
            answers = state.na.fill(0, list(STATE)).select(*by, *interval(F.col("sx"), F.col("sxx"), F.lit(done), confidence), F.lit(done).cast("long").alias("s"), "hits")
            wide = F.lit(half_width(done, upper, 1 - confidence)) if upper is not None else F.lit(None).cast("double")
            unknown = F.col("hits") == 0
            answers = answers.withColumns({"lo": F.when(unknown, F.when(wide.isNotNull(), F.lit(0.0))).otherwise(F.col("lo")), "hi": F.when(unknown, wide).otherwise(F.col("hi"))})
            yield now - began, answers
            if target is not None:
                bad = (F.col("hits") < min_hits) | (F.col("hi") - F.col("em_hat") > target * F.col("em_hat"))
                met, off = answers.agg(F.count(F.lit(1)), F.coalesce(F.sum(bad.cast("long")), F.lit(0))).first()
                good = good + 1 if met and not off else 0
                if good == 2:
                    return
        if over:
            return


def sample_size(eps: float, failure: float, tight: bool = False) -> int:
    """Uniform draws for a relative half-width eps of the monomial count, but for a chance of ``failure``."""
    return ceil(log(2 / failure) / (2 * eps * eps)) if tight else ceil(2 * log(2 / failure) / (eps * eps))


def relative_sample_size(eps: float, failure: float, p0: float, degree: int) -> int:
    """Uniform draws for a relative error where every probability is at least p0: a monomial is at least p0^degree."""
    return ceil(2 * log(2 / failure) / (eps * p0**degree) ** 2)


def half_width(n: int, upper: float, failure: float) -> float:
    """Distribution-free half-width for values between 0 and ``upper``."""
    return upper * sqrt(log(2 / failure) / (2 * n))


def forecast(mean: float, variance: float, eps: float, confidence: float = 0.97) -> int:
    """Draws that bring the relative half-width to eps, from a trial's mean and variance."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    return ceil(z * z * variance / (eps * mean) ** 2)


def uniform_flat(lineage: DataFrame, key: Column, s: int) -> DataFrame:
    """``s`` lineage rows by smallest hash of their key: a uniform sample that repeats."""
    return lineage.withColumn("__h", key).orderBy("__h").limit(s).drop("__h")


def uniform_estimate(lineage: DataFrame, monomial: Column, key: Column, s: int, by: list[str]) -> DataFrame:
    """Estimate from a uniform sample of the flat lineage: its sum times monomials over sample size."""
    n = lineage.agg(F.count(F.lit(1)).alias("__n"))
    some = uniform_flat(lineage, key, s)
    scale = n.select((F.col("__n") / F.least(F.col("__n"), F.lit(s))).alias("__scale"))
    got = some.groupBy(*by).agg(F.sum(monomial).alias("__sum"), F.count(F.lit(1)).alias("hits"))
    return got.join(F.broadcast(scale)).select(*by, (F.col("__sum") * F.col("__scale")).alias("em_hat"), "hits")


def sometimes_exact(branches: list[UncertainFrame], by: list[str], rate: float, seed: int = 1) -> DataFrame:
    """A union whose branches without repeated tables are exact and whose others are estimated from lineage rows that are kept with
    chance ``rate`` by a hash of their variables: (by, em_hat, se, hits), where se is 0 for answers of exact branches only.
    Rows are dropped before the aggregate, and only answers meet. Answers of which no row is kept are absent."""
    if not 0 < rate <= 1:
        raise ValueError("rate must be over 0 and at most 1")
    parts = []
    for i, uf in enumerate(branches):
        if exact.is_multilinear(uf):
            parts.append(exact.expected_multiplicity(uf, by).select(*by, F.col("em").alias("x"), F.lit(0.0).alias("var"), F.lit(0).cast("long").alias("hits")))
            continue
        # A null variable of a padded branch must not look like another row's text.
        names = [F.coalesce(F.col(b.v).cast("string"), F.lit("\\N")) for b in uf.lineage]
        kept = uf.df.where(hash52(F.concat_ws(":", F.lit(f"{seed}:{i}"), *names)) < F.lit(int(rate * (1 << 52))))
        x = uf.monomial() / F.lit(float(rate))
        parts.append(kept.groupBy(*by).agg(F.sum(x).alias("x"), F.sum(x * x * (1 - rate)).alias("var"), F.count(F.lit(1)).alias("hits")))
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    return every.groupBy(*by).agg(F.sum("x").alias("em_hat"), F.sqrt(F.sum("var")).alias("se"), F.sum("hits").alias("hits"))
