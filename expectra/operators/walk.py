"""Sampling pushed into the query: random walks over join indexes, with the scaled-inverse estimate.

A walk starts at a uniform row of the first table and goes on to a uniform partner in each next one; the inverse of its
draw probability is the product of the numbers of choices. Walks that meet a dead end, a predicate or a closing equality
that fails are dropped at once and count as zero, as estimates divide by all walks made. What is broadcast
is the walks of a batch (at most ``MAX_BATCH`` narrow rows), never a table; all random numbers are hashes of (seed, walk,
step), so a lost task repeats its draws.

An index numbers the rows of each key. Rows are dealt to ``PARTS`` parts of their key by hash and numbered inside a part,
and parts are lined up by their counts: a key that holds a third of all rows is numbered by many tasks, and numbers
depend on the rows alone, not on partitions or on adaptive plans.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce
from itertools import permutations
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.prob import draw, hash52
from .model import UncertainFrame

MAX_BATCH = 1 << 20
PARTS = 256


@dataclass(frozen=True)
class Step:
    """One table of a walk: its frame, the column it is entered by, the column of the walk so far that gives it (both None:
    any row), a column that orders its rows, and a condition checked once the table is reached."""

    frame: UncertainFrame
    enter: str | None
    via: str | None
    order: str
    check: str | None = None


def index(df: DataFrame, key: list[str], order: str, parts: int = PARTS) -> DataFrame:
    """The rows with ``__pos``, their number from 1 among the rows of their key, and ``__d``, that key's number of rows."""
    dealt = df.withColumn("__part", F.pmod(hash52(F.col(order).cast("string")), F.lit(parts)).cast("int"))
    inside = dealt.withColumn("__r", F.row_number().over(Window.partitionBy(*key, "__part").orderBy(order)))
    counts = dealt.groupBy(*key, "__part").agg(F.count(F.lit(1)).alias("__n"))
    whole = Window.partitionBy(*key) if key else Window.partitionBy(F.lit(0))  # at most ``parts`` rows a key
    lined = counts.withColumns({"__d": F.sum("__n").over(whole), "__before": F.sum("__n").over(whole.orderBy("__part")) - F.col("__n")})
    names = {k: f"__k{i}" for i, k in enumerate([*key, "__part"])}
    lined = lined.select(*[F.col(k).alias(v) for k, v in names.items()], "__d", "__before")
    on = reduce(lambda a, b: a & b, [F.col(k).eqNullSafe(F.col(v)) for k, v in names.items()])
    return inside.join(lined, on).select(*df.columns, (F.col("__before") + F.col("__r")).alias("__pos"), "__d")


def fanout(df: DataFrame, key: list[str]) -> DataFrame:
    return df.groupBy(*key).agg(F.count(F.lit(1)).alias("d"))


def store_index(df: DataFrame, key: list[str], order: str, path: str, buckets: int = 256) -> DataFrame:
    """The index written once, in folders by a hash of the key and sorted by key inside: a batch of walks, joined on the
    hash as well, reads the folders it touches only (dynamic partition pruning). With ``buckets`` of 0 it is one sorted folder."""
    rows = index(df, key, order)
    if not buckets:  # one folder, by ranges of the key: row groups are skipped by their bounds
        order_by = [*key, "__pos"]
        rows.repartitionByRange(*order_by).sortWithinPartitions(*order_by).write.mode("overwrite").parquet(path)
        return df.sparkSession.read.parquet(path)
    rows = rows.withColumn("__bucket", bucket_of([F.col(k) for k in key], buckets))
    rows.repartition("__bucket").sortWithinPartitions("__bucket", *key, "__pos").write.mode("overwrite").partitionBy("__bucket").parquet(path)
    return df.sparkSession.read.parquet(path)


def bucket_of(key: list[Column], buckets: int) -> Column:
    return F.pmod(F.xxhash64(*key), F.lit(buckets)).cast("int") if key else F.lit(0)


@dataclass(frozen=True)
class Prepared:
    """The indexes of a walk's tables, built or read once and used by every batch."""

    steps: tuple[Step, ...]
    indexes: tuple[DataFrame, ...]
    buckets: int = 0

    @property
    def lineage(self) -> UncertainFrame:
        return UncertainFrame(self.steps[0].frame.df, reduce(lambda a, b: a + b, (s.frame.lineage for s in self.steps)))

    @property
    def monomial(self) -> Column:
        return self.lineage.monomial()


def prepare(steps: list[Step], folder: str | None = None, buckets: int = 0) -> Prepared:
    """With a ``folder`` (shared by driver and executors) the indexes are written there. Buckets pay for very large tables; each
    pruned join makes the plan longer."""
    keys = [[s.enter] if s.enter else [] for s in steps]
    if folder is None:
        return Prepared(tuple(steps), tuple(index(s.frame.df, k, s.order) for s, k in zip(steps, keys)))
    made = [store_index(s.frame.df, k, s.order, f"{folder}/{i}", buckets) for i, (s, k) in enumerate(zip(steps, keys))]
    return Prepared(tuple(steps), tuple(made), buckets)


def walks(plan: Prepared | list[Step], n: int, seed: int, first: int = 0, trace: bool = False) -> DataFrame:
    """(walk_id, columns of all tables, inv_prob) of the walks that reach the end. With ``trace``: (step, reached, passed),
    how many walks came to a row of each table and how many met its condition."""
    if n > MAX_BATCH:
        raise ValueError(f"at most {MAX_BATCH} walks a batch")
    plan = plan if isinstance(plan, Prepared) else prepare(plan)
    spark = plan.steps[0].frame.df.sparkSession
    out = spark.range(first, first + n).select(F.col("id").alias("walk_id"), F.lit(1.0).alias("inv_prob"))
    seen = []
    for i, (s, ix) in enumerate(zip(plan.steps, plan.indexes)):
        cols = s.frame.df.columns
        if s.enter is None:
            total = ix.agg(F.max("__d").alias("__n"))
            asked = out.join(F.broadcast(total)).where("__n > 0").withColumn("__want", draw(seed, i, F.col("walk_id"), F.col("__n")))
            on = F.col("__pos") == F.col("__want")
        else:
            fan = ix.where("__pos = 1").select(F.col(s.enter).alias("__key"), F.col("__d").alias("__n"), *(["__bucket"] if plan.buckets else []))
            fan = fan.withColumnRenamed("__bucket", "__fb")
            asked = out.withColumn("__wb", bucket_of([F.col(s.via)], plan.buckets)) if plan.buckets else out
            same = F.col(s.via) == F.col("__key")
            asked = fan.join(F.broadcast(asked), same & (F.col("__fb") == F.col("__wb")) if plan.buckets else same)
            asked = asked.withColumn("__want", draw(seed, i, F.col("walk_id"), F.col("__n"))).where("__want >= 1")
            on = (F.col("__key") == F.col(s.enter)) & (F.col("__pos") == F.col("__want"))
            if plan.buckets:
                on = on & (F.col("__bucket") == F.col("__wb"))
        got = ix.join(F.broadcast(asked), on)
        got = got.select(*[c for c in out.columns if c != "inv_prob"], *cols, (F.col("inv_prob") * F.col("__n")).alias("inv_prob"))
        if trace:
            ok = F.expr(s.check) if s.check else F.lit(True)
            seen.append(got.agg(F.lit(i).alias("step"), F.count(F.lit(1)).alias("reached"), F.coalesce(F.sum(ok.cast("long")), F.lit(0)).alias("passed")))
        out = got.where(s.check) if s.check else got
    return reduce(DataFrame.unionByName, seen) if trace else out


def interval(sx: Column, sxx: Column, n: Column, confidence: float, digits: int | None = None) -> list[Column]:
    """em_hat, se, lo, hi from sums over n draws."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    mean = sx / n
    se = F.sqrt(F.greatest(sxx / n - mean * mean, F.lit(0.0)) / F.greatest(n - 1, F.lit(1)))
    cols = {"em_hat": mean, "se": se, "lo": mean - z * se, "hi": mean + z * se}
    return [(F.round(c, digits) if digits is not None else c).alias(k) for k, c in cols.items()]


def scaled_inverse(samples: DataFrame, monomial: Column, n: int, by: list[str], confidence: float = 0.97, answers: DataFrame | None = None, digits: int | None = None) -> DataFrame:
    """Mean over all n draws of monomial times inverse draw probability, per answer, with standard error and interval. With
    ``answers``, those that no draw met are listed as zero."""
    x = monomial * F.col("inv_prob")
    g = samples.groupBy(*by).agg(F.sum(x).alias("sx"), F.sum(x * x).alias("sxx"), F.count(F.lit(1)).alias("hits"))
    if answers is not None and by:
        g = answers.select(*by).distinct().join(g, by, "left")
    g = g.na.fill(0, ["sx", "sxx", "hits"])
    return g.select(*by, *interval(F.col("sx"), F.col("sxx"), F.lit(n), confidence, digits), F.lit(n).cast("long").alias("s"), "hits")


def estimate(plan: Prepared | list[Step], by: list[str], n: int, seed: int, project: Callable[[DataFrame], DataFrame] | None = None, **options) -> DataFrame:
    plan = plan if isinstance(plan, Prepared) else prepare(plan)
    got = walks(plan, n, seed)
    return scaled_inverse(project(got) if project else got, plan.monomial, n, by, **options)


def union_estimate(branches: list[list[Step]], by: list[str], n: int, seed: int, names: list[dict[str, str]] | None = None, mode: str = "split", digits: int | None = None) -> DataFrame:
    """Bag union of branches. ``split``: n walks of each, estimates add up and so do variances. ``mix``: every walk takes one
    branch by hash, which multiplies its inverse probability by their number. ``names`` maps answer columns to each branch's."""
    names = names or [{c: c for c in by}] * len(branches)
    parts = []
    for k, (b, cols) in enumerate(zip(branches, names)):
        plan = prepare(b)
        got = walks(plan, n, seed + (k if mode == "split" else 0))
        if mode == "mix":
            got = got.where(draw(seed, -1, F.col("walk_id"), F.lit(len(branches))) == k + 1).withColumn("inv_prob", F.col("inv_prob") * len(branches))
        x = plan.monomial * F.col("inv_prob")
        parts.append(got.select(*[F.col(cols[c]).alias(c) for c in by], x.alias("x"), F.lit(k).alias("branch")))
    every = reduce(DataFrame.unionByName, parts)
    if mode == "mix":
        g = every.groupBy(*by).agg(F.sum("x").alias("sx"), F.sum(F.expr("x * x")).alias("sxx"), F.count(F.lit(1)).alias("hits"))
        return g.select(*by, *interval(F.col("sx"), F.col("sxx"), F.lit(n), 0.97, digits), F.lit(n).cast("long").alias("s"), "hits")
    g = every.groupBy(*by, "branch").agg(F.sum("x").alias("sx"), F.sum(F.expr("x * x")).alias("sxx"), F.count(F.lit(1)).alias("hits"))
    each = g.select(*by, (F.col("sx") / n).alias("m"), (F.greatest(F.col("sxx") / n - F.pow(F.col("sx") / n, 2), F.lit(0.0)) / max(n - 1, 1)).alias("v"), "hits")
    z, d = NormalDist().inv_cdf(0.985), (lambda c: F.round(c, digits) if digits is not None else c)
    both = each.groupBy(*by).agg(F.sum("m").alias("m"), F.sqrt(F.sum("v")).alias("se"), F.sum("hits").alias("hits"))
    return both.select(*by, d(F.col("m")).alias("em_hat"), d(F.col("se")).alias("se"), d(F.col("m") - z * F.col("se")).alias("lo"), d(F.col("m") + z * F.col("se")).alias("hi"), F.lit(n * len(branches)).cast("long").alias("s"), "hits")


def weigh(steps: list[Step]) -> list[DataFrame]:
    """Each table's rows with ``__w``: in how many ways the walk can go on from the row. One pass from the last table to
    the first; rows that lead nowhere vanish."""
    made: list[DataFrame | None] = [None] * len(steps)
    for i in range(len(steps) - 1, -1, -1):
        rows = steps[i].frame.df.withColumn("__w", F.lit(1.0))
        for c in range(i + 1, len(steps)):
            if steps[c].enter is not None and steps[c].via in steps[i].frame.df.columns:
                ways = made[c].groupBy(F.col(steps[c].enter).alias("__key")).agg(F.sum("__w").alias("__ways"))
                rows = rows.join(ways, F.col(steps[c].via) == F.col("__key")).withColumn("__w", F.col("__w") * F.col("__ways")).drop("__key", "__ways")
        made[i] = rows
    return made


def weighted_walks(steps: list[Step], n: int, seed: int, parts: int = PARTS) -> DataFrame:
    """Walks whose steps follow the weights: every monomial of an acyclic join is drawn with the same probability, and there are
    no dead ends. A pick goes to a part of the key's rows first, then to a row of the part, by running sums of weights."""
    if n > MAX_BATCH:
        raise ValueError(f"at most {MAX_BATCH} walks a batch")
    spark = steps[0].frame.df.sparkSession
    out = spark.range(n).select(F.col("id").alias("walk_id"))
    inv = None
    for i, (s, rows) in enumerate(zip(steps, weigh(steps))):
        key = [s.enter] if s.enter else []
        dealt = rows.withColumn("__part", F.pmod(hash52(F.col(s.order).cast("string")), F.lit(parts)).cast("int"))
        inner = Window.partitionBy(*key, "__part").orderBy(s.order).rowsBetween(Window.unboundedPreceding, 0)
        inside = dealt.withColumn("__hi", F.sum("__w").over(inner))
        sums = dealt.groupBy(*key, "__part").agg(F.sum("__w").alias("__pw"))
        whole = Window.partitionBy(*key) if key else Window.partitionBy(F.lit(0))  # at most ``parts`` rows a key
        sums = sums.withColumns({"__total": F.sum("__pw").over(whole), "__phi": F.sum("__pw").over(whole.orderBy("__part").rowsBetween(Window.unboundedPreceding, 0))})
        sums = sums.select(*[F.col(k).alias("__key") for k in key], F.col("__part").alias("__p0"), "__pw", "__total", "__phi")
        u = hash52(F.concat_ws(":", F.lit(str(seed)), F.col("walk_id").cast("string"), F.lit(str(i)))) / F.lit(float(1 << 52))
        asked = sums.join(F.broadcast(out), F.col(s.via) == F.col("__key") if key else F.lit(True)).withColumn("__at", F.floor(u * F.col("__total")).cast("double"))
        asked = asked.where("__at < __phi and __at >= __phi - __pw").withColumn("__at", F.expr("__at - (__phi - __pw)"))
        on = F.expr("__part = __p0 and __at < __hi and __at >= __hi - __w")
        on = on & (F.col("__key") == F.col(s.enter)) if key else on
        got = inside.join(F.broadcast(asked), on)
        inv = F.col("__total") if i == 0 else F.col("inv_prob")
        got = got.withColumn("inv_prob", inv)
        out = got.select("walk_id", *[c for c in out.columns if c not in ("walk_id", "inv_prob")], *s.frame.df.columns, "inv_prob")
        if s.check:
            out = out.where(s.check)
    return out


def join_of_samples(frames: list[UncertainFrame], on: list[Column | str], rate: float, seed: int, by: list[str]) -> DataFrame:
    """The naive contrast: every table sampled alone by a hash of its variable, joined, and scaled by the inverse rates. Few
    sampled rows meet, so its error is large."""
    def some(uf: UncertainFrame) -> UncertainFrame:
        (b,) = uf.lineage
        return uf.where(hash52(F.concat_ws(":", F.lit(f"{seed}:{b.alias}"), F.col(b.v).cast("string"))) < F.lit(int(rate * (1 << 52))))

    joined = some(frames[0])
    for f, c in zip(frames[1:], on):
        joined = joined.join(some(f), F.expr(c) if isinstance(c, str) else c)
    return joined.df.groupBy(*by).agg((F.sum(joined.monomial()) / rate ** len(frames)).alias("em_hat"), F.count(F.lit(1)).alias("hits"))


def missing_support(samples: DataFrame, answers: DataFrame, by: list[str]) -> DataFrame:
    """Answers of the query that no draw can be seen to reach: the estimate is unbiased only where there are none in the limit."""
    return answers.select(*by).distinct().join(samples.select(*by).distinct(), by, "left_anti")


def choose_order(spark: SparkSession, orders: list[list[Step]], trial: int = 200, seed: int = 1) -> list[tuple[float, int]]:
    """(score, which), best first: a trial's variance of the estimate times its seconds, for each candidate order. An order that
    never reaches the end comes last."""
    scores = []
    for k, steps in enumerate(orders):
        began = time.monotonic()
        r = estimate(steps, [], trial, seed).first()
        cost = time.monotonic() - began
        scores.append((r["se"] ** 2 * cost if r and r["hits"] else float("inf"), k))
    return sorted(scores)


def chain_orders(steps: list[Step], links: dict[tuple[int, int], tuple[str, str]]) -> list[list[Step]]:
    """All orders of the tables in which each is entered from one before it; ``links`` has (i, j): (column of i, column of j).
    Further links between a table and those before it become conditions."""
    both = links | {(j, i): (b, a) for (i, j), (a, b) in links.items()}
    out = []
    for order in permutations(range(len(steps))):
        made, ok = [replace(steps[order[0]], enter=None, via=None)], True
        for at, j in enumerate(order[1:], 1):
            met = [both[i, j] for i in order[:at] if (i, j) in both]
            if not met:
                ok = False
                break
            closing = [f"{a} = {b}" for a, b in met[1:]] + ([steps[j].check] if steps[j].check else [])
            made.append(replace(steps[j], via=met[0][0], enter=met[0][1], check=" and ".join(f"({c})" for c in closing) or None))
        if ok:
            out.append(made)
    return out
