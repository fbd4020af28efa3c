"""The hard query as a query: all k-tuples of present edges with present ends, one answer, evaluated by every evaluator.

Its lineage has |E|^k rows, so the flat and circuit evaluators are for small graphs; the walk needs k uniform edges a draw. For
k = 1 and 2 there are closed forms at any size.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from fractions import Fraction
from math import ceil, factorial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import prob as P
from ..operators import bundles, circuit, exact, walk
from ..operators.model import Base, UncertainFrame
from . import hardness

#: Lineage rows that the flat evaluator may make.
FLAT_ROWS = 5_000_000


def copy(edges: DataFrame, i: int, edge_p: float | None = None, vertex_p: float | None = None) -> UncertainFrame:
    """The i-th use of the edges with both ends: three variables a row. Probabilities are constants or the grid's."""
    text = F.concat_ws("|", F.col("u").cast("string"), F.col("w").cast("string"))
    ends = {f"u{i}": "u", f"w{i}": "w"}
    vertex = lambda c: F.lit(vertex_p) if vertex_p is not None else P.grid(42, "vertex", F.col(c).cast("string"))
    lineage = (Base(f"e{i}", "edge"), Base(f"u{i}", "vertex"), Base(f"w{i}", "vertex"))
    cols = [F.col("u").alias(f"u{i}"), F.col("w").alias(f"w{i}"), text.alias(lineage[0].v), (F.lit(edge_p) if edge_p is not None else P.grid(42, "edge", text)).alias(lineage[0].p)]
    for b, c in zip(lineage[1:], ends.values()):
        cols += [F.col(c).cast("bigint").alias(b.v), vertex(c).alias(b.p)]
    return UncertainFrame(edges.select(*cols), lineage)


def query(edges: DataFrame, k: int, edge_p: float | None = None, vertex_p: float | None = None) -> UncertainFrame:
    """The product of k uses, as the query states it; refused where its lineage would pass ``FLAT_ROWS``."""
    n = edges.count()
    if n**k > FLAT_ROWS:
        raise ValueError(f"{n}^{k} lineage rows; use the walk or, for k of 1 or 2, the closed form")
    out = copy(edges, 0, edge_p, vertex_p)
    for i in range(1, k):
        out = out.cross(copy(edges, i, edge_p, vertex_p))
    return out


def flat(edges: DataFrame, k: int) -> DataFrame:
    return exact.expected_multiplicity(query(edges, k), [])


def steps(edges: DataFrame, k: int) -> list[walk.Step]:
    return [walk.Step(copy(edges, i), None, None, f"__v_e{i}") for i in range(k)]


def walked(edges: DataFrame, k: int, n: int, seed: int, digits: int | None = None) -> DataFrame:
    return walk.estimate(steps(edges, k), [], n, seed, digits=digits)


def bundled(edges: DataFrame, k: int, worlds: int, seed: int) -> DataFrame:
    """All worlds' counts of present edges with both ends, to the k-th power, averaged: the bits of a row meet once."""
    uf = copy(edges, 0)
    present = uf.df.withColumn("world", F.explode(F.sequence(F.lit(0), F.lit(worlds - 1))))
    for b in uf.lineage:
        name = F.concat_ws(":", F.lit(str(seed)), F.lit(b.relation), F.col(b.v).cast("string"), F.col("world").cast("string"))
        present = present.where(P.hash52(name) < F.col(b.p) * float(1 << 52))
    per = present.groupBy("world").agg(F.count(F.lit(1)).alias("n"))
    return per.agg((F.coalesce(F.sum(F.pow(F.col("n").cast("double"), F.lit(k))), F.lit(0.0)) / worlds).alias("em_hat"))


def as_circuit(edges: DataFrame, k: int) -> circuit.Node:
    """k shared uses of one sum gate under products: N = |E|^k monomials from |E| gates and k - 1 products."""
    def use(i: int) -> circuit.Node:
        rows = copy(edges, i)
        leaves = []
        for b, name in zip(rows.lineage, ("e", "u", "w")):
            one = UncertainFrame(rows.df.select(F.col(b.v).alias(f"{name}{i}_key"), F.col(b.v), F.col(b.p)).dropDuplicates([b.v]), (b,))
            leaves.append(circuit.leaf(one))
        pairs = rows.df.select(F.col(f"__v_e{i}").alias("k"), F.col(f"u{i}").alias("u"), F.col(f"w{i}").alias("w"))
        first = circuit.lookup(leaves[0], pairs, f"e{i}_key = k")
        both = circuit.join(circuit.join(first, leaves[1], f"u = u{i}_key"), leaves[2], f"w = w{i}_key")
        return circuit.project(both, [], f"use{i}")

    out = use(0)
    for i in range(1, k):
        out = circuit.join(out, use(i), "true")
    return out


def interpolated_matchings(edges: DataFrame, k: int) -> int:
    """k-matchings recovered from expectations alone: 2k + 1 runs of the flat evaluator at different vertex probabilities, edges
    certain, and the top coefficient of the polynomial through them."""
    ps = [(i + 1) / (2 * k + 2) for i in range(2 * k + 1)]
    values = [exact.expected_multiplicity(query(edges, k, 1.0, p), []).first()[0] for p in ps]
    top = hardness.interpolate([(Fraction(p).limit_denominator(1000), Fraction(v)) for p, v in zip(ps, values)])[2 * k]
    return round(top / factorial(k))


def shrink_ratio(edges: DataFrame, vertices: int, seed: int = 42) -> DataFrame:
    """A graph on ``vertices`` vertices with the whole graph's ratio of edges to vertices: vertices are merged by hash, and of
    the merged edges those of smallest hash stay."""
    n, m = edges.select(F.explode(F.array("u", "w")).alias("v")).distinct().count(), edges.count()
    to = lambda c: F.pmod(P.hash52(F.concat_ws(":", F.lit(f"{seed}:shrink"), F.col(c).cast("string"))), F.lit(vertices))
    merged = edges.select(to("u").alias("a"), to("w").alias("b")).where("a <> b").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("w")).distinct()
    rank = P.hash52(F.concat_ws(":", F.lit(f"{seed}:edge"), F.col("u").cast("string"), F.col("w").cast("string")))
    return merged.orderBy(rank, "u", "w").limit(ceil(vertices * m / n) if n else 0)


EVALUATORS: dict[str, Callable[[DataFrame, int], DataFrame]] = {
    "count": hardness.tuple_count,
    "flat": flat,
    "circuit": lambda e, k: circuit.expected_exact(as_circuit(e, k)),
    "circuit draws": lambda e, k: circuit.sampled(as_circuit(e, k), 256, 3),
    "walk": lambda e, k: walked(e, k, 4096, 7),
    "bundles": lambda e, k: bundled(e, k, 100, 5),
}


def within(spark, seconds: float, make: Callable[[], DataFrame]) -> tuple[str, float, object]:
    """(outcome, seconds, first row): runs a query in a job group that is cancelled when the time is over."""
    import threading
    import uuid

    group = f"guard-{uuid.uuid4().hex}"
    sc = spark.sparkContext
    timer = threading.Timer(seconds, lambda: sc.cancelJobGroup(group))
    began = time.monotonic()
    sc.setJobGroup(group, "guarded query", True)
    timer.start()
    try:
        row = make().first()
        return "done", time.monotonic() - began, row
    except ValueError:
        return "refused", time.monotonic() - began, None
    except Exception as e:  # noqa: BLE001 - a cancelled job surfaces as one of several errors
        if time.monotonic() - began < seconds:
            raise e
        return "time-out", time.monotonic() - began, None
    finally:
        timer.cancel()
        sc.setLocalProperty("spark.jobGroup.id", None)


def completion(edges_by_size: dict[str, DataFrame], ks: list[int], seconds: float = 120.0, names: list[str] | None = None) -> DataFrame:
    """(graph, k, evaluator, outcome, seconds): which evaluator finishes on which size; the runtime gap between evaluators."""
    spark = next(iter(edges_by_size.values())).sparkSession
    rows = []
    for size, edges in edges_by_size.items():
        for k in ks:
            for name in names or EVALUATORS:
                outcome, took, _ = within(spark, seconds, lambda: EVALUATORS[name](edges, k))  # noqa: B023
                rows.append((size, k, name, outcome, took))
    return spark.createDataFrame(rows, "graph string, k int, evaluator string, outcome string, seconds double")
