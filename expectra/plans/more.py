"""Queries for circuits, polynomials, moments, graphs, streams and measures, and their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import prob as P
from ..operators import anytime, circuit, exact, moments, polynomial, walk
from ..operators.model import annotate
from ..sources.tables import load
from ..streaming import counts
from . import hardness, measures
from . import workloads as W


def u1_circuit(spark, d) -> circuit.Node:
    c = circuit.leaf(W.base(spark, d, "customer").where("c_mktsegment = 'BUILDING'"))
    o = circuit.leaf(W.base(spark, d, "orders").where("o_orderdate > timestamp_ntz'1995-03-15'"))
    li = circuit.leaf(W.base(spark, d, "lineitem").where("l_shipdate < timestamp_ntz'1997-03-17'"))
    return circuit.project(circuit.join(circuit.join(c, o, "c_custkey = o_custkey"), li, "o_orderkey = l_orderkey"), W.WORKLOADS["u1"][1])


def selfjoin_circuit(spark, d) -> circuit.Node:
    a = circuit.leaf(W.base(spark, d, "orders", "o1").project(F.col("o_custkey").alias("c1")))
    b = circuit.leaf(W.base(spark, d, "orders", "o2").project(F.col("o_custkey").alias("c2")))
    return circuit.project(circuit.join(a, b, "c1 = c2"), ["c1"])


def union_circuit(spark, d) -> circuit.Node:
    c = circuit.leaf(W.base(spark, d, "customer").project(F.col("c_nationkey").alias("nationkey")))
    s = circuit.leaf(W.base(spark, d, "supplier").project(F.col("s_nationkey").alias("nationkey")))
    return circuit.project(circuit.union(c, s), ["nationkey"])


def circuit_count(spark, d):
    node = u1_circuit(spark, d)
    return node.df.join(circuit.weigh(node), "g").select(*W.WORKLOADS["u1"][1], F.col("n").cast("long").alias("multiplicity"))


def by_worlds(spark, d):
    """Region's expected count by the definition: every world's count, weighted."""
    uf = W.base(spark, d, "region")
    (b,) = uf.lineage
    w = exact.worlds(uf.df, b.v, b.p, 5)
    per = w.groupBy("world_id", "world_prob").agg(F.count(b.v).alias("n"))
    return per.agg(F.sum(F.col("world_prob") * F.col("n")).alias("em"), F.sum(F.when(F.col("n") > 0, F.col("world_prob")).otherwise(0.0)).alias("p_any"))


def branches(spark, d):
    c = W.base(spark, d, "customer").project(F.col("c_nationkey").alias("nationkey"))
    s = W.base(spark, d, "supplier").project(F.col("s_nationkey").alias("nationkey"))
    return exact.expected_by_union([c, s], ["nationkey"])


def anytime_walks(name, spark, d, n=16384, batch=4096, seed=7):
    plan = walk.prepare(W.STEPS[name](spark, d))
    by = W.WORKLOADS[name][1] if name in W.WORKLOADS else []
    return anytime.reports(walk.walks(plan, n, seed), plan.monomial, by, batch, n // batch, digits=4)


def toxic_by_language(spark, d):
    """Labels as an uncertain table: expected labelled and toxic documents of every language."""
    uf = annotate(load(spark, d, "labels"), "labels", ["doc_id"])
    (b,) = uf.lineage
    both = uf.df.join(load(spark, d, "documents").select("doc_id", "lang"), "doc_id")
    return both.groupBy("lang").agg(F.sum(b.p).alias("em"), F.sum(F.col("toxic") * F.col(b.p)).alias("em_toxic"))


def alternatives(spark, d):
    """Orders whose customer is uncertain for a tenth of the rows: expected orders per customer, blocks respected."""
    rows = moments.make_alternatives(load(spark, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey", 0.1, 4)
    uf = moments.annotate_block(rows, "orders", "o_orderkey", "alt_id", "alt_p")
    return uf.df.groupBy("o_custkey").agg(F.round(F.sum(moments.block_monomial(uf)), 6).alias("em"))


def second_moment(spark, d):
    """Line items as orders of uncertain size (0, 1 or 2): expected square of an order's size, summed per priority."""
    p = P.grid(42, "orders", F.col("o_orderkey").cast("string"))
    rows = load(spark, d, "orders").select("o_orderkey", "o_orderpriority", F.array(1 - p, p / 2, p / 2).alias("dist"))
    return rows.groupBy("o_orderpriority").agg(F.sum(moments.count_monomial([("o_orderkey", "dist")] * 2)).alias("em"))


def walk_errors(spark, d):
    """Relative error of 8,192 walks on one answer."""
    full = exact.expected_multiplicity(W.joined(W.steps_col(spark, d)), [])
    return measures.error_summary(measures.relative_error(W.walk_estimate("col", spark, d, n=8192), full, []))


def _smb(spark, d):
    return polynomial.standard(W.self_join(spark, d), ["c1"])


QUERIES = {
    "circuit_em_u1": lambda s, d: circuit.expected_exact(u1_circuit(s, d)),
    "circuit_fold_u1": lambda s, d: circuit.expected_bottom_up(u1_circuit(s, d)),
    "circuit_count_u1": circuit_count,
    "circuit_em_selfjoin": lambda s, d: circuit.expected_exact(selfjoin_circuit(s, d)),
    "circuit_em_union": lambda s, d: circuit.expected_exact(union_circuit(s, d)),
    "circuit_draws_union": lambda s, d: circuit.sampled(union_circuit(s, d), 64, 3).select("nationkey", *[F.round(c, 6).alias(c) for c in ("em_hat", "se")]),
    "circuit_stats_u1": lambda s, d: circuit.stats(u1_circuit(s, d)),
    "poly_em_selfjoin": lambda s, d: polynomial.at_probabilities(polynomial.reduced(_smb(s, d))),
    "poly_stats_selfjoin": lambda s, d: polynomial.monomial_stats(_smb(s, d)),
    "cumulant_selfjoin": lambda s, d: moments.power_of_key(W.base(s, d, "orders").project(F.col("o_custkey").alias("c1")), ["c1"], 2),
    "worlds_region": by_worlds, "em_union_branches": branches, "em_labels": toxic_by_language,
    "block_orders": alternatives, "moment_orders": second_moment, "walk_error_col": walk_errors,
    "top10_u2": lambda s, d: measures.top_answers(exact.expected_multiplicity(W.u2(s, d), ["l_extendedprice"]), ["l_extendedprice"], 10),
    "lineage_size_u1": lambda s, d: measures.lineage_size(W.u1(s, d)).select("n_rows"),
    "capabilities": lambda s, d: measures.capability_matrix(load(s, d, "orders"), "o_custkey"),
    "stream_counts": counts.batch,
    "graph_wedges_chain": lambda s, d: hardness.wedges(W.chain_edges(s, d).df),
    "graph_triangles_coorder": lambda s, d: hardness.triangles(hardness.coorder_edges(s, d).df),
    "graph_count_trade_k4": lambda s, d: hardness.tuple_count(hardness.trade_edges(s, d).df, 4),
}
for _g, _make in (("trade", hardness.trade_edges), ("coorder", hardness.coorder_edges)):
    for _k in (1, 2):
        QUERIES[f"graph_{_g}_k{_k}"] = lambda s, d, m=_make, k=_k: W.hard_graph(m(s, d), k)


def sql(known: dict[str, str], p, graph) -> dict[str, str]:
    """DuckDB SQL of these queries; ``p`` writes a table's probability, ``graph`` that of a text key."""
    ends = graph("cast(u as varchar) || chr(124) || cast(w as varchar)", "edge") + " * " + graph("cast(u as varchar)") + " * " + graph("cast(w as varchar)")
    trade = "select distinct o_custkey u, l_suppkey + 1000000000 w from orders join lineitem on o_orderkey = l_orderkey"
    pairs = "select distinct l_orderkey k, l_partkey v from lineitem"
    coorder = f"select distinct a.v u, b.v w from ({pairs}) a join ({pairs}) b on a.k = b.k and a.v < b.v"
    chain = "select distinct least(k, n) u, greatest(k, n) w from (select o_orderkey k, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) n from orders) where n is not null"
    dp = graph("cast(labels.doc_id as varchar)", "labels")
    ev = graph("cast(event_id as varchar)", "events")
    return {
        "circuit_em_u1": known["em_u1"], "circuit_fold_u1": known["em_u1"], "circuit_count_u1": known["count_u1"], "circuit_em_selfjoin": known["em_selfjoin"],
        "circuit_em_union": known["em_union"], "poly_em_selfjoin": known["em_selfjoin"], "cumulant_selfjoin": known["em_selfjoin"], "em_union_branches": known["em_union"],
        "poly_stats_selfjoin": "select 2::bigint as degree, (case when a.o_orderkey = b.o_orderkey then 1 else 2 end)::bigint as n_distinct, count(*) as monomials from orders a join orders b on a.o_custkey = b.o_custkey group by 1, 2",
        "worlds_region": f"select sum({p('region')}) as em, 1 - product(1 - {p('region')}) as p_any from region",
        "em_labels": f"select lang, sum({dp}) as em, sum(toxic * {dp}) as em_toxic from labels join documents using (doc_id) group by 1",
        "moment_orders": f"select o_orderpriority, sum({p('orders')} * 2.5::double) as em from orders group by 1",
        "top10_u2": f"select * from ({known['em_u2']}) order by em desc, l_extendedprice limit 10",
        "lineage_size_u1": f"select sum(multiplicity)::bigint as n_rows from ({known['count_u1']})",
        "stream_counts": f"select cast(cast(ts as date) as varchar) as day, event_type, sum({ev}) as em from events group by 1, 2",
        "graph_wedges_chain": f"with e as ({chain}) select sum(n * (n - 1) // 2)::bigint as wedges from (select v, count(*) n from (select u v from e union all select w from e) group by 1)",
        "graph_triangles_coorder": f"with e as ({coorder}) select count(*) as triangles from e a join e b on a.w = b.u join e c on c.u = a.u and c.w = b.w",
        "graph_count_trade_k4": f"select pow(count(*)::double, 4) as multiplicity from ({trade})",
        "graph_trade_k1": f"select sum({ends}) as em from ({trade})", "graph_coorder_k1": f"select sum({ends}) as em from ({coorder})",
    }
