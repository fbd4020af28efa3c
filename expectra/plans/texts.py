"""Workloads as SQL text, and the union that is exact in one branch and sampled in the other, with their DuckDB SQL."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..operators import anytime
from ..sources.sqltext import expected_sql
from ..sources.tables import KEYS
from . import replay
from . import workloads as W

#: Text of each workload; the oracle is the workload's own SQL.
TEXTS = {
    "u1": """
        select o_orderkey, o_orderdate, o_orderpriority from customer, orders, lineitem
        where c_custkey = o_custkey and o_orderkey = l_orderkey and c_mktsegment = 'BUILDING'
          and o_orderdate > timestamp_ntz'1995-03-15' and l_shipdate < timestamp_ntz'1997-03-17'""",
    "u2": """
        select l_extendedprice from
          (select * from lineitem where l_shipdate between timestamp_ntz'1994-01-01' and timestamp_ntz'1996-01-01') shipped
        where shipped.l_discount between 0.05 and 0.08 and l_quantity < 24""",
    "u3b": """
        select n_name from supplier join lineitem on s_suppkey = l_suppkey join orders on l_orderkey = o_orderkey
          join customer on o_custkey = c_custkey join nation n on n.n_nationkey = s_nationkey and n.n_nationkey = c_nationkey""",
    "selfjoin": "select a.o_custkey as c1 from orders a, orders b where a.o_custkey = b.o_custkey",
    "union": "select c_nationkey as nationkey from customer union all select s_nationkey from supplier",
}
#: Share of the self-join's lineage that the mixed evaluation keeps.
RATE = 0.25


def tables(spark, d) -> dict:
    return {n: partial(W.base, spark, d, n) for n in KEYS if n != "events"}


def from_text(name, spark, d):
    return expected_sql(spark, TEXTS[name], tables(spark, d))


def sometimes_orders(spark, d):
    """Customers of orders, and of pairs of their orders, as one bag: the first branch is exact, the second sampled."""
    single = W.base(spark, d, "orders").project(F.col("o_custkey").alias("c1"))
    got = anytime.sometimes_exact([single, W.self_join(spark, d).project("c1")], ["c1"], RATE)
    return got.select("c1", "em_hat", F.round("se", 6).alias("se"), "hits")


QUERIES = {f"text_{n}": partial(from_text, n) for n in TEXTS} | {"sometimes_orders": sometimes_orders}


def sql(known: dict[str, str], p) -> dict[str, str]:
    out = {f"text_{n}": known[f"em_{n}"] for n in TEXTS}
    once = f"select o_custkey as c1, {p('orders')} as x, 0.0::double as sq, 0 as hit from orders"
    weight = f"{p('orders', 'a')} * case when a.o_orderkey = b.o_orderkey then 1.0::double else {p('orders', 'b')} end / {RATE}::double"
    number = replay.number("'1:1:' || a.o_orderkey || ':' || b.o_orderkey")
    pairs = f"select a.o_custkey, {weight} as x, 0.0::double, 1 from orders a join orders b on a.o_custkey = b.o_custkey where {number} < {int(RATE * (1 << 52))}"
    both = f"{once} union all select o_custkey, x, x * x * {1 - RATE}::double, 1 from ({pairs}) t"
    out["sometimes_orders"] = f"select c1, sum(x) as em_hat, round(sqrt(sum(sq)), 6) as se, sum(hit)::bigint as hits from ({both}) group by 1"
    return out
