"""Queries of the reference's workloads, and their DuckDB SQL."""

from __future__ import annotations

from functools import partial

from ..operators import bundles, exact
from ..sources.tables import KEYS
from . import more, texts, walked
from . import workloads as W


def _evaluate(how, name, spark, d):
    make, by = W.WORKLOADS[name]
    return how(make(spark, d), by)


QUERIES = {}
for _n in W.WORKLOADS:
    QUERIES[f"em_{_n}"] = partial(_evaluate, exact.expected_multiplicity, _n)
    QUERIES[f"count_{_n}"] = partial(_evaluate, exact.deterministic_count, _n)
def _bundled(name, worlds, spark, d):
    make, by = W.WORKLOADS[name]
    return bundles.expected(make(spark, d, bundles.base_with(W.base, worlds, 5)), by, worlds)


for _n in ("u1", "u2", "u3b", "t9", "t14", "t19"):
    QUERIES[f"bundles10_{_n}"] = partial(_bundled, _n, 10)
for _n, _k in (("u2", 100), ("t14", 100), ("t14", 1000)):
    QUERIES[f"bundles{_k}_{_n}"] = partial(_bundled, _n, _k)
QUERIES |= {
    "eager_u1": W.eager_u1, "product": W.product,
    "esum_u1": lambda s, d: exact.expected_sum(W.u1(s, d), ["o_orderpriority"], "l_quantity"),
    "graph_chain_k1": lambda s, d: W.hard_graph(W.chain_edges(s, d), 1), "graph_chain_k2": lambda s, d: W.hard_graph(W.chain_edges(s, d), 2),
}


def _p(table: str, alias: str = "") -> str:
    at = f"{alias}." if alias else ""
    key = " || '|' || ".join(f"strftime({at}{c}, '%Y-%m-%d')" if c.endswith("date") else f"cast({at}{c} as varchar)" for c in KEYS[table])
    return f"((1 + cast('0x' || substr(md5('42:{table}:' || {key}), 1, 13) as bigint) % 64) / 64.0::double)"


_C = {
    "u1": ("customer, orders, lineitem", "c_custkey = o_custkey and o_orderkey = l_orderkey and c_mktsegment = 'BUILDING' and o_orderdate > timestamp '1995-03-15' and l_shipdate < timestamp '1997-03-17'", ["customer", "orders", "lineitem"]),
    "u2": ("lineitem", "l_shipdate between timestamp '1994-01-01' and timestamp '1996-01-01' and l_discount between 0.05::double and 0.08::double and l_quantity < 24", ["lineitem"]),
    "u3b": ("supplier, lineitem, orders, customer, nation", "s_suppkey = l_suppkey and l_orderkey = o_orderkey and o_custkey = c_custkey and n_nationkey = s_nationkey and n_nationkey = c_nationkey", ["supplier", "lineitem", "orders", "customer", "nation"]),
    "t9": ("part, lineitem, supplier, orders, nation", "p_partkey = l_partkey and s_suppkey = l_suppkey and o_orderkey = l_orderkey and n_nationkey = s_nationkey and p_name like '%ring%'", ["part", "lineitem", "supplier", "orders", "nation"]),
    "t14": ("lineitem, part", "p_partkey = l_partkey and l_shipdate >= timestamp '1995-09-01' and l_shipdate < timestamp '1995-10-01'", ["lineitem", "part"]),
    "t19": ("lineitem, part", f"p_partkey = l_partkey and ({W.DISJUNCTS})", ["lineitem", "part"]),
}
SQL = {}
for _n, (_from, _where, _tables) in _C.items():
    _by = W.WORKLOADS[_n][1]
    _g = ", ".join("year(o_orderdate) as o_year" if c == "o_year" else c for c in _by)
    _tail = f" group by {', '.join(str(i + 1) for i in range(len(_by)))}" if _by else ""
    _head = f"{_g}, " if _by else ""
    _mono = " * ".join(_p(t) for t in _tables)
    SQL[f"em_{_n}"] = f"select {_head}sum({_mono}) as em from {_from} where {_where}{_tail}"
    SQL[f"count_{_n}"] = f"select {_head}count(*) as multiplicity from {_from} where {_where}{_tail}"
SQL["eager_u1"] = SQL["em_u1"]
_m = " * ".join(_p(t) for t in _C["u1"][2])
SQL["esum_u1"] = f"select o_orderpriority, sum(l_quantity * {_m}) as esum from {_C['u1'][0]} where {_C['u1'][1]} group by 1"
_w3 = "s.s_suppkey = l.l_suppkey and l.l_orderkey = o.o_orderkey and o.o_custkey = c.c_custkey and s.s_nationkey = a.n_nationkey and c.c_nationkey = b.n_nationkey and a.n_nationkey = 3 and b.n_nationkey = 7"
_m3 = " * ".join(_p(t, x) for t, x in (("supplier", "s"), ("lineitem", "l"), ("orders", "o"), ("customer", "c"), ("nation", "a"), ("nation", "b")))
_f3 = "supplier s, lineitem l, orders o, customer c, nation a, nation b"
SQL["count_u3a"] = f"select a.n_name as supp_nation, b.n_name as cust_nation, count(*) as multiplicity from {_f3} where {_w3} group by 1, 2"
SQL["em_u3a"] = f"select a.n_name as supp_nation, b.n_name as cust_nation, sum({_m3}) as em from {_f3} where {_w3} group by 1, 2"
_sj = "from orders a, orders b where a.o_custkey = b.o_custkey group by 1"
SQL["em_selfjoin"] = f"select a.o_custkey as c1, sum({_p('orders', 'a')} * case when a.o_orderkey = b.o_orderkey then 1.0::double else {_p('orders', 'b')} end) as em {_sj}"
SQL["count_selfjoin"] = f"select a.o_custkey as c1, count(*) as multiplicity {_sj}"
_u = f"(select c_nationkey as nationkey, {_p('customer')} as p from customer union all select s_nationkey, {_p('supplier')} from supplier)"
SQL["em_union"] = f"select nationkey, sum(p) as em from {_u} group by 1"
SQL["count_union"] = f"select nationkey, count(*) as multiplicity from {_u} group by 1"
SQL["product"] = f"select sum({_p('nation')} * {_p('region')}) as em from nation, region"
_v = lambda c, r="vertex": f"((1 + cast('0x' || substr(md5('42:{r}:' || {c}), 1, 13) as bigint) % 64) / 64.0::double)"
_e = (
    "with raw as (select o_orderkey k, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) n from orders), "
    f"e as (select u, w, {_v('u || chr(124) || w', 'edge')} x, {_v('u')} p, {_v('w')} q from (select distinct least(k, n) u, greatest(k, n) w from raw where n is not null)) "
)
SQL["graph_chain_k1"] = _e + "select sum(x * p * q) as em from e"
QUERIES |= more.QUERIES | walked.QUERIES | texts.QUERIES
SQL |= more.sql(SQL, _p, _v)
SQL |= walked.sql(SQL, _p, _v, _C)
SQL |= texts.sql(SQL, _p)
