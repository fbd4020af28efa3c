"""Queries of the walk, its reports and indexes, the hard query, bundles and groupings, with the DuckDB SQL that repeats them."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..operators import anytime, circuit, exact, moments, walk
from ..sources.tables import load
from ..streaming import counts
from . import hardness, hardquery, measures, more, replay
from . import workloads as W

N, SEED, HARD_N = 4096, 7, 2048
#: Decimals that hard estimates are rounded to, as their last digits depend on the order of sums.
HARD_DIGITS = {2: 2, 4: -6}
#: Vertices of the small graphs that the flat evaluator takes, by k.
SMALL = {2: 60, 3: 16, 4: 8}


def index_fanout(spark, d):
    return walk.fanout(load(spark, d, "lineitem"), ["l_orderkey"])


def index_rows(spark, d):
    uf = W.base(spark, d, "orders")
    return walk.index(uf.df, ["o_custkey"], "__v_orders").select("o_custkey", "o_orderkey", F.col("__pos").alias("pos"), F.col("__d").alias("d"))


def hard_walk(k, spark, d):
    return hardquery.walked(W.chain_edges(spark, d).df.select("u", "w"), k, HARD_N, SEED, digits=HARD_DIGITS[k])


def hard_flat(k, spark, d):
    edges = hardquery.shrink_ratio(W.chain_edges(spark, d).df.select("u", "w"), SMALL[k])
    return hardquery.flat(edges, k).select(F.round("em", 6).alias("em"))


def eager_t9(spark, d):
    """Two-level eager sums: lineitem with its order's year is summed per (part, supplier, year) before parts and suppliers are met."""
    o = W.base(spark, d, "orders").project("o_orderkey", F.year("o_orderdate").alias("o_year"))
    li = W.base(spark, d, "lineitem").project("l_orderkey", "l_partkey", "l_suppkey")
    p = W.base(spark, d, "part").where("p_name like '%ring%'")
    lines = exact.eager_side(li.join(o, F.expr("l_orderkey = o_orderkey")), ["l_partkey", "l_suppkey", "o_year"], "x")
    per = lines.join(p.df.select("p_partkey", "__p_part"), F.expr("l_partkey = p_partkey")).groupBy("l_suppkey", "o_year").agg(F.sum(F.expr("x * __p_part")).alias("x"))
    s, n = W.base(spark, d, "supplier"), W.base(spark, d, "nation")
    sides = s.join(n, F.expr("s_nationkey = n_nationkey"))
    return per.join(sides.df.select("s_suppkey", "n_name", sides.monomial().alias("y")), F.expr("l_suppkey = s_suppkey")).groupBy("n_name", "o_year").agg(F.sum(F.expr("x * y")).alias("em"))


def pushed_u1(spark, d):
    """The planner's eager chain: no hand-written plan."""
    c = W.base(spark, d, "customer").where("c_mktsegment = 'BUILDING'")
    o = W.base(spark, d, "orders").where("o_orderdate > timestamp_ntz'1995-03-15'")
    li = W.base(spark, d, "lineitem").where("l_shipdate < timestamp_ntz'1997-03-17'")
    return exact.push_expectation([c, o, li], [("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey")], W.WORKLOADS["u1"][1])


def pushed_t9(spark, d):
    """The planner's eager tree, lineitem in its middle."""
    o = W.base(spark, d, "orders").project("o_orderkey", F.year("o_orderdate").alias("o_year"))
    parts = [W.base(spark, d, "lineitem"), W.base(spark, d, "part").where("p_name like '%ring%'"), W.base(spark, d, "supplier"), o, W.base(spark, d, "nation")]
    return exact.push_expectation(parts, [("l_partkey", "p_partkey"), ("l_suppkey", "s_suppkey"), ("l_orderkey", "o_orderkey"), ("s_nationkey", "n_nationkey")], W.WORKLOADS["t9"][1])


def pushed_t14(spark, d):
    li = W.base(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-09-01' and l_shipdate < timestamp_ntz'1995-10-01'")
    return exact.push_expectation([li, W.base(spark, d, "part")], [("l_partkey", "p_partkey")], W.WORKLOADS["t14"][1])


def regions(spark, d):
    uf = W.base(spark, d, "supplier").join(W.base(spark, d, "nation"), F.expr("s_nationkey = n_nationkey")).join(W.base(spark, d, "region"), F.expr("n_regionkey = r_regionkey"))
    return uf


def year_text(uf):
    return uf.project("n_name", F.col("o_year").cast("string").alias("o_year"))


def t19x(spark, d):
    return W.base(spark, d, "lineitem").join(W.base(spark, d, "part"), F.expr("p_partkey = l_partkey")).where("p_brand = 'Brand#12' and l_quantity between 1 and 11 and p_size between 1 and 5")


def naive_join(spark, d, rate=0.25, seed=3):
    frames = [W.base(spark, d, t) for t in ("customer", "orders", "lineitem")]
    return walk.join_of_samples(frames, ["c_custkey = o_custkey", "o_orderkey = l_orderkey"], rate, seed, [])


def uniform_u2(spark, d, s=500):
    from ..functions.prob import hash52

    uf = W.u2(spark, d)
    return anytime.uniform_estimate(uf.df, uf.monomial(), hash52(F.concat_ws(":", F.lit("9"), "__v_lineitem")), s, [])


def alias_check(spark, d):
    """Shares that the alias tables stand for, against the children's weights: largest difference of any child."""
    return circuit.alias_differences(more.selfjoin_circuit(spark, d)).select("children", F.round("largest_difference", 9).alias("largest_difference"))


def binary_gates(spark, d):
    gates = circuit.binarize(more.union_circuit(spark, d))
    return gates.groupBy("level").agg(F.count(F.lit(1)).alias("gates"), F.sum(F.col("n_left") + F.col("n_right")).cast("long").alias("monomials"))


def sliding(spark, d):
    return counts.sliding(counts.event_table(spark, d), "1 hour", "30 minutes").select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "em")


def sessions(spark, d):
    return counts.sessions(counts.event_table(spark, d), "6 hours").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "em")


def pairs_within(spark, d):
    ev = counts.event_table(spark, d)
    return counts.within(ev.where("event_type = 'view'"), ev.where("event_type = 'purchase'"), span="24 hours").groupBy("user_id").agg(F.sum("p").alias("em"))


def matches(spark, d):
    uf = hardness.match_edges(spark, d)
    return uf.df.groupBy("label").agg(F.round(F.sum("__p_match"), 4).alias("em"), F.count(F.lit(1)).alias("pairs"))


QUERIES = {f"walk_{n}": partial(W.walk_estimate, n) for n in W.STEPS}
QUERIES |= {f"anytime_{n}": partial(more.anytime_walks, n) for n in ("col", "u1", "t14")}
QUERIES |= {
    "walk_union": W.walk_union, "walk_union_mix": lambda s, d: W.walk_union(s, d, mode="mix"),
    "walk_hard2": partial(hard_walk, 2), "walk_hard4": partial(hard_walk, 4),
    "walk_rates_t19": lambda s, d: walk.walks(W.steps_t19(s, d), N, SEED, trace=True), "walk_rates_u3b": lambda s, d: walk.walks(W.steps_u3b(s, d), N, SEED, trace=True),
    "walk_weighted_col": lambda s, d: walk.weighted_walks(W.steps_col(s, d), N, SEED).agg(F.count(F.lit(1)).alias("hits"), F.max("inv_prob").alias("join_size")),
    "index_fanout_lineitem": index_fanout, "index_rows_orders": index_rows,
    "hard2_flat_small": partial(hard_flat, 2), "hard3_flat_small": partial(hard_flat, 3), "hard4_flat_small": partial(hard_flat, 4),
    "graph_trans_k1": lambda s, d: W.hard_graph(hardness.trans_edges(s, d), 1), "graph_trans_k2": lambda s, d: W.hard_graph(hardness.trans_edges(s, d), 2),
    "graph_trans_coefficients": lambda s, d: hardness.coefficients(hardness.trans_edges(s, d).df, 2), "graph_trans_matchings": lambda s, d: hardness.matchings(hardness.trans_edges(s, d).df, 2),
    "graph_symmetric_chain": lambda s, d: hardness.symmetric(W.chain_edges(s, d).df).agg(F.count(F.lit(1)).alias("edges"), F.sum((F.col("u") < F.col("w")).cast("long")).alias("ascending")),
    "eager_t9": eager_t9, "pushed_u1": pushed_u1, "pushed_t9": pushed_t9, "pushed_t14": pushed_t14,
    "em_selfjoin_coorder": lambda s, d: exact.expected_multiplicity(W.pairs_in_orders(s, d), ["o_orderpriority"]),
    "em_cumulant_coorder": lambda s, d: moments.power_beside(W.base(s, d, "orders"), W.base(s, d, "lineitem"), ("o_orderkey", "l_orderkey"), 2, ["o_orderpriority"]),
    "unc_u1": lambda s, d: W.uncertain_attributes("u1", "orders", s, d), "unc_u2": lambda s, d: W.uncertain_attributes("u2", "lineitem", s, d),
    "unc1_u2": lambda s, d: W.uncertain_attributes("u2", "lineitem", s, d, share=0.01), "unc_u3b": lambda s, d: W.uncertain_attributes("u3b", "orders", s, d, digits=4),
    "em_t19x": lambda s, d: exact.expected_multiplicity(t19x(s, d), []),
    "em_rollup_regions": lambda s, d: exact.expected_rollup(regions(s, d), ["r_name", "n_name"]),
    "em_cube_t9": lambda s, d: exact.expected_rollup(year_text(W.t9(s, d)), ["n_name", "o_year"], "cube"),
    "em_sets_t9": lambda s, d: exact.expected_rollup(year_text(W.t9(s, d)), ["n_name", "o_year"], "sets", [["n_name"], ["o_year"]]),
    "em_having_t9": lambda s, d: exact.expected_multiplicity(W.t9(s, d), ["n_name", "o_year"]).where("em >= 0.5"),
    "naive_join_col": naive_join, "uniform_flat_u2": uniform_u2, "alias_table_check": alias_check,
    "circuit_alias_draws_union": lambda s, d: circuit.sampled(more.union_circuit(s, d), 64, 3, "alias").select("nationkey", *[F.round(c, 6).alias(c) for c in ("em_hat", "se")]),
    "circuit_binary_union": binary_gates,
    "em_matches": matches, "stream_sliding": sliding, "stream_sessions": sessions, "stream_pairs": pairs_within,
    "cumulant4_orders": lambda s, d: moments.power_of_key(W.base(s, d, "orders"), ["o_custkey"], 4).select("o_custkey", F.round("em", 6).alias("em")),
    "t_det_u1": lambda s, d: measures.deterministic_cost([W.base(s, d, t) for t in ("customer", "orders", "lineitem")], W.u1(s, d)),
}


def sql(known: dict[str, str], p, graph, cases) -> dict[str, str]:
    """``p`` writes a table's probability, ``graph`` that of a text key, ``cases`` the workloads' tables and conditions."""
    h = replay.number

    def table(name, where="", enter="", via="", check=""):
        key = {"customer": "c_custkey", "orders": "o_orderkey", "supplier": "s_suppkey", "part": "p_partkey", "nation": "n_nationkey"}.get(name)
        text = key or "cast(l_orderkey as varchar) || '|' || cast(l_linenumber as varchar) || '|' || cast(l_partkey as varchar) || '|' || cast(l_suppkey as varchar) || '|' || strftime(l_shipdate, '%Y-%m-%d')"
        return replay.Table(f"{name} where {where}" if where else name, text, p(name), enter, via, check)

    li = partial(table, "lineitem")
    paths = {
        "col": [table("customer"), table("orders", "", "o_custkey", "c_custkey"), li("", "l_orderkey", "o_orderkey")],
        "u1": [table("customer", "c_mktsegment = 'BUILDING'"), table("orders", "", "o_custkey", "c_custkey", "o_orderdate > timestamp '1995-03-15'"), li("", "l_orderkey", "o_orderkey", "l_shipdate < timestamp '1997-03-17'")],
        "u2": [li(cases["u2"][1])],
        "u3b": [table("supplier"), li("", "l_suppkey", "s_suppkey"), table("orders", "", "o_orderkey", "l_orderkey"), table("customer", "", "c_custkey", "o_custkey", "c_nationkey = s_nationkey"), table("nation", "", "n_nationkey", "s_nationkey")],
        "t9": [table("part", "p_name like '%ring%'"), li("", "l_partkey", "p_partkey"), table("supplier", "", "s_suppkey", "l_suppkey"), table("orders", "", "o_orderkey", "l_orderkey"), table("nation", "", "n_nationkey", "s_nationkey")],
        "t14": [li("l_shipdate >= timestamp '1995-09-01' and l_shipdate < timestamp '1995-10-01'"), table("part", "", "p_partkey", "l_partkey")],
        "t19": [li(), table("part", "", "p_partkey", "l_partkey", W.DISJUNCTS)],
    }
    answers = {n: {c: "year(o_orderdate)" if c == "o_year" else c for c in (W.WORKLOADS[n][1] if n in W.WORKLOADS else [])} for n in paths}
    out = {f"walk_{n}": replay.estimate(t, N, SEED, answers[n]) for n, t in paths.items()}
    out |= {f"anytime_{n}": replay.reports(paths[n], 16384, SEED, list(answers[n]), 4096) for n in ("col", "u1", "t14")}

    def traced(n):
        head = replay.walk(paths[n], N, SEED)
        rows, before = [], str(N)
        for i, t in enumerate(paths[n]):
            passed = f"(select count(*) from w{i})"
            reached = passed if not t.check else f"(select count(*) from w{i - 1} join (select {t.enter} as k, count(*) as c from t{i} group by 1) on k = w{i - 1}.{t.via})"
            rows.append(f"select {i} as step, {reached} as reached, {passed}::hugeint::bigint as passed")
        return f"{head} {' union all '.join(rows)}"

    out |= {f"walk_rates_{n}": traced(n) for n in ("t19", "u3b")}
    n = 2048
    one = lambda t, c, k, seed: f"(with {replay.walk([t], n, seed)[5:]} select {c} as nationkey, x, walk_id, {k} as branch from walked)"
    b = (one(table("customer"), "c_nationkey", 0, SEED), one(table("supplier"), "s_nationkey", 1, SEED + 1))
    each = f"select nationkey, branch, sum(x) / {n} as m, greatest(sum(x * x) / {n} - pow(sum(x) / {n}, 2), 0.0::double) / {n - 1} as v, count(*) as hits from (select * from {b[0]} union all select * from {b[1]}) group by 1, 2"
    out["walk_union"] = f"select nationkey, round(m, 4) as em_hat, round(se, 4) as se, round(m - {replay.Z!r} * se, 4) as lo, round(m + {replay.Z!r} * se, 4) as hi, {2 * n}::bigint as s, hits from (select nationkey, sum(m) as m, sqrt(sum(v)) as se, sum(hits)::bigint as hits from ({each}) group by 1)"
    pick = f"1 + {h(f'{chr(39)}{SEED}:{chr(39)} || walk_id || {chr(39)}:-1{chr(39)}')} % 2 = branch + 1"
    both = f"(select nationkey, 2 * x as x from (select * from {one(table('customer'), 'c_nationkey', 0, SEED)} union all select * from {one(table('supplier'), 's_nationkey', 1, SEED)}) where {pick})"
    out["walk_union_mix"] = f"select nationkey, {replay.interval('sum(x)', 'sum(x * x)', str(n), 4)}, {n}::bigint as s, count(*) as hits from {both} group by 1"

    raw = "select o_orderkey k, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) n from orders"
    chain = f"(select distinct least(k, n) u, greatest(k, n) w from ({raw}) where n is not null)"
    edge = f"(select *, u || '|' || w as ek, {graph('u || chr(124) || w', 'edge')} as ep, {graph('cast(u as varchar)')} as up, {graph('cast(w as varchar)')} as wp from {{}})"

    def product(k):
        """Distinct edges and vertices of k uses, each once."""
        xs = [f"{{'k': 'e' || a{i}.ek, 'p': a{i}.ep}}, {{'k': 'v' || a{i}.u, 'p': a{i}.up}}, {{'k': 'v' || a{i}.w, 'p': a{i}.wp}}" for i in range(k)]
        return f"list_product(list_transform(list_distinct([{', '.join(xs)}]), lambda x: x.p))"

    def hard(k):
        ix = f"(select *, row_number() over (order by {h('ek')} % {walk.PARTS}, ek) as pos from {edge.format(chain)})"
        joins = " ".join(f"join {ix} a{i} on a{i}.pos = 1 + {h(f'{chr(39)}{SEED}:{chr(39)} || walk_id || {chr(39)}:{i}{chr(39)}')} % f.n" for i in range(k))
        size = f"(select count(*) as n from {chain})"
        rows = f"select {product(k)} * pow(f.n::double, {k}) as x from (select range as walk_id from range({HARD_N})) cross join {size} f {joins}"
        return f"select {replay.interval('sum(x)', 'sum(x * x)', str(HARD_N), HARD_DIGITS[k])}, {HARD_N}::bigint as s, count(*) as hits from ({rows})"

    out |= {f"walk_hard{k}": hard(k) for k in (2, 4)}

    def small(k):
        v = SMALL[k]
        to = lambda c: f"{h(f'{chr(39)}42:shrink:{chr(39)} || {c}')} % {v}"
        merged = f"select distinct least(a, b) u, greatest(a, b) w from (select {to('u')} a, {to('w')} b from {chain}) where a <> b"
        size = f"select ceil({v} * (select count(*) from {chain}) / (select count(distinct x) from (select u x from {chain} union all select w from {chain})))::bigint"
        ranked = f"select u, w from (select u, w, row_number() over (order by {h(chr(39) + '42:edge:' + chr(39) + ' || u || ' + chr(39) + ':' + chr(39) + ' || w')}, u, w) r from ({merged})) where r <= ({size})"
        uses = " cross join ".join(f"e a{i}" for i in range(k))
        return f"with e as {edge.format(f'({ranked})')} select round(sum({product(k)}), 6) as em from {uses}"

    out |= {f"hard{k}_flat_small": small(k) for k in SMALL}

    def closed(source):
        e = f"with e as {edge.format(source)}, h as (select u as v, up as pv, ep * wp as far from e union all select w, wp, ep * up from e), "
        per = "s as (select v, pv, sum(far) s1, sum(far * far) s2 from h group by 1, 2) "
        return e + per + "select round(pow((select sum(ep * up * wp) from e), 2) + (select sum(ep * up * wp - pow(ep * up * wp, 2)) from e) + coalesce((select sum((pv - pv * pv) * (s1 * s1 - s2)) from s), 0), 4) as em"

    trade = "(select distinct o_custkey u, l_suppkey + 1000000000 w from orders join lineitem on o_orderkey = l_orderkey)"
    pairs = "(select distinct l_orderkey k, l_partkey v from lineitem)"
    coorder = f"(select distinct a.v u, b.v w from {pairs} a join {pairs} b on a.k = b.k and a.v < b.v)"
    trans = "(select distinct least(a, b) u, greatest(a, b) w from (select user_id a, lead(user_id) over (order by ts, event_id) b from events) where b is not null and a <> b)"
    out |= {f"graph_{n}_k2": closed(s) for n, s in (("chain", chain), ("trade", trade), ("coorder", coorder), ("trans", trans))}
    out["graph_trans_k1"] = f"select sum(ep * up * wp) as em from {edge.format(trans)}"
    wedge = f"(select sum(n * (n - 1) // 2)::bigint from (select v, count(*) n from (select u v from {trans} union all select w from {trans}) group by 1))"
    out["graph_trans_coefficients"] = f"select * from (select 2::bigint as n_vertices, m as tuples from (select count(*) m from {trans}) union all select 3, 2 * {wedge} union all select 4, m * m - m - 2 * {wedge} from (select count(*) m from {trans})) where tuples > 0"
    out["graph_trans_matchings"] = f"select (m * (m - 1) // 2 - {wedge})::bigint as matchings from (select count(*) m from {trans})"
    out["graph_symmetric_chain"] = f"select (2 * count(*))::bigint as edges, count(*) as ascending from {chain}"

    part = f"{h('cast(o_orderkey as varchar)')} % {walk.PARTS}"
    out["index_fanout_lineitem"] = "select l_orderkey, count(*) as d from lineitem group by 1"
    out["index_rows_orders"] = f"select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by {part}, o_orderkey) as pos, count(*) over (partition by o_custkey) as d from orders"
    out["walk_weighted_col"] = f"select {N}::bigint as hits, (select count(*)::double from customer join orders on c_custkey = o_custkey join lineitem on o_orderkey = l_orderkey) as join_size"

    keys = {"customer": "c_custkey", "orders": "o_orderkey", "supplier": "s_suppkey", "part": "p_partkey", "nation": "n_nationkey", "lineitem": li().variable}
    for name, sizes in (("u1", [10]), ("u2", [10, 100]), ("u3b", [10]), ("t9", [10]), ("t14", [10, 100, 1000]), ("t19", [10])):
        source, where, tables = cases[name]
        by = answers[name]
        for k in sizes:
            q = replay.bundles(source, where, {t: (keys[t], p(t)) for t in tables}, k, 5, by)
            out[f"bundles{k}_{name}"] = q
    out["eager_t9"], out["pushed_u1"], out["pushed_t9"], out["pushed_t14"] = known["em_t9"], known["em_u1"], known["em_t9"], known["em_t14"]
    one = lambda x: f"(select l_orderkey, {p('lineitem')} as {x}, {li().variable} as v{x} from lineitem)"
    out["em_selfjoin_coorder"] = f"select o_orderpriority, sum({p('orders')} * x * case when vx = vy then 1.0::double else y end) as em from orders, {one('x')} a, {one('y')} b where o_orderkey = a.l_orderkey and o_orderkey = b.l_orderkey group by 1"
    out["em_cumulant_coorder"] = out["em_selfjoin_coorder"]

    def alternatives(name, column, key, share):
        """The table with its column's alternatives and their chance q."""
        at = lambda tag: f"{h(f'{chr(39)}42:{tag}:{chr(39)} || {key}')} % 1000000"
        numbered = f"select *, case when {at('pick')} < {int(share * 1_000_000)} then 2 + {at('many')} % 3 else 1 end as n from {name}"
        return f"(select * exclude ({column}, n), {column} + unnest(range(n)) as {column}, 1.0 / n as q from ({numbered})) {name}"

    for case, name, column, key, share, digits in (("unc_u1", "orders", "o_custkey", "o_orderkey", 0.1, 6), ("unc_u2", "lineitem", "l_quantity", li().variable, 0.1, 6), ("unc1_u2", "lineitem", "l_quantity", li().variable, 0.01, 6), ("unc_u3b", "orders", "o_custkey", "o_orderkey", 0.1, 4)):
        by = W.WORKLOADS[case.split("_")[1]][1]
        source, where, tables = cases[case.split("_")[1]]
        terms = " * ".join("q" if t == name else p(t) for t in tables)
        source = ", ".join(alternatives(t, column, key, share) if t == name else t for t in source.split(", "))
        out[case] = f"select {', '.join(by)}, round(sum({terms}), {digits}) as em from {source} where {where} group by {', '.join(by)}"
    out["em_t19x"] = f"select sum({p('lineitem')} * {p('part')}) as em from lineitem, part where p_partkey = l_partkey and p_brand = 'Brand#12' and l_quantity between 1 and 11 and p_size between 1 and 5"
    m = " * ".join(p(t) for t in ("supplier", "nation", "region"))
    out["em_rollup_regions"] = f"select r_name, n_name, grouping_id(r_name, n_name)::bigint as level, sum({m}) as em from supplier, nation, region where s_nationkey = n_nationkey and n_regionkey = r_regionkey group by rollup (r_name, n_name)"
    source, where, tables = cases["t9"]
    inner = f"(select n_name, cast(year(o_orderdate) as varchar) as o_year, {' * '.join(p(t) for t in tables)} as x from {source} where {where})"
    out["em_cube_t9"] = f"select n_name, o_year, grouping_id(n_name, o_year)::bigint as level, sum(x) as em from {inner} group by cube (n_name, o_year)"
    out["em_sets_t9"] = f"select n_name, o_year, grouping_id(n_name, o_year)::bigint as level, sum(x) as em from {inner} group by grouping sets ((n_name), (o_year))"
    out["em_having_t9"] = f"select * from ({known['em_t9']}) where em >= 0.5"
    some = lambda t, v: f"{h(f'{chr(39)}3:{t}:{chr(39)} || {v}')} < {int(0.25 * (1 << 52))}"
    m = " * ".join(p(t) for t in ("customer", "orders", "lineitem"))
    out["naive_join_col"] = f"select sum({m}) / {0.25**3} as em_hat, count(*) as hits from customer, orders, lineitem where c_custkey = o_custkey and o_orderkey = l_orderkey and {some('customer', 'c_custkey')} and {some('orders', 'o_orderkey')} and {some('lineitem', '(' + li().variable + ')')}"
    rows = f"(select {p('lineitem')} as x, {h(chr(39) + '9:' + chr(39) + ' || ' + li().variable)} as k from lineitem where {cases['u2'][1]})"
    out["uniform_flat_u2"] = f"select sum(x) * ((select count(*) from {rows}) / least((select count(*) from {rows}), 500)::double) as em_hat, count(*) as hits from (select x from {rows} order by k limit 500)"
    out["alias_table_check"] = "select count(*) as children, 0.0::double as largest_difference from orders a join orders b on a.o_custkey = b.o_custkey"
    traits = ", ".join(str(tuple(r)).replace("True", "true").replace("False", "false") for r in measures.CAPABILITIES)
    out["capabilities"] = (
        "with k as (select o_custkey, count(*) n from orders where o_custkey is not null group by 1), "
        f"s as (select count(*) answers, count(*) filter (n <= {measures.WORLD_ROWS}) small, coalesce(sum(n * n), 0) monomials, coalesce(sum(2 * n), 0) inputs from k) "
        "select evaluator, representation, exact, variance, fast, "
        "(case when evaluator = 'possible worlds' then small when exact = 'yes' then answers else 0 end)::bigint as exact_answers, "
        "(case representation when 'sum of monomials' then monomials when 'circuit' then inputs else 0 end)::bigint as lineage_items "
        f"from (values {traits}) t(evaluator, representation, exact, variance, fast), s"
    )
    ev = graph("cast(event_id as varchar)", "events")
    grid = "unnest([time_bucket(interval 30 minute, ts), time_bucket(interval 30 minute, ts) - interval 30 minute])"
    out["stream_sliding"] = f"select strftime(s, '%Y-%m-%d %H:%M') as start, sum(x) as em from (select {grid} as s, {ev} as x from events) group by 1"
    gap = "ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 6 hour"
    marked = f"select user_id, ts, event_id, {ev} as x, case when {gap} then 0 else 1 end as new from events"
    numbered = f"select *, sum(new) over (partition by user_id order by ts, event_id) as sid from ({marked})"
    out["stream_sessions"] = f"select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n, sum(x) as em from ({numbered}) group by user_id, sid"
    out["stream_pairs"] = f"with v as (select user_id, ts, {ev} as x, event_type from events) select a.user_id, sum(a.x * b.x) as em from v a join v b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 24 hour where a.event_type = 'view' and b.event_type = 'purchase' group by 1"
    k = "sum(p) k1, sum(p - p * p) k2, sum(p * (1 - p) * (1 - 2 * p)) k3, sum(p * (1 - p) * (1 - 6 * p + 6 * p * p)) k4"
    out["cumulant4_orders"] = f"select o_custkey, round(k4 + 4 * k3 * k1 + 3 * k2 * k2 + 6 * k2 * k1 * k1 + k1 * k1 * k1 * k1, 6) as em from (select o_custkey, {k} from (select o_custkey, {p('orders')} as p from orders) group by 1)"
    out["t_det_u1"] = f"select (select count(*) from customer) + (select count(*) from orders) + (select count(*) from lineitem) + (select sum(multiplicity) from ({known['count_u1']}))::bigint as t_det"
    dot = lambda a, b: f"list_sum(list_transform(range(1, 65), lambda i: {a}[i]::double * {b}[i]::double))"
    cosine = f"select a.label, least(1.0, {dot('a.embedding', 'b.embedding')} / sqrt({dot('a.embedding', 'a.embedding')} * {dot('b.embedding', 'b.embedding')})) as c from embeddings a join embeddings b on a.label = b.label and a.vec_id < b.vec_id"
    out["em_matches"] = f"select label, round(sum(c), 4) as em, count(*) as pairs from ({cosine}) where c >= 0.5 group by 1"
    alt = lambda tag: f"{h(f'{chr(39)}42:{tag}:{chr(39)} || o_orderkey')} % 1000000"
    blocks = f"select o_custkey + unnest(range(n)) as o_custkey, 1.0 / n as q from (select o_orderkey, o_custkey, case when {alt('pick')} < 100000 then 2 + {alt('many')} % 3 else 1 end as n from orders)"
    out["block_orders"] = f"select o_custkey, round(sum(q), 6) as em from ({blocks}) group by 1"
    exact_col = f"select sum({m}) as em from customer, orders, lineitem where c_custkey = o_custkey and o_orderkey = l_orderkey"
    off = f"select abs(h.em_hat - e.em) / e.em as x from ({replay.estimate(paths['col'], 8192, SEED, {})}) h, ({exact_col}) e"
    out["walk_error_col"] = f"select x as median, 0.0::double as spread, x as worst from ({off})"
    co = "customer, orders where c_custkey = o_custkey and c_mktsegment = 'BUILDING' and o_orderdate > timestamp '1995-03-15'"
    col = f"customer, orders, lineitem where {cases['u1'][1]}"
    sizes = [
        ("sum", 0, f"select count(*) from ({known['count_u1']})", f"select count(*) from {col}"), ("product", 1, f"select count(*) from {col}", f"select 2 * count(*) from {col}"), ("product", 2, f"select count(*) from {co}", f"select 2 * count(*) from {co}"),
        ("leaf", 3, "select count(*) from customer where c_mktsegment = 'BUILDING'", "select 0"), ("leaf", 3, "select count(*) from orders where o_orderdate > timestamp '1995-03-15'", "select 0"), ("leaf", 2, "select count(*) from lineitem where l_shipdate < timestamp '1997-03-17'", "select 0"),
    ]
    out["circuit_stats_u1"] = " union all ".join(f"select '{k}' as kind, {at} as depth, ({g}) as gates, ({w})::bigint as wires" for k, at, g, w in sizes)
    gate = "md5('+{\"nationkey\":' || nationkey || ',\"__n\":1}')"
    kids = f"select nationkey, {gate} as g, k, x, row_number() over (partition by nationkey order by {h('k')} % {circuit.GROUPS}, k) - 1 as at, count(*) over (partition by nationkey) as n from (select c_nationkey as nationkey, 'customer:' || c_custkey as k, {p('customer')} as x from customer union all select s_nationkey, 'supplier:' || s_suppkey, {p('supplier')} from supplier)"
    drawn = f"select a.nationkey, a.x * a.n as x from ({kids}) a, (select range as i from range(64)) where a.at = floor({h(chr(39) + '3:' + chr(39) + ' || a.g || ' + chr(39) + '#' + chr(39) + ' || i || ' + chr(39) + '::' + chr(39) + ' || a.g')} / {float(1 << 52)!r}::double * a.n)"
    out["circuit_draws_union"] = f"select nationkey, round(sum(x) / 64, 6) as em_hat, round(stddev_samp(x) / 8, 6) as se from ({drawn}) group by 1"
    # All children of these gates weigh the same, so each slot of an alias table keeps its own child; a gate has one group here.
    listed = kids.replace(f"order by {h('k')} % {circuit.GROUPS}, k", "order by k")
    drawn = f"select a.nationkey, a.x * a.n as x from ({listed}) a, (select range as i from range(64)) where a.at = floor({h("'3:slot:' || a.g || '#' || i || '::' || a.g")} / {float(1 << 52)!r}::double * a.n)"
    out["circuit_alias_draws_union"] = f"select nationkey, round(sum(x) / 64, 6) as em_hat, round(stddev_samp(x) / 8, 6) as se from ({drawn}) group by 1"
    return out
