"""The experiment workloads on the given tables, as uncertain frames, with the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import prob as P
from ..operators import exact, moments, walk
from ..operators.model import Base, UncertainFrame, annotate
from ..sources.tables import KEYS, load

#: Columns each table gives to any workload: narrow scans.
USED = {
    "customer": ["c_custkey", "c_nationkey", "c_mktsegment"], "orders": ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"],
    "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_discount"],
    "supplier": ["s_suppkey", "s_nationkey"], "part": ["p_partkey", "p_name", "p_brand", "p_type", "p_size"], "nation": ["n_nationkey", "n_name", "n_regionkey"], "region": ["r_regionkey", "r_name"],
}


def base(spark, d, name, alias=None):
    return annotate(load(spark, d, name).select(*USED[name]), name, KEYS[name], alias, unique=True)


def u1(spark, d, base=base):
    c = base(spark, d, "customer").where("c_mktsegment = 'BUILDING'")
    o = base(spark, d, "orders").where("o_orderdate > timestamp_ntz'1995-03-15'")
    li = base(spark, d, "lineitem").where("l_shipdate < timestamp_ntz'1997-03-17'")
    return c.join(o, F.expr("c_custkey = o_custkey")).join(li, F.expr("o_orderkey = l_orderkey"))


def u2(spark, d, base=base):
    return base(spark, d, "lineitem").where("l_shipdate between timestamp_ntz'1994-01-01' and timestamp_ntz'1996-01-01' and l_discount between 0.05D and 0.08D and l_quantity < 24")


def _trade(spark, d, base=base):
    return (
        base(spark, d, "supplier").join(base(spark, d, "lineitem"), F.expr("s_suppkey = l_suppkey"))
        .join(base(spark, d, "orders"), F.expr("l_orderkey = o_orderkey")).join(base(spark, d, "customer"), F.expr("o_custkey = c_custkey"))
    )


def u3a(spark, d, base=base):
    two = _trade(spark, d, base)
    s = base(spark, d, "nation", "n1").project(F.col("n_nationkey").alias("k1"), F.col("n_name").alias("supp_nation")).where("k1 = 3")
    c = base(spark, d, "nation", "n2").project(F.col("n_nationkey").alias("k2"), F.col("n_name").alias("cust_nation")).where("k2 = 7")
    return two.join(s, F.expr("s_nationkey = k1")).join(c, F.expr("c_nationkey = k2"))


def u3b(spark, d, base=base):
    return _trade(spark, d, base).join(base(spark, d, "nation"), F.expr("n_nationkey = s_nationkey and n_nationkey = c_nationkey"))


def t9(spark, d, base=base):
    p = base(spark, d, "part").where("p_name like '%ring%'")
    joined = p.join(base(spark, d, "lineitem"), F.expr("p_partkey = l_partkey")).join(base(spark, d, "supplier"), F.expr("s_suppkey = l_suppkey"))
    joined = joined.join(base(spark, d, "orders"), F.expr("o_orderkey = l_orderkey")).join(base(spark, d, "nation"), F.expr("n_nationkey = s_nationkey"))
    return joined.project("n_name", F.year("o_orderdate").alias("o_year"))


def t14(spark, d, base=base):
    li = base(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-09-01' and l_shipdate < timestamp_ntz'1995-10-01'")
    return li.join(base(spark, d, "part"), F.expr("p_partkey = l_partkey"))


DISJUNCTS = (
    "(p_brand = 'Brand#12' and l_quantity between 1 and 11 and p_size between 1 and 5) or (p_brand = 'Brand#23' and l_quantity between 10 and 20 and p_size between 1 and 10)"
    " or (p_brand = 'Brand#4' and l_quantity between 20 and 30 and p_size between 1 and 15)"
)


def t19(spark, d, base=base):
    return base(spark, d, "lineitem").join(base(spark, d, "part"), F.expr("p_partkey = l_partkey")).where(DISJUNCTS)


def self_join(spark, d):
    """Pairs of orders of a customer, an order with itself included: lineage with squares."""
    a = base(spark, d, "orders", "o1").project(F.col("o_custkey").alias("c1"))
    b = base(spark, d, "orders", "o2").project(F.col("o_custkey").alias("c2"))
    return a.join(b, F.expr("c1 = c2"))


def union_all(spark, d):
    """Customers' and suppliers' nations as one bag."""
    return base(spark, d, "customer").project(F.col("c_nationkey").alias("nationkey")).union(base(spark, d, "supplier").project(F.col("s_nationkey").alias("nationkey")))


#: Uncertain attributes: the column of each table that has alternatives.
ATTRIBUTES = {"orders": "o_custkey", "lineitem": "l_quantity"}


def base_alternatives(table: str, share: float, most: int = 4):
    """A ``base`` in which that share of a table's rows has 2 to ``most`` equally likely values of one column; such a row is
    certain to be there with one of them. Other tables keep their uncertain rows."""

    def made(spark, d, name, alias=None):
        if name != table:
            return base(spark, d, name, alias)
        rows = load(spark, d, name).select(*USED[name])
        rows = moments.make_alternatives(rows.withColumn("__block", P.key_text(rows, KEYS[name])), "__block", ATTRIBUTES[name], share, most)
        uf = moments.annotate_block(rows, name, "__block", "alt_id", "alt_p", alias)
        return uf.project(*USED[name])

    return made


def uncertain_attributes(name: str, table: str, spark, d, share: float = 0.1, digits: int = 6) -> DataFrame:
    """Expected multiplicity of a workload where a column of ``table`` is uncertain."""
    make, by = WORKLOADS[name]
    uf = make(spark, d, base_alternatives(table, share))
    return uf.df.groupBy(*by).agg(F.round(F.sum(moments.block_monomial(uf)), digits).alias("em"))


def pairs_in_orders(spark, d) -> UncertainFrame:
    """Orders with two aliases of their line items, an item with itself included."""
    a = base(spark, d, "lineitem", "l1").project(F.col("l_orderkey").alias("k1"))
    b = base(spark, d, "lineitem", "l2").project(F.col("l_orderkey").alias("k2"))
    return base(spark, d, "orders").join(a, F.expr("o_orderkey = k1")).join(b, F.expr("o_orderkey = k2"))


WORKLOADS = {
    "u1": (u1, ["o_orderkey", "o_orderdate", "o_orderpriority"]), "u2": (u2, ["l_extendedprice"]), "u3a": (u3a, ["supp_nation", "cust_nation"]), "u3b": (u3b, ["n_name"]),
    "t9": (t9, ["n_name", "o_year"]), "t14": (t14, ["p_type"]), "t19": (t19, []), "selfjoin": (self_join, ["c1"]), "union": (union_all, ["nationkey"]),
}


def eager_u1(spark, d) -> DataFrame:
    """W-U1 with lineitem summed per order before the join: as cheap as the deterministic query."""
    li = base(spark, d, "lineitem").where("l_shipdate < timestamp_ntz'1997-03-17'")
    small = exact.eager_side(li, ["l_orderkey"], "__p_lines").withColumn("__v_lines", F.col("l_orderkey"))
    c = base(spark, d, "customer").where("c_mktsegment = 'BUILDING'")
    o = base(spark, d, "orders").where("o_orderdate > timestamp_ntz'1995-03-15'")
    lines = UncertainFrame(small, (Base("lines", "lineitem"),))
    return exact.expected_multiplicity(c.join(o, F.expr("c_custkey = o_custkey")).join(lines, F.expr("o_orderkey = l_orderkey")), WORKLOADS["u1"][1])


def product(spark, d) -> DataFrame:
    """nation x region, factorised: the product of two sums."""
    n = exact.expected_multiplicity(base(spark, d, "nation"), [])
    r = exact.expected_multiplicity(base(spark, d, "region"), [])
    return n.select(F.col("em").alias("a")).join(r.select(F.col("em").alias("b"))).select((F.col("a") * F.col("b")).alias("em"))


def _step(uf: UncertainFrame, enter=None, via=None, check=None) -> walk.Step:
    return walk.Step(uf, enter, via, uf.lineage[0].v, check)


def steps_col(spark, d):
    return [_step(base(spark, d, "customer")), _step(base(spark, d, "orders"), "o_custkey", "c_custkey"), _step(base(spark, d, "lineitem"), "l_orderkey", "o_orderkey")]


def steps_u1(spark, d):
    """The start's predicate is in its index, the others are checked on the walk."""
    return [
        _step(base(spark, d, "customer").where("c_mktsegment = 'BUILDING'")),
        _step(base(spark, d, "orders"), "o_custkey", "c_custkey", "o_orderdate > timestamp_ntz'1995-03-15'"),
        _step(base(spark, d, "lineitem"), "l_orderkey", "o_orderkey", "l_shipdate < timestamp_ntz'1997-03-17'"),
    ]


def steps_u2(spark, d):
    return [_step(u2(spark, d))]


def steps_u3b(spark, d):
    """A spanning path of the cyclic join; the closing equality of the two nations is a check."""
    return [
        _step(base(spark, d, "supplier")), _step(base(spark, d, "lineitem"), "l_suppkey", "s_suppkey"), _step(base(spark, d, "orders"), "o_orderkey", "l_orderkey"),
        _step(base(spark, d, "customer"), "c_custkey", "o_custkey", "c_nationkey = s_nationkey"), _step(base(spark, d, "nation"), "n_nationkey", "s_nationkey"),
    ]


def steps_t9(spark, d):
    return [
        _step(base(spark, d, "part").where("p_name like '%ring%'")), _step(base(spark, d, "lineitem"), "l_partkey", "p_partkey"), _step(base(spark, d, "supplier"), "s_suppkey", "l_suppkey"),
        _step(base(spark, d, "orders"), "o_orderkey", "l_orderkey"), _step(base(spark, d, "nation"), "n_nationkey", "s_nationkey"),
    ]


def steps_t14(spark, d):
    li = base(spark, d, "lineitem").where("l_shipdate >= timestamp_ntz'1995-09-01' and l_shipdate < timestamp_ntz'1995-10-01'")
    return [_step(li), _step(base(spark, d, "part"), "p_partkey", "l_partkey")]


def steps_t19(spark, d):
    """Very selective: nearly every walk is rejected by the last check."""
    return [_step(base(spark, d, "lineitem")), _step(base(spark, d, "part"), "p_partkey", "l_partkey", DISJUNCTS)]


STEPS = {"col": steps_col, "u1": steps_u1, "u2": steps_u2, "u3b": steps_u3b, "t9": steps_t9, "t14": steps_t14, "t19": steps_t19}


def joined(steps) -> UncertainFrame:
    """The walk's query evaluated whole."""
    out = steps[0].frame
    for s in steps[1:]:
        on = F.expr(f"{s.via} = {s.enter}") if s.enter else F.lit(True)
        out = out.join(s.frame, on)
        out = out.where(s.check) if s.check else out
    return out


def walk_estimate(name, spark, d, n=4096, seed=7, digits=4) -> DataFrame:
    by = WORKLOADS[name][1] if name in WORKLOADS else []
    year = (lambda df: df.withColumn("o_year", F.year("o_orderdate"))) if "o_year" in by else None
    return walk.estimate(STEPS[name](spark, d), by, n, seed, project=year, digits=digits)


def walk_union(spark, d, n=2048, seed=7, mode="split", digits=4) -> DataFrame:
    branches = [[_step(base(spark, d, "customer"))], [_step(base(spark, d, "supplier"))]]
    return walk.union_estimate(branches, ["nationkey"], n, seed, [{"nationkey": "c_nationkey"}, {"nationkey": "s_nationkey"}], mode, digits)


def chain_edges(spark, d) -> UncertainFrame:
    """Consecutive orders of a customer as undirected edges."""
    nxt = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    e = load(spark, d, "orders").select("o_orderkey", nxt.alias("n")).where("n is not null")
    return annotate(e.select(F.least("o_orderkey", "n").alias("u"), F.greatest("o_orderkey", "n").alias("w")).distinct(), "edge", ["u", "w"], unique=True)


def hard_graph(edges: UncertainFrame, power: int) -> DataFrame:
    """Expected count of ``power``-tuples (1 or 2) of present edges with present ends, without enumerating pairs.

    With x an edge's probability, p and q its ends': one edge gives x p q. Of two edges, the same one counts once;
    two at a shared vertex share its probability, so per vertex the sum of the far halves is squared; the rest is independent.
    """
    at = lambda c, n: P.grid(42, "vertex", F.col(c).cast("string")).alias(n)
    e = edges.df.select("u", "w", F.col("__p_edge").alias("x"), at("u", "p"), at("w", "q"))
    one = e.agg(F.sum(F.expr("x * p * q")).alias("em"))
    if power == 1:
        return one
    ends = e.select(F.explode(F.expr("array(struct(u as v, p as pv, x * q as far, x), struct(w as v, q as pv, x * p as far, x))")).alias("s")).select("s.*")
    per = ends.groupBy("v", "pv").agg(F.sum("far").alias("s1"), F.sum(F.expr("far * far")).alias("s2"))
    shared = per.agg(F.sum(F.expr("(pv - pv * pv) * (s1 * s1 - s2)")).alias("h"))
    alone = e.agg(F.sum(F.expr("x * p * q")).alias("t"), F.sum(F.expr("x * p * q - x * x * p * p * q * q")).alias("self"))
    return alone.join(shared).select(F.round(F.expr("t * t + self + coalesce(h, 0D)"), 4).alias("em"))
