"""Exact evaluators against DuckDB and possible worlds; estimates against exact values."""

import glob
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from expectra.operators import anytime, bundles, exact, walk
from expectra.operators.model import UncertainFrame, annotate
from expectra.plans import registry, workloads

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_query_equals_sql(spark, duck, name):
    a, b = registry.QUERIES[name](spark, SF).toPandas(), duck.sql(registry.SQL[name]).df()
    cols = sorted(a.columns)
    assert cols == sorted(b.columns)
    order = lambda x: sorted(map(repr, x[cols].astype(object).where(x[cols].notna(), None).itertuples(index=False, name=None)))
    assert [str(r) for r in order(a)] == [str(r) for r in order(b)]


def _two(spark):
    return annotate(spark.createDataFrame([(1, 2, 0.3), (1, 3, 0.6)], "a int, b int, q double"), "r", ["b"], mode="column", column="q")


def test_two_tuples(spark):
    assert exact.expected_multiplicity(_two(spark).project("a"), ["a"]).first()["em"] == pytest.approx(0.9)


def test_expectations_do_not_compose(spark):
    x = _two(spark).project(F.col("a").alias("a1"))
    other = annotate(_two(spark).df.select("a", "b", "q"), "r", ["b"], alias="r2", mode="column", column="q").project(F.col("a").alias("a2"))
    assert exact.expected_multiplicity(x.join(other, F.expr("a1 = a2")), []).first()["em"] == pytest.approx(1.26)


def test_world_probabilities(spark):
    rows = spark.createDataFrame([(0, 0.3), (1, 0.6)], "v int, p double")
    got = exact.worlds(rows, "v", "p", 2).select("world_id", "world_prob").distinct().toPandas().set_index("world_id")["world_prob"]
    assert got.round(12).to_dict() == {0: 0.28, 1: 0.12, 2: 0.42, 3: 0.18}


def test_union_pads_with_certain_dummy(spark):
    u = workloads.union_all(spark, SF)
    assert u.df.where("__v_supplier is null and __p_supplier <> 1").isEmpty()
    assert {b.alias for b in u.lineage} == {"customer", "supplier"}


def test_eager_needs_no_self_join(spark):
    with pytest.raises(ValueError):
        exact.eager_side(workloads.self_join(spark, SF), ["c1"], "x")


@pytest.mark.parametrize("name", sorted(workloads.STEPS))
def test_walk_estimate_covers_the_truth(spark, name):
    steps = workloads.STEPS[name](spark, SF)
    truth = exact.expected_multiplicity(workloads.joined(steps), []).first()["em"] or 0.0
    est = walk.estimate(steps, [], 8192, 7).first()
    assert abs(est["em_hat"] - truth) <= 5 * est["se"] + 1e-9
    assert est["s"] == 8192 and est["hits"] <= 8192


def test_index_numbers_every_row_once_under_many_partitions(spark):
    """Positions depend on the rows alone: no adaptive coalescing, eight partitions, a key with a third of all rows."""
    keep = spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        rows = spark.range(0, 9000, 1, 8).select("id", F.when(F.col("id") % 3 == 0, 0).otherwise(F.col("id") % 50).alias("k"))
        for df in (rows, rows.repartition(5)):
            whole = walk.index(df, [], "id").select("__pos", "__d").toPandas()
            assert sorted(whole["__pos"]) == list(range(1, 9001)) and set(whole["__d"]) == {9000}
        a, b = ({(r["id"], r["__pos"], r["__d"]) for r in walk.index(df, ["k"], "id").collect()} for df in (rows, rows.repartition(3, "id")))
        assert a == b and len(a) == 9000
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", keep)


def test_stored_indexes_give_the_same_walks(spark, tmp_path):
    steps = workloads.steps_u1(spark, SF)
    plain = walk.walks(steps, 500, 3).select("walk_id", "inv_prob", "o_orderkey").toPandas().sort_values("walk_id")
    stored = walk.walks(walk.prepare(steps, str(tmp_path), buckets=8), 500, 3).select("walk_id", "inv_prob", "o_orderkey").toPandas().sort_values("walk_id")
    assert len(plain) and plain.values.tolist() == stored.values.tolist()


def test_weighted_walks_have_no_dead_ends_and_one_probability(spark):
    steps = workloads.steps_col(spark, SF)
    n = workloads.joined(steps).df.count()
    got = walk.weighted_walks(steps, 400, 5).toPandas()
    assert len(got) == 400 and set(got["inv_prob"]) == {float(n)}


def test_walk_orders_and_support(spark):
    c, o, li = workloads.steps_col(spark, SF)
    orders = walk.chain_orders([c, o, li], {(0, 1): ("c_custkey", "o_custkey"), (1, 2): ("o_orderkey", "l_orderkey")})
    assert len(orders) == 4  # every order in which each table touches one before it
    best = walk.choose_order(spark, orders[:2], trial=50)
    assert sorted(k for _, k in best) == [0, 1]
    steps = workloads.steps_t14(spark, SF)
    answers = exact.expected_multiplicity(workloads.joined(steps), ["p_type"])
    assert walk.missing_support(walk.walks(steps, 2000, 1), answers, ["p_type"]).count() == 0


def test_uneven_union_and_naive_samples(spark):
    truth = exact.expected_multiplicity(workloads.union_all(spark, SF), []).first()["em"]
    for mode in ("split", "mix"):
        total = workloads.walk_union(spark, SF, mode=mode, digits=None).agg(F.sum("em_hat")).first()[0]
        assert total == pytest.approx(truth, rel=0.2)


def test_anytime_drops_no_answer_and_stops_only_on_evidence(spark, tmp_path):
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    plan = walk.prepare(workloads.steps_t14(spark, SF))
    got = anytime.reports(walk.walks(plan, 600, 7), plan.monomial, ["p_type"], 100, 6).toPandas()
    assert got["p_type"].notna().all() and set(got.groupby("p_type").size()) == {6}
    none = walk.prepare([workloads._step(workloads.u2(spark, SF).where("false"))])
    seen = list(anytime.run(none, [], 1, budget_s=3, every_s=0, batch=64, target=0.5, upper=10.0))
    assert len(seen) > 2  # no hit is no evidence: runs until the budget ends
    last = seen[-1][1].first()
    assert last["hits"] == 0 and last["hi"] > 0
    met = list(anytime.run(plan, [], 1, budget_s=60, every_s=0, batch=2048, target=0.2))
    assert met[-1][0] < 60 and met[-1][1].first()["hits"] >= 30


@pytest.mark.parametrize("name", ["u1", "u3b"])
def test_bundles_equal_worlds_as_rows(spark, name):
    make, by = workloads.WORKLOADS[name]
    a = bundles.expected(make(spark, SF, bundles.base_with(workloads.base, 70, 5)), by, 70)
    b = bundles.expected_rows(make(spark, SF), by, 70, 5)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_pairs_of_edges_by_brute_force(spark):
    pairs = [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2), (4, 5), (1, 4)]
    edges = annotate(spark.createDataFrame(pairs, "u int, w int"), "edge", ["u", "w"])
    e = edges.df.toPandas()
    from expectra.functions import prob

    p = {r[0]: r[1] for r in spark.range(6).select("id", prob.grid(42, "vertex", F.col("id").cast("string"))).collect()}
    total = 0.0
    for i, a in e.iterrows():
        for j, b in e.iterrows():
            x = a["__p_edge"] * (1 if i == j else b["__p_edge"])
            for v in {a.u, a.w, b.u, b.w}:
                x *= p[v]
            total += x
    assert workloads.hard_graph(edges, 2).first()["em"] == pytest.approx(total, abs=1e-4)


def test_sample_sizes():
    assert anytime.sample_size(0.05, 0.03) == 3360
    assert anytime.sample_size(0.05, 0.03, tight=True) == 840
    assert anytime.forecast(10.0, 100.0, 0.1) > anytime.forecast(10.0, 100.0, 0.2)
    assert anytime.report_interval(0.2, 7) == 0.7


def test_variables_name_one_tuple_each(spark):
    li = spark.read.parquet(f"{SF}/lineitem.parquet")
    with pytest.raises(ValueError):
        annotate(li, "lineitem", ["l_orderkey", "l_linenumber"])
    rows = [("a|b", "c", None), ("a", "b|c", None), (None, "z", None), ("z", None, None), ("\\N", "z", None), ("a\\", "b", None)]
    uf = annotate(spark.createDataFrame(rows, "x string, y string, z int"), "r", ["x", "y"])
    assert uf.df.select("__v_r").distinct().count() == len(rows)
    times = spark.sql("select timestamp'2020-01-01 01:00:00' as t union all select timestamp'2020-01-01 02:00:00'")
    assert annotate(times, "e", ["t"]).df.select("__v_e").distinct().count() == 2


def test_refusals_and_joins_with_certain_tables(spark):
    from expectra.operators.model import UnsupportedQueryError

    uf = workloads.base(spark, SF, "supplier")
    for bad in (uf.distinct, lambda: uf.except_all(uf), lambda: uf.intersect(uf), lambda: uf.outer_join(uf, "x"), lambda: uf.anti_join(uf, "x"), lambda: uf.lookup(uf.df, "s_suppkey", "full")):
        with pytest.raises(UnsupportedQueryError):
            bad()
    names = spark.read.parquet(f"{SF}/nation.parquet").withColumnRenamed("n_nationkey", "s_nationkey")
    assert uf.lookup(names, "s_nationkey").lineage == uf.lineage
    renamed = workloads.base(spark, SF, "nation").project(F.col("n_nationkey").alias("s_nationkey"), "n_name")
    natural = uf.natural_join(renamed)
    assert natural.df.count() == uf.df.count() and natural.columns.count("s_nationkey") == 1


def test_sql_function_equals_column_expression(spark):
    exact.register_sql(spark)
    uf = workloads.self_join(spark, SF)
    both = uf.df.withColumn("m", exact.monomial_array(uf)).select(uf.monomial().alias("a"), F.expr("monomial_prob(m)").alias("b"))
    assert both.where("a <> b").isEmpty()


def test_random_databases_by_their_worlds(spark):
    """200 small databases at once: self-joins, joins and unions against an evaluation of every world in plain Python."""
    import random

    rng, r_rows, s_rows = random.Random(4), [], []
    for db in range(200):
        r_rows += [(db, i, rng.randrange(3), rng.randrange(3), rng.randrange(9) / 8) for i in range(rng.randint(0, 4))]
        s_rows += [(db, i, rng.randrange(3), rng.randrange(9) / 8) for i in range(rng.randint(0, 4))]
    r, s = spark.createDataFrame(r_rows, "db int, i int, a int, b int, q double"), spark.createDataFrame(s_rows, "db int, j int, c int, q2 double")

    def use(df, name, key, alias, *cols):
        return annotate(df, name, ["db", key], alias=alias, mode="column", column=df.columns[-1], unique=True).project("db", *cols)

    r1, r2 = use(r, "r", "i", "r1", "a", "b"), use(r, "r", "i", "r2", F.col("a").alias("a2"), F.col("b").alias("b2"))
    s1 = use(s, "s", "j", "s1", "c")
    on = lambda x, y, c: UncertainFrame(x.df.join(y.df.withColumnRenamed("db", "db2"), F.expr(f"db = db2 and {c}")).drop("db2"), x.lineage + y.lineage)
    shapes = {
        "join": on(r1, s1, "b = c").project("db", F.col("a").alias("x")), "self": on(r1, r2, "b = a2").project("db", F.col("a").alias("x")),
        "three": on(on(r1, r2, "b = a2"), s1, "c = b2").project("db", F.col("a").alias("x")),
        "union": r1.project("db", F.col("a").alias("x")).union(s1.project("db", F.col("c").alias("x"))),
    }
    plain = {
        "join": lambda R, S: [a for _, a, b in R for _, c in S if b == c], "self": lambda R, S: [a for _, a, b in R for _, a2, _ in R if b == a2],
        "three": lambda R, S: [a for _, a, b in R for _, a2, b2 in R if b == a2 for _, c in S if c == b2], "union": lambda R, S: [a for _, a, _ in R] + [c for _, c in S],
    }
    for name, uf in shapes.items():
        got = {(x["db"], x["x"]): x["em"] for x in exact.expected_multiplicity(uf, ["db", "x"]).collect()}
        for db in range(200):
            R, S = [(x[1], x[2], x[3], x[4]) for x in r_rows if x[0] == db], [(x[1], x[2], x[3]) for x in s_rows if x[0] == db]
            want = {}
            for w in range(1 << (len(R) + len(S))):
                pr = 1.0
                for i, x in enumerate([*R, *S]):
                    pr *= x[-1] if w >> i & 1 else 1 - x[-1]
                if pr:
                    for x in plain[name]([y[:3] for i, y in enumerate(R) if w >> i & 1], [y[:2] for i, y in enumerate(S, len(R)) if w >> i & 1]):
                        want[x] = want.get(x, 0) + pr
            for x in range(3):
                assert got.get((db, x), 0.0) == pytest.approx(want.get(x, 0.0), abs=1e-9), (name, db, x)


def test_worlds_of_a_query_equal_its_lineage(spark):
    u = UncertainFrame(workloads.base(spark, SF, "region").df, workloads.base(spark, SF, "region").lineage).project(F.length("r_name").alias("n"))
    a = {r["n"]: r["em"] for r in exact.expected_by_worlds(u, ["n"]).collect()}
    assert a == pytest.approx({r["n"]: r["em"] for r in exact.expected_multiplicity(u, ["n"]).collect()})


def test_eager_tree_refuses_what_is_no_tree(spark):
    o, li, p = (workloads.base(spark, SF, t) for t in ("orders", "lineitem", "part"))
    with pytest.raises(ValueError, match="occurs twice"):
        exact.push_expectation([o, workloads.base(spark, SF, "orders", "o2")], [("o_orderkey", "o_orderkey")], [])
    with pytest.raises(ValueError, match="earlier table"):
        exact.push_expectation([o, li, p], [("o_orderkey", "l_orderkey"), ("p_size", "p_partkey")], [])
    with pytest.raises(ValueError, match="one join"):
        exact.push_expectation([o, li, p], [("o_orderkey", "l_orderkey")], [])


def test_alternatives_keep_every_row_once_in_expectation(spark):
    uf = workloads.base_alternatives("orders", 0.5)(spark, SF, "orders")
    assert exact.expected_multiplicity(uf, []).first()["em"] == pytest.approx(workloads.base(spark, SF, "orders").df.count())


def test_sql_text_repeats_frames_and_refuses_the_rest(spark):
    from expectra.operators.model import UnsupportedQueryError
    from expectra.plans import texts
    from expectra.sources.sqltext import expected_sql, from_sql

    names = texts.tables(spark, SF)
    for bad in (
        "select distinct c_custkey from customer", "select count(*) from customer", "select c_nationkey, max(c_custkey) from customer group by 1",
        "select c_custkey from customer left join orders on c_custkey = o_custkey", "select c_custkey from customer where c_custkey in (select o_custkey from orders)",
        "select c_custkey from customer except all select o_custkey from orders", "select c_custkey from customer union select o_custkey from orders",
        "select c_custkey from customer limit 3", "select explode(array(1, 2)) from customer", "select row_number() over (order by c_custkey) from customer",
        "with c as (select * from customer) select c_custkey from c",
    ):
        with pytest.raises(UnsupportedQueryError):
            from_sql(spark, bad, names)
    with pytest.raises(ValueError, match="no table"):
        from_sql(spark, "select x from absent", names)
    with pytest.raises(ValueError, match="as many columns"):
        from_sql(spark, "select c_custkey from customer union all select o_custkey, o_orderkey from orders", names)
    # The same table twice under one alias in two branches: two uses, one relation.
    twice = from_sql(spark, "select n_name from nation union all select n.n_name from nation n, nation m where n.n_nationkey = m.n_nationkey", names)
    assert sorted(b.relation for b in twice.lineage) == ["nation"] * 3
    single = {r["n_name"]: r["em"] for r in expected_sql(spark, "select n_name from nation", names).collect()}
    assert {r["n_name"]: r["em"] for r in exact.expected_multiplicity(twice, ["n_name"]).collect()} == {k: 2 * v for k, v in single.items()}
    # A table given as a DataFrame is certain and adds no lineage; a nested query keeps its alias.
    certain = names | {"region": spark.read.parquet(f"{SF}/region.parquet")}
    uf = from_sql(spark, "select x.n_name, r_name from (select * from nation where n_nationkey > 2) x join region on x.n_regionkey = r_regionkey", certain)
    assert [b.relation for b in uf.lineage] == ["nation"] and uf.columns == ["n_name", "r_name"] and uf.df.count() == 22


def test_sometimes_exact_is_exact_where_nothing_repeats_and_unbiased_elsewhere(spark):
    single = workloads.base(spark, SF, "orders").project(F.col("o_custkey").alias("c1"))
    pairs = workloads.self_join(spark, SF).project("c1")
    want = exact.expected_by_union([single, pairs], ["c1"])
    whole = anytime.sometimes_exact([single, pairs], ["c1"], 1.0)
    gap = whole.join(want, "c1").agg(F.count(F.lit(1)).alias("n"), F.max(F.abs(F.col("em") - F.col("em_hat"))).alias("d"), F.max("se").alias("se")).first()
    assert gap["n"] == want.count() and gap["d"] < 1e-9 and gap["se"] == 0
    only = anytime.sometimes_exact([single], ["c1"], 0.1)
    assert only.where("se > 0 or hits > 0").isEmpty() and only.count() == single.df.select("c1").distinct().count()
    truth = want.agg(F.sum("em")).first()[0]
    for seed in (1, 2, 3):
        got = anytime.sometimes_exact([single, pairs], ["c1"], 0.25, seed).agg(F.sum("em_hat"), F.sqrt(F.sum(F.col("se") ** 2))).first()
        assert abs(got[0] - truth) < 4 * got[1]
    with pytest.raises(ValueError):
        anytime.sometimes_exact([single], ["c1"], 0.0)
