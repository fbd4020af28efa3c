"""Circuits, polynomials, moments, graphs and streams against worked examples and brute force."""

import hashlib
import math

import pytest
from pyspark.sql import functions as F

from expectra.operators import anytime, circuit, exact, moments, polynomial, walk
from expectra.operators.model import annotate
from expectra.plans import hardness, hardquery, measures, more, workloads
from expectra.sources import views
from expectra.streaming import counts

SF = "/root/testdata/sf0.001"
SEVEN = [(0, 1), (1, 2), (2, 3), (0, 3), (0, 2), (4, 5), (1, 4)]


@pytest.fixture(scope="module")
def seven(spark):
    return spark.createDataFrame(SEVEN, "u int, w int")


def _factor(spark, name, variables):
    rows = spark.createDataFrame([(x, "k" + name, 0.5) for x in variables], f"{name} string, k{name} string, q double")
    return annotate(rows, "t", [name], alias=name, mode="column", column="q")


def test_circuit_of_two_sums(spark):
    """(XW + WY)(XW + YZ): four monomials, .5625 at one half."""

    def pairs(tag, couples):
        x = circuit.leaf(_factor(spark, "a" + tag, sorted({c[0] for c in couples})))
        y = circuit.leaf(_factor(spark, "b" + tag, sorted({c[1] for c in couples})))
        on = " or ".join(f"(a{tag} = '{a}' and b{tag} = '{b}')" for a, b in couples)
        return circuit.project(circuit.join(x, y, on), [], tag)

    top = circuit.join(pairs("1", ["XW", "WY"]), pairs("2", ["XW", "YZ"]), "true")
    assert circuit.weigh(top).first()["n"] == 4
    assert circuit.expected_exact(top).first()["em"] == pytest.approx(0.5625)
    assert not circuit.supports_are_disjoint(top)
    got = circuit.draw(top, 400, 1).collect()
    assert len(got) == 400 and all(len(r["monomial"]) == 4 for r in got)
    kinds = [tuple(sorted(x["v"] for x in r["monomial"])) for r in got]
    assert len(set(kinds)) == 4 and all(60 < kinds.count(k) < 140 for k in set(kinds))
    est = circuit.sampled(top, 400, 1).first()
    assert abs(est["em_hat"] - 0.5625) < 5 * est["se"]


def test_circuit_draws_cover_the_truth(spark):
    truth = {r["nationkey"]: r["em"] for r in exact.expected_multiplicity(workloads.union_all(spark, SF), ["nationkey"]).collect()}
    got = circuit.sampled(more.union_circuit(spark, SF), 200, 5).collect()
    assert {r["nationkey"] for r in got} == set(truth)
    assert all(abs(r["em_hat"] - truth[r["nationkey"]]) <= 5 * r["se"] + 1e-9 for r in got)


def test_alias_draws_follow_uneven_weights_and_lose_none(spark):
    rows = spark.range(10).selectExpr("id", "case when id = 0 then 'one' else 'nine' end as t", "0.5D as q")
    top = circuit.project(circuit.project(circuit.leaf(annotate(rows, "t", ["id"], mode="column", column="q")), ["t"]), [])
    for picker in ("running", "alias"):
        got = [x["v"] for r in circuit.draw(top, 2000, 1, picker).collect() for x in r["monomial"]]
        assert len(got) == 2000 and len(set(got)) == 10 and all(130 < got.count(v) < 270 for v in set(got))
    # Children in several alias tables: a gate of 10,000.
    many = spark.range(10_000).selectExpr("id", "0.5D as q")
    wide = circuit.project(circuit.leaf(annotate(many, "m", ["id"], mode="column", column="q")), [])
    got = circuit.draw(wide, 300, 2, "alias").collect()
    assert len(got) == 300 and all(len(r["monomial"]) == 1 and r["n"] == 10_000 for r in got)
    assert len({r["monomial"][0]["v"] for r in got}) > 280
    with pytest.raises(ValueError):
        circuit.draw(top, 1, 1, "other")


def test_alias_slots_are_numbered_through_all_groups_of_a_gate(spark):
    rows = spark.range(10_000).selectExpr("id", "0.5D as q")
    wide = circuit.project(circuit.leaf(annotate(rows, "m", ["id"], mode="column", column="q")), [])
    kids = circuit.grouped_children(wide).collect()
    groups = {}
    for r in kids:
        groups.setdefault(r["grp"], []).append(r["child"])
    runs = [sorted(groups[k]) for k in sorted(groups)]
    assert len(runs) > 1 and sum(runs, []) == sorted(f"m:{i}" for i in range(10_000))
    got = circuit.draw(wide, 50, 3, "alias").collect()
    g = got[0]["g"]
    for r in got:
        i = r["sample_id"].split("#")[1]
        u = int(hashlib.md5(f"3:slot:{g}#{i}::{g}".encode()).hexdigest()[:13], 16) / float(1 << 52)
        assert r["monomial"][0]["v"] == sum(runs, [])[int(u * 10_000)]


def test_groups_of_uneven_weight_are_drawn_by_their_weight(spark):
    """20,000 children in several groups, of which the last tenth in their order has ten times the weight."""
    rows = spark.range(38_000).selectExpr("id", "cast(case when id < 18000 then id else 18000 + (id - 18000) div 10 end as string) as t", "0.5D as q").selectExpr("id", "case when id < 18000 then 'a' || t else 'b' || t end as t", "q")
    inner = circuit.project(circuit.leaf(annotate(rows, "m", ["id"], mode="column", column="q")), ["t"])
    top = circuit.project(inner, [])
    table = circuit.alias_groups(top).collect()
    total = sum(r["slots"] for r in table)
    share = dict.fromkeys([r["grp"] for r in table], 0.0)
    for r in table:
        share[r["grp"]] += r["slots"] / total * r["keep"]
        share[r["lender"]] += r["slots"] / total * (1 - r["keep"])
    want = {r["grp"]: r["n"] / 38_000 for r in circuit.grouped_children(top).groupBy("grp").agg(F.sum("n").alias("n")).collect()}
    assert len(want) > 1 and all(abs(share[k] - want[k]) < 1e-12 for k in want)
    got = circuit.draw(top, 2000, 4, "alias").collect()
    heavy = sum(int(r["monomial"][0]["v"].split(":")[1]) >= 18_000 for r in got)
    assert len(got) == 2000 and 940 < heavy < 1165


def test_shares_of_alias_tables_are_compared_where_they_are_built(spark):
    """Before, a product's weights were joined and the children shuffled for each of them."""
    node = more.selfjoin_circuit(spark, SF)
    assert circuit.alias_differences(node).first() == (spark.read.parquet(f"{SF}/orders.parquet").groupBy("o_custkey").count().selectExpr("sum(count * count)").first()[0], 0.0)
    plan = circuit.alias_differences(node)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 2 and plan.count("Repartition") == 1
    rows = spark.range(10_000).selectExpr("id", "floor(sqrt(id)) as t", "0.5D as q")
    top = circuit.project(circuit.project(circuit.leaf(annotate(rows, "m", ["id"], mode="column", column="q")), ["t"]), [])
    table = circuit.alias_table(top)
    shares = {r["child"]: r["share"] for r in circuit.alias_shares(table).collect()}
    off = max(abs(shares[r["child"]] - r["n"] / 10_000) for r in circuit.grouped_children(top).collect())
    got = circuit.alias_differences(top).first()
    assert got["children"] == 100 == len(shares) and table.where("threshold < 1").count() and off < 1e-12 and got["largest_difference"] < 1e-12


def test_matches_in_many_blocks_by_brute_force(spark, tmp_path):
    """Before, ``match_edges`` had no blocks and compared pair by pair in an interpreted expression."""
    vectors = {i: [math.sin((i + 1) * k + i // 7) for k in range(1, 9)] for i in range(60)} | {60: [0.0] * 8, 61: [1.0] * 4, 62: None}
    spark.createDataFrame([(i, x, i % 2) for i, x in vectors.items()], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {(r["u"], r["w"], r["label"]): r["__p_match"] for r in hardness.match_edges(spark, str(tmp_path), 0.3, block=7).df.collect()}
    rows = {r["vec_id"]: r["embedding"] for r in spark.read.parquet(f"{tmp_path}/embeddings.parquet").collect()}
    dot = lambda a, b: sum(p * q for p, q in zip(a, b))
    cosine = {(u, w, u % 2): dot(rows[u], rows[w]) / (dot(rows[u], rows[u]) * dot(rows[w], rows[w])) ** 0.5 for u in range(60) for w in range(u + 2, 60, 2)}
    want = {k: min(1.0, c) for k, c in cosine.items() if c >= 0.3}
    assert got.keys() == want.keys() and len(want) > 50 and all(abs(got[k] - want[k]) < 1e-12 for k in want)


def test_triangles_in_many_blocks_by_brute_force(spark):
    """Before, ``triangles`` had no blocks and every path of two edges was shuffled."""
    pairs = sorted({(i * 7 % 41, (i * i + i // 5) % 41) for i in range(700)})
    rows = [p for p in pairs if p[0] != p[1]] + pairs[:9]  # both directions, some edges twice
    times = {}
    for p in rows:
        times[p] = times.get(p, 0) + 1
    want = sum(m * n * times.get((u, w), 0) for (u, v), m in times.items() for (x, w), n in times.items() if x == v)
    edges = spark.createDataFrame(rows, "u int, w int")
    for most in (60, 500, 6_000_000):
        assert hardness.triangles(edges, most).first()[0] == want > 100
    assert hardness.triangles(edges.where("u < 0")).first()[0] == 0


def test_polynomial_of_a_square(spark):
    uf = annotate(spark.createDataFrame([(1, 0.5)], "a int, q double"), "r", ["a"], alias="x", mode="column", column="q")
    other = annotate(spark.createDataFrame([(1, 0.5)], "b int, q2 double"), "r", ["b"], alias="y", mode="column", column="q2")
    poly = polynomial.standard(uf.join(other, F.expr("a = b")), [])
    assert polynomial.at_probabilities(poly).first()["em"] == 0.25
    assert polynomial.at_probabilities(polynomial.reduced(poly)).first()["em"] == 0.5
    assert polynomial.at_world(poly, ["r:1"]).first()["multiplicity"] == 1


@pytest.mark.parametrize("m", [1, 2, 3, 4])
def test_moments_by_worlds(spark, m):
    ps = [0.25, 0.5, 0.875]
    uf = annotate(spark.createDataFrame([(i, p) for i, p in enumerate(ps)], "i int, q double"), "r", ["i"], mode="column", column="q")
    want = 0.0
    for w in range(8):
        pr, n = 1.0, 0
        for i, p in enumerate(ps):
            pr *= p if w >> i & 1 else 1 - p
            n += w >> i & 1
        want += pr * n**m
    assert moments.power_of_key(uf, [], m).first()["em"] == pytest.approx(want)


def test_blocks_and_counts(spark):
    rows = spark.createDataFrame([(1, 0, 0.3), (1, 1, 0.6)], "b int, alt int, q double")
    one, two = (moments.annotate_block(rows.select(F.col("b").alias(f"b{i}"), F.col("alt").alias(f"a{i}"), "q"), "r", f"b{i}", f"a{i}", "q", alias=f"r{i}") for i in "12")
    both = one.project("b1").join(two.project("b2"), F.expr("b1 = b2"))
    assert both.df.agg(F.sum(moments.block_monomial(both))).first()[0] == pytest.approx(0.9)
    d = spark.createDataFrame([(1, [0.5, 0.3, 0.2])], "v int, dist array<double>")
    assert d.select(moments.count_monomial([("v", "dist"), ("v", "dist")])).first()[0] == pytest.approx(1.1)
    alts = moments.make_alternatives(spark.range(500).withColumn("x", F.col("id")), "id", "x", 0.5, 4)
    assert alts.groupBy("id").agg(F.sum("alt_p").alias("p")).where("abs(p - 1) > 1e-9").isEmpty() and alts.count() > 600


@pytest.mark.parametrize(("k", "want", "pairs"), [(1, {2: 7}, 7), (2, {2: 7, 3: 22, 4: 20}, 10), (3, {2: 7, 3: 78, 4: 150, 5: 96, 6: 12}, 2)])
def test_seven_edges(seven, k, want, pairs):
    assert {r["n_vertices"]: r["tuples"] for r in hardness.coefficients(seven, k).collect()} == want
    assert hardness.matchings(seven, k).first()[0] == pairs


def test_hard_query_on_seven_edges(spark, seven):
    assert exact.expected_multiplicity(hardquery.query(seven, 2, 1.0, 0.5), []).first()[0] == 5.75
    assert exact.expected_multiplicity(hardquery.query(seven, 3, 1.0, 0.5), []).first()[0] == 24.0625
    assert hardquery.interpolated_matchings(seven, 2) == 10 and hardquery.interpolated_matchings(seven, 1) == 7
    assert hardness.wedges(seven).first()[0] == 11 and hardness.triangles(seven).first()[0] == 2
    assert hardness.shrink(seven, 4).count() <= 6
    assert hardness.undirected(hardness.symmetric(seven)).count() == 7
    with pytest.raises(ValueError):
        hardquery.query(spark.range(3000).selectExpr("id as u", "id + 1 as w"), 2)


@pytest.mark.parametrize("k", [1, 2])
def test_evaluators_of_the_hard_query_agree(spark, seven, k):
    want = hardquery.flat(seven, k).first()[0]
    assert want == pytest.approx(workloads.hard_graph(hardness.annotate(seven, "edge", ["u", "w"]), k).first()[0], abs=1e-4)
    assert hardquery.EVALUATORS["circuit"](seven, k).first()["em"] == pytest.approx(want)
    est = hardquery.walked(seven, k, 8192, 3).first()
    assert abs(est["em_hat"] - want) < 5 * est["se"]
    assert hardquery.bundled(seven, k, 2000, 3).first()[0] == pytest.approx(want, rel=0.2)


def test_completion_under_a_guard(spark, seven):
    got = {(r["k"], r["evaluator"]): r["outcome"] for r in hardquery.completion({"seven": seven, "long": spark.range(3000).selectExpr("id as u", "id + 1 as w")}, [2], names=["count", "flat"]).where("graph = 'seven'").collect()}
    assert got == {(2, "count"): "done", (2, "flat"): "done"}
    out, took, _ = hardquery.within(spark, 1.0, lambda: spark.range(10**12).selectExpr("sum(hash(id) % 7)"))
    assert out == "time-out" and took < 30
    big = spark.range(6000).selectExpr("id as u", "id * 7 % 6001 as w").where("u < w")
    small = hardquery.shrink_ratio(big, 100)
    ratio = big.count() / big.selectExpr("explode(array(u, w)) v").distinct().count()
    assert abs(small.count() / 100 - ratio) < 0.3


def test_saved_merged_and_binary_circuits(spark, tmp_path):
    node = more.u1_circuit(spark, SF)
    back = circuit.load(spark, str(tmp_path / "c")) if circuit.save(node, str(tmp_path / "c")) else None
    a, b = (sorted(map(tuple, circuit.expected_exact(x).collect())) for x in (node, back))
    assert a == b
    g = node.df.first()["g"]
    want = circuit.expected_exact(node).join(node.df.where(F.col("g") == g).select(*workloads.WORKLOADS["u1"][1]), workloads.WORKLOADS["u1"][1]).first()["em"]
    assert circuit.expectation(node, g) == pytest.approx(want)
    with pytest.raises(ValueError):
        circuit.expected_bottom_up(more.selfjoin_circuit(spark, SF))
    union = more.union_circuit(spark, SF)
    gates = circuit.binarize(union)
    top = gates.groupBy("g").agg(F.max_by(F.col("n_left") + F.col("n_right"), "level").alias("n"))
    both = circuit.weigh(union).withColumnRenamed("n", "m").join(top, "g")
    assert both.where("n <> m").isEmpty()
    met = circuit.touched(union, 8, 1).first()
    assert 0 < met["share"] <= 1
    assert circuit.merge(union, union).df.count() == 2 * union.df.count()


def test_repeated_estimates(spark):
    steps = workloads.steps_col(spark, SF)
    truth = exact.expected_multiplicity(workloads.joined(steps), [])
    plan = walk.prepare(steps)
    runs = [walk.estimate(plan, [], 1024, seed) for seed in range(8)]
    held = measures.coverage(runs, truth, []).first()
    assert held["intervals"] == 8 and held["coverage"] >= 0.75
    assert measures.error_spread(runs, truth, []).first()["median"] < 0.2
    assert measures.efficiency(runs, [walk.estimate(plan, [], 64, seed) for seed in range(8)], truth, []) > 1
    n = workloads.joined(steps).df.count()
    values = [r.first()["em_hat"] for r in runs]
    assert measures.violation_rate(values, truth.first()["em"], n, 0.05) <= 0.25
    rates = measures.walk_rates(walk.walks(workloads.steps_t19(spark, SF), 500, 1, trace=True), 500).orderBy("step").collect()
    assert rates[0]["dead"] == 0 and rates[1]["rejected"] > 0.9
    assert measures.sample_counts(walk.walks(steps, 100, 1), 100, []).first()["requested"] == 100
    assert measures.choose_by_trial(steps)[0] == "eager"
    assert measures.deterministic_cost([s.frame for s in steps], workloads.joined(steps)).first()[0] > n


def test_anytime(spark, tmp_path):
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    got = more.anytime_walks("col", spark, SF, n=4096, batch=1024).orderBy("report").collect()
    assert [r["s"] for r in got] == [1024, 2048, 3072, 4096]
    whole = workloads.walk_estimate("col", spark, SF, n=4096).first()
    assert got[-1]["em_hat"] == pytest.approx(whole["em_hat"]) and got[-1]["se"] < got[0]["se"]
    _, last = list(anytime.run(workloads.steps_col(spark, SF), [], 7, budget_s=0, batch=1024))[-1]
    assert last.first()["em_hat"] == pytest.approx(got[0]["em_hat"], abs=1e-3)
    assert anytime.relative_sample_size(0.05, 0.03, 1.0, 3) == anytime.sample_size(0.05, 0.03)


def test_measures(spark):
    est, truth = (spark.createDataFrame(r, f"k int, {n} double") for r, n in (([(1, 2.0)], "em_hat"), ([(1, 1.0), (2, 3.0)], "em")))
    assert sorted(r["rel_error"] for r in measures.relative_error(est, truth, ["k"]).collect()) == [1.0, 1.0]
    assert measures.violation_rate([1.0, 2.0], 1.0, 4, 0.1) == 0.5
    assert measures.choose(workloads.u1(spark, SF), 1.0, 1e12) == "eager" and measures.choose(workloads.self_join(spark, SF), 0.001, 1e12) == "circuit"


def test_view_keeps_lineage(spark, tmp_path):
    uf = workloads.u2(spark, SF)
    views.save_view(uf, str(tmp_path / "v"))
    back = views.load_view(spark, str(tmp_path / "v"))
    assert back.lineage == uf.lineage
    a, b = (exact.expected_multiplicity(x, []).first()["em"] for x in (uf, back))
    assert a == b
    rows = spark.createDataFrame([(1, "x")], "a int, b string")
    for kind in ("csv", "json", "orc", "parquet"):
        rows.write.format(kind).option("header", True).save(str(tmp_path / kind))
        assert views.read_any(spark, str(tmp_path / kind), "a int, b string", kind).collect() == rows.collect()


def test_stream_equals_batch(spark, tmp_path):
    spark.read.parquet(f"{SF}/events.parquet").repartition(3).write.parquet(str(tmp_path / "in"))
    q = counts.live(spark, str(tmp_path / "in"), "1000 days").writeStream.outputMode("complete").format("memory").queryName("ec").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(str(r["start"].date()), r["event_type"]): r["em"] for r in spark.table("ec").collect()}
    assert got == {(str(r["day"]), r["event_type"]): r["em"] for r in counts.batch(spark, SF).collect()}


def test_stream_of_pairs_and_running_estimate(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet")
    ev.write.parquet(str(tmp_path / "in"))
    q = counts.live_within(spark, str(tmp_path / "in"), lateness="1000 days").writeStream.outputMode("append").format("memory").queryName("pw").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    e = counts.event_table(spark, SF)
    whole = counts.within(e.where("event_type = 'view'"), e.where("event_type = 'purchase'"))
    assert spark.table("pw").count() == whole.count()
    twice = counts.annotated(spark.readStream.schema(ev.schema).parquet(str(tmp_path / "in")))
    q = counts.once(twice.union(twice)).writeStream.outputMode("append").format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "o")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").count() == e.count()
    spark.sparkContext.setCheckpointDir(str(tmp_path / "k"))
    plan = walk.prepare(workloads.steps_t14(spark, SF))
    q = counts.running_estimate(spark, plan, [], 7, "running", str(tmp_path / "r"), batch=256, batches=2)
    try:
        for _ in range(120):
            if spark.catalog.tableExists("running") and spark.table("running").first()["s"] >= 512:
                break
            q.awaitTermination(1)
    finally:
        q.stop()
    assert spark.table("running").first()["em_hat"] == pytest.approx(walk.estimate(plan, [], 512, 7).first()["em_hat"])


def test_capabilities_are_measured_on_orders(spark):
    """The matrix once stated constants and read no table."""
    from collections import Counter

    from expectra.plans import registry

    matrix = registry.QUERIES["capabilities"](spark, SF)
    assert any("orders" in f for f in matrix.inputFiles())
    sizes = Counter(r[0] for r in spark.read.parquet(f"{SF}/orders.parquet").select("o_custkey").collect())
    got = {r["evaluator"]: r for r in matrix.collect()}
    assert got["flat lineage"]["lineage_items"] == sum(n * n for n in sizes.values()) and got["flat lineage"]["exact_answers"] == len(sizes)
    assert got["possible worlds"]["exact_answers"] == sum(n <= measures.WORLD_ROWS for n in sizes.values())
    assert got["circuit draws"]["lineage_items"] == 2 * sum(sizes.values()) and got["eager sums"]["exact_answers"] == 0
