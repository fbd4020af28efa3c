"""Lineage circuits: one gate per intermediate tuple, shared by everything built on it.

A node is an operator of the plan; its frame holds the operator's tuples, their gate and the gates below. Whatever is
asked of a circuit is a walk over its nodes, so no topological sort of gates is needed: values go up by joins on gate
keys (``fold``), draws go down the same way (``draw``). Gate keys of joins and projections are md5 values: 64 bits
would collide at 10^12 tuples.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.prob import hash52
from .model import UncertainFrame
from .walk import MAX_BATCH

#: Children of a sum gate are dealt to so many groups, each summed alone; a gate may have any number of children.
GROUPS = 1024


@dataclass(frozen=True)
class Node:
    """``kind``: leaf, sum, product or union. ``df`` has the visible columns and ``g``, the tuple's gate; the wires of
    a sum are (g, child), those of a product (g, left, right)."""

    kind: str
    df: DataFrame
    wires: DataFrame | None = None
    below: tuple[Node, ...] = ()
    relation: str = ""

    def where(self, condition: Column | str) -> Node:
        return replace(self, df=self.df.where(condition))


def leaf(uf: UncertainFrame) -> Node:
    (b,) = uf.lineage
    return Node("leaf", uf.df.select(*uf.columns, F.concat_ws(":", F.lit(b.relation), F.col(b.v).cast("string")).alias("g"), F.col(b.p).alias("__p")), relation=b.relation)


def join(left: Node, right: Node, on: str) -> Node:
    a = left.df.drop("__p").withColumnRenamed("g", "__l")
    b = right.df.drop("__p").withColumnRenamed("g", "__r")
    both = a.join(b, F.expr(on)).withColumn("g", F.md5(F.concat_ws("*", "__l", "__r").cast("binary")))
    return Node("product", both.drop("__l", "__r"), both.select("g", F.col("__l").alias("left"), F.col("__r").alias("right")), (left, right))


def lookup(node: Node, certain: DataFrame, on: str) -> Node:
    """A node's tuples with columns of a certain table of one row a tuple: gates stay as they are."""
    return replace(node, df=node.df.join(certain, F.expr(on)))


def project(node: Node, by: list[str], tag: str = "") -> Node:
    """Tuples that collapse to one answer become the children of its sum gate; ``tag`` tells projections of one circuit apart."""
    key = F.md5(F.concat(F.lit(f"{tag}+"), F.to_json(F.struct(*by, F.lit(len(by)).alias("__n")), {"ignoreNullFields": "false"})).cast("binary"))
    every = node.df.withColumn("__up", key)
    return Node("sum", every.select(*by, F.col("__up").alias("g")).distinct(), every.select(F.col("__up").alias("g"), F.col("g").alias("child")), (node,))


def union(*nodes: Node) -> Node:
    parts = [n.df.drop("__p") for n in nodes]
    return Node("union", reduce(DataFrame.unionByName, parts), None, nodes)


def fold(node: Node, at_leaf: Column, name: str = "value") -> DataFrame:
    """(g, value) of a node's gates: sums add, products multiply."""
    if node.kind == "leaf":
        return node.df.select("g", at_leaf.alias(name))
    if node.kind == "union":
        # A gate of two branches has one value, whatever the order of its sum: one row a gate.
        return reduce(DataFrame.unionByName, [fold(n, at_leaf, name) for n in node.below]).groupBy("g").agg(F.min(name).alias(name))
    if node.kind == "sum":
        under = fold(node.below[0], at_leaf, name).withColumnRenamed("g", "child")
        return node.wires.join(under, "child").groupBy("g").agg(F.sum(name).alias(name))
    a, b = (fold(n, at_leaf, f"__{s}").withColumnRenamed("g", s) for n, s in zip(node.below, ("left", "right")))
    return node.wires.join(a, "left").join(b, "right").select("g", (F.col("__left") * F.col("__right")).alias(name))


def weigh(node: Node) -> DataFrame:
    """(g, n): monomials below each gate. Doubles, as counts leave every integer type at some depth."""
    return fold(node, F.lit(1.0), "n")


def _single(node: Node) -> bool:
    """Every gate stands for one monomial: no sum below."""
    return node.kind != "sum" and all(map(_single, node.below))


def _weighted(node: Node) -> DataFrame:
    """(g, child, n): a sum node's wires with the weight of each child. It is 1 where no sum is below, and nothing is joined."""
    if _single(node.below[0]):
        return node.wires.select("g", "child", F.lit(1.0).alias("n"))
    return node.wires.join(weigh(node.below[0]).withColumnRenamed("g", "child"), "child").select("g", "child", "n")


def tables(node: Node) -> set[str]:
    return {node.relation} if node.kind == "leaf" else set().union(*map(tables, node.below))


def supports_are_disjoint(node: Node) -> bool:
    """No base table on both sides of any product: a static test."""
    here = node.kind != "product" or not tables(node.below[0]) & tables(node.below[1])
    return here and all(map(supports_are_disjoint, node.below))


def expected_bottom_up(node: Node) -> DataFrame:
    """Answers with their expectation in one pass over gates. Only right, and only done, where no product has a base table on both sides."""
    if not supports_are_disjoint(node):
        raise ValueError("a base table is on both sides of a product; use expected_exact")
    by = [c for c in node.df.columns if c not in ("g", "__p")]
    return node.df.join(fold(node, F.col("__p"), "em"), "g").select(*by, "em")


def _per_branch(node: Node, of) -> DataFrame:
    """Union over branches of ``of(branch, gates of earlier branches)``: a gate in two branches is handled once."""
    met, parts = None, []
    for n in node.below:
        parts.append(of(n, met))
        gates = n.df.select("g").distinct()
        met = gates if met is None else met.unionByName(gates)
    return reduce(DataFrame.unionByName, parts)


def expand(node: Node) -> DataFrame:
    """(g, monomial): every monomial below each gate as an array of (variable, probability), repeats kept."""
    if node.kind == "leaf":
        return node.df.select("g", F.array(F.struct(F.col("g").alias("v"), F.col("__p").alias("p"))).alias("monomial"))
    if node.kind == "union":
        return _per_branch(node, lambda n, met: expand(n).join(met, "g", "left_anti") if met else expand(n))
    if node.kind == "sum":
        return node.wires.join(expand(node.below[0]).withColumnRenamed("g", "child"), "child").select("g", "monomial")
    a, b = (expand(n).select(F.col("g").alias(s), F.col("monomial").alias(f"__{s}")) for n, s in zip(node.below, ("left", "right")))
    return node.wires.join(a, "left").join(b, "right").select("g", F.concat("__left", "__right").alias("monomial"))


def monomial_expectation(monomial: Column) -> Column:
    return F.aggregate(F.array_distinct(monomial), F.lit(1.0), lambda a, x: a * x["p"])


def expected_exact(node: Node) -> DataFrame:
    """Answers with their expectation by expansion; right for any circuit."""
    by = [c for c in node.df.columns if c not in ("g", "__p")]
    each = expand(node).select("g", monomial_expectation(F.col("monomial")).alias("x")).groupBy("g").agg(F.sum("x").alias("em"))
    return node.df.join(each, "g").select(*by, "em")


def _picker(node: Node) -> tuple[DataFrame, DataFrame]:
    """Running weights of a sum node: groups of each gate, and children of each group. No window spans a gate."""
    n = weigh(node.below[0]).withColumnRenamed("g", "child")
    kids = node.wires.join(n, "child").withColumn("grp", F.pmod(hash52(F.col("child")), F.lit(GROUPS)).cast("int"))
    upto = lambda key, order: F.sum("n").over(Window.partitionBy(*key).orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    inside = kids.select("g", "grp", "child", "n", upto(["g", "grp"], "child").alias("hi"))
    groups = kids.groupBy("g", "grp").agg(F.sum("n").alias("n"))
    return groups.select("g", "grp", "n", upto(["g"], "grp").alias("hi")), inside


def _pick_by_alias(node: Node, tokens: DataFrame, seed: int) -> DataFrame:
    """(sample_id, path, child) that a sum node's tokens take. A gate's slots are numbered through all its groups, in the order of
    its children. One number picks a slot; where the slot's group has less than an even share of the weight, a second number may
    send the token to the group that lends to it, and a third picks the slot there. Then one equality join with the group's
    alias table, whatever the number of children."""
    part = lambda what: hash52(F.concat_ws(":", F.lit(str(seed)), F.lit(what), F.col("sample_id").cast("string"), "path", "g")) / F.lit(float(1 << 52))
    groups = alias_groups(node)
    aimed = tokens.select("sample_id", "path", "g", part("group").alias("u"), part("slot").alias("w"), part("lent").alias("x"))
    at = F.floor(F.col("w") * F.col("total"))
    first = groups.join(aimed, "g").where((at >= F.col("first")) & (at < F.col("first") + F.col("slots")))
    first = first.withColumn("own", F.col("u") < F.col("keep")).select(
        "g", F.when(F.col("own"), F.col("grp")).otherwise(F.col("lender")).alias("grp"), "sample_id", "path",
        F.when(F.col("own"), F.col("w") * F.col("total") - F.col("first")).otherwise(F.col("x") * F.col("lender_slots")).alias("w"),
    ).withColumn("slot", F.floor("w").cast("int"))
    met = alias_table(node).join(first, ["g", "grp", "slot"])
    return met.select("sample_id", "path", F.when(F.col("w") - F.col("slot") < F.col("threshold"), F.col("child")).otherwise(F.col("other")).alias("child"))


def _draw(node: Node, tokens: DataFrame, seed: int, picker: str) -> DataFrame:
    """(sample_id, v, p) under tokens (sample_id, path, g). There are answers x draws of them, so they are joined, not broadcast
    by hint; Spark broadcasts the smaller side where its size allows."""
    if node.kind == "leaf":
        return node.df.join(tokens, "g").select("sample_id", F.col("g").alias("v"), F.col("__p").alias("p"))
    if node.kind == "union":
        def mine(n, met):
            own = tokens.join(n.df.select("g").distinct(), "g", "left_semi")
            return _draw(n, own.join(met, "g", "left_anti") if met else own, seed, picker)

        return _per_branch(node, mine)
    if node.kind == "product":
        got = node.wires.join(tokens, "g")
        sides = [_draw(n, got.select("sample_id", F.concat("path", F.lit(d)).alias("path"), F.col(s).alias("g")), seed, picker) for n, s, d in zip(node.below, ("left", "right"), "lr")]
        return sides[0].unionByName(sides[1])
    if picker == "alias":
        taken = _pick_by_alias(node, tokens, seed)
        return _draw(node.below[0], taken.select("sample_id", F.concat("path", F.lit("s")).alias("path"), F.col("child").alias("g")), seed, picker)
    groups, inside = _picker(node)
    total = weigh(node).withColumnRenamed("n", "total")
    u = hash52(F.concat_ws(":", F.lit(str(seed)), F.col("sample_id").cast("string"), "path", "g")) / F.lit(float(1 << 52))
    aimed = total.join(tokens, "g").withColumn("at", F.floor(u * F.col("total")))
    hit = lambda t: (F.col("at") < F.col("hi")) & (F.col("at") >= F.col("hi") - F.col("n"))  # noqa: E731,ARG005
    first = groups.join(aimed, "g").where(hit("g")).select("g", "grp", "sample_id", "path", (F.col("at") - F.col("hi") + F.col("n")).alias("at"))
    then = inside.join(first, ["g", "grp"]).where(hit("grp"))
    return _draw(node.below[0], then.select("sample_id", F.concat("path", F.lit("s")).alias("path"), F.col("child").alias("g")), seed, picker)


def draw(node: Node, s: int, seed: int, picker: str = "running") -> DataFrame:
    """(g, sample_id, monomial, n): ``s`` independent uniform monomials of every answer, n being its monomial count. A sum's child is
    picked by ``running`` weights or by ``alias`` tables."""
    if picker not in ("running", "alias"):
        raise ValueError("picker is running or alias")
    if s > MAX_BATCH:
        raise ValueError(f"at most {MAX_BATCH} draws a batch")
    sinks = weigh(node).join(node.df.select("g").distinct(), "g", "left_semi")
    tokens = sinks.select("g").crossJoin(F.broadcast(sinks.sparkSession.range(s))).select(F.concat_ws("#", "g", F.col("id").cast("string")).alias("sample_id"), F.lit("").alias("path"), "g")
    got = _draw(node, tokens, seed, picker).groupBy("sample_id").agg(F.collect_list(F.struct("v", "p")).alias("monomial"))
    return got.withColumn("g", F.split("sample_id", "#")[0]).join(sinks, "g")


def sampled(node: Node, s: int, seed: int, picker: str = "running") -> DataFrame:
    """Answers with the mean over uniform draws, times the monomial count."""
    by = [c for c in node.df.columns if c not in ("g", "__p")]
    x = monomial_expectation(F.col("monomial")) * F.col("n")
    est = draw(node, s, seed, picker).groupBy("g").agg((F.sum(x) / s).alias("em_hat"), (F.stddev_samp(x) / s**0.5).alias("se"))
    return node.df.join(est, "g").select(*by, "em_hat", "se")


def stats(node: Node, depth: int = 0) -> DataFrame:
    """(kind, depth, gates, wires) of every operator: the cost of construction alone."""
    per = {"leaf": 0, "union": 0, "sum": 1, "product": 2}[node.kind]
    gates = node.df.select("g").distinct().agg(F.count(F.lit(1)).alias("gates"))
    wires = gates.select(F.lit(0).cast("long").alias("wires")) if node.wires is None else node.wires.agg((F.count(F.lit(1)) * per).alias("wires"))
    here = gates.join(wires).select(F.lit(node.kind).alias("kind"), F.lit(depth).alias("depth"), "gates", "wires")
    return reduce(DataFrame.unionByName, [stats(n, depth + 1) for n in node.below], here)


def save(node: Node, path: str) -> Node:
    """Writes a circuit, one folder a node, and returns it read back: gates never change, so queries share what is written."""
    below = tuple(save(n, f"{path}/{i}") for i, n in enumerate(node.below))
    node.df.write.mode("overwrite").parquet(f"{path}/df")
    spark = node.df.sparkSession
    if node.wires is not None:
        node.wires.write.mode("overwrite").parquet(f"{path}/wires")
    spark.createDataFrame([(node.kind, node.relation, len(below), node.wires is not None)], "kind string, relation string, below int, wired boolean").coalesce(1).write.mode("overwrite").parquet(f"{path}/node")
    return Node(node.kind, spark.read.parquet(f"{path}/df"), spark.read.parquet(f"{path}/wires") if node.wires is not None else None, below, node.relation)


def load(spark, path: str) -> Node:
    r = spark.read.parquet(f"{path}/node").first()
    below = tuple(load(spark, f"{path}/{i}") for i in range(r["below"]))
    return Node(r["kind"], spark.read.parquet(f"{path}/df"), spark.read.parquet(f"{path}/wires") if r["wired"] else None, below, r["relation"])


def merge(*circuits: Node) -> Node:
    """One circuit for several queries over the same tables: a gate that occurs in more than one is one gate."""
    return union(*[replace(c, df=c.df.select("g")) for c in circuits])


def alias_table(node: Node, weights: bool = False) -> DataFrame:
    """(g, grp, slot, child, threshold, other, slots): for each group of a sum gate's children, a table that picks one by its weight in
    constant time: slot s keeps its child below the threshold and gives the other above it. Groups are bounded runs of a gate's
    children, so no gate is one task. ``weights`` adds each child's weight, its group's weight, and whether a child of the group has
    parts in more than one slot."""
    import numpy as np
    import pandas as pd

    def lend(share):
        """Slots above an even share lend to those below it."""
        keep, other = np.ones(len(share)), np.arange(len(share))
        low, high = np.flatnonzero(share < 1).tolist(), np.flatnonzero(share >= 1).tolist()
        while low and high:
            a, b = low.pop(), high[-1]
            keep[a], other[a] = share[a], b
            share[b] -= 1 - share[a]
            if share[b] < 1:
                low.append(high.pop())
        return keep, other

    def build(batches):
        held = None  # the group that may go on in the next batch
        for pdf in batches:
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            ends = np.flatnonzero((pdf["g"].to_numpy()[1:] != pdf["g"].to_numpy()[:-1]) | (pdf["grp"].to_numpy()[1:] != pdf["grp"].to_numpy()[:-1])) + 1
            if len(ends):
                yield tables_of(pdf.iloc[: ends[-1]], ends[:-1])
            held = pdf.iloc[ends[-1] if len(ends) else 0 :]
        if held is not None and len(held):
            yield tables_of(held, [])

    def tables_of(pdf, cuts):
        """The tables of whole groups, which begin at 0 and at the cuts."""
        n, starts = pdf["n"].to_numpy(float), np.array([0, *cuts], np.int64)
        sizes = np.diff([*starts, len(n)])
        share = n * np.repeat(sizes / np.add.reduceat(n, starts), sizes)
        keep, other = np.ones(len(n)), np.arange(len(n))
        lowest, highest = np.minimum.reduceat(n, starts), np.maximum.reduceat(n, starts)
        for i in np.flatnonzero(lowest < highest):
            a, b = starts[i], starts[i] + sizes[i]
            keep[a:b], other[a:b] = lend(share[a:b])
            other[a:b] += a
        child = pdf["child"].to_numpy()
        slot = np.arange(len(n)) - np.repeat(starts, sizes)
        out = pd.DataFrame({"g": pdf["g"].to_numpy(), "grp": pdf["grp"].to_numpy(), "slot": slot, "child": child, "threshold": keep, "other": child[other], "slots": np.repeat(sizes, sizes)})
        if weights:
            parts = keep < 1
            parts[1:] |= child[1:] == child[:-1]
            out["n"], out["total"] = n, np.repeat(np.add.reduceat(n, starts), sizes)
            out["mixed"] = np.repeat(np.logical_or.reduceat(parts, starts), sizes)
        return out

    rows = grouped_children(node).repartition("g", "grp").sortWithinPartitions("g", "grp", "child")
    more = ", n double, total double, mixed boolean" if weights else ""
    return rows.mapInPandas(build, "g string, grp int, slot int, child string, threshold double, other string, slots int" + more)


def alias_groups(node: Node) -> DataFrame:
    """(g, grp, slots, first, total, keep, lender, lender_slots): the groups of a sum gate's children as an alias table of their own.
    A group's slots begin at ``first`` of the gate's ``total``; of those who hit them, the share ``keep`` stays and the rest goes to the
    lender. It is 1 where a group's slots have their even share of the weight. A gate has one group for thousands of children, so these
    windows are short."""
    import numpy as np

    gate = Window.partitionBy("g")
    sizes = grouped_children(node).groupBy("g", "grp").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("slots"))
    rows = sizes.select("g", "grp", "n", "slots", (F.sum("slots").over(gate.orderBy("grp").rowsBetween(Window.unboundedPreceding, 0)) - F.col("slots")).alias("first"), F.sum("slots").over(gate).alias("total"), F.count(F.lit(1)).over(gate).alias("groups"), F.max(F.col("n") / F.col("slots")).over(gate).alias("most"), F.min(F.col("n") / F.col("slots")).over(gate).alias("least"))

    def lend(pdf):
        """Groups are cells of unequal width here: an uneven one may be filled by one lender, as slots are."""
        width, weight = pdf["slots"].to_numpy(float), pdf["n"].to_numpy(float)
        left = weight * (width.sum() / weight.sum())
        keep, lender = np.ones(len(width)), np.arange(len(width))
        low, high = np.flatnonzero(left < width).tolist(), np.flatnonzero(left >= width).tolist()
        while low and high:
            a, b = low.pop(), high[-1]
            keep[a], lender[a] = left[a] / width[a], b
            left[b] -= width[a] - left[a]
            if left[b] < width[b]:
                low.append(high.pop())
        out = pdf[["g", "grp", "slots", "first", "total"]].copy()
        return out.assign(keep=keep, lender=pdf["grp"].to_numpy()[lender], lender_slots=pdf["slots"].to_numpy()[lender])

    even = F.col("most") == F.col("least")
    schema = "g string, grp int, slots bigint, first bigint, total bigint, keep double, lender int, lender_slots bigint"
    same = rows.where(even).select("g", "grp", "slots", "first", "total", F.lit(1.0).alias("keep"), F.col("grp").alias("lender"), F.col("slots").alias("lender_slots"))
    return same.unionByName(rows.where(~even).groupBy("g").applyInPandas(lend, schema))


def grouped_children(node: Node, most: int = 4096) -> DataFrame:
    """(g, child, n, grp): a sum gate's children with their weights. Groups are runs of about ``most`` in the order of the children, so
    that a gate's children can be numbered without a task for the whole gate. Runs of gates of more than ``most`` begin at
    children chosen by hash, which are sent to every task."""
    kids = _weighted(node)
    mark = F.when(F.pmod(F.xxhash64("child"), F.lit(most)) == 0, F.col("child"))
    marked = kids.groupBy("g", mark.alias("mark")).agg(F.count(F.lit(1)).alias("c"))
    cuts = marked.groupBy("g").agg(F.sum("c").alias("c"), F.sort_array(F.collect_set("mark")).alias("cuts")).where((F.col("c") > most) & (F.size("cuts") > 0))
    # The number of cuts up to the child, by halving.
    steps = F.sequence(F.lit(30), F.lit(0), F.lit(-1))
    upto = F.aggregate(steps, F.lit(0), lambda at, k: F.when(F.get("cuts", at + F.pow(F.lit(2), k).cast("int") - 1) <= F.col("child"), at + F.pow(F.lit(2), k).cast("int")).otherwise(at))
    return kids.join(F.broadcast(cuts.select("g", "cuts")), "g", "left").select("g", "child", "n", F.when(F.col("cuts").isNull(), 0).otherwise(upto).alias("grp"))


def alias_shares(table: DataFrame) -> DataFrame:
    """(g, grp, child, share) that the tables stand for: the picks of each child added up."""
    own = table.select("g", "grp", "child", (F.col("threshold") / F.col("slots")).alias("x"))
    more = table.select("g", "grp", F.col("other").alias("child"), ((1 - F.col("threshold")) / F.col("slots")).alias("x"))
    return own.unionByName(more).groupBy("g", "grp", "child").agg(F.sum("x").alias("share"))


def alias_differences(node: Node) -> DataFrame:
    """(children, largest_difference): shares that a sum node's alias tables stand for, against the children's weights. Slots are met
    where their table is built; only children with parts in several slots have these brought together."""
    t, mixed = alias_table(node, weights=True), F.col("mixed")
    part = lambda child, share, weight: F.struct(*[F.when(mixed, F.col(c)).alias(n) for c, n in (("g", "g"), ("grp", "grp"), (child, "child"))], share.alias("share"), weight.alias("weight"))
    own, lent = part("child", F.col("threshold") / F.col("slots"), F.col("n") / F.col("total")), part("other", (1 - F.col("threshold")) / F.col("slots"), F.lit(0.0))
    each = t.select("mixed", F.explode(F.when(F.col("threshold") < 1, F.array(own, lent)).otherwise(F.array(own))).alias("x")).select("mixed", "x.*")
    per = each.groupBy("mixed", "g", "grp", "child").agg(F.count(F.lit(1)).alias("c"), F.abs(F.sum("share") - F.sum("weight")).alias("off"), F.max(F.abs(F.col("share") - F.col("weight"))).alias("most"))
    return per.agg(F.coalesce(F.sum(F.when(mixed, 1).otherwise(F.col("c"))), F.lit(0)).cast("long").alias("children"), F.max(F.when(mixed, F.col("off")).otherwise(F.col("most"))).alias("largest_difference"))


def binarize(node: Node) -> DataFrame:
    """(g, level, gate, left, right, n_left, n_right) of two-input sum gates: each sum as a balanced tree, with the weights by which a
    draw goes left or right. Inner gates are named by level and number; a gate's depth is the logarithm of its children."""
    n = weigh(node.below[0]).withColumnRenamed("g", "child")
    ranked = node.wires.join(n, "child").withColumn("at", F.row_number().over(Window.partitionBy("g").orderBy("child")) - 1)
    most = ranked.agg(F.coalesce(F.max("at"), F.lit(-1))).first()[0] + 1
    level, parts = 0, []
    row = ranked.select("g", F.col("child").alias("k"), "n", F.col("at").cast("long").alias("at"))
    while 1 << level < most:
        level += 1
        pair = row.groupBy("g", F.expr("at div 2").alias("at")).agg(
            F.min_by("k", "at").alias("left"), F.when(F.count(F.lit(1)) > 1, F.max_by("k", "at")).alias("right"), F.min_by("n", "at").alias("n_left"), F.when(F.count(F.lit(1)) > 1, F.max_by("n", "at")).otherwise(0.0).alias("n_right"),
        )
        name = F.when(F.col("right").isNull(), F.col("left")).otherwise(F.concat_ws("/", "g", F.lit(str(level)), F.col("at").cast("string")))
        pair = pair.withColumn("k", name)
        parts.append(pair.where("right is not null").select("g", F.lit(level).alias("level"), F.col("k").alias("gate"), "left", "right", "n_left", "n_right"))
        row = pair.select("g", "k", (F.col("n_left") + F.col("n_right")).alias("n"), "at")
    empty = ranked.select("g", F.lit(0).alias("level"), F.col("child").alias("gate"), F.col("child").alias("left"), F.col("child").alias("right"), F.col("n").alias("n_left"), F.col("n").alias("n_right")).where("false")
    return reduce(DataFrame.unionByName, parts, empty)


def expectation(node: Node, gate: str, mode: str = "exact", draws: int = 3360, seed: int = 1) -> float:
    """The expectation at one answer's gate, exact or from uniform draws."""
    one = replace(node, df=node.df.where(F.col("g") == gate))
    out = expected_exact(one) if mode == "exact" else sampled(one, draws, seed)
    row = out.first()
    return float(row["em" if mode == "exact" else "em_hat"]) if row else 0.0


def touched(node: Node, s: int, seed: int) -> DataFrame:
    """(touched, leaves, share): leaf gates that s draws of every answer meet, against all of them."""
    met = draw(node, s, seed).select(F.explode("monomial.v").alias("g")).agg(F.count_distinct("g").alias("touched"))
    every = stats(node).where("kind = 'leaf'").agg(F.sum("gates").alias("leaves"))
    return met.join(every).select("touched", "leaves", (F.col("touched") / F.col("leaves")).alias("share"))
