"""Graphs from the given tables, and k-tuples of present edges: counts, coefficients, matchings, subgraphs."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.prob import hash52
from ..operators.model import UncertainFrame, annotate
from ..sources.tables import load

#: Suppliers' vertices start here, apart from customers'.
APART = 1_000_000_000
#: Edge tuples are enumerated only for graphs of at most so many edges.
SMALL = 64


def trade_edges(spark, d) -> UncertainFrame:
    o, li = load(spark, d, "orders").select("o_orderkey", "o_custkey"), load(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    e = o.join(li, F.expr("o_orderkey = l_orderkey")).select(F.col("o_custkey").alias("u"), (F.col("l_suppkey") + APART).alias("w")).distinct()
    return annotate(e, "edge", ["u", "w"], unique=True)


def coorder_edges(spark, d) -> UncertainFrame:
    a = load(spark, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("u")).distinct()
    e = a.join(a.withColumnRenamed("u", "w"), "l_orderkey").where("u < w").select("u", "w").distinct()
    return annotate(e, "edge", ["u", "w"], unique=True)


def shrink(edges: DataFrame, vertices: int, seed: int = 42) -> DataFrame:
    """The subgraph induced by the vertices of smallest hash; ``vertices`` bounds what is broadcast."""
    ends = edges.select("u").union(edges.select("w")).distinct().orderBy(hash52(F.concat_ws(":", F.lit(str(seed)), F.col("u").cast("string"))), "u").limit(vertices)
    return edges.join(F.broadcast(ends), "u", "left_semi").join(F.broadcast(ends.withColumnRenamed("u", "w")), "w", "left_semi")


def tuple_count(edges: DataFrame, k: int) -> DataFrame:
    """Number of k-tuples of edges: one count raised to k."""
    return edges.agg(F.pow(F.count(F.lit(1)).cast("double"), F.lit(k)).alias("multiplicity"))


def coefficients(edges: DataFrame, k: int) -> DataFrame:
    """(n_vertices, tuples): ordered k-tuples of edges by the number of vertices they touch. For k = 1 and 2 from degrees, at any
    size; above that by enumeration of a small graph."""
    if k <= 2:
        m = edges.agg(F.count(F.lit(1)).alias("m")).crossJoin(wedges(edges))
        rows = "stack(1, 2L, m)" if k == 1 else "stack(3, 2L, m, 3L, 2 * wedges, 4L, m * m - m - 2 * wedges)"
        return m.select(F.expr(f"{rows} as (n_vertices, tuples)")).where("tuples > 0")
    if edges.count() > SMALL:
        raise ValueError(f"at most {SMALL} edges for k = {k}")
    one = edges.select(F.array("u", "w").alias("vs"))
    every = reduce(lambda t, _: t.crossJoin(one.withColumnRenamed("vs", "more")).select(F.array_union("vs", "more").alias("vs")), range(k - 1), one)
    return every.groupBy(F.size("vs").cast("long").alias("n_vertices")).agg(F.count(F.lit(1)).alias("tuples"))


def interpolate(points: list[tuple[Fraction, Fraction]]) -> list[Fraction]:
    """Coefficients of the polynomial through the points, in exact arithmetic (2k + 1 of them)."""
    n = len(points)
    m = [[x**j for j in range(n)] + [y] for x, y in points]
    for i in range(n):
        pivot = next(r for r in range(i, n) if m[r][i])
        m[i], m[pivot] = m[pivot], m[i]
        m[i] = [v / m[i][i] for v in m[i]]
        for r in range(n):
            if r != i and m[r][i]:
                m[r] = [a - m[r][i] * b for a, b in zip(m[r], m[i])]
    return [row[n] for row in m]


def matchings(edges: DataFrame, k: int) -> DataFrame:
    """Sets of k edges without a common vertex: two of them from degrees, more by enumeration of a small graph, in edge order."""
    if k == 2:
        return edges.agg(F.count(F.lit(1)).alias("m")).crossJoin(wedges(edges)).select(F.expr("m * (m - 1) div 2 - wedges").alias("matchings"))
    if k > 2 and edges.count() > SMALL:
        raise ValueError(f"at most {SMALL} edges for {k} of them")
    one = edges.select(F.struct("u", "w").alias("last"), F.array("u", "w").alias("vs"))
    out = one
    for _ in range(k - 1):
        nxt = edges.select(F.struct("u", "w").alias("next"))
        meets = F.array_contains("vs", F.col("next.u")) | F.array_contains("vs", F.col("next.w"))
        out = out.join(nxt, (F.col("next") > F.col("last")) & ~meets).select(F.col("next").alias("last"), F.concat("vs", F.array("next.u", "next.w")).alias("vs"))
    return out.agg(F.count(F.lit(1)).alias("matchings"))


def wedges(edges: DataFrame) -> DataFrame:
    """Two-edge paths, from degrees."""
    deg = edges.select(F.explode(F.array("u", "w")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    return deg.agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("wedges"))


def triangles(edges: DataFrame, most: int = 6_000_000) -> DataFrame:
    """Triangles u -> v -> w with u -> w. Vertices are dealt to colours by hash and each triangle belongs to the block of its three
    colours. An edge is sent, packed, to one block a colour; paths of two edges exist inside tasks only, some at a time. There are
    as many colours as keep about ``most`` edges in a block. A repeated edge counts as often as it occurs."""
    import zlib
    from itertools import permutations

    import numpy as np
    import pandas as pd
    import pyarrow as pa

    e = edges.where("u is not null and w is not null").select(F.col("u").cast("long").alias("u"), F.col("w").cast("long").alias("w"))
    colours = int(np.ceil((9 * e.count() / most) ** 0.5)) or 1
    colour = lambda c: F.pmod(F.xxhash64(c), F.lit(colours)).cast("int")

    def pack(batches):
        """Edges by the colours of their ends, as compressed numbers."""
        held, rows = [], 0

        def out():
            u, w, i, j = (np.concatenate(x) for x in zip(*held))
            order = np.lexsort((w, u, i * colours + j))
            u, w, pair = u[order], w[order], (i * colours + j)[order]
            cuts = [0, *(np.flatnonzero(np.diff(pair)) + 1).tolist(), len(pair)]
            for a, z in zip(cuts, cuts[1:]):
                cells = np.stack([np.diff(u[a:z], prepend=0), w[a:z]]).tobytes()
                yield pa.record_batch([pa.array([x], t) for x, t in ((int(pair[a]) // colours, pa.int32()), (int(pair[a]) % colours, pa.int32()), (zlib.compress(cells, 1), pa.binary()))], names=["i", "j", "cells"])

        for batch in batches:
            held.append([c.to_numpy(zero_copy_only=False) for c in batch.columns])
            rows += batch.num_rows
            if rows >= 1 << 21:
                yield from out()
                held, rows = [], 0
        if rows:
            yield from out()

    def count(table):
        sizes, us, ws, start, at = {}, [], [], {}, 0
        order = np.argsort(table["i"].to_numpy() * colours + table["j"].to_numpy(), kind="stable")
        for r in order:
            i, j = table["i"][r].as_py(), table["j"][r].as_py()
            u, w = np.frombuffer(zlib.decompress(table["cells"][r].as_py()), np.int64).reshape(2, -1)
            us.append(np.cumsum(u))
            ws.append(w)
            start.setdefault((i, j), at)
            at += len(w)
            sizes[i, j] = at
        codes, names = pd.factorize(np.concatenate(us + ws))
        n, m = len(names), at
        del us, ws
        known = {}
        for k, a in start.items():
            keys, times = np.unique(codes[a : sizes[k]] * n + codes[m + a : m + sizes[k]], return_counts=True)
            known[k] = keys, times
        del codes
        found, block = 0, [table[c][0].as_py() for c in ("a", "b", "c")]
        for x, y, z in set(permutations(block)):
            if all(k in known for k in ((x, y), (y, z), (x, z))):
                found += closed(known[x, y], known[y, z], known[x, z], n)
        return pa.table({"triangles": pa.array([found], pa.int64())})

    def closed(first, second, third, n):
        """Paths along an edge of the first and one of the second that an edge of the third closes."""
        x, y = np.divmod(first[0], n)
        ends = second[0] % n
        lo, hi = np.searchsorted(second[0], y * n), np.searchsorted(second[0], (y + 1) * n)
        paths = hi - lo
        bits = max(10, (8 * len(third[0])).bit_length())
        mark = lambda keys: (keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)
        marks = np.zeros(1 << bits, bool)
        marks[mark(third[0])] = True
        upto, found, a = np.cumsum(paths), 0, 0
        while a < len(x):
            z = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + (1 << 20), "right")))
            step = 1 << 22  # a single edge may begin more paths than that
            for base in range(0, int(paths[a]) if z == a + 1 else 1, step):
                if z == a + 1:
                    at = np.arange(lo[a] + base, min(hi[a], lo[a] + base + step))
                    edge = np.full(len(at), a)
                else:
                    edge = np.repeat(np.arange(a, z), paths[a:z])
                    at = np.arange(len(edge)) + (lo[a:z] - upto[a:z] + paths[a:z] + (upto[a - 1] if a else 0))[edge - a]
                keys = x[edge] * n + ends[at]
                maybe = np.flatnonzero(marks[mark(keys)])
                keys = keys[maybe]
                spot = np.minimum(np.searchsorted(third[0], keys), len(third[0]) - 1)
                hit = third[0][spot] == keys
                found += int((first[1][edge[maybe[hit]]] * second[1][at[maybe[hit]]] * third[1][spot[hit]]).sum())
            a = z
        return found

    packed = e.withColumn("i", colour("u")).withColumn("j", colour("w")).mapInArrow(pack, "i int, j int, cells binary")
    third = packed.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(colours - 1)))).withColumn("t", F.array_sort(F.array("i", "j", "k")))
    blocks = third.select("i", "j", "cells", *[F.col("t")[k].alias(c) for k, c in enumerate("abc")])
    return blocks.groupBy("a", "b", "c").applyInArrow(count, "triangles bigint").agg(F.coalesce(F.sum("triangles"), F.lit(0)).alias("triangles"))


def trans_edges(spark, d) -> UncertainFrame:
    """Users of consecutive events as undirected edges. The order of all events is global: it is found inside days, and a day's
    last event is linked to the next day's first one by a window over days."""
    ev = load(spark, d, "events").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    inside = Window.partitionBy("day").orderBy("ts", "event_id")
    pairs = ev.withColumn("n", F.lead("user_id").over(inside)).select("user_id", "n")
    ends = ev.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    across = ends.select(F.col("last").alias("user_id"), F.lead("first").over(Window.orderBy("day")).alias("n"))  # one row a day
    e = pairs.unionByName(across).where("n is not null and n <> user_id")
    return annotate(e.select(F.least("user_id", "n").alias("u"), F.greatest("user_id", "n").alias("w")).distinct(), "edge", ["u", "w"], unique=True)


def match_edges(spark, d, least: float = 0.5, block: int = 4096) -> UncertainFrame:
    """Pairs of embeddings of one label with a cosine of ``least`` or more, which is their probability. A label's vectors are dealt to
    buckets of about ``block``, and each pair of buckets is compared as two matrices, so no label is one task. Vectors that are null,
    have a null or are zero match none."""
    import numpy as np
    import pandas as pd

    v = load(spark, d, "embeddings").select("vec_id", "label", "embedding").where("embedding is not null and label is not null and not exists(embedding, x -> x is null)")
    v = v.withColumn("dims", F.size("embedding"))
    sizes = v.groupBy("label", "dims").agg(F.expr(f"cast((count(1) + {block - 1}) div {block} as int)").alias("buckets"))
    v = v.join(sizes, ["label", "dims"]).withColumn("b", F.pmod(F.xxhash64("vec_id"), F.col("buckets")).cast("int"))
    v = v.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("buckets") - 1)))
    placed = v.select("vec_id", "label", "embedding", "dims", "b", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"))

    def pairs(pdf):
        pdf = pdf.sort_values(["b", "vec_id"])
        x, ids, b = np.stack(pdf["embedding"].to_numpy()).astype(float), pdf["vec_id"].to_numpy(), pdf["b"].to_numpy()
        i, j = pdf["i"].iloc[0], pdf["j"].iloc[0]
        square = np.cumsum(x * x, 1)[:, -1] if x.shape[1] else np.zeros(len(x))
        with np.errstate(divide="ignore", invalid="ignore"):
            unit = x / np.sqrt(square)[:, None]
        left, right = np.flatnonzero(b == i), np.flatnonzero(b == j)
        out = []
        for at in range(0, len(left), 256):
            rows = left[at : at + 256]
            r, c = np.nonzero(unit[rows] @ unit[right].T >= least - 1e-9)
            r, c = rows[r], right[c]
            some = ids[r] < ids[c] if i == j else ids[r] != ids[c]
            r, c = r[some], c[some]
            for k in range(0, len(r), 1 << 14):  # the products again, summed in order, so that ties fall as they do in SQL
                a, z = r[k : k + (1 << 14)], c[k : k + (1 << 14)]
                p = np.minimum(1.0, np.cumsum(x[a] * x[z], 1)[:, -1] / np.sqrt(square[a] * square[z]))
                keep = p >= least
                out.append((np.minimum(ids[a], ids[z])[keep], np.maximum(ids[a], ids[z])[keep], p[keep]))
        u, w, p = (np.concatenate(t) for t in zip(*out)) if out else (ids[:0], ids[:0], square[:0])
        return pd.DataFrame({"u": u, "w": w, "label": pdf["label"].iloc[0], "p": p})

    kind = dict(v.dtypes)
    found = placed.groupBy("label", "dims", "i", "j").applyInPandas(pairs, f"u {kind['vec_id']}, w {kind['vec_id']}, label {kind['label']}, p double")
    return annotate(found, "match", ["u", "w"], mode="column", column="p", unique=True)


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions of every edge, for adapters that expect them; self-loops and repeats go."""
    both = edges.select("u", "w").unionByName(edges.select(F.col("w").alias("u"), F.col("u").alias("w")))
    return both.where("u <> w").distinct()


def undirected(edges: DataFrame) -> DataFrame:
    """One row an edge, u < w."""
    return edges.where("u <> w").select(F.least("u", "w").alias("u"), F.greatest("u", "w").alias("w")).distinct()
