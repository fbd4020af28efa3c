"""Shards by a consistent-hash ring with virtual nodes and bounded loads, in DataFrame functions only.

Each shard owns ``virtual`` points of a ring; a row's hashed id falls into the arc of the next point. A shard takes no
more than its bound, and what overflows continues clockwise to the next shard with room. The bounds are floor or
ceiling of rows/shards, so counts are at most one apart (law ``rows``). The arcs' counts (shards x virtual of them,
whatever the input) decide how many rows, in ring order, each arc gives to which shard; rows take their place by
rank within the arc.

Defined cases: null text has no bytes (size 16, checksum of nothing); repeated rows fill places of their own; a null id has the
hash seed's place; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RING = 1 << 32
BUCKETS = 1 << 12


def ring(shards: int, virtual: int) -> list[tuple[int, int]]:
    """(point, shard), clockwise; points come from a fixed linear congruence of shard and replica."""
    points: dict[int, int] = {}
    for s in range(shards):
        x = (s * 2654435761 + 12345) % RING
        for _ in range(virtual):
            x = (x * 1664525 + 1013904223) % RING
            y = x ^ (x >> 15)
            y = y * 2246822519 % RING
            points.setdefault(y ^ (y >> 13), s)
    return sorted(points.items())


def buckets(arcs: list[tuple[int, int]]) -> tuple[list[int], int]:
    """First point at or after the start of each of ``BUCKETS`` equally wide buckets, and the points of the fullest."""
    first = [bisect_left(arcs, (b * (RING // BUCKETS), -1)) for b in range(BUCKETS)]
    return first, max(y - x for x, y in zip(first, first[1:] + [len(arcs)]))


def allot(arcs: list[tuple[int, int]], counts: dict[int, int], shards: int) -> list[tuple[int, int, int, int, int]]:
    """(arc, first rank, end rank, shard, first slot): arcs in order, overflow moves clockwise to shards with room."""
    total = sum(counts.values())
    room = [total // shards + (s < total % shards) for s in range(shards)]
    used = [0] * shards
    n = len(arcs)
    onward = list(range(n))  # next arc at or after whose shard has room

    def seek(a: int) -> int:
        for _ in range(n):
            if used[arcs[a][1]] < room[arcs[a][1]]:
                return a
            a = onward[a] if onward[a] != a else (a + 1) % n
        raise AssertionError("no shard has room")

    out = []
    for arc in range(n):
        rank, left, at = 0, counts.get(arc, 0), arc
        while left:
            at = seek(at)
            onward[arc] = at
            s = arcs[at][1]
            take = min(left, room[s] - used[s])
            out.append((arc, rank, rank + take, s, used[s]))
            used[s] += take
            rank, left = rank + take, left - take
    return out


def assign_shards(docs: DataFrame, shards: int = 40, virtual: int = 64, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, size, text_crc32, law, shard, slot, grown_shard)."""
    spark = docs.sparkSession
    arcs = ring(shards, virtual)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    points = F.array(*[F.lit(p).cast("long") for p, _ in arcs])
    h = F.pmod(F.xxhash64(F.col(id_col)), F.lit(RING))
    # The ring is equally wide buckets that name the first point at or after them; the rest is a search as long as the fullest.
    width = RING // BUCKETS
    starts, fullest = buckets(arcs)
    first = F.array(*[F.lit(x) for x in starts])
    rows = docs.select(F.col(id_col), (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), h.alias("__h"))
    start = F.get(first, F.floor(F.col("__h") / width).cast("int"))
    ahead = F.filter(F.sequence(F.lit(0), F.lit(fullest)), lambda k: F.coalesce(F.get(points, F.col("__s") + k) >= F.col("__h"), F.lit(True)))
    rows = rows.withColumn("__s", start).withColumn("__arc", F.pmod(F.col("__s") + F.coalesce(F.get(ahead, F.lit(0)), F.raise_error(F.lit("no ring point"))), F.lit(len(arcs)))).drop("__s")
    counts = {r[0]: r[1] for r in rows.groupBy("__arc").count().collect()}  # at most shards x virtual rows
    plan = spark.createDataFrame(allot(arcs, counts, shards), "__a int, lo long, hi long, shard int, slot0 long")
    from pyspark.sql import Window

    ranked = rows.withColumn("__r", F.row_number().over(Window.partitionBy("__arc").orderBy("__h", id_col, "text_crc32", "size")) - 1)
    placed = ranked.join(F.broadcast(plan), (F.col("__arc") == F.col("__a")) & (F.col("__r") >= F.col("lo")) & (F.col("__r") < F.col("hi")))
    return placed.select(id_col, "size", "text_crc32", F.lit("rows").alias("law"), "shard", (F.col("slot0") + F.col("__r") - F.col("lo")).alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
