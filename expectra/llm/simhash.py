"""Near-duplicate groups by SimHash, searched through a byte-position inverted index with count filtering.

A fingerprint is eight positional bytes. Two fingerprints that differ in at most three bits differ in at most three
bytes, so they share at least five positional bytes: the guaranteed minimum. Of any six positions such a pair shares
at least three, of any seven at least four, of all eight at least five. The index therefore posts each distinct
fingerprint under every k-subset of its first k+3 positional bytes (k = 3, 4 or 5, by the number of fingerprints, so
that a posting list stays short), every pair that meets in a list has its shared positional bytes tallied, pairs with
fewer than five are dropped and the rest are verified by their differing bits.

Only distinct fingerprints are posted; equal ones are one node. A list's pairs are evaluated inside its task and only
links are emitted: all of them in short lists, a spanning forest of them in longer ones. Lists above ``long_list``
hand their members to a second index under all 56 five-byte keys, where a list's members differ in 24 bits only; lists
that are still long are searched by probing the 2,324 masks of at most three of these bits, which is linear in the list.

Defined cases: null and empty text has fingerprint zero and links like any other; texts of fewer than three words are one
shingle; repeated rows link at distance zero; an empty table gives an empty result; other input columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .components import connected_components

BITS = 64
SEED = 42


def shingle_hashes(raw: bytes, size: int = 3) -> np.ndarray:
    """XXH64 of each shingle of the lower-cased text's words, joined by one space."""
    words = raw.lower().split()
    n = len(words)
    if n == 0:
        return np.empty(0, np.uint64)
    text = b" ".join(words)
    if n <= size:
        return np.array([xxhash.xxh64_intdigest(text, SEED)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1) - 1
    starts = np.concatenate(([0], ends[: n - size] + 1)).tolist()
    digest = xxhash.xxh64_intdigest
    return np.fromiter([digest(text[a:b], SEED) for a, b in zip(starts, ends[size - 1 :].tolist())], np.uint64, n - size + 1)


def fingerprint(raw: bytes, size: int = 3) -> int:
    """Bit b is set if over half of the shingle hashes have it."""
    h = shingle_hashes(raw, size)
    if not len(h):
        return 0
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = h[at : at + (1 << 16)]
        total += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > len(h), bitorder="little").view(np.uint64)[0])


def _fingerprints(id_col, id_type):
    def run(batches):
        for batch in common.slices(batches):
            fps = np.array([fingerprint(x) for x in common.as_bytes(batch.column(1))], np.uint64).view(np.int64)
            yield pa.record_batch([batch.column(0).cast(id_type), pa.array(fps, pa.int64())], names=[id_col, "fp"])

    return run


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp): the fingerprint as a signed 64-bit integer."""
    source = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("string").alias("__text"))
    return source.mapInArrow(_fingerprints(id_col, pa.int64()), f"`{id_col}` bigint, fp bigint")


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def postings(nodes: DataFrame, k: int) -> DataFrame:
    """(slot, part, fp, rep): each fingerprint under every k-subset of its first k+3 positional bytes."""
    keys = []
    for slot, chosen in enumerate(combinations(range(k + 3), k)):
        mask = _signed(sum(0xFF << (8 * p) for p in chosen))
        keys.append(F.struct(F.lit(slot).alias("slot"), F.col("fp").bitwiseAND(F.lit(mask)).alias("part")))
    return nodes.select("fp", "rep", F.explode(F.array(*keys)).alias("key")).select("key.slot", "key.part", "fp", "rep")


def _linked(x: np.ndarray, max_bits: int) -> np.ndarray:
    """Tally of shared positional bytes, then differing bits, for XORs of fingerprints."""
    view = np.ascontiguousarray(x).view(np.uint8).reshape(*x.shape, 8)
    shared = (view == 0).sum(-1)
    return (shared >= 8 - max_bits) & (np.bitwise_count(x) <= max_bits)


def _forest(fp: np.ndarray, max_bits: int) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links among ``fp`` (breadth first, each member compared with all once)."""
    todo = np.ones(len(fp), bool)
    edges = []
    while todo.any():
        start = int(todo.argmax())
        todo[start] = False
        queue = [start]
        for i in queue:
            rest = np.flatnonzero(todo)
            if not len(rest):
                break
            near = rest[np.bitwise_count(fp[rest] ^ fp[i]) <= max_bits]
            todo[near] = False
            edges += [(i, int(j)) for j in near]
            queue += near.tolist()
    return edges


def _probe_forest(fp: np.ndarray, free: list[int], max_bits: int) -> list[tuple[int, int]]:
    """Spanning forest for a long list whose members differ only in the bits ``free``: probes of masks, Boruvka rounds."""
    order = np.argsort(fp, kind="stable")
    sorted_fp = fp[order]
    masks = [np.uint64(sum(1 << b for b in bits)) for r in range(1, max_bits + 1) for bits in combinations(free, r)]
    label = np.arange(len(fp))
    edges: list[tuple[int, int]] = []
    while True:
        best = np.full(len(fp), len(fp), np.int64)  # by label: the smallest label next to it
        via = np.full((len(fp), 2), -1, np.int64)
        for mask in masks:
            at = np.searchsorted(sorted_fp, fp ^ mask)
            at[at == len(fp)] = 0
            hit = np.flatnonzero(sorted_fp[at] == fp ^ mask)
            other = order[at[hit]]
            mine, theirs = label[hit], label[other]
            useful = theirs < np.minimum(mine, best[mine])
            for i, j, a, b in zip(hit[useful], other[useful], mine[useful], theirs[useful]):
                if b < best[a]:
                    best[a], via[a] = b, (i, j)
        hooked = np.flatnonzero(best < len(fp))
        if not len(hooked):
            return edges
        edges += [(int(i), int(j)) for i, j in via[hooked]]
        parent = np.arange(len(fp))
        parent[hooked] = best[hooked]
        while (parent[parent] != parent).any():
            parent = parent[parent]
        label = parent[label]


_EDGE = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("fp", pa.int64())])


def _pairs(k: int, max_bits: int, long_list: int, last: bool):
    """Links within posting lists that arrive sorted by (slot, part). In the first index the members of a list longer
    than ``long_list`` come out as (rep, null, fp) for the second; the last index keeps and solves every list."""
    subsets = list(combinations(range(k + 3), k))

    def one_list(slot, fp, rep):
        u = fp.view(np.uint64)
        if len(u) <= 32:
            i, j = np.triu_indices(len(u), 1)
            ok = _linked(u[i] ^ u[j], max_bits)
            return rep[i[ok]], rep[j[ok]]
        if len(u) <= long_list:
            edges = _forest(u, max_bits)
        else:
            free = [8 * p + b for p in range(8) if p not in subsets[slot] for b in range(8)]
            edges = _probe_forest(u, free, max_bits)
        e = np.array(edges, np.int64).reshape(-1, 2)
        return rep[e[:, 0]], rep[e[:, 1]]

    def emit(src, dst):
        return pa.record_batch([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), pa.nulls(len(src), pa.int64())], schema=_EDGE)

    def overflow(fp, rep):
        return pa.record_batch([pa.array(rep, pa.int64()), pa.nulls(len(rep), pa.int64()), pa.array(fp, pa.int64())], schema=_EDGE)

    def run(batches):
        held: list[tuple] = []  # the list that may go on in the next batch
        held_key, held_n, spilling = None, 0, False

        def close():
            nonlocal held, held_n, spilling
            out = None
            if held_n > 1 and not spilling:
                fp, rep = (np.concatenate([h[i] for h in held]) for i in (0, 1))
                out = emit(*one_list(held_key[0], fp, rep))
            held, held_n, spilling = [], 0, False
            return out

        for batch in batches:
            slot, part, fp, rep = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            if not len(slot):
                continue
            cut = np.flatnonzero((slot[1:] != slot[:-1]) | (part[1:] != part[:-1])) + 1
            begins = np.concatenate(([0], cut))
            ends = np.concatenate((cut, [len(slot)]))
            sizes = ends - begins
            inner = np.zeros(len(begins), bool)
            inner[1:-1] = True
            # Lists of two or three inside the batch, all at once.
            for gap in (1, 2):
                for size in (2, 3):
                    if gap < size:
                        small = begins[inner & (sizes == size)]
                        i = (small[:, None] + np.arange(size - gap)).ravel()
                        if len(i):
                            ok = _linked(fp[i].view(np.uint64) ^ fp[i + gap].view(np.uint64), max_bits)
                            if ok.any():
                                yield emit(rep[i[ok]], rep[i[ok] + gap])
            for g in np.flatnonzero(~inner | (sizes > 3)):
                a, b = begins[g], ends[g]
                key = (slot[a], part[a])
                if key != held_key:
                    out = close()
                    if out is not None:
                        yield out
                    held_key = key
                held.append((fp[a:b].copy(), rep[a:b].copy()))
                held_n += b - a
                if not last and held_n > long_list:
                    spilling = True
                    for x in held:
                        yield overflow(*x)
                    held = []
        out = close()
        if out is not None:
            yield out

    return run


def _search(nodes: DataFrame, k: int, max_bits: int, long_list: int, last: bool) -> DataFrame:
    lists = postings(nodes, k).repartition("slot", "part").sortWithinPartitions("slot", "part")
    return lists.mapInArrow(_pairs(k, max_bits, long_list, last), "src bigint, dst bigint, fp bigint")


def near_links(nodes: DataFrame, max_bits: int = 3, long_list: int = 4096, key_bytes: int | None = None) -> DataFrame:
    """(src, dst) links whose connected components equal those of all links, for nodes (fp, rep) with distinct fp."""
    if max_bits != 3:
        raise ValueError("the index is laid out for three differing bits")
    n = nodes.count()
    k = key_bytes or (3 if n <= 1 << 24 else 4 if n <= 1 << 32 else 5)
    first = common.materialize(_search(nodes, k, max_bits, long_list, last=k == 5), "simhash-links")
    links = first.where("fp is null").select("src", "dst")
    if k == 5:
        return links
    rest = first.where("fp is not null").select("fp", F.col("src").alias("rep")).distinct()
    if rest.isEmpty():
        return links
    more = _search(rest, 5, max_bits, long_list, last=True).select("src", "dst")
    return links.unionByName(common.materialize(more, "simhash-more"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 3, **options) -> DataFrame:
    """(id, fp, component): component is the smallest id reachable over links of at most ``max_bits`` differing bits."""
    fps = common.materialize(fingerprints(docs, id_col, text_col), "simhash-fp")
    nodes = common.materialize(fps.groupBy("fp").agg(F.min(id_col).alias("rep")), "simhash-nodes")
    comp = connected_components(near_links(nodes, max_bits, **options))
    by_fp = nodes.join(comp, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("component", "rep").alias("component"))
    out = common.materialize(fps.join(by_fp, "fp").select(id_col, "fp", "component"), "simhash-groups")
    common.discard(fps, nodes)
    return out


#: Ids of dropped rows that may go to every task: 4 million numbers, 32 MB.
MAX_DROPPED = 1 << 22


def keep_one_per_group(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_dropped: int = MAX_DROPPED, **options) -> DataFrame:
    """The documents whose id is their group's smallest, with all their columns; of rows that repeat an id, one stays; rows
    without an id stay.

    Only ids are joined: those that go are broadcast while there are at most ``max_dropped`` of them, so the texts are not
    shuffled. Beyond it, texts meet the ids by a shuffled join. Rows that share an id are set apart before one of them is chosen.
    """
    groups = near_duplicates(docs.where(F.col(id_col).isNotNull()), id_col, text_col, **options)
    per = groups.groupBy(id_col).agg(F.min("component").alias("component"), F.count(F.lit(1)).alias("n"))
    # An id with several texts may be in several groups; it stays if it is the smallest of one of them.
    per = per.join(groups.where(F.col(id_col) == F.col("component")).select(F.col(id_col).alias("__first")).distinct(), F.col(id_col) == F.col("__first"), "left")
    gone = common.materialize(per.where("__first is null or n > 1").select(id_col, (F.col("__first").isNull()).alias("drop")), "simhash-gone")
    common.discard(groups)
    drop, twice = gone.where("drop").select(id_col), gone.where("not drop").select(id_col)
    few = gone.count() <= max_dropped
    sent = lambda x: F.broadcast(x) if few else x
    alone = docs.join(sent(gone.select(id_col)), id_col, "left_anti").select(*docs.columns)
    if twice.isEmpty():
        return alone if few else docs.join(drop, id_col, "left_anti").select(*docs.columns)
    again = docs.join(sent(twice), id_col, "left_semi").dropDuplicates([id_col]).select(*docs.columns)
    return alone.unionByName(again)


def simhash_digest(groups: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The contract's columns from ``near_duplicates``'s rows."""
    return groups.select(id_col, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.col("component").alias("component_id"))
