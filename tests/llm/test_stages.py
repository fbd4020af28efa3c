"""Brute force on whole small tables, pipeline stages, clashing columns, null and repeated ids."""

import glob
import math
import os
import time
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from expectra.llm import bpe, common, decontam, language, quality, sharding, simhash, tokenfiles, toxicity, webtext

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def docs(spark):
    common.ship(spark)
    return spark.read.parquet(f"{SF}/documents.parquet")


def _hash(*words):
    h = 42
    for w in words:
        if isinstance(w, int):
            raw = (w & 0xFFFFFFFF).to_bytes(4, "little")
            assert w in (0, 1)
            h = _hash_int(w, h)
        else:
            raw = w.encode()
            h = xxhash.xxh64_intdigest(raw, h)
    return h - (1 << 64) if h >> 63 else h


def _hash_int(x, seed):
    """XXH64 of four bytes."""
    return xxhash.xxh64_intdigest((x & 0xFFFFFFFF).to_bytes(4, "little"), seed)


def test_quality_scores_by_brute_force(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    trusted = {r["doc_id"] for r in labels.where("quality = 1").collect()}
    rows = docs.select("doc_id", "text").collect()

    def buckets(text):
        w = [x for x in _split(text)]
        return [_hash(0, x) % quality.BUCKETS for x in w] + [_hash(1, w[i - 1][-1] if i else "", x[-1]) % quality.BUCKETS for i, x in enumerate(w)]

    raw, target = Counter(), Counter()
    fs = {}
    for r in rows:
        fs[r["doc_id"]] = f = buckets(r["text"] or "")
        raw.update(f)
        if r["doc_id"] in trusted:
            target.update(f)
    n, t, b = sum(raw.values()), sum(target.values()), quality.BUCKETS
    weight = lambda k: math.log((target[k] + 1) / (t + b)) - math.log((raw[k] + 1) / (n + b))
    got = {r["doc_id"]: r for r in quality.quality(docs, labels).collect()}
    for i, f in fs.items():
        want = sum(map(weight, f)) / max(len(f), 1)
        assert got[i]["score"] == pytest.approx(want, abs=1e-5)
        if not got[i]["base_failed"] and abs(want - quality.THRESHOLD) > 1e-4:
            assert got[i]["kept"] == (want >= quality.THRESHOLD)


def _split(text):
    import re

    return re.findall(r"[^\x20\x09-\x0d]+", text)


def test_token_files_give_any_sequence_without_a_copy(spark, docs, tmp_path):
    files = tokenfiles.write_tokens(docs, f"file://{tmp_path}", length=64, group=4)
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(bpe.default_tokenizer())
    want = [x for r in sorted(docs.collect(), key=lambda r: (r["doc_id"])) for x in tok.encode(r["text"] or "", add_special_tokens=False).ids + [tokenfiles.END]]
    got = []
    for part, _ in files:
        f = tokenfiles.TokenFile(str(tmp_path / f"seq-{part:06d}.arrows"))
        seqs = [f.sequence(i)[np.array(f.mask(i))] for i in range(len(f))]
        assert not f.sequence(0).flags.owndata and len(f.sequence(len(f) - 1)) == 64
        got += np.concatenate(seqs).tolist()
        with pytest.raises(IndexError):
            f.sequence(len(f))
    assert got == want


def test_decontamination_by_search_of_every_window(spark, docs):
    items = spark.read.parquet(f"{SF}/benchmark.parquet")
    windows = {}
    for r in items.collect():
        w = decontam.words_of((r["text"] or "").encode())
        m = min(10, len(w))
        for i in range(len(w) - m + 1 if m else 0):
            windows.setdefault(tuple(w[i : i + m]), set()).add(r["item_id"])
    sizes = {len(w) for w in windows}
    for limit in (32 << 20, 2000):  # one pass, and blocks of items
        got = {r["doc_id"]: r for r in decontam.find_contamination(docs, items, max_pattern_bytes=limit).collect()}
        for r in docs.collect():
            w = decontam.words_of((r["text"] or "").encode())
            hit, names = set(), set()
            for m in sizes:
                for i in range(len(w) - m + 1):
                    if x := windows.get(tuple(w[i : i + m])):
                        hit.update(range(i, i + m))
                        names |= x
            mine = got[r["doc_id"]]
            assert (mine["n_words"], sum(s["stop"] - s["start"] for s in mine["spans"]), set(mine["items"])) == (len(w), len(hit), names)
    rows = [(1, "x"), (None, "one two three"), (1, "one two three"), (None, "y"), (2, "z")]
    some = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame([(1, "one two three"), (2, "four five six")], "item_id long, text string")
    for limit in (32 << 20, 14):
        left = decontam.drop_contaminated(some, bench, max_pattern_bytes=limit)
        assert sorted(x["text"] for x in left.collect()) == ["x", "y", "z"]


def test_dedup_keeps_one_of_each_group_and_rows_without_id(spark):
    long = " ".join(f"w{i}" for i in range(60))
    rows = [(1, long, "a"), (2, long, "b"), (3, "other words here", "c"), (None, long, "d"), (4, "twice the id", "e"), (4, "twice the id", "e"), (5, None, "f"), (6, "", "g")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, component string")  # a clashing name
    common.ship(spark)
    for most in (1 << 22, 0):
        got = sorted((r["doc_id"] or 0, r["component"]) for r in simhash.keep_one_per_group(docs, max_dropped=most).collect())
        assert got == [(0, "d"), (1, "a"), (3, "c"), (4, "e"), (5, "f")]


@pytest.mark.parametrize(("index", "options"), [(0, {"key_bytes": 4}), (1, {"key_bytes": 5, "long_list": 40}), (2, {"long_list": 8})])
def test_simhash_long_lists_and_other_keys(spark, index, options):
    rng = np.random.default_rng(index)
    base = rng.integers(0, 1 << 63, 6, dtype=np.int64)
    fps = {int(b) ^ sum(1 << int(k) for k in set(rng.integers(40, 62, 2))) for b in base for _ in range(60)} | {int(b) for b in base}
    nodes = spark.createDataFrame([(f, i) for i, f in enumerate(sorted(fps))], "fp long, rep long")
    fp = sorted(fps)
    parent = list(range(len(fp)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(fp)):
        for j in range(i):
            if (fp[i] ^ fp[j]).bit_count() <= 3:
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    from expectra.llm.components import connected_components

    got = {r["node"]: r["component"] for r in connected_components(simhash.near_links(nodes, **options)).collect()}
    assert all(got.get(i, i) == root(i) for i in range(len(fp)))


def test_pages_by_ratios():
    body = "<p>Some text, that is content. And more of it, here and there.</p>" * 3
    cases = {
        '<p data-id="related story">keep</p>': "keep",
        f'<div class="article-header"><h1>T</h1></div>{body}': "T\n" + "\n".join(["Some text, that is content. And more of it, here and there."] * 3),
        '<p title="x>one</p><p>two</p>': "one\ntwo",
        "<p title=don't>one</p>": "one",
        '<div class="no-sidebar"><p>Text, one.</p><p>x</p></div>': "Text, one.\nx",
        '<body><div class=menu><a href=x>a</a></div><div id=w><h1>T</h1><p>Some text, that is content. And more of it, here.</p><ul><li>s</li></ul></div><div><a>l1</a> <a>l2</a></div></body>': "T\nSome text, that is content. And more of it, here.\ns",
        f"<form>{body}</form><aside>x, y.</aside>": "\n".join(["Some text, that is content. And more of it, here and there."] * 3),
    }
    for page, want in cases.items():
        assert webtext.main_text(page) == want, page
    for bad in ('<a x="<' * 30_000, "<div>" * 20_000 + "x", "<!--" * 50_000, "<p title='" * 20_000):
        began = time.monotonic()
        webtext.main_text(bad)
        assert time.monotonic() - began < 5


def test_pages_of_the_table(spark):
    common.ship(spark)
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in webtext.extract(pages).collect()}
    from html.parser import HTMLParser

    class Article(HTMLParser):
        """The given pages' article, read with the standard library's parser."""

        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.inside, self.blocks = False, [[]]

        def handle_starttag(self, tag, _):
            if tag == "article":
                self.inside = True
            if tag in webtext.BLOCK:
                self.blocks.append([])
            if tag == "br":
                self.handle_data(" ")

        def handle_endtag(self, tag):
            if tag in webtext.BLOCK:
                self.blocks.append([])
            if tag == "article":
                self.inside = False

        def handle_data(self, x):
            if self.inside:
                self.blocks[-1].append(x)

    for r in pages.collect():
        p = Article()
        p.feed(r["html"] or "")
        p.close()
        assert got[r["page_id"]] == "\n".join(x for x in (" ".join("".join(b).split()) for b in p.blocks) if x)
    empty = spark.createDataFrame([(1, None, None), (2, "u", ""), (2, "u", "")], "page_id long, url string, html string")
    assert [(r["text"], r["n_chars"]) for r in webtext.extract(empty).collect()] == [("", 0)] * 3
    assert webtext.extract(pages.where("false")).count() == 0


def test_toxicity_neighbours_on_the_table(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    got = {r["doc_id"]: r for r in toxicity.score_toxicity(docs, labels).collect()}
    known = {r["doc_id"]: r["toxic"] for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 5}
    model = toxicity.fit(docs, labels)
    full = np.zeros((len(model.labels), len(model.at)))
    full[:] = model.weights[:, np.arange(len(model.at))]
    for r in docs.collect():
        terms, q = model.vector(Counter(decontam.words_of((r["text"] or "").encode())))
        if len(terms):
            sims = np.sort(full[:, terms] @ q)[::-1][: model.k]
            assert np.allclose(model.nearest((terms, q))[1], sims, atol=1e-5)
        assert 0 <= got[r["doc_id"]]["score"] <= 1 and set(got[r["doc_id"]]["evidence"]) <= set(known)
        assert got[r["doc_id"]]["predicted"] == (got[r["doc_id"]]["score"] >= 0.5)
    assert toxicity.score_toxicity(docs.where("false"), labels).count() == 0


def test_languages_held_out(spark, docs):
    got = {r["doc_id"]: r for r in language.identify(docs).collect()}
    asked = [r for r in docs.collect() if r["lang"] and got[r["doc_id"]]["held_out"] and got[r["doc_id"]]["lang_pred"] != "und"]
    right = sum(got[r["doc_id"]]["lang_pred"] == r["lang"] for r in asked)
    assert len(asked) > 20 and right / len(asked) >= 0.95


def test_ring_places_by_brute_force(spark, docs):
    arcs = sharding.ring(40, 64)
    ids = [r["doc_id"] for r in docs.collect()]
    hashes = {r["doc_id"]: r["h"] for r in docs.select("doc_id", F.expr(f"pmod(xxhash64(doc_id), {sharding.RING}L)").alias("h")).collect()}
    import bisect

    points = [p for p, _ in arcs]
    room = [len(ids) // 40 + (s < len(ids) % 40) for s in range(40)]
    per = {}
    for i in ids:
        per.setdefault(bisect.bisect_left(points, hashes[i]) % len(arcs), []).append(i)
    want = {}
    for arc in range(len(arcs)):
        for i in sorted(per.get(arc, []), key=lambda x: (hashes[x], x)):
            at = arc
            while not room[arcs[at][1]]:
                at = (at + 1) % len(arcs)
            room[arcs[at][1]] -= 1
            want[i] = arcs[at][1]
    got = {r["doc_id"]: r["shard"] for r in sharding.assign_shards(docs).collect()}
    assert got == want


def test_ring_moves_few_rows(spark, docs):
    rows = docs.sparkSession.range(20000).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"))
    a, b = ({r["doc_id"]: r["shard"] for r in sharding.assign_shards(rows, shards=n).collect()} for n in (20, 21))
    moved = sum(a[i] != b[i] for i in a) / len(a)
    assert moved < 0.5  # a modulo would move 95 of 100


def test_pipeline_stages(spark, docs, tmp_path):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    clash = docs.withColumns({n: F.lit(7) for n in ("w", "row", "q", "score", "n_words", "__w", "kept", "fp", "component")})
    q = quality.keep_good(clash, labels)
    assert q.columns == clash.columns
    good = {r["doc_id"] for r in quality.quality(docs, labels).where("kept").collect()}
    assert {r["doc_id"] for r in q.collect()} == good and q.where("score <> 7").isEmpty()
    known = language.keep_known(clash)
    assert known.columns == clash.columns and {r["doc_id"] for r in known.collect()} == {r["doc_id"] for r in language.identify(docs).where("not rejected").collect()}
    one = simhash.keep_one_per_group(clash)
    assert one.columns == clash.columns and {r["doc_id"] for r in one.collect()} == {r["doc_id"] for r in simhash.near_duplicates(docs).where("doc_id = component").collect()}
    clean = decontam.drop_contaminated(clash, spark.read.parquet(f"{SF}/benchmark.parquet"))
    assert clean.columns == clash.columns and 0 < clean.count() < docs.count()
    whole = corpus_pipeline.run(spark, SF)
    rows = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        rows = stage(spark, rows, SF)
    assert sorted(r["doc_id"] for r in whole.collect()) == sorted(r["doc_id"] for r in rows.collect())
    empty = docs.where("false")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0


def test_very_long_text_and_ties(spark):
    common.ship(spark)
    rows = [(1, "word " * 200_000), (2, "word " * 200_000), (3, "x" * 500_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in quality.quality(docs, labels).collect()}
    assert got[1]["n_repeat_words"] == 200_000 and got[1]["base_failed"] and got[3]["n_words"] == 1
    assert {r["doc_id"]: r["component"] for r in simhash.near_duplicates(docs).collect()} == {1: 1, 2: 1, 3: 3}
    assert tokenfiles.round_trip(docs).count() == 3 and sharding.assign_shards(docs, shards=2).count() == 3


def test_scratch_of_the_pipeline_goes(spark):
    root = common.shared_root(spark).replace("file://", "")
    before = set(glob.glob(f"{root}/pipeline-*"))
    corpus_pipeline.run(spark, SF).count()
    left = [x for x in glob.glob(f"{root}/pipeline-*") if x not in before and os.path.isdir(x)]
    assert len(left) == 1
