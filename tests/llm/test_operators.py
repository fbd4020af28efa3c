"""Operators on small tables: nulls, empty tables, repeats, brute force."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from expectra.llm import bpe, common, decontam, language, maxent, quality, sharding, simhash, tokenfiles, toxicity, webtext

ROWS = [
    (1, "The quick brown fox jumps over the lazy dog and then it runs far away from here. " * 8, "en", "s"),
    (2, None, None, None), (3, "", "en", "s"), (4, "a b a b a b a b", "de", "s"), (4, "a b a b a b a b", "de", "s"),
    (5, "Ünïcode wörds\n\nline\nline\n#1 $ % <|endoftext|> \t x", "fr", "t"), (6, "aaaa " * 3000, "en", "t"),
    (7, "The quick brown fox jumps over the lazy dog and then it runs far away from here. " * 8 + "x", "en", "s"),
]
SCHEMA = "doc_id long, text string, lang string, source string"


@pytest.fixture(scope="module", params=[True, False], ids=["rows", "empty"])
def docs(request, spark):
    common.ship(spark)
    return spark.createDataFrame(ROWS if request.param else [], SCHEMA)


def _n(docs):
    return docs.count()


def test_decontamination(spark, docs):
    items = spark.createDataFrame([(1, "fox JUMPS over the lazy dog and then it runs far"), (2, None), (3, "wörds")], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontam.contamination_digest(decontam.find_contamination(docs, items)).collect()}
    if _n(docs):
        assert got[1]["n_hit"] == 8 * 11 and got[1]["n_items"] == 1 and got[5]["n_hit"] == 1 and not got[2]["contaminated"]
        assert got[2]["items_sha256"] == hashlib.sha256(b"").hexdigest()
    assert {r["doc_id"] for r in decontam.drop_contaminated(docs, items).collect()} == set(got) - {1, 5, 7}


def test_maxent_base(docs):
    got = maxent.score(docs).collect()
    assert len(got) == _n(docs)
    if got:
        text = {r[0]: re.sub("[A-Z]", lambda m: m[0].lower(), r[1] or "") for r in ROWS}
        split = lambda t: re.findall(r"[^\x20\x09-\x0d]+", t) + ["\n"]
        c = Counter(w for r in ROWS if zlib.crc32(str(r[0]).encode()) % 10 for w in split(text[r[0]]))
        n, v = sum(c.values()), len(c)
        for r in got:
            want = sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in split(text[r["doc_id"]]))
            assert r["base_score"] == pytest.approx(want) and math.isfinite(r["score"])


def test_token_files(docs):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(bpe.default_tokenizer())
    got = sorted((r["start"], r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in tokenfiles.round_trip(docs).collect())
    assert len(got) == _n(docs)
    text, at = {r[0]: r[1] or "" for r in ROWS}, 0
    for start, i, n, crc in got:
        ids = tok.encode(text[i], add_special_tokens=False).ids + [2]
        assert (start, n, crc) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += n
    assert [g[1] for g in got] == sorted(g[1] for g in got)


def test_simhash_brute_force(docs):
    got = simhash.near_duplicates(docs).collect()
    fp = {i: simhash.fingerprint((t or "").encode()) for i, t, _, _ in ROWS} if got else {}
    comp = {i: i for i in fp}
    for _ in fp:
        for a in fp:
            for b in fp:
                if (fp[a] ^ fp[b]).bit_count() <= 3:
                    comp[a] = min(comp[a], comp[b])
    assert len(got) == _n(docs)
    assert {r["doc_id"]: r["component"] for r in got} == comp


def test_bpe(docs):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(bpe.default_tokenizer())
    text = {r[0]: r[1] or "" for r in ROWS}
    got = bpe.bpe_round_trip(docs).collect()
    assert len(got) == _n(docs)
    for r in got:
        ids = tok.encode(text[r["doc_id"]], add_special_tokens=False).ids
        assert list(r["ids"]) == ids
        assert r["decoded_sha256"] == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_quality(spark, docs):
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in quality.quality(docs, labels).collect()}
    for i, t, _, _ in ROWS if got else []:
        w = re.findall(r"[^\x20\x09-\x0d]+", t or "")
        grams = Counter(zip(w, w[1:], w[2:]))
        hit = {k for j in range(len(w) - 2) if grams[tuple(w[j : j + 3])] > 1 for k in (j, j + 1, j + 2)}
        lines = [x for x in (t or "").split("\n") if x.split()]
        assert (got[i]["n_words"], got[i]["n_repeat_words"], got[i]["n_dup_lines"]) == (len(w), len(hit), len(lines) - len(set(lines)))
        assert got[i]["n_symbols"] == sum(c in "#*$%&|<>" for c in t or "") and got[i]["word_chars"] == sum(map(len, w))


def test_html():
    page = "<html><head><title>t</title></head><body><nav>menu</nav><script>x='</p>'</script><article><h1>A &amp; B</h1><p>one<b> two <br><p>three<div class='comments'>bad</div></article><footer>f"
    assert webtext.main_text(page) == "A & B\none two\nthree"
    assert webtext.main_text("") == "" and webtext.main_text("<!-- open") == "" and webtext.main_text("<p") == ""


def test_sharding(docs):
    got = sharding.assign_shards(docs, shards=3).collect()
    assert len(got) == _n(docs)
    per = {}
    for r in got:
        per.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in per.values())
    assert not got or max(map(len, per.values())) - min(len(per.get(s, [])) for s in range(3)) <= 1


def test_nearest_is_exact():
    rng = np.random.default_rng(0)
    rows = [((" ".join(rng.choice([f"w{i}" for i in range(40)], 6)) + (" bad worse" if y else "")).encode(), y) for y in [0, 1] * 150]
    m = toxicity.Neighbours(rows, k=7)
    v = m.vector(Counter({b"bad": 2, b"worse": 1}))
    ids, sims = m.nearest(v)
    full = m.weights[:, v[0]] @ v[1]
    assert np.allclose(np.sort(full)[::-1][:7], sims)
    assert m.score(b"bad worse") > 0.5 > m.score(b"") and toxicity.Neighbours([]).score(b"x") == 0


def test_language_and_toxicity_tables(spark, docs):
    labels = spark.createDataFrame([(1, 1, 0), (4, 1, 1)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in language.identify(docs).collect()}
    assert not got or (got[2]["lang_pred"] == got[3]["lang_pred"] == "und" and all(0 <= r["score"] <= 1 for r in got.values()))
    assert toxicity.score_toxicity(docs, labels).count() == _n(docs)


def test_bpe_memory_of_units_and_pairs_is_small():
    """A worker held up to 600,000 units and a million pairs."""
    c = bpe.BpeCodec()
    texts = [" ".join(f"w{i * 7919 + k}x{k}" for k in range(300)) for i in range(900)]
    got = [c.encode(t) for t in texts]
    assert len(c.units) <= 150_000 and len(c.units.older) <= 150_000 and len(c.encoder.known) <= 1 << 18
    assert [c.encode(t) for t in texts[:5]] == got[:5] == [bpe.BpeCodec(remember=10).encode(t) for t in texts[:5]]


def test_quality_buckets_need_no_division(spark):
    """A power of two takes the low bits, which is the same bucket; last letters are cut off once a word."""
    from pyspark.sql import functions as F

    rows = spark.createDataFrame([(h, ["ab", "c", "é"]) for h in (-(2**63), -5, 0, 7, 2**63 - 1)], "h long, w array<string>")
    got = rows.select("h", quality._bucket(F.col("h"), 16384).alias("a"), quality._bucket(F.col("h"), 1000).alias("b"), quality._lasts(F.col("w")).alias("l"))
    assert all((r["a"], r["b"], r["l"]) == (r["h"] % 16384, r["h"] % 1000, ["b", "c", "é"]) for r in got.collect())
