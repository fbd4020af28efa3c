"""The operators do the whole job: no result depends on a fixed size or on the partitions of the input."""

import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from expectra.llm import common, language, maxent, sharding, toxicity


def _texts(spark, texts):
    common.ship(spark)
    ids = [i for i in range(20 * len(texts) + 100) if zlib.crc32(str(i).encode()) % 10]
    return spark.createDataFrame(list(zip(ids, texts)), "doc_id long, text string")


def test_maxent_does_not_depend_on_partitions(spark):
    docs = _texts(spark, [" ".join(f"w{(7 * i * j) % 31} v{i % 5}" for j in range(40)) for i in range(60)])
    one, many = ({r["doc_id"]: r["score"] for r in maxent.score(docs.repartition(n, "doc_id")).collect()} for n in (1, 7))
    assert all(abs(one[i] - many[i]) < 1e-3 for i in one)


def test_maxent_learns_the_order_of_all_words(spark, monkeypatch):
    monkeypatch.setattr(maxent, "HEAD", 1000)  # so that the later words are not even common
    pairs = " ".join(f"x{i} y{i}" for i in range(1500))
    same, other = "x900 y900", "x900 y1300"
    docs = _texts(spark, [pairs] * 30)
    asked = spark.createDataFrame([(i, t) for i, t in zip((x for x in range(10**6, 10**6 + 99) if zlib.crc32(str(x).encode()) % 10 == 0), (same, other))], docs.schema)
    got = {r["doc_id"]: r["score"] for r in maxent.score(docs.unionByName(asked)).where(F.col("doc_id") >= 10**6).collect()}
    first, second = (got[i] for i in sorted(got))
    assert first > second + 0.1
    assert maxent.Layout.of(0, 10**7).bits > maxent.Layout.of(0, 10**4).bits


def test_toxicity_uses_all_words_and_class_counts():
    rows = [(f"bad alpha beta gamma {i}".encode(), 1) for i in range(20)] + [(f"bad delta epsilon zeta {i}".encode(), 0) for i in range(20)]
    m = toxicity.Neighbours(rows, k=7)
    assert len(m.at) == 8 + 20 - 1 and m.score(b"bad alpha beta gamma") > 0.5 > m.score(b"bad delta epsilon zeta")
    rare = toxicity.Neighbours(rows, k=40, totals={0: 9800, 1: 200})
    assert rare.score(b"bad") < 0.1 and abs(rare.score(b"") - 200 / 10001) < 1e-9


def test_language_rejects_long_texts_of_unknown_scripts():
    rng = random.Random(5)
    word = lambda lo, hi: "".join(chr(rng.randint(lo, hi)) for _ in range(rng.randint(3, 8)))
    vocabulary = {lang: [word(97, 122) for _ in range(400)] for lang in "abcd"}
    text = lambda lang, n: " ".join(rng.choices(vocabulary[lang], k=n))
    model = language.train([(lang, text(lang, 30 + 10 * i)) for lang in vocabulary for i in range(40)])
    for n in (20, 200, 1000):
        assert all(model.predict(text(lang, n))[::2] == (lang, False) for lang in vocabulary)
        assert all(model.predict(" ".join(word(*script) for _ in range(n)))[2] for script in ((0x430, 0x44F), (0x3B1, 0x3C9), (0x4E00, 0x9000), (97, 122)))


def test_language_fits_all_languages(spark):
    ids = [i for i in range(400) if zlib.crc32(str(i).encode()) % 3 != 1][:140]
    docs = spark.createDataFrame([(i, f"words of a text number {i}", f"l{n % 70}") for n, i in enumerate(ids)], "doc_id long, text string, lang string")
    assert set(language.fit(docs).langs) == {f"l{n}" for n in range(70)}


def test_sharding_searches_the_fullest_bucket():
    arcs = sharding.ring(1000, 64)
    first, fullest = sharding.buckets(arcs)
    assert fullest > 24 and sum(y - x for x, y in zip(first, first[1:] + [len(arcs)])) == len(arcs)
    for p, _ in arcs:  # the last hash before or at each point is found within the look-ahead
        start = first[p // (sharding.RING // sharding.BUCKETS)]
        assert any(arcs[start + k][0] >= p for k in range(fullest + 1) if start + k < len(arcs))


def test_maxent_sends_a_bounded_model_however_many_words():
    for types in (0, 10**3, 10**6, 10**8, 10**11, 10**14):
        layout = maxent.Layout.of(maxent.HEAD, types)
        assert 32**layout.common >= maxent.HEAD and 32**layout.rare <= 32**maxent.DEEPEST
        assert all(layout.nodes(k) * layout.band(k) <= 1 << maxent.MOST for k in range(layout.levels))


def test_maxent_model_survives_sending():
    rows = (1 << 20) // maxent.CLASSES + 3  # more than one block
    w = np.random.default_rng(1).normal(size=(rows, maxent.CLASSES)).astype(np.float16).astype(np.float32)
    got, bias = maxent.unpack(maxent.pack(w, [w[:1]]))
    assert np.array_equal(got, w) and np.array_equal(bias[0], w[:1])


def test_maxent_trains_until_its_counts_fit(spark, monkeypatch):
    """Features that overlap must be updated by what the whole model expects, not by the biases' expectations alone."""
    texts = [" ".join(f"w{(7 * i * j) % 31} v{i % 5}" for j in range(40)).encode() for i in range(60)]
    head = maxent.Head({f"w{i}".encode(): i + 1 for i in range(31)})
    layout, slots = maxent.Layout.of(0, 40), np.zeros(1024)
    slots[:34] = 2400, 60, 0, *[77] * 31
    plan = maxent.Decisions(slots)
    upper = plan.size.reshape(33, 32)
    assert np.allclose((0.5**upper).sum(1), 1)  # the shares of a node's digits sum to one
    codes = maxent.encode(texts, head)[0]
    common.ship(spark)
    coded = spark.createDataFrame([(bytearray(x),) for x in codes], "codes binary").repartition(3)

    def whole(run):
        return maxent._sums(coded, run, 2, layout.start(layout.levels) * 32)

    counts, missed = whole(maxent._observe(layout)), []
    for rounds in (0, 1, 2):
        monkeypatch.setattr(maxent, "ROUNDS", rounds)
        w, bias = maxent.fit(coded, layout, plan)
        expected = whole(maxent._expect(layout, plan, spark.sparkContext.broadcast(maxent.pack(w, bias))))
        missed.append(maxent.update(layout, plan, w, bias, counts, expected, 0.0))
    assert missed[0] > 1.1 * missed[1] and missed[1] > missed[2]


def test_maxent_fits_without_whole_tables_of_sums_on_the_driver(spark):
    import tracemalloc

    layout, slots = maxent.Layout.of(0, 1 << maxent.MOST + 1), np.zeros(1024)
    slots[:3], slots[3:34] = (0, 60, 0), 77
    head = maxent.Head({f"w{i}".encode(): i + 1 for i in range(31)})
    common.ship(spark)
    codes = maxent.encode([" ".join(f"w{(7 * i * j) % 31} v{i * j}" for j in range(40)).encode() for i in range(60)], head)[0]
    coded = spark.createDataFrame([(bytearray(x),) for x in codes], "codes binary").repartition(3)
    tracemalloc.start()
    try:
        maxent.fit(coded, layout, maxent.Decisions(slots))
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert layout.bits == maxent.MOST and peak < 4 * layout.start(layout.levels) * maxent.CLASSES  # one table of sums in single precision


def test_maxent_counts_words_as_its_sums_of_blocks(spark, monkeypatch):
    monkeypatch.setattr(maxent, "HELD", 3)
    got = {r["w"]: r["c"] for r in maxent.count_tokens(_texts(spark, ["B a\tb  Ä", None, "", "a\u00a0a \x0b a"])).collect()}
    assert got == {"a": 2, "b": 2, "Ä": 1, "a\u00a0a": 1, "\n": 4}
    sums = np.arange(2 * maxent.BLOCK * 32, dtype="<f4").reshape(-1, 32)
    kept = maxent.Sums({at * 32: zlib.compress(sums[at : at + maxent.BLOCK].tobytes()) for at in (0, maxent.BLOCK)})
    for rows in (slice(5, 9), slice(maxent.BLOCK, 2 * maxent.BLOCK)):
        assert np.array_equal(kept[rows], sums[rows])
    assert not kept[2 * maxent.BLOCK : 2 * maxent.BLOCK + 7].any() and np.allclose(maxent._digits(kept, 0, 4, maxent.BLOCK // 2) * 4, sums.reshape(4, -1, 32).sum(1, dtype=float))
