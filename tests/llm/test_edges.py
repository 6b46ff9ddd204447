"""Nulls, empty and repeated rows, ties, empty tables and extra columns in every operator."""

import numpy as np
from trimclust import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from trimclust.llm import balltree, lines, ngram_join, packing, quality, secrets, sharding, suffixes, templates, tokenfile

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
LONG = " ".join(f"word{i % 977}x{i}" for i in range(9000))
PASSAGE = " ".join(f"alpha{i} beta{i * 7}" for i in range(40))
#: Names that operators use themselves, to clash with.
CLASH = ("_rk", "row_key", "part", "slot", "shard", "n", "key", "_line", "score", "start")


@pytest.fixture(scope="module")
def docs(spark):
    rows = [
        (1, PASSAGE + "\nsecond line of the first text goes here", "a"), (2, PASSAGE, "a"), (2, PASSAGE, "a"), (3, None, "a"), (4, "", None), (None, "an orphan text with token = abcdef123", "b"),
        (5, "one", "b"), (6, "two words", "b"), (7, LONG, "c"), (8, LONG + " and a changed end", "c"), (9, "\n\n \n", "c"), (10, "naïve café 漢字 🎉 😀 end", "d"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for c in CLASH:
        df = df.withColumn(c, F.lit("clash"))
    return df


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def test_sharding(docs, empty):
    got = sharding.place(docs, [f"s{i}" for i in range(5)], key="source", id_col="doc_id", slots=101)
    assert got.count() == docs.count() and got.where("shard is null").count() == 0
    assert sharding.place(empty, ["a", "b"], key="source", id_col="doc_id", slots=101).count() == 0


def test_sharding_table():
    names = [f"s{i}" for i in range(10)]
    before = sharding.fill_table(names, 1009)
    share = np.bincount(before)
    assert share.max() - share.min() <= 1
    after = sharding.fill_table(names[:-1], 1009)
    assert 0.09 < sharding.moved(before, after, names, names[:-1]) < 0.35
    heavy = np.bincount(sharding.fill_table(names, 1009, {"s0": 3}))
    assert heavy[0] > 2.5 * heavy[1:].mean()
    with pytest.raises(ValueError):
        sharding.fill_table(names, 1000)


def test_quality(docs, empty, spark):
    labels = spark.createDataFrame([(1, 1), (2, 0), (2, 1), (None, 1), (7, None)], "doc_id long, quality int")
    model = quality.fit(docs, labels)
    got = quality.score(docs, model)
    assert got.count() == docs.count() and got.where("score is null or score < 0 or score > 1").count() == 0
    assert quality.keep_good(docs, model).columns == docs.columns
    blank = quality.fit(empty, labels)
    assert quality.score(empty, blank).count() == 0


def test_tokenfile(docs, empty):
    got = {(r["start"]): r for r in tokenfile.roundtrip(docs, PATH).collect()}
    assert len(got) == docs.count()  # starts differ, since each document has its end id
    total = sum(r["n_tokens"] for r in got.values())
    assert sorted(s + got[s]["n_tokens"] for s in got) == [*sorted(got)[1:], total]
    assert tokenfile.roundtrip(empty, PATH).count() == 0


@pytest.mark.parametrize("bits", [False, True])
def test_planes(bits):
    rng = np.random.default_rng(0)
    for n in (0, 1, 7, 8, 9, 1000, 70_000):
        ids = rng.integers(0, 2**32, n, dtype=np.uint32) if n % 2 else rng.integers(0, 50_257, n, dtype=np.uint32)
        blob = tokenfile.encode_chunk(ids, bits, block_ids=1 << 12)
        assert (tokenfile.decode_chunk(blob) == ids).all()
        if n > 1 << 13:
            assert (tokenfile.decode_chunk(blob, 1, 1) == ids[1 << 12 : 1 << 13]).all()
    with pytest.raises(ValueError):
        tokenfile.decode_chunk(b"x" * 64)


def test_packing(docs, empty):
    got = packing.pack(docs, PATH, window=64).collect()
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for pieces in by.values():
        at = 0
        for o, n in sorted(pieces):
            assert o == at
            at += n
        assert at <= 64
    assert sum(r["length"] for r in got) == sum({(r["doc_id"], r["doc_tokens"]): r["doc_tokens"] * (2 if r["doc_id"] == 2 else 1) for r in got}.values())
    assert packing.pack(empty, PATH).count() == 0


def test_best_fill_is_best():
    rng = np.random.default_rng(3)
    for _ in range(200):
        counts = {int(k): int(rng.integers(1, 4)) for k in rng.integers(1, 30, rng.integers(1, 6))}
        cap = int(rng.integers(1, 60))
        reach = {0}
        for k, c in counts.items():
            reach = {s + k * i for s in reach for i in range(c + 1) if s + k * i <= cap}
        got = packing.best_fill(sorted(counts, reverse=True), counts, cap)
        assert sum(k * m for k, m in got) == max(reach) and all(m <= counts[k] for k, m in got)


def test_balltree(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(v) for v in rng.normal(size=6)]) for i in range(300)] + [(i, [0.5] * 6) for i in range(300, 340)]
    rows += [(900, None), (901, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (902, [float("nan")] * 6), (903, [float("inf")] * 6), (904, []), (905, [1.0, 2.0]), (None, [0.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("items", F.lit("clash"))
    got = balltree.top_k(df, df.where("vec_id % 20 = 0"), k=5).collect()
    x = {i: np.floor(256 * np.array(v)) for i, v in rows[:340]}
    for q in range(0, 340, 20):
        best = sorted(((-float(x[q] @ v), i) for i, v in x.items() if i != q))[:5]
        mine = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q)
        assert mine == [(n + 1, i, int(-s)) for n, (s, i) in enumerate(best)]
    assert balltree.top_k(df.limit(0), df.limit(0)).count() == 0


def test_balltree_large_values():
    a = np.array([[2.0**40, 3.0]])
    assert balltree._exact_product(a, a)[0, 0] == min(2**80 + 9, 2**63 - 1)


def test_secrets(docs, empty):
    got = secrets.report(docs).collect()
    assert len(got) == docs.count()
    orphan = next(r for r in got if r["doc_id"] is None)
    assert orphan["n_assign"] == 1 and orphan["spans"].startswith("assign:")
    assert secrets.report(empty).count() == 0


def test_secrets_behind_names_and_in_paths(spark):
    rng = np.random.default_rng(11)
    letters = np.array(list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"))
    upper = np.array(list("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"))
    rows, want = [], {}
    for i in range(240):
        # the digits at the end keep each token in its encoding
        t = "".join(rng.choice(upper, 34)) + "089" if i % 3 == 2 else "".join(rng.choice(letters, 33)) + "aZ7"
        x = ("AUTH_KEY=", "https://host.example/some/longer/path/of/folders/", "value ")[i % 3]
        rows.append((i, f"see {x}{t} here"))
        want[i] = f"random:{4 + len(x)}:{4 + len(x) + len(t)}"
    got = {x["doc_id"]: x["spans"] for x in secrets.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for kind in (0, 1, 2):
        assert sum(got[i] == want[i] for i in range(kind, 240, 3)) >= 60


def test_secrets_find_random_tokens(spark):
    import random

    r = random.Random(4)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    rows = [(i, f"key 🎉 {''.join(r.choice(alphabet) for _ in range(64))} end") for i in range(80)]
    rows += [(1000 + i, "AaAaAaAaAaAa1111AaAaAaAaAaAa1111AaAaAaAaAaAa1111AaAaAaAaAaAa1111") for i in range(80)]
    got = {x["doc_id"]: x["spans"] for x in secrets.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    found = sum("random:6:70" in got[i] for i in range(80))
    assert found >= 70 and not any(got[1000 + i] for i in range(80))


def test_templates(docs, empty, spark):
    bench = spark.createDataFrame([(1, PASSAGE), (2, None), (3, "too short"), (None, "")], "item_id long, text string")
    got = sorted({(r["doc_id"], r["item_id"]) for r in templates.contaminated(docs, bench).collect()})
    assert got == [(1, 1), (2, 1)]
    assert templates.contaminated(empty, bench).count() == 0
    assert templates.contaminated(docs, bench.limit(0)).count() == 0


def test_templates_slots(spark):
    bench = spark.createDataFrame([(1, "If the farmer Alice sells 12 apples for 30 dollars each then how much money does Alice have after she sells 12 more apples today")], "item_id long, text string")
    make = "If the farmer {} sells {} apples for 45 dollars each then how much money does {} have after she sells {} more apples today".format
    rows = [(10, make("Betty", 17, "Betty", 17)), (11, make("Betty", 17, "Carol", 18)), (12, "nothing of the kind is in this text at all")]
    got = {r["doc_id"]: r["kind"] for r in templates.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), bench).collect()}
    assert got == {10: "reparameterised"}


def test_ngram_join(docs, empty):
    got = {(r["doc_id"], r["n_shingles"]): r["component_id"] for r in ngram_join.ngram_join(docs).documents.collect()}
    assert got[(7, 8996)] == 7 and got[(8, 9000)] == 7
    assert got[(3, 0)] == 3 and got[(4, 0)] == 4 and got[(5, 1)] == 5
    assert {v for (d, _), v in got.items() if d in (1, 2)} == {1}
    assert ngram_join.ngram_join(empty).documents.count() == 0
    kept = ngram_join.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted(r["doc_id"] or -1 for r in kept.select("doc_id").collect()) == [-1, 1, 3, 4, 5, 6, 7, 9, 10]


def test_passages(docs, empty):
    got = {(r["doc_id"], r["start_word"], r["end_word"]) for r in suffixes.repeated_passages(docs).collect()}
    assert (1, 0, 80) in got and (2, 0, 80) in got and (7, 0, 9000) in got and (8, 0, 9000) in got
    assert {d for d, _, _ in got} == {1, 2, 7, 8}
    assert suffixes.repeated_passages(empty).count() == 0


def test_line_dedup(docs, empty):
    got = lines.line_dedup(docs)
    out = got.documents
    assert out.count() == docs.count() and out.columns[: len(docs.columns)] == docs.columns
    rows = {r["doc_id"]: r for r in out.collect()}
    assert rows[1]["text"] == PASSAGE + "\nsecond line of the first text goes here"
    assert rows[2]["text"] == "" and rows[2]["_n_dropped"] == 1
    assert rows[3]["text"] is None and rows[4]["text"] == "" and rows[9]["text"] == "\n\n \n"
    assert lines.line_dedup(empty).documents.count() == 0
