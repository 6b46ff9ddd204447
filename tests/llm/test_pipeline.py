"""The five stages on a small folder: every decision takes effect, edge rows come through."""

import pytest

import corpus_pipeline

ITEM = "A farmer named Otto carried seventeen baskets of ripe pears to the old market square before sunrise and sold every single one of them"
OWN = "Quiet rivers bend around the northern hills while herons wait for the early fishing boats to leave the harbour"
OTHER = "Engineers tested the new bridge with heavy trucks during a windy night and wrote down all measured movements"
ROWS = [(1, OWN + "\n" + OTHER[:60]), (2, OWN + "\n" + OTHER[:60]), (3, None), (4, ""), (5, "Some words before it. " + ITEM + "."), (6, OTHER), (None, "a lonely note without an id but with enough words to be kept")]


def folder(spark, path, rows):
    docs = spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([(0, ITEM)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return str(path)


@pytest.mark.parametrize(("rows", "want"), [(ROWS, {1, 3, 4, 6, None}), ([], set())])
def test_pipeline(spark, tmp_path, rows, want):
    got = corpus_pipeline.run(spark, folder(spark, tmp_path / "t", rows)).collect()
    assert {r["doc_id"] for r in got} == want
    tokens = {}
    for r in got:
        tokens.setdefault((r["doc_id"], r["doc_tokens"]), []).append((r["start"], r["length"]))
    for (_, n), pieces in tokens.items():
        assert sum(length for _, length in pieces) == n
    assert not rows or tokens[(3, 1)] == [(0, 1)]
