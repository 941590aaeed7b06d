"""The pipeline's stages on planted cases."""

import pytest
from edge import PASSAGE, documents

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def prose(seed, n=120):
    import random

    r = random.Random(seed)
    return " ".join("".join(r.choice("bcdfghklmnprst") + r.choice("aeiou") for _ in range(r.randint(1, 4))) for _ in range(n))


def test_stages(spark, tmp_path):
    item = prose("item", 30)
    base = prose(1, 400)
    rows = [
        (1, base, "en"), (2, base, "en"), (3, " ".join(base.split()[:-1] + ["changed"]), "en"), (4, prose(4), "en"), (5, f"{prose(5, 10)}\n{PASSAGE}", "en"), (6, f"{prose(6, 10)}\n{PASSAGE}", "en"),
        (7, item + " " + prose(7, 50), "en"), (8, item + " " + prose(8, 3000), "en"), (9, "123 --- 456", "en"), (10, None, "en"), (11, prose(11), "en"), (None, prose(12), "en"),
    ]
    sf = str(tmp_path)
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    documents(spark, rows).write.parquet(f"{sf}/documents.parquet")
    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), {}
    columns = docs.columns
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(f"{sf}/{i}")
        docs = spark.read.parquet(f"{sf}/{i}")
        if name != "packing":
            assert docs.columns == columns
            seen[name] = {r.doc_id: r.text for r in docs.collect()}
    assert set(seen["language_id"]) == {1, 2, 3, 4, 5, 6, 7, 8, 11, None}
    assert seen["line_dedup"][2] == "" and seen["line_dedup"][6] == prose(6, 10) and seen["line_dedup"][5] == rows[4][1] and seen["line_dedup"][8] == rows[7][1]
    assert {1, 4, 5, 6, 7, 8, 11, None} <= set(seen["near_dedup"]) and 3 not in seen["near_dedup"]
    assert 7 not in seen["decontamination"] and 8 in seen["decontamination"]
    assert {r.doc_id for r in docs.collect()} == set(seen["decontamination"])
    assert corpus_pipeline.run(spark, sf).count() == docs.count()
