"""The pipeline's stages, each against plain code on its own input."""

from graphsieve.llm import quality
from graphsieve.llm.util import stored

from tests.llm.test_jaccard import brute as components
from tests.llm.test_suffix_dedup import brute as repeats
from tests.llm.test_text_ops import base_spans


def test_stages(spark, data):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{data}/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in p.STAGES:
        before = docs.collect()
        docs = stored(stage(spark, docs, data))
        after = docs.collect()
        kept[name] = len(after)
        if name != "packing":
            assert docs.columns == columns
        if name == "quality":
            model = quality.train(spark.read.parquet(f"{data}/documents.parquet"), spark.read.parquet(f"{data}/labels.parquet"))
            scores = model.score([r["text"] for r in before])
            assert {r["doc_id"] for r in after} == {r["doc_id"] for r, s in zip(before, scores) if s >= 0.3}
        elif name == "near":
            comp = components([(r["doc_id"], r["text"]) for r in before])
            assert {r["doc_id"] for r in after} == {d for d, (_, c) in comp.items() if d == c}
        elif name == "repeats":
            gone = repeats([(r["doc_id"], r["text"]) for r in before])
            for r in after:
                n, removed, n_spans, _ = gone[r["doc_id"]]
                assert 0 <= len(r["text"].encode()) - (n - removed) <= 6 * n_spans
                assert r["n_chars"] == len(r["text"])
        elif name == "secrets":
            assert len(after) == len(before) and not any(base_spans(r["text"].replace("[SECRET]", " ")) for r in after)
        else:
            assert {r["doc_id"] for r in after} == {r["doc_id"] for r in before}
    assert kept["quality"] > kept["near"] == kept["repeats"]
    assert p.run(spark, data).columns == docs.columns


def test_odd_rows(spark, tmp_path):
    """Nulls in any column, empty and repeated rows, columns with clashing names; and an empty table."""
    import corpus_pipeline as p

    from pyspark.sql import functions as F

    labels = [(i, i % 2, 0) for i in range(40)]
    text = lambda i: f"plain line number {i} with some words\nand another one of it" if i % 2 else "### $$$ !!! %%%"
    rows = [(i, text(i), "en", f"s{i}", 5, "k", 1, 2) for i in range(40)] + [(None, "no id here at all", None, None, None, None, None, None), (50, None, None, None, None, None, None, None), (51, "", "en", "s", 0, "", None, None)]
    rows += [rows[1], (52, "password = hunter2222 in a plain line", None, None, 3, None, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int, key string, component long, lo long")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    for part in (docs, docs.limit(0)):
        now = part
        for name, stage in p.STAGES:
            now = stored(stage(spark, now, str(tmp_path)))
            assert name == "packing" or now.columns == docs.columns
            if name == "secrets" and part is docs:
                assert not now.where(F.col("text").contains("hunter2222")).count()
        assert part is docs or now.count() == 0


def test_run_leaves_one_table(spark, data):
    """Tables of finished stages are deleted, those of other queries stay."""
    import os

    import corpus_pipeline as p
    from graphsieve.llm import util

    mine = stored(spark.range(3).toDF("id"))
    before = util.stored_count()
    assert p.run(spark, data).count() > 0
    assert util.stored_count() - before == 1 and mine.count() == 3
    assert all(os.path.isdir(at.removeprefix("file:")) for at in util._STORED[before:])
