"""The pipeline's stages against brute force on a small corpus, and the registry."""

import random

import pytest
from pyspark.sql import functions as F

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from uniqwin.llm import registry  # noqa: E402

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def tables(spark, folder):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7)))
    item = " ".join(word() for _ in range(30))
    texts = {i: " ".join(word() for _ in range(rng.randint(30, 90))) for i in range(200)}
    toxic = {i for i in range(0, 200, 10)}
    for i in toxic:
        words = texts[i].split()
        words[3:3] = ["idiot", "moron", "scum"]
        texts[i] = " ".join(words)
    texts[200] = texts[1]
    texts[201] = "  " + texts[2]
    near = texts[3].split()
    texts[202] = " ".join(near + ["extra"])
    texts[203] = "before it " + item + " after it"
    texts[204], texts[205] = None, ""
    rows = [(i, t, "en", "s", len(t or "")) for i, t in texts.items()]
    rng.shuffle(rows)
    spark.createDataFrame(rows, DOCS).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i in toxic)) for i in range(0, 200)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return set(texts), toxic


def test_stages(spark, tmp_path):
    ids, toxic = tables(spark, str(tmp_path))
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    left = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, str(tmp_path))
        docs.write.parquet(f"{tmp_path}/out{k}")
        docs = spark.read.parquet(f"{tmp_path}/out{k}")
        left.append({r["doc_id"] for r in docs.select("doc_id").collect()})
        if k < 4:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert left[0] == ids - toxic
    assert left[1] == left[0] - {200, 2, 205}  # the longer original stays; null and empty are equal
    assert left[2] == left[1] - {202}
    assert left[3] == left[2] - {203}
    assert left[4] == left[3]
    run = corpus_pipeline.run(spark, str(tmp_path))
    assert sorted((r["doc_id"], r["ids_sha256"]) for r in run.collect()) == sorted((r["doc_id"], r["ids_sha256"]) for r in docs.collect())


def test_registry():
    names = registry.queries()
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11))
    assert set(registry.oracle_sql()) <= set(names)


def test_empty_corpus(spark, tmp_path):
    spark.createDataFrame([], DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
    for name, query in registry.queries().items():
        if not name.startswith("op2"):
            assert query(spark, str(tmp_path)).count() == 0, name
