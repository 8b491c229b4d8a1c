"""The pipeline against a plain version of every stage on a small table."""

import random
from collections import defaultdict

import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from gridloom.llm import bpe, quality_classifier

from .test_operators import prose


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    rng = random.Random(4)
    item = prose(30, 70)
    rows, labels = [], []
    for i in range(160):
        text = prose(80, 500 + i)
        if i % 9 == 0:
            text = " ".join(x.upper() + "!!" for x in text.split())
        rows.append((i, text))
        labels.append((i, 0 if i % 9 == 0 else 1, 0))
    w = rows[10][1].split()
    w[3] = "other"
    rows += [(200, rows[1][1].upper().swapcase()), (201, rows[2][1]), (202, " ".join(w)), (203, prose(20, 71) + " " + item), (204, None), (205, "")]
    rng.shuffle(rows)
    out = tmp_path_factory.mktemp("sf")
    docs = spark.createDataFrame([(i, t, "en", "src", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{out}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{out}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{out}/benchmark.parquet")
    return str(out), dict(rows), item


def test_pipeline(spark, folder):
    path, rows, item = folder
    docs = spark.read.parquet(f"{path}/documents.parquet")
    model = quality_classifier.train(docs, spark.read.parquet(f"{path}/labels.parquet"))
    good = {r["doc_id"] for r in quality_classifier.grade_documents(docs, model).where("keep").collect()}
    assert not any(i in good for i in range(0, 160, 9)) and len(good) > 140
    best = defaultdict(list)
    for i in good:
        best[(rows[i] or "").lower()].append(i)
    kept = {max(v) for v in best.values()}
    shingles = {}
    for i in kept:
        w = (rows[i] or "").lower().split()
        shingles[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    gone = {max(a, b) for a in kept for b in kept if a != b and shingles[a] and 100 * len(shingles[a] & shingles[b]) >= 80 * len(shingles[a] | shingles[b])}
    clean = {i for i in kept - gone if item not in (rows[i] or "")}
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, path).collect()}
    assert set(got) == clean and {1, 2, 203} & set(got) == set()
    tool = Tokenizer.from_file(bpe.default_tokenizer_path())
    assert all(r["ids"] == tool.encode(rows[i] or "", add_special_tokens=False).ids for i, r in got.items())


def test_stages_keep_the_columns_of_documents(spark, folder):
    path, _, _ = folder
    docs = spark.read.parquet(f"{path}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "exact_dedup", "near_dedup", "decontamination", "encoding"]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, path).columns == docs.columns
