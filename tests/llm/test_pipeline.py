from __future__ import annotations

import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
import corpus_pipeline
from llm import langid, packing, registry
from llm.common import table
from tests.llm.helpers import SF, awkward, empty
from tests.llm.test_dedup import ascii_lower, brute_spans
from tests.llm.test_near_copies import brute_near


def brute_kept_texts(rows):
    """Texts after the dedup stages, from plain loops."""
    groups = defaultdict(list)
    for i, t in rows:
        groups[ascii_lower(t)].append(i)
    stay = {max(ids) for ids in groups.values()}
    rows = [(i, t) for i, t in rows if i in stay]
    component = brute_near(rows)
    rows = [(i, t) for i, t in rows if component[i] == i]
    removed = {i: (n, gone) for i, n, gone, _ in brute_spans(rows)}
    first, words = {}, {i: (t or "").encode().split() for i, t in rows}
    for i in sorted(words):
        for j in range(len(words[i]) - 49):
            first.setdefault(tuple(words[i][j : j + 50]), i)
    out = {}
    for i, t in rows:
        if not removed[i][1]:
            out[i] = t
            continue
        gone = [False] * len(words[i])
        for j in range(len(words[i]) - 49):
            if first[tuple(words[i][j : j + 50])] < i:
                gone[j : j + 50] = [True] * 50
        out[i] = b" ".join(w for w, g in zip(words[i], gone, strict=True) if not g).decode()
    return out


def test_pipeline_equals_brute_force(spark):
    docs = table(spark, SF, "documents")
    good = {r["doc_id"] for r in langid.identify(docs).filter("lang_pred <> 'und' AND score >= 0.5").collect()}
    texts = brute_kept_texts([(r["doc_id"], r["text"]) for r in docs.collect() if r["doc_id"] in good])
    want = Counter()
    for i, text in texts.items():
        ids = packing.encode_ids(text, packing.default_tokenizer()) + np.array([packing.END], dtype="<u4").tobytes()
        for k, (start, n) in enumerate(packing.cuts(len(ids) // 4, packing.CAPACITY)):
            want[i, k, start, n, zlib.crc32(ids[4 * start : 4 * (start + n)])] += 1
    got = corpus_pipeline.run(spark, SF).collect()
    assert Counter(tuple(r)[:5] for r in got) == want


def test_stages_keep_columns_and_clean_documents(spark):
    docs = table(spark, SF, "documents")
    assert [name for name, _ in corpus_pipeline.STAGES] == ["language_id", "exact_dedup", "near_dedup", "substring_dedup", "packing"]
    assert corpus_pipeline.ORACLE_SQL is None
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.dtypes == docs.dtypes, name
    assert corpus_pipeline.language_id(spark, docs, SF).count() == docs.count()


def test_stages_take_awkward_and_empty_tables(spark):
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, awkward(spark), SF).count()
        assert stage(spark, empty(spark), SF).count() == 0


def test_stages_keep_every_text_of_shared_and_missing_ids(spark):
    """Each different text comes through the dedup stages exactly once."""
    words = lambda k: " ".join(f"w{k}x{i}" for i in range(70))
    rows = [(5, words(1), "en", "s", 1), (5, words(2), "en", "s", 1), (9, words(1), "en", "s", 1), (None, words(1).upper(), "en", "s", 1), (None, words(3), "en", "s", 1), (9, words(1), "en", "s", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in corpus_pipeline.STAGES[1:4]:
        docs = stage(spark, docs, SF)
        assert sorted(r["text"].lower() for r in docs.collect()) == sorted(map(words, (1, 2, 3))), name


def test_only_the_last_table_is_left(spark):
    from llm.common import shared_dir

    path = corpus_pipeline.run(spark, SF).inputFiles()[0]
    folder = path.removeprefix("file:").lstrip("/").rsplit("/", 2)[0]
    import os

    assert os.listdir(f"/{folder}") == ["4_packing"] and shared_dir(spark)


@pytest.fixture(scope="module")
def long_texts(spark, tmp_path_factory):
    """64 documents of 1 MB in one partition, and pages of the same texts."""
    folder = str(tmp_path_factory.mktemp("long"))
    text = F.expr("array_join(transform(sequence(1, 150000), i -> concat('w', (i * (id + 3)) % 9973)), ' ')")
    docs = spark.range(0, 64, 1, 1).select(F.col("id").alias("doc_id"), text.alias("text"), F.lit("en").alias("lang"), F.lit("s").alias("source"))
    docs.withColumn("n_chars", F.length("text").cast("long")).write.parquet(f"{folder}/documents.parquet")
    pages = spark.read.parquet(f"{folder}/documents.parquet").select(F.col("doc_id").alias("page_id"), F.concat(F.lit("http://a.org/"), "doc_id").alias("url"), F.col("text").alias("html"))
    pages.write.parquet(f"{folder}/pages.parquet")
    return folder


@pytest.mark.parametrize("name", [q for q in registry.queries() if q != "pipeline"])
def test_many_very_long_texts(spark, long_texts, name):
    out = registry.queries()[name](spark, long_texts)
    key = "page_id" if "page_id" in out.columns else "doc_id"
    assert out.select(key).distinct().count() == 64


def test_queries_are_registered_once():
    names = list(__spark_entry__.queries())
    for n in range(1, 11):
        assert sum(x.startswith(f"op{n}_") for x in names) == 1
    assert "pipeline" in names
    assert set(__spark_entry__.oracle_sql()) <= set(names)
