"""The pipeline against a plain version, and the corpus queries against their SQL."""

from __future__ import annotations

import os
import random
import re

import duckdb
import pytest
from test_operators import plain_components, plain_quality
from test_workloads import rows as comparable

import __spark_entry__ as entry
import brute
import corpus_pipeline
from pcgrid.llm import oracle, queries


@pytest.mark.parametrize("name", list(oracle.oracle_sql()))
def test_query_equals_sql(spark, small, name):
    c = duckdb.connect()
    for t in os.listdir(small):
        c.sql(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM read_parquet('{small}/{t}')")
    assert comparable(queries.queries()[name](spark, small).toPandas()) == comparable(c.sql(oracle.oracle_sql()[name]).df())


def test_pipeline_equals_plain_version(spark, small):
    docs = [(r["doc_id"], r["text"] or "") for r in spark.read.parquet(f"{small}/documents.parquet").collect()]
    docs = [d for d in docs if not plain_quality(d[1])["base_failed"]]
    best: dict[str, tuple] = {}
    for d in docs:
        key = re.sub(r"[\x20\x09-\x0D]", "", d[1])
        if key not in best or (-len(d[1]), d[0]) < (-len(best[key][1]), best[key][0]):
            best[key] = d
    docs = list(best.values())
    found = plain_components(docs, width=5, percent=80)
    docs = [d for d in docs if found[d[0]][1] == d[0]]
    got = corpus_pipeline.run(spark, small).collect()
    assert sorted(r["doc_id"] for r in got) == sorted(d[0] for d in docs)
    text = dict(docs)
    for r in got:
        assert r["text"] == brute.redacted(text[r["doc_id"]]) and r["n_chars"] == len(r["text"])
        assert r["n_tokens"] == len(re.findall(r"[^\x20\x09-\x0D]+", r["text"])) <= r["bucket_len"]


def test_near_duplicates_share_five_word_shingles(spark, table):
    def shingles(text, k):
        w = text.split()
        return {tuple(w[i:i + k]) for i in range(len(w) - k + 1)}

    def alike(a, b, k):
        x, y = shingles(a, k), shingles(b, k)
        return len(x & y) / len(x | y)

    base, more = (" ".join(f"{p}{i}" for i in range(n)) for p, n in (("w", 100), ("v", 23)))
    longer = f"{base} {more}"
    assert 0.8 <= alike(base, longer, 5) and alike(base, longer, 4) < 0.85
    left = corpus_pipeline.near_duplicates(spark, table([(1, base), (2, longer), (3, "z " + " ".join(f"t{i}" for i in range(60)))]), "").collect()
    assert sorted(r["doc_id"] for r in left) == [1, 3]


def test_stages_on_nulls_repeats_long_texts_and_clashing_names(spark, table):
    r = random.Random(21)
    words = lambda k, n: " ".join(f"{k}{r.randrange(10**6)}" for _ in range(n))
    plain, long = words("p", 90), words("q", 60_000)
    edited = plain.split()
    edited[40] = "other"
    docs = [(1, plain), (1, plain), (2, None), (3, ""), (4, " ".join(edited)), (5, long), (None, words("n", 80)), (6, plain.replace(" ", "\n")), (7, words("m", 80) + " a@b.co 10.0.0.1"), (8, words("s", 70), None)]
    got = table(docs)
    keep = got.columns
    for _, stage in corpus_pipeline.STAGES[:-1]:
        got = corpus_pipeline.stored(stage(spark, got, ""))
        assert got.columns == keep
    got = corpus_pipeline.STAGES[-1][1](spark, got, "")
    assert set(keep) - {"n_tokens"} <= set(got.columns)
    rows = {r["doc_id"]: r for r in got.collect()}
    assert got.count() == len(rows) and set(rows) == {1, 5, None, 7, 8}
    assert rows[5]["text"] == long and rows[7]["text"].endswith(" [EMAIL] [IP]") and rows[7]["n_chars"] == len(rows[7]["text"])
    empty = table([])
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, "").count() == 0


def test_run_leaves_only_the_last_result(spark, small):
    from pcgrid.llm import common

    before = common.stored_so_far()
    assert corpus_pipeline.run(spark, small).count() > 0
    assert common.stored_so_far() - before == 1


def test_stages_keep_the_columns_of_documents(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, small).columns == docs.columns
    assert stage(spark, docs.limit(0), small).count() == 0


def test_every_operator_is_registered():
    names = entry.queries()
    assert "pipeline" in names and all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11))
