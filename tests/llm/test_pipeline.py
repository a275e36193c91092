"""The pipeline's stages one after the other against brute force on a small corpus."""

import random

import corpus_pipeline
from conftest import DATA, same
import __spark_entry__ as entry
from rankscope.llm import entries, pieces
from test_operators import brute_decontamination, brute_near, brute_substring, docs_of, words
import pytest


def test_stages(spark, tmp_path):
    r = random.Random(11)
    english = ["the", "and", "of", "to", "that", "with", "this", "for", "house", "river"]
    body = lambda n: [r.choice(english) + r.choice(english) + r.choice(english) for _ in range(n)]
    shared, item = body(60), body(30)
    docs = []
    for i in range(60):
        t = body(r.randrange(40, 200))
        if i % 5 == 0:
            t[10:10] = shared
        if i % 7 == 0:
            t[5:5] = item[:-1] + ["changed"]
        docs.append((i, " ".join(t)))
    docs += [(100 + i, docs[i][1] + " end") for i in range(15)] + [(200, "12 34"), (201, None)]
    docs_of(spark, docs).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, " ".join(item))], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = {x.doc_id: x for x in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    left = [(d, t) for d, t in docs if t and any(c.isalpha() for c in t)]
    near = brute_near(left, 5, 80)
    left = [(d, t) for d, t in left if near[d][2]]
    cut = brute_substring(left, 35)
    left = [(d, t if len(cut[d]) == len(t.split()) else b" ".join(cut[d]).decode()) for d, t in left if cut[d]]
    dirty = {d for d, _ in brute_decontamination(left, [(1, " ".join(item))])}
    want = {d: t for d, t in left if d not in dirty}
    assert dirty and set(got) == set(want)
    machine = pieces.load()
    assert all(pieces.decode(machine, got[d].ids) == t for d, t in want.items())


def test_stages_on_nothing(spark, tmp_path):
    docs_of(spark, []).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_registered():
    assert {n.split("_")[0] for n in entries.QUERIES} == {f"op{i}" for i in range(1, 11)} and "pipeline" in entry.queries()
    assert [n for n, _ in corpus_pipeline.STAGES][0] == "language ID" and len(corpus_pipeline.STAGES) == 5


@pytest.mark.parametrize("name", sorted(entries.ORACLES))
def test_equals_sql(spark, duck, name):
    same(entries.QUERIES[name](spark, DATA), duck.sql(entries.ORACLES[name]))
