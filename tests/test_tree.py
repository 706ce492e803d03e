"""The shape of the directory of texts whose postings aren't stored, against the directory itself."""

import pytest
from pyspark.sql import functions as F

from probmatch.functions.alphabet import ALPHABETS
from probmatch.operators import index, tree

TEXT = "Several quiet rivers cross the Northern valley; they meet the sea. Überall 42 quiet rivers!"


def total(rows, *columns):
    return sorted(map(tuple, rows.groupBy("depth").agg(*columns).collect()))


@pytest.mark.parametrize(("small", "run", "most"), [(1 << 22, 1 << 23, 30), (0, 500, 16)])
def test_shape_of_the_directory(spark, monkeypatch, small, run, most):
    monkeypatch.setattr(tree, "SMALL", small)
    monkeypatch.setattr(tree, "RUN", run)
    monkeypatch.setattr(tree, "SENT", run)
    monkeypatch.setattr(tree, "MOST", most)
    texts = [(i, TEXT[i % 7 :] * (i % 5)) for i in range(1, 40)] + [(50, "a" * 300), (51, "a" * 200), (52, ""), (53, None), (-4, TEXT * 3), (54, "abcde"), (55, "abcdef"), (None, TEXT), *[(60, TEXT * 2)] * 5]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    for core in (150, 1 << 16):
        ix = index.on_demand(docs, ALPHABETS["dna4"], theta=0.16, q=6, core=core)
        want = total(index.directory(ix), F.count(F.lit(1)), F.sum("n_positions"), F.max("n_positions"))
        assert {x[0] for x in want} == {1, 2, 3}
        before = spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled")
        assert total(tree.shape(ix), F.sum("nodes"), F.sum("positions"), F.max("longest")) == want
        assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == before


def test_shape_without_texts(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert tree.shape(index.on_demand(docs, ALPHABETS["dna4"], theta=0.16, q=6)).count() == 0
