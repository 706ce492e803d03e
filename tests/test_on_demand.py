"""The index that stores nothing, against the one of injected texts."""

import pytest
from pyspark.sql import functions as F

from probmatch.functions.alphabet import ALPHABETS
from probmatch.operators import index, model
from probmatch.plans import matching, method_queries
from probmatch.plans.matching import Pattern, kt_match, kt_scan
from probmatch.plans.registry import QUERIES

TEXT = "Several quiet rivers cross the Northern valley; they meet the sea. Überall 42 quiet rivers!"


def rows(spark):
    texts = [(1, TEXT * 8), (2, TEXT[10:]), (3, ""), (4, None), (5, "ab"), (6, TEXT[:30]), (1 << 40, TEXT * 3)]
    return spark.createDataFrame(texts, "doc_id long, text string")


@pytest.mark.parametrize("name", ["dna4", "prot20", "lower26"])
def test_same_chunks_postings_and_matches(spark, name):
    alphabet, core = ALPHABETS[name], 150
    u = model.inject(model.certain(rows(spark), alphabet), alphabet)
    old = index.build(u, alphabet, q=4, core=core)
    ix = index.on_demand(rows(spark), alphabet, theta=0.16, q=4, core=core)
    full = lambda df: sorted(map(tuple, df.where("base <> ''").select("doc_id", "chunk", "lo", "n", "base", "ap", "apos", "ach").collect()))
    assert full(ix.chunks) == full(old.chunks)
    base = u.where("doc_id = 1").first().base
    key = [base[5:9], base[40:43]]
    names = [c for c in index.look_up(ix, key).columns if c != "depth"]
    asked = (F.col("gram") == key[0]) | F.col("gram").startswith(key[1])
    want = sorted(map(tuple, old.postings.where(asked).select(*names).collect()))
    assert want and sorted(map(tuple, index.look_up(ix, key).select(*names).collect())) == want
    own = [Pattern(1, base[140:158], 2, 2.0**-18), Pattern(2, base[5:17], 1, 2.0**-8), Pattern(3, base[20:38], 0, 0.0)]
    keys = lambda df: sorted(map(tuple, df.select("query_id", "doc_id", "start", "len").collect()))
    true = keys(kt_scan(old, own, exact="states"))
    assert len(true) > 5
    for options in ({}, {"signatures": False, "bounds": ()}, {"sides": True}, {"bounds": ("pert",), "exact": "worlds"}):
        assert keys(kt_match(ix, own, **options)) == true


def test_searches_over_documents_store_nothing(spark, tmp_path, monkeypatch):
    """A search used to store the index of whole documents: many times their disk."""
    from probmatch.sources import io

    path = str(tmp_path)
    spark.createDataFrame([(i, TEXT) for i in (3, 7, 9)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    rows(spark).write.parquet(f"{path}/documents.parquet")

    def refuse(*a, **k):
        raise AssertionError("stored")

    for module in (method_queries, matching):
        monkeypatch.setattr(module, "stored", refuse)
    monkeypatch.setattr(index, "write", refuse)
    monkeypatch.setattr(io, "stored", refuse)
    for name in ("b6_signatures_pert", "kt_documents", "kt_sides"):
        assert QUERIES[name](spark, path).count() > 0


def test_worlds_that_are_remote_stop_growing(monkeypatch):
    import numpy as np

    from probmatch.kernels import worlds

    rng = np.random.default_rng(5)
    codes, dist = rng.integers(0, 4, 7), np.zeros((300, 10, 4))
    for i in range(300):
        for j in range(10 - (i % 9 == 0) * 4):
            a, b = rng.permutation(4)[:2]
            a = codes[j] if j < 7 and rng.random() < 0.7 else a
            dist[i, j, a], dist[i, j, b] = (0.75, 0.25) if a != b and rng.random() < 0.3 else (1.0, dist[i, j, b])
    dist /= np.maximum(dist.sum(axis=2, keepdims=True), 1e-300)
    for block in (1 << 16, 64):
        monkeypatch.setattr(worlds, "BLOCK", block)
        for k in (0, 1, 2, 7):
            assert np.allclose(worlds.near(codes, k, dist), worlds.by_worlds(codes, k, dist)[1], atol=1e-12)


@pytest.mark.parametrize("name", ["i_mass", "m_validate"])
def test_checks_of_positions_stay_in_their_chunk(spark, tmp_path, name):
    """They used to group all positions of all texts, or to take the texts apart twice."""
    path = str(tmp_path)
    rows(spark).write.parquet(f"{path}/documents.parquet")
    u = model.inject(model.certain(rows(spark), ALPHABETS["dna4"]), ALPHABETS["dna4"])
    want = u.agg(F.sum("n") if name == "i_mass" else F.sum(F.size("overlay"))).first()[0]
    out = QUERIES[name](spark, path)
    assert [tuple(r) for r in out.collect()] == [(want, 0)]
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "hashpartitioning" not in plan


def test_problems_are_found():
    import numpy as np

    from probmatch.kernels.windows import Chunk

    own = Chunk.of_codes(np.array([0, 1, 2, 3, 0, 1, -1]), np.arange(7), np.array([1, 2, 3, 3, 1, 2, 0]), np.array([0.5, 0.75, 0.4, 0.5, 1.0, 1.2, 0.5]), "ACGT")
    at, bad = index.problems(own)
    assert at.tolist() == list(range(7)) and bad.tolist() == [False, False, True, True, True, True, True]
