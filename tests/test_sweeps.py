"""The sweeps over pattern lengths and budgets take all of their settings, and SQL holds the truth of each."""

import duckdb
import pytest

import __spark_entry__ as entry
from probmatch.plans.method_queries import document_sql
from probmatch.plans.workload_queries import _sweep_cuts, _sweep_sql

ITEM = "several quiet rivers cross the northern valley before they meet the sea"


def tables(spark, path, item):
    spark.createDataFrame([(3, item), (9, item[::-1])], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    texts = [(1, ITEM), (2, "so " + ITEM * 3), (3, ""), (4, ITEM[:40]), (5, None), (6, ITEM[::-1]), (7, ITEM[9:] + ITEM)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{path}/documents.parquet")
    return path


def truth(path, sql):
    c = duckdb.connect()
    for t in ("documents", "benchmark"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{path}/{t}.parquet/*.parquet')")
    return sorted(c.sql(sql).fetchall())


def test_all_budgets_are_swept(spark, tmp_path):
    """Budgets of 3 and 4 used to be left to another query without SQL."""
    path = tables(spark, str(tmp_path), ITEM)
    got = sorted((r.m, r.k, r.method, r.n) for r in entry.queries()["w_k_dna"](spark, path).collect())
    assert {k for _, k, _, _ in got} == {0, 1, 2, 3, 4} and len(got) == 20
    assert min(n for _, k, _, n in got if k) > 0
    assert got == truth(path, entry.oracle_sql()["w_k_dna"])


def test_worlds_that_stop_growing_are_no_matches(spark, tmp_path):
    path = tables(spark, str(tmp_path), ITEM[:50])
    cuts = _sweep_cuts((18,), (1, 3, 4))
    rows = [truth(path, document_sql(cuts, checks=c) + " SELECT query_id, doc_id, start, len, round(prob, 9) FROM hit") for c in ((), (3, 8, 11, 14, 17, 21), tuple(range(1, 23)))]
    assert rows[0] and rows[0] == rows[1] == rows[2]
    assert _sweep_sql("dna4", (18,), (2,), checks=(8,)) != _sweep_sql("dna4", (18,), (2,))


@pytest.mark.parametrize("item", [ITEM, ITEM[:30], "abc"])
def test_all_lengths_are_swept(spark, tmp_path, item):
    """Patterns of 50 used to be left to another query without SQL; cuts that an item's end makes equal used to be rows each."""
    path = tables(spark, str(tmp_path), item)
    got = sorted((r.m, r.k, r.method, r.n) for r in entry.queries()["w_len_dna"](spark, path).collect())
    assert {m for m, _, _, _ in got} == {ITEM: {10, 18, 30, 50}, "abc": set()}.get(item, {10, 16}) and len(got) == len({x[:3] for x in got})
    assert all(n for *_, n in got)
    assert got == truth(path, entry.oracle_sql()["w_len_dna"])


def test_long_windows_are_decided_by_worlds(spark, tmp_path, monkeypatch):
    """Configurations by worlds would go over to states where a window has many worlds."""
    import numpy as np

    from probmatch.functions.alphabet import ALPHABETS
    from probmatch.plans import matching, workload_queries

    asked, old = [], workload_queries._counted_all
    monkeypatch.setattr(workload_queries, "_counted_all", lambda ix, searches: asked.extend(searches) or old(ix, searches))
    entry.queries()["w_len_dna"](spark, tables(spark, str(tmp_path), ITEM))
    rng, dna = np.random.default_rng(7), ALPHABETS["dna4"]
    options = [o for labels, _, o in asked if labels["m"] == 50]
    codes = rng.integers(0, 4, 52)
    dist = np.zeros((3, 52, 4))
    dist[:, np.arange(52), codes] = 1.0
    for j in range(10, 40):  # 1 << 30 worlds
        dist[:, j, codes[j]], dist[:, j, (codes[j] + 1) % 4] = 0.75, 0.25
    x = matching.Pattern(1, "".join(dna.letters[c] for c in codes[:50]), 2, 2.0**-50)
    find = lambda o: {(r["start"], r["len"]): r for _, b in matching._decide_windows(x, dna, dist, np.arange(3), np.full(3, 99), np.arange(3), o) for r in b.to_pylist()}
    want = find(matching.Options((), want_prob=True))
    for o in options:
        got = find(matching.Options(**{k: v for k, v in o.items() if k != "signatures"}, want_prob=True))
        assert {k: r["prob"] for k, r in got.items()} == pytest.approx({k: r["prob"] for k, r in want.items()}) and want
        assert o["bounds"] or {r["decided_by"] for r in got.values()} == {"exact_worlds"}
    assert len(options) == 4
