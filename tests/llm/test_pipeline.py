"""The pipeline's stages on planned documents, and operators against SQL or plain sets."""

import os
import random

import duckdb
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from probmatch.llm import bpe, langid, pii, simhash

WORDS = [a + b for a in ("ba", "ke", "li", "mo", "nu", "ra", "se", "ti", "vo", "za") for b in ("dor", "fen", "gul", "lim", "nas", "pol", "rit", "sun", "tek", "wan")]
LINE = "this one line is shared by very many documents of the fixture"


def prose(seed, n=120):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


def planned():
    """(doc_id, text), the ids that the pipeline keeps, and their texts."""
    item, copy = prose(99, 40), prose(50)
    rows = [(i, f"{prose(i)}\n{LINE}") for i in range(8)]
    rows += [(20, copy), (21, copy), (22, copy), (22, copy)]  # copies, one of them twice
    rows += [(30, None), (31, ""), (32, "too short"), (33, "same words here " * 40)]  # the rules reject these
    rows += [(40, f"{prose(60, 60)} {item} {prose(61, 60)}")]  # holds the benchmark item
    rows += [(None, prose(70)), (50, prose(71, 4000))]
    kept = {i: prose(i) + (f"\n{LINE}" if i == 7 else "") for i in range(8)} | {20: copy, None: prose(70), 50: prose(71, 4000)}
    return rows, item, kept


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("tables"))
    rows, item, _ = planned()
    docs = spark.createDataFrame([(i, t, "xx", "s", len(t or ""), "clash", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, `__gone` string, th int")
    docs.write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


def test_pipeline_keeps_what_is_planned(spark, folder):
    _, _, kept = planned()
    tk = Tokenizer.from_file(bpe.vocabulary_path())
    rows = corpus_pipeline.run(spark, folder).collect()
    assert sorted(str(r.doc_id) for r in rows) == sorted(map(str, kept))
    for r in rows:
        assert list(r.token_ids) == tk.encode(kept[r.doc_id], add_special_tokens=False).ids and r.exact and r.n_tokens == len(r.token_ids)


def test_stages_keep_their_columns(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet").drop("__gone", "th")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, folder)
        assert out.columns == docs.columns, name
        assert stage(spark, docs.limit(0), folder).count() == 0, name


def test_unrelated_texts_of_one_id(spark):
    a, b = prose(1, 300), prose(2, 300)
    docs = spark.createDataFrame([(1, a), (2, b), (2, a), (3, b), (3, b)], "doc_id long, text string")
    assert sorted((r.doc_id, r.text == a) for r in simhash.keep_one(docs).collect()) == [(1, True), (2, False)]


def test_hot_fingerprints(spark):
    docs = spark.createDataFrame([(i, prose(5)) for i in range(1500)] + [(5000 + i, prose(100 + i)) for i in range(20)], "doc_id long, text string")
    assert simhash.keep_one(docs).count() == 21
    assert {r.component_id for r in simhash.report(docs).where("doc_id < 1500").collect()} == {0}


def test_more_than_64_languages(spark):
    rows = []
    for x in range(70):
        r = random.Random(x)
        words = ["".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(12)]
        rows += [(x * 100 + i, " ".join(r.choice(words) for _ in range(30)), f"l{x}") for i in range(12)]
    docs = spark.createDataFrame([*rows, (9000, rows[0][1] * 2000, None), (9001, None, "l1"), (9001, None, "l1")], "doc_id long, text string, lang string").selectExpr("*", "lang AS k", "text AS t")
    filters = langid.fit(docs)
    assert len(filters.langs) == 70
    got = {r.doc_id: r.lang_pred for r in langid.identify(docs).collect()}
    assert all(got[i] == x for i, _, x in rows) and got[9000] == "l0" and got[9001] == "und"
    # corrected counts of the filters stand for counts over plain sets
    for _, text, _ in rows[::97]:
        assert filters.decide(text) == filters.decide(text.upper())


def test_base_kinds_equal_sql(spark):
    path = "/root/testdata/sf0.001/documents.parquet"
    if not os.path.exists(path):
        pytest.skip("the given tables are not here")
    names = ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256"]
    got = sorted(tuple(r) for r in pii.pii_report(spark.read.parquet(path)).select(*names).collect())
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{path}')")
    assert got == sorted(con.sql(f"SELECT {', '.join(names)} FROM ({pii.BASE_SQL})").fetchall())
