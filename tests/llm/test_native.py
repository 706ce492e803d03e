"""Quality rules, line deduplication and personal data on small fixtures, odd input included."""

import hashlib
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from probmatch.llm import line_dedup, pii, quality_rules

WS = " \t\n\x0b\x0c\r"
LONG = "a line of more than forty code points, shared by all of them"
TEXTS = [None, "", "one", "a b c a b c", "x" * 5000 + " y", "\n\n", LONG + "\n" + LONG.upper() + "\nown é", "  " + LONG + "\t\nother", LONG, LONG + "\nz", LONG, "é " * 60, "the cat sat on the mat " * 30, "# $ % & | < > " * 20, "w1 w2 w3 w4 " * 3 + " ".join(f"u{i}" for i in range(60))]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, i, "k") for i, t in enumerate(TEXTS)] + [(8, LONG, 99, "again")]
    return spark.createDataFrame(rows, "doc_id long, text string, words int, batch string")


def words(t):
    return re.findall(f"[^{WS}]+", t or "")


def test_quality_counts(docs):
    got = {r.doc_id: r for r in quality_rules.measures(docs).collect()}
    for i, t in enumerate(TEXTS):
        w, ls = words(t), [x for x in (t or "").split("\n") if words(x)]
        n = Counter(tuple(w[j : j + 3]) for j in range(len(w) - 2))
        again = {p for j in range(len(w) - 2) if n[tuple(w[j : j + 3])] > 1 for p in (j, j + 1, j + 2)}
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t or ""), len(ls) - len(set(ls)), len(again)), i
        assert r.base_failed == (len(w) < 50 or 100 * len(again) > 50 * len(w)) and not (r.kept and r.base_failed)


def test_rule_order_never_changes_the_verdict(docs):
    kept = lambda rules: sorted(r.doc_id for r in quality_rules.keep_good(docs, rules).collect())
    assert kept(quality_rules.RULES) == kept(quality_rules.RULES[::-1]) == kept(None)
    assert quality_rules.keep_good(docs.limit(0)).columns == docs.columns and quality_rules.measures(docs.limit(0)).count() == 0


def lines_truth(rows):
    key = lambda x: x.strip(WS).translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    held = defaultdict(set)
    for d, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 40:
                held[key(x)].add(d)
    last = {k: max(v) for k, v in held.items() if len(v) >= 5}
    return {d: [x for x in (t or "").split("\n") if not d < last.get(key(x), d)] for d, t in rows}


def test_line_dedup(docs):
    truth = lines_truth(list(enumerate(TEXTS)))
    rows = line_dedup.line_report(docs).collect()
    assert len(rows) == len(TEXTS) + 1
    for r in rows:
        kept = truth[r.doc_id]
        assert (r.n_lines, r.n_dropped, r.kept_sha256) == (len((TEXTS[r.doc_id] or "").split("\n")), len((TEXTS[r.doc_id] or "").split("\n")) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    out = line_dedup.dedup_lines(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    assert line_dedup.line_report(docs.limit(0)).count() == 0
    assert line_dedup.line_report(docs.withColumn("doc_id", F.lit(None).cast("long"))).agg(F.sum("n_dropped")).first()[0] == 0


def test_runs_compact(spark):
    runs = line_dedup.LineRuns(spark, fanout=2)
    for b in range(5):
        runs.add(spark.createDataFrame([(1, 1, b), (2, b, b)], "h1 long, h2 long, doc long"))
    assert sum(map(len, runs.levels)) < 5
    assert [(r.h1, r.n, r["last"]) for r in runs.frequent(5).collect()] == [(1, 5, 4)]
    new = spark.createDataFrame([(1, 1, 9), (3, 3, 9)], "h1 long, h2 long, doc long")
    assert [r.h1 for r in runs.unseen(new).collect()] == [3]
    runs.compact(full=True)
    assert sum(map(len, runs.levels)) == 1 and runs.all().count() == 6


def test_batches_go_through_the_runs(docs, monkeypatch):
    truth, made, added = lines_truth(list(enumerate(TEXTS))), [], []

    class Seen(line_dedup.LineRuns):
        def __init__(self, *args, **options):
            super().__init__(*args, **options)
            made.append(self)

        def add(self, lines):
            new = super().add(lines)
            added.append(new.count())
            return new

    monkeypatch.setattr(line_dedup, "LineRuns", Seen)
    for batches in (1, 5):
        made.clear()
        added.clear()
        got = {r.doc_id: r.n_dropped for r in line_dedup.line_report(docs, batches=batches).collect()}
        assert got == {d: len((TEXTS[d] or "").split("\n")) - len(kept) for d, kept in truth.items()}
        [runs] = made
        assert len(added) == batches and sum(map(len, runs.levels)) == 1
        # each key is new to one batch only
        assert sum(added) == runs.all().count()


PII = ["mail a@b.c_d@e.f or x@@y.z", "1.2.3.4.5.6.7.8 256.1.1.1 001.002.003.004", "4111 1111 1111 1111 and 4111-1111-1111-1112", "é+1 (216) 555-1810 é +123", "iban DE89 3704 0044 0532 0130 00, GB82WEST12345698765432.", "7" * 5000 + " x", "a" * 5000, "a.b" * 2000 + "@x", None, "", "password=hunter2hunter2 card 378282246310005", "+++1 2 3 4 5 6 7 8", "4242424242424242@x.y"]


def base_truth(t):
    out = []
    pats = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    for k, p in pats.items():
        for m in re.finditer(p, t or ""):
            d = re.sub("[^0-9]", "", m.group())
            luhn = sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(d[::-1])) % 10 == 0
            good = {"email": True, "ip": all(int(x[-9:]) <= 255 for x in m.group().split(".")) if k == "ip" else 0, "card": 16 <= len(d) <= 19 and luhn, "phone": 8 <= len(d) <= 15}[k]
            if good:
                out.append(f"{k}:{m.start()}:{m.end()}")
    return out


def test_pii(spark):
    rows = {r.doc_id: r for r in pii.pii_report(spark.createDataFrame([(i, t, 1) for i, t in enumerate(PII)], "doc_id long, text string, email int")).collect()}
    for i, t in enumerate(PII):
        want = base_truth(t)
        spans = [x for x in rows[i].spans.split(",") if x]
        assert [x for x in spans if x.split(":")[0] in pii.BASE] == want
        assert rows[i].base_sha256 == hashlib.sha256(",".join(want).encode()).hexdigest()
    assert rows[4].spans.count("iban:") == 2 and "secret:" in rows[10].spans and "short_card:" in rows[10].spans


def test_pii_context(spark):
    many = ", ".join(f"{i}-45-6789" for i in range(100, 120))
    texts = ["SSN: 123-45-6789, 987-65-4321", "123-45-6789 is my social security number", "ssn " + many, many + " are ssn", "cards: 378282246310005 and 371449635398431", "123-45-6789 " + "x" * 60 + " ssn", "PASSWORD=hunter2hunter2 Api_Key: " + "k" * 300 + ".", "é ssn: 1-2, 123-45-6789"]
    found = {r.doc_id: r.spans for r in pii.pii_report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [found[i].count("national_id:") for i in (0, 1, 2, 3, 5, 7)] == [2, 1, 20, 20, 0, 1]
    assert found[0] == "national_id:5:16,national_id:18:29" and found[7] == "national_id:12:23"
    assert found[4].count("short_card:") == 2
    assert found[6] == "secret:0:23,secret:24:333"
