"""The operators in free style against brute force, exact round trips and held-out accuracy."""

import hashlib
import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from probmatch.llm import bpe, langid, simhash, string_tiling, suffix_dedup, toxicity, warc
from probmatch.llm.graph import components

WORDS = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa", "mu", "nu"]


def prose(seed, n):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + str(r.randrange(40)) for _ in range(n))


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, seed string")


# --- string tiling


def test_tiles_of_reordered_passage(spark):
    item = prose(1, 40)
    w = item.split()
    docs = frame(spark, [prose(2, 90), f"{prose(3, 30)} {' '.join(w[20:])} {prose(4, 30)} {' '.join(w[:20])}", item.upper(), None, "", " ".join(w[:15]), " ".join([item] * 3)])
    bench = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "solo")], "item_id long, text string")
    for bound in (1 << 20, 0):
        got = {(r.doc_id, r.item_id): (r.coverage, r.n_tiles) for r in string_tiling.contamination(docs, bench, broadcast_chars=bound).collect()}
        assert got == {(1, 1): (1.0, 2), (2, 1): (1.0, 1), (6, 1): (1.0, 1)}
        kept = string_tiling.drop_contaminated(docs, bench, broadcast_chars=bound)
        assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == [0, 3, 4, 5]
    assert string_tiling.contamination(docs.limit(0), bench).count() == 0 and string_tiling.contamination(docs, bench.limit(0)).count() == 0


def naive_tiles(a, b, least):
    fa, fb, out = [1] * len(a), [1] * len(b), []
    while True:
        best, found = least - 1, []
        for i in range(len(b)):
            for j in range(len(a)):
                n = 0
                while i + n < len(b) and j + n < len(a) and b[i + n] == a[j + n] and fb[i + n] and fa[j + n]:
                    n += 1
                if n > best:
                    best, found = n, [(i, j)]
                elif n == best and n >= least:
                    found.append((i, j))
        if not found:
            return out
        for i, j in found:
            if all(fb[i : i + best]) and all(fa[j : j + best]):
                fb[i : i + best] = [0] * best
                fa[j : j + best] = [0] * best
                out.append((i, j, best))


def test_tiling_equals_naive():
    rng = np.random.default_rng(0)
    for _ in range(150):
        a, b, m = rng.integers(1, 4, rng.integers(1, 40)), rng.integers(1, 4, rng.integers(1, 25)), int(rng.integers(1, 5))
        assert string_tiling.longest_tiles(a, b, m) == naive_tiles(a.tolist(), b.tolist(), m)


# --- repeated passages


def test_passages_against_brute_force(spark):
    p, q = prose(5, 57), prose(6, 80)
    texts = [prose(10, 120), f"{prose(11, 40)} {p} {prose(12, 30)}", f"{p} {prose(13, 60)} {q}", f"{q} {p}", prose(14, 49), prose(14, 49), prose(15, 70), prose(15, 70), None, "", " ".join(["same"] * 200), prose(16, 300) + " " + " ".join(q.split()[:49])]
    rows = [t.split() if t else [] for t in texts]
    seen = {}
    for d, w in enumerate(rows):
        for i in range(len(w) - 49):
            seen.setdefault(tuple(w[i : i + 50]), set()).add(d)
    truth = {d: s for d, w in enumerate(rows) if (s := {j for i in range(len(w) - 49) if len(seen[tuple(w[i : i + 50])]) > 1 for j in range(i, i + 50)})}
    got = {r.doc_id: {j for s in r.spans for j in range(s.start, s.stop)} for r in suffix_dedup.repeated_passages(frame(spark, texts)).collect()}
    assert got == truth
    assert suffix_dedup.repeated_passages(frame(spark, texts).limit(0)).count() == 0
    assert suffix_dedup.report(frame(spark, [prose(1, 80)]).union(frame(spark, [prose(1, 80)]))).count() == 0


# --- near-duplicates


def slow_fingerprint(t):
    w = (t or "").encode().lower().split()
    s = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) > 2 else [b" ".join(w)] if w else []
    n = [sum(xxhash.xxh64_intdigest(x, 42) >> b & 1 for x in s) for b in range(64)]
    return sum(1 << b for b in range(64) if 2 * n[b] > len(s))


def linked(fp, ids):
    root = list(range(len(fp)))
    for _ in fp:
        for i in range(len(fp)):
            for j in range(len(fp)):
                if (fp[i] ^ fp[j]).bit_count() <= 3:
                    root[i] = root[j] = min(root[i], root[j])
    return {d: min(ids[j] for j in range(len(fp)) if root[j] == root[i]) for i, d in enumerate(ids)}


def test_simhash(spark):
    base = prose(20, 400)
    texts = [None, "", "one", "One", "two words", base, base, base.replace("alpha1 ", "alpha2 ", 1), prose(21, 300), base + " end"]
    fp = [slow_fingerprint(t) for t in texts]
    rows = simhash.report(frame(spark, texts)).collect()
    assert {r.doc_id: r.fingerprint for r in rows} == {i: f"{f:016x}" for i, f in enumerate(fp)}
    assert {r.doc_id: r.component_id for r in rows} == linked(fp, list(range(len(fp))))
    kept = simhash.keep_one(frame(spark, texts).union(frame(spark, texts)))
    assert sorted(r.doc_id for r in kept.collect()) == sorted(set(linked(fp, list(range(len(fp)))).values()))
    assert simhash.report(frame(spark, []) if False else frame(spark, texts).limit(0)).count() == 0


@pytest.mark.parametrize("options", [{}, {"large": 4}, {"large": 4, "hot": 15}, {"bands": 6}])
def test_links_of_clusters(spark, options):
    rng = np.random.default_rng(1)
    fp = set()
    for _ in range(6):
        b = int(rng.integers(0, 1 << 62))
        for _ in range(40):
            x = b
            for bit in rng.integers(0, 64, rng.integers(0, 5)).tolist():
                x ^= 1 << bit
            fp.add(x)
    a = np.array(sorted(fp), np.uint64)
    i, j = np.nonzero(np.bitwise_count(a[:, None] ^ a[None, :]) <= 3)
    want = simhash._roots(len(a), i, j)
    signed = a.view(np.int64).tolist()
    rows = spark.createDataFrame([(x,) for x in signed], "fp long")
    got = {r.a: r.root for r in components(simhash.link_trees(rows, len(a), **options)).collect()}
    label = [got.get(x, x) for x in signed]
    assert len(set(zip(label, want.tolist()))) == len(set(label)) == len(set(want.tolist()))


# --- BPE


def test_bpe_equals_library(spark):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(bpe.vocabulary_path())
    texts = [None, "", prose(30, 900), "a" * 20000, "   " * 3000, "x y " * 3000, "\n\n \n" * 900, "日本語テキスト " * 600, "😀" * 1500, "a<|endoftext|> b<|endo|endoftext|>", "<|endoftext|>", "é́    x" * 600, "don't we'll " * 600, "1 2 3  4\t\t5\r\n" * 500, prose(30, 900) + " tail"]
    want = {i: tk.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(texts)}
    docs = frame(spark, texts)
    coded = bpe.encode(docs)
    assert {r.doc_id: list(r.token_ids) for r in coded.collect()} == want and coded.columns == [*docs.columns, "token_ids"]
    assert all(r.decoded_text == (r.text or "") for r in bpe.decode(coded).collect())
    for r in bpe.round_trip(docs).collect():
        ids = want[r.doc_id]
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(tk.decode(ids, skip_special_tokens=False).encode()).hexdigest())


def test_bpe_of_unspaced_scripts():
    import time

    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(bpe.vocabulary_path())
    codec = bpe.Codec.of(None)
    r = random.Random(3)
    kana = [chr(x) for x in range(0x3041, 0x3097)]
    pools = [kana, [*kana, "。", "、"], [chr(x) for x in range(0x4E00, 0x4E60)], list("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"), list("abcdefgh"), list("0123456789"), list("=-#*"), list("ab'st "), [*"абвгдежз", "1", "ー"], [chr(x) for x in (0xE01, 0xE02, 0xE34, 0xE48, 0xE32, 0xE40)], ["😀", "é", "ß", "ǆ", "'s", "\u200d"]]
    for pool in pools:
        for n in (300, 5000, 20000):
            text = "".join(r.choice(pool) for _ in range(n))
            assert codec.encode(text).tolist() == tk.encode(text, add_special_tokens=False).ids
    text = "".join(r.choice(kana) for _ in range(300_000))
    began = time.perf_counter()
    got = codec.encode(text).tolist()
    assert time.perf_counter() - began < 10 and got == tk.encode(text, add_special_tokens=False).ids


# --- WARC


def test_warc(spark):
    page = "<html>" + "x" * 200
    rows = [(5, "u5", page), (3, "u3", page), (9, None, page), (1, "u1", "short"), (2, "u2", "short"), (7, "u7", None), (8, "u8", "é" * 80), (None, "n", page), (3, "u3", page), (6, "a\r\nb", "\r\n\r\n")]
    pages = spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, shard string")
    folder, manifest = warc.write_warc(pages, file_bytes=600, shard_bytes=400)
    assert manifest.count() > 2
    got = sorted((r.page_id if r.page_id is not None else -1, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.read_warc(spark, folder).collect())
    body = lambda h: (h or "").encode()
    want = sorted((i if i is not None else -1, len(body(h)), hashlib.sha256(body(h)).hexdigest(), "revisit" if h == page and i != 3 else "response", 3 if h == page and i != 3 else None) for i, _, h in rows)
    assert sorted(got, key=str) == sorted(want, key=str)
    again, second = warc.write_warc(pages, file_bytes=600, shard_bytes=400)
    assert sorted(r.sha256 for r in manifest.collect()) == sorted(r.sha256 for r in second.collect())
    assert warc.archive_report(pages.limit(0)).count() == 0


def test_shards_of_uneven_ids(spark):
    ids = [*range(1000, 1200), 1 << 62, -(1 << 62), *range((1 << 40), (1 << 40) + 50)]
    slim = spark.createDataFrame([(i, 10) for i in ids] + [(7, 10)] * 30, "page_id long, n long")
    starts = warc.shard_starts(slim, 100)
    size = np.bincount(np.searchsorted(starts, [*ids, *[7] * 30], "right"))
    # only an id that is alone too heavy exceeds a shard
    assert sorted(size)[-1] == 30 and sorted(size)[-2] <= 10 and len(size) >= len(ids) // 10
    assert len(warc.shard_starts(slim.limit(0), 100)) == 0


# --- classifiers


def test_langid(spark):
    fr, en = ["le chat mange la souris grise", "une maison bleue pres de la riviere"], ["the cat eats the grey mouse", "a blue house near the river"]
    rows = [(i, " ".join(random.Random(i).choices(fr if i % 2 else en, k=8)), "fr" if i % 2 else "en") for i in range(200)] + [(900, None, "fr"), (901, "123 ...", "en"), (902, "the river", None)]
    got = {r.doc_id: r for r in langid.identify(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    held = [i for i, _, x in rows if got[i].held_out and i < 900]
    assert held and all(got[i].lang_pred == ("fr" if i % 2 else "en") for i in held)
    assert got[900].lang_pred == got[901].lang_pred == "und" and got[902].lang_pred == "en" and all(0 <= r.score <= 1 for r in got.values())
    assert langid.identify(spark.createDataFrame([], "doc_id long, text string, lang string")).count() == 0


def test_toxicity(spark):
    rows = [(i, prose(i, 60) + (" you vile grubflap and grubflip" if i % 4 == 0 else "")) for i in range(240)] + [(999, None), (998, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0), 1) for i, _ in rows if i < 240] + [(5, None, 0), (5, 0, 0), (777, 1, 0)], "doc_id long, toxic int, quality int")
    got = {r.doc_id: r for r in toxicity.classify(docs, labels).collect()}
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got.values())
    held = [i for i in got if got[i].held_out and i < 240]
    assert np.mean([got[i].predicted == (i % 4 == 0) for i in held]) > 0.95
    assert toxicity.classify(docs, labels.limit(0)).agg(F.max("predicted")).first()[0] == 0


def test_label_model_learns_who_is_right():
    rng = np.random.default_rng(0)
    y = rng.random(3000) < 0.3
    votes = np.stack([np.where(rng.random(3000) < acc, 2 * y - 1, 1 - 2 * y) for acc in (0.9, 0.9, 0.55)] + [rng.integers(-1, 2, 3000)], axis=1).astype(float)
    votes = np.concatenate([votes, votes[:, :1]], axis=1)  # a copy of the first voter
    label = np.where(np.arange(3000) < 300, np.where(rng.random(3000) < 0.9, 2 * y - 1, 1 - 2 * y), 0)
    votes = np.column_stack([votes, label])
    model = toxicity.fit_label_model(lambda m: toxicity.statistics(votes, np.ones(3000), m), votes.shape[1])
    assert ((model.posterior(votes) > 0.5) == y).mean() > 0.87 and model.corr[0, 4] > 0.95 and model.rate[0, 1, 2] > 0.8
    # a label that is often wrong is not taken as the truth
    assert 0.8 < model.rate[5, 1, 2] / (model.rate[5, 1, 2] + model.rate[5, 1, 0]) < 0.97
    parts = [toxicity.statistics(votes[i::3], np.ones(1000), model) for i in range(3)]
    assert np.allclose(sum(parts), toxicity.statistics(votes, np.ones(3000), model))
