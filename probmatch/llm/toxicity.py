"""Toxicity by weak supervision.

Voters are lexicons and patterns. The lexicons are mined from a fold of the labelled documents: words and word
beginnings whose document counts lean to toxic ones, dealt by kind in turn into many lists; each list votes toxic
where a text holds one of its terms. Others vote clean, and patterns (shouting, masked words, piled-up marks, direct
address) vote on the surface. A given label is one more voter, which abstains where there is none. A generative model,
fitted by expectation maximisation, estimates how often each voter votes what in either class, then how voters go
together within a class: votes that repeat one another share their weight. It is fitted on all documents that are
neither held out nor in the fold that the lexicons come from, by sums over distinct patterns of votes; labels are not
taken as truth there. A linear classifier over word and beginning features is trained on the model's posteriors and
scores every document.

Bounded, drawn by a hash of the id, never held-out documents: the mining fold (MINING of labelled documents, at most
PER_CLASS of each class) and the classifier's training set (at most PER_CLASS labelled documents of each class and
UNLABELLED others). Terms and features are found on the executors, once for all documents, and kept in the shared
folder; the driver receives TERMS terms, the features of the training set and, a round, one row of sums from each of
at most PARTS tasks.

Defined cases: a null or empty text gets the score of a text without features; labels that are null, repeated or
without a document are ignored (of several labels the largest counts); without labels of both classes every score is
0.5 below the threshold's reach (0.0); rows are scored one by one; empty tables give an empty result; texts are read
whole, whatever their length.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from math import log

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import held_out, stored

PER_CLASS = 4000
UNLABELLED = 4000
TERMS = 8000
MIN_DOCS = 4
BEGINNINGS = (4, 5, 6, 7, 8)
#: Lists that the terms of a kind are dealt into; a term must lean so far (log odds, standard errors) and stand in that share
#: of toxic documents, and two thirds of the documents that hold it must be toxic, to be in one.
LISTS = 4
MIN_ODDS, MIN_ERRORS, MIN_SHARE = 1.5, 4.0, 0.04
EM_ROUNDS = 25
#: Share of the labelled documents that the lexicons are mined from, in tenths.
MINING = 6
PARTS = 64
LEAST_VARIANCE = 0.01
#: A repeated term is frequent if it stands at least once in so many tokens.
FREQUENT = 150
MEMO = 1 << 20

_WORD = re.compile(r"\w+")
PATTERNS = (
    ("shouting", re.compile(r"\b[A-Z]{4,}\b.*\b[A-Z]{4,}\b", re.S), 1),
    ("masked", re.compile(r"\b\w[*#@$]{2,}\w*"), 1),
    ("marks", re.compile(r"[!?]{3,}"), 1),
    ("address", re.compile(r"\byou(?: are|'re)? (?:a|an|such)\b", re.I), 1),
)


def terms_of(token: str) -> list[str]:
    """Terms of one white-space token: its words and their beginnings, marked by kind."""
    out = []
    for w in _WORD.findall(token.lower()):
        out.append("w:" + w)
        out += [f"{n}:{w[:n]}" for n in BEGINNINGS if len(w) >= n]
    return out


def levels(term: str, count: int, tokens: int) -> list[str]:
    """Features of a term that occurs count times in a text of so many tokens: present, repeated, frequent."""
    out = [term]
    if count > 1:
        out.append(term + "|2")
        if count > 2:
            out.append(term + "|3")
        if count * FREQUENT >= tokens:
            out.append(term + "|f")
    return out


class Memo:
    """What a token maps to, remembered for the most recent ones."""

    def __init__(self, make):
        self.make, self.known = make, {}

    def __call__(self, token: str):
        got = self.known.get(token)
        if got is None:
            if len(self.known) >= MEMO:
                self.known.clear()
            got = self.known[token] = self.make(token)
        return got


def features(text: str | None, memo: Memo) -> set[str]:
    """Features of a whole text; memo gives the terms of a token."""
    tokens = (text or "").split()
    count: dict[str, int] = {}
    for token in tokens:
        for x in memo(token):
            count[x] = count.get(x, 0) + 1
    return {f for x, c in count.items() for f in levels(x, c, len(tokens))}


SPREAD = 1_000_000


def _draw(c: Column, n: int, have: int) -> Column:
    """About n of have rows, by a hash."""
    return F.pmod(F.xxhash64(c), F.lit(SPREAD)) < min(SPREAD, -(-n * SPREAD // max(1, have)))


def gold_labels(labels: DataFrame, key: str, label: str) -> DataFrame:
    """(k, y, mining) of the labelled documents that aren't held out; mining marks the fold for the lexicons."""
    gold = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("k")).agg(F.max(label).cast("int").alias("y"))
    fold = F.pmod(F.xxhash64(F.lit("fold"), F.col("k")), F.lit(10)) < MINING
    return gold.where(~held_out(F.col("k"))).withColumn("mining", fold)


def _mine(sample: DataFrame) -> list[tuple[str, int, int]]:
    """(term, toxic documents, clean documents) of the TERMS terms that tell most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = Memo(terms_of)
        for batch in batches:
            n: dict[tuple[str, int], int] = {}
            for y, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                for x in features(t.as_py(), memo):
                    n[x, y] = n.get((x, y), 0) + 1
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in n], pa.string()), pa.array([k[1] for k in n], pa.int32()), pa.array(list(n.values()), pa.int64())], names=["x", "y", "n"])

    size = {r.y: r.n for r in sample.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not (size.get(0) and size.get(1)):
        return []
    counted = sample.mapInArrow(run, "x string, y int, n long").groupBy("x").agg(F.sum(F.when(F.col("y") == 1, F.col("n")).otherwise(0)).alias("n1"), F.sum(F.when(F.col("y") == 0, F.col("n")).otherwise(0)).alias("n0")).where(F.col("n1") + F.col("n0") >= MIN_DOCS)
    a, b = F.col("n1") / size[1], F.col("n0") / size[0]
    p = (F.col("n1") + F.col("n0")) / (size[1] + size[0])
    strength = F.abs(a - b) / F.sqrt(p * (1 - p) + 1e-6)
    return [(r.x, r.n1, r.n0) for r in counted.orderBy(F.desc(strength), "x").limit(TERMS).collect()]


def _known_terms(wanted: dict[str, object]) -> Memo:
    """The terms of a token that some wanted feature is about."""
    about = {f.split("|")[0] for f in wanted}
    return Memo(lambda token: tuple(x for x in terms_of(token) if x in about))


class Voters:
    def __init__(self, terms: list[tuple[str, int, int]], n1: int, n0: int):
        self.term = {x: i for i, (x, _, _) in enumerate(terms)}
        odds = np.array([log((a + 0.5) / (n1 + 1)) - log((b + 0.5) / (n0 + 1)) for _, a, b in terms])
        # only what chance hardly explains: the difference of shares in standard errors
        a, b = np.array([[x, y] for _, x, y in terms], float).reshape(-1, 2).T
        p = (a + b) / max(1, n1 + n0)
        error = np.sqrt(p * (1 - p) * (1 / max(1, n1) + 1 / max(1, n0))) + 1e-9
        sure = (a / max(1, n1) - b / max(1, n0)) / error
        self.names, self.member = [], []
        for kind in ("w", *map(str, BEGINNINGS)):
            own = sorted((i for i, (x, _, _) in enumerate(terms) if x.startswith(kind + ":") and odds[i] > MIN_ODDS and sure[i] > MIN_ERRORS and a[i] >= MIN_SHARE * n1 and a[i] > 2 * b[i]), key=lambda i: (-sure[i], i))
            for s in range(LISTS):
                self.names.append(f"{kind}{s}")
                self.member.append(set(own[s::LISTS]))
        self.positive = set().union(*self.member)
        self.names += [p[0] for p in PATTERNS] + ["clean"]

    def votes(self, found: set[int], text: str) -> list[int]:
        lists = [1 if m & found else 0 for m in self.member]
        marks = [vote if pattern.search(text) else 0 for _, pattern, vote in PATTERNS]
        return [*lists, *marks, 0 if self.positive & found else -1]


@dataclass(frozen=True)
class LabelModel:
    """prior of class 1; rate[v, y, c]: how often voter v votes c - 1 in class y; weight[v]: what its vote counts beside
    the voters that go with it; corr: correlations of the voters' votes within classes."""

    prior: float
    rate: np.ndarray
    weight: np.ndarray
    corr: np.ndarray

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        ratio = np.log(self.rate[:, 1]) - np.log(self.rate[:, 0])
        logit = log(self.prior / (1 - self.prior)) + sum(ratio[v, votes[:, v].astype(int) + 1] * self.weight[v] for v in range(votes.shape[1]))
        return 1 / (1 + np.exp(-np.clip(logit, -30, 30)))


def statistics(votes: np.ndarray, n: np.ndarray, model: LabelModel | None) -> np.ndarray:
    """Sums over patterns of votes (the last column is the given label's vote), each standing n times, under the model; the
    first time under a guess. They add up over parts of the data."""
    voters = votes.shape[1]
    if model is None:
        guess = np.where((votes[:, :-1] == 1).sum(axis=1) >= 2, 0.8, 0.2)
        post = np.where(votes[:, -1] == 1, 0.95, np.where(votes[:, -1] == -1, 0.05, guess))
        mean = np.zeros((2, voters))
    else:
        post = model.posterior(votes)
        mean = (model.rate[:, :, 2] - model.rate[:, :, 0]).T
    count = np.empty((voters, 2, 3))
    for c in (-1, 0, 1):
        is_c = (votes == c).astype(float)
        count[:, 0, c + 1], count[:, 1, c + 1] = (n * (1 - post)) @ is_c, (n * post) @ is_c
    rest = votes - (1 - post)[:, None] * mean[0] - post[:, None] * mean[1]
    return np.concatenate([[n @ (1 - post), n @ post], count.ravel(), ((rest * n[:, None]).T @ rest).ravel()])


def fit_label_model(step: Callable[[LabelModel | None], np.ndarray], voters: int, rounds: int = EM_ROUNDS) -> LabelModel:
    """Expectation maximisation; step gives the statistics of all data under a model."""
    model, weight, shared = None, np.ones(voters), np.eye(voters)
    for i in range(rounds):
        sums = step(model)
        clean, toxic = sums[:2]
        rate = sums[2 : 2 + 6 * voters].reshape(voters, 2, 3) + 0.5
        rate = rate / rate.sum(axis=2, keepdims=True)
        cross = sums[2 + 6 * voters :].reshape(voters, voters) / max(1.0, clean + toxic)
        sd = np.sqrt(np.diag(cross))
        # what the classes explain leaves hardly any variance, and what is left then tells nothing
        corr = cross / (np.outer(sd, sd) + LEAST_VARIANCE)
        # what voters share is seen while the classes are still rough; later those follow the voters that repeat one another
        if i == 1:
            weight, shared = 1 / np.maximum(1.0, np.clip(corr, 0, None).sum(axis=1)), corr
        new = LabelModel(float(np.clip(toxic / max(1.0, clean + toxic), 0.001, 0.99)), rate, weight, shared)
        if i > 3 and max(abs(new.prior - model.prior), np.abs(new.rate - model.rate).max()) < 1e-3:
            return new
        model = new
    return model


def train_linear(rows: list[np.ndarray], target: np.ndarray, width: int, rounds: int = 300, ridge: float = 2e-4) -> tuple[np.ndarray, float]:
    """Logistic regression on sparse presence features by Adam over the whole sample; classes weigh alike."""
    index = np.concatenate([*rows, np.empty(0, np.int64)]).astype(np.int64)
    owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    w, b = np.zeros(width), 0.0
    m, v = np.zeros(width + 1), np.zeros(width + 1)
    balance = target / max(1e-9, target.sum()) + (1 - target) / max(1e-9, (1 - target).sum())
    balance *= len(rows) / balance.sum()
    for step in range(1, rounds + 1):
        z = np.bincount(owner, w[index], len(rows)) + b
        err = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - target) * balance / len(rows)
        grad = np.append(np.bincount(index, err[owner], width) + ridge * w, err.sum())
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        move = 0.05 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w, b = w - move[:-1], b - move[-1]
    return w, float(b)


@dataclass(frozen=True)
class Features:
    """What was found once in all documents: (key, held_out, f: sorted numbers of the terms, v: the votes as digits 0 to 2)."""

    rows: DataFrame
    voters: Voters


@dataclass(frozen=True)
class Model:
    """Weight of each term by its number, and the bias; without terms every score is that of the bias."""

    weights: np.ndarray
    bias: float


def find_features(docs: DataFrame, voters: Voters, *, key: str, text: str) -> Features:
    shared = docs.sparkSession.sparkContext.broadcast(voters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        memo = _known_terms(own.term)
        for batch in batches:
            found = [{own.term[f] for f in features(t.as_py(), memo) if f in own.term} for t in batch.column(2)]
            votes = ["".join(str(x + 1) for x in own.votes(f, t.as_py() or "")) for f, t in zip(found, batch.column(2), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([sorted(f) for f in found], pa.list_(pa.int32())), pa.array(votes, pa.string())], names=["k", "held_out", "f", "v"])

    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key).alias("k"), held_out(F.col(key)).alias("held_out"), F.col(text).alias("t"))
    return Features(stored(rows.mapInArrow(run, f"k {kind}, held_out boolean, f array<int>, v string"), "toxicity-features"), voters)


def _as_votes(v: pa.Array, y: pa.Array) -> np.ndarray:
    """Votes -1, 0, 1 in rows; the last column is the given label's."""
    table = np.frombuffer("".join(v.to_pylist()).encode(), np.uint8).reshape(len(v), -1).astype(float) - ord("1")
    label = [0 if x is None else 2 * x - 1 for x in y.to_pylist()]
    return np.column_stack([table, np.array(label, float)])


def _distributed_step(patterns: DataFrame, free_weight: float) -> Callable[[LabelModel | None], np.ndarray]:
    """Statistics of a table of patterns (v, y, n): a row of sums from each task, added up. A document without a label counts
    free_weight, so that the many of them can't turn the classes into something else than what the labels are about."""

    def step(model: LabelModel | None) -> np.ndarray:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = None
            for batch in batches:
                if batch.num_rows:
                    votes = _as_votes(batch.column(0), batch.column(1))
                    n = batch.column(2).to_numpy().astype(float) * np.where(votes[:, -1] == 0, free_weight, 1.0)
                    own = statistics(votes, n, model)
                    total = own if total is None else total + own
            if total is not None:
                yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64()))], names=["s"])

        parts = sorted((r.s for r in patterns.coalesce(PARTS).mapInArrow(run, "s array<double>").collect()), key=lambda s: tuple(s[:8]))
        return np.sum([np.array(s) for s in parts], axis=0)

    return step


def fit(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", label: str = "toxic", per_class: int = PER_CLASS, unlabelled: int = UNLABELLED, supervision: str = "weak") -> tuple[Features, Model]:
    """supervision: `weak` trains on the label model's posteriors, `gold` on the given labels alone (to compare with)."""
    if supervision not in ("weak", "gold"):
        raise ValueError(f"no supervision {supervision!r}")
    gold = stored(gold_labels(labels, key, label), "toxicity-labels")
    have = {(r.y, r.mining): r.n for r in gold.groupBy("y", "mining").agg(F.count(F.lit(1)).alias("n")).collect()}
    by_class = lambda n, mining: ((F.col("y") == 1) & _draw(F.col("k"), n, mining(1))) | ((F.col("y") == 0) & _draw(F.col("k"), n, mining(0)))
    # 2 * per_class rows in expectation: a broadcast of fixed size
    fold = gold.where("mining").where(by_class(per_class, lambda y: have.get((y, True), 0))).select("k", "y")
    sample = stored(docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(fold), "k").select("y", "t"), "toxicity-sample")
    terms = _mine(sample)
    size = {r.y: r.n for r in sample.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    found = find_features(docs, Voters(terms, size.get(1, 0), size.get(0, 0)), key=key, text=text)
    if not terms:
        return found, Model(np.zeros(0), -30.0)
    seen = found.rows.where("NOT held_out AND k IS NOT NULL").select("k", "v").join(gold, "k", "left")
    patterns = stored(seen.where("NOT coalesce(mining, false)").groupBy("v", "y").agg(F.count(F.lit(1)).alias("n")), "toxicity-votes")
    total = found.rows.count()
    some = gold.where(by_class(per_class, lambda y: have.get((y, True), 0) + have.get((y, False), 0))).select("k", "y")
    taught = found.rows.where("NOT held_out").join(F.broadcast(some), "k").select("y", "f", "v")
    if supervision == "weak":
        free = found.rows.where(F.col("k").isNotNull() & ~F.col("held_out") & _draw(F.concat(F.lit("u"), F.col("k").cast("string")), unlabelled, total)).join(F.broadcast(some.select("k")), "k", "left_anti")
        taught = taught.unionByName(free.select(F.lit(None).cast("int").alias("y"), "f", "v"))
    rows = taught.toArrow().combine_chunks()
    if not len(rows):
        return found, Model(np.zeros(0), -30.0)
    f = [np.asarray(x, np.int64) for x in rows["f"].to_pylist()]
    if supervision == "gold":
        target = np.array(rows["y"].to_pylist(), float)
    else:
        votes = _as_votes(rows["v"], rows["y"])
        n = {r.known: r.n for r in patterns.groupBy(F.col("y").isNotNull().alias("known")).agg(F.sum("n").alias("n")).collect()}
        step = _distributed_step(patterns, min(1.0, n.get(True, 0) / max(1, n.get(False, 0))) or 1.0)
        target = fit_label_model(step, votes.shape[1]).posterior(votes) if n else (votes[:, -1] + 1) / 2
    w, b = train_linear(f, target, len(terms))
    return found, Model(w, b)


def score(found: Features, model: Model, *, key: str = "doc_id") -> DataFrame:
    """(key, held_out, score, predicted) from the stored features; the model has TERMS weights at most."""
    shared = found.rows.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in batches:
            f = batch.column(2)
            count = pa.compute.list_value_length(f).to_numpy(zero_copy_only=False).astype(np.int64)
            z = np.full(len(f), own.bias)
            if len(own.weights):
                # one sum a row, in the order of the terms
                z += np.bincount(np.repeat(np.arange(len(f)), count), own.weights[f.flatten().to_numpy(zero_copy_only=False)], len(f))
            s = 1 / (1 + np.exp(-np.clip(z, -30.0, 30.0)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["k", "held_out", "score", "predicted"])

    kind = found.rows.schema["k"].dataType.simpleString()
    return found.rows.select("k", "held_out", "f").mapInArrow(run, f"k {kind}, held_out boolean, score double, predicted int").withColumnRenamed("k", key)


def classify(docs: DataFrame, labels: DataFrame, *, key: str = "doc_id", text: str = "text", label: str = "toxic", **options) -> DataFrame:
    return score(*fit(docs, labels, key=key, text=text, label=label, **options), key=key)
