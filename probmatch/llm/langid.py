"""Language identification with language-bitmask n-gram filters.

One Bloom filter a language, stored bit-sliced: a slot holds one bit of every language's filter, so that a look-up
ANDs a few slots and returns the set of languages that know the n-gram. A document's languages are counted over its
n-grams; a count c out of n with false-positive rate f is corrected to (c - n f) / (1 - f), and the largest decides.

The filters are fitted on at most SAMPLE_DOCS labelled documents of each language, drawn by a hash of the id; an
n-gram enters the filter of each language in which it is at least SHARE times as frequent as where it is most
frequent. Every language is learned; a slot has as many 64-bit words as they need. A language keeps its MAX_GRAMS most
frequent n-grams, or its share of TOTAL_GRAMS where there are many languages; more than MAX_LANGS of them raise an error,
as a column with so many values is no language column.

Defined cases: a null text or one without a letter is `und` with score 0; a text with letters but no known n-gram
gets the most frequent language with score 0; ties go to the more frequent language; without any labelled document
every text is `und`; rows are judged one by one; empty tables give an empty result; texts of any length are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out

GRAM = 4
SLOTS_LOG2 = 21
HASHES = 3
SAMPLE_DOCS = 3000
MAX_GRAMS = 150_000
TOTAL_GRAMS = 64 * MAX_GRAMS
MAX_LANGS = 1024
MIN_COUNT = 3
SHARE = 0.4
UNKNOWN = "und"

_P = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F))
_letters: np.ndarray | None = None


def _is_letter() -> np.ndarray:
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _letters


def grams(text: str | None) -> np.ndarray | None:
    """Hashes of the n-grams of the lower-cased letters, words apart by one space; None without a letter."""
    code = np.frombuffer((text or "").lower().encode("utf-32-le", "replace"), np.uint32)
    letter = _is_letter()[code]
    if not letter.any():
        return None
    code = np.where(letter, code, np.uint32(32))
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    code = np.concatenate([[32, 32], code[keep], [32, 32]]).astype(np.uint64)
    n = len(code) - GRAM + 1
    h = np.zeros(n, np.uint64)
    for i in range(GRAM):
        h += code[i : i + n] * _P[i]
    h ^= h >> np.uint64(31)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ h >> np.uint64(29)


def slots(h: np.ndarray) -> Iterator[np.ndarray]:
    step = (h >> np.uint64(40)) | np.uint64(1)
    for k in range(HASHES):
        yield ((h + np.uint64(k) * step) & np.uint64((1 << SLOTS_LOG2) - 1)).astype(np.int64)


class Filters:
    """The bit-sliced filters of some languages, the more frequent ones first; 64 languages a word, 8 where those do."""

    def __init__(self, langs: list[str], known: list[np.ndarray]):
        self.langs = langs
        self.kind = np.uint64 if len(langs) > 8 else np.uint8
        self.per_word = 64 if len(langs) > 8 else 8
        self.tables = [np.zeros(1 << SLOTS_LOG2, self.kind) for _ in range(0, len(langs), self.per_word)]
        fill = []
        for i, h in enumerate(known):
            table, bit = self.tables[i // self.per_word], self.kind(1 << i % self.per_word)
            for at in slots(h):
                table[np.unique(at)] |= bit
        for i in range(len(langs)):
            fill.append(np.count_nonzero(self.tables[i // self.per_word] & self.kind(1 << i % self.per_word)) / (1 << SLOTS_LOG2))
        self.false_rate = np.array(fill) ** HASHES

    def masks(self, h: np.ndarray) -> list[np.ndarray]:
        """For each n-gram the set of languages whose filter has it, a word at a time."""
        out: list[np.ndarray] = []
        for at in slots(h):
            got = [table[at] for table in self.tables]
            out = [a & b for a, b in zip(out, got, strict=True)] if out else got
        return out

    def decide(self, text: str | None) -> tuple[str, float]:
        h = grams(text)
        if h is None or not self.langs:
            return UNKNOWN, 0.0
        words = self.masks(h)
        count = np.array([np.count_nonzero(words[i // self.per_word] & self.kind(1 << i % self.per_word)) for i in range(len(self.langs))])
        true = np.maximum(0.0, (count - len(h) * self.false_rate) / (1 - self.false_rate))
        best = int(np.argmax(true))
        return self.langs[best], float(true[best] / true.sum()) if true[best] > 0 else 0.0


def fit(docs: DataFrame, *, key: str = "doc_id", text: str = "text", lang: str = "lang", sample_docs: int = SAMPLE_DOCS) -> Filters:
    """Filters from a bounded sample of the documents that aren't held out and have a language and a text."""
    able = docs.where(~held_out(F.col(key)) & F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(key).alias("k"), F.col(text).alias("t"), F.col(lang).alias("l"))
    found = able.groupBy("l").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "l").limit(MAX_LANGS + 1).collect()
    langs = [r.l for r in found]
    if len(langs) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} languages")
    if not langs:
        return Filters([], [])
    spread = 1_000_000
    rate = F.element_at(F.create_map(*(F.lit(x) for r in found for x in (r.l, min(spread, -(-sample_docs * spread // r.n))))), F.col("l"))
    sample = able.where(F.col("l").isin(langs)).where(F.pmod(F.xxhash64("k"), F.lit(spread)) < rate).select("l", "t")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own: dict[str, list[np.ndarray]] = {}
            for x, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if (h := grams(t.as_py())) is not None:
                    own.setdefault(x, []).append(h)
            for x, parts in own.items():
                h, n = np.unique(np.concatenate(parts), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([x] * len(h)), pa.array(h.view(np.int64)), pa.array(n)], names=["l", "h", "n"])

    counts = sample.mapInArrow(run, "l string, h long, n long").groupBy("l", "h").agg(F.sum("n").alias("n"))
    total = F.sum("n").over(_by("l"))
    ranked = counts.select("l", "h", "n", total.alias("total"), F.row_number().over(_by("l").orderBy(F.desc("n"), "h")).alias("rank"))
    rows = ranked.where((F.col("n") >= MIN_COUNT) & (F.col("rank") <= min(MAX_GRAMS, TOTAL_GRAMS // len(langs)))).toPandas()
    rows["rate"] = rows["n"] / rows["total"]
    rows = rows[rows["rate"] >= SHARE * rows.groupby("h")["rate"].transform("max")]
    return Filters(langs, [rows.loc[rows["l"] == x, "h"].to_numpy(np.int64).view(np.uint64) for x in langs])


def _by(col: str):
    from pyspark.sql import Window

    return Window.partitionBy(col)


def predict(docs: DataFrame, filters: Filters, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, held_out, lang_pred, score); the filters are broadcast, 2 ** SLOTS_LOG2 slots whatever the input."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [shared.value.decide(t.as_py()) for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([x for x, _ in out], pa.string()), pa.array([y for _, y in out], pa.float64())], names=["k", "held_out", "lang_pred", "score"])

    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key).alias("k"), held_out(F.col(key)).alias("held_out"), F.col(text).alias("t"))
    return rows.mapInArrow(run, f"k {kind}, held_out boolean, lang_pred string, score double").withColumnRenamed("k", key)


def identify(docs: DataFrame, *, key: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    return predict(docs, fit(docs, key=key, text=text, lang=lang), key=key, text=text)
