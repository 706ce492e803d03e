"""Line deduplication over levelled sorted runs of line hashes.

A run is a table (h1, h2, n, last): a 128-bit line hash, the number of documents that hold the line, the largest of
their ids; its files are sorted by hash. A batch of documents adds one run at level 0. When a level holds `fanout`
runs they are merged into one run of the next level, so a key is rewritten a logarithmic number of times. A new
batch is checked by a merge anti-join of its keys with the runs before it.

`dedup_lines` takes a whole table as batches, the largest ids first: one pass writes the line hashes (a few bytes a
line) in the shared folder, a subfolder for each batch. Every batch adds its run. A key that no earlier run has is new,
and its last document in the batch is its last one at all, so those lines stay for good; the other lines of the batch
have a later holder and wait. At the end compaction leaves one run, and waiting lines go if that run counts enough
documents. Texts are shuffled once, to meet the positions of their dropped lines.

Defined cases: a null or empty text is one empty line; a null doc_id counts as no document, so its lines are neither
counted nor dropped; repeated rows (same id, same text) are decided alike and count once; all other columns pass
through; an empty table gives an empty result; a text may hold any number of lines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACES, ascii_lower, fresh_path, let, stored, text_of, unused

MIN_CHARS = 40
MIN_DOCS = 5
BATCHES = 8
FANOUT = 4
#: Frequent keys are broadcast up to this many rows (under 50 bytes each); beyond it the sides are merge-joined.
BROADCAST_ROWS = 200_000

RUN = "h1 long, h2 long, n long, last long"


def line_key(line: Column) -> Column:
    return ascii_lower(F.regexp_replace(line, f"^[{SPACES}]+|[{SPACES}]+$", ""))


class LineRuns:
    """Levelled store of sorted runs in a folder; runs are immutable, a merge writes a new one."""

    def __init__(self, spark: SparkSession, path: str | None = None, fanout: int = FANOUT):
        if fanout < 2:
            raise ValueError("fanout must be at least 2")
        self.spark, self.path, self.fanout = spark, path or fresh_path(spark, "line-runs"), fanout
        self.levels: list[list[str]] = []
        self._made = 0

    def read(self, runs: list[str]) -> DataFrame:
        return self.spark.read.schema(RUN).parquet(*runs) if runs else self.spark.createDataFrame([], RUN)

    def all(self) -> DataFrame:
        return self.read([r for level in self.levels for r in level])

    def merged(self, runs: DataFrame) -> DataFrame:
        return runs.groupBy("h1", "h2").agg(F.sum("n").alias("n"), F.max("last").alias("last"))

    def _write(self, level: int, rows: DataFrame) -> str:
        self._made += 1
        name = f"{self.path}/level{level}-run{self._made}"
        rows.sortWithinPartitions("h1", "h2").write.parquet(name)
        self.levels += [[] for _ in range(level + 1 - len(self.levels))]
        self.levels[level].append(name)
        return name

    def add(self, lines: DataFrame) -> DataFrame:
        """lines: distinct (h1, h2, doc) of a batch whose documents no run has seen. Gives the rows of its run whose key is new."""
        before = self.all()
        run = self._write(0, lines.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n"), F.max("doc").alias("last")))
        self.compact()
        return self.unseen(self.read([run]), before)

    def compact(self, full: bool = False) -> None:
        """Merge each level that is full; with full=True leave a single run."""
        level = 0
        while level < len(self.levels):
            if len(self.levels[level]) >= self.fanout:
                runs, self.levels[level] = self.levels[level], []
                self._write(level + 1, self.merged(self.read(runs)))
            level += 1
        runs = [r for own in self.levels for r in own]
        if full and len(runs) > 1:
            self.levels = [[] for _ in self.levels]
            self._write(len(self.levels), self.merged(self.read(runs)))

    def unseen(self, lines: DataFrame, runs: DataFrame | None = None) -> DataFrame:
        """The lines whose key is in no run: a merge anti-join."""
        return lines.join((self.all() if runs is None else runs).select("h1", "h2").hint("merge"), ["h1", "h2"], "left_anti")

    def frequent(self, min_docs: int) -> DataFrame:
        """Keys found in min_docs documents or more, summed over all runs."""
        rows = self.all() if sum(map(len, self.levels)) == 1 else self.merged(self.all())
        return rows.where(F.col("n") >= min_docs)


def hashed_lines(docs: DataFrame, *, key: str = "doc_id", text: str = "text", min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc, th, pos, h1, h2) of every line whose key has at least min_chars code points; th tells apart texts of one id."""
    keys = F.transform(F.split(text_of(text), "\n"), lambda x, i: F.struct(F.when(F.length(x) >= min_chars, line_key(x)).alias("k"), i.alias("pos")))
    lines = docs.where(F.col(key).isNotNull()).select(F.col(key).alias("doc"), F.xxhash64(text_of(text)).alias("th"), F.explode(F.filter(keys, lambda x: F.length(x["k"]) >= min_chars)).alias("x"))
    return lines.select("doc", "th", "x.pos", F.xxhash64("x.k").alias("h1"), F.xxhash64(F.lit(1), "x.k").alias("h2"))


def dropped_positions(docs: DataFrame, *, key: str = "doc_id", text: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, batches: int = BATCHES) -> DataFrame:
    """(doc, th, gone): the sorted line numbers that a document loses."""
    spark = docs.sparkSession
    # Any cuts of the ids are right; these make batches of like size.
    cuts = docs.agg(F.percentile_approx(key, [i / batches for i in range(1, batches)], 1000)).first()[0] if batches > 1 else None
    batch = sum((F.when(F.col("doc") <= c, 1).otherwise(0) for c in cuts or []), F.lit(0))
    hashed = hashed_lines(docs, key=key, text=text, min_chars=min_chars)
    path, waiting = fresh_path(spark, "lines"), fresh_path(spark, "waiting-lines")
    hashed.withColumn("batch", batch).write.partitionBy("batch").parquet(path)
    lines = spark.read.schema(hashed.schema.add("batch", "integer")).parquet(path)
    runs = LineRuns(spark)
    for b in range(len(cuts or []) + 1):
        own = lines.where(F.col("batch") == b).drop("batch")
        new = stored(runs.add(own.select("h1", "h2", "doc").distinct()).select("h1", "h2", F.col("last").alias("doc")), "new-keys")
        own.join(new.hint("merge"), ["h1", "h2", "doc"], "left_anti").write.mode("append").parquet(waiting)
    runs.compact(full=True)
    hot = stored(runs.frequent(min_docs), "frequent-lines")
    few = hot.count() <= BROADCAST_ROWS
    hit = spark.read.schema(hashed.schema).parquet(waiting).join(hot.hint("broadcast" if few else "merge"), ["h1", "h2"])
    return hit.groupBy("doc", "th").agg(F.sort_array(F.collect_set("pos")).alias("gone"))


def kept_text(lines: Column, gone: Column) -> Column:
    """The lines outside the sorted positions gone, joined again: the stretches between dropped lines, in a row."""
    edge = lambda g, j: F.coalesce(F.get(g, j), F.lit(-1))
    stretch = lambda x, g: F.transform(F.sequence(F.lit(0), F.size(g)), lambda j: F.slice(x, edge(g, j - 1) + 2, F.coalesce(F.get(g, j), F.size(x)) - edge(g, j - 1) - 1))
    return F.when(gone.isNull(), F.array_join(lines, "\n")).otherwise(let(lines, lambda x: F.array_join(F.flatten(stretch(x, gone)), "\n")))


def _decided(docs: DataFrame, key: str, text: str, **options) -> tuple[DataFrame, Column]:
    """docs with a column of the positions that go, and that column; its name is one that docs doesn't have."""
    doc, th, gone = (unused(docs, x) for x in ("__doc", "__th", "__gone"))
    found = dropped_positions(docs, key=key, text=text, **options).select(F.col("doc").alias(doc), F.col("th").alias(th), F.col("gone").alias(gone))
    return docs.join(found, (F.col(key) == F.col(doc)) & (F.xxhash64(text_of(text)) == F.col(th)), "left"), F.col(gone)


def dedup_lines(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with the repeated lines taken out of the text; every document stays, all columns as they came."""
    rows, gone = _decided(docs, key, text, **options)
    kept = F.when(gone.isNull(), F.col(text)).otherwise(kept_text(F.split(text_of(text), "\n"), gone))
    return rows.select(*(kept.alias(c) if c == text else F.col(f"`{c}`") for c in docs.columns))


def line_report(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """n_lines, n_dropped and the hash of the kept text of each document."""
    rows, gone = _decided(docs, key, text, **options)
    lines = F.split(text_of(text), "\n")
    kept = F.when(gone.isNull(), text_of(text)).otherwise(kept_text(lines, gone))
    return rows.select(key, F.size(lines).cast("long").alias("n_lines"), F.coalesce(F.size(gone), F.lit(0)).cast("long").alias("n_dropped"), F.sha2(kept, 256).alias("kept_sha256"))


ORACLE = r"""
WITH l AS (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents),
k AS (SELECT doc_id, i, line, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
hot AS (SELECT key, max(doc_id) AS last FROM k WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
j AS (SELECT k.doc_id, i, line, coalesce(k.doc_id < hot.last, false) AS gone FROM k LEFT JOIN hot USING (key))
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM j GROUP BY doc_id
"""
