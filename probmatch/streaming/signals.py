"""Uncertain symbols as a stream: sources, motif search with state, windows, joins, duplicates.

A motif search keeps the last m + k - 1 symbols of each source; whatever ends at a new symbol is scored exactly. The
batch form reads the same stretches with a window over the source's events, so both give the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.alphabet import ALPHABETS
from ..kernels import automaton
from ..operators.model import position_hash
from ..sources.io import fresh_path, load

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
ALPHABET = ALPHABETS["event5"]
OUT = "user_id long, event_id long, len int, prob double"
#: How long the state of a user without waiting events is kept.
IDLE_MS = 90 * 24 * 3_600_000


def source(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The events as a file stream; the files are made in time order, so that a batch for each keeps it."""
    path = fresh_path(spark, "events")
    load(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props").repartitionByRange(files, "ts").sortWithinPartitions("ts", "event_id").write.parquet(path)
    return spark.readStream.schema(EVENT).parquet(path)


def arriving(rows: DataFrame, order: Column, parts: int = 4) -> DataFrame:
    """rows as a stream that brings them by `order` (a whole number), a file and so a batch for each of `parts` equal stretches."""
    spark = rows.sparkSession
    path = fresh_path(spark, "arriving")
    low, high = rows.agg(F.min(order), F.max(order)).first()
    part = F.least(F.lit(parts - 1), F.floor((order - F.lit(low or 0)) * parts / F.lit(max(1, (high or 0) - (low or 0)))))
    for i in range(parts):
        rows.where(part == i).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")


def drain(stream: DataFrame) -> DataFrame:
    """Run a stream over what is there, append its rows to files, and read them."""
    spark = stream.sparkSession
    path = fresh_path(spark, "stream")
    stream.writeStream.format("parquet").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start(f"{path}/rows").awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows")


def symbol() -> tuple[Column, Column, Column]:
    """(letter, other letter or null, chance of the letter) of an event; the event's id decides whether it is uncertain."""
    z = position_hash(F.col("event_id"), F.lit(0), 17)
    u = F.floor(z / 100).cast("long")
    ch = F.upper(F.substring("event_type", 1, 1))
    other = F.substring(F.lit(ALPHABET.letters), ((F.instr(F.lit(ALPHABET.letters), ch) + u % 4) % 5 + 1).cast("int"), F.lit(1))
    loose = z % 100 < 16
    return ch, F.when(loose, other), F.when(~loose, 1.0).when(F.floor(u / 4) % 2 == 0, 0.5).otherwise(0.75)


def symbols(events: DataFrame) -> DataFrame:
    ch, other, p = symbol()
    return events.select("user_id", "event_id", "ts", ch.alias("ch"), other.alias("other"), p.alias("p"))


def _row(ch: str, other: str | None, p: float) -> np.ndarray:
    out = np.zeros(len(ALPHABET.letters))
    out[ALPHABET.code(ch)] = p
    if other:
        out[ALPHABET.code(other)] += 1 - p
    return out


def _endings(rows: list[np.ndarray], motif: str, k: int, tau: float) -> list[tuple[int, float]]:
    """(length, chance) of the stretches that end with the last row and match."""
    m, out = len(motif), []
    aut = automaton.build(ALPHABET.codes(motif), k, len(ALPHABET.letters))
    for n in range(max(1, m - k), min(m + k, len(rows)) + 1):
        p = float(automaton.match_probability(aut, np.stack(rows[-n:])[None], k)[0, n])
        if p > tau:
            out.append((n, p))
    return out


def motif_batch(events: DataFrame, motif: str, k: int, tau: float) -> DataFrame:
    """(user_id, event_id of the last symbol, len, prob); a bounded window over each user's ordered events."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-(len(motif) + k - 1), 0)
    rows = symbols(events).withColumn("last", F.collect_list(F.struct("ch", "other", "p")).over(w)).select("user_id", "event_id", "last")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = [(u, e, n, p) for u, e, last in batch.itertuples(index=False) for n, p in _endings([_row(x["ch"], x["other"], x["p"]) for x in last], motif, k, tau)]
            yield pd.DataFrame(out, columns=["user_id", "event_id", "len", "prob"]).astype({"user_id": "int64", "event_id": "int64", "len": "int32", "prob": "float64"})

    return rows.mapInPandas(run, OUT)


def motif_stream(events: DataFrame, motif: str, k: int, tau: float) -> DataFrame:
    """The same rows from a stream: a user's last symbols are the state."""
    keep = len(motif) + k - 1

    def run(key, batches, state):
        rows = [tuple(x) for x in zip(*state.get, strict=True)] if state.exists else []
        new = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out = []
        for e in new.itertuples(index=False):
            rows = [*rows, (e.ch, e.other or "", float(e.p))][-(keep + 1) :]
            out += [(key[0], e.event_id, n, p) for n, p in _endings([_row(*x) for x in rows], motif, k, tau)]
        rows = rows[-keep:] if keep else []
        state.update(tuple(list(c) for c in zip(*rows, strict=True)) if rows else ([], [], []))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "len", "prob"]).astype({"user_id": "int64", "event_id": "int64", "len": "int32", "prob": "float64"})

    return symbols(events).groupBy("user_id").applyInPandasWithState(run, OUT, "ch array<string>, other array<string>, p array<double>", "append", "NoTimeout")


def motif_reordered(stream: DataFrame, motif: str, k: int, tau: float, delay: str) -> DataFrame:
    """The motif search over events that come out of order by less than `delay`: a user's events wait in the state until the
    watermark has passed them and are then read in the order of their times. Events behind the watermark come too late and
    are dropped; a user's state goes when nothing waits any more and IDLE_MS have passed."""
    keep = len(motif) + k - 1
    kinds = "ts array<long>, id array<long>, ch array<string>, other array<string>, p array<double>, read int"

    def run(key, batches, state):
        # `read` rows of the state are behind the watermark already; the others wait
        rows, read = [], 0
        if state.exists:
            *cols, read = state.get
            rows = list(zip(*cols, strict=True))
        if not state.hasTimedOut:
            for batch in batches:
                rows += [(e.ts.value // 1_000_000, e.event_id, e.ch, e.other or "", float(e.p)) for e in batch.itertuples(index=False)]
        mark, out = state.getCurrentWatermarkMs(), []
        rows = rows[:read] + sorted(rows[read:])
        while read < len(rows) and rows[read][0] < mark:
            read += 1
            out += [(key[0], rows[read - 1][1], n, p) for n, p in _endings([_row(*x[2:]) for x in rows[max(0, read - keep - 1) : read]], motif, k, tau)]
        done = max(0, read - keep)
        rows, read = rows[done:], read - done
        waiting = [x[0] for x in rows[read:]]
        if not waiting and state.hasTimedOut and not out:
            state.remove()
        else:
            state.update((*(list(c) for c in zip(*rows, strict=True)), read) if rows else ([], [], [], [], [], 0))
            state.setTimeoutTimestamp(max(mark + 1, min(waiting)) if waiting else mark + IDLE_MS)
        yield pd.DataFrame(out, columns=["user_id", "event_id", "len", "prob"]).astype({"user_id": "int64", "event_id": "int64", "len": "int32", "prob": "float64"})

    return symbols(stream.withWatermark("ts", delay)).groupBy("user_id").applyInPandasWithState(run, OUT, kinds, "append", "EventTimeTimeout")
