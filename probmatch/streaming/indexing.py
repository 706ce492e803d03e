"""An index that grows with a stream of texts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

from ..functions.alphabet import Alphabet
from ..operators import index
from ..sources.io import fresh_path


def append_stream(texts: DataFrame, prepare: Callable[[DataFrame], DataFrame], alphabet: Alphabet, path: str, **options) -> index.Index:
    """Index a stream of texts, of which `prepare` makes uncertain ones: every batch adds a part, sorted as a tree of its own
    under the batch's number, so that a batch that is run again replaces its part. Searches read all parts."""
    spark = texts.sparkSession

    def add(batch: DataFrame, number: int) -> None:
        index.write(index.build(prepare(batch), alphabet, **options), f"{path}/part-{number}", mode="overwrite")

    texts.writeStream.foreachBatch(add).option("checkpointLocation", fresh_path(spark, "index-stream")).trigger(availableNow=True).start().awaitTermination()
    return index.read(spark, f"{path}/part-*")
