"""Structured Streaming: running counts, windowed pairs of events, and runs of arriving sentences."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from letterlink.config import LinkConfig
from letterlink.operators.extract import runs
from letterlink.operators.model import CooccurrenceModel
from letterlink.operators.pairs import explode_pairs
from letterlink.sources.text import bare, drop_quotes, to_letters, to_sentences


def pair_counts(stream: DataFrame, keys: list[str], config: LinkConfig = LinkConfig(), *, text_column: str = "text") -> DataFrame:
    """(d, x, y, n): running counts of letters and pairs; the state has a row for each distinct pair."""
    sentences = to_sentences(stream, keys, text_column, quotes=False).withColumn("bare", bare(F.col("sentence"), config))
    return explode_pairs(to_letters(sentences, config), config).groupBy("d", "x", "y").agg(F.count("*").alias("n"))


def train(stream: DataFrame, keys: list[str], path: str, checkpoint: str, config: LinkConfig = LinkConfig(), **trigger) -> StreamingQuery:
    """Keep the newest counts as a table: each batch writes the whole, which stays as small as the alphabet's pairs."""

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/version={number}")

    counts = pair_counts(stream, keys, config)
    return counts.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def distinct_sentences(stream: DataFrame, keys: list[str], time: str, watermark: str = "1 hour", *, text_column: str = "text") -> DataFrame:
    """Sentences of a stream without those that came within the watermark: a quoted message counts once."""
    timed = stream.withColumn("_time", F.col(time).cast("timestamp")).withColumn(text_column, drop_quotes(F.col(text_column)))
    return to_sentences(timed, [*keys, "_time"], text_column).withWatermark("_time", watermark).dropDuplicatesWithinWatermark(["sentence"])


def score(stream: DataFrame, model: CooccurrenceModel, keys: list[str], threshold: float, path: str, checkpoint: str, **trigger) -> StreamingQuery:
    """Write the runs of arriving messages; each batch runs the batch plan against a fixed model."""

    def extract(batch: DataFrame, number: int) -> None:
        sentences = to_sentences(batch, keys).withColumn("bare", bare(F.col("sentence"), model.config))
        own = [*keys, "sent_no"]
        found = runs(model.score(to_letters(sentences, model.config), own), sentences, own, threshold, model.config)
        found.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(extract).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def window_counts(stream: DataFrame, symbol: str, time: str, width: str, slide: str | None = None, *, watermark: str = "1 hour") -> DataFrame:
    """(begins, symbol, n) of tumbling or sliding windows; what comes after the watermark is dropped and counted by Spark."""
    timed = stream.withColumn("_time", F.col(time).cast("timestamp")).withWatermark("_time", watermark)
    span = F.window("_time", width, slide) if slide else F.window("_time", width)
    return timed.groupBy(span.alias("w"), F.col(symbol).alias("symbol")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("begins"), "symbol", "n")


def window_pairs(stream: DataFrame, key: str, order: list[str], symbol: str, time: str, width: str, slide: str | None = None, *, watermark: str = "1 hour", d_max: int = 5) -> DataFrame:
    """(begins, d, x, y, n): as `events.window_pairs`, of windows that the watermark has closed. The state holds a key's symbols in each open window."""
    timed = stream.withColumn("_time", F.col(time).cast("timestamp")).withWatermark("_time", watermark)
    span = F.window("_time", width, slide) if slide else F.window("_time", width)
    packed = timed.groupBy(span.alias("w"), key).agg(F.sort_array(F.collect_list(F.struct(*order, F.col(symbol).alias("_symbol")))).alias("_rows"))
    symbols = packed.select("w", F.transform("_rows", lambda r: r["_symbol"]).alias("s"))
    at = symbols.select("w", "s", F.posexplode("s").alias("i", "x"))
    ends = F.array(*(F.struct(F.lit(d).alias("d"), F.get("s", F.col("i") + d).alias("y")) for d in range(1, d_max + 1)))
    pairs = at.select("w", "x", F.inline(ends)).where(F.col("y").isNotNull())
    return pairs.groupBy("w", "d", "x", "y").agg(F.count("*").alias("n")).select(F.col("w.start").alias("begins"), "d", "x", "y", "n")


def session_counts(stream: DataFrame, key: str, time: str, gap: str, *, watermark: str = "1 hour") -> DataFrame:
    """(key, begins, n): events of each session of a key."""
    timed = stream.withColumn("_time", F.col(time).cast("timestamp")).withWatermark("_time", watermark)
    return timed.groupBy(F.session_window("_time", gap).alias("w"), key).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("begins"), "n")


def event_pairs(stream: DataFrame, key: str, order: list[str], symbol: str, config: LinkConfig = LinkConfig()) -> DataFrame:
    """(key, d, x, y, n): pairs of symbols of a key, also across batches; the state is the key's last d_max symbols.

    Rows of a batch are ordered by `order`; those that come in a later batch count as later.
    """
    d_max = config.d_max
    kind = stream.schema[key].dataType.simpleString()

    def pair(name: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = list(state.get[0]) if state.exists else []
        counts: dict[tuple, int] = {}
        rows = pd.concat(list(batches)).sort_values(order)
        for y in rows["symbol"]:
            for d, x in enumerate(reversed(last), 1):
                counts[d, x, y] = counts.get((d, x, y), 0) + 1
            last = [*last, y][-d_max:]
        state.update((last,))
        yield pd.DataFrame([(name[0], d, x, y, n) for (d, x, y), n in counts.items()], columns=[key, "d", "x", "y", "n"])

    named = stream.select(key, *[F.col(c) for c in order if c != key], F.col(symbol).alias("symbol"))
    return named.groupBy(key).applyInPandasWithState(pair, f"{key} {kind}, d int, x string, y string, n long", "last array<string>", "append", GroupStateTimeout.NoTimeout)
