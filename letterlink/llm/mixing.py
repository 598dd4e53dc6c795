"""Mixing sources to target weights by drawing fixed-length blocks of words.

The words of each source, document after document, form one stream that is cut into blocks of equal length. The mix is a
sequence of output shards of equally many slots, each slot one block. Every shard draws how many of its slots each source
gets from a multinomial over what the sources still owe, so that the whole mix meets the targets to a block. The slots of
a source are numbered through; the j-th takes, in pass j // blocks, the block to which a keyed permutation of that pass
maps j % blocks. A pass takes each block once, so no document is taken more often than there are passes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import WORD, driver_table, fresh_names, frugal, id_name, one_row, running_totals, written

#: Words of a block, slots of an output shard, passes over a source at most, groups of shards that the driver draws for.
BLOCK, SLOTS, PASSES, GROUPS = 64, 8192, 3, 1024
WEIGHTS = (5, 2, 1)
_M1, _M2, _GOLD = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


def _scramble(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def permute(index: np.ndarray, size: int, key: int, *, rounds: int = 5) -> np.ndarray:
    """Where a permutation of range(size), fixed by the key, maps each index: a balanced Feistel network, walked on until inside."""
    half = max(1, (max(size - 1, 1).bit_length() + 1) // 2)
    low, shift = np.uint64((1 << half) - 1), np.uint64(half)
    with np.errstate(over="ignore"):
        keys = _scramble(np.uint64(key % (1 << 64)) + _GOLD * np.arange(1, rounds + 1, dtype=np.uint64))

        def once(x: np.ndarray) -> np.ndarray:
            left, right = x >> shift, x & low
            for k in keys:
                left, right = right, left ^ (_scramble(right + k) & low)
            return (left << shift) | right

        out = once(index.astype(np.uint64))
        while (outside := np.flatnonzero(out >= np.uint64(size))).size:
            out[outside] = once(out[outside])
    return out.astype(np.int64)


def water_fill(sizes: list[int], weights: list[float], cap: float) -> list[float]:
    """Shares of sum(sizes) by weight, where none is above cap times its size and what others can't take is reshared."""
    targets, left, total = [0.0] * len(sizes), set(range(len(sizes))), float(sum(sizes))
    while left:
        rate = total / sum(weights[i] for i in left)
        full = {i for i in left if rate * weights[i] > cap * sizes[i]}
        for i in full or left:
            targets[i] = cap * sizes[i] if full else rate * weights[i]
        total -= sum(targets[i] for i in full)
        left = left - full if full else set()
    return targets


def draw(owed: np.ndarray, size: int, rng: np.random.Generator) -> np.ndarray:
    """Multinomial counts of `size` slots with odds by what is owed; what exceeds it is drawn again among the others."""
    owed, counts = owed.astype(np.int64), np.zeros(len(owed), np.int64)
    while (rest := size - int(counts.sum())) > 0 and (room := owed - counts).any():
        counts = np.minimum(owed, counts + rng.multinomial(min(rest, int(room.sum())), room / room.sum()))
    return counts


@dataclass(frozen=True)
class Mix:
    """What a mix is made of, in tables of the shared folder.

    `sources`: source, number (by code point, null last), size, target, blocks, slots.
    `documents`: id, hash (of the text), source, number, size, first_word, place (both counted within the source).
    `slots`: shard, slot, number, taken_pass, block.
    """

    sources: DataFrame
    documents: DataFrame
    slots: DataFrame
    block: int

    def fragments(self) -> DataFrame:
        """(number, place, id, hash, size, block, from_word, words): the piece of each document in each block that it reaches."""
        b = F.lit(self.block)
        end = F.col("first_word") + F.col("size")
        spread = self.documents.where("size > 0").withColumn("block", F.explode(F.sequence(F.floor(F.col("first_word") / b), F.floor((end - 1) / b))))
        begin = F.greatest(F.col("first_word"), F.col("block") * b)
        return spread.select("number", "place", "id", "hash", "size", "block", (begin - F.col("first_word")).alias("from_word"), (F.least(end, (F.col("block") + 1) * b) - begin).alias("words"))

    def placed(self) -> DataFrame:
        """(number, block, shard, slot, taken_pass, place, id, hash, size, from_word, words): what stands in each slot of the mix.

        A slot has a row for each document that reaches into its block; documents without words stand nowhere.
        """
        return self.slots.join(self.fragments(), ["number", "block"])

    def taken(self) -> DataFrame:
        """(id, size, source, number, taken): the words that the mix takes of each document, repeats counted."""
        used = self.placed().groupBy("number", "place").agg(F.sum("words").alias("taken"))
        joined = self.documents.join(used, ["number", "place"], "left")
        return joined.select("id", "size", "source", "number", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def plan(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", source_column: str = "source", weights: tuple[float, ...] = WEIGHTS, passes: int = PASSES, block: int = BLOCK, slots: int = SLOTS, seed: int = 20) -> Mix:
    """Lay out the mix of all rows. Weights go to the sources in turn, by code point, null last.

    Null texts and texts without words have size 0 and are never taken. The same rows give the same mix, however they are
    partitioned. One row for each source comes to the driver, and at most `GROUPS` draws leave it.
    """
    spark = df.sparkSession
    text = F.col(text_column)
    sized = written(df.select(F.col(id_column).alias("id"), F.col(source_column).alias("source"), F.xxhash64(text).alias("hash"), F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long").alias("size")), "sizes")
    found = sorted(sized.groupBy("source").agg(F.sum("size").alias("size")).collect(), key=lambda r: (r["source"] is None, r["source"]))
    sizes = [r["size"] for r in found]
    targets = water_fill(sizes, [float(weights[i % len(weights)]) for i in range(len(found))], float(passes))
    blocks = [-(-s // block) for s in sizes]
    quota = [min(passes * n, round(t / s * n)) if s else 0 for s, t, n in zip(sizes, targets, blocks, strict=True)]
    rows = [(r["source"], i, sizes[i], targets[i], blocks[i], quota[i]) for i, r in enumerate(found)]
    kind = df.schema[source_column].dataType.simpleString()
    sources = driver_table(spark, rows, f"source {kind}, number int, size long, target double, blocks long, slots long")

    numbered = sized.join(sources.select(F.col("source").alias("_source"), "number"), F.col("source").eqNullSafe(F.col("_source"))).drop("_source")
    order = [F.col("id"), F.col("hash"), F.col("size")]
    documents = written(running_totals(numbered, "number", order, {"first_word": F.col("size"), "place": F.lit(1)}), "documents")

    drawn = written(_slots(spark, np.array(quota, np.int64), blocks, slots, seed), "slots")
    return Mix(sources, documents, drawn, block)


def _slots(spark, quota: np.ndarray, blocks: list[int], per_shard: int, seed: int) -> DataFrame:
    """(shard, slot, number, taken_pass, block): groups of shards are drawn by the driver, their shards by the executors."""
    total = int(quota.sum())
    shards = -(-total // per_shard)
    each = max(1, -(-shards // GROUPS))
    rows, owed, rng = [], quota.copy(), np.random.default_rng(seed)
    for g in range(-(-shards // each)):
        first = g * each * per_shard
        counts = draw(owed, min(each * per_shard, total - first), rng)
        rows.append((g, g * each, counts.tolist(), (quota - owed).tolist()))
        owed -= counts

    @frugal
    def run(frames: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for frame in frames:
            for row in frame.to_pylist():
                mine, place = np.array(row["counts"], np.int64), np.array(row["earlier"], np.int64)
                local = np.random.default_rng([seed, 1, row["group_no"]])
                shard = row["first_shard"]
                while mine.any():
                    counts = draw(mine, min(per_shard, int(mine.sum())), local)
                    number = np.repeat(np.arange(len(counts)), counts)
                    j = np.concatenate([np.arange(p, p + n) for p, n in zip(place, counts, strict=True)])
                    taken_pass, block = np.zeros(len(j), np.int64), np.zeros(len(j), np.int64)
                    for s in np.flatnonzero(counts):
                        own = number == s
                        taken_pass[own], at = np.divmod(j[own], blocks[s])
                        for e in np.unique(taken_pass[own]):
                            these = np.flatnonzero(own)[taken_pass[own] == e]
                            block[these] = permute(at[taken_pass[own] == e], blocks[s], (seed << 48) ^ (int(s) << 20) ^ int(e))
                    order = local.permutation(len(j))
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(j), shard)), pa.array(np.arange(len(j), dtype=np.int32)), pa.array(number[order].astype(np.int32)), pa.array(taken_pass[order].astype(np.int32)), pa.array(block[order])], ["shard", "slot", "number", "taken_pass", "block"])
                    mine, place, shard = mine - counts, place + counts, shard + 1

    groups = driver_table(spark, rows, "group_no long, first_shard long, counts array<long>, earlier array<long>")
    return groups.repartition(max(1, len(rows)), "group_no").mapInArrow(run, "shard long, slot int, number int, taken_pass int, block long")


def cut_words(text: str, spans: list[tuple[int, int]]) -> str:
    """The words of the spans (first word, number of words, ascending) as they stand in the text; gaps become a line feed."""
    raw = np.frombuffer(text.encode(), np.uint8)
    word = np.r_[False, ~((raw == 0x20) | ((raw >= 0x09) & (raw <= 0x0D))), False]
    edges = np.flatnonzero(word[1:] != word[:-1])
    begins, ends = edges[::2], edges[1::2]
    merged: list[list[int]] = []
    for first, n in spans:
        if merged and merged[-1][1] == first:
            merged[-1][1] = first + n
        else:
            merged.append([first, first + n])
    return "\n".join(raw[begins[a] : ends[b - 1]].tobytes().decode() for a, b in merged)


def _cut(texts: pd.Series, spans: pd.Series) -> pd.Series:
    return pd.Series([None if t is None or s is None else cut_words(t, [(int(x["from_word"]), int(x["words"])) for x in s]) for t, s in zip(texts, spans, strict=True)], dtype=object)


def mixed_documents(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", source_column: str = "source", length_column: str = "n_chars", **options) -> DataFrame:
    """The mix as documents: a row, with all columns of `df`, for each pass in which the mix takes words of a document.

    A pass that takes all words of a document keeps its text; one that takes some of its blocks keeps the words of those,
    as they stand in the text, pieces that don't touch being joined by a line feed; the length column follows. Documents
    of which the mix takes no word have no row. Rows of equal id, text and source count as one document that comes several
    times, with the least of their other columns; a null source is a source like others.
    """
    made = plan(df, id_column=id_column, text_column=text_column, source_column=source_column, **options)
    spans = made.placed()
    per_pass = spans.groupBy("number", "place", "id", "hash", "size", "taken_pass").agg(F.sort_array(F.collect_list(F.struct("from_word", "words"))).alias("all_spans"), F.sum("words").alias("n"))
    name, mark, of, cut = fresh_names(df.columns, "_name", "_hash", "_source", "_spans")
    numbered = per_pass.join(made.sources.select("number", "source"), "number")
    pieces = numbered.select(id_name(F.col("id")).alias(name), F.col("hash").alias(mark), id_name(F.col("source")).alias(of), F.when(F.col("n") != F.col("size"), F.col("all_spans")).alias(cut))
    keys = [name, mark, of]
    named = df.withColumns({name: id_name(F.col(id_column)), mark: F.xxhash64(text_column), of: id_name(F.col(source_column))})
    least = named.groupBy(*keys).agg(one_row(df).alias("_row"))
    once = least.select(*keys, *(F.col("_row").getField(c).alias(c) for c in df.columns))
    joined = once.join(pieces, keys)
    text = F.col(text_column)
    out = joined.withColumn(text_column, F.when(F.col(cut).isNull(), text).otherwise(F.pandas_udf(_cut, "string")(F.when(F.col(cut).isNotNull(), text), F.col(cut))))
    if length_column in df.columns:
        out = out.withColumn(length_column, F.length(text_column).cast(df.schema[length_column].dataType))
    return out.select(*df.columns)
