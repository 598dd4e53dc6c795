"""SimHash fingerprints and near-duplicate groups, found by deletion-variant signatures.

A fingerprint of 64 bits is cut into fewer segments than a plain pigeonhole would need: with d differing bits allowed,
d // 2 + 1 segments leave one in which two linked fingerprints differ by at most one bit. Each segment is indexed under all
of its one-wildcard variants (the segment without one of its bits); an equality join on (segment, wildcard, rest) brings
together all fingerprints that may be linked, and the whole fingerprints are then compared.

Groups of a variant with more members than `bucket` are not compared pair by pair: their fingerprints are linked exactly
through the values at distance one (two fingerprints differ by at most two bits if and only if they have such a value, or
one of themselves, in common), which takes 65 rows a fingerprint and no pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import fresh_names, id_name, one_row, written
from letterlink.llm.graph import components

BITS, SEED = 64, 42
#: Members of a variant that are compared pair by pair; larger groups take the exact other way.
BUCKET = 16
_STEP = 1 << 18
_TABLE = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)


def bit_counts(hashes: np.ndarray) -> np.ndarray:
    """How many of the hashes have each of the 64 bits set, lowest bit first."""
    octets = hashes.astype("<u8").view(np.uint8).reshape(-1, 8)
    return np.concatenate([np.bincount(octets[:, k], minlength=256) @ _TABLE for k in range(8)])


def fingerprint(text: str | None, *, shingle: int = 3) -> int:
    """Majority bits of the XXH64 hashes (seed 42) of the text's word shingles, repeats included.

    A-Z are lower-cased; words are runs of anything but ASCII white space. A text of fewer words than a shingle has its
    whole word sequence as its only one; a text without words, or null, has fingerprint zero.
    """
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) < shingle:
        words = [b" ".join(words)]
        shingle = 1
    total, counts = len(words) - shingle + 1, np.zeros(BITS, np.int64)
    for first in range(0, total, _STEP):
        part = words[first : first + _STEP + shingle - 1]
        n = len(part) - shingle + 1
        runs = map(b" ".join, zip(*(part[k : k + n] for k in range(shingle)), strict=True))
        counts += bit_counts(np.fromiter(map(xxhash.xxh64_intdigest, runs, repeat(SEED)), np.uint64, n))
    return int.from_bytes(np.packbits(counts * 2 > total, bitorder="little").tobytes(), "little")


def majority(hashes: np.ndarray) -> int:
    """The fingerprint of these hashes, which `fingerprint` makes of a text's; zero if there are none."""
    counts = sum((bit_counts(hashes[first : first + _STEP]) for first in range(0, len(hashes), _STEP)), np.zeros(BITS, np.int64))
    return int.from_bytes(np.packbits(counts * 2 > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", shingle: int = 3) -> DataFrame:
    """(id, text_hash, fp): one row for each row of `df`, the fingerprint as a signed long; other columns are dropped."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = np.fromiter((fingerprint(t.as_py(), shingle=shingle) for t in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(values.view(np.int64))], ["id", "text_hash", "fp"])

    kind = df.schema[id_column].dataType.simpleString()
    rows = df.select(df[id_column].alias("id"), df[text_column].alias("text"), F.xxhash64(df[text_column]).alias("text_hash"))
    return rows.mapInArrow(run, f"id {kind}, text_hash long, fp long").withColumnRenamed("id", id_column)


def as_hex(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def variants(distinct: DataFrame, segments: int = 2) -> DataFrame:
    """(variant, fp): the one-wildcard variants of every segment; a variant holds segment, wildcard and the other bits."""
    width = BITS // segments
    keys = []
    for s in range(segments):
        part = F.shiftrightunsigned("fp", s * width).bitwiseAND(F.lit((1 << width) - 1))
        for i in range(width):
            rest = part.bitwiseAND(F.lit(((1 << width) - 1) & ~(1 << i)))
            keys.append(rest.bitwiseOR(F.lit((s * width + i) << width)))
    return distinct.select(F.explode(F.array(*keys)).alias("variant"), "fp")


def _first_meeting(variant: Column, difference: Column, distance: int) -> Column:
    """Whether two fingerprints are near, and this is the first of the variants that they share.

    Equal lower segments share all of its variants, those that differ by one bit only that of the bit, and others meet in
    the upper segment, which is then equal.
    """
    width = BITS // 2
    lower = F.bit_count(difference.bitwiseAND(F.lit((1 << width) - 1)))
    wildcard = F.shiftrightunsigned(variant, width)
    first = ((lower == 0) & (wildcard == 0)) | ((lower == 1) & (wildcard < width)) | ((lower > 1) & (wildcard == width))
    return (F.bit_count(difference) <= distance) & first


def links(distinct: DataFrame, *, distance: int = 2, bucket: int = BUCKET) -> DataFrame:
    """(a, b) pairs of fingerprints whose transitive closure is that of all pairs at `distance` or fewer bits.

    `distinct` has one row for each fingerprint. Members of small variant groups give each pair that is near; those of
    large groups give stars around the values near to them.
    """
    if distance != 2:
        raise ValueError("two segments with one wildcard each find pairs at two bits or fewer")
    member = written(variants(distinct), "variants")
    shared = member.groupBy("variant").agg(F.count("*").alias("n")).where("n > 1")
    counted = written(member.join(shared, "variant"), "shared")
    small = counted.where(F.col("n") <= bucket).groupBy("variant").agg(F.collect_list("fp").alias("fps"))
    one = small.select("variant", F.explode("fps").alias("a"), "fps")
    near = one.select("a", F.explode(F.filter("fps", lambda b: (F.col("a") < b) & _first_meeting(F.col("variant"), F.col("a").bitwiseXOR(b), distance))).alias("b"))

    crowded = counted.where(F.col("n") > bucket).select("fp").distinct()
    balls = crowded.select("fp", F.explode(F.array(F.col("fp"), *(F.col("fp").bitwiseXOR(F.lit(_signed(1 << i))) for i in range(BITS)))).alias("centre"))
    least = balls.groupBy("centre").agg(F.min("fp").alias("a"))
    star = balls.join(least, "centre").where("a <> fp").select("a", F.col("fp").alias("b")).distinct()
    return near.unionByName(star)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def grouped(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", shingle: int = 3, distance: int = 2, bucket: int = BUCKET) -> DataFrame:
    """(id, text_hash, fp, node, component): `node` is the fingerprint that stands for the row's group."""
    marked = written(fingerprints(df, id_column=id_column, text_column=text_column, shingle=shingle), "fingerprints")
    least = written(marked.groupBy("fp").agg(F.min(id_column).alias("least")), "distinct")
    reached = components(links(least.select("fp"), distance=distance, bucket=bucket))
    joined = least.join(reached.withColumnsRenamed({"node": "fp", "component": "node"}), "fp", "left").withColumn("node", F.coalesce("node", "fp"))
    name = joined.groupBy("node").agg(F.min("least").alias("component"))
    label = joined.join(name, "node").select("fp", "node", "component")
    return marked.join(label, "fp").select(id_column, "text_hash", "fp", "node", "component")


def near_duplicates(df: DataFrame, **options) -> DataFrame:
    """(id, fp, component): the fingerprint of every row and the smallest id that links of fingerprints lead to.

    Rows of equal fingerprint are one node. Null ids take part but never name a component, unless it has no other.
    No rows in, no rows out; repeated rows stay repeated. Options as in `grouped`.
    """
    return grouped(df, **options).drop("text_hash", "node")


def keep_one(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", **options) -> DataFrame:
    """The rows of `df`, with all their columns, that stay when each near-duplicate group keeps one document.

    The one with the smallest id stays (null ids last); among texts of that id, the one with the smallest hash; of equal
    rows, one. Nothing else is dropped.
    """
    return first_of_groups(df, grouped(df, id_column=id_column, text_column=text_column, **options), id_column, text_column)


def first_of_groups(df: DataFrame, groups: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """The rows of `df` that `keep_one` keeps, given (id, text_hash, node) of every row."""
    chosen = groups.groupBy("node").agg(F.min(F.struct(F.col(id_column).isNull().alias("none"), F.col(id_column).alias("id"), F.col("text_hash").alias("hash"))).alias("first"))
    name, mark = fresh_names(df.columns, "_name", "_hash")
    chosen = chosen.select(id_name(F.col("first.id")).alias(name), F.col("first.hash").alias(mark))
    named = df.withColumns({name: id_name(F.col(id_column)), mark: F.xxhash64(text_column)})
    # rows of one id and text differ in other columns at most; of those the least stays
    once = named.join(chosen, [name, mark], "left_semi").groupBy(name, mark).agg(one_row(df).alias("_row"))
    return once.select(*(F.col("_row").getField(c).alias(c) for c in df.columns))
