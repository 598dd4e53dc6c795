"""Near-duplicate groups of texts by the Jaccard similarity of their word shingles.

Texts of equal shingle sets are one node. Two ways bring nodes together: SimHash fingerprints that differ by two bits at
most, found by their deletion variants, and MinHash bands, for the many alike texts whose fingerprints lie further apart.
Every link is decided on the shingle sets themselves. A band's members are held against its least node first. Pairs that this leaves apart are compared one by one
in small bands; in crowded ones, where their differences from the least node leave it possible that they are alike. So no
pair of a band that is alike goes unseen, unless other links already join it.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.llm.common import frugal, written
from letterlink.llm.graph import components
from letterlink.llm.simhash import SEED, first_of_groups, majority
from letterlink.llm.simhash import links as fingerprint_links

SHINGLE, SIMILARITY = 5, 0.8
#: Bands and the minima in each: a pair of similarity 0.8 shares a band with probability 1 - (1 - 0.8^5)^25 = 0.99995.
BANDS, ROWS = 25, 5
#: Members of a band that are compared pair by pair; larger bands go by what their members differ in from the majority of
#: about so many of them.
BUCKET, PICKED = 16, 32
#: Elements that one in so many members of a crowd differs in, or more, are listed by crowd and not met one by one.
FREQUENT = 16
_STEP = 1 << 12
_RNG = np.random.default_rng(11)
_FACTORS, _SHIFTS, _MIX = (_RNG.integers(0, 1 << 64, BANDS * ROWS, np.uint64) for _ in range(3))
_FACTORS |= np.uint64(1)
_MIX |= np.uint64(1)


def _hashes(text: str | None, shingle: int) -> np.ndarray:
    """The XXH64 hashes of the text's word shingles, repeats included; words and short texts as in `simhash.fingerprint`."""
    words = (text or "").encode().lower().split()
    if len(words) < shingle:
        words, shingle = [b" ".join(words)] if words else [], 1
    n = len(words) - shingle + 1
    runs = map(b" ".join, zip(*(words[k : k + n] for k in range(shingle)), strict=True))
    return np.fromiter(map(xxhash.xxh64_intdigest, runs, repeat(SEED)), np.uint64, n)


def shingles(text: str | None, *, shingle: int = SHINGLE) -> np.ndarray:
    """The distinct hashes of the text's word shingles, sorted."""
    return np.unique(_hashes(text, shingle))


def bands(hashes: np.ndarray) -> np.ndarray:
    """A key for each band of minima; no keys for an empty set, which only equals itself."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for first in range(0, len(hashes), _STEP):
        least = np.minimum(least, (hashes[first : first + _STEP, None] * _FACTORS + _SHIFTS).min(axis=0))
    least = (least ^ (least >> np.uint64(31))) * _MIX
    return (least ^ (least >> np.uint64(29))).reshape(BANDS, ROWS).sum(axis=1, dtype=np.uint64).view(np.int64)


def _lists(values: list[np.ndarray]) -> pa.Array:
    offsets = np.r_[0, np.cumsum([len(v) for v in values], dtype=np.int64)].astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int64), *values])))


@frugal
def _marks(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        nodes, prints, keys = np.zeros(batch.num_rows, np.uint64), np.zeros(batch.num_rows, np.uint64), []
        for k, t in enumerate(batch.column(1)):
            hashes = _hashes(t.as_py(), shingle)
            own, prints[k] = np.unique(hashes), majority(hashes)
            nodes[k] = xxhash.xxh64_intdigest(own.tobytes(), SEED)
            keys.append(bands(own))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(nodes.view(np.int64)), pa.array(prints.view(np.int64)), _lists(keys)], ["id", "text_hash", "node", "fp", "bands"])


@frugal
def _sets(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for first in range(0, batch.num_rows, 256):  # long texts have long sets
            part = batch.slice(first, 256)
            yield pa.RecordBatch.from_arrays([part.column(0), _lists([shingles(t.as_py(), shingle=shingle).view(np.int64) for t in part.column(1)])], ["node", "items"])


def _by_fingerprint(held: DataFrame) -> DataFrame:
    """(a, b): nodes brought together by fingerprints at two bits or fewer, given the (node, fp) of texts.

    The least node of a fingerprint stands for its others, so that a crowd of one fingerprint makes no pairs of its members.
    """
    least = written(held.groupBy("fp").agg(F.min("node").alias("least")), "fingerprints")
    near = fingerprint_links(least.select("fp"))
    across = near.join(least.toDF("a", "one"), "a").join(least.toDF("b", "two"), "b").select("one", "two")
    pairs = across.unionByName(held.join(least, "fp").select(F.col("least").alias("one"), F.col("node").alias("two"))).where("one <> two")
    return written(pairs.select(F.least("one", "two").alias("a"), F.greatest("one", "two").alias("b")).distinct(), "near")


def _banded(distinct: DataFrame) -> DataFrame:
    """(band, node, text_hash, head): the nodes of bands of two or more, with the least node of each."""
    member = distinct.select("node", "text_hash", F.explode("bands").alias("band"))
    heads = member.groupBy("band").agg(F.count("*").alias("n"), F.min("node").alias("head")).where("n > 1")
    return written(member.join(heads.select("band", "head"), "band"), "bands")


def _alike(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """The (a, b) pairs whose sets have at least this Jaccard similarity."""
    one = sets.select(F.col("node").alias("a"), F.col("items").alias("a_items"))
    two = sets.select(F.col("node").alias("b"), F.col("items").alias("b_items"))
    size = sets.select("node", F.size("items").alias("n"))
    fit = pairs.join(size.toDF("a", "a_n"), "a").join(size.toDF("b", "b_n"), "b")
    fit = fit.where(F.least("a_n", "b_n") >= similarity * F.greatest("a_n", "b_n") - 1e-9)
    both = F.size(F.array_intersect("a_items", "b_items"))
    return fit.join(one, "a").join(two, "b").where(both >= similarity * (F.col("a_n") + F.col("b_n") - both) - 1e-9).select("a", "b")


def _usual(rows: pd.DataFrame) -> pd.DataFrame:
    """The items that more than half of some sets hold."""
    items, n = np.unique(np.concatenate(rows["items"].to_list()), return_counts=True)
    return pd.DataFrame({"head": [rows["head"].iloc[0]], "usual": [items[2 * n > len(rows)]]})


def _differences(crowd: DataFrame, sets: DataFrame) -> DataFrame:
    """(head, node, n, apart, size): for each (head, node) its set's size and what it differs in from the crowd's usual set.

    The usual set is the majority of some `PICKED` members picked by a hash; any set would do, but from this one the
    differences are small.
    """
    counts = crowd.groupBy("head").agg(F.count("*").alias("members"))
    picked = crowd.join(counts, "head").where(F.pmod(F.xxhash64("node", "head"), F.col("members")) < PICKED).select("head", "node")
    usual = picked.join(sets, "node").select("head", "items").groupBy("head").applyInPandas(_usual, "head long, usual array<long>")
    met = crowd.select("head", "node").join(sets, "node").join(usual, "head", "left").withColumn("usual", F.coalesce("usual", F.array().cast("array<long>")))
    apart = F.array_union(F.array_except("items", "usual"), F.array_except("usual", "items"))
    return written(met.select("head", "node", F.size("items").alias("n"), apart.alias("apart")).withColumn("size", F.size("apart")), "differing")


def _pivots(differing: DataFrame, similarity: float) -> DataFrame:
    """(head, pivot): of each crowd the most usual member, whose difference is least beside its share of the reach.

    Two sets that are alike whatever their differences from the usual set share are each alike with this one.
    """
    spare = F.lit((1 - similarity) / (1 + similarity)) * F.col("n") - F.col("size")
    return differing.groupBy("head").agg(F.max(F.struct(spare.alias("spare"), "node")).alias("most")).select("head", F.col("most.node").alias("pivot"))


def _parities(items: str) -> dict[str, Column]:
    """256 bits of an array of hashes, in four longs: whether it has an odd number of items that fall on each bit. Each item
    in which two sets differ turns one bit, so sets differ in at least as many items as their bits do."""
    word = "aggregate(filter({0}, x -> (shiftrightunsigned(x, 6) & 3) = {1}), 0L, (s, x) -> s ^ shiftleft(1L, cast(x & 63 AS int)))"
    return {f"bits{k}": F.expr(word.format(items, k)) for k in range(4)}


def _crowded(differing: DataFrame, of: DataFrame, similarity: float) -> DataFrame:
    """(a, b): all pairs of one head and of different components that can be alike, and few others; (head, node, of, main).

    Two sets are alike if and only if they differ in at most (1 - s) / (1 + s) of the sum of their sizes, their reach. What
    they differ in is what their differences from the usual set differ in, so these must share half of what they have beyond
    the reach; and if each lists the rarest elements of its difference, as many as leave less than that, the lists meet. A
    list is short, as of a pair one difference is at least as large as the other, and one of the two nodes is outside the
    main component, where all differences are large. Copies that differ from the usual set each in its own way share only
    what is common among differences, which comes last, so that no pair of them is made.

    Lists of copies that lack parts of one usual set meet all the same, in pairs that grow with the square of the crowd. Such
    a pair is given only where it can be within its reach by what is left of both differences after the element in which they
    meet first, and by their parity bits; neither test rejects a pair that is alike.
    """
    placed = differing.join(of, ["head", "node"]).withColumn("inside", F.col("of") == F.col("main"))
    bounds = placed.groupBy("head").agg(F.count("*").alias("members"), F.max("n").alias("largest"), F.min(F.when(~F.col("inside"), F.col("size"))).alias("nearest")).where("nearest is not null")
    placed = written(placed.join(bounds, "head"), "placed")
    each = placed.select("head", "node", "members", F.explode("apart").alias("item"))
    shared = written(each.groupBy("head", "item").agg(F.count("*").alias("times"), F.max("members").alias("members")).where("times > 1"), "shared")
    # what many members of a head have is one list of the head, some FREQUENT differences long at most; only the rest is met by item
    in_order = F.sort_array(F.collect_list(F.struct("times", "item"))).getField("item")
    many = F.col("times") * FREQUENT >= F.col("members")
    often = shared.where(many).groupBy("head").agg(in_order.alias("often"))
    seldom = each.join(shared.where(~many).select("head", "item", "times"), ["head", "item"]).groupBy("head", "node").agg(in_order.alias("seldom"))
    ranked = placed.join(seldom, ["head", "node"], "left").join(often, "head", "left")
    # both orders are by times and item, and all of `seldom` comes before `often`; an intersection keeps the order of its first
    none = F.array().cast("array<long>")
    ranked = ranked.withColumn("items", F.concat(F.coalesce("seldom", none), F.array_intersect(F.coalesce("often", none), "apart")))
    reach = F.lit((1 - similarity) / (1 + similarity)) * (F.col("n") + F.least(F.col("n") / similarity, F.col("largest"))) + 1e-9
    outside = F.when(F.col("inside"), F.col("nearest")).otherwise(0)  # the least difference of a partner
    # elements that only one node has come first and meet nothing, so the others are told, after how many of those
    added = {"reach": reach, "outside": outside, "own": F.col("size") - F.size("items")} | _parities("apart")
    ranked = written(ranked.withColumns(added).drop("apart", "seldom", "often", "members"), "ranked")
    about = ["node", "of", "n", "size", *_parities("apart")]

    def told(partner: Column) -> DataFrame:
        """The lists of nodes whose partners have differences of this size at least; `after` elements follow each."""
        both = F.greatest(F.ceil((F.col("size") + partner - F.col("reach")) / 2), F.lit(1))
        length = (F.col("size") - both + 1 - F.col("own")).cast("int")
        lists = ranked.withColumn("length", length).where("length > 0")
        listed = lists.select("head", *about, "own", F.posexplode(F.slice("items", F.lit(1), F.col("length"))).alias("at", "item"))
        return listed.withColumn("after", F.col("size") - F.col("own") - F.col("at") - 1).drop("own", "at")

    larger = told(F.greatest(F.col("size") - F.col("reach"), F.col("outside")))
    smaller = told(F.greatest(F.col("size"), F.col("outside"))).withColumnsRenamed({c: f"b_{c}" for c in [*about, "after"]})
    limit = F.lit((1 - similarity) / (1 + similarity)) * (F.col("n") + F.col("b_n")) + 1e-9
    least = F.col("size") + F.col("b_size") - 2 * (1 + F.least("after", "b_after"))
    turned = sum((F.bit_count(F.col(c).bitwiseXOR(F.col(f"b_{c}"))) for c in _parities("apart")), F.lit(0))
    met = larger.join(smaller, ["head", "item"]).where("node <> b_node and of <> b_of and size >= b_size").where((least <= limit) & (turned <= limit))
    return met.select(F.least("node", "b_node").alias("a"), F.greatest("node", "b_node").alias("b")).distinct()


def grouped(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY) -> DataFrame:
    """(id, text_hash, node) for every row: `node` stands for the row's group of linked shingle sets."""
    kind = df.schema[id_column].dataType.simpleString()
    rows = df.select(df[id_column].alias("id"), df[text_column].alias("text"), F.xxhash64(df[text_column]).alias("text_hash"))
    marked = written(rows.mapInArrow(lambda b: _marks(b, shingle), f"id {kind}, text_hash long, node long, fp long, bands array<long>"), "marks")

    distinct = marked.groupBy("node").agg(F.first("bands").alias("bands"), F.min("text_hash").alias("text_hash"))
    near = _by_fingerprint(marked.where(F.size("bands") > 0).select("node", "fp").distinct())
    member = _banded(distinct)
    met = near.select(F.col("a").alias("node")).unionByName(near.select(F.col("b").alias("node")))
    named = member.select("node", "text_hash").unionByName(distinct.join(met, "node", "left_semi").select("node", "text_hash")).distinct()
    texts = rows.select("text", "text_hash").join(named, "text_hash").groupBy("node").agg(F.min("text").alias("text"))
    sets = written(texts.mapInArrow(lambda b: _sets(b, shingle), "node long, items array<long>"), "sets")

    stars = member.where("node <> head").select(F.col("head").alias("a"), F.col("node").alias("b")).distinct()
    links = written(_alike(stars, sets, similarity), "links")
    reached = components(links)
    # bands whose members are still apart: pairs across components in small ones; in crowds first all with the most usual member
    label = member.join(reached, "node", "left").select("band", "node", "head", F.coalesce("component", "node").alias("of"))
    apart = label.groupBy("band").agg(F.min("of").alias("low"), F.max("of").alias("high"), F.count("*").alias("n")).where("low <> high").select("band", "n")
    label = written(label.join(apart, "band"), "apart")
    small = label.where((F.col("n") <= BUCKET) & (F.col("node") != F.col("head")))  # those with the head were judged
    other = small.select("band", F.col("node").alias("b"), F.col("of").alias("b_of"))
    across = small.join(other, "band").where("node < b and of <> b_of").select(F.col("node").alias("a"), "b")
    # fingerprints: what bands have not joined yet
    a_of, b_of = reached.toDF("a", "a_of"), reached.toDF("b", "b_of")
    parted = near.join(a_of, "a", "left").join(b_of, "b", "left").where(F.coalesce("a_of", "a") != F.coalesce("b_of", "b"))
    across = across.unionByName(parted.select("a", "b"))
    crowd = written(label.where(F.col("n") > BUCKET).select("head", "node").distinct(), "crowd")
    differing = None if crowd.isEmpty() else _differences(crowd, sets)
    if differing is not None:
        pivots = written(_pivots(differing, similarity), "pivots")
        across = across.unionByName(crowd.join(pivots, "head").where("node <> pivot").select(F.least("node", "pivot").alias("a"), F.greatest("node", "pivot").alias("b")))
    links = links.unionByName(written(_alike(across.distinct(), sets, similarity), "links"))
    reached = components(links)
    if differing is not None:
        now = crowd.join(reached, "node", "left").select("head", "node", F.coalesce("component", "node").alias("of"))
        main = pivots.join(reached, F.col("pivot") == F.col("node"), "left").select("head", F.coalesce("component", "pivot").alias("main"))
        across = written(_crowded(differing, now.join(main, "head"), similarity), "across")
        links = links.unionByName(written(_alike(across, sets, similarity), "links"))
        reached = components(links)
    reached = reached.withColumnRenamed("component", "group")
    return marked.join(reached, "node", "left").select(F.col("id").alias(id_column), "text_hash", F.coalesce("group", "node").alias("node"))


def keep_one(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", **options) -> DataFrame:
    """The rows of `df` that stay when each group keeps one document, chosen as `simhash.keep_one` does."""
    return first_of_groups(df, grouped(df, id_column=id_column, text_column=text_column, **options), id_column, text_column)
