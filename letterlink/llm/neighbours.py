"""Approximate nearest neighbours by inner product: one forest of hash-prefix trees over all vectors.

A tree gives every vector a long hash string. Its digits each name the axis of a random rotation along which the vector
reaches furthest, and to which side; vectors near in angle agree in a digit far more often than others. In a tree's sorted
order the vectors that share a prefix are a range, a node. A query descends in every tree to the node of its longest prefix;
if the nodes of all trees together hold too few entries, all trees ascend one digit, in step, until they hold enough.

The trees lie in one table that is dealt out by node, and a query goes to its nodes alone. A node with many vectors is cut
into parts, one with many queries into chunks, so that no task holds more than a part and a chunk, however the vectors lie;
copies of a vector only add parts to their nodes. Nodes hold vectors at eight bits a component, which choose the few
candidates of a query whose inner products are then computed on the original vectors.

How many trees there are, and how many entries a query needs, is fitted to the table: a bounded sample of queries is answered
exactly, and the cheapest setting that finds enough of the true neighbours is taken. Nothing else depends on the table's size.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from letterlink.llm.common import written

#: Numbers of trees to choose from; queries of the sample; share of their true neighbours to be found.
TREES, SAMPLE, TARGET = (4, 8, 12, 16, 24, 32, 48, 64, 96, 128), 200, 0.95
#: What moving a copy of a vector to a tree costs, in comparisons of a query with an entry.
COPY = 100
#: Entries asked of a query's nodes, as a share of what the sample's nodes hold at the fitted depth.
SLACK = 0.5
#: Vectors of a part and queries of a chunk; candidates kept beyond k until the exact products; rows hashed at a time.
PART, CHUNK, SPARE, ROWS = 8192, 2048, 40, 2048
_NODE = ["width", "tree", "depth", "prefix"]


def usable(df: DataFrame, id_column: str, vector_column: str) -> DataFrame:
    """(id, vector as doubles) of rows with an id and a vector that is neither null nor empty nor zero, all of it finite."""
    rows = df.select(F.col(id_column).cast("long").alias("id"), F.col(vector_column).cast("array<double>").alias("vector"))
    fine = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return rows.where(F.col("id").isNotNull() & F.col("vector").isNotNull() & fine & F.exists("vector", lambda x: x != 0))


@lru_cache(maxsize=2)
def _turns(axes: int, count: int, seed: int) -> np.ndarray:
    """The first `count` random rotations of a width, made anew in each worker instead of being sent to it."""
    rng = np.random.default_rng([seed, axes - 1])
    return np.stack([np.linalg.qr(rng.normal(size=(axes, axes)))[0].astype(np.float32) for _ in range(count)])


class Forest:
    """The rotations of all trees for vectors of one width, fixed by a seed.

    Inner products become angles by one more component: a vector shorter than the longest gets what makes all norms equal,
    a query gets zero there.
    """

    def __init__(self, width: int, longest: float, *, trees: int, depth: int, seed: int = 3):
        self.longest, self.trees, self.depth, self.axes, self.seed = longest, trees, depth, width + 1, seed

    def strings(self, vectors: np.ndarray, *, query: bool = False) -> np.ndarray:
        """(vector, tree, depth) prefixes as whole numbers: the one of depth d holds the first d + 1 digits."""
        lack = np.zeros(len(vectors)) if query else np.sqrt(np.maximum(self.longest**2 - (vectors * vectors).sum(axis=1), 0))
        extended = (np.column_stack([vectors, lack]) / self.longest).astype(np.float32)
        digits = np.empty((len(vectors), self.trees * self.depth), np.int64)
        for k, turn in enumerate(_turns(self.axes, self.trees * self.depth, self.seed)):
            turned = extended @ turn
            far = np.abs(turned).argmax(axis=1)
            digits[:, k] = far * 2 + (turned[np.arange(len(far)), far] > 0)
        out = digits.reshape(len(vectors), self.trees, self.depth)
        for d in range(1, self.depth):
            out[:, :, d] += out[:, :, d - 1] * (2 * self.axes)
        return out


@dataclass(frozen=True)
class Fitted:
    """What the sample gave for one width: trees in use, entries that a query's nodes must hold, share of neighbours found.

    `depth` digits are the most. `at_root` says that even all trees at one digit find too little (few hundred vectors in
    directions at random), so that queries ascend to the root, which is the whole table.
    """

    width: int
    rows: int
    longest: float
    depth: int
    trees: int
    entries: float
    found: float
    at_root: bool = False


def _matrix(column: pa.ListArray, width: int) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(-1, width)


def _nearest_of_sample(rows: DataFrame, sample: np.ndarray, uids: np.ndarray, width: int, k: int) -> DataFrame:
    """(q, uid, score): the k largest inner products of each sampled query with the rows of its width, in full."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = [np.zeros((len(sample), 0)), np.zeros((len(sample), 0), np.int64)]
        for batch in batches:
            for first in range(0, batch.num_rows, ROWS):
                part = batch.slice(first, ROWS)
                ids = part.column(0).to_numpy()
                scores = sample @ _matrix(part.column(1), width).T
                scores[uids[:, None] == ids] = -np.inf
                scores, ids = np.hstack([best[0], scores]), np.hstack([best[1], np.broadcast_to(ids, (len(sample), len(ids)))])
                near = np.argsort(-scores, axis=1, kind="stable")[:, :k]
                best = [np.take_along_axis(scores, near, axis=1), np.take_along_axis(ids, near, axis=1)]
        q = np.repeat(np.arange(len(sample)), best[0].shape[1])
        keep = np.isfinite(best[0].ravel())
        yield pa.RecordBatch.from_arrays([pa.array(q[keep]), pa.array(best[1].ravel()[keep]), pa.array(best[0].ravel()[keep])], ["q", "uid", "score"])

    each = rows.where(F.col("width") == width).select("uid", "vector").mapInArrow(run, "q long, uid long, score double")
    rank = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "uid"))
    return each.withColumn("rank", rank).where(F.col("rank") <= k)


def _hashed(rows: DataFrame, width: int, forest: Forest, *, query: bool = False, codes: bool = False) -> DataFrame:
    """(width, uid, strings) of the rows of a width, with the vector at eight bits a component where `codes` is set."""
    names = ["uid", "strings", *(["codes", "scale"] if codes else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first in range(0, batch.num_rows, ROWS):
                part = batch.slice(first, ROWS)
                x = _matrix(part.column(1), width)
                own = forest.strings(x, query=query).reshape(len(x), -1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * own.shape[1]), pa.array(own.ravel()))
                columns = [part.column(0), lists]
                if codes:
                    scale = np.abs(x).max(axis=1)
                    packed = np.rint(x / scale[:, None] * 127).astype(np.int8)
                    columns += [pa.array([r.tobytes() for r in packed], pa.binary()), pa.array(scale)]
                yield pa.RecordBatch.from_arrays(columns, names)

    kinds = "uid long, strings array<long>" + (", codes binary, scale double" if codes else "")
    return rows.where(F.col("width") == width).select("uid", "vector").mapInArrow(run, kinds).withColumn("width", F.lit(width))


def _sizes(rows: DataFrame, width: int, forest: Forest, hashed: np.ndarray) -> np.ndarray:
    """How many rows the nodes hold that some hashed queries come to, in the shape of `hashed`; each task counts for itself."""
    spots = [np.unique(hashed[:, t, d], return_inverse=True) for t in range(forest.trees) for d in range(forest.depth)]
    names, ends = [n for n, _ in spots], np.cumsum([0, *(len(n) for n, _ in spots)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(ends[-1], np.int64)
        for batch in batches:
            for first in range(0, batch.num_rows, ROWS):
                own = forest.strings(_matrix(batch.slice(first, ROWS).column(1), width)).reshape(-1, len(names))
                for k, wanted in enumerate(names):
                    place = np.minimum(np.searchsorted(wanted, own[:, k]), len(wanted) - 1)
                    total[ends[k] : ends[k + 1]] += np.bincount(place[wanted[place] == own[:, k]], minlength=len(wanted))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["spot", "n"])

    each = rows.where(F.col("width") == width).select("uid", "vector").mapInArrow(run, "spot long, n long").groupBy("spot").agg(F.sum("n").alias("n"))
    total = np.zeros(ends[-1], np.int64)
    for r in each.collect():  # hashed.size rows at most
        total[r["spot"]] = r["n"]
    return np.stack([total[ends[k] + back.reshape(-1)] for k, (_, back) in enumerate(spots)], axis=1).reshape(hashed.shape)


def _nodes(strings: str, trees: int, depth: int, depths: Column | None = None) -> Column:
    """An array of (tree, depth, prefix) for the trees and all depths, or for those of the array `depths`."""
    wanted = depths if depths is not None else F.array(*map(F.lit, range(1, depth + 1)))
    tree = F.sequence(F.lit(0), F.lit(trees - 1))
    return F.flatten(F.transform(tree, lambda t: F.transform(wanted, lambda d: F.struct(t.alias("tree"), d.alias("depth"), F.when(d == 0, F.lit(0).cast("long")).otherwise(F.get(F.col(strings), t * depth + d - 1)).alias("prefix")))))


def fit(rows: DataFrame, queries: DataFrame, width: int, count: int, longest: float, *, k: int, trees: tuple[int, ...] = TREES, sample: int = SAMPLE, target: float = TARGET) -> Fitted:
    """Choose trees and entries for the rows of one width by `sample` queries at most, answered exactly.

    The driver gets the sampled vectors, their k neighbours each, and the sizes of the nodes that they come to.
    """
    axes = width + 1
    depth = max(1, math.ceil(math.log(max(2, count / k)) / math.log(2 * axes)))
    picked = queries.where(F.col("width") == width).orderBy(F.xxhash64("uid"), "uid").limit(sample).select("uid", "vector").collect()
    most = max(trees)
    if not picked:
        return Fitted(width, count, longest, depth, trees[0], 0.0, 1.0)
    uids, vectors = np.array([r["uid"] for r in picked], np.int64), np.array([r["vector"] for r in picked], float)
    forest = Forest(width, longest, trees=most, depth=depth)
    near = written(_nearest_of_sample(rows, vectors, uids, width, k), "near")
    hashed = forest.strings(vectors, query=True)
    pairs = near.join(rows.select("uid", "vector"), "uid").select("q", "vector").collect()
    if not pairs:
        return Fitted(width, count, longest, depth, trees[0], 0.0, 1.0)
    of = np.array([r["q"] for r in pairs])
    agree = forest.strings(np.array([r["vector"] for r in pairs], float)) == hashed[of]  # (pair, tree, depth)
    sizes = _sizes(rows, width, forest, hashed)
    share = queries.where(F.col("width") == width).count() / count
    options = []
    for t in trees:
        for d in range(depth):
            found, cost = float(agree[:, :t, d].any(axis=1).mean()), float(sizes[:, :t, d].sum(axis=1).mean())
            options.append((found < target, share * cost + COPY * t if found >= target else -found, t, d, found))
    short, _, t, d, found = min(options)
    if short:  # all trees at one digit find too little: every query ascends to the root
        return Fitted(width, count, longest, depth, 1, float(count), 1.0, True)
    return Fitted(width, count, longest, depth, t, SLACK * float(np.median(sizes[:, :t, d].sum(axis=1))), found)


def prepared(vectors: DataFrame, *, every: int, id_column: str, vector_column: str) -> tuple[DataFrame, DataFrame]:
    """All usable rows with a number of their own that stands in the files, and those that ask."""
    rows = usable(vectors, id_column, vector_column).withColumns({"width": F.size("vector"), "uid": F.monotonically_increasing_id()})
    rows = written(rows, "vectors")
    return rows, rows.where(F.pmod("id", F.lit(every)) == 0)


def candidates(rows: DataFrame, queries: DataFrame, fitted: Fitted, *, keep: int, at_root: bool = False, part: int = PART, chunk: int = CHUNK) -> DataFrame:
    """(query, uid, near): the `keep` best of each query in each of its nodes, by products at eight bits, and no others.

    Trees are ascended to the first digit at most, or all queries ask the whole table (`at_root`).
    """
    width, trees, depth = fitted.width, fitted.trees, fitted.depth
    forest = Forest(width, fitted.longest, trees=trees, depth=depth)
    stored = written(_hashed(rows, width, forest, codes=True), "strings")
    asking = _hashed(queries, width, forest, query=True).select("uid", F.inline(_nodes("strings", trees, depth))).withColumn("width", F.lit(width))
    asking = written(asking.withColumnRenamed("uid", "query"), "asking")
    spots = asking.groupBy(*_NODE).agg(F.count("*").alias("asked"))
    held = stored.select("width", F.inline(_nodes("strings", trees, depth))).groupBy(*_NODE).agg(F.count("*").alias("n"))
    spots = written(spots.join(held, _NODE, "left").select(*_NODE, F.coalesce("n", F.lit(0)).alias("held")), "spots")
    goal = queries.where(F.col("width") == width).select(F.col("uid").alias("query"), "vector")
    if at_root:
        goal = goal.withColumn("depth", F.lit(0))
    else:
        reach = asking.join(spots, _NODE).groupBy("query", "depth").agg(F.sum("held").alias("entries")).where(F.col("entries") >= fitted.entries)
        goal = goal.join(reach.groupBy("query").agg(F.max("depth").alias("depth")), "query", "left").withColumn("depth", F.coalesce("depth", F.lit(1)))
    goal = written(goal, "goal")
    # at the root one tree says all
    chosen = asking.join(goal.select("query", "depth"), ["query", "depth"])
    root = goal.where("depth = 0").select("query", "depth", F.lit(width).alias("width"), F.lit(0).alias("tree"), F.lit(0).cast("long").alias("prefix"))
    chosen = written(chosen.select("query", *_NODE).unionByName(root.select("query", *_NODE)), "chosen")
    asked = chosen.groupBy(*_NODE).agg(F.count("*").alias("asked"))
    known = asked.join(spots.select(*_NODE, "held"), _NODE, "left").withColumn("held", F.coalesce("held", F.lit(fitted.rows)))
    cut = written(known.select(*_NODE, F.ceil(F.col("held") / part).cast("int").alias("parts"), F.ceil(F.col("asked") / chunk).cast("int").alias("chunks")).where("parts > 0"), "nodes")
    depths = sorted(r["depth"] for r in cut.select("depth").distinct().collect())  # `depth` + 1 of them at most
    if not depths:
        return rows.sparkSession.createDataFrame([], "query long, uid long, near double")

    def spread(n: str, key: str, salt: str) -> Column:
        return F.pmod(F.xxhash64(key, F.lit(salt)), F.col(n)).cast("int")

    def all_of(n: str) -> Column:
        return F.explode(F.sequence(F.lit(0), F.col(n) - 1))

    placed = stored.select("uid", "codes", "scale", "width", F.inline(_nodes("strings", trees, depth, F.array(*map(F.lit, depths)))))
    placed = placed.where("depth > 0 or tree = 0")
    placed = placed.join(cut, _NODE).select(*_NODE, spread("parts", "uid", "part").alias("part"), all_of("chunks").alias("chunk"), "uid", "codes", "scale")
    going = chosen.join(cut, _NODE).join(goal.select("query", "vector"), "query")
    going = going.select(*_NODE, all_of("parts").alias("part"), spread("chunks", "query", "chunk").alias("chunk"), "query", "vector")

    def meet(asks: pa.Table, holds: pa.Table) -> pa.Table:
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
        if len(asks) and len(holds):
            uids, scale = holds.column("uid").to_numpy(), holds.column("scale").to_numpy().astype(np.float32)
            x = np.frombuffer(b"".join(holds.column("codes").to_pylist()), np.int8).reshape(len(holds), -1).astype(np.float32) * (scale / 127)[:, None]
            ids, q = asks.column("query").to_numpy(), _matrix(asks.column("vector").combine_chunks(), width).astype(np.float32)
            for first in range(0, len(q), 256):
                scores = q[first : first + 256] @ x.T
                scores[ids[first : first + 256, None] == uids] = -np.inf
                near = np.argpartition(-scores, keep, axis=1)[:, :keep] if len(uids) > keep else np.broadcast_to(np.arange(len(uids)), scores.shape)
                got = np.take_along_axis(scores, near, axis=1)
                fine = np.isfinite(got)
                out.append((np.broadcast_to(ids[first : first + 256, None], near.shape)[fine], uids[near][fine], got[fine].astype(np.float64)))
        return pa.table([np.concatenate([o[k] for o in out]) for k in range(3)], names=["query", "uid", "near"])

    keys = [*_NODE, "part", "chunk"]
    going = going.toDF(*going.columns)  # columns of its own, as both sides come from the same rows
    return going.groupBy(*keys).cogroup(placed.groupBy(*keys)).applyInArrow(meet, "query long, uid long, near double")


def search(vectors: DataFrame, *, every: int = 20, k: int = 20, id_column: str = "vec_id", vector_column: str = "embedding", trees: tuple[int, ...] = TREES, sample: int = SAMPLE, target: float = TARGET, part: int = PART, chunk: int = CHUNK) -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest inner products found for each row whose id `every` divides.

    A row is no candidate of itself, but of its repeats (rows of one id are told apart). Equal scores rank the smaller id
    first. Vectors that are null, empty, zero or not finite take no part, nor rows without an id; vectors of different
    lengths do not meet. The scores are sums in double precision of the original components, in their order. A query gets k
    rows, or all that there are, as it ascends to the root where its nodes hold too few.
    """
    rows, queries = prepared(vectors, every=every, id_column=id_column, vector_column=vector_column)
    facts = rows.groupBy("width").agg(F.count("*").alias("n"), F.max(F.aggregate("vector", F.lit(0.0), lambda s, x: s + x * x)).alias("longest")).collect()  # a row for each length
    found = rows.sparkSession.createDataFrame([], "query long, uid long, near double")
    for r in facts:
        fitted = fit(rows, queries, r["width"], r["n"], math.sqrt(r["longest"]) * (1 + 1e-9), k=k, trees=trees, sample=sample, target=target)
        one = written(candidates(rows, queries, fitted, keep=k + SPARE, at_root=fitted.at_root, part=part, chunk=chunk), "found")
        # queries whose nodes hold fewer than k others, in all trees together, ascend to the root
        got = one.groupBy("query").agg(F.count_distinct("uid").alias("n"))
        own = queries.where(F.col("width") == r["width"]).join(got.withColumnRenamed("query", "uid"), "uid", "left")
        few = written(own.where(F.coalesce("n", F.lit(0)) < min(k, r["n"] - 1)).select(*queries.columns), "few")
        if not fitted.at_root and not few.isEmpty():
            one = one.unionByName(candidates(rows, few, fitted, keep=k + SPARE, at_root=True, part=part, chunk=chunk))
        found = found.unionByName(one)
    return ranked(rows, queries, written(found, "found"), k)


def ranked(rows: DataFrame, queries: DataFrame, found: DataFrame, k: int) -> DataFrame:
    """The k best of the candidates by exact products; those few beyond k that eight bits put behind are gone before."""
    near = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("near"), "uid"))
    few = found.groupBy("query", "uid").agg(F.max("near").alias("near")).withColumn("place", near).where(F.col("place") <= k + SPARE)
    a = queries.select(F.col("uid").alias("query"), F.col("id").alias("query_id"), F.col("vector").alias("a"))
    b = rows.select("uid", F.col("id").alias("vec_id"), F.col("vector").alias("b"))
    score = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    exact = few.join(a, "query").join(b, "uid").select("query", "query_id", "vec_id", "uid", score.alias("score"))
    rank = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "vec_id", "uid"))
    return exact.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
