"""Resharding that moves the fewest bytes: a minimum-cost flow from old shard sizes to new capacities.

Rows are gathered in units that stay together (equal texts, while they are small against a shard) and units in blocks.
The driver sees block sizes only, of which there are a bounded number whatever the size of the table. A minimum-cost flow
over old and new shards, where a byte that stays costs nothing and a byte that moves costs one, says how many bytes go
from which shard to which; blocks are then dealt to these flows, the largest first. Only files that lose or gain rows are
written again.
"""

from __future__ import annotations

import heapq
import json
import uuid
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from letterlink.llm.common import fresh_names, fresh_path, remove, running_totals, written

NEW_SHARDS, OLD_SHARDS = 24, 16
#: A unit over 1 / LARGE of a shard is a block of its own.
LARGE = 128
#: The partition column of a layout's folders.
_PART = "_letterlink_shard"
#: Hash buckets of small units for each old shard.
BUCKETS = 512


def min_cost_flow(supply: list[int], demand: list[int], cost: list[list[int]]) -> list[list[int]]:
    """Flows from sources to sinks that ship all supply at the least cost, by successive shortest paths with potentials.

    Supplies and demands are whole numbers; demands add up to the supplies at least.
    """
    m, n = len(supply), len(demand)
    flow = [[0] * n for _ in range(m)]
    left, room = list(supply), list(demand)
    potential = [0] * (m + n)
    while any(left):
        reach, before = [float("inf")] * (m + n), [-1] * (m + n)
        queue = [(0, i) for i in range(m) if left[i]]
        for _, i in queue:
            reach[i] = 0
        heapq.heapify(queue)
        while queue:
            d, u = heapq.heappop(queue)
            if d > reach[u]:
                continue
            steps = ((m + j, cost[u][j]) for j in range(n)) if u < m else ((i, -cost[i][u - m]) for i in range(m) if flow[i][u - m])
            for v, c in steps:
                if (x := d + c + potential[u] - potential[v]) < reach[v]:
                    reach[v], before[v] = x, u
                    heapq.heappush(queue, (x, v))
        end = min((j for j in range(n) if room[j]), key=lambda j: reach[m + j] + potential[m + j], default=None)
        if end is None or reach[m + end] == float("inf"):
            raise ValueError("the new capacities are too small")
        far = max(x for x in reach if x < float("inf"))
        potential = [p + min(x, far) for p, x in zip(potential, reach, strict=True)]
        path, v = [], m + end
        while before[v] >= 0:
            path.append((before[v], v))
            v = before[v]
        amount = min([left[v], room[end], *(flow[b][a - m] for a, b in path if a >= m)])
        left[v] -= amount
        room[end] -= amount
        for a, b in path:
            if a < m:
                flow[a][b - m] += amount
            else:
                flow[b][a - m] -= amount
    return flow


def equal_capacities(total: int, shards: int) -> list[int]:
    """Whole numbers that add up to the total and differ by one at most."""
    return [total // shards + (i < total % shards) for i in range(shards)]


def plan_moves(blocks: list[tuple[int, int, int]], old: int, capacities: list[int]) -> tuple[dict[tuple[int, int], int], list[list[int]]]:
    """New shard of each block (old shard, block number, bytes), and the flow that it follows.

    Old shard i goes on as new shard i while there is one. Blocks of a shard go, from the largest on, to the flow that
    lacks the most bytes; a last pass moves small blocks from shards over their capacity to those under it.
    """
    supply = [0] * old
    for i, _, size in blocks:
        supply[i] += size
    n = len(capacities)
    flow = min_cost_flow(supply, capacities, [[int(i != j) for j in range(n)] for i in range(old)])
    need = np.array(flow, np.int64)
    lacks = np.array(capacities, np.int64)
    place: dict[tuple[int, int], int] = {}
    for i, b, size in sorted(blocks, key=lambda x: (-x[2], x[0], x[1])):
        wish = np.minimum(need[i], lacks)
        j = int(np.argmax(wish)) if wish.max() >= size / 2 else int(np.argmax(lacks))
        place[i, b] = j
        need[i, j] -= size
        lacks[j] -= size
    by_shard: list[list[tuple[int, int, int]]] = [[] for _ in range(n)]
    for i, b, size in sorted(blocks, key=lambda x: (x[2], x[0], x[1])):
        by_shard[place[i, b]].append((size, i, b))
    for _ in range(64 * n):
        over, under = int(np.argmin(lacks)), int(np.argmax(lacks))
        gap = int(lacks[under] - lacks[over])
        fits = [x for x in by_shard[over] if 0 < x[0] < gap]
        if not fits:
            break
        best = min(fits, key=lambda x: (abs(2 * x[0] - gap), x))
        by_shard[over].remove(best)
        by_shard[under].append(best)
        place[best[1], best[2]] = under
        lacks[over] += best[0]
        lacks[under] -= best[0]
    return place, flow


@dataclass(frozen=True)
class Resharding:
    """`rows`: id, text_hash, size, text_crc32, old_shard, shard; `flow`: bytes from each old to each new shard.

    `large` (old_shard, unit, parts) and `target` (old_shard, block, shard) say where any row goes, by its old shard, text and
    id alone. Both are of bounded size whatever the table.
    """

    rows: DataFrame
    flow: list[list[int]]
    moved_bytes: int
    least_bytes: int
    large: DataFrame
    target: DataFrame

    def place(self, rows: DataFrame, *, id_column: str, text_column: str, old: str, name: str) -> DataFrame:
        """Rows with their new shard as the column `name`; nothing is shuffled."""
        mark, parts, block, shard, unit = fresh_names([*rows.columns, name], "_hash", "_parts", "_block", "_old", "_unit")
        marked = rows.withColumn(mark, F.xxhash64(text_column))
        large = self.large.select(F.col("old_shard").alias(shard), F.col("unit").alias(unit), F.col("parts").alias(parts))
        cut = marked.join(F.broadcast(large), (F.col(old) == F.col(shard)) & (F.col(mark) == F.col(unit)), "left").drop(shard, unit)
        cut = cut.withColumn(block, _block(F.col(mark), F.col(id_column), F.col(parts)))
        target = self.target.select(F.col("old_shard").alias(shard), F.col("block").alias(unit), F.col("shard").alias(name))
        return cut.join(F.broadcast(target), (F.col(old) == F.col(shard)) & (F.col(block) == F.col(unit))).select(*rows.columns, name)


def default_layout(text_hash: Column, shards: int = OLD_SHARDS) -> Column:
    """The old shard where the table has none: equal texts together."""
    return F.pmod(text_hash, F.lit(shards)).cast("int")


def _block(unit: Column, row_id: Column, parts: Column) -> Column:
    """Small units (no parts): buckets by hash; large ones: numbers past the buckets, by the unit's hash and its part."""
    part = F.pmod(F.xxhash64(row_id, F.lit("part")), parts)
    bucket = F.pmod(F.xxhash64(unit, F.lit("bucket")), F.lit(BUCKETS))
    return F.when(parts.isNull(), bucket).otherwise(F.xxhash64(unit, part).bitwiseAND(F.lit((1 << 62) - 1)) + BUCKETS).cast("long")


def reshard(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", old_shard: Column | None = None, old_shards: int = OLD_SHARDS, new_shards: int = NEW_SHARDS) -> Resharding:
    """Give every row a shard such that shards have near equal bytes and few bytes leave their old shard.

    A row weighs the UTF-8 bytes of its text (none if null) plus 8. Equal texts share a shard unless they
    have more bytes than one, when the law comes first: they are cut by a hash of the id into sets of half a shard. Old
    shards outside 0 .. old_shards - 1, or null, count as shard 0. An empty table gives no rows.
    """
    text = F.col(text_column)
    hashed = F.xxhash64(text)
    old = old_shard if old_shard is not None else default_layout(hashed, old_shards)
    narrow = df.select(
        F.col(id_column).alias("id"),
        hashed.alias("unit"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 8).cast("long").alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        F.when(old.between(0, old_shards - 1), old).otherwise(0).cast("int").alias("old_shard"),
    )
    rows = written(narrow, "sizes")
    total = rows.agg(F.sum("size")).first()[0] or 0
    share = max(1, total // new_shards)

    units = rows.groupBy("old_shard", "unit").agg(F.sum("size").alias("bytes"))
    units = written(units.where(F.col("bytes") > share // LARGE), "large")  # new_shards * LARGE of them at most
    large = units.withColumn("parts", F.when(F.col("bytes") > share, F.ceil(F.col("bytes") * 2 / F.lit(share))).otherwise(1).cast("long"))
    joined = rows.join(F.broadcast(large.select("old_shard", "unit", "parts")), ["old_shard", "unit"], "left")
    blocked = written(joined.withColumn("block", _block(F.col("unit"), F.col("id"), F.col("parts"))).drop("parts").withColumnRenamed("unit", "text_hash"), "blocks")
    sizes = [(r["old_shard"], r["block"], r["bytes"]) for r in blocked.groupBy("old_shard", "block").agg(F.sum("size").alias("bytes")).collect()]
    place, flow = plan_moves(sizes, old_shards, equal_capacities(total, new_shards))
    moved = sum(b for i, k, b in sizes if place[i, k] != i)
    target = df.sparkSession.createDataFrame([(i, k, j) for (i, k), j in place.items()], "old_shard int, block long, shard int")
    out = blocked.join(F.broadcast(target), ["old_shard", "block"])  # old_shards * BUCKETS + new_shards * (LARGE + 4) rows at most
    return Resharding(out, flow, moved, sum(flow[i][j] for i in range(old_shards) for j in range(new_shards) if i != j), large, target)


def with_slots(rows: DataFrame) -> DataFrame:
    """Add `slot`: 0, 1, 2, ... in each shard, by block (where rows have one) and then id."""
    order = [F.col(c) for c in ("block", "id", "text_crc32", "size") if c in rows.columns]
    return running_totals(rows, "shard", order, {"slot": F.lit(1)})


@dataclass(frozen=True)
class Layout:
    """Shards as Parquet folders under `root`, and the version in whose folder each shard's files lie.

    Files are never overwritten. A new version is a folder with the shards that changed; the manifest that names it is
    written last and renamed into place, so that a reader sees all of a version or nothing of it, and an interrupted rewrite
    leaves the version before as it was.
    """

    root: str
    version: int
    shards: dict[int, int]

    @classmethod
    def create(cls, df: DataFrame, root: str, shard: Column) -> Layout:
        """Write all rows as version 0."""
        return cls(root, -1, {})._with(df, shard, [])

    @classmethod
    def load(cls, spark: SparkSession, root: str) -> Layout:
        """The newest version whose manifest stands."""
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
        files = path(root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        names = [f.getPath().getName() for f in files.listStatus(path(f"{root}/manifest"))]
        newest = max(int(n[:-5]) for n in names if n.endswith(".json") and n[:-5].isdigit())
        lines = spark.read.text(f"{root}/manifest/{newest}.json").collect()
        return cls(root, newest, {int(k): v for k, v in json.loads(lines[0]["value"]).items()})

    def read(self, spark: SparkSession, schema: T.StructType, shard: str = "shard") -> DataFrame:
        """All rows, with the shard that each lies in."""
        full, out = T.StructType([*schema, T.StructField(shard, T.IntegerType())]), None
        for version in sorted(set(self.shards.values())):
            base = f"{self.root}/v{version}"
            paths = [f"{base}/{_PART}={k}" for k, v in sorted(self.shards.items()) if v == version]
            stored = T.StructType([*schema, T.StructField(_PART, T.IntegerType())])
            one = spark.read.schema(stored).option("basePath", base).parquet(*paths).withColumnRenamed(_PART, shard)
            out = one if out is None else out.unionByName(one)
        return out if out is not None else spark.createDataFrame([], full)

    def _with(self, df: DataFrame, shard: Column, touched: list[int]) -> Layout:
        """A new version in which the rows of `df` are all rows of the touched shards and of those that they name."""
        spark, version = df.sparkSession, self.version + 1
        base = f"{self.root}/v{version}"
        df.withColumn(_PART, shard.cast("int")).write.mode("overwrite").partitionBy(_PART).parquet(base)
        jvm = spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path
        files = path(base).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        names = [f.getPath().getName() for f in files.listStatus(path(base))]
        held = {int(n.split("=")[1]): version for n in names if n.startswith(f"{_PART}=")}
        shards = {k: v for k, v in self.shards.items() if k not in touched} | held
        waiting = path(f"{self.root}/manifest/.{version}.{uuid.uuid4().hex}")
        out = files.create(waiting)
        out.write(bytearray(json.dumps(shards).encode()))
        out.close()
        if not files.rename(waiting, path(f"{self.root}/manifest/{version}.json")):
            raise RuntimeError(f"version {version} stands already")
        return Layout(self.root, version, shards)

    def delete_older(self, spark: SparkSession) -> None:
        """Delete the folders that this version no longer reads; for when no reader is at an older one."""
        for version in range(self.version):
            folder = f"{self.root}/v{version}"
            if version not in self.shards.values():
                remove(spark, folder)
                continue
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
            files = path(folder).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
            for f in files.listStatus(path(folder)):
                name = f.getPath().getName()
                if name.startswith(f"{_PART}=") and self.shards.get(int(name.split("=")[1])) != version:
                    remove(spark, f"{folder}/{name}")


def rewrite(layout: Layout, done: Resharding, rows: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", old: str = "old_shard") -> tuple[Layout, list[int]]:
    """A version of the layout in which each row lies in its new shard, and the shards whose files were written again.

    `rows` are those read from `layout`, with `old` as the shard that each lies in, and `done` is the Resharding of them.
    Shards that neither lose nor gain rows keep their files; a shard that loses all rows is in the new version no more. Rows
    go by their old shard, id and text (null is not the empty text) alone, each by itself, so that repeats stay as many as they
    were. A task reads files of one shard and writes to the few that this one sends bytes to; texts are not shuffled.
    """
    changed = done.rows.where("shard <> old_shard").select(F.explode(F.array("shard", "old_shard")).alias("shard")).distinct()
    touched = sorted(r["shard"] for r in changed.collect())  # shards, of which there are few
    if not touched:
        return layout, []
    own = done.place(rows.where(F.col(old).isin(touched)), id_column=id_column, text_column=text_column, old=old, name=_PART)
    return layout._with(own.drop(old), F.col(_PART), touched), touched


def moved_files(df: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", old_shards: int = OLD_SHARDS, new_shards: int = NEW_SHARDS) -> DataFrame:
    """Write `df` in the default old layout to the shared folder, reshard these files, and read all shards back.

    id, size, text_crc32, old_shard and shard: text columns of the bytes read, `shard` of the folder they lie in. The files of
    a row also hold the shard that it came from.
    """
    spark, root = df.sparkSession, fresh_path(df.sparkSession, "shards")
    laid = df.select(id_column, text_column, default_layout(F.xxhash64(text_column), old_shards).alias("old_shard"))
    schema = laid.schema
    layout = Layout.create(laid, root, F.col("old_shard"))
    before = layout.read(spark, schema)
    done = reshard(before, id_column=id_column, text_column=text_column, old_shard=F.col("shard"), old_shards=old_shards, new_shards=new_shards)
    layout, _ = rewrite(layout, done, before, id_column=id_column, text_column=text_column, old="shard")
    layout.delete_older(spark)
    text = F.col(text_column)
    return written(layout.read(spark, schema).select(
        F.col(id_column).alias("id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 8).cast("long").alias("size"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        "old_shard",
        "shard",
    ), "read-back")
