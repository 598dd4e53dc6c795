"""Helpers that the operators of this subpackage share: durable tables, splits by checksum, running totals."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import re
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from letterlink.sources.durable import discard, fresh_path, intermediates, remove, shared_dir, written  # noqa: F401

#: A word, as all operators that count words see it: a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
_PLAIN = re.compile("string|tinyint|smallint|int|bigint|double|boolean|date|array<bigint>")


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of a table; any others are dropped in the scan, so their names can't clash."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def driver_table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows of the driver as a table. They go as Arrow; a list of tuples would start Python workers on the executors, with
    a daemon of their own, only to be copied. It is the way for other types, such as times, which Arrow would put in UTC."""
    kinds = T._parse_datatype_string(schema)
    if not all(_PLAIN.fullmatch(f.dataType.simpleString()) for f in kinds):
        return spark.createDataFrame(rows, kinds)
    arrow = to_arrow_schema(kinds)
    columns = [pa.array([r[k] for r in rows], field.type) for k, field in enumerate(arrow)]
    return spark.createDataFrame(pa.Table.from_arrays(columns, schema=arrow), kinds)


def fresh_names(taken: Iterable[str], *wanted: str) -> list[str]:
    """Names for new columns that none of those taken has, whatever their case."""
    used, out = {t.lower() for t in taken}, []
    for name in wanted:
        while name.lower() in used:
            name += "_"
        used.add(name.lower())
        out.append(name)
    return out


def id_name(column: Column) -> Column:
    """An id as text that no other id has; the empty text for null."""
    return F.coalesce(F.concat(F.lit("="), column.cast("string")), F.lit(""))


def one_row(df: DataFrame) -> Column:
    """An aggregate that keeps one row of a group as a struct: the least, or any where a column has no order."""
    return (F.first if any("map<" in kind or "variant" in kind for _, kind in df.dtypes) else F.min)(F.struct(*df.columns))


def id_checksum(column: str = "doc_id") -> Column:
    """crc32 of the id as decimal text; of the empty text where the id is null."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary"))


def id_fold(parts: int, column: str = "doc_id") -> Column:
    return id_checksum(column) % F.lit(parts)


def running_totals(df: DataFrame, group: str, order: list[Column], values: dict[str, Column], *, rows_per_bucket: int = 20_000) -> DataFrame:
    """Add, for each name of `values`, the sum of that value over the rows before this one in its group.

    The order is fixed by the rows alone: buckets by a hash of the order columns, then those columns. Rows that are equal in
    all columns are one row with a count until the sums stand. Groups of any size are spread over buckets of about
    `rows_per_bucket` rows, so that no task holds a whole group, nor many copies of a row; only one row for each bucket takes
    part in the window over a group.
    """
    copies, number = fresh_names(df.columns, "_copies", "_number")
    once = df.groupBy(*df.columns).agg(F.count("*").alias(copies))
    buckets = max(1, -(-df.count() // rows_per_bucket))
    spread = once.withColumns({"_bucket": F.pmod(F.xxhash64(*order), F.lit(buckets))} | {f"_v_{k}": v.cast("long") for k, v in values.items()})
    sums = spread.groupBy(group, "_bucket").agg(*(F.sum(F.col(f"_v_{k}") * F.col(copies)).alias(f"_s_{k}") for k in values))
    earlier = Window.partitionBy(group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = sums.select(F.col(group).alias("_g"), F.col("_bucket").alias("_b"), *(F.coalesce(F.sum(f"_s_{k}").over(earlier), F.lit(0)).alias(f"_base_{k}") for k in values))
    within = Window.partitionBy(group, "_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    joined = spread.join(base, F.col(group).eqNullSafe(F.col("_g")) & (F.col("_bucket") == F.col("_b")), "left")
    out = joined.withColumns({k: F.coalesce(F.sum(F.col(f"_v_{k}") * F.col(copies)).over(within), F.lit(0)) + F.col(f"_base_{k}") for k in values})
    out = out.withColumn(number, F.explode(F.sequence(F.lit(0).cast("long"), F.col(copies) - 1)))
    out = out.withColumns({k: F.col(k) + F.col(number) * F.col(f"_v_{k}") for k in values})
    return out.drop("_bucket", "_g", "_b", copies, number, *(f"_v_{k}" for k in values), *(f"_base_{k}" for k in values))


def bounded_chunks(texts: list[str | None], limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of `texts` whose lengths add up to about `limit` characters; a longer text stands alone."""
    first, size = 0, 0
    for i, text in enumerate(texts):
        own = len(text) if text else 0
        if i > first and size + own > limit:
            yield first, i
            first, size = i, 0
        size += own
    if first < len(texts):
        yield first, len(texts)


def in_pieces(batch: pa.RecordBatch, at: int, limit: int) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose texts in column `at` add up to about `limit` bytes; a longer text stands alone."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(at)), 0).to_numpy().astype(np.int64))
    first, before = 0, 0
    while first < batch.num_rows:
        stop = max(first + 1, int(np.searchsorted(ends, before + limit, "right")))
        yield batch.slice(first, stop - first)
        first, before = stop, int(ends[stop - 1])


def give_back() -> None:
    """Return to the system what this Python process has freed, Arrow's pool and the C library's."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library can
        ctypes.CDLL(None).malloc_trim(0)


def frugal(run: Callable[..., Iterator[pa.RecordBatch]]) -> Callable[..., Iterator[pa.RecordBatch]]:
    """The function over batches, which gives back its memory when a task ends: workers live on from stage to stage, and an
    executor's memory holds what each has kept."""

    @functools.wraps(run)
    def lean(*args) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(*args)
        finally:
            give_back()

    return lean


def with_batch_columns(df: DataFrame, text_column: str, added: dict[str, str], make) -> DataFrame:
    """All columns of `df` and those that `make`, called once for each task, returns for a list of texts.

    `added` names the new columns and their types; columns of these names in `df` are replaced. `make()` returns a
    function from texts to a list of Arrow arrays.
    """
    kept = [c for c in df.columns if c not in added]
    schema = T.StructType([*(df.schema[c] for c in kept), *(T.StructField(c, T._parse_datatype_string(k)) for c, k in added.items())])
    at = kept.index(text_column)

    @frugal
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, *work(batch.column(at).to_pylist())], [*kept, *added])

    return df.select(*kept).mapInArrow(run, schema)
