"""Chroma fingerprints of audio columns, and search for recordings that align.

A recording becomes frames of energy by pitch class. Filters over patches of this image, read off an integral image, are
quantised to two bits each and packed: one 32-bit integer for every step in time. Two recordings are aligned by the
histogram of offsets at which equal integers stand, and compared by the share of differing bits at the best offset.

The given tables hold no audio. `sonify` renders a text as a melody, a note for each word, so that a text column can stand
in for one; the operator takes any column and the function that makes samples of its values.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from letterlink.llm.common import written

#: Samples a second, of a frame and from frame to frame; frames that a filter spans at most; frames handled at a time.
RATE, FRAME, HOP, SPAN, STEP = 4000, 512, 256, 16, 4096
LOWEST, NOTES = 220.0, 24
FILTERS = 16
#: Share of differing bits up to which recordings match; equal integers at one offset that make a candidate; shortest overlap.
ERROR, VOTES, OVERLAP = 0.2, 2, 4
#: Equal integers held at a time while offsets are counted; it only bounds memory.
PAIRS = 1 << 20


@lru_cache(maxsize=1)
def _notes() -> np.ndarray:
    """Samples of each note for one hop, with soft ends."""
    t = np.arange(HOP) / RATE
    pitch = LOWEST * 2 ** (np.arange(NOTES) / 12)
    tone = np.sin(2 * np.pi * pitch[:, None] * t) + 0.3 * np.sin(4 * np.pi * pitch[:, None] * t)
    return (tone * np.hanning(HOP) * 8000).astype(np.int16)


def sonify(text: str | None) -> np.ndarray:
    """16-bit samples of a text: a note for each word, chosen by a checksum of the word; none for a text without words."""
    words = (text or "").encode().lower().split()
    return _notes()[np.fromiter((zlib.crc32(w) % NOTES for w in words), np.int64, len(words))].reshape(-1)


def samples_of_bytes(value: bytes | None) -> np.ndarray:
    """16-bit little-endian mono samples at RATE; a half sample at the end is left out."""
    value = value or b""
    return np.frombuffer(value[: len(value) // 2 * 2], "<i2")


@lru_cache(maxsize=1)
def _pitch_classes() -> np.ndarray:
    """(bin, class): to which of twelve pitch classes the energy of a frequency bin goes."""
    hertz = np.fft.rfftfreq(FRAME, 1 / RATE)
    out = np.zeros((len(hertz), 12), np.float32)
    for k, f in enumerate(hertz):
        if LOWEST * 0.97 <= f <= LOWEST * 8:
            place = 12 * np.log2(f / LOWEST)
            low = int(np.floor(place))
            out[k, low % 12] += 1 - (place - low)
            out[k, (low + 1) % 12] += place - low
    return out


def chroma(samples: np.ndarray) -> np.ndarray:
    """(frame, class) energies, smoothed over five frames and scaled to length one; silent frames are zero."""
    count = max(0, 1 + (len(samples) - FRAME) // HOP) if len(samples) >= FRAME else 0
    window, parts = np.hanning(FRAME).astype(np.float32), []
    for first in range(0, count, STEP):
        n = min(STEP, count - first)
        piece = samples[first * HOP : (first + n - 1) * HOP + FRAME].astype(np.float32)
        frames = np.lib.stride_tricks.sliding_window_view(piece, FRAME)[::HOP] * window
        spectrum = np.fft.rfft(frames, axis=1)
        parts.append((spectrum.real**2 + spectrum.imag**2).astype(np.float32) @ _pitch_classes())
    raw = np.concatenate(parts) if parts else np.zeros((0, 12), np.float32)
    if not len(raw):
        return raw
    padded = np.pad(raw, ((2, 2), (0, 0)), mode="edge")
    smooth = sum(w * padded[k : k + len(raw)] for k, w in enumerate((0.25, 0.75, 1.0, 0.75, 0.25)))
    norm = np.sqrt((smooth * smooth).sum(axis=1, keepdims=True))
    return np.where(norm > 1e-2, smooth / np.maximum(norm, 1e-9), 0.0)


def filter_bank() -> list[tuple[int, int, int, int]]:
    """(kind, lowest class, classes, frames) by rule: five kinds of patches of changing place and size."""
    bank = []
    for i in range(FILTERS):
        height = 2 + (i * 5) % 9
        bank.append((i % 5, (i * 7) % (13 - height), height, 3 + (i * 3) % (SPAN - 2)))
    return bank


def responses(image: np.ndarray) -> np.ndarray:
    """(time, filter) contrasts of the bank over an image of at least SPAN frames, from its integral image."""
    total = np.zeros((len(image) + 1, 13))
    total[1:, 1:] = image.cumsum(axis=0).cumsum(axis=1)
    times = np.arange(len(image) - SPAN + 1)

    def area(t0: int, t1: int, y0: int, y1: int) -> np.ndarray:
        return total[times + t1, y1] - total[times + t0, y1] - total[times + t1, y0] + total[times + t0, y0]

    out = np.empty((len(times), FILTERS))
    for k, (kind, y, h, w) in enumerate(filter_bank()):
        whole = area(0, w, y, y + h)
        if kind == 0:  # lower against upper classes
            a = area(0, w, y, y + h // 2)
        elif kind == 1:  # earlier against later
            a = area(0, w // 2, y, y + h)
        elif kind == 2:  # opposite quarters
            a = area(0, w // 2, y, y + h // 2) + area(w // 2, w, y + h // 2, y + h)
        elif kind == 3:  # middle classes against outer ones
            a = area(0, w, y + h // 3, y + h - h // 3)
        else:  # middle of the time against its ends
            a = area(w // 3, w - w // 3, y, y + h)
        out[:, k] = np.log1p(a) - np.log1p(whole - a)
    return out


@lru_cache(maxsize=1)
def quantisers() -> np.ndarray:
    """(filter, 3) quartiles of the responses to a fixed pseudorandom melody."""
    melody = np.random.default_rng(7).integers(0, NOTES, 4000)
    return np.quantile(responses(chroma(_notes()[melody].reshape(-1))), (0.25, 0.5, 0.75), axis=0).T


def fingerprint(samples: np.ndarray) -> np.ndarray:
    """Packed integers of a recording, one for each frame from which SPAN frames follow; silence fills up a shorter one."""
    if not len(samples):
        return np.zeros(0, np.uint32)
    image = chroma(np.pad(samples, (0, max(0, FRAME - len(samples)))))
    image = np.pad(image, ((0, max(0, SPAN - len(image))), (0, 0)))
    values, packed = responses(image), np.zeros(len(image) - SPAN + 1, np.uint32)
    gray = np.array([0, 1, 3, 2], np.uint32)  # neighbouring steps differ by one bit
    for k, edges in enumerate(quantisers()):
        packed |= gray[np.searchsorted(edges, values[:, k])] << np.uint32(2 * k)
    return packed


def bit_error(a: np.ndarray, b: np.ndarray, offset: int) -> tuple[float, int]:
    """Share of differing bits where a[i + offset] stands against b[i], and the length of this overlap."""
    first, last = max(0, -offset), min(len(b), len(a) - offset)
    if last <= first:
        return 1.0, 0
    return float(np.bitwise_count(a[first + offset : last + offset] ^ b[first:last]).mean() / 32), last - first


def votes(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """How many i have a[i] == b[i - offset], for each offset from 1 - len(b) on; only a bounded number of pairs is held at a time."""
    order = np.argsort(b, kind="stable")
    low, high = np.searchsorted(b[order], a), np.searchsorted(b[order], a, "right")
    n, out = high - low, np.zeros(max(0, len(a) + len(b) - 1), np.int64)
    at = np.flatnonzero(n)
    ends = np.cumsum(n[at])
    first = 0
    while first < len(at):
        last = max(first + 1, int(np.searchsorted(ends, (ends[first - 1] if first else 0) + PAIRS, "right")))
        i = at[first:last]
        k = n[i]
        place = order[np.repeat(low[i], k) + np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)]
        out += np.bincount(np.repeat(i, k) - place + len(b) - 1, minlength=len(out))
        first = last
    return out


def align(a: np.ndarray, b: np.ndarray) -> tuple[int, int, int, float, bool] | None:
    """(offset, votes, overlap, bit error, whether they match there) of the best alignment; None without any to try.

    Offsets with `VOTES` equal integers (as many as the shorter has, if fewer) are tried from the most votes on, the smallest
    of equals first, until one passes the bit error and the overlap. If none does, it is the one with the fewest bit errors.
    """
    shorter = min(len(a), len(b))
    counts = votes(a, b)
    tried = np.flatnonzero(counts >= min(VOTES, shorter)) if shorter else np.zeros(0, np.int64)
    best = None
    for k in tried[np.argsort(-counts[tried], kind="stable")].tolist():
        offset = k + 1 - len(b)
        error, overlap = bit_error(a, b, offset)
        if error <= ERROR and overlap >= min(OVERLAP, shorter):
            return offset, int(counts[k]), overlap, error, True
        if best is None or (error, -overlap) < (best[3], -best[2]):
            best = offset, int(counts[k]), overlap, error, False
    return best


def fingerprints(df: DataFrame, *, id_columns: list[str], media_column: str, samples: Callable[[object], np.ndarray] = samples_of_bytes) -> DataFrame:
    """The id columns and `fingerprint`, an array of packed integers; nulls and recordings without samples give an empty one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = [fingerprint(samples(v.as_py())).view(np.int32) for v in batch.column(0)]
            offsets = np.r_[0, np.cumsum([len(v) for v in values], dtype=np.int64)].astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int32), *values])))], [*id_columns, "fingerprint"])

    kinds = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in id_columns)
    return df.select(F.col(media_column).alias("_media"), *id_columns).mapInArrow(run, f"{kinds}, fingerprint array<int>")


def _integers(column: pa.ListArray) -> list[np.ndarray]:
    values, ends = column.values.to_numpy(zero_copy_only=False).view(np.uint32), column.offsets.to_numpy()
    return [values[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]


def _distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, asks, n, value, times): the distinct integers of each recording, and its length."""
    for batch in batches:
        found = [np.unique(x, return_counts=True) for x in _integers(batch.column(2))]
        each = np.array([len(v) for v, _ in found], np.int64)
        rows = pa.array(np.repeat(np.arange(batch.num_rows), each))
        columns = [batch.column(0).take(rows), batch.column(1).take(rows), batch.column(2).value_lengths().take(rows)]
        values, times = (np.concatenate([np.zeros(0, t), *(f[k].astype(t) for f in found)]) for k, t in enumerate((np.uint32, np.int32)))
        yield pa.RecordBatch.from_arrays([*columns, pa.array(values.view(np.int32)), pa.array(times)], ["key", "asks", "n", "value", "times"])


def _aligned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [align(a, b) for a, b in zip(_integers(batch.column(2)), _integers(batch.column(3)), strict=True)]
        keep = pa.array([k for k, f in enumerate(found) if f], pa.int64())
        parts = [f for f in found if f]
        columns = [pa.array([f[k] for f in parts], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.bool_()))]
        yield pa.RecordBatch.from_arrays([batch.column(0).take(keep), batch.column(1).take(keep), *columns], ["query_key", "match_key", "shift", "votes", "overlap", "bit_error", "matched"])


def links(groups: DataFrame) -> DataFrame:
    """(query_key, match_key, shift, votes, overlap, bit_error, matched): the best alignment of each asking row with each other.

    `groups` has `_key`, `fingerprint` and `asks`. A join on integers finds the pairs, a row for each distinct integer that
    two recordings share; pairs that have too few equal integers for any offset go before fingerprints are compared. An
    integer that many recordings hold is a skewed join key, which Spark splits.
    """
    own = groups.select("_key", "asks", "fingerprint").mapInArrow(_distinct, "key long, asks boolean, n int, value int, times int")
    q = own.where("asks").select(F.col("key").alias("query_key"), "value", F.col("times").alias("q_times"), F.col("n").alias("q_n"))
    m = own.select(F.col("key").alias("match_key"), F.col("value").alias("m_value"), "times", "n")
    met = q.join(m, (F.col("value") == F.col("m_value")) & (F.col("query_key") != F.col("match_key")))
    shared = met.groupBy("query_key", "match_key").agg(F.sum(F.least("q_times", "times")).alias("most"), F.max(F.least(F.lit(VOTES), "q_n", "n")).alias("need")).where("most >= need")
    a = groups.where("asks").select(F.col("_key").alias("query_key"), F.col("fingerprint").alias("a"))
    b = groups.select(F.col("_key").alias("match_key"), F.col("fingerprint").alias("b"))
    pairs = shared.select("query_key", "match_key").join(a, "query_key").join(b, "match_key").select("query_key", "match_key", "a", "b")
    return pairs.mapInArrow(_aligned, "query_key long, match_key long, shift long, votes long, overlap long, bit_error double, matched boolean")


def search(prints: DataFrame, *, id_columns: list[str], every: int = 50, best: int | None = None, expand: bool = True) -> DataFrame:
    """For each recording whose first id `every` divides, all matches among all others: one row for each, ranked.

    Columns: query_<id> and match_<id> for each id column, matched, rank, shift (frames by which the match begins later in
    the query), votes, overlap, bit_error. Fewest bit errors come first, then the longest overlap, then the smaller ids, then
    any order; `best` keeps the first few. A query without a match has one row with its best alignment, matched false; its
    match columns are null where no other recording has enough equal integers at any offset. Recordings of equal fingerprint
    are searched once. With `expand` off a match is named by the one with the smallest ids, `copies` counts its group, and
    further rows, whose query columns are null, tell the members (member_<id>) of every group of two or more; a query's own
    group is a match if it has other members. Recordings without an integer take no part, nor do those with a null id;
    repeats of an id are recordings apart.
    """
    alive = F.lit(True)
    for c in id_columns:
        alive = alive & F.col(c).isNotNull()
    asks = F.pmod(F.col(id_columns[0]), F.lit(every)) == 0
    # numbers that rows get here stand in the files and are not made again
    rows = written(prints.where(alive & (F.size("fingerprint") > 0)).select(*id_columns, "fingerprint", asks.alias("asks"), F.monotonically_increasing_id().alias("_row")), "prints")
    folded = rows.groupBy("fingerprint").agg(F.min(F.struct(*id_columns)).alias("first"), F.count("*").alias("copies"), F.max("asks").alias("asks"))
    groups = written(folded.withColumn("_key", F.monotonically_increasing_id()), "groups")
    members = written(rows.join(groups.select("fingerprint", "_key", "copies"), "fingerprint").drop("fingerprint"), "members")

    size = F.size("fingerprint").cast("long")
    own = groups.where("asks and copies > 1").select(F.col("_key").alias("query_key"), F.col("_key").alias("match_key"), F.lit(0).cast("long").alias("shift"), size.alias("votes"), size.alias("overlap"), F.lit(0.0).alias("bit_error"), F.lit(True).alias("matched"))
    found = written(links(groups).unionByName(own), "links")
    good = found.where("matched")
    answered = good.select("query_key").distinct()
    poor = found.where("not matched").join(answered, "query_key", "left_anti")
    least = poor.groupBy("query_key").agg(F.min(F.struct("bit_error", (-F.col("overlap")).alias("less"), "match_key", "shift", "votes", "overlap", "matched")).alias("one"))
    poor = least.select("query_key", *(F.col(f"one.{c}") for c in ("match_key", "shift", "votes", "overlap", "bit_error", "matched")))
    told = written(good.unionByName(poor), "told")

    query = members.where("asks").select(F.col("_key").alias("query_key"), *(F.col(c).alias(f"query_{c}") for c in id_columns), F.col("_row").alias("query_row"))
    match = [F.col("_key").alias("match_key"), "copies"]
    if expand:
        match = members.select(*match, *(F.col(c).alias(f"match_{c}") for c in id_columns), F.col("_row").alias("match_row"))
        out = query.join(told, "query_key").join(match, "match_key").where("query_row <> match_row").drop("match_row", "copies")
    else:
        match = groups.select(*match, *(F.col(f"first.{c}").alias(f"match_{c}") for c in id_columns))
        out = query.join(told, "query_key").join(match, "match_key")
    alone = query.join(told.select("query_key").distinct(), "query_key", "left_anti").withColumns({"matched": F.lit(False), "votes": F.lit(0).cast("long")})
    out = out.unionByName(alone, allowMissingColumns=True)
    order = Window.partitionBy("query_row").orderBy("bit_error", F.desc("overlap"), *(f"match_{c}" for c in id_columns))
    out = out.withColumn("rank", F.row_number().over(order))
    out = (out if best is None else out.where(F.col("rank") <= best)).drop("query_key", "match_key", "query_row")
    if expand:
        return out
    each = members.where("copies > 1").select(F.col("_key").alias("match_key"), *(F.col(c).alias(f"member_{c}") for c in id_columns)).join(match, "match_key").drop("match_key")
    return out.unionByName(each, allowMissingColumns=True)
