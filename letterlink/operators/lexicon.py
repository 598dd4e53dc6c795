"""The dictionary that the extractor is measured against: words, look-up, and a longest-match parser of unspaced text."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from letterlink.operators.relational import islands
from letterlink.sources.text import letter_type

WORD = "[a-zà-ÿ]+"
RUN = "[A-Za-zÀ-ÿ]+"
#: First letters by which places of a sentence and words of a dictionary meet before pieces are made.
STEM = 4


def words(df: DataFrame, text_column: str = "text", *, least: int = 1) -> DataFrame:
    """(word, n): lower-case words of the texts that occur `least` times or more."""
    each = df.select(F.explode(F.regexp_extract_all(F.lower(F.col(text_column)), F.lit(WORD), F.lit(0))).alias("word"))
    return each.groupBy("word").agg(F.count("*").alias("n")).where(F.col("n") >= least)


def tokens(sentences: DataFrame, keys: list[str], *, carry: list[str] | None = None) -> DataFrame:
    """(keys, carry, pos, token, tok_start, tok_end, start, end, unit, form): the words that blanks part, with their places.

    Places count the letters of the sentence without blanks, from 1. `unit` is the first run of letters of the token (all
    of it, if there is none), `form` what a dictionary is asked for: lower case if only the first letter is upper case.
    """
    parts = F.split(F.trim(F.regexp_replace("sentence", r"[ \t\r]+", " ")), " ")
    each = sentences.select(*keys, *(carry or []), F.posexplode(parts).alias("_p", "token")).where("length(token) > 0")
    w = Window.partitionBy(*keys).orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    each = each.withColumn("tok_start", (F.coalesce(F.sum(F.length("token")).over(w), F.lit(0)) + 1).cast("int"))
    run = F.regexp_extract("token", RUN, 0)
    lead = F.when(run == "", 0).otherwise(F.length(F.regexp_extract("token", "^[^A-Za-zÀ-ÿ]*", 0)))
    each = each.withColumns({"pos": F.col("_p") + 1, "unit": F.when(run == "", F.col("token")).otherwise(run), "start": F.col("tok_start") + lead})
    each = each.withColumns({"end": F.col("start") + F.length("unit"), "tok_end": F.col("tok_start") + F.length("token")})
    form = F.when(F.col("unit").rlike("^[A-ZÀ-Þ][a-zà-ÿ]*$"), F.lower("unit")).otherwise(F.col("unit"))
    return each.select(*keys, *(carry or []), "pos", "token", "tok_start", "tok_end", "start", "end", "unit", form.alias("form"))


def unknown_words(each: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Tokens whose form is not in the lexicon."""
    return each.join(lexicon.select(F.col("word").alias("form")), "form", "left_anti")


def _candidates(sentences: DataFrame, lexicon: DataFrame, keys: list[str], longest: int) -> DataFrame:
    """(keys, i, word): the pieces that may be words, in lower case, by the place where they start.

    These are all of fewer than `STEM` letters, and longer ones of a length that some word with the same first letters has;
    so a place, not each of its pieces, moves to where the dictionary is.
    """
    lower = sentences.select(*keys, F.lower("bare").alias("s"))
    n = F.length("s")
    at = lower.select(*keys, "s", F.explode(F.sequence(F.lit(1), n)).alias("i")).where(n > 0)
    at = at.select(*keys, "i", F.substring("s", F.col("i"), F.lit(longest)).alias("_ahead")).withColumn("_stem", F.substring("_ahead", 1, STEM))
    long = lexicon.where(F.length("word").between(STEM, longest))
    sizes = long.groupBy(F.substring("word", 1, STEM).alias("_stem")).agg(F.collect_set(F.length("word")).alias("_sizes"))
    ahead = F.length("_ahead")
    short = F.sequence(F.lit(1), F.least(F.lit(min(STEM - 1, longest)), ahead))
    fit = F.filter(F.coalesce("_sizes", F.array().cast("array<int>")), lambda k: k <= ahead)
    met = at.join(sizes, "_stem", "left").select(*keys, "i", "_ahead", F.explode(F.concat(short, fit)).alias("_k"))
    return met.select(*keys, "i", F.substring("_ahead", F.lit(1), F.col("_k")).alias("word"))


def _hits(sentences: DataFrame, lexicon: DataFrame, keys: list[str], longest: int) -> DataFrame:
    """(keys, i, word): the pieces that are words of the lexicon, which is read twice.

    A semi join, and a left one before it, as only their right sides can be broadcast: Spark takes the pieces for no larger
    than the sentences that they are cut from, and would send them all to the driver.
    """
    return _candidates(sentences, lexicon, keys, longest).join(lexicon.select("word"), "word", "left_semi")


def parse(sentences: DataFrame, lexicon: DataFrame, keys: list[str], *, longest: int = 24) -> DataFrame:
    """(keys, start, end, unit, tag): `bare` cut from the left into the longest words of the lexicon.

    Letters that no word covers are `undefined`; neighbours of them are one unit as long as their letter type is the same.
    """
    hits = _hits(sentences, lexicon, keys, longest).groupBy(*keys, "i").agg(F.max(F.length("word")).alias("size"))
    edges = hits.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("i", "size"))).alias("edges"))
    walk = F.aggregate(
        "edges",
        F.struct(F.lit(1).alias("next"), F.array().cast("array<struct<i:int,size:int>>").alias("taken")),
        lambda acc, e: F.when(e["i"] >= acc["next"], F.struct((e["i"] + e["size"]).alias("next"), F.concat(acc["taken"], F.array(F.struct(e["i"].alias("i"), e["size"].alias("size")))).alias("taken"))).otherwise(acc),
        lambda acc: acc["taken"],
    )
    # every sentence, also those without a hit
    taken = sentences.select(*keys, "bare").join(edges.select(*keys, walk.alias("taken")), keys, "left")
    taken = taken.withColumn("taken", F.coalesce("taken", F.array().cast("array<struct<i:int,size:int>>")))
    covered = F.flatten(F.transform("taken", lambda t: F.sequence(t["i"], t["i"] + t["size"] - 1)))
    known = F.transform("taken", lambda t: F.struct(t["i"].alias("i"), t["size"].alias("size"), F.lit("known").alias("tag")))
    rest = F.transform(F.array_except(F.sequence(F.lit(1), F.length("bare")), covered), lambda i: F.struct(i.alias("i"), F.lit(1).alias("size"), F.lit("undefined").alias("tag")))
    # words and letters in one list, so that the look-up stands in the plan once
    each = taken.select(*keys, "bare", F.inline(F.concat(known, rest)))
    kind = letter_type(F.substring("bare", F.col("i"), F.lit(1)))
    kind = F.when(F.col("tag") == "known", "known").when(kind.isin("lower", "upper", "accented"), "letter").otherwise(kind)
    linked = islands(each.withColumn("kind", kind), [*keys, "kind"], "i").withColumn("island", F.when(F.col("tag") == "known", F.col("i")).otherwise(F.col("island")))
    merged = linked.groupBy(*keys, "kind", "island", "tag").agg(F.min("i").alias("start"), F.max(F.col("i") + F.col("size")).alias("end"), F.first("bare").alias("bare"))
    return merged.select(*keys, "start", "end", F.substring("bare", F.col("start"), F.col("end") - F.col("start")).alias("unit"), "tag")


def fewest_units(text: str, lexicon: set[str], longest: int) -> list[tuple[int, int, str]]:
    """(start, end, tag): the cut with the fewest units, of which unknown letters count two each; ties to longer first units."""
    n = len(text)
    best: list[tuple[int, int, str]] = [(0, 0, "")] * (n + 1)
    for i in range(n - 1, -1, -1):
        options = [(best[i + 1][0] + 2, -1, "undefined")]
        options += [(best[i + k][0] + 1, -k, "known") for k in range(1, min(longest, n - i) + 1) if text[i : i + k] in lexicon]
        cost, size, tag = min(options)
        best[i] = (cost, -size, tag)
    out, i = [], 0
    while i < n:
        out.append((i + 1, i + 1 + best[i][1], best[i][2]))
        i += best[i][1]
    return out


def parse_fewest(sentences: DataFrame, lexicon: DataFrame, keys: list[str], *, longest: int = 24) -> DataFrame:
    """(keys, start, end, unit, tag) by a lattice over each sentence, of the words of the lexicon that stand in it.

    Which these are a join tells, so a lexicon of any size will do and neither the driver nor a task holds all of it.
    """
    held = _hits(sentences, lexicon, keys, longest).groupBy(*keys).agg(F.collect_set("word").alias("held"))
    held = held.select(*(F.col(k).alias(f"_{k}") for k in keys), "held")
    met = sentences.select(*keys, "bare").join(held, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys], "left").select(*keys, "bare", F.lower("bare").alias("lower"), "held")
    kinds = ", ".join(f"{k} {sentences.schema[k].dataType.simpleString()}" for k in keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for i, (text, lower, known) in enumerate(zip(*(batch.column(len(keys) + k).to_pylist() for k in range(3)), strict=True)):
                rows += [(i, a, b, text[a - 1 : b - 1], tag) for a, b, tag in fewest_units(lower or "", frozenset(known or ()), longest)]
            picked = pa.array([r[0] for r in rows], pa.int64())
            yield pa.RecordBatch.from_arrays([*(batch.column(k).take(picked) for k in range(len(keys))), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.int32()), pa.array([r[3] for r in rows], pa.string()), pa.array([r[4] for r in rows], pa.string())], [*keys, "start", "end", "unit", "tag"])

    return met.mapInArrow(run, f"{kinds}, start int, end int, unit string, tag string")


def augment(lexicon: DataFrame, runs: DataFrame, least: int) -> DataFrame:
    """(word): the lexicon and the extracted sequences that occur `least` times, as lower-case words of letters alone."""
    extra = runs.select(F.lower("seq").alias("word")).where(F.col("word").rlike(f"^{WORD}$")).groupBy("word").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    return lexicon.select("word").unionByName(extra.select("word")).dropDuplicates(["word"])
