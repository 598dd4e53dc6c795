"""From messages to sentences, from sentences to letters; all within the row, without a shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from letterlink.config import MARKER, LinkConfig

#: A sentence ends at a line feed, or after marks that a blank follows; the marks stay with it.
MARKS = r"([.!?]+) "
BLANKS = r"[ \t\r]+"


def drop_quotes(text: Column) -> Column:
    """Without the lines that quote another message (they begin with >)."""
    return F.regexp_replace(text, r"(?m)^>.*$", "")


def to_sentences(df: DataFrame, keys: list[str], text_column: str = "text", *, quotes: bool = True, marks: str = MARKS) -> DataFrame:
    """The keys, sent_no (from 1) and sentence; blank sentences and null texts give no row."""
    text = F.col(text_column) if quotes else drop_quotes(F.col(text_column))
    parts = F.split(F.regexp_replace(text, marks, "$1\n"), "\n", -1)
    kept = F.filter(F.transform(parts, lambda s: F.trim(s)), lambda s: F.length(s) > 0)
    spread = df.select(*keys, F.posexplode(kept).alias("_at", "sentence"))
    return spread.select(*keys, (F.col("_at") + 1).alias("sent_no"), "sentence")


def dedup_sentences(sentences: DataFrame, *, by: list[str] | None = None) -> DataFrame:
    """One row for each distinct sentence text (and value of `by`)."""
    return sentences.dropDuplicates([*(by or []), "sentence"])


def bare(sentence: Column, config: LinkConfig = LinkConfig()) -> Column:
    """The sentence as it is counted: without blanks, unless they count as letters."""
    return sentence if config.separator == "keep" else F.regexp_replace(sentence, BLANKS, "")


def to_letters(sentences: DataFrame, config: LinkConfig = LinkConfig(), *, unit: str = "letter", column: str = "sentence") -> DataFrame:
    """Adds `letters`, the events of each sentence in order: its code points, or its words. Empty sentences are dropped."""
    if unit == "word":
        events = F.filter(F.split(F.col(column), BLANKS), lambda w: F.length(w) > 0)
    else:
        events = F.split(bare(F.col(column), config), "")
        events = F.filter(events, lambda x: F.length(x) > 0)
    if config.boundary == "pad":
        events = F.concat(F.array_repeat(F.lit(MARKER), config.pad_left), events, F.array_repeat(F.lit(MARKER), config.pad_right))
    least = config.pad_left + config.pad_right if config.boundary == "pad" else 0
    return sentences.withColumn("letters", events).where(F.size("letters") > least)


def chunk(letters: DataFrame, config: LinkConfig = LinkConfig(), *, size: int = 4096) -> DataFrame:
    """Cut long letter arrays into chunks of `size` with d_max letters of the next chunk behind them.

    `own` says how many letters belong to the chunk itself; a pair belongs to the chunk of its left letter, so that counts
    over chunks are those over sentences.
    """
    n = F.size("letters")
    starts = F.sequence(F.lit(1), n, F.lit(size))
    spread = letters.withColumn("_start", F.explode(starts))
    own = F.least(F.lit(size), n - F.col("_start") + 1)
    return spread.withColumns({"own": own, "_n": n}).withColumn("letters", F.expr(f"slice(letters, _start, least({size + config.d_max}, _n - _start + 1))")).drop("_n", "_start")


def letter_type(letter: Column) -> Column:
    """Which script or kind a letter belongs to, by its code point."""
    c = letter
    return (
        F.when(c.rlike("^[0-9]$"), "numeral").when(c.rlike("^[a-z]$"), "lower").when(c.rlike("^[A-Z]$"), "upper")
        .when(c.rlike("^[À-ÖØ-öø-ɏ]$"), "accented").when(c.rlike("^[ぁ-ゟ]$"), "hiragana")
        .when(c.rlike("^[゠-ヿｦ-ﾟ]$"), "katakana").when(c.rlike("^[㐀-䶿一-鿿豈-﫿]$"), "kanji")
        .when(c.rlike(r"^\s$"), "space").otherwise("symbol")
    )


def html_to_text(html: Column) -> Column:
    """Text of a page: without scripts, styles, comments and tags; block ends become line feeds, common entities letters."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?i)</(p|div|li|h[1-6]|tr|td|title)>|<br */?>", "\n")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for name, letter in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        out = F.replace(out, F.lit(name), F.lit(letter))
    return out
