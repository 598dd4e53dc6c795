"""Each experiment and baseline as a query over the tables of a folder."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from letterlink.config import LinkConfig
from letterlink.operators import categories, domain, evaluate, events, extract, lexicon, report
from letterlink.operators.association import mutual_information
from letterlink.operators.model import CooccurrenceModel
from letterlink.operators.pairs import count_letters, count_pairs, explode_pairs
from letterlink.operators.relational import asof_join, top_k
from letterlink.operators.score import gap_scores as score_gaps
from letterlink.sources.durable import settled
from letterlink.sources.tables import read_table
from letterlink.sources.text import bare, dedup_sentences, html_to_text, letter_type, to_letters, to_sentences

BASE = LinkConfig()
TURN, DOC = ["conv_id", "turn"], ["lang", "doc_id"]
KEYS, DOC_KEYS = [*TURN, "sent_no"], [*DOC, "sent_no"]
THETAS, KS = [-0.5, 0.0, 0.5, 1.0, 2.0, 5.0], [100, 500, 2000]
TARGETS = ["de", "es", "fr"]
LEAST_IN_LEXICON = 3
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def prepared(df: DataFrame, keys: list[str], config: LinkConfig = BASE, *, quotes: bool = True) -> DataFrame:
    """The sentences of texts, with `bare` and `letters`."""
    sentences = to_sentences(df, keys, quotes=quotes).withColumn("bare", bare(F.col("sentence"), config))
    return to_letters(sentences, config)


def conversations(spark: SparkSession, sf_dir: str, where: str, config: LinkConfig = BASE, *, quotes: bool = True) -> DataFrame:
    return prepared(read_table(spark, sf_dir, "conversations", where=where).select(*TURN, "text"), TURN, config, quotes=quotes)


def train_and_test(spark: SparkSession, sf_dir: str, config: LinkConfig = BASE) -> tuple[DataFrame, DataFrame]:
    return conversations(spark, sf_dir, "conv_id % 5 <> 0", config, quotes=False), conversations(spark, sf_dir, "conv_id % 5 = 0", config)


def documents(spark: SparkSession, sf_dir: str, where: str) -> DataFrame:
    return prepared(read_table(spark, sf_dir, "documents", where=where).select(*DOC, "text"), DOC)


def scored(spark: SparkSession, sf_dir: str, config: LinkConfig = BASE, plan: str = "wide") -> tuple[DataFrame, DataFrame]:
    """Scores of the held-out conversations under a model of the others, and their sentences."""
    train, test = train_and_test(spark, sf_dir, config)
    return CooccurrenceModel.build(train, config).score(test, KEYS, plan=plan), test


def shown(scores: DataFrame) -> DataFrame:
    return scores.withColumn("score", F.round("score", 6) + F.lit(0.0))


@query
def corpus_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name, table, where, sender, keys in (
        ("conversations train", "conversations", "conv_id % 5 <> 0", F.col("role"), TURN),
        ("conversations test", "conversations", "conv_id % 5 = 0", F.col("role"), TURN),
        ("documents", "documents", None, F.col("source"), ["doc_id"]),
        ("benchmark", "benchmark", None, F.lit(None).cast("string"), ["item_id"]),
    ):
        rows = read_table(spark, sf_dir, table, where=where)
        one = report.corpus_stats(name, rows, to_sentences(rows, keys), sender, keys)
        out = one if out is None else out.unionByName(one)
    return out


@query
def sentence_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_sentences(read_table(spark, sf_dir, "conversations", [*TURN, "text"]), TURN)


@query
def letter_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_letters(train_and_test(spark, sf_dir)[0])


@query
def letter_counts_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Letters of the training sentences where each distinct sentence counts once, as if quoted ones were left out."""
    return count_letters(dedup_sentences(train_and_test(spark, sf_dir)[0]))


@query
def letter_type_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    letters = documents(spark, sf_dir, "true").select("lang", F.explode("letters").alias("x"))
    return report.letter_profile(letters, letter_type(F.col("x")), by=["lang"])


@query
def pair_counts_d5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_pairs(train_and_test(spark, sf_dir)[0])


@query
def pair_counts_by_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_pairs(documents(spark, sf_dir, "true"), by=["lang"])


@query
def pair_mi(spark: SparkSession, sf_dir: str) -> DataFrame:
    mi = CooccurrenceModel.build(train_and_test(spark, sf_dir)[0], BASE).mi()
    return mi.select("d", "x", "y", "n", (F.round("mi", 6) + F.lit(0.0)).alias("mi"))


def _gap_query(name: str, config: LinkConfig, plan: str = "wide") -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return shown(scored(spark, sf_dir, config, plan)[0])

    run.__name__ = name
    query(run)


VARIANTS = {
    "gap_scores": BASE,
    "gap_scores_pad": replace(BASE, boundary="pad"),
    "gap_scores_letters_norm": replace(BASE, pair_norm="letters"),
    "gap_scores_floor": replace(BASE, unseen="floor"),
    "gap_scores_additive": replace(BASE, unseen="additive"),
    "gap_scores_d1": replace(BASE, d_max=1),
    "gap_scores_uniform_weight": replace(BASE, weight="uniform"),
    "gap_scores_inverse_weight": replace(BASE, weight="inverse"),
    "gap_scores_keep_blanks": replace(BASE, separator="keep"),
}
for _name, _config in VARIANTS.items():
    _gap_query(_name, _config)
_gap_query("gap_scores_long_plan", BASE, "long")
_gap_query("gap_scores_arrow_plan", BASE, "arrow")


@query
def gap_scores_base_domain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Held-out conversations under a model of the English documents alone."""
    base = documents(spark, sf_dir, "lang = 'en' and doc_id % 5 <> 0")
    return shown(CooccurrenceModel.build(base, BASE).score(conversations(spark, sf_dir, "conv_id % 5 = 0"), KEYS))


@query
def score_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report.score_histogram(scored(spark, sf_dir)[0])


@query
def score_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report.score_summary(scored(spark, sf_dir)[0])


@query
def score_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report.score_quantiles(scored(spark, sf_dir)[0], [0.25, 0.5, 0.75])


def held_out_runs(spark: SparkSession, sf_dir: str, theta: float) -> DataFrame:
    scores, test = scored(spark, sf_dir)
    return extract.runs(scores, test, KEYS, theta)


@query
def runs_t05(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held_out_runs(spark, sf_dir, 0.5).select(*KEYS, "start", "end", "seq")


@query
def runs_t50(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held_out_runs(spark, sf_dir, 5.0).select(*KEYS, "start", "end", "seq")


@query
def top_sequences_t50(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report.top_sequences(held_out_runs(spark, sf_dir, 5.0), 50)


@query
def threshold_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract.sweep_summary(extract.sweep(scored(spark, sf_dir)[0], KEYS, THETAS))


@query
def segments_valley(spark: SparkSession, sf_dir: str) -> DataFrame:
    scores, test = scored(spark, sf_dir)
    return extract.segment(scores, test, KEYS, rule="local_min")


@query
def segments_below(spark: SparkSession, sf_dir: str) -> DataFrame:
    scores, test = scored(spark, sf_dir)
    return extract.segment(scores, test, KEYS, rule="below", threshold=0.0)


def _learning(spark: SparkSession, sf_dir: str, config: LinkConfig = BASE, pick: Callable[[DataFrame], DataFrame] = lambda test: test) -> DataFrame:
    """Scores of the held-out sentences, or of those that `pick` takes of them, under the models of all stages."""
    base = documents(spark, sf_dir, "lang = 'en' and doc_id % 5 <> 0")
    of = f"lang in ({', '.join(repr(x) for x in TARGETS)})"
    test = documents(spark, sf_dir, f"{of} and doc_id % 5 = 0")
    train = domain.without_copies(documents(spark, sf_dir, f"{of} and doc_id % 5 <> 0"), test, by=["lang"])
    target = domain.staged(train, ["doc_id", "sent_no"], KS, by=["lang"])
    return domain.learning_scores(base, target, pick(test), DOC_KEYS, len(KS) + 1, config, by=["lang"])


def _k() -> Column:
    k = F.lit(domain.ALL)
    for i, size in enumerate([0, *KS]):
        k = F.when(F.col("stage") == i, F.lit(size)).otherwise(k)
    return k


@query
def domain_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    scores = _learning(spark, sf_dir)
    return domain.curve_summary(scores, ["lang", "stage"], 0.5).select("lang", _k().alias("k"), "mean", "std", "share_over")


@query
def domain_curve_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    scores = _learning(spark, sf_dir, replace(BASE, unseen="floor"))
    return domain.curve_summary(scores, ["lang", "stage"], 0.5).select("lang", _k().alias("k"), "mean", "std", "share_over")


@query
def domain_probe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The curve of one sentence of each language, the first of 20 letters or more, at every stage."""

    def first(test: DataFrame) -> DataFrame:
        long = test.where(F.length("bare") >= 20)
        return long.groupBy("lang").agg(F.min_by(F.struct("doc_id", "sent_no", "sentence", "bare", "letters"), F.struct("doc_id", "sent_no")).alias("s")).select("lang", "s.*")

    return shown(_learning(spark, sf_dir, pick=first)).select("lang", _k().alias("k"), "gap", "score")


def english_lexicon(spark: SparkSession, sf_dir: str, least: int = LEAST_IN_LEXICON) -> DataFrame:
    return lexicon.words(read_table(spark, sf_dir, "documents", where="lang = 'en' and doc_id % 5 <> 0").select("text"), least=least)


@query
def lexicon_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lexicon.words(read_table(spark, sf_dir, "documents", ["text"]))


@query
def unknown_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    test = conversations(spark, sf_dir, "conv_id % 5 = 0")
    return lexicon.unknown_words(lexicon.tokens(test, KEYS), lexicon_words(spark, sf_dir)).select(*KEYS, "pos", "form")


def _parser_input(spark: SparkSession, sf_dir: str, turns: str = "role = 'user'", every: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """The sentences to parse and the dictionary, made of `every`, the counted words, where they are at hand."""
    test = conversations(spark, sf_dir, f"conv_id % 5 = 0 and {turns}")
    return test, settled((lexicon_words(spark, sf_dir) if every is None else every).where("n >= 3 and length(word) between 2 and 24"), "lexicon")


@query
def parser_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    test, words = _parser_input(spark, sf_dir)
    return lexicon.parse(test, words, KEYS)


@query
def parser_units_fewest(spark: SparkSession, sf_dir: str) -> DataFrame:
    test, words = _parser_input(spark, sf_dir)
    return lexicon.parse_fewest(test, words, KEYS)


def language_units(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Words of German, Spanish and French documents that an English dictionary misses; runs over 0.5 under models of each
    language; and all words. Training sentences that stand in the test split are left out."""
    of = f"lang in ({', '.join(repr(x) for x in TARGETS)})"
    test = documents(spark, sf_dir, f"{of} and doc_id % 5 = 0")
    train = domain.without_copies(documents(spark, sf_dir, f"{of} and doc_id % 5 <> 0"), test, by=["lang"])
    scores = CooccurrenceModel.build(train, BASE, ("lang",)).score(test, DOC_KEYS)
    runs = extract.runs(scores, test, DOC_KEYS, 0.5)
    each = lexicon.tokens(test, DOC_KEYS)
    return lexicon.unknown_words(each, english_lexicon(spark, sf_dir)), runs, each


def language_outcomes(spark: SparkSession, sf_dir: str, criterion: str = "covered") -> DataFrame:
    units, runs, _ = language_units(spark, sf_dir)
    return evaluate.outcome(units, runs, DOC_KEYS, criterion=criterion)


def conversation_units(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Words of held-out conversations that a dictionary of all documents misses; runs over 0.5; and all words."""
    scores, test = scored(spark, sf_dir)
    each = lexicon.tokens(test, KEYS)
    return lexicon.unknown_words(each, lexicon_words(spark, sf_dir)), extract.runs(scores, test, KEYS, 0.5), each


def all_outcomes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(lang, token, unit, pos, covered, exact, host_word) of the undefined units of three languages and of conversations."""
    wanted = ["lang", "token", "unit", "pos", *evaluate.CRITERIA]
    units, runs, _ = language_units(spark, sf_dir)
    own, own_runs, _ = conversation_units(spark, sf_dir)
    talk = evaluate.outcomes(own, own_runs, KEYS).withColumn("lang", F.lit("conversations"))
    return evaluate.outcomes(units, runs, DOC_KEYS).select(*wanted).unionByName(talk.select(*wanted))


@query
def undefined_outcome(spark: SparkSession, sf_dir: str) -> DataFrame:
    each = F.inline(F.array(*(F.struct(F.lit(c).alias("criterion"), F.col(c).alias("outcome")) for c in evaluate.CRITERIA)))
    return all_outcomes(spark, sf_dir).select("lang", each).groupBy("lang", "criterion").agg(*evaluate.counts())


@query
def undefined_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean length of undefined words, and the share of each letter type in their letters."""
    return report.unit_lengths(all_outcomes(spark, sf_dir), letter_type(F.col("x")), by=["lang"])


@query
def undefined_by_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    units = evaluate.with_frequency(language_outcomes(spark, sf_dir), by=["lang"])
    counted = units.groupBy("lang", evaluate.band(F.col("n_occ")).alias("band")).agg(*evaluate.counts(), F.round(F.avg(F.length("unit")), 6).alias("mean_len"))
    return counted.select("lang", "band", "total", "mean_len", "success", "partial", "failed")


@query
def undefined_band_by_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As above, parted by the units' length, since frequent units are short."""
    units = evaluate.with_frequency(language_outcomes(spark, sf_dir), by=["lang"])
    size = F.least(F.length("unit"), F.lit(12)).alias("length")
    return units.groupBy("lang", evaluate.band(F.col("n_occ")).alias("band"), size).agg(*evaluate.counts())


@query
def undefined_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recovered shares of all units, of those that occur twice or more, and of the top band."""
    units = evaluate.with_frequency(language_outcomes(spark, sf_dir), by=["lang"])
    ok = F.col("outcome") == "success"

    def share(cond: Column) -> Column:
        return F.round(100 * F.count_if(ok & cond) / F.nullif(F.count_if(cond), F.lit(0)), 6)

    return units.groupBy("lang").agg(share(F.lit(True)).alias("all_share"), share(F.col("n_occ") >= 2).alias("twice_share"), share(F.col("n_occ") >= 10).alias("top_share"))


@query
def undefined_per_sentence(spark: SparkSession, sf_dir: str) -> DataFrame:
    units, _, each = language_units(spark, sf_dir)
    a = units.groupBy("lang").agg(F.count("*").alias("undefined"))
    b = each.groupBy("lang").agg(F.count_distinct("doc_id", "sent_no").alias("sentences"))
    return b.join(a, "lang", "left").select("lang", F.coalesce("undefined", F.lit(0)).alias("undefined"), "sentences", F.round(F.coalesce("undefined", F.lit(0)) / F.col("sentences"), 6).alias("per_sentence"))


def _categorised(spark: SparkSession, sf_dir: str) -> DataFrame:
    return all_outcomes(spark, sf_dir).withColumnRenamed("covered", "outcome").withColumn("category", categories.category(F.col("token"), F.col("unit"), F.col("pos")))


def _with_total(df: DataFrame, column: str) -> DataFrame:
    return df.rollup(column).agg(*evaluate.counts()).withColumn(column, F.coalesce(column, F.lit("total")))


@query
def undefined_by_category(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _with_total(_categorised(spark, sf_dir), "category")


@query
def category_group_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shares of two groups of categories in all undefined words: new and proper; drawn out and changed."""
    group = F.when(F.col("category").isin("proper nouns", "new words"), "new").when(F.col("category").isin("letter additions", "representation changes"), "emphasis").otherwise("other")
    sums = _categorised(spark, sf_dir).groupBy(group.alias("category_group")).agg(F.count("*").alias("total"))
    return sums.select("category_group", "total", F.round(100 * F.col("total") / F.sum("total").over(Window.partitionBy()), 6).alias("share"))


@query
def undefined_letter_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    letters = all_outcomes(spark, sf_dir).withColumnRenamed("covered", "outcome").select("outcome", F.explode(F.split("unit", "")).alias("x")).where("length(x) > 0")
    typed = letters.withColumn("letter_type", letter_type(F.col("x")))
    return typed.groupBy("letter_type").agg(F.count_distinct("x").alias("variety"), *evaluate.counts())


@query
def undefined_repr_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    changed = _categorised(spark, sf_dir).where("category = 'representation changes'")
    known = english_lexicon(spark, sf_dir).select(F.col("word").alias("_w"), F.lit(True).alias("_known"))
    met = changed.join(known, F.lower("unit") == F.col("_w"), "left")
    kind = categories.representation_change(F.col("unit"), F.coalesce("_known", F.lit(False)))
    return _with_total(met.withColumn("category", kind), "category")


@query
def extra_letters(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = _categorised(spark, sf_dir).where("category = 'letter additions'")
    letter = F.substring(F.regexp_extract(F.lower("unit"), categories.DRAWN_OUT, 1), 1, 1)
    return drawn.groupBy(letter.alias("letter")).agg(*evaluate.counts())


@query
def digit_oversegmentation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numerals before a word, without the blank: linked with it, or cut off; in documents of all languages and conversations."""
    test = documents(spark, sf_dir, "doc_id % 5 = 0")
    train = domain.without_copies(documents(spark, sf_dir, "doc_id % 5 <> 0"), test, by=["lang"])
    talk, own = scored(spark, sf_dir)
    out = None
    for name, scores, sentences, keys in (("lang", CooccurrenceModel.build(train, BASE, ("lang",)).score(test, DOC_KEYS), test, DOC_KEYS), (None, talk, own, KEYS)):
        after = F.lead("token").over(Window.partitionBy(*keys).orderBy("pos"))
        numerals = lexicon.tokens(sentences, keys).withColumn("after", after).where(F.col("token").rlike("[0-9]$") & F.col("after").rlike("^[A-Za-zÀ-ÿ]"))
        gaps = numerals.select(*keys, (F.col("tok_end") - 1).alias("gap")).join(scores, [*keys, "gap"])
        linked = F.round("score", 6) > 0.5
        one = gaps.groupBy((F.col(name) if name else F.lit("conversations")).alias("lang")).agg(F.count("*").alias("numeral_units"), F.count_if(linked).alias("joined"), F.count_if(~linked).alias("cut_at_suffix"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def segmentation_failures(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = settled(lexicon_words(spark, sf_dir), "lexicon")
    test, words = _parser_input(spark, sf_dir, "true", every)
    each = lexicon.tokens(test, KEYS)
    wrong = evaluate.failures(each, lexicon.parse(test, words, KEYS), KEYS)
    scores = CooccurrenceModel.build(train_and_test(spark, sf_dir)[0], BASE).score(test, KEYS)
    units = wrong.withColumns({"start": F.col("tok_start"), "end": F.col("tok_end")})
    runs = settled(extract.runs(scores, test, KEYS, 0.5).select(*KEYS, "start", "end"), "runs")
    judged = evaluate.outcome(units, runs, KEYS)
    repeats = test.groupBy("bare").agg(F.count("*").alias("repeats"))
    times = test.select(*KEYS, "bare").join(repeats, "bare").select(*KEYS, "repeats")
    known = every.select(F.col("word").alias("_w"), F.lit(True).alias("_known"))
    met = judged.join(times, KEYS).join(known, F.lower("unit") == F.col("_w"), "left")
    kind = categories.failure(F.col("token"), F.col("pos"), F.coalesce("_known", F.lit(False)), F.col("repeats"))
    return _with_total(met.withColumn("category", kind), "category")


@query
def lexicon_augmented(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unknown words of held-out conversations before and after the extracted sequences join the English dictionary."""
    words = english_lexicon(spark, sf_dir)
    scores, test = scored(spark, sf_dir)
    more = lexicon.augment(words, extract.runs(scores, test, KEYS, 0.5), 2)
    each = lexicon.tokens(test, KEYS).where(F.col("form").rlike(f"^{lexicon.WORD}$"))
    before = lexicon.unknown_words(each, words).agg(F.count("*").alias("unknown_before"))
    after = lexicon.unknown_words(each, more).agg(F.count("*").alias("unknown_after"))
    added = more.join(words.select("word"), "word", "left_anti").agg(F.count("*").alias("words_added"))
    return before.crossJoin(after).crossJoin(added)  # one row each


@query
def parser_augmented(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The parser run again with extracted sequences in its dictionary: its units, the undefined ones, and their letters."""
    test, words = _parser_input(spark, sf_dir)
    scores, all_test = scored(spark, sf_dir)
    more = settled(lexicon.augment(words, extract.runs(scores, all_test, KEYS, 0.5), 2).where("length(word) between 2 and 24"), "lexicon")
    undefined, out = F.col("tag") == "undefined", None
    for name, lex in (("before", words), ("after", more)):
        one = lexicon.parse(test, lex, KEYS).agg(F.count("*").alias("units"), F.count_if(undefined).alias("undefined"), F.coalesce(F.sum(F.when(undefined, F.length("unit"))), F.lit(0)).cast("long").alias("letters"))
        one = one.select(F.lit(name).alias("dictionary"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query
def benchmark_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs in the benchmark under a model of English documents without the benchmark's sentences."""
    test = prepared(read_table(spark, sf_dir, "benchmark", ["item_id", "text"]), ["item_id"])
    train = domain.without_copies(documents(spark, sf_dir, "lang = 'en'"), test)
    keys = ["item_id", "sent_no"]
    return extract.runs(CooccurrenceModel.build(train, BASE).score(test, keys), test, keys, 0.5).select(*keys, "start", "end", "seq")


@query
def page_text_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages", ["page_id", "html"]).select("page_id", html_to_text(F.col("html")).alias("text"))
    rows, keys = prepared(pages, ["page_id"]), ["page_id", "sent_no"]
    test, train = rows.where("page_id % 5 = 0"), rows.where("page_id % 5 <> 0")
    return extract.runs(CooccurrenceModel.build(train, BASE).score(test, keys), test, keys, 0.5).select(*keys, "start", "end", "seq")


@query
def quality_slice_outcome(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = read_table(spark, sf_dir, "labels", ["doc_id", "quality", "toxic"])
    return language_outcomes(spark, sf_dir).join(labels, "doc_id").groupBy("quality", "toxic").agg(*evaluate.counts())


@query
def part_name_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = read_table(spark, sf_dir, "part", ["p_partkey", "p_name"]).select("p_partkey", F.col("p_name").alias("text"))
    rows, keys = prepared(parts, ["p_partkey"]), ["p_partkey", "sent_no"]
    test, train = rows.where("p_partkey % 5 = 0"), rows.where("p_partkey % 5 <> 0")
    return extract.runs(CooccurrenceModel.build(train, BASE).score(test, keys), test, keys, 0.5).select(*keys, "start", "end", "seq")


def user_symbols(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events.to_symbols(read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"]), "user_id", ["ts", "event_id"], "event_type")


@query
def event_pair_mi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Actions of users as symbols: their types are drawn at random, so the association is near zero."""
    mi = CooccurrenceModel.build(user_symbols(spark, sf_dir), BASE).mi()
    return mi.select("d", "x", "y", "n", (F.round("mi", 6) + F.lit(0.0)).alias("mi"))


@query
def event_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    symbols, keys = user_symbols(spark, sf_dir), ["user_id", "sent_no"]
    initials = symbols.withColumn("bare", F.array_join(F.transform("letters", lambda x: F.substring(x, 1, 1)), ""))
    scores = CooccurrenceModel.build(symbols.where("user_id % 5 <> 0"), BASE).score(symbols.where("user_id % 5 = 0"), keys)
    return extract.runs(scores, initials, keys, 0.05).select(*keys, "start", "end", "seq")


@query
def order_status_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderstatus"])
    mi = CooccurrenceModel.build(events.to_symbols(orders, "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderstatus"), BASE).mi()
    return mi.select("d", "x", "y", "n", (F.round("mi", 6) + F.lit(0.0)).alias("mi"))


@query
def boundary_f1(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    train, test = train_and_test(spark, sf_dir)
    for d in (1, 5):
        config = replace(BASE, d_max=d)
        one = evaluate.boundary_quality(CooccurrenceModel.build(train, config).score(test, KEYS), lexicon.tokens(test, KEYS), KEYS, [0.0, 0.5, 5.0]).withColumn("d_max", F.lit(d))
        out = one if out is None else out.unionByName(one)
    return out.select("theta", "d_max", "precision", "recall", "f1")


@query
def frequent_ngrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract.frequent_ngrams(conversations(spark, sf_dir, "true"), 2, 5, least=20)


@query
def branching_entropy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract.branching_entropy(conversations(spark, sf_dir, "true"), 2)


@query
def entropy_segment_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract.entropy_gaps(conversations(spark, sf_dir, "true"), KEYS, 2)


@query
def entropy_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations cut where the entropy of the next letter peaks."""
    return extract.entropy_segments(conversations(spark, sf_dir, "true"), KEYS, 2)


@query
def pairs_in_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    scores, test = scored(spark, sf_dir)
    return report.pairs_in_runs(scores, extract.runs(scores, test, KEYS, 0.5), test, KEYS)


@query
def model_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, lost = CooccurrenceModel.build(train_and_test(spark, sf_dir)[0], BASE).prune(5)
    return lost.select("d", F.col("lost").cast("long").alias("lost"), F.col("total").cast("long").alias("total"))


@query
def op_rollup_outcomes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_outcomes(spark, sf_dir).rollup("lang", "outcome").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("level"))


@query
def op_cube_lang_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    letters = documents(spark, sf_dir, "true").select("lang", F.explode("letters").alias("x")).groupBy("lang", "x").agg(F.count("*").alias("c"))
    return letters.withColumn("letter_type", letter_type(F.col("x"))).cube("lang", "letter_type").agg(F.sum("c").alias("n"), F.grouping_id().cast("int").alias("level"))


@query
def op_semi_labelled_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = read_table(spark, sf_dir, "labels", ["doc_id"])
    return read_table(spark, sf_dir, "documents", ["doc_id", "lang"]).join(labels, "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n"))


@query
def op_anti_train_test(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test = train_and_test(spark, sf_dir)
    a = train.agg(F.count("*").alias("sentences"))
    return a.crossJoin(domain.without_copies(train, test).agg(F.count("*").alias("kept")))  # one row each


@query
def op_intersect_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held_out_runs(spark, sf_dir, 2.0).select("seq").intersect(held_out_runs(spark, sf_dir, 5.0).select("seq"))


@query
def op_except_lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extracted strings of letters that are no word of the dictionary."""
    found = held_out_runs(spark, sf_dir, 2.0).select(F.lower("seq").alias("seq")).where(F.col("seq").rlike(f"^{lexicon.WORD}$")).distinct()
    return found.exceptAll(lexicon_words(spark, sf_dir).select(F.col("word").alias("seq")))


@query
def op_union_corpora(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = conversations(spark, sf_dir, "true").select("letters")
    return count_letters(a.unionByName(prepared(read_table(spark, sf_dir, "benchmark", ["item_id", "text"]), ["item_id"]).select("letters")))


@query
def op_topk_per_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = read_table(spark, sf_dir, "documents", ["lang", "text"]).select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(lexicon.WORD), F.lit(0))).alias("word"))
    return top_k(words.groupBy("lang", "word").agg(F.count("*").alias("n")), 10, [F.desc("n"), F.asc("word")], per=["lang"])


@query
def op_asof_event_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user's clicks with the last purchase before them."""
    rows = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    clicks = rows.where("event_type = 'click'").select("user_id", "event_id", "ts")
    bought = rows.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("version"))
    return asof_join(clicks, bought, ["user_id"], "ts", "ts", ["version"]).select("user_id", "event_id", "version")


@query
def op_session_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    parted = events.to_symbols(rows, "user_id", ["ts", "event_id"], "event_type", session_gap=86_400.0, time="ts")
    return parted.select("user_id", "sent_no", F.size("letters").cast("long").alias("n"), F.array_join("letters", " ").alias("symbols"))


def _event_windows(spark: SparkSession, sf_dir: str, slide: str | None) -> DataFrame:
    rows = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    pairs = events.window_pairs(rows, "user_id", ["ts", "event_id"], "event_type", "ts", "1 day", slide)
    return pairs.withColumn("begins", F.date_format("begins", "yyyy-MM-dd HH:mm"))


@query
def op_tumbling_event_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _event_windows(spark, sf_dir, None)


@query
def op_sliding_event_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _event_windows(spark, sf_dir, "6 hours")


@query
def op_json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "events", ["event_type", "props"]).select("event_type", F.from_json("props", "k INT").alias("p"))
    return rows.groupBy("event_type").agg(F.count("p.k").alias("n"), F.sum("p.k").alias("k_sum"), F.max("p.k").alias("k_max"))


@query
def op_pivot_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "events", ["user_id", "event_type"])
    return rows.groupBy("user_id").pivot("event_type", ["click", "error", "purchase", "signup", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query
def op_rank_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = report.top_sequences(held_out_runs(spark, sf_dir, 5.0), 50)
    w = Window.partitionBy().orderBy(F.desc("n"))  # fifty rows
    return top.select("seq", "n", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"))


@query
def op_cumulative_vocab(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct neighbouring pairs seen up to each tenth of the conversations."""
    letters = conversations(spark, sf_dir, "true").withColumn("part", (F.col("conv_id") % 100 - F.col("conv_id") % 10) / 10)
    pairs = explode_pairs(letters.withColumn("part", F.col("part").cast("int")), replace(BASE, d_max=1), by=["part"]).where("d = 1")
    new = pairs.groupBy("x", "y").agg(F.min("part").alias("part")).groupBy("part").agg(F.count("*").alias("new_pairs"))
    w = Window.partitionBy().orderBy("part")  # ten rows
    return new.select("part", "new_pairs", F.sum("new_pairs").over(w).alias("seen"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Train on conversations, score those held out, extract over 0.5, list what comes out most often."""
    return report.top_sequences(held_out_runs(spark, sf_dir, 0.5), 50)
