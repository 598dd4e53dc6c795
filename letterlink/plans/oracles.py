"""The experiments as SQL, by the textbook double sum over positions; another route than the Spark plans take."""

from __future__ import annotations

#: Patterns of the rules, written out here apart from those of the operators that the SQL is to check.
WORD, RUN, CAPS, LOWER = "[a-zà-ÿ]+", "[A-Za-zÀ-ÿ]+", "A-ZÀ-Þ", "a-zà-ÿ"
SMILEY = "^[:;=8][-o*]?[)(DPp/|]+$"
DRAWN_OUT = "(" + "|".join(f"{c}{c}{c}" for c in "abcdefghijklmnopqrstuvwxyz" + "àáâäçèéêëíîïñóôöùúûüß") + ")"
TURN, DOC = ["conv_id", "turn"], ["lang", "doc_id"]
KEYS, DOC_KEYS = [*TURN, "sent_no"], [*DOC, "sent_no"]
TARGETS = "lang IN ('de', 'es', 'fr')"
TRAIN, TEST = "conv_id % 5 <> 0", "conv_id % 5 = 0"
DAMP = {"inverse_square": "1.0 / (d * d)", "inverse": "1.0 / d", "uniform": "1.0"}


def cols(names: list[str], prefix: str = "") -> str:
    return ", ".join(f"{prefix}{n}" for n in names)


def same(names: list[str], a: str = "a", b: str = "b") -> str:
    return " AND ".join(f"{a}.{n} = {b}.{n}" for n in names) or "true"


def sentences(name: str, table: str, keys: list[str], where: str = "true", text: str = "text", *, quotes: bool = True) -> str:
    body = text if quotes else f"regexp_replace({text}, '(?m)^>.*$', '', 'g')"
    parts = f"string_split(regexp_replace({body}, '([.!?]+) ', '\\1' || chr(10), 'g'), chr(10))"
    kept = f"list_filter(list_transform({parts}, lambda s: trim(s)), lambda s: length(s) > 0)"
    k = cols(keys)
    return f"""{name} AS (SELECT {k}, CAST(sent_no AS INTEGER) AS sent_no, sentence, regexp_replace(sentence, '[ \\t\\r]+', '', 'g') AS bare
      FROM (SELECT {k}, unnest(l) AS sentence, generate_subscripts(l, 1) AS sent_no FROM (SELECT {k}, {kept} AS l FROM {table} WHERE {where})))"""


def letters(name: str, source: str, keys: list[str], column: str = "bare") -> str:
    k = cols(keys)
    return f"""{name} AS (SELECT {k}, CAST(i AS INTEGER) AS i, x FROM (SELECT {k}, unnest(string_split({column}, '')) AS x, generate_subscripts(string_split({column}, ''), 1) AS i
      FROM {source} WHERE length({column}) > 0))"""


def counts(name: str, source: str, keys: list[str], by: list[str] | None = None, d_max: int = 5) -> str:
    b = "".join(f"a.{c}, " for c in by or [])
    join = [k for k in dict.fromkeys([*keys, *(by or [])])]
    return f"""{name} AS (SELECT {b}0 AS d, x, '' AS y, count(*) AS n FROM {source} a GROUP BY ALL
      UNION ALL SELECT {b}r.d, a.x, b.x AS y, count(*) AS n FROM {source} a CROSS JOIN (SELECT CAST(unnest(range(1, {d_max + 1})) AS INTEGER) AS d) r
      JOIN {source} b ON {same(join)} AND b.i = a.i + r.d GROUP BY ALL)"""


def mi(name: str, source: str, by: list[str] | None = None, *, norm: str = "pairs", weight: str = "inverse_square", alpha: float | None = None) -> str:
    by = by or []
    b, comma = cols(by, "p."), ", " if by else ""
    own = cols(by) + comma
    group = f"GROUP BY {cols(by)}" if by else ""
    whole = "e.pairs_n" if norm == "pairs" else "t.letters_n"
    if alpha is None:
        pairs, n, cells = f"(SELECT * FROM {source} WHERE d > 0)", "p.n", "0.0"
    else:
        grid = f"SELECT r.d, a.x, b.x AS y FROM (SELECT DISTINCT d FROM {source} WHERE d > 0) r, (SELECT x FROM {source} WHERE d = 0) a, (SELECT x FROM {source} WHERE d = 0) b"
        pairs = f"(SELECT g.d, g.x, g.y, coalesce(c.n, 0) AS n FROM ({grid}) g LEFT JOIN {source} c ON c.d = g.d AND c.x = g.x AND c.y = g.y)"
        n, cells = f"(p.n + {alpha})", f"(t.variety * t.variety * {alpha})"
    return f"""{name}_e AS (SELECT {own}d, sum(n) AS pairs_n FROM {source} WHERE d > 0 GROUP BY {own}d),
    {name}_t AS (SELECT {own}sum(n) AS letters_n, count(*) AS variety FROM {source} WHERE d = 0 {group}),
    {name} AS (SELECT {b}{comma}d, x, y, n, mi, mi * {DAMP[weight]} AS w FROM (
      SELECT {b}{comma}p.d, p.x, p.y, p.n, log2(({n} / ({whole} + {cells})) / ((CAST(l.n AS DOUBLE) / t.letters_n) * (CAST(r.n AS DOUBLE) / t.letters_n))) AS mi
      FROM {pairs} p JOIN {source} l ON l.d = 0 AND l.x = p.x AND {same(by, "l", "p")} JOIN {source} r ON r.d = 0 AND r.x = p.y AND {same(by, "r", "p")}
      JOIN {name}_e e ON e.d = p.d AND {same(by, "e", "p")} JOIN {name}_t t ON {same(by, "t", "p")}) p)"""


def scores(name: str, source: str, model: str, keys: list[str], by: list[str] | None = None, *, d_max: int = 5, floor: float | None = None, weight: str = "inverse_square", pad: int = 0) -> str:
    keyed = list(dict.fromkeys([*keys, *(by or [])]))
    k = cols(keyed)
    absent = "0.0" if floor is None else f"{floor} * {DAMP[weight].replace('d', 'p.d')}"
    shift = f"WHERE gap > {pad} " if pad else ""
    return f"""{name} AS (SELECT {k}, CAST(gap - {pad} AS INTEGER) AS gap, round(sum(w), 6) + 0.0 AS score FROM (
      SELECT {cols(keyed, "p.")}, unnest(range(p.j, p.j + p.d)) AS gap, coalesce(m.w, {absent}) AS w FROM (
        SELECT {cols(keyed, "a.")}, a.i AS j, r.d, a.x, b.x AS y FROM {source} a CROSS JOIN (SELECT CAST(unnest(range(1, {d_max + 1})) AS INTEGER) AS d) r
        JOIN {source} b ON {same(keyed)} AND b.i = a.i + r.d) p
      LEFT JOIN {model} m ON m.d = p.d AND m.x = p.x AND m.y = p.y AND {same(by or [], "m", "p")}) {shift}GROUP BY ALL)"""


def runs(name: str, source: str, sents: str, keys: list[str], theta: str | float, *, text: str = "bare") -> str:
    k = cols(keys)
    return f"""{name} AS (SELECT {cols(keys, "g.")}, g."start", g."end", substr(s.{text}, g."start", g."end" - g."start") AS seq FROM (
      SELECT {k}, CAST(min(gap) AS INTEGER) AS "start", CAST(max(gap) + 2 AS INTEGER) AS "end" FROM (
        SELECT *, gap - row_number() OVER (PARTITION BY {k} ORDER BY gap) AS island FROM {source} WHERE score > {theta}) GROUP BY {k}, island) g
      JOIN {sents} s ON {same(keys, "s", "g")})"""


def sql(*parts: str, recursive: bool = False) -> str:
    """WITH all parts but the last, which is the query."""
    *tables, last = parts
    return f"WITH {'RECURSIVE ' if recursive else ''}{', '.join(tables)} {last}" if tables else last


def conversation_model(d_max: int = 5, norm: str = "pairs", weight: str = "inverse_square", alpha: float | None = None, column: str = "bare") -> list[str]:
    return [
        sentences("train", "conversations", TURN, TRAIN, quotes=False),
        letters("train_l", "train", KEYS, column),
        counts("c", "train_l", KEYS, d_max=d_max),
        mi("m", "c", norm=norm, weight=weight, alpha=alpha),
        sentences("test", "conversations", TURN, TEST),
        letters("test_l", "test", KEYS, column),
    ]


def conversation_scores(**options) -> list[str]:
    keep = {k: v for k, v in options.items() if k in ("d_max", "norm", "weight", "alpha", "column")}
    more = {k: v for k, v in options.items() if k in ("d_max", "floor", "weight", "pad")}
    return [*conversation_model(**keep), scores("g", "test_l", "m", KEYS, **more)]


def tokens(name: str, source: str, keys: list[str]) -> str:
    k = cols(keys)
    toks = "list_filter(string_split(trim(regexp_replace(sentence, '[ \\t\\r]+', ' ', 'g')), ' '), lambda t: length(t) > 0)"
    return f"""{name} AS (SELECT {k}, pos, token, tok_start, CAST(tok_start + length(token) AS INTEGER) AS tok_end, "start", CAST("start" + length(unit) AS INTEGER) AS "end", unit,
        CASE WHEN regexp_matches(unit, '^[A-ZÀ-Þ][a-zà-ÿ]*$') THEN lower(unit) ELSE unit END AS form FROM (
      SELECT *, CASE WHEN run = '' THEN token ELSE run END AS unit, CAST(tok_start + CASE WHEN run = '' THEN 0 ELSE length(regexp_extract(token, '^[^A-Za-zÀ-ÿ]*')) END AS INTEGER) AS "start" FROM (
        SELECT {k}, CAST(pos AS INTEGER) AS pos, token, regexp_extract(token, '{RUN}') AS run,
          CAST(coalesce(sum(length(token)) OVER (PARTITION BY {k} ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + 1 AS INTEGER) AS tok_start
        FROM (SELECT {k}, unnest({toks}) AS token, generate_subscripts({toks}, 1) AS pos FROM {source} WHERE length(bare) > 0))))"""


def word_counts(name: str, where: str, least: int = 1) -> str:
    return f"{name} AS (SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '{WORD}')) AS word FROM documents WHERE {where}) GROUP BY word HAVING count(*) >= {least})"


def outcome(name: str, units: str, run: str, keys: list[str], criterion: str = "covered") -> str:
    whole = {"covered": 'r."start" <= u."start" AND r."end" >= u."end"', "exact": 'r."start" = u."start" AND r."end" = u."end"', "host_word": 'r."start" <= u.tok_start AND r."end" >= u.tok_end'}[criterion]
    return f"""{name} AS (SELECT u.*, CASE (SELECT max(CASE WHEN {whole} THEN 2 ELSE 1 END) FROM {run} r WHERE {same(keys, "r", "u")} AND u."start" < r."end" AND r."start" < u."end")
      WHEN 2 THEN 'success' WHEN 1 THEN 'partial' ELSE 'failed' END AS outcome FROM {units} u)"""


COUNTS = "count(*) AS total, count(*) FILTER (outcome = 'success') AS success, count(*) FILTER (outcome = 'partial') AS partial, count(*) FILTER (outcome = 'failed') AS failed"


def language_base() -> list[str]:
    return [
        sentences("test", "documents", DOC, f"{TARGETS} AND doc_id % 5 = 0"),
        sentences("all_train", "documents", DOC, f"{TARGETS} AND doc_id % 5 <> 0"),
        "train AS (SELECT * FROM all_train t WHERE NOT EXISTS (SELECT 1 FROM test s WHERE s.lang = t.lang AND s.bare = t.bare))",
    ]


def language_units(criterion: str = "covered") -> list[str]:
    return [
        *language_base(),
        letters("train_l", "train", DOC_KEYS),
        counts("c", "train_l", DOC_KEYS, ["lang"]),
        mi("m", "c", ["lang"]),
        letters("test_l", "test", DOC_KEYS),
        scores("g", "test_l", "m", DOC_KEYS, ["lang"]),
        runs("r", "g", "test", DOC_KEYS, 0.5),
        tokens("w", "test", DOC_KEYS),
        word_counts("lex", "lang = 'en' AND doc_id % 5 <> 0", 3),
        "u AS (SELECT * FROM w WHERE form NOT IN (SELECT word FROM lex))",
        outcome("o", "u", "r", DOC_KEYS, criterion),
    ]


def conversation_units(criterion: str = "covered") -> list[str]:
    """Undefined units of held-out conversations, with names of their own."""
    return [
        sentences("vtrain", "conversations", TURN, TRAIN, quotes=False), letters("vtrain_l", "vtrain", KEYS), counts("vc", "vtrain_l", KEYS), mi("vm", "vc"),
        sentences("vtest", "conversations", TURN, TEST), letters("vtest_l", "vtest", KEYS), scores("vg", "vtest_l", "vm", KEYS), runs("vr", "vg", "vtest", KEYS, 0.5),
        tokens("vw", "vtest", KEYS), word_counts("vlex", "true"), "vu AS (SELECT * FROM vw WHERE form NOT IN (SELECT word FROM vlex))", outcome("vo", "vu", "vr", KEYS, criterion),
    ]


def all_units(criterion: str = "covered") -> list[str]:
    return [*language_units(criterion), *conversation_units(criterion), "ao AS (SELECT lang, token, unit, pos, outcome FROM o UNION ALL SELECT 'conversations', token, unit, pos, outcome FROM vo)"]


FREQUENCY = "f AS (SELECT *, count(*) OVER (PARTITION BY lang, lower(unit)) AS n_occ FROM o)"
BAND = "CASE WHEN n_occ >= 10 THEN '10 and over' WHEN n_occ >= 3 THEN '3 to 9' WHEN n_occ = 2 THEN '2' ELSE '1' END"


def letter_type(x: str) -> str:
    rules = (("^[0-9]$", "numeral"), ("^[a-z]$", "lower"), ("^[A-Z]$", "upper"), ("^[À-ÖØ-öø-ɏ]$", "accented"), ("^[ぁ-ゟ]$", "hiragana"), ("^[゠-ヿｦ-ﾟ]$", "katakana"), ("^[㐀-䶿一-鿿豈-﫿]$", "kanji"), ("^\\s$", "space"))
    return "CASE " + " ".join(f"WHEN regexp_matches({x}, '{p}') THEN '{t}'" for p, t in rules) + " ELSE 'symbol' END"


def category(token: str = "token", unit: str = "unit", pos: str = "pos") -> str:
    return f"""CASE WHEN regexp_matches({token}, '{SMILEY}') THEN 'smileys' WHEN regexp_matches({token}, '^[^A-Za-zÀ-ÿ0-9]+$') THEN 'termination marks'
      WHEN regexp_matches(lower({unit}), '{DRAWN_OUT}') THEN 'letter additions'
      WHEN regexp_matches({unit}, '^[{CAPS}]{{2,}}$') OR regexp_matches({unit}, '[{LOWER}][{CAPS}]') THEN 'representation changes'
      WHEN regexp_matches({unit}, '^[{CAPS}][{LOWER}]+$') AND {pos} > 1 THEN 'proper nouns' WHEN regexp_matches({unit}, '^[{CAPS}]?[{LOWER}]+$') THEN 'new words' ELSE 'etc.' END"""


CATEGORISED = f"k AS (SELECT *, {category()} AS category FROM ao)"


def with_total(source: str, column: str) -> str:
    return f"SELECT {column}, {COUNTS} FROM {source} GROUP BY {column} UNION ALL SELECT 'total', {COUNTS} FROM {source}"


def learning(floor: float | None = None) -> list[str]:
    stage = "CASE WHEN rk <= 100 THEN 1 WHEN rk <= 500 THEN 2 WHEN rk <= 2000 THEN 3 ELSE 4 END"
    return [
        *language_base(),
        sentences("base", "documents", DOC, "lang = 'en' AND doc_id % 5 <> 0"),
        letters("base_l", "base", DOC_KEYS),
        counts("base_c", "base_l", DOC_KEYS),
        f"staged AS (SELECT *, {stage} AS stage FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY doc_id, sent_no) AS rk FROM train))",
        letters("staged_l", "staged", [*DOC_KEYS, "stage"]),
        counts("own_c", "staged_l", DOC_KEYS, ["lang", "stage"]),
        "stages AS (SELECT unnest(range(0, 5)) AS stage)",
        """c AS (SELECT lang, stage, d, x, y, CAST(sum(n) AS BIGINT) AS n FROM (
             SELECT o.lang, s.stage, o.d, o.x, o.y, o.n FROM own_c o JOIN stages s ON s.stage >= o.stage
             UNION ALL SELECT l.lang, s.stage, b.d, b.x, b.y, b.n FROM base_c b, stages s, (SELECT DISTINCT lang FROM own_c) l) GROUP BY ALL)""",
        mi("m", "c", ["lang", "stage"]),
        "probe AS (SELECT t.*, s.stage FROM test t, stages s)",
        letters("probe_l", "probe", [*DOC_KEYS, "stage"]),
        scores("g", "probe_l", "m", [*DOC_KEYS, "stage"], ["lang", "stage"], floor=floor),
    ]


K = "CASE stage WHEN 0 THEN 0 WHEN 1 THEN 100 WHEN 2 THEN 500 WHEN 3 THEN 2000 ELSE -1 END"
CURVE = f"SELECT lang, {K} AS k, round(avg(score), 6) AS mean, round(stddev_samp(score), 6) AS std, round(avg(CASE WHEN score > 0.5 THEN 1.0 ELSE 0.0 END), 6) AS share_over FROM g GROUP BY lang, stage"
GAP = "SELECT conv_id, turn, sent_no, gap, score FROM g"
RUNS = 'SELECT conv_id, turn, sent_no, "start", "end", seq FROM r'
PARSER_LEXICON = "words AS (SELECT word FROM lexw WHERE n >= 3 AND length(word) BETWEEN 2 AND 24)"


def parser(turns: str = "role = 'user'") -> list[str]:
    """Needs WITH RECURSIVE. Longest words from the left, by walking from position to position."""
    return [sentences("pt", "conversations", TURN, f"{TEST} AND {turns}"), word_counts("lexw", "true"), PARSER_LEXICON, letters("pl", "pt", KEYS), *walked("", "words")]


def walked(t: str, words: str) -> list[str]:
    """The units `p` of the sentences `pt`, whose letters are `pl`; `t` ends the names of all tables made."""
    return [
        f"""edges{t} AS (SELECT {cols(KEYS, "a.")}, a.i, max(length(w.word)) AS size FROM (
             SELECT {cols(KEYS, "l.")}, l.i, z.size, lower(substr(s.bare, l.i, z.size)) AS word FROM pl l JOIN pt s ON {same(KEYS, "s", "l")}
             CROSS JOIN (SELECT unnest(range(2, 25)) AS size) z WHERE l.i + z.size - 1 <= length(s.bare)) a JOIN {words} w ON w.word = a.word GROUP BY ALL)""",
        f"""walk{t} AS (SELECT {cols(KEYS)}, 1 AS here FROM pt WHERE length(bare) > 0
             UNION ALL SELECT {cols(KEYS, "w.")}, CAST(w.here + coalesce(e.size, 1) AS INTEGER) FROM walk{t} w JOIN pt s ON {same(KEYS, "s", "w")} LEFT JOIN edges{t} e ON {same(KEYS, "e", "w")} AND e.i = w.here
             WHERE w.here <= length(s.bare))""",
        f"""steps{t} AS (SELECT {cols(KEYS, "w.")}, w.here, e.size, substr(s.bare, w.here, 1) AS x, s.bare FROM walk{t} w JOIN pt s ON {same(KEYS, "s", "w")} LEFT JOIN edges{t} e ON {same(KEYS, "e", "w")} AND e.i = w.here WHERE w.here <= length(s.bare))""",
        f"""lone{t} AS (SELECT *, here - row_number() OVER (PARTITION BY {cols(KEYS)}, kind ORDER BY here) AS island FROM (
             SELECT *, CASE WHEN {letter_type("x")} IN ('lower', 'upper', 'accented') THEN 'letter' ELSE {letter_type("x")} END AS kind FROM steps{t} WHERE size IS NULL))""",
        f"""p{t} AS (SELECT {cols(KEYS)}, here AS "start", CAST(here + size AS INTEGER) AS "end", substr(bare, here, size) AS unit, 'known' AS tag FROM steps{t} WHERE size IS NOT NULL
             UNION ALL SELECT {cols(KEYS)}, min(here), CAST(max(here) + 1 AS INTEGER), substr(first(bare), min(here), max(here) + 1 - min(here)), 'undefined' FROM lone{t} GROUP BY {cols(KEYS)}, kind, island)""",
    ]


def lattice() -> list[str]:
    """Needs WITH RECURSIVE, and `parser()` before it. Cells of the last 24 places, made from the right; then a walk from the left."""
    chosen = """list_sort(list_concat([{'cost': b.cells[1].cost + 2, 'neg': CAST(-1 AS BIGINT), 'tag': 'undefined'}],
             coalesce(list_transform(f.sizes, lambda k: {'cost': b.cells[k].cost + 1, 'neg': -k, 'tag': 'known'}), [])))[1]"""
    return [
        f"""fits AS (SELECT {cols(KEYS, "a.")}, a.i, list(a.size) AS sizes FROM (
             SELECT {cols(KEYS, "l.")}, l.i, z.size, lower(substr(s.bare, l.i, z.size)) AS word FROM pl l JOIN pt s ON {same(KEYS, "s", "l")}
             CROSS JOIN (SELECT unnest(range(2, 25)) AS size) z WHERE l.i + z.size - 1 <= length(s.bare)) a JOIN words w ON w.word = a.word GROUP BY ALL)""",
        f"""cells AS (SELECT {cols(KEYS)}, CAST(length(bare) + 1 AS BIGINT) AS place, {{'cost': 0, 'neg': CAST(0 AS BIGINT), 'tag': ''}} AS cell, [{{'cost': 0, 'neg': CAST(0 AS BIGINT), 'tag': ''}}] AS cells FROM pt WHERE length(bare) > 0
             UNION ALL SELECT {cols(KEYS)}, place, cell, list_prepend(cell, cells)[1:24] FROM (
             SELECT {cols(KEYS, "b.")}, b.place - 1 AS place, {chosen} AS cell, b.cells FROM cells b LEFT JOIN fits f ON {same(KEYS, "f", "b")} AND f.i = b.place - 1 WHERE b.place > 1))""",
        f"""cuts AS (SELECT {cols(KEYS)}, CAST(1 AS BIGINT) AS here FROM pt WHERE length(bare) > 0
             UNION ALL SELECT {cols(KEYS, "u.")}, u.here - c.cell.neg FROM cuts u JOIN cells c ON {same(KEYS, "c", "u")} AND c.place = u.here WHERE c.cell.neg < 0)""",
        f"""lattice AS (SELECT {cols(KEYS, "u.")}, CAST(u.here AS INTEGER) AS "start", CAST(u.here - c.cell.neg AS INTEGER) AS "end", substr(s.bare, u.here, -c.cell.neg) AS unit, c.cell.tag AS tag
             FROM cuts u JOIN cells c ON {same(KEYS, "c", "u")} AND c.place = u.here JOIN pt s ON {same(KEYS, "s", "u")} WHERE c.cell.neg < 0)""",
    ]


def html_text(column: str = "html") -> str:
    out = f"regexp_replace({column}, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g')"
    out = f"regexp_replace({out}, '(?s)<!--.*?-->', ' ', 'g')"
    out = f"regexp_replace({out}, '(?i)</(p|div|li|h[1-6]|tr|td|title)>|<br */?>', chr(10), 'g')"
    out = f"regexp_replace({out}, '(?s)<[^>]*>', ' ', 'g')"
    for name, letter in (("&nbsp;", "' '"), ("&lt;", "'<'"), ("&gt;", "'>'"), ("&quot;", "chr(34)"), ("&#39;", "chr(39)"), ("&amp;", "'&'")):
        out = f"replace({out}, '{name}', {letter})"
    return out


def symbols(name: str, table: str, key: str, order: str, symbol: str, where: str = "true") -> str:
    return f"{name} AS (SELECT {key}, 1 AS sent_no, CAST(row_number() OVER (PARTITION BY {key} ORDER BY {order}) AS INTEGER) AS i, {symbol} AS x FROM {table} WHERE {where})"


def stats(name: str, table: str, keys: list[str], where: str, sender: str) -> str:
    return f"""SELECT '{name}' AS corpus, (SELECT count(*) FROM {table} WHERE {where}) AS messages, (SELECT count(DISTINCT {sender}) FROM {table} WHERE {where}) AS senders,
      count(*) AS sentences, CAST(sum(length(sentence)) AS BIGINT) AS letters, round(CAST(sum(length(sentence)) AS DOUBLE) / count(*), 6) AS letters_per_sentence FROM (WITH {sentences("s", table, keys, where)} SELECT * FROM s)"""


PAGES = [
    f"pg AS (SELECT page_id, {html_text()} AS text FROM pages)",
    sentences("sents", "pg", ["page_id"]),
]


def own_split(keys: list[str], key: str) -> list[str]:
    """A model of four fifths of the rows `sents`, and the runs of the others."""
    return [
        f"train AS (SELECT * FROM sents WHERE {key} % 5 <> 0)",
        f"test AS (SELECT * FROM sents WHERE {key} % 5 = 0)",
        letters("train_l", "train", keys),
        counts("c", "train_l", keys),
        mi("m", "c"),
        letters("test_l", "test", keys),
        scores("g", "test_l", "m", keys),
        runs("r", "g", "test", keys, 0.5),
    ]


MI_OUT = "SELECT d, x, y, n, round(mi, 6) + 0.0 AS mi FROM m"


def boundary(d_max: int) -> str:
    return f"""SELECT theta, {d_max} AS d_max, round(CAST(hit AS DOUBLE) / nullif(said, 0), 6) AS precision, round(CAST(hit AS DOUBLE) / nullif(truth, 0), 6) AS recall, round(2.0 * hit / nullif(said + truth, 0), 6) AS f1 FROM (
      SELECT theta, count(*) FILTER (score <= theta AND cut = 1) AS hit, count(*) FILTER (score <= theta) AS said, sum(cut) AS truth FROM (
        SELECT g.score, CASE WHEN w.pos IS NULL THEN 0 ELSE 1 END AS cut, z.theta FROM g{d_max} g LEFT JOIN w ON {same(KEYS, "w", "g")} AND w.tok_start - 1 = g.gap AND w.tok_start > 1
        CROSS JOIN (SELECT unnest([0.0::DOUBLE, 0.5, 5.0]) AS theta) z) GROUP BY theta)"""


def failure() -> str:
    return f"""CASE WHEN regexp_matches(token, '[A-Za-zÀ-ÿ]') AND regexp_matches(token, '[@_#$%&*/|0-9]') THEN 'A' WHEN regexp_matches(token, '[0-9]') THEN 'B'
      WHEN regexp_matches(token, '[{LOWER}][{CAPS}]') THEN 'F' WHEN regexp_matches(token, '[{CAPS}]{{2,}}') OR regexp_matches(lower(token), '{DRAWN_OUT}') THEN 'H'
      WHEN regexp_matches(token, '[!?.]{{2,}}$') THEN 'I' WHEN repeats >= 3 THEN 'E' WHEN regexp_matches(token, '^[{CAPS}]') AND pos > 1 THEN 'C'
      WHEN regexp_matches(token, '[à-ÿÀ-Þ]') THEN 'G' WHEN NOT lower_known THEN 'D' ELSE 'J' END"""


def valley(condition: str) -> str:
    return f"""cuts AS (SELECT {cols(KEYS)}, CAST(gap + 1 AS INTEGER) AS "start" FROM (SELECT *, lag(score) OVER w AS before, lead(score) OVER w AS after FROM g WINDOW w AS (PARTITION BY {cols(KEYS)} ORDER BY gap)) WHERE {condition}
      UNION ALL SELECT {cols(KEYS)}, 1 FROM test WHERE length(bare) > 0),
    spans AS (SELECT {cols(KEYS, "c.")}, c."start", CAST(coalesce(lead(c."start") OVER (PARTITION BY {cols(KEYS, "c.")} ORDER BY c."start"), length(t.bare) + 1) AS INTEGER) AS "end", t.bare FROM cuts c JOIN test t ON {same(KEYS, "t", "c")})"""


def windowed_pairs(rows: str) -> str:
    return f"""WITH n AS (SELECT *, row_number() OVER (PARTITION BY user_id, b ORDER BY ts, event_id) AS i FROM ({rows}))
      SELECT strftime(p.b, '%Y-%m-%d %H:%M') AS begins, CAST(q.i - p.i AS INTEGER) AS d, p.event_type AS x, q.event_type AS y, count(*) AS n FROM n p JOIN n q ON q.user_id = p.user_id AND q.b = p.b AND q.i > p.i AND q.i <= p.i + 5 GROUP BY ALL"""


SEGMENTS = f'SELECT {cols(KEYS)}, "start", "end", substr(bare, "start", "end" - "start") AS segment FROM spans'
OCCURRENCE = "substr(bare, i, 2)"

SQL: dict[str, str] = {
    "corpus_stats": " UNION ALL ".join((stats("conversations train", "conversations", TURN, TRAIN, "role"), stats("conversations test", "conversations", TURN, TEST, "role"), stats("documents", "documents", ["doc_id"], "true", "source"), stats("benchmark", "benchmark", ["item_id"], "true", "NULL"))),
    "sentence_split": sql(sentences("s", "conversations", TURN), "SELECT conv_id, turn, sent_no, sentence FROM s"),
    "letter_counts": sql(sentences("s", "conversations", TURN, TRAIN, quotes=False), letters("l", "s", KEYS), "SELECT x, count(*) AS n FROM l GROUP BY x"),
    "letter_counts_distinct": sql(sentences("s", "conversations", TURN, TRAIN, quotes=False), "d AS (SELECT sentence, any_value(bare) AS bare FROM s WHERE length(bare) > 0 GROUP BY sentence)", "SELECT x, count(*) AS n FROM (SELECT unnest(string_split(bare, '')) AS x FROM d) GROUP BY x"),
    "letter_type_profile": sql(sentences("s", "documents", DOC), letters("l", "s", DOC_KEYS), f"SELECT lang, letter_type, count(*) AS variety, CAST(sum(n) AS BIGINT) AS n FROM (SELECT lang, x, {letter_type('x')} AS letter_type, count(*) AS n FROM l GROUP BY lang, x) GROUP BY lang, letter_type"),
    "pair_counts_d5": sql(sentences("s", "conversations", TURN, TRAIN, quotes=False), letters("l", "s", KEYS), counts("c", "l", KEYS), "SELECT d, x, y, n FROM c WHERE d > 0"),
    "pair_counts_by_lang": sql(sentences("s", "documents", DOC), letters("l", "s", DOC_KEYS), counts("c", "l", DOC_KEYS, ["lang"]), "SELECT lang, d, x, y, n FROM c WHERE d > 0"),
    "pair_mi": sql(*conversation_model(), MI_OUT),
    "gap_scores": sql(*conversation_scores(), GAP),
    "gap_scores_pad": sql(
        sentences("train0", "conversations", TURN, TRAIN, quotes=False), "train AS (SELECT *, chr(1) || chr(1) || bare AS padded FROM train0 WHERE length(bare) > 0)", letters("train_l", "train", KEYS, "padded"), counts("c", "train_l", KEYS), mi("m", "c"),
        sentences("test0", "conversations", TURN, TEST), "test AS (SELECT *, chr(1) || chr(1) || bare AS padded FROM test0 WHERE length(bare) > 0)", letters("test_l", "test", KEYS, "padded"), scores("g", "test_l", "m", KEYS, pad=2), GAP,
    ),
    "gap_scores_letters_norm": sql(*conversation_scores(norm="letters"), GAP),
    "gap_scores_floor": sql(*conversation_scores(floor=-10.0), GAP),
    "gap_scores_additive": sql(*conversation_scores(alpha=0.5), GAP),
    "gap_scores_d1": sql(*conversation_scores(d_max=1), GAP),
    "gap_scores_uniform_weight": sql(*conversation_scores(weight="uniform"), GAP),
    "gap_scores_inverse_weight": sql(*conversation_scores(weight="inverse"), GAP),
    "gap_scores_keep_blanks": sql(*conversation_scores(column="sentence"), GAP),
    "gap_scores_long_plan": sql(*conversation_scores(), GAP),
    "gap_scores_arrow_plan": sql(*conversation_scores(), GAP),
    "gap_scores_base_domain": sql(sentences("train", "documents", DOC, "lang = 'en' AND doc_id % 5 <> 0"), letters("train_l", "train", DOC_KEYS), counts("c", "train_l", DOC_KEYS), mi("m", "c"), sentences("test", "conversations", TURN, TEST), letters("test_l", "test", KEYS), scores("g", "test_l", "m", KEYS), GAP),
    "score_histogram": sql(*conversation_scores(), "SELECT floor(score / 0.5) * 0.5 + 0.0 AS bucket, count(*) AS n FROM g GROUP BY 1"),
    "score_summary": sql(*conversation_scores(), "SELECT count(*) AS n, round(avg(score), 6) AS mean, round(stddev_samp(score), 6) AS std, min(score) AS min, max(score) AS max FROM g"),
    "score_quantiles": sql(*conversation_scores(), " UNION ALL ".join(f"SELECT CAST({q} AS DOUBLE) AS share, round(quantile_cont(score, {q}), 6) AS score FROM g" for q in (0.25, 0.5, 0.75))),
    "runs_t05": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 0.5), RUNS),
    "runs_t50": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 5.0), RUNS),
    "top_sequences_t50": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 5.0), "SELECT seq, count(*) AS n FROM r GROUP BY seq ORDER BY n DESC, seq LIMIT 50"),
    "threshold_sweep": sql(
        *conversation_scores(),
        "z AS (SELECT unnest([-0.5::DOUBLE, 0.0, 0.5, 1.0, 2.0, 5.0]) AS theta)",
        f'r AS (SELECT theta, CAST(max(gap) - min(gap) + 2 AS INTEGER) AS len FROM (SELECT z.theta, g.*, g.gap - row_number() OVER (PARTITION BY z.theta, {cols(KEYS, "g.")} ORDER BY g.gap) AS island FROM g JOIN z ON g.score > z.theta) GROUP BY theta, {cols(KEYS)}, island)',
        "SELECT theta, count(*) AS runs, CAST(sum(len) AS BIGINT) AS letters, round(avg(len), 6) AS mean_len, max(len) AS max_len FROM r GROUP BY theta",
    ),
    "segments_valley": sql(*conversation_scores(), valley("score < before AND score <= after"), SEGMENTS),
    "segments_below": sql(*conversation_scores(), valley("score < 0.0"), SEGMENTS),
    "domain_curve": sql(*learning(), CURVE),
    "domain_curve_floor": sql(*learning(-10.0), CURVE),
    "domain_probe": sql(*learning(), "pick AS (SELECT lang, doc_id, sent_no FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY doc_id, sent_no) AS rk FROM test WHERE length(bare) >= 20) WHERE rk = 1)", f"SELECT g.lang, {K.replace('stage', 'g.stage')} AS k, g.gap, g.score FROM g JOIN pick ON {same(DOC_KEYS, 'g', 'pick')}"),
    "lexicon_words": sql(word_counts("w", "true"), "SELECT word, n FROM w"),
    "unknown_words": sql(sentences("test", "conversations", TURN, TEST), tokens("w", "test", KEYS), word_counts("lex", "true"), "SELECT conv_id, turn, sent_no, pos, form FROM w WHERE form NOT IN (SELECT word FROM lex)"),
    "parser_units": sql(*parser(), f'SELECT {cols(KEYS)}, "start", "end", unit, tag FROM p', recursive=True),
    "parser_units_fewest": sql(*parser(), *lattice(), f'SELECT {cols(KEYS)}, "start", "end", unit, tag FROM lattice', recursive=True),
    "undefined_outcome": " UNION ALL ".join(f"SELECT * FROM ({sql(*all_units(c), f'SELECT lang, {chr(39)}{c}{chr(39)} AS criterion, {COUNTS} FROM ao GROUP BY lang')})" for c in ("covered", "exact", "host_word")),
    "undefined_lengths": sql(
        *all_units(), "sz AS (SELECT lang, count(*) AS units, CAST(sum(length(unit)) AS BIGINT) AS letters FROM ao GROUP BY lang)",
        f"SELECT t.lang, sz.units, sz.letters, round(CAST(sz.letters AS DOUBLE) / sz.units, 6) AS mean_len, t.letter_type, count(*) AS n, round(100.0 * count(*) / sz.letters, 6) AS share FROM (SELECT lang, {letter_type('x')} AS letter_type FROM (SELECT lang, unnest(string_split(unit, '')) AS x FROM ao)) t JOIN sz ON sz.lang = t.lang GROUP BY t.lang, sz.units, sz.letters, t.letter_type",
    ),
    "undefined_by_band": sql(*language_units(), FREQUENCY, f"SELECT lang, {BAND} AS band, count(*) AS total, round(avg(length(unit)), 6) AS mean_len, {COUNTS.split(', ', 1)[1]} FROM f GROUP BY ALL"),
    "undefined_band_by_length": sql(*language_units(), FREQUENCY, f"SELECT lang, {BAND} AS band, CAST(least(length(unit), 12) AS INTEGER) AS length, {COUNTS} FROM f GROUP BY ALL"),
    "undefined_recall": sql(*language_units(), FREQUENCY, "SELECT lang, " + ", ".join(f"round(100.0 * count(*) FILTER (outcome = 'success' AND {c}) / nullif(count(*) FILTER ({c}), 0), 6) AS {n}" for c, n in (("true", "all_share"), ("n_occ >= 2", "twice_share"), ("n_occ >= 10", "top_share"))) + " FROM f GROUP BY lang"),
    "undefined_per_sentence": sql(*language_units(), "SELECT s.lang, coalesce(a.undefined, 0) AS undefined, s.sentences, round(CAST(coalesce(a.undefined, 0) AS DOUBLE) / s.sentences, 6) AS per_sentence FROM (SELECT lang, count(DISTINCT (doc_id, sent_no)) AS sentences FROM w GROUP BY lang) s LEFT JOIN (SELECT lang, count(*) AS undefined FROM u GROUP BY lang) a ON a.lang = s.lang"),
    "undefined_by_category": sql(*all_units(), CATEGORISED, with_total("k", "category")),
    "category_group_shares": sql(*all_units(), CATEGORISED, "SELECT category_group, count(*) AS total, round(100.0 * count(*) / sum(count(*)) OVER (), 6) AS share FROM (SELECT CASE WHEN category IN ('proper nouns', 'new words') THEN 'new' WHEN category IN ('letter additions', 'representation changes') THEN 'emphasis' ELSE 'other' END AS category_group FROM k) GROUP BY category_group"),
    "undefined_letter_types": sql(*all_units(), f"SELECT letter_type, count(DISTINCT x) AS variety, {COUNTS} FROM (SELECT outcome, x, {letter_type('x')} AS letter_type FROM (SELECT outcome, unnest(string_split(unit, '')) AS x FROM ao)) GROUP BY letter_type"),
    "undefined_repr_changes": sql(
        *all_units(), CATEGORISED,
        f"""ch AS (SELECT outcome, CASE WHEN caps AND lower_known THEN 'term changes' WHEN caps THEN 'other script' WHEN mixed AND NOT lower_known THEN 'change and other script' ELSE 'etc.' END AS category FROM (
          SELECT outcome, regexp_matches(unit, '^[{CAPS}]{{2,}}$') AS caps, regexp_matches(unit, '[{LOWER}][{CAPS}]') AS mixed, lower(unit) IN (SELECT word FROM lex) AS lower_known FROM k WHERE category = 'representation changes'))""",
        with_total("ch", "category"),
    ),
    "extra_letters": sql(*all_units(), CATEGORISED, f"SELECT substr(regexp_extract(lower(unit), '{DRAWN_OUT}', 1), 1, 1) AS letter, {COUNTS} FROM k WHERE category = 'letter additions' GROUP BY 1"),
    "digit_oversegmentation": sql(
        sentences("test", "documents", DOC, "doc_id % 5 = 0"), sentences("all_train", "documents", DOC, "doc_id % 5 <> 0"), "train AS (SELECT * FROM all_train t WHERE NOT EXISTS (SELECT 1 FROM test s WHERE s.lang = t.lang AND s.bare = t.bare))",
        letters("train_l", "train", DOC_KEYS), counts("c", "train_l", DOC_KEYS, ["lang"]), mi("m", "c", ["lang"]), letters("test_l", "test", DOC_KEYS), scores("g", "test_l", "m", DOC_KEYS, ["lang"]), tokens("w", "test", DOC_KEYS), *conversation_units()[:9],
        *(f"""n{x} AS (SELECT {lang} AS lang, s.score FROM (SELECT *, lead(token) OVER (PARTITION BY {cols(k)} ORDER BY pos) AS after FROM {x}w) t JOIN {x}g s ON {same(k, "s", "t")} AND s.gap = t.tok_end - 1
          WHERE regexp_matches(t.token, '[0-9]$') AND regexp_matches(t.after, '^[A-Za-zÀ-ÿ]'))""" for x, k, lang in (("", DOC_KEYS, "t.lang"), ("v", KEYS, "'conversations'"))),
        "SELECT lang, count(*) AS numeral_units, count(*) FILTER (score > 0.5) AS joined, count(*) FILTER (score <= 0.5) AS cut_at_suffix FROM (SELECT * FROM n UNION ALL SELECT * FROM nv) GROUP BY lang",
    ),
    "segmentation_failures": sql(
        *parser("true"), sentences("train", "conversations", TURN, TRAIN, quotes=False), letters("train_l", "train", KEYS), counts("c", "train_l", KEYS), mi("m", "c"), scores("g", "pl", "m", KEYS), runs("r", "g", "pt", KEYS, 0.5), tokens("w", "pt", KEYS),
        f"""met AS (SELECT w.*, count(*) AS pn, min(p."start") AS ps, max(p."end") AS pe, count(*) FILTER (p.tag = 'undefined') AS pu FROM w JOIN p ON {same(KEYS, "p", "w")} AND w.tok_start < p."end" AND p."start" < w.tok_end GROUP BY ALL)""",
        """fu AS (SELECT * EXCLUDE (pn, ps, pe, pu) REPLACE (tok_start AS "start", tok_end AS "end") FROM met WHERE pu = 0 AND (pn > 1 OR ps <> tok_start OR pe <> tok_end))""",
        outcome("fo", "fu", "r", KEYS),
        f"fk AS (SELECT outcome, {failure()} AS category FROM (SELECT fo.*, t.repeats, lower(fo.unit) IN (SELECT word FROM lexw) AS lower_known FROM fo JOIN (SELECT {cols(KEYS)}, count(*) OVER (PARTITION BY bare) AS repeats FROM pt WHERE length(bare) > 0) t ON {same(KEYS, 't', 'fo')}))",
        with_total("fk", "category"), recursive=True,
    ),
    "lexicon_augmented": sql(
        *conversation_scores(), runs("r", "g", "test", KEYS, 0.5), tokens("w", "test", KEYS), word_counts("lex", "lang = 'en' AND doc_id % 5 <> 0", 3),
        f"extra AS (SELECT lower(seq) AS word FROM r WHERE regexp_matches(lower(seq), '^{WORD}$') GROUP BY 1 HAVING count(*) >= 2)",
        f"asked AS (SELECT form FROM w WHERE regexp_matches(form, '^{WORD}$'))",
        "SELECT (SELECT count(*) FROM asked WHERE form NOT IN (SELECT word FROM lex)) AS unknown_before, (SELECT count(*) FROM asked WHERE form NOT IN (SELECT word FROM lex UNION SELECT word FROM extra)) AS unknown_after, (SELECT count(*) FROM extra WHERE word NOT IN (SELECT word FROM lex)) AS words_added",
    ),
    "parser_augmented": sql(
        *parser(), *conversation_scores(), runs("r", "g", "test", KEYS, 0.5), f"extra AS (SELECT lower(seq) AS word FROM r WHERE regexp_matches(lower(seq), '^{WORD}$') GROUP BY 1 HAVING count(*) >= 2)",
        "more AS (SELECT word FROM words UNION SELECT word FROM extra WHERE length(word) BETWEEN 2 AND 24)", *walked("2", "more"),
        *(" UNION ALL ".join(f"SELECT '{name}' AS dictionary, count(*) AS units, count(*) FILTER (tag = 'undefined') AS undefined, CAST(coalesce(sum(length(unit)) FILTER (tag = 'undefined'), 0) AS BIGINT) AS letters FROM {p}" for name, p in (("before", "p"), ("after", "p2"))),), recursive=True,
    ),
    "benchmark_runs": sql(
        sentences("test", "benchmark", ["item_id"]), sentences("all_train", "documents", DOC, "lang = 'en'"), "train AS (SELECT * FROM all_train WHERE bare NOT IN (SELECT bare FROM test))", letters("train_l", "train", DOC_KEYS), counts("c", "train_l", DOC_KEYS), mi("m", "c"),
        letters("test_l", "test", ["item_id", "sent_no"]), scores("g", "test_l", "m", ["item_id", "sent_no"]), runs("r", "g", "test", ["item_id", "sent_no"], 0.5), 'SELECT item_id, sent_no, "start", "end", seq FROM r',
    ),
    "page_text_runs": sql(*PAGES, *own_split(["page_id", "sent_no"], "page_id"), 'SELECT page_id, sent_no, "start", "end", seq FROM r'),
    "part_name_runs": sql(sentences("sents", "part", ["p_partkey"], text="p_name"), *own_split(["p_partkey", "sent_no"], "p_partkey"), 'SELECT p_partkey, sent_no, "start", "end", seq FROM r'),
    "quality_slice_outcome": sql(*language_units(), f"SELECT l.quality, l.toxic, {COUNTS} FROM o JOIN labels l ON l.doc_id = o.doc_id GROUP BY l.quality, l.toxic"),
    "event_pair_mi": sql(symbols("l", "events", "user_id", "ts, event_id", "event_type"), counts("c", "l", ["user_id"]), mi("m", "c"), MI_OUT),
    "event_runs": sql(
        symbols("l", "events", "user_id", "ts, event_id", "event_type", "user_id % 5 <> 0"), symbols("t", "events", "user_id", "ts, event_id", "event_type", "user_id % 5 = 0"), counts("c", "l", ["user_id"]), mi("m", "c"), scores("g", "t", "m", ["user_id", "sent_no"]),
        "initials AS (SELECT user_id, sent_no, string_agg(substr(x, 1, 1), '' ORDER BY i) AS bare FROM t GROUP BY user_id, sent_no)", runs("r", "g", "initials", ["user_id", "sent_no"], 0.05), 'SELECT user_id, sent_no, "start", "end", seq FROM r',
    ),
    "order_status_pairs": sql(symbols("l", "orders", "o_custkey", "o_orderdate, o_orderkey", "o_orderstatus"), counts("c", "l", ["o_custkey"]), mi("m", "c"), MI_OUT),
    "boundary_f1": sql(*conversation_model(), "m1 AS (SELECT * FROM m WHERE d = 1)", scores("g1", "test_l", "m1", KEYS, d_max=1), scores("g5", "test_l", "m", KEYS), tokens("w", "test", KEYS), f"{boundary(1)} UNION ALL {boundary(5)}"),
    "frequent_ngrams": sql(sentences("s", "conversations", TURN), letters("l", "s", KEYS), f"SELECT ngram, count(*) AS n FROM (SELECT substr(s.bare, l.i, z.k) AS ngram FROM l JOIN s ON {same(KEYS, 's', 'l')} CROSS JOIN (SELECT unnest(range(2, 6)) AS k) z WHERE l.i + z.k - 1 <= length(s.bare)) GROUP BY ngram HAVING count(*) >= 20"),
    "branching_entropy": sql(sentences("s", "conversations", TURN), letters("l", "s", KEYS), f"pc AS (SELECT substr(s.bare, l.i, 2) AS context, substr(s.bare, l.i + 2, 1) AS y, count(*) AS c FROM l JOIN s ON {same(KEYS, 's', 'l')} WHERE l.i + 2 <= length(s.bare) GROUP BY ALL)", "SELECT context, CAST(sum(c) AS BIGINT) AS n, round(sum(-(c / t) * log2(c / t)), 6) + 0.0 AS entropy FROM (SELECT *, CAST(sum(c) OVER (PARTITION BY context) AS DOUBLE) AS t FROM pc) GROUP BY context"),
    "entropy_segment_gaps": sql(
        sentences("s", "conversations", TURN), letters("l", "s", KEYS), f"spot AS (SELECT {cols(KEYS, 'l.')}, l.i + 1 AS gap, substr(s.bare, l.i, 2) AS context, substr(s.bare, l.i + 2, 1) AS y FROM l JOIN s ON {same(KEYS, 's', 'l')} WHERE l.i + 2 <= length(s.bare))",
        "pc AS (SELECT context, y, count(*) AS c FROM spot GROUP BY ALL)", "e AS (SELECT context, round(sum(-(c / t) * log2(c / t)), 6) + 0.0 AS entropy FROM (SELECT *, CAST(sum(c) OVER (PARTITION BY context) AS DOUBLE) AS t FROM pc) GROUP BY context)", f"SELECT {cols(KEYS, 'spot.')}, CAST(spot.gap AS INTEGER) AS gap, e.entropy FROM spot JOIN e USING (context)",
    ),
    "entropy_segments": sql(
        sentences("test", "conversations", TURN), letters("l", "test", KEYS), f"spot AS (SELECT {cols(KEYS, 'l.')}, l.i + 1 AS gap, substr(s.bare, l.i, 2) AS context, substr(s.bare, l.i + 2, 1) AS y FROM l JOIN test s ON {same(KEYS, 's', 'l')} WHERE l.i + 2 <= length(s.bare))",
        "pc AS (SELECT context, y, count(*) AS c FROM spot GROUP BY ALL)", "e AS (SELECT context, round(sum(-(c / t) * log2(c / t)), 6) + 0.0 AS entropy FROM (SELECT *, CAST(sum(c) OVER (PARTITION BY context) AS DOUBLE) AS t FROM pc) GROUP BY context)",
        f"g AS (SELECT {cols(KEYS, 'spot.')}, CAST(spot.gap AS INTEGER) AS gap, e.entropy AS score FROM spot JOIN e USING (context))", valley("score > before AND score >= after"), SEGMENTS,
    ),
    "pairs_in_runs": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 0.5), f"""SELECT substr(t.bare, g.gap, 2) AS pair, count(*) AS n_gaps, count(r.seq) AS n_gaps_in_runs, round(CAST(sum(CAST(round(g.score * 1e6) AS BIGINT)) AS DOUBLE) / count(*) / 1e6, 6) AS mean_score FROM g JOIN test t ON {same(KEYS, "t", "g")} LEFT JOIN r ON {same(KEYS, "r", "g")} AND g.gap >= r."start" AND g.gap <= r."end" - 2 GROUP BY 1"""),
    "model_pruned": sql(*conversation_model()[:3], "SELECT d, CAST(coalesce(sum(n) FILTER (n < 5), 0) AS BIGINT) AS lost, CAST(sum(n) AS BIGINT) AS total FROM c WHERE d > 0 GROUP BY d"),
    "op_rollup_outcomes": sql(*language_units(), "SELECT lang, outcome, count(*) AS n, CAST(grouping(lang, outcome) AS INTEGER) AS level FROM o GROUP BY ROLLUP (lang, outcome)"),
    "op_cube_lang_type": sql(sentences("s", "documents", DOC), letters("l", "s", DOC_KEYS), f"SELECT lang, letter_type, count(*) AS n, CAST(grouping(lang, letter_type) AS INTEGER) AS level FROM (SELECT lang, {letter_type('x')} AS letter_type FROM l) GROUP BY CUBE (lang, letter_type)"),
    "op_semi_labelled_docs": "SELECT lang, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels) GROUP BY lang",
    "op_anti_train_test": sql(sentences("a", "conversations", TURN, TRAIN, quotes=False), sentences("b", "conversations", TURN, TEST), "SELECT (SELECT count(*) FROM a WHERE length(bare) > 0) AS sentences, (SELECT count(*) FROM a WHERE length(bare) > 0 AND bare NOT IN (SELECT bare FROM b WHERE length(bare) > 0)) AS kept"),
    "op_intersect_runs": sql(*conversation_scores(), runs("r2", "g", "test", KEYS, 2.0), runs("r5", "g", "test", KEYS, 5.0), "SELECT seq FROM r2 INTERSECT SELECT seq FROM r5"),
    "op_except_lexicon": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 2.0), word_counts("lex", "true"), f"SELECT DISTINCT lower(seq) AS seq FROM r WHERE regexp_matches(lower(seq), '^{WORD}$') AND lower(seq) NOT IN (SELECT word FROM lex)"),
    "op_union_corpora": sql(sentences("a", "conversations", TURN), sentences("b", "benchmark", ["item_id"]), letters("al", "a", KEYS), letters("bl", "b", ["item_id", "sent_no"]), "SELECT x, count(*) AS n FROM (SELECT x FROM al UNION ALL SELECT x FROM bl) GROUP BY x"),
    "op_topk_per_lang": f"SELECT lang, word, n, CAST(rk AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS rk FROM (SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest(regexp_extract_all(lower(text), '{WORD}')) AS word FROM documents) GROUP BY lang, word)) WHERE rk <= 10",
    "op_asof_event_model": "SELECT c.user_id, c.event_id, (SELECT max_by(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.event_type = 'purchase' AND p.user_id = c.user_id AND p.ts <= c.ts) AS version FROM events c WHERE c.event_type = 'click'",
    "op_session_sentences": "WITH a AS (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER w) > 86400000000 THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, CAST(sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) + 1 AS INTEGER) AS sent_no FROM a) SELECT user_id, sent_no, count(*) AS n, string_agg(event_type, ' ' ORDER BY ts, event_id) AS symbols FROM b GROUP BY user_id, sent_no",
    "op_tumbling_event_pairs": windowed_pairs("SELECT user_id, ts, event_id, event_type, date_trunc('day', ts) AS b FROM events"),
    "op_sliding_event_pairs": windowed_pairs("SELECT user_id, ts, event_id, event_type, time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '2000-01-01') - INTERVAL 6 HOURS * z.k AS b FROM events, (SELECT unnest(range(0, 4)) AS k) z"),
    "op_json_props": "SELECT event_type, count(k) AS n, CAST(sum(k) AS BIGINT) AS k_sum, max(k) AS k_max FROM (SELECT event_type, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events) GROUP BY event_type",
    "op_pivot_types": "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY user_id",
    "op_rank_sequences": sql(*conversation_scores(), runs("r", "g", "test", KEYS, 5.0), "t AS (SELECT seq, count(*) AS n FROM r GROUP BY seq ORDER BY n DESC, seq LIMIT 50)", "SELECT seq, n, CAST(rank() OVER (ORDER BY n DESC) AS INTEGER) AS rank, CAST(dense_rank() OVER (ORDER BY n DESC) AS INTEGER) AS dense_rank FROM t"),
    "op_cumulative_vocab": sql(sentences("s", "conversations", TURN), letters("l", "s", KEYS), f"f AS (SELECT a.x, b.x AS y, CAST(min((a.conv_id % 100 - a.conv_id % 10) / 10) AS INTEGER) AS part FROM l a JOIN l b ON {same(KEYS)} AND b.i = a.i + 1 GROUP BY a.x, b.x)", "SELECT part, count(*) AS new_pairs, CAST(sum(count(*)) OVER (ORDER BY part) AS BIGINT) AS seen FROM f GROUP BY part"),
}
