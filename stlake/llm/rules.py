"""Quality rules: a table of thresholds compiled into one projection of built-in functions.

Every statistic is a column expression over the whole text; nothing leaves the JVM and nothing is shuffled.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: White space that separates words, and symbol characters.
SPACES = " \t\n\x0b\f\r"
SPACE_CLASS = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 8

#: Frequent function words by language (public common knowledge); a text in none of them fails only when long.
STOP_WORDS = (
    "the", "of", "and", "to", "in", "a", "is", "that", "for", "it", "on", "with", "as", "was", "by", "be", "are", "this", "not", "or",
    "der", "die", "das", "und", "ist", "von", "mit", "auf", "ein", "eine", "nicht", "sich", "den", "dem", "zu", "im", "des", "für",
    "le", "la", "les", "de", "et", "un", "une", "est", "que", "qui", "dans", "pour", "du", "par", "sur", "pas", "en",
    "el", "los", "las", "y", "del", "por", "con", "se", "una", "su", "no", "para", "al", "como",
)


@dataclass(frozen=True)
class Rule:
    """A text fails when ``value`` leaves [low, high]; ``least_words`` says from how many words on the rule holds."""

    name: str
    value: str
    low: float | None = None
    high: float | None = None
    least_words: int = 0

    def fails(self) -> Column:
        value, tests = F.expr(self.value), []
        if self.low is not None:
            tests.append(value < self.low)
        if self.high is not None:
            tests.append(value > self.high)
        out = tests[0] if len(tests) == 1 else tests[0] | tests[1]
        return F.coalesce((F.col("n_words") >= self.least_words) & out, F.lit(False))


#: Counts that every text is held to, before the table.
BASE = (
    Rule("too_short", "n_words", low=20),
    Rule("repeated_windows", "100 * n_repeat_words - 30 * n_words", high=0),
)

#: The table. Ratios are of whole numbers, so both engines round alike.
RULES = (
    Rule("word_length", "try_divide(word_chars, n_words)", low=2.0, high=25.0, least_words=20),
    Rule("symbols_to_words", "try_divide(n_symbols, n_words)", high=0.1),
    Rule("duplicate_lines", "try_divide(n_dup_lines, n_lines)", high=0.3, least_words=20),
    Rule("stop_words", "n_stop_words", low=2, least_words=100),
    Rule("letters", "try_divide(n_letter_words, n_words)", low=0.6),
    Rule("ellipsis_lines", "try_divide(n_ellipsis_lines, n_lines)", high=0.3),
    Rule("bullet_lines", "try_divide(n_bullet_lines, n_lines)", high=0.9, least_words=20),
)


def statistics(docs: DataFrame, keep: list[str]) -> DataFrame:
    """``keep`` and the counts of each text. A null text has no words."""
    text = F.coalesce(F.col("text"), F.lit(""))
    df = docs.select(*keep, text.alias("_text"))
    df = df.select(
        *keep,
        "_text",
        F.when(F.btrim("_text", F.lit(SPACES)) == "", F.array().cast("array<string>")).otherwise(F.split(F.btrim("_text", F.lit(SPACES)), SPACE_CLASS)).alias("_words"),
        F.filter(F.split("_text", "\n", -1), lambda x: F.btrim(x, F.lit(SPACES)) != "").alias("_lines"),
    )
    n = F.size("_words")
    df = df.select(
        *keep,
        n.cast("long").alias("n_words"),
        F.length(F.translate("_text", SPACES, "")).cast("long").alias("word_chars"),
        (F.length("_text") - F.length(F.translate("_text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.size(F.filter("_lines", lambda x: F.rtrim(x).endswith("...") | F.rtrim(x).endswith("…"))).cast("long").alias("n_ellipsis_lines"),
        F.size(F.filter("_lines", lambda x: F.ltrim(x).rlike(r"^[-*•]"))).cast("long").alias("n_bullet_lines"),
        F.size(F.filter("_words", lambda w: F.lower(w).isin(*STOP_WORDS))).cast("long").alias("n_stop_words"),
        F.size(F.filter("_words", lambda w: w.rlike(r"\p{L}"))).cast("long").alias("n_letter_words"),
        F.when(n >= WINDOW, F.transform("_words", lambda w: F.xxhash64(w))).alias("_w1"),
    )

    def doubled(a: str, step: int) -> Column:
        size = F.size(a) - step
        return F.when(F.col(a).isNotNull(), F.zip_with(F.slice(a, F.lit(1), size), F.slice(a, F.lit(1 + step), size), lambda x, y: F.xxhash64(x, y)))

    rest = [c for c in df.columns if c != "_w1"]
    for a, b, step in (("_w1", "_w2", 1), ("_w2", "_w4", 2), ("_w4", "_w8", 4)):
        df = df.select(*rest, doubled(a, step).alias(b))
    # only texts with a window found twice are sorted
    repeated = F.size(F.array_distinct("_w8")) < F.size("_w8")
    df = df.select(*rest, F.when(repeated, F.sort_array(F.transform("_w8", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))).alias("_s"))
    twin = F.filter("_s", lambda e, k: F.coalesce(F.get("_s", k - 1)["h"] == e["h"], F.lit(False)) | F.coalesce(F.get("_s", k + 1)["h"] == e["h"], F.lit(False)))
    df = df.select(*rest, F.sort_array(F.transform(twin, lambda e: e["i"])).alias("_at"))
    gaps = F.transform("_at", lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get("_at", k + 1) - p, F.lit(WINDOW))))
    return df.select(*rest, F.coalesce(F.aggregate(gaps, F.lit(0), lambda a, x: a + x), F.lit(0)).cast("long").alias("n_repeat_words"))


def judged(docs: DataFrame, keep: list[str], rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Statistics, ``base_failed``, ``failed`` (names of failed rules) and ``kept``.

    The verdict also reads a row number, which is never negative: the optimiser then leaves a filter on
    it above this projection, where it would else copy all statistics into the filter for each of their uses.
    """
    df = statistics(docs, keep)
    base = F.coalesce(BASE[0].fails() | BASE[1].fails(), F.lit(True))
    names = F.filter(F.array(*[F.when(r.fails(), F.lit(r.name)) for r in (*BASE, *rules)]), lambda x: x.isNotNull())
    df = df.withColumns({"base_failed": base, "failed": names})
    return df.withColumn("kept", ~F.col("base_failed") & (F.size("failed") == 0) & (F.monotonically_increasing_id() >= 0))


def assess(docs: DataFrame) -> DataFrame:
    """One row per input row with the counts and the verdict.

    Null or empty texts have no words and fail. Repeated rows give a row each,
    an empty table none; other columns, whatever their names, are ignored.
    """
    return judged(docs.select("doc_id", "text"), ["doc_id"]).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.concat_ws(",", "failed").alias("failed")
    )


def accepted(docs: DataFrame) -> DataFrame:
    """The rows whose text passes, with all their columns as they came. Null and empty texts go; repeated rows stay repeated; an empty table gives none."""
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("text"))
    return judged(packed, ["_row"]).where("kept").select("_row.*")


def oracle() -> str:
    """The same verdicts in DuckDB SQL."""
    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)
    blank = r"'^[\x20\x09-\x0D]*$'"
    return f"""
    with d as (select row_number() over () as r, doc_id, coalesce(text, '') as text from documents),
    w as (select r, doc_id, text, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') as words,
                 list_filter(string_split(text, chr(10)), lambda x: not regexp_matches(x, {blank})) as lines from d),
    c as (select r, doc_id, text, words, len(words)::bigint as n_words,
                 length(regexp_replace(text, '[\\x20\\x09-\\x0D]+', '', 'g'))::bigint as word_chars,
                 (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
                 len(lines)::bigint as n_lines, (len(lines) - len(list_distinct(lines)))::bigint as n_dup_lines,
                 len(list_filter(lines, lambda x: regexp_matches(x, '(\\.\\.\\.|…) *$')))::bigint as n_ellipsis_lines,
                 len(list_filter(lines, lambda x: regexp_matches(x, '^ *[-*•]')))::bigint as n_bullet_lines,
                 len(list_filter(words, lambda x: lower(x) in ({stop})))::bigint as n_stop_words,
                 len(list_filter(words, lambda x: regexp_matches(x, '\\p{{L}}')))::bigint as n_letter_words from w),
    p as (select r, i, hash(array_to_string(words[i : i + 7], ' ')) as h from (select r, words, unnest(range(1, n_words - 6)) as i from c where n_words >= 8)),
    t as (select r, i from (select r, i, count(*) over (partition by r, h) as k from p) where k > 1),
    g as (select r, sum(least(8, coalesce(nxt - i, 8)))::bigint as n_repeat_words from (select r, i, lead(i) over (partition by r order by i) as nxt from t) group by r),
    f as (select c.*, coalesce(g.n_repeat_words, 0)::bigint as n_repeat_words from c left join g using (r)),
    v as (select *, (n_words < 20 or 100 * n_repeat_words > 30 * n_words) as base_failed,
                 concat_ws(',',
                   case when n_words < 20 then 'too_short' end,
                   case when 100 * n_repeat_words > 30 * n_words then 'repeated_windows' end,
                   case when n_words >= 20 and (word_chars::double / n_words < 2.0 or word_chars::double / n_words > 25.0) then 'word_length' end,
                   case when n_words > 0 and n_symbols::double / n_words > 0.1::double then 'symbols_to_words' end,
                   case when n_words >= 20 and n_lines > 0 and n_dup_lines::double / n_lines > 0.3::double then 'duplicate_lines' end,
                   case when n_words >= 100 and n_stop_words < 2 then 'stop_words' end,
                   case when n_words > 0 and n_letter_words::double / n_words < 0.6::double then 'letters' end,
                   case when n_lines > 0 and n_ellipsis_lines::double / n_lines > 0.3::double then 'ellipsis_lines' end,
                   case when n_words >= 20 and n_lines > 0 and n_bullet_lines::double / n_lines > 0.9::double then 'bullet_lines' end) as failed from f)
    select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (not base_failed and failed = '') as kept, failed from v
    """
