"""Quality rules [native]: a threshold table compiled into one projection.

Measures are expressions over the row's own text; nothing is shuffled and no user function runs. Null and empty texts
have no words and fail. Repeated rows, and rows that tie in id, are judged each on its own; extra columns are left out of
the measures' names. A very long text is measured whole, in time n log n of its words. An empty table gives no rows. The
stop words are of 37 languages: a text in a language of ``SCRIPTS`` beyond them may break that one rule.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import BLANK_CHARS, documents, let, split_words, whole_text

WINDOW = 8
SYMBOLS = "#*$%&|<>"
#: Frequent function words, by language.
STOP_WORDS_BY_LANGUAGE = {
    "English": "the of and to in is was that for it with as on be at by this are or an",
    "German": "der die das und ist von zu den mit sich auf für im ein eine nicht dem des",
    "French": "le la les de et un une est que qui dans pour pas du au",
    "Spanish": "el los las y en por con del se lo una su al no es",
    "Italian": "il di che e per non sono da",
    "Portuguese": "o os em um uma não com",
    "Dutch": "het een van niet op",
    "Swedish, Danish, Norwegian": "och att det som på är av og er på til ikke ikkje som",
    "Finnish": "ja on ei se että oli mutta ovat",
    "Estonian": "ja on ei see et ka oli",
    "Polish": "i w na z do się nie że jest to",
    "Czech, Slovak": "a se na je v že to s si sa",
    "Croatian, Slovenian": "i je u na da se za so v in",
    "Hungarian": "a az és egy hogy nem is",
    "Romanian": "și în de la cu pe nu din o",
    "Turkish": "ve bir bu da de için ile çok",
    "Latvian, Lithuanian": "un ir ar no uz kas ir kad iš į",
    "Indonesian, Malay": "yang dan di ini itu dengan untuk dari",
    "Vietnamese": "của và là có các được cho không một",
    "Swahili": "ya na wa kwa ni katika la za",
    "Russian, Bulgarian": "и в не на что с по как это за от се да е",
    "Ukrainian": "і в на що не з до та у є",
    "Serbian": "и је у на да се за",
    "Greek": "και το να του η της με που την από για",
    "Arabic": "في من على إلى أن هذا التي عن ما لا",
    "Persian, Urdu": "و در به از که این را با کے میں کی ہے اور سے",
    "Hebrew": "של את על לא הוא זה עם כי גם",
    "Hindi, Marathi": "के है में की और से को का हैं आणि आहे या",
}
STOP_WORDS = tuple(sorted({w for words in STOP_WORDS_BY_LANGUAGE.values() for w in words.split()}))
#: Scripts of these languages, whose words stand between blanks.
SCRIPTS = ("Latin", "Cyrillic", "Greek", "Arabic", "Hebrew", "Devanagari")


@dataclass(frozen=True)
class Rule:
    """A document stays if ``least`` <= ``measure`` <= ``most``; a measure is SQL over the columns of ``measures``. With
    ``listed`` the rule is only for texts half of whose letters, at least, are of ``SCRIPTS``."""

    name: str
    measure: str
    least: float | None = None
    most: float | None = None
    listed: bool = False


#: Thresholds are wide: they reject what no running prose has. Rules on words hold no text of another script to them.
RULES = (
    Rule("words", "n_words", 20, None),
    Rule("repeated_words", "n_repeat_words / greatest(n_words, 1)", None, 0.3),
    Rule("stuttered_words", "n_same_words / greatest(n_words, 1)", None, 0.3),
    Rule("mean_word_length", "word_chars / greatest(n_words, 1)", 2, 14, True),
    Rule("symbols_per_word", "n_symbols / greatest(n_words, 1)", None, 0.25),
    Rule("stop_words", "n_stop_words / greatest(n_words, 1)", 0.02, None, True),
    Rule("repeated_lines", "n_dup_lines / greatest(n_lines, 1)", None, 0.5),
    Rule("bullet_lines", "n_bullet_lines / greatest(n_lines, 1)", None, 0.9),
    Rule("ellipsis_lines", "n_ellipsis_lines / greatest(n_lines, 1)", None, 0.5),
    Rule("letters", "n_letters / greatest(word_chars, 1)", 0.6, None),
)
#: The two rules that every user of the table has; the rest is the method's own verdict.
BASE_RULES = ("words", "repeated_words")


def repeated_words(words: Column) -> Column:
    """Words inside runs of ``WINDOW`` words that occur twice or more: sort the runs' hashes, flag neighbours that are
    equal, and measure the union of the flagged runs from their sorted starts. n log n for a text of n words."""
    each = F.transform(words, lambda x: F.xxhash64(x))
    runs_of = lambda h: F.transform(F.sequence(F.lit(0), F.size(words) - WINDOW), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(WINDOW)]))
    hashes = F.when(F.size(words) > WINDOW, let(each, runs_of)).otherwise(F.array().cast("array<bigint>"))

    def covered(starts: Column) -> Column:
        steps = F.transform(starts, lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get(starts, k + 1) - p, F.lit(WINDOW))))
        return F.aggregate(steps, F.lit(0), lambda a, b: a + b)

    def flagged(runs: Column) -> Column:
        twin = F.transform(runs, lambda x, k: F.when(x.h.eqNullSafe(F.get(runs, k - 1).h) | x.h.eqNullSafe(F.get(runs, k + 1).h), x.i))
        return F.sort_array(F.filter(twin, lambda i: i.isNotNull()))

    def by_sorting(h: Column) -> Column:
        return let(F.sort_array(F.transform(h, lambda v, i: F.struct(v.alias("h"), i.alias("i")))), lambda runs: let(flagged(runs), covered))

    return let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(by_sorting(h)))


def measures(text: str = "text") -> dict[str, Column]:
    """Name to expression, over the column ``text`` (null counts as empty)."""
    t = whole_text(text)
    lines = F.filter(F.split(t, "\n"), lambda x: F.length(F.translate(x, BLANK_CHARS, "")) > 0)
    by_words = let(split_words(t), lambda w: F.struct(F.size(w).cast("long").alias("n"), repeated_words(w).cast("long").alias("r"), F.size(F.filter(w, lambda x: F.lower(x).isin(*STOP_WORDS))).cast("long").alias("s"), F.size(F.filter(w, lambda x, i: (i > 0) & (x == F.get(w, i - 1)))).cast("long").alias("t")))
    by_lines = let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("d"), F.size(F.filter(x, lambda y: y.rlike(r"^[\x20\x09]*[-*•]"))).cast("long").alias("b"), F.size(F.filter(x, lambda y: y.rlike(r"(\.\.\.|…)[\x20\x09\x0D]*$"))).cast("long").alias("e")))
    solid = F.translate(t, BLANK_CHARS, "")
    return {
        "_words": by_words, "_lines": by_lines, "word_chars": F.length(solid).cast("long"),
        "n_symbols": (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long"),
        "n_letters": F.length(F.regexp_replace(solid, r"[^\p{L}\p{M}]+", "")).cast("long"),
    }


def _measured(docs: DataFrame, own: Column, text_col: str) -> DataFrame:
    """``own`` as _own, the text as _text, and all measures, each a column."""
    first = docs.select(own.alias("_own"), F.col(text_col).alias("_text")).select("*", *[c.alias(n) for n, c in measures("_text").items()])
    return first.select(
        "_own", "_text", F.col("_words.n").alias("n_words"), "word_chars", "n_symbols", F.col("_lines.d").alias("n_dup_lines"), F.col("_words.r").alias("n_repeat_words"),
        F.col("_lines.n").alias("n_lines"), F.col("_words.s").alias("n_stop_words"), F.col("_words.t").alias("n_same_words"), F.col("_lines.b").alias("n_bullet_lines"), F.col("_lines.e").alias("n_ellipsis_lines"), "n_letters",
    )


def judged(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id_col``, all measures, ``base_failed``, ``failed`` (names of broken rules in table order) and ``kept``."""
    failed = F.array_compact(F.array(*[F.when(_broken(r), F.lit(r.name)) for r in rules]))
    base = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    out = _measured(docs, F.col(id_col), text_col).withColumn("base_failed", base).withColumn("failed", failed)
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("failed") == 0)).withColumnRenamed("_own", id_col).drop("_text")


def _broken(rule: Rule) -> Column:
    m = F.expr(rule.measure)
    out = F.lit(False)
    if rule.least is not None:
        out = out | (m < rule.least)
    if rule.most is not None:
        out = out | (m > rule.most)
    if rule.listed:  # letters are told by script for texts out of bounds only
        scripts = "".join(rf"\p{{Is{s}}}" for s in SCRIPTS)
        out = out & (2 * F.length(F.regexp_replace(whole_text("_text"), f"[^{scripts}]+", "")) >= F.col("n_letters"))
    return out


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Rows of ``docs`` whose text passes every rule, with their own columns; one pass, no join."""
    bad = F.lit(False)
    for r in rules:
        bad = bad | _broken(r)
    return _measured(docs, F.struct(*[F.col(f"`{c}`") for c in docs.columns]), "text").filter(~bad).select("_own.*")


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(documents(spark, sf_dir)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def _sql_rule(r: Rule) -> str:
    bounds = " OR ".join(([f"{r.measure} < {r.least}"] if r.least is not None else []) + ([f"{r.measure} > {r.most}"] if r.most is not None else []))
    return f"({bounds}) AND 2 * n_listed >= n_letters" if r.listed else bounds


_SCRIPT_SQL = "".join(rf"\p{{{s}}}" for s in SCRIPTS)
_STOP_SQL = ", ".join(f"'{w}'" for w in STOP_WORDS)
OP10_SQL = rf"""
WITH t AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT r, doc_id, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
  list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM t),
g AS (SELECT r, i, array_to_string(list_slice(w, i, i + {WINDOW - 1}), ' ') AS k FROM (SELECT r, w, unnest(range(1, len(w) - {WINDOW - 2})) AS i FROM w WHERE len(w) >= {WINDOW})),
d AS (SELECT r, i FROM g QUALIFY count(*) OVER (PARTITION BY r, k) > 1),
u AS (SELECT r, sum(least({WINDOW}, coalesce(nxt - i, {WINDOW}))) AS c FROM (SELECT r, i, lead(i) OVER (PARTITION BY r ORDER BY i) AS nxt FROM d) GROUP BY r),
m AS (SELECT doc_id, len(w) AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g')) AS word_chars,
  length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols, len(l) - len(list_distinct(l)) AS n_dup_lines,
  coalesce(u.c, 0) AS n_repeat_words, len(l) AS n_lines, len(list_filter(w, lambda x: list_contains([{_STOP_SQL}], lower(x)))) AS n_stop_words, len(list_filter(range(2, len(w) + 1), lambda i: w[i] = w[i - 1])) AS n_same_words,
  len(list_filter(l, lambda x: regexp_matches(x, '^[\x20\x09]*[-*\x{{2022}}]'))) AS n_bullet_lines,
  len(list_filter(l, lambda x: regexp_matches(x, '(\.\.\.|\x{{2026}})[\x20\x09\x0D]*$'))) AS n_ellipsis_lines,
  length(regexp_replace(t, '[^\p{{L}}\p{{M}}]+', '', 'g')) AS n_letters, length(regexp_replace(t, '[^{_SCRIPT_SQL}]+', '', 'g')) AS n_listed FROM w LEFT JOIN u USING (r))
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
  n_repeat_words::BIGINT AS n_repeat_words, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  NOT ({" OR ".join(_sql_rule(r) for r in RULES)}) AND NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS kept
FROM m
"""
QUERIES = {"op10_quality_rules": op10_quality_rules}
ORACLES = {"op10_quality_rules": OP10_SQL}
