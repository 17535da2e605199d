"""Operator 9: quality rules, a threshold table compiled into one projection.

Each rule is a row of ``RULES``: a measure, what it is held against, and a limit. ``compile_rules``
turns the table into Spark columns; no user function is evaluated and nothing is shuffled.

A null text counts as empty: all measures 0, and the rule on the least number of words fails it. Texts of
any length are measured whole. Repeated rows are judged row by row. Whatever other columns the table has, of
whatever names, ``judge`` reads only the id and the text, and ``keep_good`` returns them unchanged.

Windows of three words are compared by a 64-bit hash of the three words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, words_of

SYMBOLS = "#*$%&|<>"

#: Frequent function words, lower case.
STOP_WORDS = (
    "a", "and", "as", "at", "be", "by", "for", "from", "in", "is", "it", "of", "on", "that", "the", "this", "to", "was", "with",
    "au", "aux", "avec", "dans", "des", "du", "elle", "en", "est", "et", "la", "le", "les", "on", "ou", "par", "pas", "pour", "qui", "sur", "un", "une",
    "als", "auch", "das", "dem", "den", "der", "des", "die", "ein", "eine", "für", "ist", "mit", "nicht", "sich", "und", "von", "zu",
    "al", "con", "de", "del", "el", "es", "las", "los", "no", "para", "por", "que", "se", "su", "una", "y",
)

#: (name, measure, against, limit in percent, which side fails); against "" means a plain count.
RULES = (
    ("few_words", "n_words", "", 50, "below"),
    ("repeated_windows", "n_repeat_words", "n_words", 50, "above"),
    ("symbols", "n_symbols", "n_words", 20, "above"),
    ("duplicate_lines", "n_dup_lines", "n_lines", 50, "above"),
    ("few_stop_words", "n_stop_words", "n_words", 3, "below"),
    ("upper_case", "n_upper", "word_chars", 60, "above"),
    ("short_words", "word_chars", "n_words", 200, "below"),
    ("long_words", "word_chars", "n_words", 1800, "above"),
)
BASE = ("few_words", "repeated_windows")
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_stop_words", "n_upper")


def removed(text: Column, chars: str) -> Column:
    return F.translate(text, chars, "")


def measures(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the measures as columns of a struct ``_m``. Steps are apart so that no array is computed twice."""
    text, w, g = F.coalesce(F.col(text_col), F.lit("")), F.col("_w"), F.col("_g")
    out = docs.withColumn("_w", words_of(F.col(text_col)))
    out = out.withColumn("_n", F.size(w))
    windows = F.when(F.col("_n") >= 3, F.transform(F.sequence(F.lit(0), F.col("_n") - 3), lambda i: F.struct(F.xxhash64(w[i], w[i + 1], w[i + 2]).alias("h"), i.alias("i"))))
    out = out.withColumn("_g", F.array_sort(F.coalesce(windows, F.array().cast("array<struct<h:bigint,i:int>>"))))
    twins = F.zip_with(g, F.slice(g, F.lit(2), F.greatest(F.size(g) - 1, F.lit(0))), lambda x, y: F.when(x["h"] == y["h"], F.array(x["i"], y["i"])))
    starts = F.array_sort(F.array_distinct(F.flatten(F.array_compact(twins))))
    out = out.withColumn("_s", starts)
    covered = F.aggregate(
        F.col("_s"),
        F.struct(F.lit(0).alias("end"), F.lit(0).cast("bigint").alias("sum")),
        lambda a, s: F.struct((s + 3).alias("end"), (a["sum"] + s + 3 - F.greatest(a["end"], s)).alias("sum")),
        lambda a: a["sum"],
    )
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(removed(x, SPACES)) > 0)
    out = out.withColumn("_l", lines)
    m = {
        "n_words": F.col("_n"),
        "word_chars": F.length(removed(text, SPACES)),
        "n_symbols": F.length(text) - F.length(removed(text, SYMBOLS)),
        "n_dup_lines": F.size("_l") - F.size(F.array_distinct("_l")),
        "n_repeat_words": covered,
        "n_lines": F.size("_l"),
        "n_stop_words": F.size(F.filter(w, lambda x: F.lower(x).isin(*STOP_WORDS))),
        "n_upper": F.length(text) - F.length(F.regexp_replace(text, r"\p{Lu}", "")),
    }
    return out.withColumn("_m", F.struct(*[v.cast("bigint").alias(k) for k, v in m.items()])).drop("_w", "_n", "_g", "_s", "_l")


def compile_rules(rules=RULES) -> dict[str, Column]:
    """Of each rule, the column that is true where it fails a text."""
    out = {}
    for name, measure, against, limit, side in rules:
        left = F.col(f"_m.{measure}") * (100 if against else 1)
        right = F.col(f"_m.{against}") * limit if against else F.lit(limit)
        out[name] = left > right if side == "above" else left < right
    return out


def any_of(columns: list[Column]) -> Column:
    out = F.lit(False)
    for c in columns:
        out = out | c
    return out


def judge(docs: DataFrame, rules=RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, measures, base_failed, kept, failed: names of the rules that a text fails)."""
    fails = compile_rules(rules)
    return measures(docs.select(id_col, text_col), text_col).select(
        id_col,
        *[F.col(f"_m.{m}") for m in MEASURES],
        any_of([fails[b] for b in BASE if b in fails]).alias("base_failed"),
        (~any_of(list(fails.values()))).alias("kept"),
        F.array_compact(F.array(*[F.when(c, F.lit(n)) for n, c in fails.items()])).alias("failed"),
    )


def keep_good(docs: DataFrame, rules=RULES, text_col: str = "text") -> DataFrame:
    """The rows whose text passes every rule, with their columns as they were."""
    # the row is carried in one struct, so that its names cannot clash with those used here
    row = docs.select(F.struct("*").alias("_row"), F.col(text_col).alias("text"))
    # a random column, always at least 0, keeps the optimiser from pushing the filter below the
    # measures, which would copy their expressions into it once for each use
    judged = measures(row, "text").withColumn("_hold", F.rand(0))
    return judged.where(~any_of(list(compile_rules(rules).values())) & (F.col("_hold") >= 0)).select("_row.*")


_SQL_WORD_SPLIT = r"list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"
_STOPS = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))


def _sql_rule(rule: tuple) -> str:
    _, measure, against, limit, side = rule
    return f"{measure} * 100 {'>' if side == 'above' else '<'} {against} * {limit}" if against else f"{measure} {'>' if side == 'above' else '<'} {limit}"


#: The measures and verdicts of all documents in DuckDB's SQL: a relation ``judged``.
JUDGED_SQL = rf"""
w AS (SELECT doc_id, text, {_SQL_WORD_SPLIT} AS ws,
             list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM documents),
g AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS tri FROM w, unnest(range(1, len(ws) - 1)) AS t(i)),
d AS (SELECT doc_id, i FROM g QUALIFY count(*) OVER (PARTITION BY doc_id, tri) > 1),
c AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM d, range(0, 3) AS r(k) GROUP BY doc_id),
m AS (SELECT w.doc_id, len(ws) AS n_words, CAST(list_sum(list_transform(ws, lambda x: length(x))) AS BIGINT) AS word_chars0,
             length(coalesce(text, '')) - length(regexp_replace(coalesce(text, ''), '[#*$%&|<>]', '', 'g')) AS n_symbols,
             len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(c.n, 0) AS n_repeat_words, len(ls) AS n_lines,
             len(list_filter(ws, lambda x: lower(x) IN ({_STOPS}))) AS n_stop_words,
             length(coalesce(text, '')) - length(regexp_replace(coalesce(text, ''), '\p{{Lu}}', '', 'g')) AS n_upper
      FROM w LEFT JOIN c USING (doc_id)),
judged AS (SELECT *, coalesce(word_chars0, 0) AS word_chars,
             ({" OR ".join(_sql_rule(r) for r in RULES if r[0] in BASE)}) AS base_failed,
             NOT ({" OR ".join(_sql_rule(r) for r in RULES).replace("word_chars", "coalesce(word_chars0, 0)")}) AS kept FROM m)
"""
ORACLE_SQL = f"WITH {JUDGED_SQL} SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM judged"
