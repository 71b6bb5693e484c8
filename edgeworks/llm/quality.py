"""Line-first quality cleaning, in DataFrame functions only.

Every line is judged by three rules (ending mark, navigation, boilerplate); failing lines go, and a
document that loses too much of its text goes with them. Base counts over the untouched text come along.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The white space that separates words, and its complement.
SPACE = r"[\x20\x09-\x0D]"
INK = r"[^\x20\x09-\x0D]"
#: A line's closing mark, with closing quotes or brackets after it.
ENDING = r"[.!?:;,…。！？][\"'”’»)\]]*" + SPACE + r"*\z"
#: Separators of menus and breadcrumbs, twice in a line.
MENU = r"[|»›•→].*[|»›•→]"
#: Wording of notices that surround an article.
NOTICE = (
    r"(?i)(all rights reserved|copyright ©|\(c\) [0-9]{4}|cookie policy|accept (all )?cookies|privacy policy"
    r"|terms of (use|service)|subscribe to our|sign up for our|click here|enable javascript|lorem ipsum"
    r"|log in to (continue|comment)|share (this )?on (facebook|twitter)|powered by wordpress)"
)


@dataclass(frozen=True)
class LineRules:
    """Parameters: a line without a closing mark needs ``min_words``; a document may lose ``max_loss_percent``."""

    min_words: int = 5
    max_loss_percent: int = 50
    min_document_words: int = 10
    repeat_percent: int = 20
    window: int = 5

    @property
    def long_enough(self) -> str:
        return rf"\A{SPACE}*(?:{INK}+{SPACE}+){{{self.min_words - 1}}}{INK}"


def line_fails(line: Column, rules: LineRules) -> Column:
    """True for a line that has words but breaks a rule."""
    open_end = ~line.rlike(ENDING)
    return line.rlike(INK) & ((open_end & (~line.rlike(rules.long_enough) | line.rlike(MENU))) | line.rlike(NOTICE))


def line_first_clean(docs: DataFrame, rules: LineRules = LineRules(), text: str = "text") -> DataFrame:
    """All input columns plus ``clean_text`` and the measures; no shuffle, one pass.

    Null text counts as empty: no words, ``base_failed`` and not ``kept``. Repeated rows are judged one
    by one. The added columns replace input columns of the same names. An empty table gives no rows.
    """
    k = rules.window
    added = [f"__q_{x}" for x in ("text", "words", "lines", "hashes", "sorted", "hits", "bad")]
    t, words, lines, hashes, ranked, hits, bad = added
    step = docs.withColumn(t, F.coalesce(F.col(text).cast("string"), F.lit("")))
    step = step.withColumns({
        words: F.array_remove(F.split(F.col(t), SPACE + "+"), ""),
        lines: F.split(F.col(t), "\n", -1),
    })
    n = F.size(words)
    step = step.withColumns({
        "n_words": n.cast("long"),
        "word_chars": F.char_length(F.array_join(words, "")).cast("long"),
        "n_symbols": F.regexp_count(F.col(t), F.lit(r"[#*$%&|<>]")).cast("long"),
        hashes: F.when(
            n >= k,
            F.transform(
                F.slice(words, F.lit(1), F.greatest(n - (k - 1), F.lit(0))),
                lambda w, i: F.xxhash64(w, *[F.get(F.col(words), i + j) for j in range(1, k)]),
            ),
        ).otherwise(F.array().cast("array<bigint>")),
        bad: F.transform(lines, lambda x: line_fails(x, rules)),
        lines: F.filter(lines, lambda x: x.rlike(INK)),
        "clean_text": F.array_join(F.filter(lines, lambda x: ~line_fails(x, rules)), "\n"),
    })
    # Only a text with some window twice pays for the sort.
    step = step.withColumn(
        ranked,
        F.when(
            F.size(F.array_distinct(hashes)) < F.size(hashes),
            F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))),
        ).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")),
    )
    same = lambda x, y: F.coalesce(x["h"] == y["h"], F.lit(False))
    step = step.withColumn(
        hits,
        F.sort_array(F.transform(
            F.filter(ranked, lambda x, i: same(x, F.get(F.col(ranked), i + 1)) | same(x, F.get(F.col(ranked), i - 1))),
            lambda x: x["i"],
        )),
    )
    step = step.withColumns({
        "n_dup_lines": (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"),
        "n_bad_lines": F.size(F.filter(bad, lambda x: x)).cast("long"),
        "clean_chars": F.char_length(F.regexp_replace("clean_text", SPACE + "+", "")).cast("long"),
        "n_repeat_words": F.aggregate(
            hits,
            F.struct(F.lit(0).cast("bigint").alias("n"), F.lit(-k).alias("last")),
            lambda a, p: F.struct((a["n"] + F.least(F.lit(k), p - a["last"])).alias("n"), p.alias("last")),
            lambda a: a["n"],
        ),
    })
    failed = (F.col("n_words") < rules.min_document_words) | (100 * F.col("n_repeat_words") > rules.repeat_percent * F.col("n_words"))
    little = 100 * (F.col("word_chars") - F.col("clean_chars")) > rules.max_loss_percent * F.col("word_chars")
    step = step.withColumn("base_failed", failed)
    return step.withColumn("kept", ~F.col("base_failed") & ~little).drop(*added)


DIGEST = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]


def digest(docs: DataFrame) -> DataFrame:
    return line_first_clean(docs.select("doc_id", "text")).select(*DIGEST)


def stage(docs: DataFrame) -> DataFrame:
    """The documents that pass, with their failing lines taken out and ``n_chars`` counted anew.

    Null and empty texts fail. Repeated rows and null doc_ids are judged row by row; columns of any other name, those
    of the measures too, come through as they are. An empty table gives no rows.
    """
    # A filter would be pushed through the measures and repeat them all; a generator stays above them.
    once = F.explode(F.when(F.col("kept"), F.array(F.lit(1))).otherwise(F.array().cast("array<int>")))
    kept = line_first_clean(docs.select("text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__row"))).withColumn("__once", once)
    new = {"text": F.col("clean_text"), "n_chars": F.char_length("clean_text").cast("long")}
    return kept.select(*[(new[c] if c in new else F.col("__row").getField(c)).alias(c) for c in docs.columns])


def _duck(pattern: str) -> str:
    return pattern.replace("'", "''")


def ctes(source: str = "documents", rules: LineRules = LineRules()) -> str:
    """DuckDB common tables whose last one, ``quality``, has the digest and ``clean_text``."""
    fails = (
        f"(regexp_matches(x, '{INK}') AND ((NOT regexp_matches(x, '{_duck(ENDING)}') AND (NOT regexp_matches(x, '{rules.long_enough}')"
        f" OR regexp_matches(x, '{MENU}'))) OR regexp_matches(x, '{NOTICE}')))"
    )
    k = rules.window
    return f"""
    q_text AS (SELECT row_number() OVER () AS rn, *, coalesce(text, '') AS t FROM {source}),
    q_words AS (
      SELECT *, list_filter(string_split_regex(t, '{SPACE}+'), lambda x: x <> '') AS w, string_split(t, chr(10)) AS ls FROM q_text),
    q_win AS (
      SELECT rn, i, list_aggregate(w[i:i + {k - 1}], 'string_agg', ' ') AS g
      FROM (SELECT rn, w, unnest(range(1, len(w) - {k - 2})) AS i FROM q_words)),
    q_rep AS (SELECT rn, i FROM (SELECT rn, i, count(*) OVER (PARTITION BY rn, g) AS c FROM q_win) WHERE c > 1),
    q_cov AS (SELECT rn, sum(least({k}, i - coalesce(p, i - {k}))) AS n FROM (SELECT rn, i, lag(i) OVER (PARTITION BY rn ORDER BY i) AS p FROM q_rep) GROUP BY rn),
    q_meas AS (
      SELECT q.*, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
        CAST(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
        CAST(len(list_filter(ls, lambda x: regexp_matches(x, '{INK}'))) - len(list_distinct(list_filter(ls, lambda x: regexp_matches(x, '{INK}')))) AS BIGINT) AS n_dup_lines,
        CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words,
        array_to_string(list_filter(ls, lambda x: NOT {fails}), chr(10)) AS clean_text
      FROM q_words q LEFT JOIN q_cov c USING (rn)),
    quality AS (
      SELECT *, base0 AS base_failed, NOT base0 AND NOT (100 * (word_chars - length(regexp_replace(clean_text, '{SPACE}+', '', 'g'))) > {rules.max_loss_percent} * word_chars) AS kept
      FROM (SELECT *, n_words < {rules.min_document_words} OR 100 * n_repeat_words > {rules.repeat_percent} * n_words AS base0 FROM q_meas))"""


def oracle() -> str:
    return f"WITH {ctes()} SELECT {', '.join(DIGEST)} FROM quality"
