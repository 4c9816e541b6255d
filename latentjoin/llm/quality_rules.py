"""Quality rules: a threshold table compiled into one Spark projection of ratios, without user functions."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latentjoin.llm.shared import GAP

#: Frequent function words of English, French, German and Spanish.
STOP_WORDS = (
    "the of and to in is that it for was on are with as be at by this have from or an they which you had not but what all were when we there "
    "le la les de des du et un une est en que qui dans pour pas au sur par plus ce avec "
    "der die das und ist von mit den dem ein eine zu im nicht auf für als auch es sich "
    "el los las y del se por con una su para lo como más al"
).split()


@dataclass(frozen=True)
class Rule:
    """``low <= numerator / denominator <= high``, compared as whole numbers in percent; no bound where None.

    A rule says nothing about a text with fewer than ``from_words`` words, nor where the denominator is 0.
    """

    name: str
    numerator: str
    denominator: str | None
    low: int | None = None
    high: int | None = None
    from_words: int = 0

    def holds(self) -> Column:
        """Integers only, so that no rounding decides a verdict."""
        top = F.col(self.numerator) * (100 if self.denominator else 1)
        base = F.col(self.denominator) if self.denominator else F.lit(1)
        parts = []
        if self.low is not None:
            parts.append(top >= base * self.low)
        if self.high is not None:
            parts.append(top <= base * self.high)
        return (F.col("n_words") < self.from_words) | reduce(lambda a, b: a & b, parts)


#: Percentages, but for rules without a denominator.
RULES = (
    Rule("mean word length", "word_chars", "n_words", low=200, high=1200),
    Rule("symbols to words", "n_symbols", "n_words", high=20),
    Rule("stop words to words", "n_stop_words", "n_words", low=1, from_words=50),
    Rule("repeated lines to lines", "n_dup_lines", "n_lines", high=35),
    Rule("ellipsis lines to lines", "n_ellipsis_lines", "n_lines", high=20),
)


def _let(value: Column, body) -> Column:
    """``body(value)`` with the value computed once."""
    return F.transform(F.array(value), body)[0]


def _covered(grams: Column, width: int) -> Column:
    """Positions inside a window that occurs more than once: sort windows, keep those equal to a neighbour, merge spans."""

    def positions(s: Column) -> Column:
        same = lambda k, j: F.coalesce(F.get(s, k)["g"] == F.get(s, j)["g"], F.lit(False))
        twice = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda k: same(k, k - 1) | same(k, k + 1))
        return F.array_sort(F.transform(twice, lambda k: F.get(s, k)["i"]))

    pairs = F.array_sort(F.transform(grams, lambda g, i: F.struct(g.alias("g"), i.alias("i"))))
    start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
    spans = F.aggregate(
        _let(pairs, positions), start, lambda a, x: F.struct((x + width).alias("end"), (a["n"] + x + width - F.greatest(x, a["end"])).alias("n"))
    )
    return F.when(F.size(F.array_distinct(grams)) < F.size(grams), spans["n"]).otherwise(F.lit(0))


def measures(df: DataFrame, keep: list[str], text_col: str = "text", width: int = 5, barrier: bool = False) -> DataFrame:
    """``keep`` and the counts that rules compare. A null text counts as one without words; an empty table gives none.

    With ``barrier`` a column ``_at`` comes along that is not deterministic: a filter that uses it stays above this
    projection, where each count exists once, and is not pushed below it with all that the counts are made of.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    split = df.select(
        *keep,
        text.alias("_text"),
        F.array_remove(F.split(text, GAP), "").alias("_words"),
        F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("_lines"),
    )
    grams = F.when(
        F.size("_words") >= width, F.transform(F.sequence(F.lit(1), F.size("_words") - (width - 1)), lambda i: F.array_join(F.slice("_words", i, width), " "))
    ).otherwise(F.array().cast("array<string>"))
    long = lambda c: c.cast("long")
    return split.withColumn("_grams", grams).select(
        *keep,
        long(F.size("_words")).alias("n_words"),
        long(F.length(F.array_join("_words", ""))).alias("word_chars"),
        long(F.regexp_count("_text", F.lit(r"[#*$%&|<>]"))).alias("n_symbols"),
        long(F.size("_lines")).alias("n_lines"),
        long(F.size("_lines") - F.size(F.array_distinct("_lines"))).alias("n_dup_lines"),
        long(F.size(F.filter("_lines", lambda x: x.endswith("...") | x.endswith("…")))).alias("n_ellipsis_lines"),
        long(_covered(F.col("_grams"), width)).alias("n_repeat_words"),
        long(F.size(F.filter("_words", lambda w: F.lower(w).isin(STOP_WORDS)))).alias("n_stop_words"),
        *([F.monotonically_increasing_id().alias("_at")] if barrier else []),
    )


def apply_rules(df: DataFrame, keep: list[str], text_col: str = "text", rules: tuple[Rule, ...] = RULES, barrier: bool = False) -> DataFrame:
    """``keep``, the counts, ``base_failed`` and ``kept``.

    Base: fewer than 10 words, or over a fifth of the words inside repeated five-word windows. A text that passes it is
    kept if every rule holds. Rows are judged one by one: repeated rows repeat, ties cannot arise. ``keep`` must not
    hold names of the counts; other columns of ``df`` may have any name.
    """
    base = (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)
    verdict = reduce(lambda a, b: a & b, [r.holds() for r in rules], F.lit(True))
    return measures(df, keep, text_col, barrier=barrier).withColumn("base_failed", base).withColumn("kept", ~base & verdict)


def keep_good(df: DataFrame, text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows that the rules keep, with their columns as they were."""
    whole = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row"), F.col(text_col).alias("_t"))
    return apply_rules(whole, ["_row"], "_t", rules, barrier=True).where("kept AND _at >= 0").select("_row.*")


def oracle(rules: tuple[Rule, ...] = RULES) -> str:
    """DuckDB SQL of ``apply_rules`` on ``documents``."""
    stop = ", ".join(f"'{w}'" for w in STOP_WORDS)

    def rule(r: Rule) -> str:
        top, base = (f"100 * {r.numerator}", r.denominator) if r.denominator else (r.numerator, "1")
        parts = [f"{top} >= {base} * {r.low}"] * (r.low is not None) + [f"{top} <= {base} * {r.high}"] * (r.high is not None)
        return f"(n_words < {r.from_words} OR ({' AND '.join(parts)}))"

    return rf"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM documents),
g AS (SELECT doc_id, unnest(range(1, len(ws) - 3)) AS i, ws FROM w WHERE len(ws) >= 5),
g2 AS (SELECT doc_id, i, array_to_string(ws[i:i + 4], ' ') AS gram FROM g),
g3 AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS n FROM g2),
c AS (SELECT doc_id, count(DISTINCT p) AS n_repeat_words
      FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM g3 WHERE n > 1) GROUP BY doc_id),
m AS (
  SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars,
         (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
         len(ls)::BIGINT AS n_lines, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
         len(list_filter(ls, lambda x: ends_with(x, '...') OR ends_with(x, '…')))::BIGINT AS n_ellipsis_lines,
         coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words,
         len(list_filter(ws, lambda x: lower(x) IN ({stop})))::BIGINT AS n_stop_words
  FROM w LEFT JOIN c USING (doc_id)),
b AS (SELECT *, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM m)
SELECT *, (NOT base_failed AND {' AND '.join(map(rule, rules))}) AS kept FROM b"""
