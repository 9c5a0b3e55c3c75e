"""Quality rules: a threshold table compiled into one projection of built-in functions.

Words are maximal runs of characters other than blank and U+0009 to U+000D. Null and empty texts have
no words and zero counts everywhere. Rows are judged one by one: ties, repeated rows and extra columns
make no difference, and an empty table gives an empty result. No row is moved: the plan has no exchange.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Blanks that separate words.
BLANKS = " \t\n\x0b\f\r"
#: Symbols counted by the symbol rule.
SYMBOLS = "#*$%&|<>"
#: Frequent function words of the languages served.
STOP_WORDS = {
    "en": "the of and to in is that a was for with be on as it he this from are at by an or not".split(),
    "fr": "le la les de des du et un une en est que qui dans pour par sur pas elle il au avec ce".split(),
    "de": "der die das und den von zu mit ist im ein eine nicht sich auf auch dem des als für er".split(),
    "es": "el la los las de del que y en un una se por con su es no lo para al como más".split(),
}


@dataclass(frozen=True)
class Rule:
    """A document fails if `measure` lies under `low` or over `high`; `min_words`: rule holds from so many words."""

    name: str
    measure: str
    low: float | None = None
    high: float | None = None
    min_words: int = 0


#: Production thresholds. The two base rules are fixed; the others are the method's.
BASE_RULES = (
    Rule("too_short", "n_words", low=50),
    Rule("repeated_windows", "repeat_ratio", high=0.5),
)
RULES = (
    Rule("symbols", "symbol_ratio", high=0.5),
    Rule("word_length", "mean_word_chars", low=2.0, high=15.0),
    Rule("duplicate_lines", "dup_line_ratio", high=0.5),
    Rule("no_stop_words", "stop_ratio", low=0.02, min_words=50),
)


def _let(value: Column, body) -> Column:
    """body(value) with value evaluated once: lambda variables are bound, not inlined."""
    return F.transform(F.array(value), body)[0]


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def _covered(positions: Column) -> Column:
    """Words under three-word windows that begin at the given rising positions."""
    last = F.size(positions) - 1
    gaps = F.zip_with(
        F.slice(positions, 2, F.greatest(last, F.lit(0))),
        F.slice(positions, 1, F.greatest(last, F.lit(0))),
        lambda b, a: F.least(b - a, F.lit(3)),
    )
    return F.when(last < 0, F.lit(0)).otherwise(F.lit(3) + F.aggregate(gaps, F.lit(0), lambda s, g: s + g))


def repeated_words(words: Column) -> Column:
    """Words inside a three-word window that occurs twice or more in the text, the first place included."""
    def of(w: Column) -> Column:
        n = F.size(w)
        windows = F.transform(
            F.sequence(F.lit(1), n - 2),
            lambda i: F.concat(F.element_at(w, i), F.lit(" "), F.element_at(w, i + 1), F.lit(" "), F.element_at(w, i + 2)),
        )

        def look(win: Column) -> Column:
            tagged = F.sort_array(F.transform(win, lambda x, i: F.struct(F.xxhash64(x).alias("h"), x.alias("x"), i.alias("p"))))

            def pick(s: Column) -> Column:
                # i - 1 and i + 1 as places from 1; a place outside the array gives null
                same = F.filter(
                    s,
                    lambda x, i: F.coalesce(F.try_element_at(s, i + 2)["x"] == x["x"], F.lit(False))
                    | ((i > 0) & (F.try_element_at(s, F.when(i > 0, i).otherwise(F.lit(1)))["x"] == x["x"])),
                )
                return _let(F.sort_array(F.transform(same, lambda x: x["p"])), _covered)

            return F.when(F.size(F.array_distinct(win)) == F.size(win), F.lit(0)).otherwise(_let(tagged, pick))

        return F.when(n < 4, F.lit(0)).otherwise(_let(windows, look))

    return _let(words, of).cast("long")


def measures(docs: DataFrame, text: str = "text", stop_words=STOP_WORDS, name: str = "q") -> DataFrame:
    """docs with a struct column `name` of all measures."""
    t = F.coalesce(F.col(text), F.lit(""))
    stops = sorted({w for ws in stop_words.values() for w in ws})
    lines = F.filter(F.split(t, "\n"), lambda x: F.translate(x, BLANKS, "") != "")
    def counts(w: Column) -> Column:
        return F.struct(
            F.size(w).cast("long").alias("n_words"),
            repeated_words(w).alias("n_repeat_words"),
            F.size(F.filter(w, lambda x: F.lower(F.translate(x, ".,;:!?\"'()", "")).isin(stops))).cast("long").alias("n_stop"),
        )

    return docs.withColumn(
        name,
        F.struct(
            _let(words_of(t), counts).alias("w"),
            F.length(F.translate(t, BLANKS, "")).cast("long").alias("word_chars"),
            (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
            _let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"))).alias("l"),
        ),
    )


def _failed(rule: Rule, ratio: dict[str, tuple[Column, Column]]) -> Column:
    """numerator against threshold times denominator: whole numbers, no division."""
    top, below = ratio[rule.measure]
    fails = F.lit(False)
    if rule.low is not None:
        fails = fails | (top * F.lit(100) < F.lit(round(rule.low * 100)) * below)
    if rule.high is not None:
        fails = fails | (top * F.lit(100) > F.lit(round(rule.high * 100)) * below)
    return fails & (ratio["n_words"][0] >= rule.min_words)


def judge(docs: DataFrame, text: str = "text", rules=RULES, base=BASE_RULES) -> DataFrame:
    """docs with n_words, the four counts, base_failed, kept and failed_rules; rows keep their other columns.

    Result columns replace columns of the same name in docs.
    """
    name = "q"
    while name in map(str.lower, docs.columns):
        name += "_"
    d = measures(docs, text, name=name)
    q = F.col(name)
    n = q["w"]["n_words"]
    ratio = {
        "n_words": (n, F.lit(1)),
        "repeat_ratio": (q["w"]["n_repeat_words"], n),
        "symbol_ratio": (q["n_symbols"], n),
        "mean_word_chars": (q["word_chars"], n),
        "dup_line_ratio": (q["l"]["n_dup_lines"], q["l"]["n_lines"]),
        "stop_ratio": (q["w"]["n_stop"], n),
    }
    any_of = lambda rs: reduce(or_, [_failed(r, ratio) for r in rs], F.lit(False))
    names = F.array_compact(F.array(*[F.when(_failed(r, ratio), F.lit(r.name)) for r in (*base, *rules)]))
    return d.withColumns(
        {
            "n_words": n,
            "word_chars": q["word_chars"],
            "n_symbols": q["n_symbols"],
            "n_dup_lines": q["l"]["n_dup_lines"],
            "n_repeat_words": q["w"]["n_repeat_words"],
            "n_stop": q["w"]["n_stop"],
            "base_failed": any_of(base),
            "kept": ~any_of((*base, *rules)),
            "failed_rules": names,
        }
    ).drop(name)
