"""Quality rules: a table of thresholds compiled into one projection.

`RULES` is data: a name, a ratio of measures, the least and the greatest value
allowed. `verdict` turns the table into a single select over the measures, and
`measures` is a projection of the text, so the whole operator is a scan with no
exchange and no user function.

Words are runs of characters other than the six ASCII spaces. Defined cases:
null and empty texts have no words, all measures 0, and fail the base rules;
every row is judged by itself, so repeated rows and ties need no care; very
long texts are measured whole (beyond 2**24 words by a slower form of the same
count); an empty table gives an empty result; further columns are carried by
`judge` and cannot clash, as the measures live in one struct until the end.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import plain_spaces, words

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "the", "be", "to", "of", "and", "that", "have", "with", "is", "in", "it", "a",
    "der", "die", "das", "und", "ist", "in", "den", "von", "zu", "mit", "nicht", "ein",
    "le", "la", "les", "de", "des", "et", "un", "une", "en", "que", "dans", "pour",
    "el", "los", "las", "y", "se", "por", "con", "para", "una", "su", "no", "lo",
)

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_stop_words", "n_caps_words", "n_bullet_lines", "n_ellipsis_lines")


@dataclass(frozen=True)
class Rule:
    """`over` per `under` must lie between `least` and `most`; nothing is asked where `under` is 0."""

    name: str
    over: str
    under: str
    least: float | None = None
    most: float | None = None

    def broken(self) -> Column:
        a, b = F.col(self.over).cast("double"), F.col(self.under).cast("double")
        tests = [a < F.lit(self.least) * b] * (self.least is not None) + [a > F.lit(self.most) * b] * (self.most is not None)
        out = tests[0]
        for t in tests[1:]:
            out = out | t
        return (F.col(self.under) > 0) & out


#: Base rules hold by contract; `judge` reports them as base_failed.
MIN_WORDS, REPEAT_SHARE = 50, 50
RULES = (
    Rule("word length", "word_chars", "n_words", 2.0, 14.0),
    Rule("symbols per word", "n_symbols", "n_words", most=0.1),
    Rule("stop words", "n_stop_words", "n_words", least=0.04),
    Rule("shouted words", "n_caps_words", "n_words", most=0.3),
    Rule("repeated lines", "n_dup_lines", "n_lines", most=0.5),
    Rule("bullet lines", "n_bullet_lines", "n_lines", most=0.9),
    Rule("cut-off lines", "n_ellipsis_lines", "n_lines", most=0.3),
)

_INDEX_BITS = 24


def _repeat_words(w: Column, h: Column) -> Column:
    """Words covered by three-word windows found twice or more.

    h: a hash of each window. Where all differ, the answer is 0. Otherwise
    the hashes are sorted with their places; windows whose hash has an equal
    neighbour are sorted again by their words, so that windows of different
    words that share a hash hide nothing, and the places found are merged.
    """
    mask = (1 << _INDEX_BITS) - 1
    beside = lambda s, i, k, same: F.coalesce(same(F.get(s, i), F.get(s, i + k)), F.lit(False))
    run = lambda s, same: F.filter(s, lambda _, i: beside(s, i, -1, same) | beside(s, i, 1, same))

    def short() -> Column:
        """One long a window: hash above, place below."""
        packed = F.sort_array(F.transform(h, lambda x, i: x.bitwiseAND(~mask).bitwiseOR(i.cast("bigint"))))
        found = _with(packed, lambda s: run(s, lambda x, y: x.bitwiseAND(~mask) == y.bitwiseAND(~mask)))
        return F.transform(found, lambda x: x.bitwiseAND(mask).cast("int"))

    def long_text() -> Column:
        rows = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
        return F.transform(_with(rows, lambda s: run(s, lambda x, y: x["x"] == y["x"])), lambda r: r["i"])

    def by_words(places: Column) -> Column:
        window = lambda i: F.struct(*[F.get(w, i + k).alias(f"w{k}") for k in range(3)], i.alias("i"))
        found = _with(F.sort_array(F.transform(places, window)), lambda s: run(s, lambda x, y: (x["w0"] == y["w0"]) & (x["w1"] == y["w1"]) & (x["w2"] == y["w2"])))
        return F.sort_array(F.transform(found, lambda r: r["i"]))

    def in_order(found: Column) -> Column:
        gaps = F.transform(found, lambda p, i: F.least(F.lit(3), F.coalesce(F.get(found, i + 1) - p, F.lit(3))))
        return F.aggregate(gaps, F.lit(0), lambda a, x: a + x)

    count = lambda places: _with(by_words(places), in_order)
    return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).when(F.size(h) < mask, count(short())).otherwise(count(long_text()))


def _with(value: Column, body) -> Column:
    """`body` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def measures(df: DataFrame, text: str = "text", out: str = "_m") -> DataFrame:
    """df with a struct of the measures of its text."""
    whole = F.coalesce(F.col(text), F.lit(""))
    stop = sorted(set(STOP_WORDS))
    step1 = df.withColumns({"_w": words(F.col(text)), "_l": F.filter(F.split(whole, "\n"), lambda x: F.trim(plain_spaces(x)) != "")})
    window = lambda x, i: F.xxhash64(x, F.get(F.col("_w"), i + 1), F.get(F.col("_w"), i + 2))
    hashes = F.when(F.size("_w") < 3, F.array().cast("array<bigint>")).otherwise(F.transform(F.slice("_w", 1, F.greatest(F.size("_w") - 2, F.lit(0))), window))
    step2 = step1.withColumn("_h", hashes)
    m = {
        "n_words": F.size("_w"),
        "word_chars": F.length(F.replace(plain_spaces(whole), F.lit(" "), F.lit(""))),
        "n_symbols": F.length(whole) - F.length(F.translate(whole, "#*$%&|<>", "")),
        "n_dup_lines": F.size("_l") - F.size(F.array_distinct("_l")),
        "n_repeat_words": _repeat_words(F.col("_w"), F.col("_h")),
        "n_lines": F.size("_l"),
        "n_stop_words": F.size(F.filter("_w", lambda x: F.lower(x).isin(stop))),
        "n_caps_words": F.size(F.filter("_w", lambda x: (F.length(x) > 1) & (F.upper(x) == x) & (F.lower(x) != x))),
        "n_bullet_lines": F.size(F.filter("_l", lambda x: F.ltrim(x).startswith("- ") | F.ltrim(x).startswith("* ") | F.ltrim(x).startswith("•"))),
        "n_ellipsis_lines": F.size(F.filter("_l", lambda x: F.rtrim(x).endswith("...") | F.rtrim(x).endswith("…"))),
    }
    all_ = F.struct(*[v.cast("bigint").alias(k) for k, v in m.items()])
    # the row number keeps filters above the measures: pushed below, the word
    # list would be put in the place of its name, and split again for each word
    return step2.select(*df.columns, F.when(F.monotonically_increasing_id() >= 0, all_).alias(out))


def verdict(rules: tuple[Rule, ...] = RULES) -> dict[str, Column]:
    """base_failed and kept, as columns over the measures."""
    base = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_SHARE * F.col("n_words"))
    broken = F.lit(False)
    for r in rules:
        broken = broken | r.broken()
    return {"base_failed": base, "kept": ~(base | broken)}


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, measures, base_failed, kept) for each row."""
    m = measures(docs.select("doc_id", "text")).select("doc_id", "_m.*")
    return m.select("*", *[c.alias(k) for k, c in verdict(rules).items()])


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows of docs that every rule lets pass, with the columns of docs."""
    m = measures(docs)
    columns = [F.col(c).alias(f"_c{i}") for i, c in enumerate(docs.columns)]
    inner = m.select(*columns, "_m.*")
    return inner.where(verdict(rules)["kept"]).select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(docs.columns)])
