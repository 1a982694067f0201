"""Quality rules: a table of thresholds compiled into one projection.

Every measure is a built-in expression over the row, every rule a line of
``RULES`` (measure, divisor, bound kind, bound), and the verdict is the
conjunction of all rules. There is no shuffle and no user function.

Repeated eight-word windows are found by hashing each window, sorting
(hash, position) inside the row only where two hashes are equal, and adding up
the covered positions in order, so the cost is n log n in the words of a text.

Defined results: a null or blank text has no words, fails the base rule and is
not kept; repeated rows are judged alike; other columns are left alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopfold.llm.common import SPACES, split_words

SYMBOLS = "#*$%&|<>"
WINDOW = 8

# Frequent function words of the four languages of the corpus.
STOP_WORDS = (
    "the", "be", "to", "of", "and", "that", "have", "with", "a", "in", "is", "it", "for", "on", "as", "are", "this", "was", "or", "an", "at", "from",
    "der", "die", "und", "das", "den", "von", "zu", "mit", "ist", "nicht", "ein", "im", "des", "auf", "für", "als", "dem", "es", "sich", "eine",
    "le", "la", "les", "de", "et", "des", "du", "un", "une", "que", "est", "pour", "dans", "qui", "par", "sur", "pas", "au", "avec", "ne",
    "el", "los", "las", "y", "que", "en", "por", "con", "del", "se", "una", "su", "para", "lo", "al", "como", "más", "no",
)


@dataclass(frozen=True)
class Rule:
    """``measure / over`` must be at least ``low`` and at most ``high`` (None: no bound)."""

    name: str
    measure: str
    over: str | None
    low: float | None = None
    high: float | None = None


# The symbol bound lies between labelled rows of quality 1 (none has a symbol) and table and menu fragments (0.35 to 0.5 a word);
# rows of quality 1 have up to 0.34 repeated lines and 0.03 words in capitals, and no labelled junk has more of either.
RULES = (
    Rule("length", "n_words", None, low=20),
    Rule("word_length", "word_chars", "n_words", low=2.0, high=20.0),
    Rule("symbols", "n_symbols", "n_words", high=0.2),
    Rule("stop_words", "n_stop_words", "n_words", low=0.01),
    Rule("shouting", "n_upper_words", "n_words", high=0.9),
    Rule("repeated_lines", "n_dup_lines", "n_lines", high=0.6),
    Rule("repeated_words", "n_repeat_words", "n_words", high=0.3),
)


def repeat_words(words: Column, window: int = WINDOW) -> Column:
    """Words that lie in a ``window``-word run found twice or more in the array, the first run included."""
    codes = F.transform(words, lambda w: F.xxhash64(w))

    def covered(c: Column) -> Column:
        hashed = F.transform(F.sequence(F.lit(0), F.size(c) - window), lambda i: F.xxhash64(*[F.get(c, i + k) for k in range(window)]))

        def from_sorted(s: Column) -> Column:
            n = F.size(s)
            twice = F.filter(
                F.transform(s, lambda x, i: F.when(((i > 0) & (F.get(s, i - 1)["h"] == x["h"])) | ((i < n - 1) & (F.get(s, i + 1)["h"] == x["h"])), x["p"])),
                lambda p: p.isNotNull(),
            )
            return F.element_at(F.transform(F.array(F.sort_array(twice)), union_length), 1)

        def union_length(p: Column) -> Column:
            gaps = F.transform(p, lambda x, i: F.least(F.lit(window), F.coalesce(F.get(p, i + 1) - x, F.lit(window))))
            return F.aggregate(gaps, F.lit(0).cast("long"), lambda acc, x: acc + x)

        def with_hashes(h: Column) -> Column:
            pairs = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("p"))))
            return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0).cast("long")).otherwise(F.element_at(F.transform(F.array(pairs), from_sorted), 1))

        return F.element_at(F.transform(F.array(hashed), with_hashes), 1)

    # one-element arrays bind a computed array to a name, so that it is computed once a row
    return F.when(F.size(words) <= window, F.lit(0).cast("long")).otherwise(F.element_at(F.transform(F.array(codes), covered), 1))


MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_stop_words", "n_upper_words")


def measures(docs: DataFrame, packed: bool = False) -> DataFrame:
    """``docs`` with a column __hf_<measure> for each of MEASURES, or all of them in one struct __hf_m.

    Words and lines are columns of their own first, and so is every measure, so
    that what several expressions need is computed once a row.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    words, lines = F.col("__hf_w"), F.col("__hf_l")
    bound = docs.withColumns({"__hf_w": split_words(text), "__hf_l": F.filter(F.split(text, "\n", -1), lambda x: F.length(F.translate(x, SPACES, "")) > 0)})
    count = lambda cond: F.size(F.filter(words, cond))
    found = {
        "n_words": F.size(words),
        "word_chars": F.length(F.translate(text, SPACES, "")),
        "n_symbols": F.length(text) - F.length(F.translate(text, SYMBOLS, "")),
        "n_lines": F.size(lines),
        "n_dup_lines": F.size(lines) - F.size(F.array_distinct(lines)),
        "n_repeat_words": repeat_words(words),
        "n_stop_words": count(lambda w: F.lower(w).isin(*dict.fromkeys(STOP_WORDS))),
        "n_upper_words": count(lambda w: (F.upper(w) == w) & (F.lower(w) != w)),
    }
    found = {k: v.cast("long") for k, v in found.items()}
    if packed:
        return bound.withColumn("__hf_m", F.struct(*[v.alias(k) for k, v in found.items()])).drop("__hf_w", "__hf_l")
    return bound.withColumns({f"__hf_{k}": v for k, v in found.items()}).drop("__hf_w", "__hf_l")


def _measured() -> dict[str, Column]:
    return {k: F.col(f"__hf_{k}") for k in MEASURES}


def base_failed(m: dict[str, Column]) -> Column:
    return (m["n_words"] < 20) | (100 * m["n_repeat_words"] > 30 * m["n_words"])


def compile_rules(m: dict[str, Column], rules: tuple[Rule, ...] = RULES) -> Column:
    """True where every rule of the table holds."""
    ok = F.lit(True)
    for r in rules:
        value = m[r.measure].cast("double")
        if r.over:
            value = F.when(m[r.over] > 0, value / m[r.over]).otherwise(F.lit(0.0))
        if r.low is not None:
            ok = ok & (value >= r.low)
        if r.high is not None:
            ok = ok & (value <= r.high)
    return ok


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept)."""
    m = _measured()
    got = measures(docs.select("doc_id", "text"))
    failed = base_failed(m)
    return got.select(
        "doc_id",
        *[m[c].alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")],
        failed.alias("base_failed"),
        (~failed & compile_rules(m, rules)).alias("kept"),
    )


def keep_good(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The documents that pass, with the columns they came with.

    The measures of a row are one struct that either stays or goes, so the
    optimizer cannot write their expressions into a filter several times over.
    """
    held = measures(docs, packed=True)

    def passes(s: Column) -> Column:
        m = {k: s[k] for k in MEASURES}
        return ~base_failed(m) & compile_rules(m, rules)

    kept = held.withColumn("__hf_kept", F.explode(F.filter(F.array("__hf_m"), passes)))
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
