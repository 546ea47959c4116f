"""Quality rules: a table of thresholds compiled into one projection.

Measures are Spark expressions over the whole text; a rule is a row (measure, low, high) of the
threshold table and passes if the measure lies in the closed interval (an open end is None).
Nothing here is a user function: counts come from the regular-expression and array functions,
and the repeated five-word windows from sorted 64-bit window hashes (two different windows of one
text share a hash with a chance of about n*n/2^65).

Null and empty texts have no words and fail the length rule; every count is 0.  Repeated rows stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "a an and are as at be by for from in is it of on or that the this to was with "
    "das dem den der des die ein eine für im ist mit nicht und von zu "
    "au avec dans de du en est et la le les par pas pour que qui sur un une "
    "al como con del el las lo los más no para por se su una y"
).split()

#: (measure, low, high); None leaves an end open.
THRESHOLDS = (
    ("n_words", 10, None),
    ("mean_word_chars", 1.5, 20.0),
    ("symbol_ratio", None, 0.3),
    ("shout_ratio", None, 0.3),
    ("stop_share", 0.02, None),
    ("dup_line_share", None, 0.5),
    ("mark_line_share", None, 0.9),
    ("ellipsis_line_share", None, 0.5),
)
WINDOW = 5


def _ratio(a: Column, b: Column) -> Column:
    """a / b; 0 where b is 0."""
    return F.when(b > 0, a / b).otherwise(F.lit(0.0))


def measures(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the struct column ``quality`` of all measures added; other columns are kept."""
    keep = [F.col(f"`{c}`") for c in docs.columns]
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    df = docs.select(F.struct(*keep).alias("row"), text.alias("text"))
    words = F.array_remove(F.split("text", SPACE + "+"), "")
    df = df.select("row", "text", words.alias("words"))
    # a line counts if it has a word
    lines = F.filter(F.split("text", "\n"), lambda x: F.regexp_like(x, F.lit("[^\\x20\\x09-\\x0D]")))
    df = df.select("row", "text", "words", lines.alias("lines"), F.size("words").alias("n"))
    hashes = F.transform("words", lambda w: F.xxhash64(w))
    df = df.select("row", "text", "words", "lines", "n", F.when(F.col("n") >= WINDOW, hashes).alias("hashes"))
    windows = F.transform(F.sequence(F.lit(0), F.col("n") - WINDOW), lambda i: F.xxhash64(*(F.get("hashes", i + k) for k in range(WINDOW))))
    df = df.select("row", "text", "words", "lines", "n", F.when(F.col("n") >= WINDOW, windows).alias("windows"))
    repeats = F.col("windows").isNotNull() & (F.size(F.array_distinct("windows")) < F.size("windows"))
    order = F.array_sort(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    df = df.select("row", "text", "words", "lines", "n", F.when(repeats, order).alias("sorted"))
    twice = F.transform("sorted", lambda x, k: F.when((x.h == F.when(k > 0, F.get("sorted", k - 1)).h) | (x.h == F.get("sorted", k + 1).h), x.i))
    places = F.array_sort(F.filter(twice, lambda i: i.isNotNull()))
    df = df.select("row", "text", "words", "lines", "n", F.when(F.col("sorted").isNotNull(), places).alias("places"))
    covered = F.aggregate(F.transform("places", lambda p, k: F.least(F.lit(WINDOW), F.coalesce(F.get("places", k + 1) - p, F.lit(WINDOW)))), F.lit(0), lambda a, x: a + x)

    n = F.col("n").cast("long")
    n_lines = F.size("lines")
    spaces = F.regexp_count("text", F.lit(SPACE))
    word_chars = (F.char_length("text") - spaces).cast("long")
    symbols = F.regexp_count("text", F.lit("[#*$%&|<>]")).cast("long")
    dup_lines = (n_lines - F.size(F.array_distinct("lines"))).cast("long")
    share = lambda pattern: _ratio(F.size(F.filter("lines", lambda x: F.regexp_like(x, F.lit(pattern)))), n_lines)
    stops = F.size(F.filter("words", lambda w: F.rtrim(F.lower(w), F.lit(".,;:!?")).isin(STOP_WORDS)))
    every = {
        "n_words": n,
        "word_chars": word_chars,
        "n_symbols": symbols,
        "n_dup_lines": dup_lines,
        "n_repeat_words": F.coalesce(covered, F.lit(0)).cast("long"),
        "mean_word_chars": _ratio(word_chars, n),
        "symbol_ratio": _ratio(symbols, n),
        "shout_ratio": _ratio(F.regexp_count("text", F.lit("!")), n),
        "stop_share": _ratio(stops, n),
        "dup_line_share": _ratio(dup_lines, n_lines),
        "mark_line_share": share(r"^[\x20\x09]*([-*•·‣▪]|[0-9]+[.)])[\x20\x09]"),
        "ellipsis_line_share": share(r"(…|\.\.\.)[\x20\x09\x0D]*$"),
    }
    return df.select("row.*", F.struct(*(c.alias(k) for k, c in every.items())).alias("quality"))


def verdict(thresholds=THRESHOLDS, of: str = "quality") -> Column:
    """The threshold table as one boolean expression over the measures' struct."""
    passed = F.lit(True)
    for name, low, high in thresholds:
        value = F.col(f"{of}.{name}")
        passed = passed & (value >= low if low is not None else F.lit(True)) & (value <= high if high is not None else F.lit(True))
    return passed


def apply_rules(docs: DataFrame, thresholds=THRESHOLDS, repeat_percent: int = 20, text_col: str = "text") -> DataFrame:
    """``docs`` with ``quality``, ``base_failed`` (under ten words, or more than ``repeat_percent`` of
    the words in repeated windows) and ``kept``.  A column of these names in ``docs`` is replaced."""
    df = measures(docs.drop("quality", "base_failed", "kept"), text_col)
    failed = (F.col("quality.n_words") < 10) | (100 * F.col("quality.n_repeat_words") > repeat_percent * F.col("quality.n_words"))
    return df.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & verdict(thresholds))
