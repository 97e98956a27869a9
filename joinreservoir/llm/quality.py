"""Quality rules by distribution divergence, in DataFrame functions alone.

A text's character classes and its common words are two histograms. A language's reference is the histogram of all
rows that carry this language and pass the base rules; rows of other or no language have two references, for scripts
of ASCII letters and for others. A text is rejected if its Jensen-Shannon distance to its reference is over a limit.
(References can also be given: those of a trusted corpus.) A text too short for a histogram is not judged by it:
the character histogram needs MIN_CHARS characters, the word histogram MIN_WORDS words.

Words are runs without ASCII white space. Null, empty and blank texts have no words and fail the base rules. Rows
that repeat are judged each; a null lang is judged by the shared reference; an empty table gives no rows. Columns
beyond doc_id, text and lang are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, cut

#: Frequent function words of four languages.
COMMON = {
    "en": ["the", "of", "and", "to", "a", "in", "is", "that", "it", "for", "was", "on", "with", "as", "be", "are"],
    "de": ["der", "die", "das", "und", "ist", "nicht", "ein", "eine", "zu", "den", "von", "mit", "sich", "auf", "für", "im"],
    "fr": ["le", "la", "les", "de", "des", "et", "est", "un", "une", "du", "que", "qui", "dans", "pour", "sur", "au"],
    "es": ["el", "la", "los", "de", "que", "y", "en", "un", "una", "se", "por", "con", "para", "las", "del", "su"],
}
LIST = sorted({w for words in COMMON.values() for w in words})
#: The classes of characters inside words; the last class is the rest.
CLASSES = ["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", ".,;:!?", "#*$%&|<>", "'\"()[]{}/\\-_=+@^~`"]
SYMBOLS = "#*$%&|<>"
MIN_CHARS, MIN_WORDS = 200, 50
#: Distances (0 to 1) over which a text is rejected.
MOST_CLASS, MOST_WORD = 0.35, 0.50


def let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def removed(text: Column, characters: str) -> Column:
    """How many characters of text are among these."""
    return F.char_length(text) - F.char_length(F.translate(text, characters, ""))


def repeated_words(words: Column, span: int = 8) -> Column:
    """Words inside span-word windows that are found twice or more, the first included."""

    def covered(hashes: Column) -> Column:
        order = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def inside(s: Column) -> Column:
            last = F.size(s) - 1
            at = lambda k: F.get(s, k)["h"]
            twice = F.filter(s, lambda x, k: ((k > 0) & (at(k - 1) == x["h"])) | ((k < last) & (at(k + 1) == x["h"])))
            places = F.array_sort(F.transform(twice, lambda x: x["i"]))
            gaps = lambda p: F.transform(p, lambda x, k: F.least(F.lit(span), F.coalesce(F.get(p, k + 1) - x, F.lit(span))))
            return F.aggregate(let(places, gaps), F.lit(0), lambda a, x: a + x)

        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(let(order, inside))

    windows = F.when(F.size(words) >= span, F.transform(F.sequence(F.lit(1), F.size(words) - span + 1), lambda i: F.xxhash64(F.slice(words, i, span)))).otherwise(F.array().cast("array<bigint>"))
    return let(windows, covered)


def divergence(p: Column, q: Column) -> Column:
    """The Jensen-Shannon distance of two histograms (arrays of shares): root of the divergence to base 2."""
    half = lambda a, b: F.when(a > 0, a * F.log2(2 * a / (a + b))).otherwise(F.lit(0.0))
    terms = F.zip_with(p, q, lambda a, b: half(a, b) + half(b, a))
    return F.sqrt(F.greatest(F.lit(0.0), F.aggregate(terms, F.lit(0.0), lambda s, x: s + x) / 2))


def measures(docs: DataFrame) -> DataFrame:
    """The base measures and both histograms (counts) of each row of docs (doc_id, text, lang)."""
    text = F.coalesce("text", F.lit(""))
    lang = F.when(F.col("lang").isin(*COMMON), F.col("lang")).otherwise(F.lit("other"))
    rows = docs.select("doc_id", lang.alias("lang"), text.alias("text"), F.filter(F.split(text, SPACE), lambda w: w != "").alias("words"))
    lines = F.filter(F.split("text", "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))
    rows = rows.select("doc_id", "lang", "words", let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"), F.array_join("words", "").alias("solid"))
    counts = [removed(F.col("solid"), c) for c in CLASSES]
    # each common word stands with a blank on either side, so that one replacement finds all its places
    found = F.concat(F.lit(" "), F.array_join(F.filter(F.transform("words", F.lower), lambda w: w.isin(*LIST)), "  "), F.lit(" "))
    rows = rows.select("doc_id", "lang", F.size("words").cast("long").alias("n_words"), F.char_length("solid").cast("long").alias("word_chars"), *(c.cast("long").alias(f"c{i}") for i, c in enumerate(counts)), "n_dup_lines", repeated_words(F.col("words")).cast("long").alias("n_repeat_words"), found.alias("found"))
    size = F.octet_length("found")
    words = [((size - F.octet_length(F.replace("found", F.lit(f" {w} "), F.lit("")))) / len(f" {w} ".encode())).cast("long") for w in LIST]
    rest = F.col("word_chars") - sum((F.col(f"c{i}") for i in range(1, len(CLASSES))), F.col("c0"))
    classes = F.array(*(F.col(f"c{i}") for i in range(len(CLASSES))), rest)
    rows = rows.select("doc_id", "lang", "n_words", "word_chars", F.col(f"c{CLASSES.index(SYMBOLS)}").alias("n_symbols"), "n_dup_lines", "n_repeat_words", classes.alias("classes"), F.array(*words).alias("common"))
    other = lambda c: F.col("n_words") - F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x)
    return rows.withColumn("common", let(F.col("common"), lambda c: F.concat(c, F.array(other(c)))))


def shares(counts: Column, total: Column) -> Column:
    return F.transform(counts, lambda x: x / F.greatest(total, F.lit(1)))


def references(rows: DataFrame) -> DataFrame:
    """One row a language (six at most): the histograms of all its rows together."""
    sums = [F.sum(F.get(c, F.lit(i))).alias(f"{c}{i}") for c, n in (("classes", len(CLASSES) + 1), ("common", len(LIST) + 1)) for i in range(n)]
    total = rows.groupBy("lang").agg(F.sum("word_chars").alias("chars"), F.sum("n_words").alias("words"), *sums)
    array = lambda c, n: F.array(*(F.col(f"{c}{i}") for i in range(n)))
    return total.select("lang", shares(array("classes", len(CLASSES) + 1), F.col("chars")).alias("class_ref"), shares(array("common", len(LIST) + 1), F.col("words")).alias("word_ref"))


def judge(docs: DataFrame, given: DataFrame | None = None) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, class_distance, word_distance.

    A distance is null where the text is too short for it, or has no reference. given: references() of other rows.
    """
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    script = F.when((F.col("lang") == "other") & (2 * F.element_at("classes", -1) > F.col("word_chars")), F.lit("other script")).otherwise(F.col("lang"))
    rows = cut(measures(docs).withColumn("lang", script))
    rows = rows.join(F.broadcast(references(rows.where(~failed)) if given is None else given), "lang", "left")
    by_class = F.when(F.col("word_chars") >= MIN_CHARS, divergence(shares(F.col("classes"), F.col("word_chars")), F.col("class_ref")))
    by_word = F.when(F.col("n_words") >= MIN_WORDS, divergence(shares(F.col("common"), F.col("n_words")), F.col("word_ref")))
    rows = rows.withColumns({"base_failed": failed, "class_distance": by_class, "word_distance": by_word})
    good = (F.coalesce("class_distance", F.lit(0.0)) <= MOST_CLASS) & (F.coalesce("word_distance", F.lit(0.0)) <= MOST_WORD)
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & good).alias("kept"), "class_distance", "word_distance")
