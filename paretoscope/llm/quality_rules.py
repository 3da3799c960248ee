"""Line-first quality rules, in DataFrame functions only.

Every line is judged by punctuation, navigation and boilerplate rules; failing lines are removed, and a document is
rejected if it loses too much of its text. Repetition and length rules on the whole document come before.

Defined cases: a null or blank text has no words, fails the base rules and is not kept; texts of any length are judged
whole; repeated rows are judged alike and each returned; an empty table gives an empty result; other columns pass
through `apply_rules` untouched, and names that clash with the rule columns are replaced.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .session import WHITE, table, without, words_of

#: Characters that count as symbols, marks between entries of menus and tables.
SYMBOLS = "#*$%&|<>"
NAVIGATION = "|»›•·>"
#: Marks of punctuation, and a run of them.
MARKS, RUN = ".,;:!?", r"[.,;:!?]{2}"
LETTER = r"\p{L}"
#: Phrases of boilerplate lines, in lower case and of ASCII letters, for English, German, French and Spanish.
BOILERPLATE = (
    "all rights reserved", "terms of use", "privacy policy", "cookie policy", "accept cookies", "click here", "read more",
    "sign in", "log in", "subscribe to", "share this", "javascript", "lorem ipsum", "alle rechte vorbehalten", "nutzungsbedingungen", "impressum", "hier klicken",
    "weiterlesen", "tous droits", "cliquez ici", "lire la suite", "todos los derechos", "aviso legal", "haga clic", "inicie sesi",
)

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
VERDICTS = ("base_failed", "clean_text", "removed_chars", "kept")


@dataclass(frozen=True)
class LineRules:
    min_words: int = 50
    max_repeat_percent: int = 50
    #: A line fails if symbols exceed this share of its characters.
    max_symbol_percent: int = 8
    #: A line fails as navigation if it has at least so many marks and one for every so many words at least.
    navigation_marks: int = 3
    words_per_mark: int = 3
    #: A line fails if it has more than this share of exclamation marks to words.
    max_shout_percent: int = 30
    #: A line with a run of punctuation fails if it has more than this share of marks to words.
    max_marks_percent: int = 150
    #: Lines of at most so many characters fail if they hold a boilerplate phrase.
    boilerplate_chars: int = 120
    #: A document is rejected if its removed lines hold more than this share of its word characters.
    max_removed_percent: int = 30


def _count(text: Column, chars: str) -> Column:
    """Characters of text that are in chars."""
    return F.when(text.rlike(_one_of(chars)), F.length(text) - F.length(without(text, chars))).otherwise(0)


def _ink(text: Column) -> Column:
    """Code points of text that belong to words."""
    return F.length(without(text, WHITE))


def _one_of(chars: str) -> str:
    return "[" + "".join("\\" + c for c in dict.fromkeys(chars)) + "]"


def measured(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words (all long).

    Repeated three-word windows: windows are sorted by hash, equal neighbours give their positions, and each flagged
    window covers the part of its three words that the next flagged one doesn't.
    """
    own = [c for c in docs.columns if c not in MEASURES]
    value = F.coalesce(F.col(text), F.lit(""))
    named = docs.select(*own, value.alias("__t")).withColumn("__w", words_of(F.col("__t")))
    w = F.col("__w")
    windows = F.transform(F.slice(w, 1, F.greatest(F.size(w) - 2, F.lit(0))), lambda x, i: F.xxhash64(x, F.get(w, i + 1), F.get(w, i + 2)))
    hashed = named.withColumn("__h", windows)
    # sorting hashes with their positions brings equal windows together
    packed = hashed.withColumn("__o", F.sort_array(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i")))))
    pairs = F.zip_with("__o", F.slice("__o", 2, F.size("__o")), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])))
    placed = packed.withColumn("__p", F.sort_array(F.array_distinct(F.flatten(F.array_compact(pairs)))))
    p = F.col("__p")
    part = F.transform(p, lambda i, j: F.least(F.lit(3), F.coalesce(F.get(p, j + 1) - i, F.lit(3))))
    lined = placed.withColumn("__l", F.filter(F.split("__t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    return lined.select(
        *own,
        F.size("__w").cast("long").alias("n_words"),
        _ink(F.col("__t")).cast("long").alias("word_chars"),
        _count(F.col("__t"), SYMBOLS).cast("long").alias("n_symbols"),
        (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"),
        F.aggregate(part, F.lit(0).cast("long"), lambda a, x: a + x).alias("n_repeat_words"),
    )


def failing_line(line: Column, rules: LineRules) -> Column:
    """True for a line with words that fails a rule: too many symbols, menus and tables, shouting, runs of punctuation, no letter
    at all, or a short line with a boilerplate phrase. Lines without any mark skip the counting rules."""
    words = F.size(words_of(line))
    marks = _count(line, NAVIGATION)
    counted = (
        (_count(line, SYMBOLS) * 100 > _ink(line) * rules.max_symbol_percent)
        | ((marks >= rules.navigation_marks) & (marks * rules.words_per_mark >= words))
        | (_count(line, "!") * 100 > words * rules.max_shout_percent)
    )
    marked = line.rlike(_one_of(SYMBOLS + NAVIGATION + "!"))
    phrase = line.rlike("(?i)" + "|".join(BOILERPLATE))
    punctuated = line.rlike(RUN) & (_count(line, MARKS) * 100 > words * rules.max_marks_percent)
    bare = ~line.rlike(LETTER) & (_ink(line) > 0)
    return (marked & (_ink(line) > 0) & counted) | punctuated | bare | ((F.length(line) <= rules.boilerplate_chars) & phrase)


def apply_rules(docs: DataFrame, rules: LineRules | None = None, text: str = "text") -> DataFrame:
    """docs with the measures, base_failed, clean_text, removed_chars and kept."""
    rules = rules or LineRules()
    own = [c for c in docs.columns if c not in (*VERDICTS, *MEASURES)]
    found = measured(docs.select(*own), text)
    lines = F.split(F.coalesce(F.col(text), F.lit("")), "\n")
    removed = F.aggregate(F.filter(lines, lambda x: failing_line(x, rules)), F.lit(0), lambda a, x: a + _ink(x))
    base = (F.col("n_words") < rules.min_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * rules.max_repeat_percent)
    return (
        found.withColumn("clean_text", F.array_join(F.filter(lines, lambda x: ~failing_line(x, rules)), "\n"))
        .withColumn("base_failed", base)
        .withColumn("removed_chars", removed.cast("long"))
        .withColumn("kept", ~F.col("base_failed") & (F.col("removed_chars") * 100 <= F.col("word_chars") * rules.max_removed_percent))
    )


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return apply_rules(docs).select("doc_id", *MEASURES, "base_failed", "kept")
