"""Quality rules, line first, in DataFrame functions only.

Each line with words is judged alone: too many symbols, navigation (three short pieces or more
between separators), boilerplate phrases, shouting, or no punctuation that ends or parts a
sentence.  Then every line that passes is judged by the corpus, whatever its words and length: one
that `common` different texts or more hold is boilerplate, and as many more for each further `SHORT`
word characters, since long passages are also quoted.  Failing lines are removed, then a document is
rejected when it loses more than `max_loss` of its word characters.  Counts over the whole text give
a base verdict first.  What no line of a text has, such as a symbol, is not looked for in its lines.

Defined cases: null or empty text has no words and fails the base; a very long text is judged
whole; rows without id and repeated rows each get their row; other columns are ignored; an empty
table gives no rows.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .frames import settle, table

#: White space x20, x09-x0D.
BLANK = " \t\n\x0b\x0c\r"
SPLIT = "[\\x20\\x09-\\x0D]+"
SYMBOL, NOT_SYMBOL = "[#*$%&|<>]", "[^#*$%&|<>]+"
#: Phrases of notices and menus (fixed values).
PHRASES = ("licensed under", "all rights reserved", "copyright", "cookie", "javascript", "terms of use", "terms of service", "privacy policy", "subscribe", "sign in", "log in", "lorem ipsum")
BOILERPLATE = "(?i)" + "|".join(PHRASES)
#: A line of menu entries or a path of pages: short pieces between separators (fixed values).
NAVIGATION = "^[^|›»·•→]{1,30}(?:[|›»·•→][^|›»·•→]{1,30}){2,}$"
#: Marks that part or end a sentence, in several scripts (fixed values).
SENTENCE = "[.!?;:,…。！？；：،؟।]"

#: Different texts that make a line boilerplate, for each so many of its word characters (fixed values).
COMMON, SHORT = 10, 200


def _holds(text: Column, parts) -> Column:
    return functools.reduce(Column.__or__, (text.contains(x) for x in parts))


def _odd(text: Column) -> Column:
    """Whether the text has white space besides blanks and line ends."""
    return _holds(text, "\t\x0b\x0c\r")


def _words(text: Column, odd: Column) -> Column:
    plain = F.when(odd, F.regexp_replace(text, SPLIT, " ")).otherwise(F.replace(text, F.lit("\n"), F.lit(" ")))
    return F.filter(F.split(plain, " "), lambda w: w != "")


def _chars(text: Column, odd: Column) -> Column:
    """Word characters."""
    return F.length(F.when(odd, F.regexp_replace(text, SPLIT, "")).otherwise(F.replace(F.replace(text, F.lit(" "), F.lit("")), F.lit("\n"), F.lit(""))))


def _shifted(hashes: Column, step: int) -> Column:
    """Hash of each element with the one `step` later; the last `step` have none."""
    return F.zip_with(F.slice(hashes, 1, F.greatest(F.size(hashes) - step, F.lit(0))), F.slice(hashes, step + 1, F.greatest(F.size(hashes) - step, F.lit(0))), lambda a, b: F.xxhash64(a, b))


def _repeated(windows: Column, width: int) -> Column:
    """Words in windows whose hash occurs at least twice, from (hash, position) in order."""
    pairs = F.array_sort(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    n = F.size(pairs)
    same = F.zip_with(F.slice(pairs, 1, n - 1), F.slice(pairs, 2, n - 1), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])).otherwise(F.array().cast("array<int>")))
    places = F.array_sort(F.array_distinct(F.flatten(same)))
    start = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("n"))
    return F.aggregate(places, start, lambda s, p: F.struct((p + width).alias("end"), (s["n"] + p + width - F.greatest(s["end"], p)).cast("long").alias("n")), lambda s: s["n"])


def line_fails(line: Column, marks: Column | None = None) -> Column:
    """Whether one line with words is to go; marks: those of its whole text, if known."""
    has = (lambda k: F.lit(True)) if marks is None else (lambda k: marks[k])
    bare = F.length(F.regexp_replace(line, SPLIT, ""))
    symbols = F.length(F.regexp_replace(line, NOT_SYMBOL, ""))
    words = F.size(F.split(F.btrim(line, F.lit(BLANK)), SPLIT))
    return (
        (has("symbol") & line.rlike(SYMBOL) & ((symbols * 8 > bare) | (symbols * 2 > words)))
        | (has("menu") & line.rlike(NAVIGATION))
        | (has("phrase") & line.rlike(BOILERPLATE))
        | (has("call") & line.contains("!") & (F.length(F.regexp_replace(line, "[^!]+", "")) * 2 > words + 2))
        | ~(line.contains(".") | line.rlike(SENTENCE))
    )


def _learned(rows: DataFrame, common: int) -> DataFrame:
    """row, learned: characters in lines of `rest` that enough different texts hold for their length."""
    lines = rows.select("row", "text_hash", F.explode("rest").alias("l")).select("row", "text_hash", "l.key", "l.chars")
    enough = common * F.ceil(F.col("chars") / SHORT)
    shared = lines.groupBy("key").agg(F.countDistinct("text_hash").alias("n"), F.max("chars").alias("chars")).where(F.col("n") >= enough).select("key")
    return lines.join(shared, "key").groupBy("row").agg(F.sum("chars").alias("learned"))


def quality_rules(docs: DataFrame, max_loss: int = 50, common: int = 0) -> DataFrame:
    """One row for each document: counts, base verdict, characters lost with failing lines, verdict.

    With `common`, lines that pass are kept as hashes for the test by the corpus; exact copies of a text count once.
    """
    text, odd = F.col("text"), F.col("odd")
    lines = F.filter(F.split(text, "\n"), lambda x: F.length(F.btrim(x, F.lit(BLANK))) > 0)
    whole = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    whole = whole.select("*", F.lower("text").alias("low"), _odd(text).alias("odd"), F.length(F.regexp_replace(text, NOT_SYMBOL, "")).cast("long").alias("n_symbols"))
    # what may be in the lines of a text: a symbol, a separator of menus, a phrase, a call
    flags = {"symbol": F.col("n_symbols") > 0, "menu": _holds(text, "|›»·•→"), "phrase": _holds(F.col("low"), PHRASES), "call": text.contains("!"), "odd": odd}
    marks = F.struct(*(c.alias(k) for k, c in flags.items()))
    a = whole.select(F.col("doc_id").cast("long").alias("doc_id"), _words(text, odd).alias("words"), _chars(text, odd).cast("long").alias("word_chars"), marks.alias("marks"), lines.alias("lines"), "n_symbols", F.xxhash64(text).alias("text_hash"))
    b = a.select(
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        "word_chars",
        "marks",
        "n_symbols",
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.transform("words", lambda w: F.xxhash64(w)).alias("one"),
        "lines",
        "text_hash",
    )
    c = b.withColumn("two", _shifted(F.col("one"), 1)).drop("one")
    c = c.withColumn("four", _shifted(F.col("two"), 2)).drop("two")
    c = c.withColumn("eight", _shifted(F.col("four"), 4)).drop("four")
    d = c.withColumn("n_repeat_words", F.when(F.size("eight") == F.size(F.array_distinct("eight")), F.lit(0).cast("long")).otherwise(_repeated(F.col("eight"), 8))).drop("eight")
    judged = F.transform("lines", lambda x: F.struct(line_fails(x, F.col("marks")).alias("fails"), _chars(x, F.col("marks.odd")).alias("chars"), F.xxhash64(F.lower(F.btrim(x, F.lit(BLANK)))).alias("key")))
    e = d.withColumn("judged", judged)
    e = e.withColumn("lost_chars", F.aggregate(F.filter("judged", lambda x: x["fails"]), F.lit(0).cast("long"), lambda s, x: s + x["chars"]))
    if common:
        rest = F.transform(F.filter("judged", lambda x: ~x["fails"]), lambda x: F.struct(x["key"].alias("key"), x["chars"].alias("chars")))
        e = settle(e.withColumn("row", F.monotonically_increasing_id()).withColumn("rest", rest).drop("lines", "judged", "marks"), "rules")
        e = e.join(_learned(e, common), "row", "left").withColumn("lost_chars", F.col("lost_chars") + F.coalesce("learned", F.lit(0).cast("long")))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    f = e.withColumn("base_failed", failed)
    return f.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & (100 * F.col("lost_chars") <= max_loss * F.col("word_chars"))).alias("kept"), "lost_chars")


def clean_text(text: Column) -> Column:
    """The text without its failing lines; lines without words stay."""
    return F.array_join(F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: (F.length(F.btrim(x, F.lit(BLANK))) == 0) | ~line_fails(x)), "\n")


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(table(spark, sf_dir, "documents"), common=COMMON)
