"""Line-first quality rules, in DataFrame functions only.

Each line is judged by punctuation, navigation and boilerplate rules; lines that fail go, and
a document that loses too much of its text goes as a whole, as does one that fails the base rules.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MIN_WORDS = 10
MOST_REPEATED_PERCENT = 20
MOST_LOST = 0.5

#: ASCII white space between words, and the characters that count as symbols.
BLANKS = "\t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: What boilerplate lines say, in the lower-cased line.
BOILERPLATE = (
    "licensed under", "all rights reserved", "copyright (c)", "©", "cookie", "privacy policy", "terms of use", "terms of service",
    "sign up", "log in to", "subscribe", "newsletter", "click here", "read more", "enable javascript", "lorem ipsum",
    "powered by", "skip to content", "follow us", "share this",
)


def _count(text: Column, part: str) -> Column:
    """How often ``part``, in ASCII, stands in the text."""
    return (F.octet_length(text) - F.octet_length(F.replace(text, F.lit(part)))) / len(part)


def _symbols(text: Column) -> Column:
    return sum((_count(text, c) for c in SYMBOLS[1:]), _count(text, SYMBOLS[0]))


def words_of(text: Column) -> Column:
    """The runs of characters that are not ASCII white space."""
    for c in BLANKS:
        text = F.replace(text, F.lit(c), F.lit(" "))
    return F.filter(F.split(text, " "), lambda w: w != "")


def _says(low: Column) -> Column:
    found = low.contains(BOILERPLATE[0])
    for phrase in BOILERPLATE[1:]:
        found |= low.contains(phrase)
    return found


def line_fails(line: Column, low: Column, says: Column) -> Column:
    """Whether a line, also given in lower case, fails a rule; a line without a word fails none.

    Punctuation: a tenth of its characters are symbols, doubled exclamation marks stand in
    more than every fourth word, or it has no sentence mark at all. Navigation: two or more
    bars, one for every four blanks or more. Boilerplate: it holds one of the phrases; ``says``
    is whether the text does.
    """
    symbols = line.rlike(f"[{SYMBOLS}]") & (_symbols(line) * 10 >= F.length(line))
    shouting = line.contains("!!") & (_count(line, "!!") * 4 > _count(line, " ") + 1)
    unmarked = ~line.rlike(r"[.!?:;…。！？]")
    navigation = line.contains("|") & (_count(line, "|") >= 2) & (_count(line, "|") * 4 >= _count(line, " "))
    return line.rlike(r"[^\x20\x09-\x0D]") & (unmarked | symbols | shouting | navigation | (says & _says(low)))


def _repeated(words: Column, width: int) -> tuple[Column, Column]:
    """Expressions for the hashes of all word windows, and from a column ``_sorted`` of them with places, the words in windows found twice."""
    n = F.greatest(F.size(words) - (width - 1), F.lit(0))
    hashes = F.transform(F.arrays_zip(*(F.slice(words, k, n).alias(f"w{k}") for k in range(1, width + 1))), lambda x: F.xxhash64(x))
    s = F.col("_sorted")
    again = F.filter(s, lambda x, i: (x["h"] == F.get(s, i - 1)["h"]) | (x["h"] == F.get(s, i + 1)["h"]))
    return hashes, F.sort_array(F.transform(again, lambda x: x["i"]))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """``id_col``, ``keep``, the counts n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words, base_failed, kept, n_lines_removed, lost_share and cleaned.

    Null text counts as empty: no words, base_failed and not kept. Text whose lines all fail has
    lost all. Repeated rows give repeated rows. An empty table gives an empty one. Windows of a text are told apart
    by 64-bit hashes. cleaned is the text without the lines that failed.
    """
    width = 5
    kept = [c for c in keep if c != id_col]
    t = F.coalesce(F.col("_t"), F.lit(""))
    base = docs.select(F.col(id_col), *kept, F.coalesce(F.col(text_col), F.lit("")).alias("_t"))
    base = base.withColumn("_w", words_of(t)).withColumn("_lines", F.split(t, "\n", -1))
    hashes, covered = _repeated(F.col("_w"), width)
    base = base.withColumn("_h", hashes).withColumn("_some", F.size(F.array_distinct("_h")) < F.size("_h"))
    # Only texts with a window found twice need the places put in order.
    base = base.withColumn("_sorted", F.when(F.col("_some"), F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    base = base.withColumn("_at", F.when(F.col("_some"), covered))
    at = F.col("_at")
    steps = F.transform(at, lambda x, i: F.least(F.lit(width), F.coalesce(F.get(at, i + 1), x + width) - x))
    worded = F.filter("_lines", lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    low = F.lower(t)
    base = base.withColumn("_low", low).withColumn("_says", _says(F.col("_low"))).withColumn("_low", F.when(F.col("_says"), F.split("_low", "\n", -1)))
    passing = F.filter("_lines", lambda x, i: ~line_fails(x, F.get("_low", i), F.col("_says")))
    base = base.withColumn("_pass", passing).withColumn("_worded", worded)
    total = F.length(t)
    left = F.length(F.array_join("_pass", "\n"))
    n_words, repeated = F.size("_w").cast("long"), F.coalesce(F.aggregate(steps, F.lit(0), lambda a, x: a + x), F.lit(0)).cast("long")
    out = base.select(
        F.col(id_col), *kept,
        n_words.alias("n_words"),
        (F.length(t) - sum((_count(t, c) for c in BLANKS), _count(t, " "))).cast("long").alias("word_chars"),
        _symbols(t).cast("long").alias("n_symbols"),
        (F.size("_worded") - F.size(F.array_distinct("_worded"))).cast("long").alias("n_dup_lines"),
        repeated.alias("n_repeat_words"),
        (F.size("_lines") - F.size("_pass")).cast("long").alias("n_lines_removed"),
        F.when(total > 0, 1 - left / total).otherwise(0.0).alias("lost_share"),
        F.array_join("_pass", "\n").alias("cleaned"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MOST_REPEATED_PERCENT)
    out = out.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & (F.col("lost_share") <= MOST_LOST))
    return out.select(id_col, *kept, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_lines_removed", "lost_share", "cleaned")


def clean(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The kept rows of ``docs``, all columns, with the failing lines taken out of the text."""
    others = tuple(c for c in docs.columns if c not in (id_col, text_col))
    judged = judge(docs.select(id_col, text_col, F.struct(*others).alias("_rest")) if others else docs, id_col, text_col, ("_rest",) if others else ())
    out = {id_col: F.col(id_col), text_col: F.col("cleaned")} | {c: F.col("_rest")[c] for c in others}
    return judged.where("kept").select(*(out[c].alias(c) for c in docs.columns))
