"""Benchmark decontamination with a broadcast hash set of word windows, in DataFrame functions only.

A document is sampled first: short runs of words at a fixed stride, dense enough
that every occurrence of a window holds one whole, are held against the hash set of all such runs in the benchmark's
windows. Only around a run that is found are windows formed, held against the hash set of windows,
and verified word by word. Neither step sends a document's text anywhere. The sets are broadcast
up to a bound of rows, which is checked; a larger benchmark is joined by hash instead, in the same plan.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemine.llm.common import free_names, stored

WINDOW = 13
#: Words of the runs that are sampled.
PROBE = 5
#: Words of a contaminated document per hit word, at most.
WORDS_PER_HIT = 20
#: Windows, or documents with a hit, that are broadcast, and as many runs of each; a larger set is joined by shuffle.
SET_SIZE = 200_000

#: The characters that are no word characters.
NO_WORD = "".join(map(chr, (*range(0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80))))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: Column) -> Column:
    """The runs of a-z, digits and characters beyond ASCII, after A-Z are lower-cased."""
    spaced = F.translate(F.coalesce(text, F.lit("")), UPPER + NO_WORD, LOWER + " " * len(NO_WORD))
    return F.filter(F.split(spaced, " "), lambda w: w != "")


def _run_hash(words: Column, i: Column, width: int) -> Column:
    return F.xxhash64(F.slice(words, i, width))


def _starts(words: Column, width: int, step: int = 1) -> Column:
    """The places, from 1, at which a run of ``width`` words starts, by steps."""
    last = F.size(words) - (width - 1)
    return F.when(last >= 1, F.sequence(F.lit(1), last, F.lit(step))).otherwise(F.array().cast("array<int>"))


def windows(items: DataFrame, item_col: str, text_col: str, window: int = WINDOW) -> DataFrame:
    """(item_id, width, h, words) of every window of every item; an item of fewer words is one window, one without words none."""
    w = items.select(F.col(item_col).cast("string").alias("item_id"), words_of(F.col(text_col)).alias("w")).where(F.size("w") > 0)
    w = w.withColumn("width", F.least(F.size("w"), F.lit(window)))
    at = F.sequence(F.lit(1), F.size("w") - F.col("width") + 1)
    spread = w.select("item_id", "w", "width", F.explode(at).alias("i"))
    return spread.select("item_id", "width", F.slice("w", F.col("i"), F.col("width")).alias("words")).withColumn("h", F.xxhash64("words")).distinct()


def _probe(width: int) -> int:
    """Words of the runs by which windows of that width are found."""
    return min(PROBE, width)


def _joinable(found: DataFrame, rows: int, most: int) -> DataFrame:
    return F.broadcast(found) if rows <= most else found.hint("merge")


def _hits(docs: DataFrame, found: DataFrame, id_col: str, text_col: str, set_size: int) -> DataFrame:
    """(id, text_hash, begin, end, item_id) of the places in documents that are windows of an item."""
    widths = sorted(r[0] for r in found.select("width").distinct().collect())  # at most ``window`` numbers

    def runs_in(words: Column, n: int, step: int = 1) -> Column:
        """(width, i, run): the runs of the probe's length, by steps, for windows of n words."""
        starts = F.when(F.size(words) >= n, _starts(words, _probe(n), step)).otherwise(F.array().cast("array<int>"))  # fewer words hold no window
        return F.transform(starts, lambda i: F.struct(F.lit(n).alias("width"), i.alias("i"), _run_hash(words, i, _probe(n)).alias("run")))

    runs = [found.where(F.col("width") == n).select(F.explode(runs_in(F.col("words"), n)).alias("p")).select("p.width", "p.run") for n in widths]
    base = docs.select(F.col(id_col).alias("id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("text_hash"), words_of(F.col(text_col)).alias("w"))
    if not runs:
        return base.where("false").select("id", "text_hash", F.lit(0).alias("begin"), F.lit(0).alias("end"), F.lit("").alias("item_id"))
    anchors = runs[0]
    for r in runs[1:]:
        anchors = anchors.unionByName(r)
    anchors = stored(anchors.distinct())
    # Every occurrence of a window holds a run that starts at a multiple of the stride whole.
    sampled = F.concat(*(runs_in(F.col("w"), n, n - _probe(n) + 1) for n in widths))
    near = base.select("id", "text_hash", "w", F.explode(sampled).alias("p")).select("id", "text_hash", "w", "p.*")
    near = near.join(_joinable(anchors, anchors.count(), set_size * WINDOW), ["width", "run"], "left_semi")
    slack = F.col("width") - F.least(F.lit(PROBE), F.col("width"))
    around = F.sequence(F.greatest(F.lit(1), F.col("i") - slack), F.least(F.col("i"), F.size("w") - F.col("width") + 1))
    formed = near.select("id", "text_hash", "width", F.explode(F.transform(around, lambda k: F.struct(k.alias("begin"), F.slice("w", k, F.col("width")).alias("words")))).alias("v"))
    formed = formed.select("id", "text_hash", "width", "v.*").withColumn("h", F.xxhash64("words"))
    there = found.select("h", "width", F.col("words").alias("item_words"), "item_id")
    met = formed.join(_joinable(there, there.count(), set_size), ["h", "width"]).where(F.col("words") == F.col("item_words"))
    return met.select("id", "text_hash", "begin", (F.col("begin") + F.col("width")).alias("end"), "item_id")


def overlaps(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, set_size: int = SET_SIZE) -> DataFrame:
    """By (id, text_hash) of the rows with a hit their spans of hit words (begin, end; from 1, end excluded) and item_ids.

    Items with a null or empty text, and items that are there twice, add nothing. Null ids are ids like others.
    """
    found = stored(windows(items, item_col, item_text_col, window))
    hits = _hits(docs, found, id_col, text_col, set_size)
    # First the places and items by themselves: a document's repeated windows meet before its lists are made.
    by_key = hits.distinct().groupBy("id", "text_hash").agg(F.collect_set(F.struct("begin", "end")).alias("places"), F.collect_set("item_id").alias("item_ids"))
    # Overlapping places become one span.
    return by_key.withColumn("places", F.array_sort("places")).select("id", "text_hash", _merged(F.col("places")).alias("spans"), F.array_sort("item_ids").alias("item_ids"))


def _n_hit() -> Column:
    return F.coalesce(F.aggregate("spans", F.lit(0), lambda a, s: a + s["end"] - s["begin"]), F.lit(0)).cast("long")


def _contaminated() -> Column:
    return (F.col("n_hit") > 0) & (F.col("n_hit") * WORDS_PER_HIT >= F.col("n_words"))


def _merged(places: Column) -> Column:
    """Sorted (begin, end) pairs with those that touch or overlap put together."""
    kind = "array<struct<begin:int,end:int>>"

    def add(done: Column, p: Column) -> Column:
        last = F.element_at(done, -1)
        joined = F.concat(F.slice(done, 1, F.size(done) - 1), F.array(F.struct(last["begin"].alias("begin"), F.greatest(last["end"], p["end"]).alias("end"))))
        fresh = F.concat(done, F.array(F.struct(p["begin"].alias("begin"), p["end"].alias("end"))))
        return F.when((F.size(done) > 0) & (F.get(done, F.size(done) - 1)["end"] >= p["begin"]), joined).otherwise(fresh).cast(kind)

    return F.aggregate(places, F.array().cast(kind), add)


def measure(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, set_size: int = SET_SIZE) -> DataFrame:
    """One row per input row: ``id_col``, n_words, n_hit, n_items, item_ids, contaminated and spans.

    Null and empty texts have no words and are never contaminated. A document is contaminated if a
    word of it is hit and hit words times 20 reach its words. Repeated rows give repeated rows; an empty table
    on either side is fine. Texts are read whole, and columns of the input that are not named here may have any names.
    """
    found = overlaps(docs, items, id_col, text_col, item_col, item_text_col, window, set_size).select(F.col("id").alias("_id"), F.col("text_hash").alias("_hash"), "spans", "item_ids")
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("text_hash"), F.size(words_of(F.col(text_col))).cast("long").alias("n_words"))
    joined = rows.join(found, F.col("id").eqNullSafe(F.col("_id")) & (F.col("text_hash") == F.col("_hash")), "left")
    item_ids = F.coalesce("item_ids", F.array().cast("array<string>"))
    out = joined.select(F.col("id").alias(id_col), "n_words", _n_hit().alias("n_hit"), F.size(item_ids).cast("long").alias("n_items"), item_ids.alias("item_ids"), "spans")
    return out.select(id_col, "n_words", "n_hit", "n_items", "item_ids", _contaminated().alias("contaminated"), "spans")


def decontaminate(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", spans_only: bool = False, window: int = WINDOW) -> DataFrame:
    """``docs`` without the contaminated documents, or with ``spans_only`` all documents without the hit words.

    Documents with hits too few to be contaminated stay whole, unless spans go. A span goes from
    the first character of its first word to the last of its last word. Null and empty texts, and ids, stay as they are; rows
    with the same id and text share their fate; an empty table on either side is fine; columns may have any names, and texts any length.
    """
    i, h, bad, spans, parts, shift = free_names(docs, "_id", "_hash", "_bad", "_spans", "_parts", "_shift")
    words = F.size(words_of(F.col(text_col))).cast("long")
    text_hash = F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))
    found = stored(overlaps(docs, items, id_col, text_col, window=window).withColumn("n_hit", _n_hit()).select(F.col("id").alias(i), F.col("text_hash").alias(h), F.col("spans").alias(spans), F.col("n_hit").alias(bad)))
    here = F.col(id_col).eqNullSafe(F.col(i)) & (text_hash == F.col(h))
    if not spans_only:
        few = found.drop(spans)
        condition = here & (F.col(bad) > 0) & (F.col(bad) * WORDS_PER_HIT >= words)
        return docs.join(_joinable(few, few.count(), SET_SIZE), condition, "left_anti")
    word, gap = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    # Words and gaps alternate, so word k is part 2k - 1, or 2k if the text begins with a gap.
    cut = F.filter(parts, lambda x, k: ~F.exists(spans, lambda s: (k + 1 >= s["begin"] * 2 + F.col(shift)) & (k + 1 <= (s["end"] - 1) * 2 + F.col(shift))))
    joined = docs.join(_joinable(found, found.count(), SET_SIZE), here, "left")
    joined = joined.withColumn(parts, F.regexp_extract_all(F.col(text_col), F.lit(f"({word}|{gap})"), 1)).withColumn(shift, F.when(F.col(text_col).rlike(f"^{gap}"), 0).otherwise(-1))
    out = {c: F.col(c) for c in docs.columns} | {text_col: F.when(F.col(spans).isNull(), F.col(text_col)).otherwise(F.array_join(cut, ""))}
    return joined.select(*(v.alias(c) for c, v in out.items()))
