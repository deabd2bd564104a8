"""Benchmark passages found in documents by a prefix-filtered set join.

An item's windows of consecutive words are sets to be contained whole. Words
are ordered by their frequency in the documents, rarest first; to hold a window
a document must hold its rarest word, so only that word (the necessary prefix)
is joined. A match fixes where the window would have to lie: the place bound
drops what would begin before the text or end after it, and the second rarest
word must stand at its own distance. What is left is compared word by word.

Windows of up to BLOCK_WORDS words are broadcast, and documents pass by them
once. More windows are met by shuffles, once as well: places of anchor words,
then the documents of the places that the bound leaves. Only built-in DataFrame
functions are used.

Edge cases: null and empty texts have no words; items without words have no
window; items shorter than a window are one window; equal windows of several
items count for each; an item without an id hits words but can't be listed;
documents with equal ids and equal texts have equal results, equal ids with
different texts are told apart by a hash of the text; an empty table of either
side gives no hits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.llm import joins, scratch

WIDTH = 10
#: Words of windows that are broadcast: with 32 bytes a word, 128 MB.
BLOCK_WORDS = 4_000_000

# ASCII characters that cut words, on lower-cased and on any text.
CUT = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
CUT_ANY_CASE = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words(text: Column) -> Column:
    """The words of a text, A-Z lower-cased."""
    ascii_only = F.octet_length(text) == F.char_length(text)
    low = F.when(ascii_only, F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))
    return F.filter(F.split(low, CUT, -1), lambda w: w != "")


def n_words(text: Column) -> Column:
    """How many words a text has; only the pieces at its ends can be empty."""
    pieces = F.split(text, CUT_ANY_CASE, -1)
    empty = (F.get(pieces, F.lit(0)) == "").cast("long") + (F.element_at(pieces, -1) == "").cast("long")
    return F.greatest(F.size(pieces) - empty, F.lit(0)).cast("long")


def windows(items: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """Distinct windows: key, words (array), items (array of ids as strings)."""
    w = items.select(F.col(id_col).cast("string").alias("item"), words(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("w")).filter("size(w) > 0")
    last = F.greatest(F.size("w") - width, F.lit(0))
    each = w.select("item", F.explode(F.transform(F.sequence(F.lit(0), last), lambda i: F.slice("w", i + 1, F.lit(width)))).alias("words"))
    return each.groupBy("words").agg(F.collect_set("item").alias("items"))


def frequencies(docs: DataFrame, vocabulary: DataFrame, light: bool) -> DataFrame:
    """How often each word of the vocabulary stands in the documents."""
    stood = docs.select(F.explode_outer(words(F.col("text"))).alias("word"))
    if light:
        return stood.join(F.broadcast(vocabulary), "word").groupBy("word").agg(F.count(F.lit(1)).alias("freq"))
    return stood.groupBy("word").agg(F.count(F.lit(1)).alias("freq")).join(vocabulary, "word", "left_semi")


def anchored(found: DataFrame, frequency: DataFrame) -> DataFrame:
    """Windows with their rarest word, its place, and the second rarest with its place."""
    at = found.select("key", "words", "items", F.posexplode("words").alias("place", "word"))
    ranked = at.join(frequency, "word", "left").withColumn("freq", F.coalesce("freq", F.lit(0)))
    order = F.struct("freq", "word", "place")
    rare = ranked.groupBy("key", "words", "items").agg(F.slice(F.sort_array(F.collect_list(order)), 1, 2).alias("rare"))  # a window's words
    second = F.coalesce(F.get("rare", F.lit(1)), F.get("rare", F.lit(0)))
    return rare.filter(F.get("rare", F.lit(0))["freq"] > 0).select(
        "key", "words", "items", F.size("words").alias("n"), F.get("rare", F.lit(0))["word"].alias("anchor"), F.get("rare", F.lit(0))["place"].alias("anchor_at"),
        second["word"].alias("second"), second["place"].alias("second_at"),
    )


def _held(first: Column) -> Column:
    """Whether a window stands at ``first`` in ``w``: place, second rarest word and all words, in that order."""
    inside = (first >= 0) & (first + F.col("n") <= F.size("w"))
    near = F.when(inside, F.get("w", first + F.col("second_at")) == F.col("second"))
    return F.when(near, F.slice("w", first + 1, F.col("n")) == F.col("words"))


def hits(docs: DataFrame, anchors: DataFrame) -> DataFrame:
    """Places of windows that are broadcast: doc_id, mark, first, ends, items."""
    # outer: else the words were split once more to drop empty texts
    at = docs.select("doc_id", "mark", words(F.col("text")).alias("w")).select("doc_id", "mark", "w", F.posexplode_outer("w").alias("place", "word"))
    met = at.join(F.broadcast(anchors), F.col("word") == F.col("anchor"))
    first = F.col("place") - F.col("anchor_at")
    return met.filter(_held(first)).select("doc_id", "mark", first.alias("first"), (first + F.col("n")).alias("ends"), "items")


def hits_by_shuffle(docs: DataFrame, anchors: DataFrame) -> DataFrame:
    """The same for any number of windows: only places of anchors move, then the texts that hold some."""
    split = docs.select("doc_id", "mark", words(F.col("text")).alias("w"))
    at = split.select("doc_id", "mark", F.size("w").alias("size"), F.posexplode("w").alias("place", "word"))
    light = anchors.select("key", "n", "anchor", "anchor_at")
    first = F.col("place") - F.col("anchor_at")
    near = at.join(light, F.col("word") == F.col("anchor")).filter((first >= 0) & (first + F.col("n") <= F.col("size")))
    near = scratch.cut(near.select(F.col("doc_id").alias("at_id"), F.col("mark").alias("at_mark"), first.alias("first"), F.col("key").alias("at_key")), "near")
    texts = split.dropDuplicates(["doc_id", "mark"]).join(near, F.col("doc_id").eqNullSafe(F.col("at_id")) & (F.col("mark") == F.col("at_mark")))
    met = texts.join(anchors, F.col("at_key") == F.col("key"))
    return met.filter(_held(F.col("first"))).select("doc_id", "mark", "first", (F.col("first") + F.col("n")).alias("ends"), "items")


def covered(spans: Column) -> Column:
    """Words inside a sorted array of (first, ends)."""
    start = F.struct(F.lit(0).alias("n"), F.lit(0).alias("upto"))

    def step(a: Column, s: Column) -> Column:
        more = F.greatest(s["ends"] - F.greatest(a["upto"], s["first"]), F.lit(0))
        return F.struct((a["n"] + more).alias("n"), F.greatest(a["upto"], s["ends"]).alias("upto"))

    return F.aggregate(spans, start, step, lambda a: a["n"])


def places(rows: DataFrame, items: DataFrame, item_col: str, item_text_col: str, width: int, block_words: int) -> DataFrame:
    """Per document (doc_id, mark) with hits: spans and item_ids, both sorted."""
    size = items.agg(F.coalesce(F.sum(F.octet_length(F.col(item_text_col).cast("string"))), F.lit(0))).first()[0]
    found = scratch.cut(windows(items, item_col, item_text_col, width).withColumn("key", F.xxhash64("words")), "windows", size)
    total = found.agg(F.coalesce(F.sum(F.size("words") + F.size("items")), F.lit(0))).first()[0]
    light = total <= block_words
    # as many words as there are in the windows, at most
    vocabulary = found.select(F.explode("words").alias("word")).distinct()
    frequency = scratch.cut(frequencies(rows, vocabulary, light), "frequency", total)
    anchors = scratch.cut(anchored(found, F.broadcast(frequency) if light else frequency), "anchors", size)
    met = hits(rows, anchors) if light else hits_by_shuffle(rows, anchors)
    return met.groupBy("doc_id", "mark").agg(
        F.sort_array(F.collect_set(F.struct("first", "ends"))).alias("spans"), F.sort_array(F.array_distinct(F.flatten(F.collect_set("items")))).alias("item_ids"),
    )


def source(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("mark"), text.alias("text"))


@scratch.tidied
def decontaminate(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", width: int = WIDTH, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Per row of ``docs``: doc_id, mark, n_words, n_hit, item_ids (sorted), spans (sorted), contaminated.

    ``mark`` is a hash of the text; ``spans`` are the places (first, ends) of
    the windows found, in words.
    """
    rows = source(docs, id_col, text_col)
    per = places(rows, items, item_col, item_text_col, width, block_words)
    counted = rows.select("doc_id", "mark", n_words(F.col("text")).alias("n_words"))
    joined = joins.match(counted, per, ["doc_id", "mark"], "left").withColumn("item_ids", F.coalesce("item_ids", F.array().cast("array<string>")))
    n_hit = F.coalesce(covered(F.col("spans")), F.lit(0)).cast("long")
    return joined.select("doc_id", "mark", "n_words", n_hit.alias("n_hit"), "item_ids", "spans", (n_hit > 0).alias("contaminated"))


@scratch.tidied
def keep_clean(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", width: int = WIDTH, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The rows of ``docs``, all columns, in which no window stands."""
    per = places(source(docs, id_col, text_col), items, item_col, item_text_col, width, block_words)
    id_, mark_ = joins.spare(docs.columns, "_doc_id", "_mark")
    dirty = scratch.cut(per.select(F.col("doc_id").alias(id_), F.col("mark").alias(mark_)), "dirty")
    mark = F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit("")))
    return docs.join(dirty, F.col(id_col).eqNullSafe(F.col(id_)) & (mark == F.col(mark_)), "left_anti")
