"""Mixing sources to target weights.

Each source's words stand in one line, document after document, and are packed
into blocks of fixed length. Output shards have a fixed number of slots; for
each shard the number of slots of every source is drawn (multinomial over the
sources' shares). Draws beyond what a source's target needs are void, and
further shards of as many slots take what the draws left over, so that the
totals meet the targets to the word. A source's slots, in the order of the
shards, run through pseudorandom permutations of its blocks' indexes, keyed by
source, turn and seed, a new one each time all blocks were used; slots and
blocks are joined by index. Only built-in DataFrame functions are used.

Targets: sources weigh 1, 2, 3, repeating, in code-point order with null last;
they share all words; no target is above ``most`` times its source's size, and
what lies above is shared again by weight.

Edge cases: null and white-space texts have size 0 and nothing is taken from
them; a null source is a source of its own; repeated rows are documents of
their own; sources without words have target 0; an empty table gives an empty
result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annoprop.llm import joins, scratch

BLOCK_WORDS = 1024
SLOTS_PER_SHARD = 4096
#: A source's line is cut into parts of about so many documents, up to a number of parts beyond which they grow.
PART_ROWS = 1_000
MOST_PARTS = 100_000
#: Cells that cut the line of all slots for the look-up of a draw.
CELLS = 4096
#: Rounds of a permutation.
ROUNDS = 40

SPACE, WORD = "[ \\t\\n\\x0B\\f\\r]", "[^ \\t\\n\\x0B\\f\\r]+"


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, most: int = 3) -> DataFrame:
    """``sizes`` (source, source_size; one row a source) with weight and target."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weighed = sizes.withColumn("weight", ((F.row_number().over(by_name) - 1) % 3 + 1).cast("double"))
    # sources meet their bound in the order of bound / weight
    by_bound = Window.orderBy(F.col("bound") / F.col("weight"), "weight", F.col("source").asc_nulls_last())
    before = by_bound.rowsBetween(Window.unboundedPreceding, -1)
    after = by_bound.rowsBetween(0, Window.unboundedFollowing)
    ranked = weighed.withColumn("bound", F.lit(float(most)) * F.col("source_size")).select(
        "*",
        F.sum("source_size").over(Window.partitionBy()).cast("double").alias("all"),
        F.coalesce(F.sum("bound").over(before), F.lit(0.0)).alias("bound_before"),
        F.sum("weight").over(after).alias("weight_after"),
        F.row_number().over(by_bound).alias("place"),
    )
    level = (F.col("all") - F.col("bound_before")) / F.col("weight_after")
    tried = ranked.withColumn("level", level).withColumn("open", F.col("bound") >= F.col("level") * F.col("weight"))
    first = F.min(F.when(F.col("open"), F.struct("place", "level"))).over(Window.partitionBy())
    levelled = tried.withColumn("chosen", first["level"])
    share = F.coalesce(F.least(F.col("bound"), F.col("chosen") * F.col("weight")), F.col("bound"))
    return levelled.select("source", "source_size", F.when(F.col("source_size") > 0, share).otherwise(F.lit(0.0)).alias("target"))


def permuted(i: Column, n: Column, seed: Column) -> Column:
    """Where a pseudorandom permutation of 0..n-1, keyed by ``seed``, sends ``i``.

    Swap-or-not: in each round a key pairs the indexes off, and a hash of the
    pair says whether it swaps. That permutes a range of any length.
    """

    def turned(x: Column, r: Column) -> Column:
        other = F.pmod(F.pmod(F.xxhash64(seed, r), n) - x, n)
        swaps = F.xxhash64(seed, r, F.greatest(x, other)).bitwiseAND(F.lit(1)) == 1
        return F.when(swaps, other).otherwise(x)

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), i.cast("long"), turned)


def numbered(rows: DataFrame) -> DataFrame:
    """``rows`` with ``at``, the words before each in its source's line."""
    n = rows.count()
    parts = rows.withColumn("part", F.pmod(F.xxhash64("doc_id", "size", "mark"), F.lit(min(n // PART_ROWS, MOST_PARTS) + 1)))
    of_part = parts.groupBy("source", "part").agg(F.sum("size").alias("part_size"))
    ahead = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    of_part = of_part.select("source", "part", F.coalesce(F.sum("part_size").over(ahead), F.lit(0)).alias("part_at"))
    inside = Window.partitionBy("source", "part").orderBy("doc_id", "size", "mark").rowsBetween(Window.unboundedPreceding, -1)
    placed = parts.withColumn("in_part", F.coalesce(F.sum("size").over(inside), F.lit(0)))
    return joins.match(placed, of_part, ["source", "part"]).withColumn("at", F.col("in_part") + F.col("part_at"))


def drawn(plan: DataFrame, seed: int) -> DataFrame:
    """Slots of each source in each output shard: source, shard, first, n.

    ``plan`` has source and slots (how many the target needs).
    """
    spark = plan.sparkSession
    line = Window.orderBy(F.col("source").asc_nulls_last())
    plan = plan.withColumn("hi", F.sum("slots").over(line)).withColumn("lo", F.col("hi") - F.col("slots"))
    total = plan.agg(F.coalesce(F.sum("slots"), F.lit(0))).first()[0]
    width = total // CELLS + 1
    cells = plan.filter("slots > 0").withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    shard = F.floor(F.col("id") / SLOTS_PER_SHARD)
    draws = spark.range(total).select(shard.alias("shard"), F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(max(total, 1))).alias("u")).withColumn("cell", F.floor(F.col("u") / width))
    counts = draws.join(cells, "cell").filter((F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).groupBy("source", "slots", "shard").agg(F.count(F.lit(1)).alias("n"))
    so_far = Window.partitionBy("source").orderBy("shard")
    kept = counts.withColumn("upto", F.sum("n").over(so_far)).withColumn("first", F.col("upto") - F.col("n")).filter("first < slots").select("source", "shard", "first", F.least("n", F.col("slots") - F.col("first")).alias("n"))
    # what the draws left over stands in one line, which shards after the last cut
    got = kept.groupBy("source").agg(F.sum("n").alias("got"))
    left = joins.match(plan.select("source", "slots"), got, ["source"], "left").withColumn("got", F.coalesce("got", F.lit(0)))
    left = left.withColumn("n", F.col("slots") - F.col("got")).withColumn("end", F.sum("n").over(line)).filter("n > 0").withColumn("begin", F.col("end") - F.col("n"))
    left = left.withColumn("k", F.explode(F.sequence(F.floor(F.col("begin") / SLOTS_PER_SHARD), F.floor((F.col("end") - 1) / SLOTS_PER_SHARD))))
    lo, hi = F.greatest("begin", F.col("k") * SLOTS_PER_SHARD), F.least("end", (F.col("k") + 1) * SLOTS_PER_SHARD)
    drawn_shards = -(-total // SLOTS_PER_SHARD)
    return kept.unionByName(left.select("source", (F.col("k") + drawn_shards).alias("shard"), (F.col("got") + lo - F.col("begin")).alias("first"), (hi - lo).alias("n")))


def slots(plan: DataFrame, seed: int, block: int = BLOCK_WORDS) -> DataFrame:
    """One row per slot: shard, source, turn, block index and words taken of it."""
    per = drawn(plan, seed)
    rows = per.withColumn("slot", F.explode(F.sequence(F.col("first"), F.col("first") + F.col("n") - 1))).select("source", "shard", "slot")
    j = joins.match(rows, plan, ["source"])
    turn = F.floor(F.col("slot") / F.col("blocks"))
    i = F.col("slot") - turn * F.col("blocks")
    last = turn == F.col("turns")
    n = F.when(last, F.col("whole")).otherwise(F.col("blocks"))
    # in the turn that isn't full the short block comes last
    short = last & (i >= F.col("whole"))
    at = F.when(short, F.col("whole")).otherwise(permuted(i, F.greatest(n, F.lit(1)), F.xxhash64("source", turn, F.lit(seed))))
    take = F.when(last, F.least(F.lit(block), F.col("rest") - i * block)).otherwise(F.lit(block))
    return j.select("source", "shard", "slot", turn.alias("turn"), at.alias("block"), take.cast("long").alias("take"))


def sized_rows(docs: DataFrame, row: Column, id_col: str, text_col: str, source_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    sized = docs.select(
        F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), words(text).alias("size"),
        F.xxhash64(text).alias("mark"), row.alias("row"),
    )
    return scratch.cut(sized, "sized")


def goals_of(sized: DataFrame, most: int) -> DataFrame:
    return scratch.cut(targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), most), "goals", 0)


def pieces_taken(sized: DataFrame, goals: DataFrame, block: int, seed: int) -> DataFrame:
    """What each slot takes of each document: row, size, turn, and the words from ``begin`` up to ``end``."""
    words_due = F.round("target").cast("long")
    plan = goals.filter("source_size > 0").withColumn("due", words_due).select(
        "source",
        F.ceil(F.col("source_size") / block).alias("blocks"), F.floor(F.col("source_size") / block).alias("whole"),
        F.floor(F.col("due") / F.col("source_size")).alias("turns"), F.pmod("due", "source_size").alias("rest"),
    ).withColumn("slots", F.col("turns") * F.col("blocks") + F.ceil(F.col("rest") / block))
    taken_blocks = slots(plan, seed, block)
    placed = numbered(sized.filter("size > 0"))
    ends = F.col("at") + F.col("size")
    pieces = placed.select("row", "size", "source", "at", F.explode(F.sequence(F.floor(F.col("at") / block), F.floor((ends - 1) / block))).alias("block"))
    met = joins.match(pieces, taken_blocks, ["source", "block"])
    begin = F.greatest(F.col("block") * block - F.col("at"), F.lit(0))
    end = F.least(F.col("block") * block + F.col("take") - F.col("at"), F.col("size"))
    return met.select("row", "size", "turn", begin.alias("begin"), end.alias("end")).filter("begin < end")


@scratch.tidied
def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block: int = BLOCK_WORDS, most: int = 3, seed: int = 7) -> DataFrame:
    """One row per document: doc_id, mark, size, source, source_size, target, taken.

    ``mark`` is a hash of the text. ``taken`` counts the words of the document
    in all slots. Slots themselves come from :func:`slots`.
    """
    sized = sized_rows(docs, F.monotonically_increasing_id(), id_col, text_col, source_col)
    goals = goals_of(sized, most)
    taken = pieces_taken(sized, goals, block, seed).groupBy("row").agg(F.sum(F.col("end") - F.col("begin")).alias("taken"))
    return joins.match(sized.join(taken, "row", "left"), goals, ["source"]).select(
        "doc_id", "mark", "size", "source", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"),
    )


@scratch.tidied
def mixed_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block: int = BLOCK_WORDS, most: int = 3, seed: int = 7) -> DataFrame:
    """What the mix takes of the rows of ``docs``, all columns, to the word.

    In each turn of its source, a document comes whole if all its words are
    taken, else as the passages taken: words of blocks that follow each other
    are one passage, with the white space between them. Other columns are the
    document's. So the words of a source's rows make up its target.
    """
    row_, spans_, size_, texts_ = joins.spare(docs.columns, "_row", "_spans", "_size", "_texts")
    kept = scratch.cut(docs.withColumn(row_, F.monotonically_increasing_id()), "kept")
    sized = sized_rows(kept, F.col(row_), id_col, text_col, source_col)
    pieces = pieces_taken(sized, goals_of(sized, most), block, seed)
    line = Window.partitionBy("row", "turn").orderBy("begin")
    apart = F.coalesce((F.lag("end").over(line) != F.col("begin")).cast("int"), F.lit(1))
    passages = pieces.withColumn("apart", apart).withColumn("passage", F.sum("apart").over(line))
    passages = passages.groupBy("row", "size", "turn", "passage").agg(F.min("begin").cast("int").alias("begin"), F.max("end").cast("int").alias("end"))
    spans = passages.groupBy(F.col("row").alias(row_), F.col("size").alias(size_)).agg(F.collect_list(F.struct("begin", "end")).alias(spans_))
    spans = scratch.cut(spans, "spans")

    text = F.col(text_col).cast("string")

    def whole(s: Column) -> Column:
        return s["end"] - s["begin"] == F.col(size_)

    def passage(found: Column, s: Column) -> Column:
        return F.regexp_replace(F.array_join(F.slice(found, s["begin"] + 1, s["end"] - s["begin"]), ""), f"^{SPACE}+", "")

    # the words of a text are found once, whatever the number of its passages
    found = F.when(F.exists(spans_, lambda s: ~whole(s)), F.regexp_extract_all(text, F.lit(f"{SPACE}*{WORD}"), F.lit(0)))
    texts = F.transform(F.array(found), lambda w: F.transform(spans_, lambda s: F.when(whole(s), text).otherwise(passage(w, s))))[0]
    rows = kept.join(spans, row_).withColumn(texts_, F.explode(texts))
    return rows.withColumn(text_col, F.col(texts_).cast(docs.schema[text_col].dataType)).select(*[F.col(f"`{c}`") for c in docs.columns])
