"""Balanced label propagation over documents linked by equal texts.

Every document starts in a pseudorandom shard. Groups that take up a good part
of a quota are placed first, the largest first: whole where one fits, else over
the fewest shards. Then, in each round, a group's members move to the shard
that holds most of them. Shards exchange members without using room, and room
is used to the last slot, whether it was free or is left in the same round.
Rounds work on one row per group and shard, however many copies a group has.
Each move lowers the number of cut links, so rounds end, and they go on until
nothing moves. Groups that are still cut then are laid one after another into
the room that is left, where at most one is cut for each border between two
shards; those few are placed like the large ones. At last documents without
links fill each shard up to its quota. Quotas differ by one at most, so the
``rows`` law holds exactly.

Edge cases: a null text counts no bytes and is grouped with empty texts; null
ids are allowed; repeated rows are copies like any other and each has a slot;
fewer documents than shards leave shards empty; an empty table gives an empty
result.
"""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annoprop.llm import scratch

N_SHARDS = 16
#: Groups of at least this part of a quota are placed by the driver, so that many for each shard at most.
LARGE = 64
#: Rows are numbered in parts of about so many, up to a number of parts beyond which they grow.
PART_ROWS = 1_000
MOST_PARTS = 100_000


def numbered(rows: DataFrame, keys: list[str], order: list[str], name: str, total: int) -> DataFrame:
    """Add ``name``: places 0, 1, 2 ... without gaps inside each key.

    Rows of a key are cut into parts by a hash; parts are counted and numbered
    by themselves, so that no key has to fit into one task.
    """
    parts = rows.withColumn("_part", F.pmod(F.xxhash64(*order), F.lit(min(total // PART_ROWS, MOST_PARTS) + 1)))
    sizes = parts.groupBy(*keys, "_part").agg(F.count(F.lit(1)).alias("_n"))
    ahead = Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select(*keys, "_part", F.coalesce(F.sum("_n").over(ahead), F.lit(0)).alias("_start"))
    inside = Window.partitionBy(*keys, "_part").orderBy(*order)
    placed = parts.withColumn("_at", F.row_number().over(inside) - 1)
    return placed.join(starts, [*keys, "_part"]).withColumn(name, (F.col("_start") + F.col("_at")).cast("long")).drop("_part", "_start", "_at")


def rows_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, size, crc and the group's key (two hashes and a length of the text)."""
    text = F.col(text_col).cast("string")
    seen = F.coalesce(text, F.lit(""))
    raw = seen.cast("binary")
    return docs.select(
        F.col(id_col).alias("doc_id"), (F.octet_length(seen) + 1).cast("long").alias("size"), F.crc32(raw).alias("text_crc32"),
        F.xxhash64(seen).alias("h"),
    )


def quotas(total: int, n: int) -> list[int]:
    return [total // n + (i < total % n) for i in range(n)]


def spread(values: list[int]) -> Column:
    return F.array(*[F.lit(int(v)).cast("long") for v in values])


def cycle(edges: dict[tuple[int, int], int]) -> list[tuple[int, int]]:
    """Edges of one directed cycle; none when there is no cycle."""
    after = defaultdict(list)
    for i, j in sorted(edges):
        after[i].append(j)
    done: set[int] = set()

    def walk(path: list[int]) -> list[int]:
        for j in after[path[-1]]:
            if j in path:
                return [*path[path.index(j):], j]
            if j not in done and (found := walk([*path, j])):
                return found
        done.add(path[-1])
        return []

    for i in list(after):
        if i not in done and (found := walk([i])):
            return list(zip(found, found[1:]))
    return []


def admitted(asked: dict[tuple[int, int], int], free: list[int]) -> dict[tuple[int, int], int]:
    """How many of the members that ask to go from one shard to another may do so.

    Exchanges along cycles come first, as they need no room; then room is
    given out, and what leaves a shard is room there.
    """
    left, free, go = dict(asked), list(free), defaultdict(int)
    while ring := cycle(left):
        n = min(left[e] for e in ring)
        for e in ring:
            go[e] += n
            left[e] -= n
        left = {e: x for e, x in left.items() if x}
    while some := [e for e, x in left.items() if x and free[e[1]] > 0]:
        for i, j in some:
            n = max(0, min(left[i, j], free[j]))
            go[i, j] += n
            left[i, j] -= n
            free[j] -= n
            free[i] += n
    return {e: n for e, n in go.items() if n}


def lined(cells: DataFrame, keys: list[str]) -> DataFrame:
    """``cells`` with lo and hi: each key's members stand in one line, in the order of a hash.

    Running sums are made in parts, so that no key has to fit into one task.
    """
    cut = cells.withColumn("part", F.pmod(F.xxhash64("h", "crc"), F.lit(min(cells.count() // PART_ROWS, MOST_PARTS) + 1)))
    sums = cut.groupBy(*keys, "part").agg(F.sum("n").alias("of_part"))
    ahead = Window.partitionBy(*keys).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*keys, "part", F.coalesce(F.sum("of_part").over(ahead), F.lit(0)).alias("begin"))
    line = Window.partitionBy(*keys, "part").orderBy("h", "crc")
    cut = cut.withColumn("upto_here", F.sum("n").over(line)).join(sums, [*keys, "part"])
    return cut.withColumn("hi", F.col("begin") + F.col("upto_here")).withColumn("lo", F.col("hi") - F.col("n")).drop("part", "begin", "upto_here")


def into(pieces: DataFrame, room: list[int]) -> DataFrame:
    """Where members from place ``from`` to ``upto`` go when the shards' rooms stand in one line."""
    ends = [sum(room[: i + 1]) for i in range(len(room))]
    cut = F.array(*[F.struct(F.lit(i).cast("int").alias("shard"), (F.least(F.col("upto"), F.lit(e)) - F.greatest(F.col("from"), F.lit(e - r))).cast("long").alias("n")) for i, (e, r) in enumerate(zip(ends, room))])
    return pieces.select("h", "crc", F.inline(cut)).filter("n > 0")


def summed(cells: DataFrame, rows: int) -> DataFrame:
    """Cells with one row for each group and shard; ``rows`` are there at most."""
    return scratch.cut(cells.groupBy("h", "crc", "shard").agg(F.sum("n").alias("n")), "cells", rows)


def round_of(cells: DataFrame, quota: list[int], load: list[int], turn: int) -> tuple[DataFrame, list[int]] | None:
    """Cells and loads after one round of moves; None when nothing moves.

    ``cells``: h, crc, shard, n (members of the group there).
    """
    n_shards = len(quota)
    # of shards that hold equally many, another may win in each round, so that members go both ways
    rank = F.struct("n", F.xxhash64("h", "crc", "shard", F.lit(turn)), "shard")
    count = cells.count()
    wished = scratch.cut(cells.withColumn("to", F.max(rank).over(Window.partitionBy("h", "crc"))["shard"]), "wished", count)
    asked = wished.filter("to != shard").groupBy("shard", "to").agg(F.sum("n").alias("n")).collect()
    go = admitted({(r["shard"], r["to"]): r["n"] for r in asked}, [q - x for q, x in zip(quota, load)])
    if not go:
        return None
    limits = spread([go.get((i, j), 0) for i in range(n_shards) for j in range(n_shards)])
    limited = wished.withColumn("limit", F.element_at(limits, F.col("shard") * n_shards + F.col("to") + 1))
    line = lined(limited.filter("limit > 0"), ["shard", "to"]).withColumn("moved", F.greatest(F.least("hi", "limit") - F.col("lo"), F.lit(0)))
    stays = limited.filter("limit = 0").select("h", "crc", "shard", "n").unionByName(line.select("h", "crc", "shard", (F.col("n") - F.col("moved")).alias("n")))
    goes = line.select("h", "crc", F.col("to").alias("shard"), F.col("moved").alias("n"))
    for (i, j), n in go.items():
        load = [x - n * (k == i) + n * (k == j) for k, x in enumerate(load)]
    return summed(stays.unionByName(goes).filter("n > 0"), 2 * count), load


def loads(cells: DataFrame, n_shards: int) -> list[int]:
    got = {r["shard"]: r["n"] for r in cells.groupBy("shard").agg(F.sum("n").alias("n")).collect()}
    return [got.get(i, 0) for i in range(n_shards)]


def propagate(cells: DataFrame, quota: list[int]) -> DataFrame:
    """Cells after the last round that moved anything."""
    load, turn = loads(cells, len(quota)), 0
    while after := round_of(cells, quota, load, turn):
        (cells, load), turn = after, turn + 1
    return cells


def pack(groups: list[tuple[int, int, int]], room: list[int]) -> list[tuple[int, int, int, int]]:
    """(h, crc, shard, n) for groups of (h, crc, n): the largest first, each whole where it fits closest, else over the fewest shards."""
    room, out = list(room), []
    for h, crc, n in sorted(groups, key=lambda g: (-g[2], g)):
        while n:
            fits = [i for i, r in enumerate(room) if r >= n]
            i = min(fits, key=lambda i: room[i]) if fits else max(range(len(room)), key=lambda i: room[i])
            out.append((h, crc, i, min(n, room[i])))
            n, room[i] = n - out[-1][3], room[i] - out[-1][3]
    return out


def settle(cells: DataFrame, quota: list[int]) -> DataFrame:
    """Groups that lie in several shards are placed anew in the room that the others leave."""
    group = Window.partitionBy("h", "crc")
    count = cells.count()
    seen = scratch.cut(cells.withColumn("all", F.sum("n").over(group)).withColumn("parts", F.count("n").over(group)), "seen", count)
    whole, parted = seen.filter("parts = 1").select("h", "crc", "shard", "n"), seen.filter("parts > 1")
    room = [q - x for q, x in zip(quota, loads(whole, len(quota)))]
    if parted.count() > LARGE * len(quota):
        line = lined(parted.select("h", "crc", F.col("all").alias("n"), F.lit(1).alias("one")).distinct(), ["one"])
        laid = into(line.withColumnsRenamed({"lo": "from", "hi": "upto"}), room)
        return settle(summed(whole.unionByName(laid), 2 * count), quota)
    before = [tuple(r) for r in parted.select("h", "crc", "shard", "n").collect()]
    after = pack([tuple(r) for r in parted.select("h", "crc", "all").distinct().collect()], room)
    if sum(n * n for *_, n in after) <= sum(n * n for *_, n in before):
        return cells
    return summed(whole.unionByName(cells.sparkSession.createDataFrame(after, whole.schema)), 2 * count)


@scratch.tidied
def shard(docs: DataFrame, n_shards: int = N_SHARDS, id_col: str = "doc_id", text_col: str = "text", seed: int = 11) -> DataFrame:
    """Per row of ``docs``: doc_id, size, text_crc32, law, shard, slot, grown_shard, copies, apart.

    ``copies`` rows have the same text, ``apart`` of them are in other shards:
    half the sum of ``apart`` is the number of links that the shards cut.
    """
    rows = scratch.cut(rows_of(docs, id_col, text_col), "rows").withColumn("crc", F.hash("text_crc32", "size"))
    total = rows.count()
    quota = quotas(total, n_shards)
    first = F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(n_shards)).cast("int")
    counted = rows.groupBy("h", "crc", first.alias("shard")).agg(F.count(F.lit(1)).alias("n"))
    linked = scratch.cut(counted.withColumn("all", F.sum("n").over(Window.partitionBy("h", "crc"))).filter("all > 1"), "linked", total)
    is_large = F.col("all") * LARGE >= max(quota)
    large = linked.filter(is_large).select("h", "crc", "all").distinct().collect()
    fixed = pack([tuple(r) for r in large], quota)
    small = linked.filter(~is_large).drop("all")
    rest = [q - sum(n for _, _, to, n in fixed if to == i) for i, q in enumerate(quota)]
    cells = propagate(small, rest)
    # random shards may begin above a quota; what is still over it moves before the rest is settled
    cells = settle(within(cells, rest), rest)
    if fixed:
        cells = cells.unionByName(docs.sparkSession.createDataFrame(fixed, cells.schema))
    load = loads(cells, n_shards)
    order = Window.partitionBy("h", "crc").orderBy("shard")
    ranges = cells.withColumn("hi", F.sum("n").over(order)).withColumn("lo", F.col("hi") - F.col("n"))
    groups = ranges.groupBy("h", "crc").agg(F.sort_array(F.collect_list(F.struct("lo", "hi", "shard"))).alias("ranges"))  # at most one for each shard
    # written, so that members of one text are dealt out again by their part
    placed = scratch.cut(rows.join(groups, ["h", "crc"], "left"), "placed", total)
    of_group = numbered(placed.filter("ranges is not null"), ["h", "crc"], ["doc_id"], "k", total)
    in_range = F.filter("ranges", lambda r: (F.col("k") >= r["lo"]) & (F.col("k") < r["hi"]))[0]
    copies = F.array_max("ranges.hi")
    of_group = of_group.select("doc_id", "size", "text_crc32", in_range["shard"].alias("shard"), copies.alias("copies"), (copies - in_range["hi"] + in_range["lo"]).alias("apart"))
    alone = numbered(placed.filter("ranges is null").withColumn("one", F.lit(1)), ["one"], ["doc_id", "h"], "k", total)
    ends, at = [], 0
    for q, x in zip(quota, load):
        at += q - x
        ends.append(at)
    nth = F.size(F.filter(spread(ends), lambda e: e <= F.col("k")))
    alone = alone.select("doc_id", "size", "text_crc32", nth.alias("shard"), F.lit(1).cast("long").alias("copies"), F.lit(0).cast("long").alias("apart"))
    sharded = scratch.cut(of_group.unionByName(alone), "sharded")
    return numbered(sharded, ["shard"], ["doc_id", "text_crc32"], "slot", total).select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), F.col("shard").cast("int").alias("shard"), "slot", F.lit(None).cast("int").alias("grown_shard"), "copies", "apart",
    )


def within(cells: DataFrame, quota: list[int]) -> DataFrame:
    """Cells with no shard above its quota: what is over moves to where room is left.

    Taken from the shard's cells in the order of a hash, and put into the free
    room in the order of the shards; only shards over their quota are touched.
    """
    load = loads(cells, len(quota))
    over = [max(0, x - q) for q, x in zip(quota, load)]
    if not any(over):
        return cells
    room = [max(0, q - x) for q, x in zip(quota, load)]
    excess = F.element_at(spread(over), F.col("shard") + 1)
    cut = lined(cells.filter(excess > 0), ["shard"])
    cut = cut.withColumn("out", F.greatest(F.least("hi", excess) - F.col("lo"), F.lit(0)))
    before = [sum(over[:i]) for i in range(len(over))]
    start = F.element_at(spread(before), F.col("shard") + 1) + F.col("lo")
    moved = into(cut.withColumn("from", start).withColumn("upto", start + F.col("out")).filter("out > 0"), room)
    kept = cells.filter(excess == 0).select("h", "crc", "shard", "n").unionByName(cut.select("h", "crc", "shard", (F.col("n") - F.col("out")).alias("n")).filter("n > 0"))
    return summed(kept.unionByName(moved), cells.count() + len(quota))
