"""Documents whose sets of word n-grams have a Jaccard similarity above a threshold.

Grams are ordered rarest first by a counting sketch over all documents, as
wide as the input asks for up to a bound; any order is right, a truer one makes
shorter lists. Two sets that are similar share a gram in their prefixes, so
only prefixes are joined. Pairs pass a length filter and a positional filter on
the shared gram; then a bitmap filter, as parity bits of both sets differ in no
more places than the sets may differ. What passes meets a suffix filter on the
sets themselves, which probes pivots for what must differ between them, and is
verified once.

Lists that the sketch takes for long are dealt out; how long they are is
counted afterwards, so a full sketch costs a second pass over them, no more.

Documents with one set are one class from the start. Classes that share grams
are first compared along chains in each gram's list, then with the list's
best-linked members; at last every pair of classes still in different
components is compared, in lists cut by the sets' sizes. Copies by the thousand
so cost a multiple of their number, not its square, and no link between
components is left out.

Hashes have 64 bits: grams, and classes by the sum of their grams' mixed
hashes.

Edge cases: null, empty and white-space texts have empty sets, link with
nothing and are components of their own; texts of fewer words than a gram have
their whole sequence as the one element; rows with equal ids and texts are
rows of one class; null ids belong to their class and don't name it; an empty
table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annoprop.llm import arrow, joins, scratch
from annoprop.llm.components import components

WIDTH = 5
PERCENT = 80
#: log2 of the sketch's counters, at least and at most (16 MB), and of the counters in one of its rows.
LEAST_BITS, MOST_BITS = 16, 22
ROW_BITS = 16
#: Bytes of stored documents for each counter of the sketch.
COUNTER_BYTES = 16
#: Members of a gram's list that are windowed together.
LIST_ROWS = 2_000
PARITY_WORDS = 8
#: Members before it in a list that each member is compared with at first.
CHAIN = 3
#: Up to so many pairs, the classes in them are broadcast (8 bytes each); beyond, texts are shuffled.
BROADCAST_PAIRS = 500_000
#: Bytes of ids that may be broadcast with them.
BROADCAST_BYTES = 32 << 20
#: Bytes hashed at once.
SLICE = 1 << 20
#: Sets remembered by a task, so that copies in it are told once.
SEEN = 200_000
#: Halvings of the suffix filter.
PROBES = 3

_U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


@lru_cache(1)
def _byte_values() -> np.ndarray:
    values = mixed(np.arange(1, 257, dtype=_U) * _U(0x9E3779B97F4A7C15))
    values[_SPACE] = 0
    return values


@lru_cache(8)
def _powers(n: int) -> np.ndarray:
    return np.cumprod(np.full(n, 0xD6E8FEB86659FD93, _U), dtype=_U)


def word_hashes(buffer: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and starts of the words of a buffer."""
    b = np.frombuffer(buffer, np.uint8)
    space = _SPACE[b]
    edge = np.diff(space.view(np.int8), prepend=np.int8(1))
    starts = np.flatnonzero(edge == -1)
    if not len(starts):
        return np.zeros(0, _U), starts
    inside = np.arange(len(b), dtype=np.int64) - np.repeat(np.concatenate(([0], starts)), np.diff(np.concatenate(([0], starts, [len(b)]))))
    longest = int(inside.max()) + 1
    powers = _powers(1 << max(6, (longest - 1).bit_length()))
    values = _byte_values()[b] * powers[inside]
    return mixed(np.add.reduceat(values, starts)), starts


def _segments(buffer: bytes, size: int = 4 * SLICE) -> Iterator[tuple[int, bytes]]:
    """A long buffer cut between words."""
    at = 0
    while at < len(buffer):
        end = min(at + size, len(buffer))
        while end < len(buffer) and not _SPACE[buffer[end]]:
            end += 1
        yield at, buffer[at:end]
        at = end


def sets(texts: list[bytes | None], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct gram hashes of all texts, and each text's bounds among them."""
    low = [(t or b"").lower() for t in texts]
    at = np.cumsum([0, *(len(t) + 1 for t in low)])
    found = [(h, s + off) for off, part in _segments(b"\n".join([*low, b""])) for h, s in [word_hashes(part)]]
    w = np.concatenate([f[0] for f in found]) if found else np.zeros(0, _U)
    starts = np.concatenate([f[1] for f in found]) if found else np.zeros(0, np.int64)
    of = np.searchsorted(at, starts, "right") - 1
    n_words = np.bincount(of, minlength=len(texts))
    first = np.concatenate(([0], np.cumsum(n_words)))
    factors = [_U(x) for x in mixed(np.arange(101, 101 + width, dtype=_U))]
    n = len(w) - width + 1
    if n > 0:
        h = np.zeros(n, _U)
        for k, f in enumerate(factors):
            h += w[k : n + k] * f
        whole = of[:n] == of[width - 1 :]
        grams, owner = mixed(h[whole]), of[:n][whole]
    else:
        grams, owner = np.zeros(0, _U), np.zeros(0, np.int64)
    short = np.flatnonzero((n_words > 0) & (n_words < width))
    if len(short):
        extra = [mixed(np.array([sum(int(x) * int(f) for x, f in zip(w[first[d] : first[d + 1]], factors)) + int(n_words[d]) & (1 << 64) - 1], _U))[0] for d in short]
        grams, owner = np.concatenate((grams, np.array(extra, _U))), np.concatenate((owner, short))
    order = np.lexsort((grams, owner))
    grams, owner = grams[order], owner[order]
    new = np.ones(len(grams), bool)
    new[1:] = (grams[1:] != grams[:-1]) | (owner[1:] != owner[:-1])
    grams, owner = grams[new], owner[new]
    return grams, np.searchsorted(owner, np.arange(len(texts) + 1))


def per_text(ufunc: np.ufunc, values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """``ufunc`` over each text's values; 0 for a text without any."""
    out = np.zeros(len(bounds) - 1, values.dtype)
    full = bounds[1:] > bounds[:-1]
    if full.any():
        out[full] = ufunc.reduceat(values, bounds[:-1][full])
    return out


def class_ids(grams: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    return mixed(per_text(np.add, mixed(grams + _U(77)), bounds) + np.diff(bounds).astype(_U)).view(np.int64)


def parities(grams: np.ndarray, bounds: np.ndarray) -> list[np.ndarray]:
    """PARITY_WORDS words of parity bits for each text."""
    bit = _U(1) << (grams & _U(63))
    word = (grams >> _U(6)) % _U(PARITY_WORDS)
    return [per_text(np.bitwise_xor, np.where(word == k, bit, _U(0)), bounds).view(np.int64) for k in range(PARITY_WORDS)]


PARITY = [f"p{k}" for k in range(PARITY_WORDS)]
PROFILE = ["doc_id", "mark", "sid", "n", *PARITY, "row", "packed"]


def source(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("mark"), text.alias("text"))


def suffix_difference(a: np.ndarray, b: np.ndarray, most: int, depth: int = PROBES) -> int:
    """A bound from below on the number of elements in only one of two sorted sets.

    A pivot of ``b`` parts both sets; elements of different parts can't be
    equal, so the parts' differences add up. Stops beyond ``most``.
    """
    bound = abs(len(a) - len(b))
    if depth == 0 or bound > most or not len(a) or not len(b):
        return bound
    mid = len(b) // 2
    at = int(np.searchsorted(a, b[mid]))
    met = at < len(a) and a[at] == b[mid]
    left, right = (a[:at], b[:mid]), (a[at + met:], b[mid + 1:])
    bound = abs(len(left[0]) - len(left[1])) + abs(len(right[0]) - len(right[1])) + (not met)
    if bound > most:
        return bound
    low = suffix_difference(*left, most - abs(len(right[0]) - len(right[1])) - (not met), depth - 1)
    return low + (not met) + suffix_difference(*right, most - low - (not met), depth - 1)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets have that Jaccard similarity."""
    overlap = -(-percent * (len(a) + len(b)) // (100 + percent))
    if suffix_difference(a, b, len(a) + len(b) - 2 * overlap) > len(a) + len(b) - 2 * overlap:
        return False
    return len(np.intersect1d(a, b, assume_unique=True)) >= overlap


def sketch_bits(rows: DataFrame) -> int:
    """log2 of the counters for an input, by its stored size."""
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return min(max((size // COUNTER_BYTES).bit_length(), LEAST_BITS), MOST_BITS)


def profile(rows: DataFrame, width: int, bits: int) -> DataFrame:
    """Written table of document rows, and of sketch rows (``row`` not null)."""
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, np.uint32)
        id_type = None
        for batch in batches:
            id_type = batch.schema.field("doc_id").type
            for part in arrow.slices(batch, "text", SLICE):
                grams, bounds = sets(arrow.utf8(part, "text"), width)
                np.add.at(counts, grams >> _U(64 - bits), np.uint32(1))
                m = part.num_rows
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("mark"), pa.array(class_ids(grams, bounds)), pa.array(np.diff(bounds).astype(np.int64)), *map(pa.array, parities(grams, bounds)), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary())],
                    PROFILE,
                )
        if id_type is not None:
            size = 1 << ROW_BITS
            filled = [k for k in range(len(counts) // size) if counts[k * size : (k + 1) * size].any()]
            packed = [zlib.compress(counts[k * size : (k + 1) * size].tobytes(), 1) for k in filled]
            m = len(filled)
            yield pa.RecordBatch.from_arrays(
                [pa.nulls(m, id_type), *(pa.nulls(m, pa.int64()) for _ in range(3 + PARITY_WORDS)), pa.array(filled, pa.int32()), pa.array(packed, pa.binary())],
                PROFILE,
            )

    kinds = [kind, "long", "long", "long", *["long"] * PARITY_WORDS, "int", "binary"]
    return scratch.cut(rows.mapInArrow(run, ", ".join(f"{a} {b}" for a, b in zip(PROFILE, kinds))), "profile")


def sketch(profiled: DataFrame, bits: int) -> np.ndarray:
    """The sum of all tasks' counters, at most 1 << MOST_BITS."""
    rows = 1 << (bits - ROW_BITS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, packed in zip(batch.column("row").to_pylist(), batch.column("packed").to_pylist()):
                got = np.frombuffer(zlib.decompress(packed), np.uint32)
                sums[k] = sums[k] + got if k in sums else got.astype(np.uint64)
        yield pa.RecordBatch.from_arrays(
            [pa.array(list(sums), pa.int32()), pa.array([zlib.compress(np.minimum(v, 0xFFFFFFFF).astype(np.uint32).tobytes(), 1) for v in sums.values()], pa.binary())], ["row", "packed"]
        )

    summed = profiled.filter("row is not null").select("row", "packed").repartition(rows, "row").mapInArrow(run, "row int, packed binary")
    counts = np.zeros((rows, 1 << ROW_BITS), np.uint32)
    for r in summed.collect():  # at most 64 rows
        counts[r["row"]] = np.frombuffer(zlib.decompress(r["packed"]), np.uint32)
    return counts.reshape(-1)


def postings(rows: DataFrame, counts: np.ndarray, width: int, percent: int) -> DataFrame:
    """Prefix grams: gram, salt, sid, n, pos.

    ``salt`` is over 0 for a gram that the sketch has more than LIST_ROWS
    times; it deals the gram's list out. The sketch never counts too few.
    """
    table = rows.sparkSession.sparkContext.broadcast(counts)
    shift, list_rows = 64 - (len(counts).bit_length() - 1), LIST_ROWS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        freq = table.value
        for batch in batches:
            for part in arrow.slices(batch, "text", SLICE):
                grams, bounds = sets(arrow.utf8(part, "text"), width)
                sids, sizes = class_ids(grams, bounds), np.diff(bounds)
                new = np.zeros(len(sids), bool)
                for i, s in enumerate(sids.tolist()):
                    if sizes[i] and s not in seen:
                        new[i] = True
                        seen.add(s)
                if len(seen) > SEEN:
                    seen.clear()
                owner = np.repeat(np.arange(len(sids)), sizes)
                keep = new[owner]
                grams, owner = grams[keep], owner[keep]
                count = freq[grams >> _U(shift)]
                order = np.lexsort((grams, count, owner))
                grams, owner, count = grams[order], owner[order], count[order]
                first = np.searchsorted(owner, owner)
                pos = np.arange(len(owner)) - first
                n = sizes[owner]
                taken = pos < n - (percent * n + 99) // 100 + 1
                grams, owner, count, pos, n = grams[taken], owner[taken], count[taken].astype(np.int64), pos[taken], n[taken]
                sid = sids[owner]
                lists = count // list_rows
                salt = np.where(lists > 0, 1 + (mixed(sid.view(_U)) % np.maximum(lists, 1).astype(_U)).astype(np.int64), 0)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(grams.view(np.int64)), pa.array(salt.astype(np.int32)), pa.array(sid), pa.array(n.astype(np.int32)), pa.array(pos.astype(np.int32))],
                    ["gram", "salt", "sid", "n", "pos"],
                )

    return rows.select("text").mapInArrow(run, "gram long, salt int, sid long, n int, pos int")


def shared(posted: DataFrame) -> DataFrame:
    """Postings of grams that more than one class has, each once.

    ``long``: the list may have more members than the chains compare with each
    other; pairs of the others are all in the chains.
    """
    alike = Window.partitionBy("gram", "salt")
    several = (F.col("salt") > 0) | (F.min("sid").over(alike) < F.max("sid").over(alike))
    long = (F.col("salt") > 0) | (F.count(F.lit(1)).over(alike) > CHAIN + 1)
    return posted.withColumns({"several": several, "long": long}).filter("several").drop("several").dropDuplicates(["gram", "salt", "sid"])


def recounted(lists: DataFrame, rows: int) -> DataFrame:
    """Lists that the sketch took for long, by their true lengths; ``rows`` is the number of all.

    Lists of one class go; those of up to LIST_ROWS are whole again.
    """
    taken = lists.filter("salt > 0")
    sizes = taken.groupBy("gram").agg(F.count(F.lit(1)).alias("k"), F.min("sid").alias("lo"), F.max("sid").alias("hi")).filter("lo < hi").select("gram", "k")
    # written first: a join of two plain shuffles can deal a very long list out
    sizes = scratch.cut(sizes, "lengths", rows)
    parts = F.floor(F.col("k") / LIST_ROWS)
    salt = F.when(F.col("k") > LIST_ROWS, 1 + F.pmod(F.xxhash64("sid"), parts + 1)).otherwise(0).cast("int")
    again = taken.drop("salt", "long").join(sizes, "gram").withColumn("salt", salt).withColumn("long", F.col("k") > CHAIN + 1)
    return lists.filter("salt = 0").unionByName(again.select(*lists.columns))


@dataclass(frozen=True)
class Bounds:
    """The filters, as conditions on two rows' columns."""

    percent: int

    def least_overlap(self, na: Column, nb: Column) -> Column:
        return F.floor((self.percent * (na + nb) + 99 + self.percent) / (100 + self.percent)).cast("long")

    def lengths(self, na: Column, nb: Column) -> Column:
        return 100 * F.least(na, nb) >= self.percent * F.greatest(na, nb)

    def places(self, na: Column, pa_: Column, nb: Column, pb: Column) -> Column:
        """Holds for the first gram that two similar sets share."""
        return F.least(na - pa_, nb - pb) >= self.least_overlap(na, nb)

    def size_class(self, n: Column) -> Column:
        """Similar sets are in one class or in classes that follow each other."""
        step = max(float(np.log(100 / self.percent)), 1e-6)
        return F.floor(F.log(n.cast("double")) / step * (1 - 1e-9)).cast("long")

    def bitmaps(self, a: str, b: str, na: Column, nb: Column) -> Column:
        differ = sum((F.bit_count(F.col(f"{a}.{p}").bitwiseXOR(F.col(f"{b}.{p}"))) for p in PARITY), F.lit(0))
        return differ <= na + nb - 2 * self.least_overlap(na, nb)


@dataclass
class Join:
    """State of one join: postings, classes and what was verified so far."""

    lists: DataFrame
    classes: DataFrame  # sid, n, p0..
    width: int
    percent: int
    rows: int  # of lists
    n_classes: int
    texts: DataFrame | None = None  # sid, text
    tried: DataFrame | None = None
    links: DataFrame | None = None
    roots: DataFrame | None = None

    @property
    def bounds(self) -> Bounds:
        return Bounds(self.percent)

    def rooted(self, rows: DataFrame) -> DataFrame:
        """``rows`` with the root of the sid's component so far."""
        if self.roots is None:
            return rows.withColumn("root", F.col("sid"))
        return rows.join(self.roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))

    def passed(self, pairs: DataFrame) -> DataFrame:
        """Pairs (a, b) not tried before that the length and bitmap filters let pass."""
        new = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        if self.tried is not None:
            new = new.join(self.tried, ["a", "b"], "left_anti")
        new = scratch.cut(new, "pairs", CHAIN * self.rows)
        self.tried = new if self.tried is None else self.tried.unionByName(new)
        p = new.join(self.classes.select(F.col("sid").alias("a"), F.struct("n", *PARITY).alias("x")), "a").join(self.classes.select(F.col("sid").alias("b"), F.struct("n", *PARITY).alias("y")), "b")
        na, nb = F.col("x.n"), F.col("y.n")
        return scratch.cut(p.filter(self.bounds.lengths(na, nb) & self.bounds.bitmaps("x", "y", na, nb)).select("a", "b"), "passed", new.count())

    def verify(self, passed: DataFrame) -> None:
        """Join the components of the pairs that link."""
        if passed.isEmpty() and self.links is not None:
            return
        links = scratch.cut(self.verified(passed), "links").filter("linked")
        edges = links.select(F.col("a").alias("u"), F.col("b").alias("v"))
        self.links = edges if self.links is None else self.links.unionByName(edges)
        if self.roots is not None:
            edges = edges.unionByName(self.roots.select(F.col("node").alias("u"), F.col("root").alias("v")))
        self.roots = scratch.cut(components(edges), "roots", self.n_classes)

    def wanted(self, passed: DataFrame) -> DataFrame:
        """Classes whose texts may be needed: those of the pairs, and members of long lists."""
        ends = passed.select(F.explode(F.array("a", "b")).alias("sid"))
        return ends.unionByName(self.lists.filter("long").select("sid")).distinct()

    def verified(self, pairs: DataFrame) -> DataFrame:
        """Pairs with ``linked``, from their texts' sets."""
        width, percent = self.width, self.percent
        t = self.texts
        if pairs.count() <= BROADCAST_PAIRS:
            # few pairs: the texts they need are picked without moving the others
            needed = pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
            t = t.join(F.broadcast(needed), "sid", "left_semi")
        both = pairs.join(t.select(F.col("sid").alias("a"), F.col("text").alias("ta")), "a").join(t.select(F.col("sid").alias("b"), F.col("text").alias("tb")), "b")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in arrow.slices(batch, "ta", SLICE):
                    a, b = part.column("a").to_pylist(), part.column("b").to_pylist()
                    texts = dict(zip(a, arrow.utf8(part, "ta"))) | dict(zip(b, arrow.utf8(part, "tb")))
                    grams, bounds = sets(list(texts.values()), width)
                    of = {s: grams[bounds[i] : bounds[i + 1]] for i, s in enumerate(texts)}
                    linked = []
                    for x, y in zip(a, b):
                        linked.append(similar(of[x], of[y], percent))
                    yield pa.RecordBatch.from_arrays([part.column("a"), part.column("b"), pa.array(linked, pa.bool_())], ["a", "b", "linked"])

        return both.select("a", "b", "ta", "tb").mapInArrow(run, "a long, b long, linked boolean")

    def chains(self) -> DataFrame:
        """Each member of a gram's list with the CHAIN before it, by size."""
        line = Window.partitionBy("gram", "salt").orderBy("n", "sid")
        before = [F.lag(F.struct(F.col("sid").alias("b"), F.col("n").alias("m"), F.col("pos").alias("at")), k).over(line).alias(f"o{k}") for k in range(1, CHAIN + 1)]
        near = self.lists.select(F.col("sid").alias("a"), "n", "pos", *before).select("a", "n", "pos", F.explode(F.array(*[f"o{k}" for k in range(1, CHAIN + 1)])).alias("o"))
        n, m = F.col("n"), F.col("o.m")
        near = near.filter(F.col("o").isNotNull() & (F.col("o.b") != F.col("a")))
        return near.filter(self.bounds.lengths(n, m) & self.bounds.places(n, F.col("pos"), m, F.col("o.at"))).select("a", F.col("o.b").alias("b"))

    def open_lists(self) -> DataFrame:
        """Long lists whose members are in more than one component."""
        rows = self.rooted(self.lists.filter("long"))
        # what a list is joined with is written first: a join of two plain shuffles can deal a very long list out
        ends = scratch.cut(rows.groupBy("gram").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo < hi").select("gram"), "ends", self.rows)
        return scratch.cut(rows.join(ends, "gram", "left_semi"), "open", self.rows)

    def stars(self, lists: DataFrame) -> DataFrame:
        """Each list's members with the member that most links lead to."""
        ends = self.links.select(F.col("u").alias("sid")).unionByName(self.links.select(F.col("v").alias("sid")))
        degree = ends.groupBy("sid").agg(F.count(F.lit(1)).alias("links"))
        rows = lists.join(degree, "sid", "left")
        hub = scratch.cut(rows.groupBy("gram").agg(F.max(F.struct(F.coalesce("links", F.lit(0)).alias("links"), "sid", "n", "pos", "root")).alias("hub")), "hubs", self.rows)
        n, m = F.col("n"), F.col("hub.n")
        p = lists.join(hub, "gram").filter((F.col("root") != F.col("hub.root")) & self.bounds.lengths(n, m) & self.bounds.places(n, F.col("pos"), m, F.col("hub.pos")))
        return p.select(F.col("sid").alias("a"), F.col("hub.sid").alias("b"))

    def every(self) -> DataFrame:
        """Every pair of a list that the filters let pass, in lists cut by the sets' sizes."""
        rows = self.lists.select("gram", "sid", "n", "pos")
        size = self.bounds.size_class(F.col("n"))
        a = rows.withColumn("size", F.explode(F.array(size - 1, size, size + 1))).alias("a")
        b = rows.withColumn("size", size).alias("b")
        na, nb = F.col("a.n"), F.col("b.n")
        near = (F.col("a.sid") < F.col("b.sid")) & self.bounds.lengths(na, nb) & self.bounds.places(na, F.col("a.pos"), nb, F.col("b.pos"))
        return a.join(b, (F.col("a.gram") == F.col("b.gram")) & (F.col("a.size") == F.col("b.size")) & near).select(F.col("a.sid").alias("a"), F.col("b.sid").alias("b"))

    def rest(self, lists: DataFrame) -> DataFrame:
        """Every pair of different components that the filters let pass.

        Members of a list's largest component meet those outside it only, and
        a list's members only those of nearly their size.
        """
        largest = lists.groupBy("gram", "root").agg(F.count(F.lit(1)).alias("k")).groupBy("gram").agg(F.max(F.struct("k", "root")).alias("most")).select("gram", F.col("most.root").alias("major"))
        largest = scratch.cut(largest, "largest", self.rows)
        rows = lists.join(self.classes.select("sid", *PARITY), "sid").select("gram", "sid", "n", "pos", "root", *PARITY)
        minor = rows.join(largest, "gram").filter("root != major").drop("major")
        size = self.bounds.size_class(F.col("n"))
        minor = minor.withColumn("size", F.explode(F.array(size - 1, size, size + 1))).alias("a")
        every = rows.withColumn("size", size).alias("b")
        na, nb = F.col("a.n"), F.col("b.n")
        other = (F.col("a.root") != F.col("b.root")) & self.bounds.lengths(na, nb) & self.bounds.places(na, F.col("a.pos"), nb, F.col("b.pos")) & self.bounds.bitmaps("a", "b", na, nb)
        return minor.join(every, (F.col("a.gram") == F.col("b.gram")) & (F.col("a.size") == F.col("b.size")) & other).select(F.col("a.sid").alias("a"), F.col("b.sid").alias("b"))


@dataclass
class Prepared:
    """A join before any pair is made."""

    join: Join
    rows: DataFrame  # doc_id, mark, text
    members: DataFrame  # doc_id, mark, sid, n, p0..
    classes: DataFrame  # sid, n, p0.., rep

    def fetch(self, sids: DataFrame) -> None:
        """The texts of one document of each class in ``sids``."""
        total = self.join.n_classes
        reps = self.classes.join(sids, "sid", "left_semi").select("sid", F.col("rep.doc_id").alias("doc_id"), F.col("rep.mark").alias("mark"), F.col("rep.rows").alias("rows"))
        reps = scratch.cut(reps, "reps", total)
        few, most, size = reps.agg(F.count(F.lit(1)), F.max("rows"), F.coalesce(F.sum(F.octet_length(F.col("doc_id").cast("string"))), F.lit(0))).first()
        # few classes with short ids: their documents are picked without moving the others
        light = few <= BROADCAST_PAIRS and size <= BROADCAST_BYTES
        texts = joins.match(self.rows, F.broadcast(reps) if light else reps, ["doc_id", "mark"]).select("sid", "text")
        self.join.texts = scratch.cut(texts.dropDuplicates(["sid"]) if (most or 1) > 1 else texts, "texts")


def prepared(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> Prepared:
    rows = source(docs, id_col, text_col)
    bits = sketch_bits(rows)
    profiled = profile(rows, width, bits)
    members = profiled.filter("row is null").drop("row", "packed")
    counts = sketch(profiled, bits)
    total, prefixes = members.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.col("n") - F.ceil(F.col("n") * percent / 100) + 1), F.lit(0))).first()
    lists = scratch.cut(shared(postings(rows, counts, width, percent)), "lists", int(prefixes))
    listed, taken = lists.agg(F.count(F.lit(1)), F.count_if(F.col("salt") > 0)).first()
    if taken:
        lists = scratch.cut(recounted(lists, listed), "recounted", listed)
        listed = lists.count()
    # rows of a class that are alike in id and text stand for one another
    alike = members.filter("n > 0").groupBy("sid", "doc_id", "mark").agg(F.count(F.lit(1)).alias("rows"), F.first("n").alias("n"), *[F.first(p).alias(p) for p in PARITY])
    classes = alike.groupBy("sid").agg(F.first("n").alias("n"), *[F.first(p).alias(p) for p in PARITY], F.min(F.struct("doc_id", "mark", "rows")).alias("rep"))
    classes = scratch.cut(classes.join(lists.select("sid").distinct(), "sid", "left_semi"), "classes", total)
    return Prepared(Join(lists, classes.drop("rep"), width, percent, listed, total), rows, members, classes)


def grouped(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """Per row of ``docs``: doc_id, mark, n, root (null without grams) and component."""
    made = prepared(docs, id_col, text_col, width, percent)
    j, members = made.join, made.members
    first = j.passed(j.chains())
    made.fetch(j.wanted(first))
    j.verify(first)
    for _ in range(2):
        j.verify(j.passed(j.stars(j.open_lists())))
    j.verify(j.passed(j.rest(j.open_lists())))
    by_class = members.filter("n > 0").groupBy("sid").agg(F.min("doc_id").alias("least"))
    rooted = scratch.cut(j.rooted(by_class), "rooted", j.n_classes)
    named = rooted.select("sid", "root").join(rooted.groupBy("root").agg(F.min("least").alias("component")), "root")
    found = members.select("doc_id", "mark", "n", F.when(F.col("n") > 0, F.col("sid")).alias("sid")).join(named, "sid", "left")
    return found.select("doc_id", "mark", "n", "root", F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("doc_id")).alias("component"))


@scratch.tidied
def pairs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """Every link: pairs (a, b) of classes, a < b, and the membership (doc_id, mark, class_id, n_shingles) of all rows.

    A class is one set of grams, so its rows link with each other as well.
    Rows without words have no class. Each pair that the filters let pass is
    verified once; there are as many pairs as the classes have links.
    """
    made = prepared(docs, id_col, text_col, width, percent)
    j = made.join
    passed = j.passed(j.every())
    made.fetch(passed.select(F.explode(F.array("a", "b")).alias("sid")).distinct())
    links = scratch.cut(j.verified(passed), "links").filter("linked").select("a", "b")
    return links, made.members.select("doc_id", "mark", F.when(F.col("n") > 0, F.col("sid")).alias("class_id"), F.col("n").alias("n_shingles"))


@scratch.tidied
def link_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """Per row of ``docs``: doc_id, mark, n_shingles, n_links (other rows it links with)."""
    links, members = pairs(docs, id_col, text_col, width, percent)
    size = scratch.cut(members.filter("class_id is not null").groupBy("class_id").agg(F.count(F.lit(1)).alias("rows")), "sizes")
    ends = links.select(F.col("a").alias("class_id"), F.col("b").alias("other")).unionByName(links.select(F.col("b").alias("class_id"), F.col("a").alias("other")))
    beside = ends.join(size.withColumnsRenamed({"class_id": "other", "rows": "there"}), "other").groupBy("class_id").agg(F.sum("there").alias("beside"))
    counted = size.join(beside, "class_id", "left").select("class_id", (F.col("rows") - 1 + F.coalesce("beside", F.lit(0))).alias("n_links"))
    return members.join(counted, "class_id", "left").select("doc_id", "mark", "n_shingles", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


@scratch.tidied
def link(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """Per row of ``docs``: doc_id, mark (a hash of the text), n_shingles, component_id.

    ``component_id`` is the least doc_id that links reach.
    """
    return grouped(docs, id_col, text_col, width, percent).select("doc_id", "mark", F.col("n").alias("n_shingles"), F.col("component").alias("component_id"))


@scratch.tidied
def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs``, all columns, one of each component: that of its least id.

    Rows without words are left as they are.
    """
    found = grouped(docs, id_col, text_col, width, percent).filter("n > 0")
    id_, mark_, rows_ = joins.spare(docs.columns, "_doc_id", "_mark", "_rows")
    alike = found.groupBy("root", "doc_id", "mark").agg(F.count(F.lit(1)).alias("rows"))
    kept = alike.groupBy("root").agg(F.min(F.struct("doc_id", "mark", "rows")).alias("k")).select(F.col("k.doc_id").alias(id_), F.col("k.mark").alias(mark_), F.col("k.rows").alias(rows_))
    kept = scratch.cut(kept, "kept", docs.count())
    text = F.col(text_col).cast("string")
    worded = text.rlike(r"[^ \t\n\x0B\f\r]")
    inner = docs.filter(worded).join(kept, F.col(id_col).eqNullSafe(F.col(id_)) & (F.xxhash64(text) == F.col(mark_)))
    once, more = F.col(rows_) == 1, F.col(rows_) > 1
    out = inner.filter(once).drop(id_, mark_, rows_)
    if not kept.filter(more).isEmpty():
        # the same row several times: one stays
        out = out.unionByName(inner.filter(more).dropDuplicates([id_, mark_]).drop(id_, mark_, rows_))
    return out.unionByName(docs.filter(~F.coalesce(worded, F.lit(False))))
