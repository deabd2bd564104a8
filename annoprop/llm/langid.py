"""Language identification by multinomial naive Bayes over hashed character n-grams.

Letters are lower-cased and everything else becomes a blank; 2- and 3-grams
that hold a letter in the middle are hashed into a fixed number of bins.
Training counts bins per language over a bounded sample of the labelled rows,
chosen by a hash of the text, and rows per language for the priors; the
log-probability matrix (bins by languages) is broadcast. Each text becomes a
sparse vector, its bins and their counts, which is multiplied with those rows
of the matrix.

Texts are worked off in pieces of bounded size, cut between letters where that
is possible within PIECE_BYTES (else between characters), and the pieces' sums
are added, so neither long texts nor many languages need much memory.

Edge cases: a null text or one without a letter is ``und`` with score 0; ties
go to the label that sorts first; no labelled row at all makes every row
``und``; a null id is never held out and never learned from; rows repeat as
often as the input repeats them; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.llm import arrow, joins, scratch

BITS = 15
#: At most about so many labelled rows of each language are learned from.
SAMPLE_PER_LABEL = 4_000
UNKNOWN = "und"
#: Bytes of text hashed at once.
PIECE_BYTES = 1 << 20
#: N-grams of a text up to which its bins are told by sorting, beyond it by counting.
FEW_GRAMS = 4096


@lru_cache(1)
def folding() -> np.ndarray:
    """For each code point the lower-cased letter, or 0 for what is no letter."""
    fold = np.zeros(0x110000, np.uint32)
    for cp in range(0x110000):
        c = chr(cp)
        if c.isalpha():
            low = c.lower()
            fold[cp] = ord(low) if len(low) == 1 else cp
    return fold


@lru_cache(1)
def _cutters() -> np.ndarray:
    """The ASCII bytes that are no letters."""
    return np.array([b < 0x80 and not chr(b).isalpha() for b in range(256)])


def pieces(text: bytes, size: int = PIECE_BYTES) -> Iterator[bytes]:
    """A text in parts of up to twice ``size`` bytes that have no n-gram in common."""
    at = 0
    while len(text) - at > size:
        window = np.frombuffer(text, np.uint8, min(size, len(text) - at - size), at + size)
        found = np.flatnonzero(_cutters()[window])
        # a run of letters that long is cut between characters
        end = at + size + int(found[0] if len(found) else np.flatnonzero((window & 0xC0) != 0x80)[:1].sum())
        yield text[at:end]
        at = end
    yield text[at:]


def bins_of(grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bins that a text's n-grams are in, and how many are in each."""
    if len(grams) < FEW_GRAMS:
        bins, counts = np.unique(grams, return_counts=True)
        last = len(bins) - (len(bins) > 0 and bins[-1] == 1 << BITS)
        return bins[:last], counts[:last]
    counts = np.bincount(grams, minlength=(1 << BITS) + 1)[: 1 << BITS]
    bins = np.flatnonzero(counts)
    return bins, counts[bins]


def text_grams(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed n-grams of all texts and where each text's begin (one more than texts).

    Bin ``1 << BITS`` stands for no n-gram.
    """
    parts = [(t or b"").decode("utf-8", "replace") for t in texts]
    ends = np.cumsum([0, *(len(p) + 2 for p in parts)])
    points = np.frombuffer("".join(p + "  " for p in parts).encode("utf-32-le", "surrogatepass"), np.uint32)
    c = folding()[points]
    before = np.concatenate((np.zeros(1, np.uint32), c[:-1]))
    after = np.concatenate((c[1:], np.zeros(1, np.uint32)))
    mid = c * np.uint32(0x85EBCA6B)
    two = (before * np.uint32(0xC2B2AE35) + mid) * np.uint32(0x9E3779B1)
    three = (before * np.uint32(0x27D4EB2F) + mid + after * np.uint32(0x165667B1)) * np.uint32(0x9E3779B1) + np.uint32(0x7F4A7C15)
    none = np.uint32(1 << BITS)
    grams = np.empty((len(c), 2), np.uint32)
    for k, h in enumerate((two, three)):
        grams[:, k] = np.where(c > 0, (h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D) >> np.uint32(32 - BITS), none)
    return grams.reshape(-1), ends * 2


def labelled(docs: DataFrame) -> DataFrame:
    return docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~F.col("held_out") & F.col("doc_id").isNotNull())


def train(docs: DataFrame, per_label: int = SAMPLE_PER_LABEL) -> tuple[list[str], np.ndarray]:
    """Labels in order and their (bins + 1, labels) matrix of log-probabilities; the last row holds the priors.

    ``docs`` has doc_id, text, lang and held_out. Rows whose text hashes lowest
    are learned from, about ``per_label`` of each language; languages with
    fewer rows give all of them. Priors are counted over all labelled rows.
    """
    known = labelled(docs)
    sizes = {r[0]: r[1] for r in known.groupBy("lang").count().collect()}  # a row for each language
    if not sizes:
        return [], np.zeros(((1 << BITS) + 1, 0))
    labels = sorted(sizes)
    share = F.create_map(*[x for k, n in sizes.items() for x in (F.lit(k), F.lit(min(1.0, per_label / n)))])
    chosen = known.filter(F.pmod(F.xxhash64("text"), F.lit(1 << 30)) < share[F.col("lang")] * (1 << 30))
    order = {k: i for i, k in enumerate(labels)}
    bins = 1 << BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for part in arrow.slices(batch, "text", PIECE_BYTES):
                for text, lang in zip(arrow.utf8(part, "text"), part.column("lang").to_pylist()):
                    row = total.setdefault(order[lang], np.zeros(bins, np.int64))
                    for piece in pieces(text or b""):
                        at, n = bins_of(text_grams([piece])[0])
                        row[at] += n
        for label, row in total.items():
            at = np.flatnonzero(row)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), label)), pa.array(at), pa.array(row[at])], ["label", "bin", "n"])

    counted = chosen.select("text", "lang").mapInArrow(run, "label long, bin long, n long").groupBy("label", "bin").agg(F.sum("n").alias("n"))
    got = counted.toArrow()  # at most labels x bins rows
    counts = np.zeros((bins, len(labels)))
    counts[got["bin"].to_numpy(), got["label"].to_numpy()] = got["n"].to_numpy()
    # smoothing in proportion to what was seen, so that rare languages aren't blurred
    smooth = counts + 0.5
    priors = np.array([[sizes[k] for k in labels]], float)
    return labels, np.vstack((np.log(smooth / smooth.sum(axis=0)), np.log(priors / priors.sum())))


def score(texts: list[bytes | None], logs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best label's index and its posterior, for each text."""
    sums = np.repeat(logs[-1:], len(texts), axis=0)
    short = [(i, t) for i, t in enumerate(texts) if t and len(t) <= PIECE_BYTES]
    grams, at = text_grams([t for _, t in short])
    for k, (i, _) in enumerate(short):
        bins, n = bins_of(grams[at[k] : at[k + 1]])
        sums[i] += n @ logs[bins]
    for i, t in enumerate(texts):
        if t and len(t) > PIECE_BYTES:
            for piece in pieces(t):
                bins, n = bins_of(text_grams([piece])[0])
                sums[i] += n @ logs[bins]
    best = sums.argmax(axis=1)
    shifted = np.exp(sums - sums.max(axis=1, keepdims=True))
    return best, 1.0 / shifted.sum(axis=1)


def has_letter(text: Column) -> Column:
    return F.coalesce(text.rlike(r"\p{L}"), F.lit(False))


def prepared(docs: DataFrame, held_out: Column, id_col: str, text_col: str, lang_col: str) -> DataFrame:
    return docs.select(
        F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"),
        F.coalesce(held_out, F.lit(False)).alias("held_out"),
    )


def predict(rows: DataFrame, labels: list[str], logs: np.ndarray) -> DataFrame:
    """``rows`` without text and lang, with lang_pred and score."""
    kind = rows.schema["doc_id"].dataType.simpleString()
    model = rows.sparkSession.sparkContext.broadcast(logs)  # bins x labels, whatever the input
    names = np.array([*labels, UNKNOWN], object)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in arrow.slices(batch, "text", PIECE_BYTES):
                if labels:
                    best, sure = score(arrow.utf8(part, "text"), model.value)
                else:
                    best, sure = np.zeros(part.num_rows, int), np.zeros(part.num_rows)
                letters = part.column("letters").to_numpy(zero_copy_only=False).astype(bool) & bool(labels)
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("held_out"), pa.array(names[np.where(letters, best, len(labels))], pa.string()), pa.array(np.where(letters, sure, 0.0))],
                    ["doc_id", "held_out", "lang_pred", "score"],
                )

    lettered = rows.select("doc_id", "held_out", "text", has_letter(F.col("text")).alias("letters"))
    return lettered.mapInArrow(run, f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def identify(docs: DataFrame, held_out: Column, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_label: int = SAMPLE_PER_LABEL) -> DataFrame:
    """Per row of ``docs``: doc_id, held_out, lang_pred, score.

    ``held_out`` marks rows that are never learned from.
    """
    rows = prepared(docs, held_out, id_col, text_col, lang_col)
    labels, logs = train(rows, per_label)
    return predict(rows, labels, logs)


@scratch.tidied
def keep_identified(docs: DataFrame, least_score: float = 0.5, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", per_label: int = SAMPLE_PER_LABEL) -> DataFrame:
    """The rows of ``docs``, all columns, whose language is told with at least ``least_score``.

    Every labelled row may be learned from. Without any label nothing is told
    and every row stays.
    """
    labels, logs = train(prepared(docs, F.lit(False), id_col, text_col, lang_col), per_label)
    if not labels:
        return docs
    model = docs.sparkSession.sparkContext.broadcast(logs)
    letters, told = joins.spare(docs.columns, "_letters", "_told")
    marked = docs.withColumn(letters, has_letter(F.col(text_col).cast("string")))
    schema = marked.drop(letters).withColumn(told, F.lit(0.0)).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in arrow.slices(batch, text_col, PIECE_BYTES):
                sure = score(arrow.utf8(part, text_col), model.value)[1]
                sure = np.where(part.column(letters).to_numpy(zero_copy_only=False).astype(bool), sure, 0.0)
                rest = part.drop_columns([letters])
                yield pa.RecordBatch.from_arrays([*rest.columns, pa.array(sure)], [*rest.schema.names, told])

    return marked.mapInArrow(run, schema).filter(F.col(told) >= least_score).drop(told)
