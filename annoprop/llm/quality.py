"""Quality rules kept in a bitmask ledger.

Every rule is evaluated once per document. The ledger stores the measurements
and one bit per failed rule, and is written as a table. A policy is versioned:
it names the rules it applies and their thresholds. Policies with the ledger's
thresholds are masks over its bits; one with other thresholds has the bits made
anew from the stored measurements. Neither reads a text again, nor does asking
what each rule removes, and what it removes alone: one aggregation over bits.

Edge cases: a null or empty text has no words and fails ``few_words`` and
``no_letters``; rows repeat as often as the input repeats them; an empty table
gives an empty ledger.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.llm import arrow, scratch

#: Rule names; a rule's bit is its place in this list, which only grows.
RULES = (
    "few_words", "repeated_windows", "symbols", "word_length", "repeated_lines", "no_letters",
    "many_words", "long_word", "digits", "capitals", "bullets", "ellipses", "open_lines", "few_distinct", "links", "braces", "control",
)
BIT = {name: 1 << i for i, name in enumerate(RULES)}
#: Thresholds of each rule, by version; percentages unless a name says otherwise.
THRESHOLDS = {
    "thresholds-1": {
        "few_words": 50, "repeated_windows": 50, "symbols": 30, "shortest_mean": 2, "longest_mean": 15, "repeated_lines": 50, "least_repeated_lines": 3,
        "many_words": 10_000_000, "long_word_bytes": 1000, "digits": 50, "capitals": 70, "bullets": 90, "ellipses": 50, "least_lines": 5, "few_distinct": 3, "least_words": 500,
        "links": 20, "braces": 20, "control": 5,
    },
}
THRESHOLDS["thresholds-2"] = THRESHOLDS["thresholds-1"] | {"few_words": 100, "repeated_windows": 30, "symbols": 10, "repeated_lines": 30, "digits": 20, "capitals": 30}


@dataclass(frozen=True)
class Policy:
    rules: tuple[str, ...]
    thresholds: str = "thresholds-1"


#: Policies by version.
POLICIES = {
    "base-1": Policy(("few_words", "repeated_windows")),
    "corpus-1": Policy(RULES[:6]),
    "corpus-2": Policy(RULES),
    "strict-1": Policy(RULES, "thresholds-2"),
}
# Characters counted as symbols.
SYMBOLS = "#*$%&|<>"

_NOT_SYMBOLS = bytes(sorted(set(range(256)) - set(SYMBOLS.encode())))
_SPACES = b" \t\n\x0b\x0c\r"
_CONTINUATION = bytes(range(0x80, 0xC0))
_NOT_LETTERS = bytes(b for b in range(256) if not (0xC2 <= b or b < 0x80 and chr(b).isalpha()))
_NOT_DIGITS = bytes(b for b in range(256) if not 0x30 <= b <= 0x39)
_NOT_CAPITALS = bytes(b for b in range(256) if not 0x41 <= b <= 0x5A)
_NOT_BRACES = bytes(b for b in range(256) if b not in b"{}")
_NOT_CONTROL = bytes(b for b in range(256) if not (b < 9 or 13 < b < 32 or b == 127))
_BULLETS = (b"-", b"*", "\u2022".encode())
_ELLIPSES = (b"...", "\u2026".encode())
_ENDS = (b".", b"!", b"?", b'"', b":", b";", "\u2026".encode())
MEASURES = (
    "n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words",
    "n_distinct", "longest_word", "n_letters", "n_digits", "n_capitals", "n_bullets", "n_ellipses", "n_ended", "n_links", "n_braces", "n_control",
)


def repeated(words: list[bytes], width: int = 3) -> int:
    """Words inside windows of ``width`` words that the text holds twice or more."""
    n = len(words) - width + 1
    if n < 2:
        return 0
    ids: dict[bytes, int] = {}
    w = np.fromiter((ids.setdefault(x, len(ids)) for x in words), np.int64, len(words))
    if len(ids) == len(words):
        return 0
    key = w[:n].copy()
    for k in range(1, width):
        # ranks of the prefixes keep the key in 64 bits for any width and length
        key = key * len(ids) + w[k : n + k]
        if k + 1 < width and len(ids) > 1 << 20:
            key = np.unique(key, return_inverse=True)[1]
    order = np.argsort(key, kind="stable")
    same = key[order[1:]] == key[order[:-1]]
    if not same.any():
        return 0
    hit = np.zeros(n, bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    edge = np.zeros(len(words) + 1, np.int64)
    np.add.at(edge, np.flatnonzero(hit), 1)
    np.add.at(edge, np.flatnonzero(hit) + width, -1)
    return int((np.cumsum(edge) > 0).sum())


def measure(text: bytes) -> tuple[int, ...]:
    """The measurements of one UTF-8 text, in the order of MEASURES."""
    words = text.split()
    chars = len(text.translate(None, _CONTINUATION + _SPACES))
    lines = [x for x in text.split(b"\n") if not x.isspace() and x]
    stripped = [x.strip() for x in lines]
    return (
        len(words), chars, len(text.translate(None, _NOT_SYMBOLS)), len(lines), len(lines) - len(set(lines)), repeated(words),
        len(set(words)), max(map(len, words), default=0), len(text.translate(None, _NOT_LETTERS)), len(text.translate(None, _NOT_DIGITS)), len(text.translate(None, _NOT_CAPITALS)),
        sum(x.startswith(_BULLETS) for x in stripped), sum(x.endswith(_ELLIPSES) for x in stripped), sum(x.endswith(_ENDS) for x in stripped),
        text.count(b"://"), len(text.translate(None, _NOT_BRACES)), len(text.translate(None, _NOT_CONTROL)),
    )


def failures(letters: Column, thresholds: str = "thresholds-1") -> Column:
    """The bits of the rules that the measured columns fail."""
    c, t = F.col, THRESHOLDS[thresholds]
    words, lines = c("n_words"), c("n_lines")
    several = lines >= t["least_lines"]
    failed = {
        "few_words": words < t["few_words"],
        "repeated_windows": 100 * c("n_repeat_words") > t["repeated_windows"] * words,
        "symbols": 100 * c("n_symbols") > t["symbols"] * words,
        "word_length": (c("word_chars") < t["shortest_mean"] * words) | (c("word_chars") > t["longest_mean"] * words),
        "repeated_lines": (c("n_dup_lines") >= t["least_repeated_lines"]) & (100 * c("n_dup_lines") > t["repeated_lines"] * lines),
        "no_letters": ~letters,
        "many_words": words > t["many_words"],
        "long_word": c("longest_word") > t["long_word_bytes"],
        "digits": 100 * c("n_digits") > t["digits"] * c("word_chars"),
        "capitals": 100 * c("n_capitals") > t["capitals"] * c("n_letters"),
        "bullets": several & (100 * c("n_bullets") > t["bullets"] * lines),
        "ellipses": several & (100 * c("n_ellipses") > t["ellipses"] * lines),
        "open_lines": several & (c("n_ended") == 0),
        "few_distinct": (words >= t["least_words"]) & (100 * c("n_distinct") < t["few_distinct"] * words),
        "links": 100 * c("n_links") > t["links"] * words,
        "braces": 100 * c("n_braces") > t["braces"] * words,
        "control": 100 * c("n_control") > t["control"] * c("word_chars"),
    }
    bits = F.lit(0).cast("long")
    for name in RULES:
        bits = bits.bitwiseOR(F.when(failed[name], F.lit(BIT[name])).otherwise(F.lit(0)).cast("long"))
    return bits


def ledger(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", thresholds: str = "thresholds-1") -> DataFrame:
    """One row per document: id, the measurements, ``letters``, ``failed`` bits and the thresholds' version."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    rows = rows.withColumn("letters", F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in arrow.slices(batch, "text"):
                found = np.array([measure(t or b"") for t in arrow.utf8(part, "text")], np.int64).reshape(-1, len(MEASURES))
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), part.column("letters"), *(pa.array(found[:, i]) for i in range(len(MEASURES)))],
                    ["doc_id", "letters", *MEASURES],
                )

    measured = rows.mapInArrow(run, f"doc_id {kind}, letters boolean, " + ", ".join(f"{m} long" for m in MEASURES))
    return measured.withColumns({"failed": failures(F.col("letters"), thresholds), "thresholds": F.lit(thresholds)})


def stored(docs: DataFrame, path: str | None = None, **options: str) -> DataFrame:
    """The ledger of ``docs`` written to ``path`` (else to the shared folder) and read from there."""
    book = ledger(docs, **options)
    if path is None:
        return scratch.cut(book, "ledger")
    book.write.parquet(path)
    return docs.sparkSession.read.schema(book.schema).parquet(path)


def rejudged(book: DataFrame, thresholds: str) -> DataFrame:
    """A ledger whose bits are made by other thresholds from what is stored."""
    return book.withColumns({"failed": failures(F.col("letters"), thresholds), "thresholds": F.lit(thresholds)})


def mask(policy: str) -> int:
    return sum(BIT[r] for r in POLICIES[policy].rules)


def judged(book: DataFrame, policy: str) -> DataFrame:
    """The ledger with the policy's thresholds; as it is where it has them.

    A ledger holds one version of thresholds.
    """
    wanted = POLICIES[policy].thresholds
    kept = book.filter(F.col("thresholds") != wanted).isEmpty()
    return book if kept else rejudged(book, wanted)


def passes(policy: str) -> Column:
    """Whether a ledger row, judged by the policy's thresholds, fails no rule of the policy."""
    return F.col("failed").bitwiseAND(F.lit(mask(policy)).cast("long")) == 0


def ablation(book: DataFrame, policy: str) -> DataFrame:
    """Per rule of the policy: documents that fail it, that fail it alone, and that pass when it is left out.

    One aggregation over the failure bits; no text is read.
    """
    bits = F.col("failed").bitwiseAND(F.lit(mask(policy)).cast("long"))
    sums = []
    for r in POLICIES[policy].rules:
        b = F.lit(BIT[r]).cast("long")
        without = bits.bitwiseAND(F.lit(mask(policy) & ~BIT[r]).cast("long"))
        sums.append(F.struct(F.lit(r).alias("rule"), F.count_if(bits.bitwiseAND(b) != 0).alias("n_failed"), F.count_if(bits == b).alias("n_failed_alone"), F.count_if(without == 0).alias("n_kept_without")))
    return judged(book, policy).agg(F.array(*sums).alias("r")).select(F.inline("r"))
