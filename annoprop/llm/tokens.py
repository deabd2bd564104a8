"""Token counts through a whole-token shortcut.

A byte-pair vocabulary is examined once: a string that the tokenizer encodes
alone as a single token needs no merging wherever it stands as a pre-token.
Those pre-tokens count one each; only the others are merged, each distinct
one once while it stays in a bounded cache.

Texts are cut at ASCII white space first. That is exact for a tokenizer whose
pre-tokens never hold white space and whose normaliser never joins characters
over a blank. Words with characters outside a range where lower-casing and
composition are context-free, and words holding a special token's string, are
encoded by the library as they stand.

Edge cases: null and empty texts have 0 bytes and 0 tokens; white space alone
has 0 tokens; rows repeat as often as the input repeats them; an empty table
gives an empty result.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from annoprop.llm import arrow

# The pre-token pattern of the vocabulary file.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

_MARKS = b".,;:!?"

#: Distinct words remembered by a worker; beyond it the memory starts anew.
CACHE_WORDS = 300_000


class WordCounter:
    """Counts tokens of blank-free words for one tokenizer file."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.pieces = regex.compile(PRE_TOKEN)
        # lower-casing and composition act on single characters up to U+024F, but for U+0130
        self.plain = regex.compile("[\x21-\x7e\xa1-įı-ɏ]+")
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.whole = self.prove()
        self.words: dict[bytes, int] = {}

    def prove(self) -> frozenset[str]:
        """Vocabulary strings that are a pre-token and encode alone as one token."""
        names = [v[:-4] for v in self.tokenizer.get_vocab() if v.endswith("</w>")]
        names = [n for n in names if n.isascii() and n.isprintable() and " " not in n and n == n.lower()]
        names = [n for n in names if self.pieces.fullmatch(n)]
        ids = self.tokenizer.encode_batch(names, add_special_tokens=False)
        return frozenset(n for n, e in zip(names, ids) if len(e.ids) == 1)

    def merged(self, texts: list[str]) -> list[int]:
        return [len(e.ids) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, words: set[bytes]) -> None:
        """Add counts of words not met before."""
        rest: dict[str, int] = {}
        split: list[tuple[bytes, int, tuple[str, ...] | list[str]]] = []
        whole, plain = self.whole, self.plain.fullmatch
        special = any(x in b"\n".join(words).decode("utf-8", "replace") for x in self.special)
        for w in words:
            core = w.rstrip(_MARKS)
            s = core.decode("utf-8", "replace")
            if s.isalpha() and plain(s):
                # letters, and marks after them: one pre-token of each
                low = s.lower()
                tail = () if len(core) == len(w) else (w[len(core):].decode(),)
                parts: tuple[str, ...] | list[str] = (low, *tail)
            else:
                s = w.decode("utf-8", "replace")
                if not plain(s) or special and any(x in s for x in self.special):
                    rest[s] = 0
                    split.append((w, 0, (s,)))
                    continue
                parts = self.pieces.findall(s.lower())
            left = [p for p in parts if p not in whole]
            for p in left:
                rest[p] = 0
            split.append((w, len(parts) - len(left), left))
        if rest:
            rest.update(zip(rest, self.merged(list(rest))))
        for w, n, left in split:
            self.words[w] = n + sum([rest[p] for p in left]) if left else n

    def count(self, texts: list[bytes | None]) -> list[int]:
        """Tokens of each text."""
        out: list[int] = []
        waiting: list[list[bytes]] = []
        new: set[bytes] = set()

        def count_waiting() -> None:
            if new:
                self.learn(new)
            out.extend(sum(map(self.words.__getitem__, words)) for words in waiting)
            waiting.clear()
            new.clear()

        for t in texts:
            words = (t or b"").split()
            unknown = set(words).difference(self.words)
            # what is remembered for texts that wait must not go before they are counted
            if len(self.words) + len(new) + len(unknown) > CACHE_WORDS:
                count_waiting()
                self.words.clear()
                # a text with more words than the memory holds is counted in parts
                if len(set(words)) > CACHE_WORDS // 2:
                    out.append(self._in_parts(words))
                    continue
                unknown = set(words)
            new |= unknown
            waiting.append(words)
        count_waiting()
        return out

    def _in_parts(self, words: list[bytes], step: int = 50_000) -> int:
        total = 0
        for i in range(0, len(words), step):
            part = words[i : i + step]
            self.words.clear()
            self.learn(set(part))
            total += sum(map(self.words.__getitem__, part))
        return total


_COUNTERS: dict[str, WordCounter] = {}


def counter(path: str) -> WordCounter:
    if path not in _COUNTERS:
        _COUNTERS[path] = WordCounter(path)
    return _COUNTERS[path]


def count_tokens(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 2048) -> DataFrame:
    """One row per row of ``docs``: id, n_bytes, n_tokens, over_limit.

    ``tokenizer_path`` must be readable on every executor (it is part of an
    installed package).
    """
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = counter(tokenizer_path)
        for batch in batches:
            for part in arrow.slices(batch, "text"):
                texts = arrow.utf8(part, "text")
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array([len(t or b"") for t in texts], pa.int64()), pa.array(words.count(texts), pa.int64())],
                    ["doc_id", "n_bytes", "n_tokens"],
                )

    counted = rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long")
    over: Column = F.col("n_tokens") > F.lit(limit)
    return counted.withColumn("over_limit", over)
