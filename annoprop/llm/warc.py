"""Web archives and the index over their captures.

Pages become WARC records: payloads that several pages share are written once
as a response, the others revisit it. Each writing task makes archive files of
its own in the shared folder, one gzip member per record. The archives are then
read back record by record; each reading task writes what it saw as a capture
run sorted by URL key and timestamp. Runs are merged by loser trees, range by
range of the key: a merging task opens its slice of each run and keeps one
batch of each in memory. More runs than a merge may open are merged in passes,
and each pass cuts its groups of runs by ranges of the key as well, so a run is
a row of files whose bounds are known and a task opens only those it needs.

Files are named by task attempt and listed in the manifest that the writing
stage returns, so what a lost or repeated attempt leaves behind is not read.

Edge cases: a null html is an empty payload; a null or malformed url has a key
of its own text; payloads below the bound are responses whatever they equal; a
null id is an id like any other, smaller than all, without a number in its
record; rows with equal ids have records of their own, told apart by a random
part of the record's id, and of equal payloads under the largest id all are
responses; a capture without a time stands at the epoch's begin; an empty table
gives an empty result.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import uuid
import zlib
from collections.abc import Callable, Iterator
from urllib.parse import urlsplit

import pyarrow as pa
import pyarrow.fs
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.llm import arrow, scratch

#: Payloads from this many bytes are written once.
LEAST_SHARED = 1000
#: An archive file is closed beyond this size.
ARCHIVE_BYTES = 256 << 20
#: Runs that one merge opens, and rows of a run read at once.
FAN_IN = 64
RUN_BATCH = 2048
#: Captures in one range of the merged index.
RANGE_ROWS = 50_000
#: Rows of a file that a pass writes.
PIECE_ROWS = 1_000_000
#: Timestamps count seconds from here, by page id, where pages have none.
EPOCH = 1_600_000_000
#: Where a null id stands among ids.
_NO_ID = -(1 << 63)

INDEX = pa.schema([
    ("url_key", pa.string()), ("stamp", pa.int64()), ("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()),
    ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("archive", pa.string()), ("offset", pa.int64()),
])
INDEX_SQL = "url_key string, stamp long, page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, archive string, offset long"


def opened(path: str) -> tuple[pa.fs.FileSystem, str]:
    return pa.fs.FileSystem.from_uri(path)


def url_key(url: str) -> str:
    """Host labels from the right, then path and sorted query, lower-cased."""
    try:
        parts = urlsplit(url.strip())
        host = (parts.hostname or "").removeprefix("www.")
        port = f":{parts.port}" if parts.port not in (None, 80, 443) else ""
    except ValueError:
        return url.lower()
    if not host:
        return url.lower()
    query = "&".join(sorted(parts.query.lower().split("&"))) if parts.query else ""
    return ",".join(reversed(host.split("."))) + port + ")" + (parts.path.lower().rstrip("/") or "/") + (f"?{query}" if query else "")


def _urn(page_id: int | None, part: str = "") -> str:
    """A page's name; a record's has a part of its own."""
    return f"<urn:page:{'-' if page_id is None else page_id}{':' * bool(part)}{part}>"


def record(kind: str, page_id: int | None, url: str, stamp: str, payload: bytes, digest: str, length: int, refers_to: int | None) -> bytes:
    """One WARC record, not compressed."""
    fields = [
        ("WARC-Type", kind), ("WARC-Record-ID", _urn(page_id, uuid.uuid4().hex)), ("WARC-Target-URI", url), ("WARC-Date", stamp),
        ("WARC-Payload-Digest", f"sha1:{digest}"), ("X-Payload-Length", str(length)), ("Content-Type", "application/http;msgtype=response"),
    ]
    if kind == "revisit":
        fields += [("WARC-Refers-To", _urn(refers_to)), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    body = http if kind == "revisit" else http + payload
    head = "".join(f"{k}: {v}\r\n" for k, v in [*fields, ("Content-Length", str(len(body)))])
    return b"WARC/1.1\r\n" + head.encode() + b"\r\n" + body + b"\r\n\r\n"


def shared_payloads(pages: DataFrame) -> DataFrame:
    """Rows (page_id, url, html, digest) with the page that each revisits, or null."""
    heavy = F.octet_length("html") >= LEAST_SHARED
    several = pages.filter(heavy).groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count(F.lit(1)).alias("k")).filter("k > 1")
    # written first: a join of two plain shuffles can deal out a payload that very many pages share
    digests = scratch.cut(several.select("digest", "keeper"), "digests")
    joined = pages.filter(heavy).join(digests, "digest", "left")
    revisits = F.coalesce(F.col("page_id"), F.lit(_NO_ID)) != F.col("keeper")
    rows = joined.withColumn("refers_to", F.when(revisits, F.col("keeper"))).drop("keeper")
    # light payloads share nothing and move nowhere
    return rows.unionByName(pages.filter(~heavy).withColumn("refers_to", F.lit(None).cast("long")))


def write_archives(rows: DataFrame, folder: str) -> DataFrame:
    """Archives written from (page_id, url, html, digest, refers_to, stamp): archive, records, bytes."""

    archive_bytes = ARCHIVE_BYTES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = opened(folder)
        fs.create_dir(base, recursive=True)
        done: list[tuple[str, int, int]] = []
        out, name, n = None, "", 0
        for batch in batches:
            for part in arrow.slices(batch, "html"):
                columns = [part.column(c).to_pylist() for c in ("page_id", "url", "digest", "refers_to", "stamp")]
                for page_id, url, digest, refers_to, stamp, html in zip(*columns, arrow.utf8(part, "html")):
                    if out is None:
                        name, n = f"{base}/{uuid.uuid4().hex}.warc.gz", 0
                        out = fs.open_output_stream(name, compression=None, buffer_size=1 << 20)
                    clean = re.sub(r"[\r\n]", "", url or "")
                    kind = "response" if refers_to is None else "revisit"
                    made = record(kind, page_id, clean, stamp, html or b"", digest, len(html or b""), refers_to)
                    squeeze = zlib.compressobj(1, wbits=31)
                    out.write(squeeze.compress(made) + squeeze.flush())
                    n += 1
                    if out.tell() >= archive_bytes:
                        done.append((name, n, out.tell()))
                        out.close()
                        out = None
        if out is not None:
            done.append((name, n, out.tell()))
            out.close()
        yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done], t) for k, t in enumerate((pa.string(), pa.int64(), pa.int64()))], ["archive", "records", "bytes"])

    return scratch.cut(rows.select("page_id", "url", "html", "digest", "refers_to", "stamp").mapInArrow(run, "archive string, records long, bytes long"), "archives")


def members(stream, size: int = 1 << 20) -> Iterator[tuple[int, bytes]]:
    """(offset, content) of each gzip member of a stream."""
    at, rest = 0, b""
    while True:
        if not rest:
            rest = stream.read(size)
            if not rest:
                return
        grow, parts, begun = zlib.decompressobj(wbits=31), [], at
        while not grow.eof:
            parts.append(grow.decompress(rest))
            at += len(rest) - len(grow.unused_data)
            rest = grow.unused_data
            if not grow.eof:
                rest = stream.read(size)
                if not rest:
                    raise EOFError("the archive ends inside a record")
        yield begun, b"".join(parts)


def parsed(content: bytes) -> tuple[dict[str, str], bytes]:
    """A record's fields and payload."""
    head, _, rest = content.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode("utf-8").split("\r\n")[1:])
    body = rest[: int(fields["Content-Length"])]
    return fields, body.partition(b"\r\n\r\n")[2]


def _id(urn: str) -> int | None:
    name = urn[len("<urn:page:") : -1].partition(":")[0]
    return None if name == "-" else int(name)


def captures(fs: pa.fs.FileSystem, archive: str) -> Iterator[dict]:
    """Index rows of an archive; a response's payload is digested anew."""
    with fs.open_input_stream(archive, compression=None, buffer_size=1 << 20) as stream:
        for offset, content in members(stream):
            fields, payload = parsed(content)
            digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
            kind = fields["WARC-Type"]
            if kind == "response" and (hashlib.sha1(payload).hexdigest() != digest or len(payload) != int(fields["X-Payload-Length"])):
                raise ValueError(f"{archive} at {offset}: the payload isn't what its record says")
            yield {
                "url_key": url_key(fields["WARC-Target-URI"]), "stamp": int(re.sub("[^0-9]", "", fields["WARC-Date"])), "page_id": _id(fields["WARC-Record-ID"]), "url": fields["WARC-Target-URI"],
                "payload_bytes": int(fields["X-Payload-Length"]), "payload_digest": digest, "record_type": kind,
                "refers_to": _id(fields["WARC-Refers-To"]) if kind == "revisit" else None, "archive": archive, "offset": offset,
            }


def place(row: dict) -> tuple:
    return row["url_key"], row["stamp"], _NO_ID if row["page_id"] is None else row["page_id"], row["archive"], row["offset"]


#: Captures sorted in memory at once; an archive with more gives several runs.
RUN_ROWS = 100_000


#: Places in a run's manifest: each stands for so many captures.
MARK_ROWS = 256
MARK = "struct<url_key: string, stamp: long>"
PIECE = f"run long, file string, n long, lo {MARK}, hi {MARK}, marks array<{MARK}>"
_MARK = pa.struct([("url_key", pa.string()), ("stamp", pa.int64())])
_PIECE = pa.schema([("run", pa.int64()), ("file", pa.string()), ("n", pa.int64()), ("lo", _MARK), ("hi", _MARK), ("marks", pa.list_(_MARK))])


def _mark(row: dict) -> dict:
    return {"url_key": row["url_key"], "stamp": row["stamp"]}


class PieceWriter:
    """Files of sorted captures, and their rows of the manifest."""

    def __init__(self, fs: pa.fs.FileSystem, folder: str, run: int | None, most: int):
        self.fs, self.folder, self.run, self.most = fs, folder, run, most
        fs.create_dir(folder, recursive=True)
        self.pieces: list[dict] = []
        self.out, self.now = None, {}

    def write(self, rows: list[dict]) -> None:
        if self.out is None:
            name = f"{self.folder}/{uuid.uuid4().hex}.parquet"
            self.out = pq.ParquetWriter(name, INDEX, filesystem=self.fs)
            self.now = {"run": self.run, "file": name, "n": 0, "lo": _mark(rows[0]), "hi": None, "marks": []}
        self.out.write_table(pa.Table.from_pylist(rows, INDEX), row_group_size=RUN_BATCH)
        self.now["marks"] += [_mark(r) for r in rows[::MARK_ROWS]]
        self.now["hi"], self.now["n"] = _mark(rows[-1]), self.now["n"] + len(rows)
        if self.now["n"] >= self.most:
            self.close()

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            self.pieces.append(self.now)
            self.out = None

    def manifest(self) -> pa.RecordBatch:
        self.close()
        return pa.RecordBatch.from_pylist(self.pieces, _PIECE)


def write_runs(archives: DataFrame, folder: str) -> DataFrame:
    """Sorted capture runs of the archives, each one file: the manifest, without numbers of runs."""
    run_rows = RUN_ROWS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = opened(folder)
        out, held = PieceWriter(fs, base, None, 1), []

        def flush() -> None:
            held.sort(key=place)
            out.write(held)
            held.clear()

        for batch in batches:
            for archive in batch.column("archive").to_pylist():
                for row in captures(fs, archive):
                    held.append(row)
                    if len(held) >= run_rows:
                        flush()
        if held:
            flush()
        yield out.manifest()

    return scratch.cut(archives.select("archive").mapInArrow(run, PIECE), "runs")


class LoserTree:
    """Merges sorted iterators; each step replays the matches on one leaf's path only."""

    def __init__(self, inputs: list[Iterator[dict]], key: Callable[[dict], tuple] = place):
        self.inputs, self.key = inputs, key
        self.heads = [next(i, None) for i in inputs]
        self.keys = [None if h is None else key(h) for h in self.heads]
        self.k = max(1, len(inputs))
        self.losers = [-1] * self.k
        self.winner = -1
        for leaf in range(len(inputs)):
            self._play(leaf)

    def _beats(self, a: int, b: int) -> bool:
        """Whether leaf ``a`` goes before ``b``; ended inputs go last."""
        if self.keys[a] is None or self.keys[b] is None:
            return self.keys[b] is None and (self.keys[a] is not None or a < b)
        return (self.keys[a], a) < (self.keys[b], b)

    def _play(self, leaf: int) -> None:
        node = (leaf + self.k) // 2
        while node > 0:
            other = self.losers[node]
            if other == -1:
                # the match waits for its second player
                self.losers[node] = leaf
                return
            if self._beats(other, leaf):
                self.losers[node], leaf = leaf, other
            node //= 2
        self.winner = leaf

    def __iter__(self) -> Iterator[dict]:
        while self.inputs and self.keys[self.winner] is not None:
            leaf = self.winner
            yield self.heads[leaf]
            head = next(self.inputs[leaf], None)
            self.heads[leaf], self.keys[leaf] = head, None if head is None else self.key(head)
            self._play(leaf)


Key = tuple[str, int]


def key_of(mark: dict | None) -> Key | None:
    return None if mark is None else (mark["url_key"], mark["stamp"])


def part_of_run(fs: pa.fs.FileSystem, run: str, lo: Key | None, hi: Key | None) -> Iterator[dict]:
    """Rows of a file with lo <= (url_key, stamp) < hi, a row group at a time from the first that can hold one."""
    with pq.ParquetFile(run, filesystem=fs) as file:
        groups = range(file.metadata.num_row_groups)
        first = 0
        if lo is not None:
            # groups are sorted, so the first whose largest key reaches lo is found by halving
            first = bisect.bisect_left(groups, lo[0], key=lambda g: file.metadata.row_group(g).column(0).statistics.max)
        for g in groups[first:]:
            for row in file.read_row_group(g).to_pylist():
                at = (row["url_key"], row["stamp"])
                if hi is not None and at >= hi:
                    return
                if lo is None or at >= lo:
                    yield row


def overlapping(pieces: list[tuple[Key, Key, str]], lo: Key | None, hi: Key | None) -> list[str]:
    """Files that may hold keys from ``lo`` on and before ``hi``."""
    return [f for a, b, f in pieces if (hi is None or a < hi) and (lo is None or b >= lo)]


def _merged(jobs: DataFrame, known: list[dict], runs_at: str, to: str | None) -> DataFrame:
    """Merge, for each row (of, lo, hi) of ``jobs``, the slices of the runs numbered ``of``.

    Gives rows of the index, or with ``to`` the manifest of new runs.
    ``known`` is the manifest; it holds a row for each file of 100,000 captures
    or more and is broadcast.
    """
    by: dict[int, list[tuple[Key, Key, str]]] = {}
    for p in known:
        by.setdefault(p["run"] // FAN_IN, []).append((key_of(p["lo"]), key_of(p["hi"]), p["file"]))
    table = jobs.sparkSession.sparkContext.broadcast(by)
    piece_rows = PIECE_ROWS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = opened(runs_at)
        for batch in batches:
            for job in batch.to_pylist():
                lo, hi = key_of(job["lo"]), key_of(job["hi"])
                inputs = [part_of_run(fs, f, lo, hi) for f in overlapping(table.value.get(job["of"], []), lo, hi)]
                merged = iter(LoserTree(inputs))
                out = None if to is None else PieceWriter(fs, opened(to)[1], job["of"], piece_rows)
                while held := [row for _, row in zip(range(RUN_BATCH), merged)]:
                    if out is None:
                        yield pa.RecordBatch.from_pylist(held, INDEX)
                    else:
                        out.write(held)
                if out is not None:
                    yield out.manifest()

    return jobs.mapInArrow(run, INDEX_SQL if to is None else PIECE)


def edges(marks: DataFrame, rows: int, total: int) -> list[tuple[Key | None, Key | None]]:
    """Ranges of about ``rows`` captures each, from the runs' marks.

    About four marks for each range are picked by a hash and collected.
    """
    n = total // rows + 1
    if n == 1:
        return [(None, None)]
    share = min(1.0, 4 * n * MARK_ROWS / max(1, total))
    picked = marks.distinct().filter(F.pmod(F.xxhash64("url_key", "stamp"), F.lit(1 << 20)) < (1 << 20) * share).orderBy("url_key", "stamp").collect()
    step = max(1, len(picked) // n)
    cuts = [None, *((r["url_key"], r["stamp"]) for r in picked[step::step]), None]
    return list(zip(cuts, cuts[1:]))


def merged_index(spark: SparkSession, runs: DataFrame, folder: str) -> DataFrame:
    """All captures in the order of key, timestamp and page: one part per range."""
    job = f"of long, lo {MARK}, hi {MARK}"
    total = runs.agg(F.sum("n")).first()[0] or 0
    known = [r | {"run": i} for i, r in enumerate(x.asDict(recursive=True) for x in runs.drop("marks").collect())]
    numbers, level = runs.select(F.inline("marks")), 0
    while max((p["run"] for p in known), default=0) >= FAN_IN:
        groups = sorted({p["run"] // FAN_IN for p in known})
        level += 1
        # every group is cut at the same keys, so that a task writes about one file
        cuts = edges(numbers, PIECE_ROWS * len(groups), total)
        jobs = spark.createDataFrame([(g, lo, hi) for g in groups for lo, hi in cuts], job).repartition(len(groups) * len(cuts))
        merged = scratch.cut(_merged(jobs, known, folder, f"{folder}/level{level}"), "level")
        known = [x.asDict(recursive=True) for x in merged.drop("marks").collect()]
        numbers = merged.select(F.inline("marks"))
    jobs = [(0, lo, hi) for lo, hi in edges(numbers, RANGE_ROWS, total)] if known else []
    ranges = spark.createDataFrame(jobs, job)
    return _merged(ranges.repartitionByRange(len(jobs), "lo") if jobs else ranges, known, folder, None)


@scratch.tidied
def archive(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", stamp_col: str | None = None, folder: str | None = None) -> DataFrame:
    """Write ``pages`` as archives, read them back, and return the merged index of all captures.

    The archives go to ``folder``/archives. Without a folder they stand, as the
    runs do that the index is merged from, in the shared folder until the
    process ends.
    """
    spark = pages.sparkSession
    html = F.coalesce(F.col(html_col).cast("string"), F.lit(""))
    seconds = F.col(stamp_col).cast("timestamp") if stamp_col else F.timestamp_seconds(F.lit(EPOCH) + F.pmod(F.col(id_col), F.lit(1 << 28)))
    seconds = F.coalesce(seconds, F.timestamp_seconds(F.lit(EPOCH)))
    rows = pages.select(
        F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), html.alias("html"), F.sha1(html.cast("binary")).alias("digest"),
        F.date_format(seconds, "yyyy-MM-dd'T'HH:mm:ss'Z'").alias("stamp"),
    )
    own = scratch.held(spark, "warc")
    return _archived(rows, folder or own, own)


def _archived(rows: DataFrame, folder: str, own: str) -> DataFrame:
    archives = write_archives(shared_payloads(rows), f"{folder}/archives")
    files = archives.select("archive")
    runs = write_runs(files.repartition(max(1, files.count())), f"{own}/runs")
    return merged_index(rows.sparkSession, runs, own)
