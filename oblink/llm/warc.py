"""Web archives: captures are written as WARC records, read back, and their index runs merged.

Each task sorts its captures by URL key, timestamp and id and writes them as archives of gzip members; so each archive
is a locally sorted run. The archives are read back record by record, and the runs are merged by a k-way loser tree
inside each range of the key space into globally ordered capture histories; ranges hold about RANGE_ROWS index rows, so a
task's memory does not grow with the corpus. Pages have no time of capture: without a column of it, one is made of the id (a
second of the year 2020 or later for each, the same at every run), and only the order of the histories rests on it. Of records with equal payloads of at least
`least_bytes`, the one with the smallest id is the response and the others revisit it.

Archives go to the shared folder; their names carry the task attempt, and only those that the written index names are
read, so a repeated task does no harm. The folder is any that pyarrow and Spark both reach; s3a and s3n are taken as s3. Defined results: a null payload is empty, a null url is an empty key; rows that
repeat the smallest id of a payload are responses too; a row without id revisits, unless no row of its payload has one.
An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterable, Iterator
from datetime import UTC, datetime

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from oblink.llm.shared import new_path, stored, width

ARCHIVE_BYTES, LEVEL, RANGE_ROWS = 16 << 20, 3, 200_000
INDEX = "urlkey string, ts long, archive string, offset long, length long, run string, seq long"
CAPTURE = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, urlkey string, ts long, run string, seq long"


def url_key(url: Column) -> Column:
    """Host labels from the last to the first, then the path and query, lower-cased: one site's captures stand together."""
    low = F.regexp_replace(F.lower(F.trim(F.coalesce(url, F.lit("")))), r"#.*$", "")
    host = F.regexp_extract(low, r"^[a-z][a-z0-9+.-]*://([^/?:]*)", 1)
    rest = F.regexp_replace(low, r"^[a-z][a-z0-9+.-]*://[^/?]*", "")
    return F.concat(F.array_join(F.reverse(F.split(F.regexp_replace(host, r"^www\d*\.", ""), r"\.")), ","), F.lit(")"), F.when(rest == "", "/").otherwise(rest))


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _lines(first: str, headers: Iterable[tuple[str, object]]) -> bytes:
    return (first + "\r\n" + "".join(f"{k}: {v}\r\n" for k, v in headers) + "\r\n").encode()


def record(page_id: int | None, url: str, ts: int, payload: bytes, revisits: int | None, is_revisit: bool) -> bytes:
    """One WARC record as a gzip member. A revisit keeps the HTTP header, and so the payload's length, without payload."""
    http = _lines("HTTP/1.1 200 OK", [("Content-Type", "text/html; charset=utf-8"), ("Content-Length", len(payload))])
    block = http if is_revisit else http + payload
    headers = [
        ("WARC-Type", "revisit" if is_revisit else "response"),
        ("WARC-Record-ID", f"<urn:page:{'' if page_id is None else page_id}>"),
        ("WARC-Date", datetime.fromtimestamp(ts, UTC).strftime("%Y-%m-%dT%H:%M:%SZ")),
        ("WARC-Target-URI", url.replace("\r", "%0D").replace("\n", "%0A")),
        ("WARC-Payload-Digest", f"sha1:{digest(payload)}"),
    ]
    if is_revisit:
        headers += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<urn:page:{revisits}>")]
    headers += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", len(block))]
    z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return z.compress(_lines("WARC/1.1", headers) + block + b"\r\n\r\n") + z.flush()


def parsed(member: bytes) -> tuple[dict[str, str], int, bytes]:
    """Headers of a record, the length that its HTTP header states, and its payload."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.decode().split("\r\n")
    headers = dict(x.split(": ", 1) for x in lines)
    block = rest[: int(headers["Content-Length"])]
    if not first.startswith("WARC/") or rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("no whole WARC record")
    http, _, payload = block.partition(b"\r\n\r\n")
    stated = next(int(x[15:]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:"))
    return headers, stated, payload


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    if uri.startswith("/") or uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(re.sub("^s3[an]:", "s3:", uri))


def decided(pages: DataFrame, least_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", ts_col: str | None = None) -> DataFrame:
    """Captures with their URL key, timestamp, and the id that they revisit. Only hashes and ids are grouped; payloads
    move once, to their digest's row, and adaptive execution can split a digest that many share."""
    ts = F.unix_timestamp(ts_col) if ts_col else F.lit(1_600_000_000) + F.pmod(F.coalesce(F.col(id_col), F.lit(0)), F.lit(100_000_000))
    p = pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), F.encode(F.coalesce(F.col(payload_col).cast("string"), F.lit("")), "utf-8").alias("payload"), ts.cast("long").alias("ts"))
    p = p.withColumn("urlkey", url_key(F.col("url"))).withColumn("sha", F.sha1("payload"))
    firsts = p.where(F.octet_length("payload") >= least_bytes).groupBy("sha").agg(F.min("page_id").alias("first_id"))
    own = p.join(firsts.where("first_id is not null"), "sha", "left")
    return own.select("page_id", "url", "payload", "ts", "urlkey", F.when(~F.col("page_id").eqNullSafe(F.col("first_id")), F.col("first_id")).alias("revisits"))


def write_archives(captures: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """The index of the archives that the captures are written to."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, seq, number = TaskContext.get(), 0, 0
        where, root = opened(folder)
        out, name, at = None, "", 0
        for batch in batches:
            rows: list[tuple] = []
            for page_id, url, payload, ts, urlkey, revisits in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None or at >= archive_bytes:
                    if out is not None:
                        out.close()
                    where.create_dir(root, recursive=True)
                    name, number, at, seq = f"run-{task.partitionId():06d}-{task.taskAttemptId()}-{number:04d}.warc.gz", number + 1, 0, 0
                    out = where.open_output_stream(f"{root}/{name}", compression=None)
                member = record(page_id, url, ts, payload, revisits, revisits is not None)
                out.write(member)
                rows.append((urlkey, ts, name, at, len(member), name, seq))
                at, seq = at + len(member), seq + 1
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], names=["urlkey", "ts", "archive", "offset", "length", "run", "seq"]) if rows else pa.RecordBatch.from_pylist([], pa.schema([("urlkey", pa.string()), ("ts", pa.int64()), ("archive", pa.string()), ("offset", pa.int64()), ("length", pa.int64()), ("run", pa.string()), ("seq", pa.int64())]))
        if out is not None:
            out.close()

    ordered = captures.select("page_id", "url", "payload", "ts", "urlkey", "revisits").sortWithinPartitions("urlkey", "ts", "page_id")
    return ordered.mapInArrow(write, INDEX)


def read_archives(index: DataFrame, folder: str) -> DataFrame:
    """Each record that the index names, read back: digests of responses are computed from their payloads."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, root = opened(folder)
        name, file = None, None
        for batch in batches:
            out = []
            for urlkey, ts, archive, offset, length, run, seq in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if archive != name:
                    if file is not None:
                        file.close()
                    name, file = archive, where.open_input_file(f"{root}/{archive}")
                file.seek(offset)
                headers, stated, payload = parsed(file.read(length))
                own = headers["WARC-Record-ID"][10:-1]
                revisit = headers["WARC-Type"] == "revisit"
                out.append((int(own) if own else None, stated if revisit else len(payload), headers["WARC-Payload-Digest"][5:] if revisit else digest(payload), headers["WARC-Type"], int(headers["WARC-Refers-To"][10:-1]) if revisit else None, urlkey, ts, run, seq))
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], t) for k, t in enumerate(kinds)], names=[x.split()[0] for x in CAPTURE.split(", ")])

    return index.repartition("archive").sortWithinPartitions("archive", "offset").mapInArrow(read, CAPTURE)


class LoserTree:
    """k-way merge: each inner node keeps the loser of its match, so a new head plays log2 k matches up to the root."""

    def __init__(self, runs: list[Iterator[tuple]]):
        self.runs, self.k = runs, max(1, len(runs))
        self.heads = [next(r, None) for r in runs] or [None]
        self.loser = [-1] * self.k
        for i in range(self.k):
            self._play(i)

    def _less(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        return y is None or (x is not None and (x, a) <= (y, b))

    def _play(self, i: int) -> None:
        node = (i + self.k) // 2
        while node:
            if self.loser[node] < 0:  # the tree is being built: wait here for the other side
                self.loser[node] = i
                return
            if self._less(self.loser[node], i):
                i, self.loser[node] = self.loser[node], i
            node //= 2
        self.loser[0] = i

    def __iter__(self) -> Iterator[tuple]:
        while (i := self.loser[0]) >= 0 and self.heads[i] is not None:
            yield self.heads[i]
            self.heads[i] = next(self.runs[i], None)
            self._play(i)


def merge_runs(captures: DataFrame, range_rows: int = RANGE_ROWS) -> DataFrame:
    """All captures in global order of (urlkey, ts, page_id): ranges of the key space are dealt out by sampled bounds,
    and in each the runs' parts, sorted as they came, are merged. The id and the place in the run are part of the key, so
    neither one URL nor rows that are equal can fill a range."""

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        whole = pa.Table.from_batches(parts)
        cols = [whole.column(c).to_pylist() for c in ("urlkey", "ts", "page_id", "run")]
        runs: dict[str, list[tuple]] = {}
        for i, (u, t, p, run) in enumerate(zip(*cols, strict=True)):
            runs.setdefault(run, []).append((u, t, -1 if p is None else p, i))
        del cols
        order = [x[3] for x in LoserTree([iter(r) for r in runs.values()])]
        for k in range(0, len(order), 10_000):
            yield whole.take(pa.array(order[k : k + 10_000])).combine_chunks().to_batches()[0]

    ranges = max(width(captures.sparkSession), -(-captures.count() // range_rows))
    dealt = captures.repartitionByRange(ranges, "urlkey", "ts", "page_id", "run", "seq").sortWithinPartitions("run", "seq")
    return dealt.mapInArrow(merged, CAPTURE)


def archive(pages: DataFrame, least_bytes: int = 0, folder: str | None = None, archive_bytes: int = ARCHIVE_BYTES, **columns: str) -> DataFrame:
    """Writes the pages as archives, reads them back, and gives their captures in global order."""
    folder = folder or new_path(pages.sparkSession, "warc")
    index = stored(write_archives(decided(pages, least_bytes, **columns), folder, archive_bytes), "runs")
    return merge_runs(stored(read_archives(index, folder), "captures"))
