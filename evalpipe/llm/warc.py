"""WARC archives of captured pages and their capture index.

Records are written by Spark's text writer with the record terminator as line separator, so the files are WARC, whole-file
gzip by default, on any file system Spark knows, rolled after a number of records; offsets count uncompressed bytes. Of
captures with equal payloads one is a response and the others are revisits that refer to it; payloads are compared by
SHA-1 and length. Payloads move once, however many pages share one.

The index is an external merge. Each archive gives one locally sorted run of capture entries; runs are dealt by range of
(URL key, timestamp, record), so that what a task receives is a sequence of sorted pieces of runs. It merges those with a
loser tree; a buffer beyond the budget, or of very many pieces, becomes one sorted run and goes to the task's private file.
The partitions, one after another, hold globally ordered capture histories, and a URL with very many captures is split by
timestamp and record.

Cases: null payloads are empty; null URLs have an empty key; control characters in URLs are percent-encoded; a repeated
row is a record of its own with an id of its own; of rows with equal payloads and the largest id exactly one is the
response, rows without an id only where none has one; an empty table writes no record and reads an empty index.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import pickle
import re
import shutil
import tempfile
from collections.abc import Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evalpipe.llm.frames import with_groups

RECORDS_PER_FILE = 1000
RUN_ROWS = 20_000
RUNS_IN_MEMORY = 8
#: A buffer of more sorted pieces than this is sorted into one run instead.
MOST_PIECES = 256
#: Fixed values of the format.
END = "\r\n\r\n"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_URN = "urn:evalpipe:page:"
ENTRY = "url_key string, captured string, page_id long, record_type string, payload_bytes long, payload_digest string, refers_to long, url string, file string, offset long, length long"


def url_key(url: str | None) -> str:
    """Sort key of a URL: host labels reversed, without scheme, www, default port and fragment."""
    try:
        p = urlsplit((url or "").strip())
        host = re.sub(r"^www\d*\.", "", (p.hostname or "").lower())
        port = f":{p.port}" if p.port and (p.scheme, p.port) not in (("http", 80), ("https", 443)) else ""
    except ValueError:
        return (url or "").lower()
    key = f"{','.join(reversed(host.split('.')))}{port}){p.path or '/'}" + (f"?{p.query}" if p.query else "")
    return key if host else (url or "").lower()


def _header(v: str | None) -> str:
    return re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", v or "")


def record(page_id: int | None, row: int, url: str | None, payload: str, captured: str, refers_to: tuple[int | None, int] | None) -> str:
    """One record; `row` sets apart rows that share an id. refers_to: id and row of the response that a revisit points to."""
    body = payload.encode()
    sha = base64.b32encode(hashlib.sha1(body).digest()).decode()  # noqa: S324  the format's digest
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(body)}\r\n\r\n"
    urn = lambda i, r: f"<{_URN}{'' if i is None else i}:{r}>"
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if refers_to else 'response'}", f"WARC-Record-ID: {urn(page_id, row)}", f"WARC-Date: {captured}", f"WARC-Target-URI: {_header(url)}", f"WARC-Payload-Digest: sha1:{sha}"]
    if refers_to:
        head += [f"WARC-Profile: {_PROFILE}", f"WARC-Refers-To: {urn(*refers_to)}"]
    size = len(http) + (0 if refers_to else len(body))
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {size}"]
    return "\r\n".join(head) + "\r\n\r\n" + http + ("" if refers_to else payload)


def write_archives(pages: DataFrame, path: str, key: str = "page_id", url: str = "url", payload: str = "html", captured: str | None = None, crawl_date: str = "2024-01-01T00:00:00Z", min_bytes: int = 0, records_per_file: int = RECORDS_PER_FILE, compression: str = "gzip") -> None:
    """Writes a record a row. `captured` names a column of WARC dates as text; without it all have the crawl date."""
    when = F.lit(crawl_date) if captured is None else F.coalesce(F.col(captured).cast("string"), F.lit(crawl_date))
    rows = pages.select(F.col(key).cast("long").alias("id"), F.monotonically_increasing_id().alias("row"), F.col(url).alias("url"), F.coalesce(F.col(payload), F.lit("")).alias("body"), when.alias("captured"))
    rows = rows.withColumn("sha", F.sha1(F.col("body").cast("binary"))).withColumn("n", F.octet_length("body"))
    groups = rows.where(F.col("n") >= min_bytes).groupBy("sha", "n").agg(F.max(F.struct("id", "row")).alias("first"), F.count("*").alias("copies")).where("copies > 1")
    told = with_groups(rows, groups, ["sha", "n"], "copies", pages.count())

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for i, r, u, body, c, first_id, first_row in zip(*(x.to_pylist() for x in b.columns), strict=True):
                out.append(record(i, r, u, body, c, None if first_row is None or first_row == r else (first_id, first_row)))
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.string())], ["value"])

    built = told.select("id", "row", "url", "body", "captured", "first.id", "first.row").toDF("id", "row", "url", "body", "captured", "first_id", "first_row").mapInArrow(build, "value string")
    built.write.option("lineSep", END).option("maxRecordsPerFile", records_per_file).option("compression", compression).text(path)


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes, int, int]]:
    """(headers, block, offset, length) of each record of an uncompressed WARC file."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode().split("\r\n")
        head = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
        n = int(head["Content-Length"])
        if not lines[0].startswith("WARC/") or data[end + 4 + n : end + 8 + n] != b"\r\n\r\n":
            raise ValueError(f"broken record at {at}")
        yield head, data[end + 4 : end + 4 + n], at, end + 8 + n - at
        at = end + 8 + n


def _page(urn: str) -> int | None:
    n = urn.strip("<>").removeprefix(_URN).split(":")[0]
    return int(n) if n else None


def read_captures(spark: SparkSession, path: str) -> DataFrame:
    """One entry a record, an archive's in index order; a response's digest and length are taken from its payload and held
    against its header."""
    try:
        files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt*").load(path).select("path", "content")
    except AnalysisException:
        return spark.createDataFrame([], ENTRY)

    def entries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                name, data = b.column(0)[r].as_py(), b.column(1)[r].as_py()
                data = gzip.decompress(data) if name.endswith(".gz") else data
                out = []
                for head, block, at, n in parse(data):
                    http, _, body = block.partition(b"\r\n\r\n")
                    size = int(re.search(rb"(?i)content-length: (\d+)", http)[1])
                    sha = head["WARC-Payload-Digest"].removeprefix("sha1:")
                    kind = head["WARC-Type"]
                    if kind == "response" and (len(body) != size or base64.b32encode(hashlib.sha1(body).digest()).decode() != sha):  # noqa: S324
                        raise ValueError(f"{name}: digest differs at {at}")
                    out.append((url_key(head["WARC-Target-URI"]), head["WARC-Date"], _page(head["WARC-Record-ID"]), kind, size, sha, _page(head["WARC-Refers-To"]) if kind == "revisit" else None, head["WARC-Target-URI"], name, at, n))
                out.sort(key=_order)
                yield _batch(out)

    return files.mapInArrow(entries, ENTRY)


_NAMES = [x.split()[0] for x in ENTRY.split(", ")]
_KINDS = [pa.int64() if x.endswith("long") else pa.string() for x in ENTRY.split(", ")]


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(_KINDS)], _NAMES)


class LoserTree:
    """k-way merge: inner nodes hold the losers of their matches, so the next winner replays one path to the root."""

    def __init__(self, runs: list[Iterator], key):
        self.runs, self.key, k = [iter(r) for r in runs], key, max(1, len(runs))
        self.k, self.heads = k, [self._next(i) for i in range(k)] if runs else [None]
        self.losers = [-1] * k
        for i in range(k):
            self._play(i)

    def _next(self, i: int):
        x = next(self.runs[i], None)
        return None if x is None else (self.key(x), i, x)

    def _before(self, a: int, b: int) -> bool:
        """-1 waits for no one: it stands for a leaf not yet played and wins."""
        if a < 0 or b < 0:
            return a < 0
        x, y = self.heads[a], self.heads[b]
        return y is None or (x is not None and x[:2] < y[:2]) if x is not None or y is None else False

    def _play(self, i: int) -> None:
        node = (i + self.k) // 2
        while node:
            if self._before(self.losers[node], i):
                self.losers[node], i = i, self.losers[node]
            node //= 2
        self.losers[0] = i

    def __iter__(self) -> Iterator:
        while (i := self.losers[0]) >= 0 and (head := self.heads[i]) is not None:
            yield head[2]
            self.heads[i] = self._next(i)
            self._play(i)


def _order(r: tuple) -> tuple:
    return (r[0], r[1], r[2] is not None, r[2] or 0, r[8] or "", r[9])


def pieces(rows: list[tuple], most: int = MOST_PIECES) -> list[list[tuple]]:
    """The sorted pieces that rows consist of; all rows sorted where there are more than `most`."""
    keys = [_order(r) for r in rows]
    cuts = [i for i in range(1, len(rows)) if keys[i] < keys[i - 1]]
    if len(cuts) >= most:
        return [sorted(rows, key=_order)]
    return [rows[a:z] for a, z in zip([0, *cuts], [*cuts, len(rows)], strict=True)] if rows else []


def merge_index(captures: DataFrame, run_rows: int = RUN_ROWS, in_memory: int = RUNS_IN_MEMORY) -> DataFrame:
    """The entries in global order of URL key, timestamp and record, partition after partition."""
    dealt = captures.select(*_NAMES).repartitionByRange("url_key", "captured", "page_id", "file", "offset")

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        folder, runs, rows, buffers = None, [], [], 0

        def close() -> None:
            nonlocal folder, rows, buffers
            if buffers < in_memory:
                runs.extend(pieces(rows))
            else:
                rows.sort(key=_order)
                folder = folder or tempfile.mkdtemp(prefix="runs-")
                with open(name := f"{folder}/{buffers}", "wb") as f:
                    for lo in range(0, len(rows), 500):
                        pickle.dump(rows[lo : lo + 500], f, 5)
                runs.append(_spilled(name))
            rows, buffers = [], buffers + 1

        try:
            for b in batches:
                rows += zip(*(c.to_pylist() for c in b.columns), strict=True)
                if len(rows) >= run_rows:
                    close()
            if rows:
                close()
            out: list[tuple] = []
            for r in LoserTree(runs, _order) if runs else ():
                out.append(r)
                if len(out) == 5000:
                    yield _batch(out)
                    out = []
            if out:
                yield _batch(out)
        finally:
            if folder:
                shutil.rmtree(folder, ignore_errors=True)

    return dealt.mapInArrow(merge, ENTRY)


def _spilled(name: str) -> Iterator[tuple]:
    with open(name, "rb") as f:
        while True:
            try:
                yield from pickle.load(f)  # noqa: S301  written by this task
            except EOFError:
                return
