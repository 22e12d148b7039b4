"""Web archives: records written and read back through Spark, captures merged into global order."""

from __future__ import annotations

import hashlib
import io
import math
import zlib
from collections.abc import Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, new_path, table

#: Payloads of at least so many bytes are stored once.
LEAST = 1000
#: Records in one archive file, which one task reads whole.
PER_FILE = 5000
#: Captures in one range of the merge.
PER_RANGE = 50_000
CRLF = "\r\n"
CAPTURES = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, url_key string, captured long, intact boolean, run string, seq long"
MERGED = CAPTURES.replace(", run string, seq long", ", capture_order long")


def url_key(url: str) -> str:
    """Host labels reversed, then path and query: one site's captures sort together."""
    try:
        parts = urlsplit(url)
        host = ",".join(reversed((parts.hostname or "").split(".")))
    except ValueError:
        return url
    return f"{host}){parts.path or '/'}" + (f"?{parts.query}" if parts.query else "")


def record_types(pages: DataFrame) -> DataFrame:
    """Adds digest, bytes, kind and refers: of equal payloads of LEAST bytes or more the largest page_id is the response.

    Rows that tie on that page_id are all responses; where all its page_ids are null, so is the whole group.
    The payload moves once, by digest; a hot digest is split by the adaptive join.
    """
    own = pages.select("page_id", F.coalesce("url", F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    own = own.withColumn("bytes", F.octet_length("html").cast("long")).withColumn("digest", F.sha1(F.col("html").cast("binary")))
    first = own.where(F.col("bytes") >= LEAST).groupBy("digest", "bytes").agg(F.max("page_id").alias("keeper"), F.count(F.lit(1)).alias("n")).where("n > 1")
    first = first.select(F.col("digest").alias("d"), "keeper")
    out = own.join(first, (F.col("digest") == F.col("d")) & (F.col("bytes") >= LEAST), "left")
    again = F.col("keeper").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("keeper"))
    return out.select("page_id", "url", "html", "bytes", "digest", F.when(again, "revisit").otherwise("response").alias("kind"), F.when(again, F.col("keeper")).alias("refers"))


def records(typed: DataFrame) -> DataFrame:
    """One string per record: header, blank line, payload (none in a revisit). The writer's separator ends it."""
    date = F.date_format(F.timestamp_seconds(F.lit(1_500_000_000) + F.pmod(F.coalesce("page_id", F.lit(0)), F.lit(100_000_000))), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    urn = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("none")), F.lit(">"))
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))
    revisit = F.col("kind") == "revisit"
    clean = F.regexp_replace("url", r"[\x00-\x20\x7f]", "%20")
    return typed.select(
        F.concat(
            F.lit("WARC/1.1" + CRLF),
            line("WARC-Type", F.col("kind")),
            line("WARC-Record-ID", urn(F.col("page_id"))),
            line("WARC-Target-URI", clean),
            line("WARC-Date", date),
            F.when(revisit, F.concat(line("WARC-Refers-To", urn(F.col("refers"))), line("WARC-Profile", F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")))).otherwise(F.lit("")),
            line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))),
            line("X-Payload-Length", F.col("bytes").cast("string")),
            line("Content-Type", F.lit("text/html; charset=utf-8")),
            line("Content-Length", F.when(revisit, F.lit("0")).otherwise(F.col("bytes").cast("string"))),
            F.lit(CRLF),
            F.when(revisit, F.lit("")).otherwise(F.col("html")),
        ).alias("value")
    )


def write_archives(pages: DataFrame, path: str, per_file: int = PER_FILE) -> None:
    """Gzip archives under `path`, at most `per_file` records in each; blank lines between records as the format asks."""
    records(record_types(pages)).write.option("lineSep", CRLF * 2).option("compression", "gzip").option("maxRecordsPerFile", per_file).text(path)


def parse(stream: io.BufferedIOBase) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and payload of each record; lengths come from the header, so payloads may hold anything."""
    while True:
        line = stream.readline()
        if not line:
            return
        if line in (b"\r\n", b"\n"):
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not a record: {line[:40]!r}")
        head: dict[str, str] = {}
        while (line := stream.readline()) not in (b"\r\n", b""):
            name, _, value = line.decode("utf-8").rstrip("\r\n").partition(": ")
            head[name] = value
        body = stream.read(int(head["Content-Length"]))
        if len(body) != int(head["Content-Length"]):
            raise ValueError("record cut short")
        yield head, body


def _urn(text: str | None) -> int | None:
    return None if not text or text.endswith(":none>") else int(text[10:-1])


def _seconds(text: str) -> int:
    from datetime import datetime, timezone

    return int(datetime.strptime(text, "%Y-%m-%dT%H:%M:%SZ").replace(tzinfo=timezone.utc).timestamp())


def _order(c: tuple) -> tuple:
    return c[6], c[7], c[0] is not None, c[0] or 0


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [()] * len(schema)
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)


def _schema(extra: list[tuple[str, pa.DataType]]) -> pa.Schema:
    base = [("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string()), ("url_key", pa.string()), ("captured", pa.int64()), ("intact", pa.bool_())]
    return pa.schema(base + extra)


def read_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each archive (path, content) becomes one sorted run of captures."""
    schema = _schema([("run", pa.string()), ("seq", pa.int64())])
    for batch in batches:
        for path, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            stream = io.BufferedReader(_Gunzip(memoryview(content.as_buffer())))
            found = []
            for head, body in parse(stream):
                digest, kind = head["WARC-Payload-Digest"][5:], head["WARC-Type"]
                intact = kind == "revisit" or hashlib.sha1(body).hexdigest() == digest
                found.append((_urn(head["WARC-Record-ID"]), int(head["X-Payload-Length"]), digest, kind, _urn(head.get("WARC-Refers-To")), head["WARC-Target-URI"], url_key(head["WARC-Target-URI"]), _seconds(head["WARC-Date"]), intact))
            found.sort(key=_order)
            yield _batch([(*c, path, k) for k, c in enumerate(found)], schema)


class _Gunzip(io.RawIOBase):
    """Decompresses step by step, members one after another, so a file is never held whole in plain form."""

    def __init__(self, data: memoryview) -> None:
        self.data, self.at, self.z, self.rest = data, 0, zlib.decompressobj(31), b""

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        out = b""
        while not out:
            if self.z.eof:
                self.at -= len(self.z.unused_data)
                self.z = zlib.decompressobj(31)
            chunk = self.z.unconsumed_tail
            if not chunk:
                if self.at >= len(self.data):
                    return 0
                chunk = self.data[self.at : self.at + 65536]
                self.at += len(chunk)
            out = self.z.decompress(chunk, len(into))
        into[: len(out)] = out
        return len(out)


class LoserTree:
    """Merges sorted runs: an inner node keeps the loser of its match, the winner goes up; log2(k) matches a row."""

    def __init__(self, runs: list[Iterator[tuple]], order) -> None:
        self.order, self.runs = order, runs
        self.heads = [next(r, None) for r in runs]
        self.keys = [None if h is None else order(h) for h in self.heads]
        k = len(runs)
        self.losers = [-1] * k
        self.winner = self._build(1) if k > 1 else 0

    def _beats(self, a: int, b: int) -> bool:
        x, y = self.keys[a], self.keys[b]
        return y is None or (x is not None and (x, a) < (y, b))

    def _build(self, node: int) -> int:
        k = len(self.runs)
        if node >= k:
            return node - k
        a, b = self._build(2 * node), self._build(2 * node + 1)
        win, lose = (a, b) if self._beats(a, b) else (b, a)
        self.losers[node] = lose
        return win

    def __iter__(self) -> Iterator[tuple]:
        k = len(self.runs)
        while k and self.heads[self.winner] is not None:
            w = self.winner
            yield self.heads[w]
            self.heads[w] = next(self.runs[w], None)
            self.keys[w] = None if self.heads[w] is None else self.order(self.heads[w])
            node = (w + k) // 2
            while node >= 1:
                if self._beats(self.losers[node], w):
                    self.losers[node], w = w, self.losers[node]
                node //= 2
            self.winner = w


def merge_range(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One key range: rows arrive grouped by run and sorted inside it; a loser tree merges the runs."""
    from pyspark import TaskContext

    runs: list[list[tuple]] = []
    last = None
    for batch in batches:
        for c in zip(*(col.to_pylist() for col in batch.columns), strict=True):
            if c[9] != last:
                runs.append([])
                last = c[9]
            runs[-1].append(c[:9])
    schema, base, out, n = _schema([("capture_order", pa.int64())]), TaskContext.get().partitionId() << 33, [], 0
    for c in LoserTree([iter(r) for r in runs], _order):
        out.append((*c, base + n))
        n += 1
        if len(out) == 10_000:
            yield _batch(out, schema)
            out = []
    yield _batch(out, schema)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """Archives under `path` -> captures; any file system that Spark reads."""
    return spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("path", "content").mapInArrow(read_runs, CAPTURES)


def merge_captures(captures: DataFrame, per_range: int = PER_RANGE) -> DataFrame:
    """Sorted runs -> one global order by URL key, time and page; capture_order rises along it.

    Ranges are cut on all three, so a URL with most of the captures spans many ranges.
    """
    ranges = max(1, math.ceil(captures.count() / per_range))
    dealt = captures.repartitionByRange(ranges, "url_key", "captured", "page_id")
    return dealt.sortWithinPartitions("run", "seq").mapInArrow(merge_range, MERGED)


def capture_history(pages: DataFrame, path: str | None = None) -> DataFrame:
    """Writes one record per page, reads the archives back and returns the merged captures.

    -> page_id, payload_bytes, payload_digest, record_type, refers_to, url, url_key, captured, intact, capture_order.
    Null html is an empty payload, null url an empty one; null page_ids stay null; repeated rows give records
    of their own. The capture time is 2017-07-14T02:40:00Z plus page_id seconds, as pages carries no time.
    """
    spark = pages.sparkSession
    path = path or new_path(spark, "archives")
    write_archives(pages, path)
    return merge_captures(materialise(read_archives(spark, path), "captures"))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return capture_history(table(spark, sf_dir, "pages"))
