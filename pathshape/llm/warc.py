"""WARC archives with revisit records, and their URL index by external merging.

Each writing task fills archive files, one gzip member for each record, and
leaves one run of index lines, sorted by URL key, timestamp and page id. Runs
are merged outside memory: splitters from a bounded sample of their keys cut
the key space into ranges, and each range's stretches of all runs meet in a
loser tree. Splitters are whole keys with timestamp and id, so a URL with very
many captures is cut too. What comes out is every URL's capture history in
global order.
"""

from __future__ import annotations

import gzip
import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from datetime import UTC, datetime, timedelta
from itertools import groupby, islice
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import opened, settled, work_folder

#: Payloads of fewer bytes are always written out.
LEAST_REVISIT = 1000
#: Compressed bytes after which a task begins another archive file.
ROLL = 128 << 20
#: Every so many lines a run's sparse index has an entry.
SPARSE = 256
#: Captures that a writing task sorts at once, which make a run.
RUN = 200_000
#: Most runs that one loser tree reads at once.
FAN_IN = 256
#: Most sampled keys that choose the splitters.
SAMPLE = 10_000
#: The capture time of page 0; later pages follow by seconds. Used where pages have no time.
FIRST_CAPTURE = datetime(2000, 1, 1, tzinfo=UTC)
NOTHING = "-"


def capture_time(page_id: int | None) -> str:
    return (FIRST_CAPTURE + timedelta(seconds=(page_id or 0) % (200 * 365 * 86400))).strftime("%Y%m%d%H%M%S")


def url_key(url: str) -> str:
    """A URL with its host turned round, so that a site's pages sort together."""
    try:
        u = urlsplit(url.strip().lower())
        host = ",".join(reversed((u.hostname or "").split(".")))
        port = f":{u.port}" if u.port not in (None, 80, 443) else ""
    except ValueError:
        return quote(url.lower(), safe="")
    return quote(f"{host}{port}){u.path or '/'}" + (f"?{u.query}" if u.query else ""), safe=",):/?&=%.-_~+;@!$*'(")


@dataclass(frozen=True, order=True)
class Capture:
    """An index line: where a capture's record is."""

    key: str
    time: str
    page: str
    kind: str
    file: str
    offset: int
    length: int

    def line(self) -> bytes:
        return f"{self.key} {self.time} {self.page} {self.kind} {self.offset} {self.length} {self.file}\n".encode()

    @classmethod
    def read(cls, line: bytes) -> Capture:
        key, time, page, kind, offset, length, file = line.decode().rstrip("\n").split(" ", 6)
        return cls(key, time, page, kind, file, int(offset), int(length))


def page_name(page_id: int | None) -> str:
    """A page id whose text sorts as the number does."""
    return NOTHING if page_id is None else f"{page_id + (1 << 63):020d}"


def page_number(name: str) -> int | None:
    return None if name == NOTHING else int(name) - (1 << 63)


def record(kind: str, page_id: int | None, url: str | None, payload: bytes, size: int, digest: str, refers_to: int | None, refers_url: str | None) -> bytes:
    """One record in one gzip member; a revisit has no payload."""
    uri = quote(url, safe="%:/?#[]@!$&'()*+,;=-._~") if url else f"urn:x-page:{page_id}"
    day = datetime.strptime(capture_time(page_id), "%Y%m%d%H%M%S").strftime("%Y-%m-%dT%H:%M:%SZ")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:x-page:{page_id}>", f"WARC-Date: {day}", f"WARC-Target-URI: {uri}", "Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Length: {size}"]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:x-page:{refers_to}>"]
        if refers_url:
            head.append(f"WARC-Refers-To-Target-URI: {quote(refers_url, safe="%:/?#[]@!$&'()*+,;=-._~")}")
    block = http + payload
    head.append(f"Content-Length: {len(block)}")
    return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n", 1, mtime=0)


def parsed(member: bytes) -> dict:
    """A record's page, type, payload length and digest; a response's are taken from its bytes."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    payload = block.partition(b"\r\n\r\n")[2]
    told = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    out = {"page": fields["WARC-Record-ID"][12:-1], "kind": fields["WARC-Type"], "size": int(fields["X-Payload-Length"]), "digest": told, "refers": fields.get("WARC-Refers-To", "")[12:-1]}
    if out["kind"] == "response":
        out |= {"size": len(payload), "digest": hashlib.sha1(payload).hexdigest()}
        if out["digest"] != told:
            raise ValueError(f"page {out['page']}: the payload doesn't have its digest")
    return out


def with_types(pages: DataFrame) -> DataFrame:
    """Pages as records: ``page_id, url, kind, refers_to, refers_url, payload, size, digest``.

    The largest page id of equal payloads is found by pre-aggregated sums, and
    only payloads that occur twice come back by a join, which Spark can split
    where one payload has very many pages.
    """
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("payload"))
    rows = rows.withColumn("size", F.octet_length("payload").cast("long")).withColumn("digest", F.sha1("payload"))
    groups = rows.where(F.col("size") >= LEAST_REVISIT).groupBy("digest", "size").agg(F.max(F.struct("page_id", "url")).alias("last"), F.count("*").alias("n"))
    again = groups.where("n > 1").select("digest", "size", "last")
    joined = rows.join(again, ["digest", "size"], "left")
    revisit = F.col("last").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("last.page_id"))
    return joined.select(
        "page_id", "url", F.when(revisit, "revisit").otherwise("response").alias("kind"), F.when(revisit, F.col("last.page_id")).alias("refers_to"), F.when(revisit, F.col("last.url")).alias("refers_url"),
        F.when(~revisit, F.col("payload")).alias("payload"), "size", "digest",
    )


def write_archives(pages: DataFrame, uri: str, run_size: int = RUN) -> DataFrame:
    """Write all pages; gives the runs: ``run, keys, offsets`` (a sparse index of each).

    A null payload is empty, a null URL is told as the page's own name, a null
    page id is kept; repeated rows are repeated records; an empty table gives no
    archive. A task's files carry its attempt, so a lost task leaves nothing that is read.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        where, folder = opened(uri)
        name = f"{task.partitionId():06d}-{task.taskAttemptId()}"
        out, file, offset, part = None, "", 0, 0
        captures: list[Capture] = []
        runs = 0

        def close_run() -> pa.RecordBatch:
            nonlocal captures, runs
            captures.sort()
            made = write_run(where, folder, f"run-{name}-{runs:04d}.cdx", (c.line() for c in captures), uri)
            captures, runs = [], runs + 1
            return made

        for batch in batches:
            for start in range(0, batch.num_rows, 256):
                for page, url, kind, refers, refers_url, payload, size, digest in zip(*(c.to_pylist() for c in batch.slice(start, 256).columns), strict=True):
                    if out is None or offset >= ROLL:
                        if out is not None:
                            out.close()
                        where.create_dir(folder, recursive=True)
                        file = f"pages-{name}-{part:04d}.warc.gz"
                        out, part = where.open_output_stream(f"{folder}/{file}", compression=None), part + 1
                        info = b"format: WARC File Format 1.1\r\n"
                        first = gzip.compress(f"WARC/1.1\r\nWARC-Type: warcinfo\r\nWARC-Record-ID: <urn:x-file:{file}>\r\nContent-Type: application/warc-fields\r\nContent-Length: {len(info)}\r\n\r\n".encode() + info + b"\r\n\r\n", 1, mtime=0)
                        out.write(first)
                        offset = len(first)
                    member = record(kind, page, url, payload or b"", size, digest, refers, refers_url)
                    out.write(member)
                    captures.append(Capture(url_key(url or f"urn:x-page:{page}"), capture_time(page), page_name(page), kind, file, offset, len(member)))
                    offset += len(member)
                    if len(captures) >= run_size:
                        yield close_run()
        if out is not None:
            out.close()
        if captures:
            yield close_run()

    return settled(with_types(pages).mapInArrow(run, "run string, keys array<string>, offsets array<long>"), f"{uri}/runs-0")


def write_run(where, folder: str, name: str, lines: Iterator[bytes], uri: str) -> pa.RecordBatch:
    """Write sorted lines, keep every SPARSE-th key with its offset, and the end."""
    keys, offsets, at = [], [], 0
    with where.open_output_stream(f"{folder}/{name}", compression=None) as f:
        for n, line in enumerate(lines):
            if n % SPARSE == 0:
                keys.append(" ".join(line.decode().split(" ", 3)[:3]))
                offsets.append(at)
            f.write(line)
            at += len(line)
    return pa.RecordBatch.from_pydict({"run": pa.array([f"{uri}/{name}"]), "keys": pa.array([keys], pa.list_(pa.string())), "offsets": pa.array([[*offsets, at]], pa.list_(pa.int64()))})


def loser_tree(sources: list[Iterator[Capture]]) -> Iterator[Capture]:
    """Merge sorted sources: each inner node keeps the loser of its match, the winner goes up.

    After the winner is taken, only its own path to the root is played again.
    """
    heads: list[Capture | None] = [next(s, None) for s in sources]
    k = len(heads)
    if k == 0:
        return

    def beats(a: int, b: int) -> bool:
        x, y = heads[a], heads[b]
        return x is not None and (y is None or (x, a) <= (y, b))

    losers = [-1] * k
    winner = [*[-1] * k, *range(k)]
    for node in range(k - 1, 0, -1):
        a, b = winner[2 * node], winner[2 * node + 1]
        winner[node], losers[node] = (a, b) if beats(a, b) else (b, a)
    top = winner[1] if k > 1 else 0
    while heads[top] is not None:
        yield heads[top]
        heads[top] = next(sources[top], None)
        node = (top + k) // 2
        while node:
            if beats(losers[node], top):
                losers[node], top = top, losers[node]
            node //= 2


def stretch(uri: str, start: int, low: str, high: str | None) -> Iterator[Capture]:
    """A run's captures from ``low`` to before ``high``; reading begins at an offset not after ``low``."""
    where, name = opened(uri)
    with where.open_input_file(name) as raw:
        raw.seek(start)
        with pa.BufferedInputStream(raw, 1 << 16) as f:
            rest = b""
            while block := f.read(1 << 16):
                *lines, rest = (rest + block).split(b"\n")
                for line in lines:
                    c = Capture.read(line)
                    key = f"{c.key} {c.time} {c.page}"
                    if high is not None and key >= high:
                        return
                    if key >= low:
                        yield c


def merge_level(runs: DataFrame, splitters: list[str], uri: str, level: int) -> DataFrame:
    """One merge of at most FAN_IN runs at a time, range by range; gives the new runs with their range."""
    bounds = ["", *splitters]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import bisect

        for batch in batches:
            for run, keys, offsets in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                group = zlib.crc32(run.encode()) & 0x7FFFFFFF
                for k, low in enumerate(bounds):
                    high = bounds[k + 1] if k + 1 < len(bounds) else None
                    # lines equal to low may begin before the first entry equal to it
                    i = max(0, bisect.bisect_left(keys, low) - 1)
                    if keys and (high is None or keys[0] < high):
                        yield pa.RecordBatch.from_pydict({"range": pa.array([k], pa.int32()), "mix": pa.array([group], pa.int64()), "run": pa.array([run]), "start": pa.array([offsets[i]], pa.int64())})

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        where, folder = opened(uri)
        rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True))
        for k, own in groupby(rows, key=lambda r: r[0]):
            low, high, n = bounds[k], bounds[k + 1] if k + 1 < len(bounds) else None, 0
            while some := list(islice(own, FAN_IN)):
                merged = loser_tree([stretch(run, start, low, high) for _, _, run, start in some])
                where.create_dir(folder, recursive=True)
                made = write_run(where, folder, f"merged-{level}-{k:06d}-{n:04d}-{task.taskAttemptId()}.cdx", (c.line() for c in merged), uri)
                n += 1
                if made.column(1)[0].as_py():
                    yield made.append_column("range", pa.array([k], pa.int32())).append_column("part", pa.array([n], pa.int32()))

    cuts = runs.select("run", "keys", "offsets").mapInArrow(cut, "range int, mix long, run string, start long")
    dealt = cuts.repartition(len(bounds), "range").sortWithinPartitions("range", "mix", "run")
    return settled(dealt.mapInArrow(merge, "run string, keys array<string>, offsets array<long>, range int, part int"), f"{uri}/runs-{level}")


def merge_index(runs: DataFrame, uri: str, ranges: int | None = None) -> DataFrame:
    """Merge all runs; gives one sorted run for each range: ``run, keys, offsets, range, part``.

    Splitters come from at most SAMPLE sampled keys. While a range has more
    than one run, as after more than FAN_IN runs, it is merged again.
    """
    parts = ranges or int(runs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = runs.select(F.explode("keys").alias("key"))
    sample = sorted(r.key for r in keys.orderBy(F.xxhash64("key"), "key").limit(SAMPLE).collect())
    splitters = sorted({sample[len(sample) * k // parts] for k in range(1, parts)}) if sample else []
    level = 1
    merged = merge_level(runs, splitters, uri, level)
    while merged.where("part > 1").limit(1).count():
        level += 1
        merged = merge_level(merged, splitters, uri, level)
    return merged


def index_captures(merged: DataFrame, uri: str) -> DataFrame:
    """The merged index as rows, ``range, place, url_key, time, page_id, kind, file, offset, length``, in global order by range and place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for name, k in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                lines = stretch(name, 0, "", None)
                at = 0
                while some := list(islice(lines, 4096)):
                    yield pa.RecordBatch.from_pydict({
                        "range": pa.array([k] * len(some), pa.int32()), "place": pa.array(range(at, at + len(some)), pa.int64()), "url_key": [c.key for c in some], "time": [c.time for c in some],
                        "page_id": pa.array([page_number(c.page) for c in some], pa.int64()), "kind": [c.kind for c in some], "file": [f"{uri}/{c.file}" for c in some], "offset": pa.array([c.offset for c in some], pa.int64()), "length": pa.array([c.length for c in some], pa.int64()),
                    })
                    at += len(some)

    return merged.select("run", "range").mapInArrow(run, "range int, place long, url_key string, time string, page_id long, kind string, file string, offset long, length long")


def read_records(captures: DataFrame) -> DataFrame:
    """Read the records that index rows tell of: ``page_id, payload_bytes, payload_digest, record_type, refers_to``.

    Rows are dealt by archive file, of bounded size, and read in file order.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = lambda x: None if x in ("", "None") else int(x)
        rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True))
        for file, own in groupby(rows, key=lambda r: r[0]):
            where, name = opened(file)
            with where.open_input_file(name) as f:
                while some := list(islice(own, 1024)):
                    got = []
                    for _, offset, length in some:
                        f.seek(offset)
                        got.append(parsed(f.read(length)))
                    yield pa.RecordBatch.from_pydict({
                        "page_id": pa.array([number(g["page"]) for g in got], pa.int64()), "payload_bytes": pa.array([g["size"] for g in got], pa.int64()), "payload_digest": [g["digest"] for g in got],
                        "record_type": [g["kind"] for g in got], "refers_to": pa.array([number(g["refers"]) for g in got], pa.int64()),
                    })

    dealt = captures.select("file", "offset", "length").repartition("file").sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def archive_round_trip(pages: DataFrame, uri: str | None = None) -> DataFrame:
    """Write the archives, merge their index, and read every record back through it."""
    at = uri or work_folder(pages.sparkSession, "warc")
    return read_records(index_captures(merge_index(write_archives(pages, at), at), at))


ORACLE = """
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, ''))) AS size, sha1(coalesce(html, '')) AS digest FROM pages
), g AS (
  SELECT digest, size, max(page_id) AS last FROM p WHERE size >= 1000 GROUP BY ALL
)
SELECT page_id, size AS payload_bytes, digest AS payload_digest,
  CASE WHEN last IS NULL OR page_id = last THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> last THEN last END AS refers_to
FROM p LEFT JOIN g USING (digest, size)
"""
