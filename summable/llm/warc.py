"""WARC archives with a two-level capture index.

Every page becomes one gzip member of an archive. Equal payloads of at least ``min_bytes`` are stored
once: the smallest page id holds the payload, the others are revisit records that name it. The index
sorts captures by reversed-host URL key into compressed blocks of lines; a sparse directory holds each
block's first key and byte range. A lookup binary-searches the directory, reads one block, then one
record.

Defined cases: a null html is an empty payload; a null url gets the key ``-``; repeated rows give one
record each; rows with a null page id never take part in deduplication and stay responses.
"""

from __future__ import annotations

import bisect
import gzip
import hashlib
import re
import uuid
import zlib
from urllib.parse import urlsplit

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import filesystem, materialise, shared_dir, shuffle_partitions

MIN_BYTES = 100
BLOCK_LINES = 2000
LEVEL = 4
DATE = "2024-01-01T00:00:00Z"
ENTRY = "url_key string, url string, page_id long, file string, offset long, length int"
RECORD = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, target_uri string"


def url_key(url: str | None) -> str:
    """Reversed-host key: http://www.a.org/p?q becomes org,a)/p?q (lower case, no leading www)."""
    if not url:
        return "-"
    try:
        parts = urlsplit(url if "://" in url else "http://" + url)
        host = re.sub(r"^www\d*\.", "", (parts.hostname or "").lower())
        port = f":{parts.port}" if parts.port and parts.port not in (80, 443) else ""
    except ValueError:
        return "-"
    path = parts.path or "/"
    return (",".join(reversed(host.split("."))) + port + ")" + path + ("?" + "&".join(sorted(parts.query.split("&"))) if parts.query else "")).lower().replace(" ", "%20").replace("\n", "%0a")


def digests(pages: DataFrame) -> DataFrame:
    """page_id, digest and size of every payload, without the payload."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.sha2(body, 256).alias("payload_digest"), F.octet_length(body).cast("long").alias("payload_bytes"))


def revisits(pages: DataFrame, min_bytes: int = MIN_BYTES) -> DataFrame:
    """(page_id, payload_digest, refers_to) of payloads that an earlier page id already holds.

    Only digests are shuffled. The minimum is pre-aggregated on the map side, so a payload shared by a
    third of all pages costs one row per task; the join back is one AQE can split.
    """
    sized = digests(pages).where(f"payload_bytes >= {int(min_bytes)} AND page_id IS NOT NULL").select("page_id", "payload_digest")
    first = sized.groupBy("payload_digest").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1").drop("n")
    return sized.join(first, "payload_digest").where("page_id <> refers_to").distinct()


def record_bytes(page_id, url: str | None, payload: bytes, digest: str, refers_to) -> bytes:
    """One uncompressed WARC/1.1 record. A revisit keeps the HTTP head, without the payload."""
    uid = lambda i: f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{i}')}>"
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    uri = re.sub(r"[\r\n]+", " ", url or "about:blank")
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if refers_to is not None else 'response'}", f"WARC-Record-ID: {uid(page_id)}",
        f"WARC-Date: {DATE}", f"WARC-Target-URI: {uri}", "Content-Type: application/http; msgtype=response",
        f"WARC-Payload-Digest: sha256:{digest}", f"X-Page-Id: {'' if page_id is None else page_id}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {uid(refers_to)}", f"X-Refers-To-Page-Id: {refers_to}"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode("utf-8") + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Headers and payload of one record; the payload's size and digest are computed from its bytes.

    A revisit holds no payload: its size is the HTTP head's Content-Length, its digest the recorded one.
    """
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    revisit = fields["WARC-Type"] == "revisit"
    if revisit:
        size, digest = int(re.search(rb"(?i)content-length: (\d+)", http)[1]), fields["WARC-Payload-Digest"].removeprefix("sha256:")
    else:
        size, digest = len(payload), hashlib.sha256(payload).hexdigest()
    number = lambda k: int(fields[k]) if fields.get(k) else None
    return {"page_id": number("X-Page-Id"), "payload_bytes": size, "payload_digest": digest, "record_type": fields["WARC-Type"], "refers_to": number("X-Refers-To-Page-Id") if revisit else None, "target_uri": fields["WARC-Target-URI"], "payload": payload}


def write_archives(pages: DataFrame, out: str, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Write ``pages(page_id, url, html)`` as archives below ``out``; returns the index entries.

    Archive names carry the task attempt and the entries are written at once, so a rerun task leaves a
    stray file but never an entry that points into another attempt's archive.
    """
    body = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("payload_digest", F.sha2(F.col("html").cast("binary"), 256))
    todo = body.join(revisits(pages, min_bytes), ["page_id", "payload_digest"], "left")

    def write(batches):
        from pyspark import TaskContext

        task = TaskContext.get()
        fs, folder = filesystem(out)
        fs.create_dir(folder, recursive=True)
        name = f"{folder}/part-{task.partitionId():06d}-{task.taskAttemptId()}.warc.gz"
        at, stream = 0, None
        for batch in batches:
            rows = []
            if stream is None:
                stream = fs.open_output_stream(name, compression=None)
            for page, url, html, digest, refers in zip(batch["page_id"], batch["url"], batch["html"], batch["payload_digest"], batch["refers_to"], strict=True):
                page, refers = (None if pd.isna(x) else int(x) for x in (page, refers))
                url = url if isinstance(url, str) else None
                data = gzip.compress(record_bytes(page, url, html.encode("utf-8"), digest, refers), LEVEL, mtime=0)
                stream.write(data)
                rows.append((url_key(url), url, page, name, at, len(data)))
                at += len(data)
            yield pd.DataFrame(rows, columns=[x.split()[0] for x in ENTRY.split(", ")]).astype({"page_id": "Int64"})
        if stream is not None:
            stream.close()

    return materialise(todo.mapInPandas(write, ENTRY), "captures")


DIRECTORY = "first_key string, last_key string, file string, offset long, length int, n_lines int"


def build_index(entries: DataFrame, out: str, block_lines: int = BLOCK_LINES) -> DataFrame:
    """Sort the entries by key into compressed blocks below ``out``; returns the sparse directory."""
    parts = shuffle_partitions(entries.sparkSession)

    def write(batches):
        from pyspark import TaskContext

        task = TaskContext.get()
        fs, folder = filesystem(out)
        fs.create_dir(folder, recursive=True)
        name = f"{folder}/index-{task.partitionId():06d}-{task.taskAttemptId()}.cdx.gz"
        at, rows, stream = 0, [], None

        def flush():
            nonlocal at, rows, stream
            data = zlib.compress("\n".join("\t".join(r) for r in rows).encode("utf-8"), 6)
            stream = stream or fs.open_output_stream(name, compression=None)
            stream.write(data)
            found = (rows[0][0], rows[-1][0], name, at, len(data), len(rows))
            at, rows = at + len(data), []
            return found

        blocks = []
        for batch in batches:
            for r in zip(batch["url_key"], batch["page_id"], batch["file"], batch["offset"], batch["length"], strict=True):
                rows.append((r[0].replace("\t", "%09"), "" if pd.isna(r[1]) else str(int(r[1])), r[2], str(r[3]), str(r[4])))
                if len(rows) >= block_lines:
                    blocks.append(flush())
        if rows:
            blocks.append(flush())
        if stream is not None:
            stream.close()
        yield pd.DataFrame(blocks, columns=[x.split()[0] for x in DIRECTORY.split(", ")])

    ordered = entries.drop("url").repartitionByRange(parts, "url_key", "file", "offset").sortWithinPartitions("url_key", "file", "offset")
    return materialise(ordered.mapInPandas(write, DIRECTORY), "index-directory")


def block_entries(data: bytes) -> list[list[str]]:
    return [x.split("\t") for x in zlib.decompress(data).decode("utf-8").split("\n")]


def _read_range(uri: str, offset: int, length: int) -> bytes:
    fs, place = filesystem(uri)
    with fs.open_input_file(place) as f:
        f.seek(offset)
        return f.read(length)


class CaptureIndex:
    """Lookups by URL. The directory has one row for ``block_lines`` captures; its size is checked."""

    def __init__(self, directory: DataFrame, max_blocks: int = 5_000_000):
        if (n := directory.count()) > max_blocks:
            raise ValueError(f"{n} blocks; look up by a join on url_key instead")
        self.blocks = [tuple(r) for r in directory.orderBy("first_key", "file", "offset").collect()]
        self.first = [b[0] for b in self.blocks]

    def lookup(self, url: str) -> list[dict]:
        """Records captured under the URL's key, payload included."""
        key, found = url_key(url).replace("\t", "%09"), []
        at = max(0, bisect.bisect_left(self.first, key) - 1)
        while at < len(self.blocks) and self.first[at] <= key:
            _, last, file, offset, length, _ = self.blocks[at]
            if last >= key:
                lines = block_entries(_read_range(file, offset, length))
                i = bisect.bisect_left([x[0] for x in lines], key)
                while i < len(lines) and lines[i][0] == key:
                    _, _, name, o, n = lines[i]
                    found.append(parse_record(gzip.decompress(_read_range(name, int(o), int(n)))))
                    i += 1
            at += 1
        return found


def read_archives(directory: DataFrame) -> DataFrame:
    """Every capture of the index, read back from the archives by byte range.

    Blocks are decoded to archive ranges, the ranges are dealt by archive and stretch of 8 MB, and each
    task reads its stretches front to back.
    """
    n = shuffle_partitions(directory.sparkSession)

    def ranges(batches):
        for batch in batches:
            for file, offset, length in zip(batch["file"], batch["offset"], batch["length"], strict=True):
                lines = block_entries(_read_range(file, int(offset), int(length)))
                yield pd.DataFrame({"file": [x[2] for x in lines], "offset": [int(x[3]) for x in lines], "length": [int(x[4]) for x in lines]})

    def read(batches):
        file = None
        for batch in batches:
            for i in range(0, len(batch), 500):
                rows = []
                for name, offset, length in batch.iloc[i: i + 500].itertuples(index=False):
                    if name != file:
                        fs, place = filesystem(name)
                        handle, file = fs.open_input_file(place), name
                    handle.seek(int(offset))
                    record = parse_record(gzip.decompress(handle.read(int(length))))
                    del record["payload"]
                    rows.append(record)
                yield pd.DataFrame(rows, columns=[x.split()[0] for x in RECORD.split(", ")]).astype({"page_id": "Int64", "refers_to": "Int64"})

    spans = directory.repartition(n).mapInPandas(ranges, "file string, offset long, length int")
    dealt = spans.repartition(n, "file", (F.col("offset") / (8 << 20)).cast("long")).sortWithinPartitions("file", "offset")
    return dealt.mapInPandas(read, RECORD)


def archive_pages(spark: SparkSession, pages: DataFrame, out: str | None = None, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Write archives and index, then read every record back through the index."""
    out = out or shared_dir(spark, "warc")
    return read_archives(build_index(write_archives(pages, out, min_bytes), out))
