"""WARC archives with an index written first, read back by coalesced byte ranges.

Each record is its own gzip member. The index holds file, offset, length, URL
and digest of every record; a read sorts the selected entries, joins ranges
that lie close together, and parses the records inside. Null pages count as
empty payloads. A URL that a header can't hold as it is (null, or with control
characters) is written percent-encoded, and as JSON in a field of its own, so
that it reads back as given. Rows without page_id are written and read back, and
never referred to; of equal payloads all rows with the smallest id are responses.
Repeated rows are records of their own. An empty table gives an empty index.
Other columns are left out.
"""

from __future__ import annotations

import hashlib
import json
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.plans.durable import folder, uri, written

MIN_REVISIT_BYTES = 100
MAX_GAP, MAX_RANGE, ROWS = 64 * 1024, 8 * 1024 * 1024, 64
DATE = "1970-01-01T00:00:00Z"
RANGE_BYTES = 32 * 1024 * 1024
INDEX = "page_id string, file string, offset long, length long, url string, payload_digest string, record_type string"


def with_references(pages: DataFrame, min_bytes: int = MIN_REVISIT_BYTES) -> DataFrame:
    """Adds payload_digest, payload_bytes and refers_to (smallest page_id of an equal payload, if another row)."""
    body = F.coalesce(F.col("html"), F.lit(""))
    rows = pages.select("page_id", "url", body.alias("html"), F.sha2(body, 256).alias("payload_digest"), F.octet_length(body).cast("long").alias("payload_bytes"))
    # Only payloads met twice are joined back, after partial counts per task.
    twice = (
        pages.select("page_id", F.sha2(body, 256).alias("payload_digest"), F.octet_length(body).alias("n")).where(F.col("n") >= min_bytes)
        .groupBy("payload_digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    )
    joined = rows.join(twice, "payload_digest", "left")
    return joined.withColumn("refers_to", F.when(~F.col("first_id").eqNullSafe(F.col("page_id")), F.col("first_id"))).drop("first_id")


def _header(value: str) -> str:
    return "".join(c if c.isprintable() and c != " " else "".join("%{:02X}".format(b) for b in c.encode("utf-8", "surrogatepass")) for c in value)


def record(page_id: str | None, url: str | None, payload: bytes, digest: str, refers_to: str | None) -> bytes:
    """One WARC/1.1 record, as a gzip member. Ids are decimal strings, as floats would lose large ones."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {_header(url or 'about:blank')}", "Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha256:{digest}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    if url is None or _header(url) != url or not url:
        head.append(f"Given-URL: {json.dumps(url)}")
    head.append(f"Content-Length: {len(block)}")
    deflate = zlib.compressobj(6, zlib.DEFLATED, 31)
    return deflate.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n") + deflate.flush()


def parse(member: bytes) -> tuple[dict[str, str], dict[str, str], bytes]:
    """WARC headers, HTTP headers and body of one gzip member."""
    raw = zlib.decompress(member, 31)
    head, _, block = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = block[: int(fields["Content-Length"])]
    http, _, body = block.partition(b"\r\n\r\n")
    return fields, dict(line.split(": ", 1) for line in http.decode().split("\r\n")[1:]), body


def write(pages: DataFrame, path: str) -> DataFrame:
    """Writes one archive per task below ``path`` and returns the index.

    A task that runs again writes another file; only the index of the attempt
    that succeeded names records.
    """

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = fs.FileSystem.from_uri(path)
        store.create_dir(root, recursive=True)
        out, name, offset = None, f"part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.warc.gz", 0
        for pdf in parts:
            if out is None:
                out = store.open_output_stream(f"{root}/{name}", compression=None)
            rows = []
            for r in pdf.itertuples(index=False):
                refers = r.refers_to
                member = record(r.page_id, r.url, r.html.encode("utf-8", "surrogatepass"), r.payload_digest, refers)
                out.write(member)
                rows.append((r.page_id, name, offset, len(member), r.url, r.payload_digest, "response" if refers is None else "revisit"))
                offset += len(member)
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in INDEX.split(", ")])
        if out is not None:
            out.close()

    ids = [F.col(c).cast("long").cast("string").alias(c) for c in ("page_id", "refers_to")]
    index = pages.select(ids[0], "url", "html", "payload_digest", ids[1]).mapInPandas(run, INDEX)
    return index.withColumn("page_id", F.col("page_id").cast("long"))


def ranges(entries: list[tuple[int, int]], max_gap: int = MAX_GAP, max_range: int = MAX_RANGE) -> list[tuple[int, int, list[int]]]:
    """Offset-sorted (offset, length) entries joined to (start, end, entry numbers)."""
    out: list[tuple[int, int, list[int]]] = []
    for i, (offset, length) in enumerate(entries):
        if out and offset - out[-1][1] <= max_gap and offset + length - out[-1][0] <= max_range:
            start, end, members = out[-1]
            out[-1] = (start, max(end, offset + length), [*members, i])
        else:
            out.append((offset, offset + length, [i]))
    return out


def read(index: DataFrame, path: str) -> DataFrame:
    """The records that ``index`` selects: page_id, url, payload, digests, type and reference."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = fs.FileSystem.from_uri(path)
        for pdf in parts:
            for name, part in pdf.groupby("file", sort=True):
                part = part.sort_values("offset")
                with store.open_input_file(f"{root}/{name}") as f:
                    for start, end, members in ranges(list(zip(part["offset"], part["length"]))):
                        data = f.read_at(end - start, start)
                        rows = []
                        for i in members:
                            e = part.iloc[i]
                            fields, http, body = parse(data[e.offset - start : e.offset - start + e.length])
                            digest, kind = fields["WARC-Payload-Digest"].removeprefix("sha256:"), fields["WARC-Type"]
                            if kind == "response" and hashlib.sha256(body).hexdigest() != digest:
                                raise ValueError(f"damaged record at {name}:{e.offset}")
                            refers, own = fields.get("WARC-Refers-To"), fields["WARC-Record-ID"][len("<urn:page:") : -1]
                            url = json.loads(fields["Given-URL"]) if "Given-URL" in fields else fields["WARC-Target-URI"]
                            rows.append((own or None, url, body if kind == "response" else None, int(http["Content-Length"]), digest, kind, refers and refers[len("<urn:page:") : -1]))
                        yield pd.DataFrame(rows, columns=["page_id", "url", "payload", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    # A stated number of tasks, by bytes: index rows are so small that they would all fall into one.
    size = index.agg(F.sum("length")).first()[0] or 0
    tasks = max(index.sparkSession.sparkContext.defaultParallelism, -(-size // RANGE_BYTES))
    ordered = index.select("file", "offset", "length").repartitionByRange(tasks, "file", "offset").sortWithinPartitions("file", "offset")
    found = ordered.mapInPandas(run, "page_id string, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to string")
    return found.withColumns({c: F.col(c).cast("long") for c in ("page_id", "refers_to")})


def round_trip(pages: DataFrame) -> DataFrame:
    """Writes all ``pages`` (page_id, url, html) and reads every record back through the index."""
    path = uri(pages.sparkSession, f"{folder(pages.sparkSession)}/warc-{uuid.uuid4().hex}")
    index = written(write(with_references(pages), path), "warc-index")
    return read(index, path)


#: For DuckDB, over a view ``pages``.
ORACLE = f"""
with p as (
  select page_id, strlen(coalesce(html, ''))::bigint as payload_bytes, sha256(coalesce(html, '')) as payload_digest from pages
), g as (
  select *, min(page_id) over (partition by payload_digest) as first_id from p
)
select page_id, payload_bytes, payload_digest,
       case when payload_bytes >= {MIN_REVISIT_BYTES} and first_id <> page_id then 'revisit' else 'response' end as record_type,
       case when payload_bytes >= {MIN_REVISIT_BYTES} and first_id <> page_id then first_id end as refers_to
from g
"""
