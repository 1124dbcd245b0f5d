"""WARC archives with an index first: offset, length, URL and digest of each record.

Tasks write gzip members, one a record, into files of bounded size in the shared folder and return their index rows.
Readers sort the selected index rows by file and offset and fetch them by coalesced byte ranges."""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from datetime import UTC, datetime

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, join_ids, scratch, sliced, text_of

FILE_BYTES = 256 << 20
#: Ranges with smaller gaps are read at once, up to so many bytes.
GAP, RANGE = 64 << 10, 8 << 20
HOT_SHARE = 1e-4
LEVEL = 6
INDEX = "page_id bigint, file string, offset bigint, length bigint, url string, digest string, record_type string, refers_to bigint, payload_bytes bigint"


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int | None, url: str, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One WARC/1.1 record of a page. A revisit has no payload; it names the record that has, and the payload's length."""
    kind = "response" if refers_to is None else "revisit"
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    block = http + b"Content-Length: %d\r\n\r\n" % len(payload) + (payload if refers_to is None else b"")
    name = "none" if page_id is None else str(page_id)
    head = [
        "WARC/1.1",
        f"WARC-Type: {kind}",
        f"WARC-Record-ID: <urn:page:{name}>",
        f"WARC-Date: {datetime(2024, 1, 1, tzinfo=UTC):%Y-%m-%dT%H:%M:%SZ}",
        f"WARC-Target-URI: {url}",
        f"WARC-Payload-Digest: sha1:{digest}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + b"\r\n\r\n"


def parse(data: bytes) -> dict:
    """A record's page_id, url, record_type, refers_to, digest as stored, payload (None for a revisit), payload_bytes."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = next(int(x.split(b": ")[1]) for x in http.split(b"\r\n") if x.startswith(b"Content-Length: "))
    number = lambda x: None if x in (None, "<urn:page:none>") else int(x[10:-1])
    response = fields["WARC-Type"] == "response"
    return {
        "page_id": number(fields["WARC-Record-ID"]),
        "url": fields["WARC-Target-URI"],
        "record_type": fields["WARC-Type"],
        "refers_to": number(fields.get("WARC-Refers-To")),
        "digest": fields["WARC-Payload-Digest"].removeprefix("sha1:"),
        "payload": payload if response else None,
        "payload_bytes": size,
    }


def _gzip(data: bytes) -> bytes:
    squeeze = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return squeeze.compress(data) + squeeze.flush()


def write(pages: DataFrame, folder: str | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least: int = 0) -> DataFrame:
    """Writes a record for each of pages and returns the index, a table in the shared folder.

    Null html counts as empty, null url as an empty one; control characters in a URL become %XX. Of records with
    equal payloads of at least `least` bytes, the smallest id is the response and the others revisit it. Pages with
    a null id are written as responses. A task that runs again writes a new file; the index names only files of the
    tasks that ended, so lost executors leave nothing but unused files. Other columns are not read."""
    spark = pages.sparkSession
    folder = folder or scratch(spark, "warc")
    src = pages.select(F.col(id_col).cast("bigint").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), text_of(html_col).alias("html"))
    sha = F.unhex(F.sha1(F.col("html").cast("binary")))
    each = src.where(F.octet_length("html") >= least).where("page_id is not null").select("page_id", sha.alias("sha"))
    first = cut(each.groupBy("sha").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1"), "warc-first")
    again = cut(_revisits(each, first).where("page_id <> refers_to").select("page_id", "sha", "refers_to").distinct(), "warc-again")
    src = join_ids(src.withColumn("sha", sha), again, ["page_id", "sha"], "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = path = out = None
        at = 0
        for b in sliced(batches):
            rows: list[tuple] = []
            for page_id, url, html, refers_to in zip(*(b.select(["page_id", "url", "html", "refers_to"]).column(i).to_pylist() for i in range(4)), strict=True):
                if out is None or at >= FILE_BYTES:
                    if out is not None:
                        out.close()
                    store, path = pafs.FileSystem.from_uri(folder if "://" in folder else f"file://{folder}")
                    store.create_dir(path, recursive=True)
                    name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(f"{path}/{name}", compression=None)
                payload = html.encode("utf-8", "surrogatepass")
                digest, url = base32_sha1(payload), "".join(c if c > "\x1f" and c != "\x7f" else f"%{ord(c):02X}" for c in url)
                member = _gzip(record(page_id, url, payload, digest, refers_to))
                out.write(member)
                rows.append((page_id, name, at, len(member), url, digest, "response" if refers_to is None else "revisit", refers_to, len(payload)))
                at += len(member)
            columns = list(zip(*rows, strict=True)) or [()] * 9
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=[x.split()[0] for x in INDEX.split(", ")])
        if out is not None:
            out.close()

    return cut(src.mapInArrow(run, INDEX).withColumn("file", F.concat(F.lit(f"{folder}/"), "file")), "warc-index")


def _revisits(each: DataFrame, first: DataFrame) -> DataFrame:
    """Rows (page_id, sha) of payloads that repeat, with the page that holds each.

    Payloads that hold more than HOT_SHARE of the repeated rows, 1 / HOT_SHARE at most, are joined by broadcast, so that no
    task gathers an empty or very common one; the others as their number allows."""
    total = first.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = F.col("n") > max(1.0, total * HOT_SHARE)
    common, rare = first.where(hot).select("sha", "refers_to"), first.where(~hot).select("sha", "refers_to")
    found = each.join(F.broadcast(common), "sha")
    return found.unionByName(join_ids(each.join(F.broadcast(common), "sha", "left_anti"), rare, "sha", "inner"))


def ranges(rows: list[tuple[int, int]]) -> Iterator[tuple[int, int, list[int]]]:
    """(start, end, numbers of the rows inside) of coalesced reads of rows (offset, length) sorted by offset."""
    start = end = None
    held: list[int] = []
    for i, (offset, length) in enumerate(rows):
        if held and (offset - end > GAP or offset + length - start > RANGE):
            yield start, end, held
            held = []
        if not held:
            start, end = offset, offset
        end = max(end, offset + length)
        held.append(i)
    if held:
        yield start, end, held


def read(index: DataFrame, html: bool = False) -> DataFrame:
    """The records of selected index rows, read back: page_id, payload_bytes, payload_digest, record_type, refers_to
    and, if asked for, url and html (null for revisits).

    Digest and length of a response are those of the payload that was read; a wrong stored digest raises an error. An
    empty index gives an empty result; rows that repeat are read as often; other columns of the index are not read."""
    many = int(index.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    src = index.select("file", "offset", "length").repartition(many, "file").sortWithinPartitions("file", "offset")
    schema = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint" + (", url string, html string" if html else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        opened, name = None, None
        for b in batches:
            files, at, size = (b.column(i).to_pylist() for i in range(3))
            lo = 0
            while lo < len(files):
                hi = lo
                while hi < len(files) and files[hi] == files[lo]:
                    hi += 1
                if name != files[lo]:
                    name = files[lo]
                    store, path = pafs.FileSystem.from_uri(name if "://" in name else f"file://{name}")
                    opened = store.open_input_file(path)
                for start, end, held in ranges(list(zip(at[lo:hi], size[lo:hi], strict=True))):
                    data = opened.read_at(end - start, start)
                    rows = []
                    for i in held:
                        offset = at[lo + i] - start
                        x = parse(zlib.decompress(data[offset : offset + size[lo + i]], 31))
                        digest, length = x["digest"], x["payload_bytes"]
                        if x["payload"] is not None:
                            digest, length = base32_sha1(x["payload"]), len(x["payload"])
                            if (digest, length) != (x["digest"], x["payload_bytes"]):
                                raise ValueError(f"{name}: the record at {at[lo + i]} is damaged")
                        row = (x["page_id"], length, digest, x["record_type"], x["refers_to"])
                        rows.append((*row, x["url"], x["payload"] and x["payload"].decode("utf-8", "surrogatepass")) if html else row)
                    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.string()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=False)], names=[f.split()[0] for f in schema.split(", ")])
                lo = hi

    return src.mapInArrow(run, schema)
