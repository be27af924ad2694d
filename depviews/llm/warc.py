"""Web archives packed in ZIP files: a writer for tests and a range reader.

The reader gets a file that can be read at offsets. It finds the end record,
follows the ZIP64 locator where there is one, parses the central directory and
locates each stored member's bytes by its local header. Members named
indexes/*.cdxj or *.cdx (also as .gz) hold CDXJ lines: a sortable key, a time
and JSON with offset, length and filename; records are then fetched one by one by
range, without extracting a member. A record may be a gzip member or plain. Archives of
other writers are read as well: records without a page's number give a null page_id, and
digests are compared where they are SHA-256 in hexadecimal.

Writing: pages with equal payloads of at least `least` bytes share one
response, that of the smallest page_id; the others are revisits with its
headers and no body. Null html is an empty payload; rows without a page_id get
a record too and are read back with a null id. Repeated rows give records of
their own. An empty table gives no archive and no rows.

Archives go to the folder in spark.checkpoint.dir under names that are new for
every attempt of a task; the list of archives is written before any is read,
so a repeated task leaves an unlisted file at most. Executors reach that folder
through Arrow's file systems (local, HDFS, S3, GCS, Azure).
"""

from __future__ import annotations

import datetime
import gzip
import hashlib
import io
import json
import re
import struct
import uuid
import zlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.llm.common import new_folder, slices, staged, table

LEAST = 100
#: What a page's record is named by.
PAGE = "urn:page:"
#: Signatures of the ZIP format.
LOCAL, CENTRAL, END, END64, LOCATOR = b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07"
BIG16, BIG32 = 0xFFFF, 0xFFFFFFFF


def opened(path: str):
    """A random-access file of any store that Arrow's file systems reach."""
    from pyarrow import fs

    for hadoop in ("s3a://", "s3n://"):  # Hadoop's names of one store
        path = path.replace(hadoop, "s3://", 1) if path.startswith(hadoop) else path
    path = "file:///" + path[5:].lstrip("/") if path.startswith("file:") else path if "://" in path else f"file://{path}"
    store, at = fs.FileSystem.from_uri(path)
    return store, at


class ZipMembers:
    """Stored members of a ZIP archive, found without reading it whole."""

    def __init__(self, file, size: int):
        self.file, self.size = file, size
        self.members = {name: (offset, length, method) for name, offset, length, method in self._directory()}

    def read(self, offset: int, length: int) -> bytes:
        if offset < 0 or length < 0 or offset + length > self.size:
            raise ValueError("range outside the archive")
        self.file.seek(offset)
        return self.file.read(length)

    def _directory(self):
        tail_at = max(0, self.size - 22 - BIG16)
        tail = self.read(tail_at, self.size - tail_at)
        end = tail.rfind(END)
        while end >= 0 and (len(tail) - end < 22 or end + 22 + struct.unpack_from("<H", tail, end + 20)[0] != len(tail)):
            end = tail.rfind(END, 0, end)  # the signature may occur in the comment
        if end < 0:
            raise ValueError("no end of central directory")
        count, length, start = struct.unpack_from("<HII", tail, end + 10)
        if BIG16 == count or BIG32 in (length, start):
            locator = self.read(tail_at + end - 20, 20)
            if locator[:4] != LOCATOR:
                raise ValueError("no ZIP64 locator")
            record = self.read(struct.unpack_from("<Q", locator, 8)[0], 56)
            if record[:4] != END64:
                raise ValueError("no ZIP64 end record")
            count, length, start = struct.unpack_from("<QQQ", record, 32)
        data, at = self.read(start, length), 0
        for _ in range(count):
            if data[at : at + 4] != CENTRAL:
                raise ValueError("damaged central directory")
            method, packed, plain, n, extra_n, note_n = struct.unpack_from("<10xH8xIIHHH", data, at)
            header = struct.unpack_from("<I", data, at + 42)[0]
            name = data[at + 46 : at + 46 + n].decode("utf-8", "replace")
            packed, header = self._wide(data[at + 46 + n : at + 46 + n + extra_n], plain, packed, header)
            yield name, header, packed, method
            at += 46 + n + extra_n + note_n

    @staticmethod
    def _wide(extra: bytes, plain: int, packed: int, header: int) -> tuple[int, int]:
        at = 0
        while at + 4 <= len(extra):
            kind, n = struct.unpack_from("<HH", extra, at)
            if kind == 1:
                wide = [struct.unpack_from("<Q", extra, at + 4 + 8 * i)[0] for i in range(n // 8)]
                if plain == BIG32:
                    wide.pop(0)
                packed = wide.pop(0) if packed == BIG32 else packed
                header = wide.pop(0) if header == BIG32 else header
            at += 4 + n
        return packed, header

    def span(self, name: str) -> tuple[int, int]:
        """Offset and length of a stored member's bytes."""
        header, length, method = self.members[name]
        if method:
            raise ValueError(f"{name} is not stored")
        local = self.read(header, 30)
        if local[:4] != LOCAL:
            raise ValueError("damaged local header")
        n, extra = struct.unpack_from("<HH", local, 26)
        return header + 30 + n + extra, length


class ZipWriter:
    """Stored members only; every header carries ZIP64 fields when wide."""

    def __init__(self, file, wide: bool = False):
        self.file, self.at, self.entries, self.wide = file, 0, [], wide

    def _put(self, data: bytes) -> None:
        self.file.write(data)
        self.at += len(data)

    def add(self, name: str, data: bytes) -> None:
        raw, wide = name.encode(), self.wide or len(data) >= BIG32 or self.at >= BIG32
        crc, start = zlib.crc32(data), self.at
        extra = struct.pack("<HHQQ", 1, 16, len(data), len(data)) if wide else b""
        n = BIG32 if wide else len(data)
        self._put(LOCAL + struct.pack("<HHHHHIIIHH", 45, 0x800, 0, 0, 33, crc, n, n, len(raw), len(extra)) + raw + extra)
        self._put(data)
        self.entries.append((raw, crc, len(data), start, wide))

    def close(self) -> None:
        start = self.at
        for raw, crc, size, header, wide in self.entries:
            extra = struct.pack("<HHQQQ", 1, 24, size, size, header) if wide else b""
            n, h = (BIG32, BIG32) if wide else (size, header)
            self._put(CENTRAL + struct.pack("<HHHHHHIIIHHHHHII", 45, 45, 0x800, 0, 0, 33, crc, n, n, len(raw), len(extra), 0, 0, 0, 0, h) + raw + extra)
        length, count = self.at - start, len(self.entries)
        wide = self.wide or count >= BIG16 or start >= BIG32
        if wide:
            end64 = self.at
            self._put(END64 + struct.pack("<QHHIIQQQQ", 44, 45, 45, 0, 0, count, count, length, start))
            self._put(LOCATOR + struct.pack("<IQI", 0, end64, 1))
        self._put(END + struct.pack("<HHHHIIH", 0, 0, BIG16 if wide else count, BIG16 if wide else count, BIG32 if wide else length, BIG32 if wide else start, 0))


def surt(url: str) -> str:
    """The sortable key of a URL: the host's labels from the right, then path and query, lower-cased."""
    host, slash, path = (url or "").split("://", 1)[-1].partition("/")
    host, colon, port = host.rpartition("@")[2].partition(":")
    labels = ",".join(reversed([x for x in host.lower().removeprefix("www.").split(".") if x]))
    return re.sub(r"\s", "%20", f"{labels}{colon}{port}){slash or '/'}{path.partition('#')[0].lower()}") if labels else "-"


def record(page_id, url: str, payload: bytes, digest: str, refers_to, date: str) -> bytes:
    """One gzip member: a response with its payload, or a revisit with the headers alone."""
    revisit = refers_to is not None
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    head = {
        "WARC-Type": "revisit" if revisit else "response",
        "WARC-Record-ID": f"<{PAGE}{'' if page_id is None else page_id}>",
        "WARC-Date": date,
        "WARC-Target-URI": (url or "").replace("\r", "%0D").replace("\n", "%0A"),
        "WARC-Payload-Digest": f"sha256:{digest}",
        "Content-Type": "application/http; msgtype=response",
        "Content-Length": str(len(block)),
    }
    if revisit:
        head |= {"WARC-Refers-To": f"<{PAGE}{refers_to}>", "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"}
    lines = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items()) + "\r\n"
    return gzip.compress(lines.encode() + block + b"\r\n\r\n", 1, mtime=0)


def _fields(lines: bytes) -> dict[str, str]:
    pairs = (x.partition(":") for x in lines.decode("utf-8", "replace").split("\r\n") if ":" in x)
    return {k.strip().lower(): v.strip() for k, _, v in pairs}


def _page(name: str | None) -> int | None:
    name = (name or "").strip("<>").removeprefix(PAGE)
    return int(name) if re.fullmatch(r"-?[0-9]+", name) else None


def parsed(data: bytes) -> dict:
    """Headers and payload of one record; of an HTTP response the payload is its body."""
    plain = gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data
    head, _, rest = plain.partition(b"\r\n\r\n")
    fields = _fields(head.partition(b"\r\n")[2])
    body = rest[: int(fields["content-length"])]
    said = None
    if fields.get("content-type", "").startswith("application/http") or fields["warc-type"] in ("response", "revisit"):
        http, _, body = body.partition(b"\r\n\r\n")
        said = _fields(http.partition(b"\r\n")[2]).get("content-length")
    kind, _, digest = fields.get("warc-payload-digest", "").partition(":")
    revisit = fields["warc-type"] == "revisit"
    return {
        "page_id": _page(fields.get("warc-record-id")), "url": fields.get("warc-target-uri", ""), "type": fields["warc-type"], "refers_to": _page(fields.get("warc-refers-to")) if revisit else None, "payload": body,
        "digest": digest.lower() if kind == "sha256" and re.fullmatch(r"[0-9a-fA-F]{64}", digest) else None if revisit else hashlib.sha256(body).hexdigest(),
        "payload_bytes": int(said) if revisit and (said or "").isdigit() else len(body),
    }


def _archive(file, rows, date: str, wide: bool = False) -> int:
    """Writes records into archive/data.warc.gz, their index and the package's description; the count of records."""
    body, index = io.BytesIO(), []
    stamp = re.sub("[^0-9]", "", date)[:14]
    for page_id, url, payload, digest, refers_to in rows:
        data = record(page_id, url, payload, digest, refers_to, date)
        said = {"url": url or "", "mime": "text/html" if refers_to is None else "warc/revisit", "status": "200", "digest": f"sha256:{digest}", "length": str(len(data)), "offset": str(body.tell()), "filename": "data.warc.gz"}
        index.append(f"{surt(url)} {stamp} {json.dumps(said)}\n")
        body.write(data)
    out, listed = ZipWriter(file, wide), []
    for name, data in (("archive/data.warc.gz", body.getvalue()), ("indexes/index.cdxj", "".join(sorted(index)).encode())):
        out.add(name, data)
        listed.append({"name": name.rpartition("/")[2], "path": name, "hash": f"sha256:{hashlib.sha256(data).hexdigest()}", "bytes": len(data)})
    out.add("datapackage.json", json.dumps({"profile": "data-package", "wacz_version": "1.1.1", "created": date, "resources": listed}).encode())
    out.close()
    return len(index)


def indexed(members: ZipMembers):
    """(member, offset, length) of every record that the archive's indexes list."""
    for name in members.members:
        if name.startswith("indexes/") and name.removesuffix(".gz").endswith((".cdxj", ".cdx")):
            data = members.read(*members.span(name))
            for line in (gzip.decompress(data) if data[:2] == b"\x1f\x8b" else data).decode().splitlines():
                at = line.find("{")
                if at > 0:
                    said = json.loads(line[at:])
                    yield f"archive/{said['filename'].removeprefix('archive/')}", int(said["offset"]), int(said["length"])


def _writer(folder: str, date: str):
    def write(batches):
        import pyarrow as pa

        for batch in batches:
            for b in slices(batch, "html", 32 << 20):
                rows = ((i, u, (h or "").encode(), d, r) for i, u, h, d, r in zip(*(b.column(c).to_pylist() for c in ("page_id", "url", "html", "digest", "refers_to"))))
                store, at = opened(f"{folder}/{uuid.uuid4().hex}.wacz")
                store.create_dir(at.rpartition("/")[0], recursive=True)
                with store.open_output_stream(at) as f:
                    n = _archive(f, rows, date)
                yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{at.rpartition('/')[2]}"]), pa.array([n], pa.int64())], names=["path", "records"])

    return write


def _reader(keep_payload: bool):
    def read(batches):
        import pyarrow as pa

        names = ["page_id", "url", "record_type", "payload_digest", "payload_bytes", "refers_to", "payload"]
        kinds = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary()]
        for b in batches:
            for path in b.column("path").to_pylist():
                store, at = opened(path)
                with store.open_input_file(at) as f:
                    members = ZipMembers(f, f.size())
                    starts: dict[str, int] = {}
                    out = []
                    for member, offset, length in indexed(members):
                        if member not in starts:
                            starts[member] = members.span(member)[0]
                        r = parsed(members.read(starts[member] + offset, length))
                        if r["type"] == "response" and hashlib.sha256(r["payload"]).hexdigest() != r["digest"]:
                            raise ValueError(f"payload of page {r['page_id']} does not match its digest")
                        out.append((r["page_id"], r["url"], r["type"], r["digest"], r["payload_bytes"], r["refers_to"], r["payload"] if keep_payload and r["type"] == "response" else None))
                        if len(out) == 1000:
                            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=names)
                            out = []
                    if out:
                        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*out), kinds)], names=names)

    return read


def write_archives(pages: DataFrame, folder: str, least: int = LEAST, date: str | None = None) -> DataFrame:
    """Writes all pages, dated now if no date is given (as 2020-01-31T00:00:00Z); the list of archives (path, records)."""
    date = date or datetime.datetime.now(datetime.UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
    text = F.coalesce(F.col("html"), F.lit(""))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), text.alias("html"))
    rows = rows.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256))
    # Only digests that occur twice and more go into the join: hot ones were summed to one row before.
    first = rows.where(F.octet_length("html") >= least).groupBy(F.col("digest").alias("d")).agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    rows = rows.join(first, F.col("digest") == F.col("d"), "left")
    refers = F.when(F.col("first").isNotNull() & ~F.col("first").eqNullSafe(F.col("page_id")), F.col("first"))
    rows = rows.select("page_id", "url", "html", "digest", refers.alias("refers_to"))
    return staged(rows.mapInArrow(_writer(folder, date), "path string, records long"), "archives")


def read_archives(archives: DataFrame, payload: bool = True) -> DataFrame:
    """One row a record; revisits have no payload of their own."""
    schema = "page_id long, url string, record_type string, payload_digest string, payload_bytes long, refers_to long, payload binary"
    spread = archives.repartition(max(2, int(archives.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "path")
    return spread.mapInArrow(_reader(payload), schema)


def op2(spark, sf_dir: str) -> DataFrame:
    """Every page written as a record of a ZIP-packaged archive and read back by range."""
    archives = write_archives(table(spark, sf_dir, "pages"), new_folder(spark, "wacz"))
    return read_archives(archives, payload=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
