"""WARC records in ZIP packages: writing from Spark, and reading by ranges without unpacking.

A package holds one stored (uncompressed) member ``archive/data.warc.gz`` of WARC records, each
its own gzip member, and a stored index ``indexes/index.cdx`` with offset and length per record.
The reader parses the end record, the ZIP64 end record and locator where present, and the central
directory, finds the stored members by their local headers and range-reads records through the
index. Files are opened through ``pyarrow.fs``, so the folder may be any URI that it knows.

Equal payloads of at least ``min_bytes`` are stored once: the smallest id is the response, all
others are revisits that name it. Nulls: null html is an empty payload; a null id is never the
smallest and its record has no id; a null url is left out. Rows repeating the smallest id are all
responses. An empty table writes no package and reads as an empty table.
"""

from __future__ import annotations

import gzip
import hashlib
import struct
import uuid
import zlib

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.common import ddl_type, shared_dir, stage_table

DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
# Fixed values of the ZIP format: record signatures, and the extra field and limits of ZIP64.
LOCAL, CENTRAL, END, END64, LOCATOR64, DESCRIPTOR = (b"PK\x03\x04", b"PK\x01\x02", b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07", b"PK\x07\x08")
EXTRA64, FULL16, FULL32 = 0x0001, 0xFFFF, 0xFFFFFFFF
URN = "urn:page:"


def open_uri(uri: str):
    return pafs.FileSystem.from_uri(uri)


class ZipPackageWriter:
    """Writes stored members to a stream that can't seek; sizes and checks follow each member."""

    def __init__(self, stream, zip64: bool = True):
        self.stream, self.at, self.members, self.zip64 = stream, 0, [], zip64

    def _put(self, raw: bytes) -> None:
        self.stream.write(raw)
        self.at += len(raw)

    def begin(self, name: str) -> None:
        self._name, self._start, self._crc, self._size = name.encode(), self.at, 0, 0
        self._put(LOCAL + struct.pack("<HHHHHIIIHH", 45, 8, 0, 0, 33, 0, 0, 0, len(self._name), 0) + self._name)

    def write(self, raw: bytes) -> int:
        """Append to the open member; gives the offset in it."""
        at = self._size
        self._crc, self._size = zlib.crc32(raw, self._crc), self._size + len(raw)
        self._put(raw)
        return at

    def end(self) -> None:
        wide = self.zip64 or self._size >= FULL32
        self._put(DESCRIPTOR + struct.pack("<IQQ" if wide else "<III", self._crc, self._size, self._size))
        self.members.append((self._name, self._start, self._crc, self._size))

    def close(self) -> None:
        first = self.at
        for name, start, crc, size in self.members:
            if self.zip64 or max(start, size) >= FULL32:
                extra, shown, place = struct.pack("<HHQQQ", EXTRA64, 24, size, size, start), FULL32, FULL32
            else:
                extra, shown, place = b"", size, start
            self._put(CENTRAL + struct.pack("<HHHHHHIIIHHHHHII", 45, 45, 8, 0, 0, 33, crc, shown, shown, len(name), len(extra), 0, 0, 0, 0, place) + name + extra)
        size, n = self.at - first, len(self.members)
        if self.zip64 or max(first, size) >= FULL32 or n >= FULL16:
            end = self.at
            self._put(END64 + struct.pack("<QHHIIQQQQ", 44, 45, 45, 0, 0, n, n, size, first))
            self._put(LOCATOR64 + struct.pack("<IQI", 0, end, 1))
            n, size, first = FULL16, FULL32, FULL32
        self._put(END + struct.pack("<HHHHIIH", 0, 0, n, n, size, first, 0))


class ZipPackage:
    """Stored members of a ZIP file, found by its directories and read by ranges."""

    def __init__(self, source, size: int):
        self.source, self.size = source, size
        self.members: dict[str, tuple[int, int]] = {}  # name -> (offset of the local header, size)
        self._read_directory()

    def _range(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        return self.source.read(n)

    def _read_directory(self) -> None:
        tail_at = max(0, self.size - 22 - FULL16)
        tail = self._range(tail_at, self.size - tail_at)
        at = tail.rfind(END)
        if at < 0:
            raise ValueError("no end record: not a ZIP file, or cut short")
        _, _, _, n, size, first, _ = struct.unpack_from("<HHHHIIH", tail, at + 4)
        if n == FULL16 or size == FULL32 or first == FULL32:
            locator = self._range(tail_at + at - 20, 20)
            if locator[:4] != LOCATOR64:
                raise ValueError("ZIP64 locator is missing")
            end64 = self._range(struct.unpack_from("<Q", locator, 8)[0], 56)
            if end64[:4] != END64:
                raise ValueError("ZIP64 end record is missing")
            n, size, first = struct.unpack_from("<QQQ", end64, 32)
        raw, at = self._range(first, size), 0
        for _ in range(n):
            if raw[at : at + 4] != CENTRAL:
                raise ValueError("central directory is damaged")
            method, packed, plain, names, extras, notes, start = (struct.unpack_from(f, raw, at + o)[0] for f, o in (("<H", 10), ("<I", 20), ("<I", 24), ("<H", 28), ("<H", 30), ("<H", 32), ("<I", 42)))
            name = raw[at + 46 : at + 46 + names].decode()
            extra = raw[at + 46 + names : at + 46 + names + extras]
            while len(extra) >= 4:
                kind, length = struct.unpack_from("<HH", extra)
                if kind == EXTRA64:  # holds only the fields that are full, in this order
                    wide = iter(struct.unpack_from(f"<{length // 8}Q", extra, 4))
                    plain = next(wide) if plain == FULL32 else plain
                    packed = next(wide) if packed == FULL32 else packed
                    start = next(wide) if start == FULL32 else start
                extra = extra[4 + length :]
            if method == 0:
                self.members[name] = (start, plain)
            at += 46 + names + extras + notes

    def place(self, name: str) -> tuple[int, int]:
        """Offset and size of a stored member's bytes."""
        start, size = self.members[name]
        head = self._range(start, 30)
        if head[:4] != LOCAL:
            raise ValueError(f"{name}: local header is missing")
        names, extras = struct.unpack_from("<HH", head, 26)
        return start + 30 + names + extras, size

    def read(self, name: str, at: int = 0, n: int | None = None) -> bytes:
        first, size = self.place(name)
        return self._range(first + at, size - at if n is None else n)


def warc_record(kind: str, page_id, url, payload: bytes, digest: str, refers_to, date: str) -> bytes:
    """One WARC/1.1 record; a revisit keeps the HTTP head, with the full length, and no payload."""
    body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    head = [("WARC-Type", kind), ("WARC-Date", date), ("WARC-Payload-Digest", "sha256:" + digest), ("Content-Type", "application/http; msgtype=response")]
    if page_id is not None:
        head.append(("WARC-Record-ID", f"<{URN}{page_id}>"))
    if url is not None:
        head.append(("WARC-Target-URI", url.replace("\r", "%0D").replace("\n", "%0A")))
    if kind == "revisit":
        head += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", f"<{URN}{refers_to}>")]
    else:
        body += payload
    head.append(("Content-Length", str(len(body))))
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + body + b"\r\n\r\n"


def parse_record(raw: bytes) -> tuple[dict[str, str], dict[str, str], bytes]:
    """(WARC fields, HTTP fields, payload) of one record; names in lower case."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    http, _, payload = rest[: int(fields["content-length"])].partition(b"\r\n\r\n")
    return fields, {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in http.decode("latin-1").split("\r\n")[1:])}, payload


def with_revisits(pages: DataFrame, min_bytes: int = 100, id_col: str = "page_id", html_col: str = "html") -> DataFrame:
    """Adds ``payload``, ``digest``, ``record_type`` and ``refers_to``; only groups of copies are joined."""
    payload = F.coalesce(F.col(html_col).cast("string"), F.lit("")).cast("binary")
    marked = pages.withColumn("payload", payload).withColumn("digest", F.sha2(payload, 256))
    first = marked.where(F.octet_length("payload") >= min_bytes).groupBy("digest").agg(F.min(id_col).alias("__first"), F.count(F.lit(1)).alias("__n")).where("__n > 1").drop("__n")
    revisit = F.col("__first").isNotNull() & ~F.col(id_col).eqNullSafe(F.col("__first"))
    return marked.join(first, "digest", "left").withColumn("record_type", F.when(revisit, "revisit").otherwise("response")).withColumn("refers_to", F.when(revisit, F.col("__first"))).drop("__first")


def write_packages(records: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", max_bytes: int = 1 << 30, date: str = "2000-01-01T00:00:00Z") -> DataFrame:
    """Write one or more packages per partition; gives the stored list (``uri``, ``records``, ``bytes``).

    Names hold a fresh key for each attempt, and only the list of the attempt that Spark commits is
    kept, so lost executors and repeated tasks leave at most files that nothing names.
    """

    def run(batches):
        store, root = open_uri(folder)
        store.create_dir(root, recursive=True)
        made, out, index, stem = [], None, [], f"part-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}"

        def finish():
            pack.end()
            pack.begin(INDEX)
            pack.write("".join(index).encode())
            pack.end()
            pack.close()
            out.close()
            made.append((f"{folder}/{stem}-{len(made)}.zip", len(index), pack.at))

        for batch in batches:
            for page_id, url, payload, digest, kind, refers_to in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None:
                    out, index = store.open_output_stream(f"{root}/{stem}-{len(made)}.zip"), []
                    pack = ZipPackageWriter(out)
                    pack.begin(DATA)
                raw = gzip.compress(warc_record(kind, page_id, url, payload, digest, refers_to, date), 1, mtime=0)
                index.append(f"{pack.write(raw)} {len(raw)} {kind}\n")
                if pack.at >= max_bytes:
                    finish()
                    out = None
        if out is not None:
            finish()
        yield pa.RecordBatch.from_arrays([pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.int64()), pa.array([m[2] for m in made], pa.int64())], names=["uri", "records", "bytes"])

    listed = records.select(F.col(id_col), F.col(url_col), "payload", "digest", "record_type", "refers_to").mapInArrow(run, "uri string, records bigint, bytes bigint")
    return stage_table(listed, "packages")


def read_packages(listed: DataFrame, id_type: str = "bigint", with_payload: bool = False, range_bytes: int = 4 << 20) -> DataFrame:
    """Records of the packages in ``uri``: id, url, payload_bytes, payload_digest, record_type, refers_to (and payload).

    Digests of stored payloads are computed anew and must equal those written. Records are fetched
    in ranges of about ``range_bytes`` that the index gives.
    """
    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to"] + ["payload"] * with_payload

    def rows(package):
        index = [tuple(map(int, x.split()[:2])) for x in package.read(INDEX).decode().splitlines()]
        while index:
            take, held = [], 0
            while index and (not take or held < range_bytes):
                take.append(index.pop(0))
                held += take[-1][1]
            raw = package.read(DATA, take[0][0], take[-1][0] + take[-1][1] - take[0][0])
            out = []
            for at, n in take:
                fields, http, payload = parse_record(gzip.decompress(raw[at - take[0][0] : at - take[0][0] + n]))
                digest, kind = fields["warc-payload-digest"].removeprefix("sha256:"), fields["warc-type"]
                if kind == "response" and hashlib.sha256(payload).hexdigest() != digest:
                    raise ValueError(f"payload of {fields.get('warc-record-id')} differs from its digest")
                ident = lambda k: fields[k].removeprefix(f"<{URN}").removesuffix(">") if k in fields else None
                out.append((ident("warc-record-id"), fields.get("warc-target-uri"), int(http["content-length"]), digest, kind, ident("warc-refers-to"), *([payload] if with_payload else [])))
            yield out

    def run(batches):
        kinds = [pa.string(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.binary()]
        for batch in batches:
            for uri in batch.column(0).to_pylist():
                store, path = open_uri(uri)
                with store.open_input_file(path) as source:
                    for out in rows(ZipPackage(source, source.size())):
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=names)

    found = listed.select("uri").mapInArrow(run, "page_id string, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to string" + ", payload binary" * with_payload)
    return found.withColumn("page_id", F.col("page_id").cast(id_type)).withColumn("refers_to", F.col("refers_to").cast(id_type))


def archive_round_trip(pages: DataFrame, folder: str | None = None, min_bytes: int = 100) -> DataFrame:
    """Write every page to packages in ``folder`` (default: the shared folder) and read them back."""
    spark = pages.sparkSession
    folder = folder or f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    listed = write_packages(with_revisits(pages, min_bytes), folder)
    parts = max(1, min(listed.count(), spark.sparkContext.defaultParallelism * 8))  # a list of file names: one row a package
    return read_packages(listed.repartition(parts), ddl_type(pages, "page_id"))
