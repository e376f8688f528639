"""WARC archives as a Spark data source, and the writer for them.

The reader plans one partition per archive file, takes predicates on the record type and
on headers, parses a record's headers first and steps over the payload of records that a
predicate rejects: in plain archives by their Content-Length, in compressed ones by the
member length that the writer leaves in the gzip extra field "sl" (members without it are
inflated to find their end, but not decoded).
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, In, InputPartition, WriterCommitMessage

from gridsqueeze.llm.common import clear_names, scratch, small, written

FORMAT = "warc_archive"
SCHEMA = "record_type string, page_id long, url string, payload_digest string, payload_bytes long, refers_to long, payload binary"
#: Payloads shorter than this are never replaced by a revisit.
MIN_REVISIT = 100
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
_BATCH = 4 << 20


def _file(uri: str):
    """(filesystem, path) of a URI in any store that Arrow can open."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def clean_header(value: str) -> str:
    """A header value in one line: line breaks are percent-encoded."""
    return value.replace("\r", "%0D").replace("\n", "%0A")


def record_id(page_id: int | None, digest: str) -> str:
    """The name of a page's record. A revisit has the digest of what it refers to, so it can name that record."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}|{digest}')}>"


def encode_record(kind: str, page_id: int | None, url: str | None, digest: str, length: int, refers_to: int | None, payload: bytes) -> bytes:
    """One WARC/1.1 record. A revisit has the HTTP head but no payload."""
    block = _HTTP + (b"" if kind == "revisit" else payload)
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {record_id(page_id, digest)}", "WARC-Date: 1970-01-01T00:00:00Z"]
    if url is not None:
        head.append(f"WARC-Target-URI: {clean_header(url)}")
    if page_id is not None:
        head.append(f"X-Page-ID: {page_id}")
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {length}"]
    if kind == "revisit":
        head += [f"WARC-Profile: {_PROFILE}", f"WARC-Refers-To: {record_id(refers_to, digest)}", f"X-Refers-To-Page: {refers_to}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def gzip_member(data: bytes, level: int = 1) -> bytes:
    """A gzip member whose extra field tells its own length, so that readers can step over it."""
    packer = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = packer.compress(data) + packer.flush()
    total = 10 + 2 + 12 + len(body) + 8
    extra = b"sl" + struct.pack("<HII", 8, total, len(data) & 0xFFFFFFFF)
    return b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", len(extra)) + extra + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


def parse_headers(head: bytes) -> dict[str, str]:
    """Lower-case names to values; a name given twice keeps its last value."""
    out = {}
    for line in head.split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if colon:
            out[name.strip().lower().decode("utf-8", "replace")] = value.strip().decode("utf-8", "replace")
    return out


def _records(f, packed: bool, want) -> Iterator[tuple[dict[str, str], bytes | None]]:
    """(headers, block) of each record; want(headers) says None (step over), False (headers only) or True."""
    if not packed:
        buf, at = b"", f.tell()
        while True:
            while (end := buf.find(b"\r\n\r\n")) < 0:
                more = f.read(1 << 16)
                if not more:
                    return
                buf += more
            head = parse_headers(buf[:end])
            length, need = int(head.get("content-length", 0)), want(head)
            at += end + 4
            if need:
                have = buf[end + 4 : end + 4 + length]
                if len(have) < length:
                    have += f.read(length - len(have))
                yield head, have
            elif need is False:
                yield head, None
            at += length + 4
            rest = buf[end + 4 + length + 4 :]
            if not rest:
                f.seek(at)
            buf = rest
    size = f.size()
    at = 0
    while at + 18 <= size:
        f.seek(at)
        first = f.read(1 << 13)
        if first[:3] != b"\x1f\x8b\x08":
            raise ValueError(f"no gzip member at byte {at}")
        skip, total, begin = first[3], None, 10
        if skip & 4:
            xlen = struct.unpack_from("<H", first, 10)[0]
            field, begin = first[12 : 12 + xlen], 12 + xlen
            if field[:2] == b"sl":
                total = struct.unpack_from("<I", field, 4)[0]
        for flag in (8, 16):  # file name, comment
            if skip & flag:
                begin = first.index(b"\0", begin) + 1
        inflate, data = zlib.decompressobj(-15), first[begin:]
        got = inflate.decompress(data, 1 << 13)
        while b"\r\n\r\n" not in got and not inflate.eof:
            data = inflate.unconsumed_tail or f.read(1 << 16)
            if not data:
                break
            got += inflate.decompress(data, 1 << 13)
        head_bytes, _, block = got.partition(b"\r\n\r\n")
        head = parse_headers(head_bytes)
        need = want(head)
        if need or total is None:
            parts = [block]
            while not inflate.eof:
                data = inflate.unconsumed_tail or f.read(1 << 18)
                if not data:
                    break
                x = inflate.decompress(data, 1 << 20)
                if need:
                    parts.append(x)
            if total is None:
                total = f.tell() - at - len(inflate.unused_data) + 8
            block = b"".join(parts)[: int(head.get("content-length", 0))]
        if need is not None:
            yield head, block if need else None
        at += total


class WarcFile(InputPartition):
    def __init__(self, path: str, packed: bool):
        self.path, self.packed = path, packed


class WarcReader(DataSourceReader):
    """Reads every archive below path. Options: payload ("true" or "false"): decode payloads at all."""

    def __init__(self, schema, options):
        self.root, self.with_payload = options["path"], options.get("payload", "true").lower() != "false"
        self.kinds: list[str] | None = None
        self.ids: list[int] | None = None

    def pushFilters(self, filters):
        for f in filters:
            name = f.attribute[0] if isinstance(f, (EqualTo, In)) and len(f.attribute) == 1 else None
            values = list(f.value) if isinstance(f, In) else [f.value] if isinstance(f, EqualTo) else []
            if name == "record_type":
                self.kinds = values if self.kinds is None else [v for v in self.kinds if v in values]
            elif name == "page_id":
                self.ids = values if self.ids is None else [v for v in self.ids if v in values]
            else:
                yield f

    def partitions(self):
        from pyarrow import fs

        system, path = _file(self.root)
        found = system.get_file_info(fs.FileSelector(path, recursive=True)) if system.get_file_info(path).type == fs.FileType.Directory else [system.get_file_info(path)]
        prefix = self.root[: self.root.index("://") + 3] if "://" in self.root else "file://"
        return [WarcFile(f"{prefix}{x.path}", x.path.endswith(".gz")) for x in sorted(found, key=lambda x: x.path) if x.is_file and x.path.endswith((".warc", ".warc.gz"))] or [WarcFile("", False)]

    def want(self, head: dict[str, str]) -> bool | None:
        if self.kinds is not None and head.get("warc-type") not in self.kinds:
            return None
        if self.ids is not None and (not head.get("x-page-id") or int(head["x-page-id"]) not in self.ids):
            return None
        return self.with_payload and head.get("warc-type") == "response"

    def read(self, part: WarcFile):
        if not part.path:
            return
        system, path = _file(part.path)
        rows, held = [], 0
        names = ["record_type", "page_id", "url", "payload_digest", "payload_bytes", "refers_to", "payload"]
        kinds = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.binary()]
        pack = lambda: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)
        with system.open_input_file(path) as f:
            for head, block in _records(f, part.packed, self.want):
                number = lambda k, h=head: int(h[k]) if h.get(k) else None
                payload = None if block is None else block.partition(b"\r\n\r\n")[2]
                rows.append((head.get("warc-type"), number("x-page-id"), head.get("warc-target-uri"), head.get("warc-payload-digest", "").partition(":")[2] or None, number("x-payload-length"), number("x-refers-to-page"), payload))
                held += len(payload or b"") + 200
                if held > _BATCH:
                    yield pack()
                    rows, held = [], 0
        if rows:
            yield pack()


class WarcWriter(DataSourceArrowWriter):
    """One archive per task, under a name of its own; only committed archives get their final name."""

    def __init__(self, options):
        self.root, self.packed = options["path"], options.get("compression", "gzip") == "gzip"

    def write(self, batches):
        system, root = _file(self.root)
        system.create_dir(root, recursive=True)
        name = f"{root}/part-{uuid.uuid4().hex}.warc{'.gz' if self.packed else ''}"
        wrote = False
        out = system.open_output_stream(f"{name}.tmp")
        with out:
            for batch in batches:
                cols = [batch.column(batch.schema.get_field_index(c)) for c in ("record_type", "page_id", "url", "payload_digest", "payload_bytes", "refers_to", "payload")]
                for kind, page, url, digest, length, refers, payload in zip(*(c.to_pylist() for c in cols), strict=True):
                    record = encode_record(kind, page, url, digest, length, refers, payload or b"")
                    out.write(gzip_member(record) if self.packed else record)
                    wrote = True
        if not wrote:
            system.delete_file(f"{name}.tmp")
        return WarcDone(name if wrote else "")

    def commit(self, messages):
        system, _ = _file(self.root)
        for m in messages:
            if m and m.name:
                system.move(f"{m.name}.tmp", m.name)

    def abort(self, messages):
        system, _ = _file(self.root)
        for m in messages:
            if m and m.name:
                system.delete_file(f"{m.name}.tmp")


class WarcDone(WriterCommitMessage):
    def __init__(self, name: str):
        self.name = name


class WarcSource(DataSource):
    """spark.read.format("warc_archive").load(path) and df.write.format("warc_archive").save(path)."""

    @classmethod
    def name(cls):
        return FORMAT

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return WarcReader(schema, self.options)

    def writer(self, schema, overwrite):
        return WarcWriter(self.options)


def register(spark: SparkSession) -> None:
    """Makes the format known to the session and lets it take filters."""
    spark.dataSource.register(WarcSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")


def to_records(pages: DataFrame, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """The records for pages (page_id, url, html): equal payloads of min_revisit bytes or more are stored once.

    The row with the smallest page_id is the response and the others revisit it. A null
    html is an empty payload; a null page_id never is the smallest, and if a payload has no
    other all its rows are responses; rows that repeat the smallest page_id are responses
    too, and have the same record id if they repeat its payload. An empty table gives no records;
    extra columns are ignored.
    """
    pages = clear_names(pages, "page_id", "url", "html")
    payload = F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), payload.alias("payload"))
    rows = rows.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_digest": F.sha2("payload", 256)})
    again = (
        rows.where(F.col("payload_bytes") >= min_revisit)
        .groupBy(F.col("payload_digest").alias("d"))
        .agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("copies"))
        .where((F.col("copies") > 1) & F.col("first_id").isNotNull())
        .drop("copies")
    )
    again = small(written(again, "warc-copies"))
    revisit = F.col("first_id").isNotNull() & F.coalesce(F.col("page_id") != F.col("first_id"), F.lit(True)) & (F.col("payload_bytes") >= min_revisit)
    return rows.join(again, F.col("payload_digest") == F.col("d"), "left").select(
        F.when(revisit, "revisit").otherwise("response").alias("record_type"),
        "page_id", "url", "payload_digest", "payload_bytes",
        F.when(revisit, F.col("first_id")).alias("refers_to"),
        F.when(~revisit, F.col("payload")).alias("payload"),
    )


def write_archive(records: DataFrame, path: str, compression: str = "gzip") -> None:
    """Writes records (the schema of the source) below path, an archive per task."""
    register(records.sparkSession)
    records.write.format(FORMAT).option("compression", compression).mode("append").save(path)


def read_archive(spark: SparkSession, path: str, payload: bool = True) -> DataFrame:
    register(spark)
    return spark.read.format(FORMAT).option("payload", str(payload).lower()).load(path)


def round_trip(pages: DataFrame) -> DataFrame:
    """Writes pages as archives in the shared folder and reads them back.

    Digest and length of a response are computed anew from the payload that was read;
    those of a revisit are in its headers, and its record has no payload to decode.
    """
    spark = pages.sparkSession
    path = scratch(spark, "warc")
    write_archive(to_records(pages), path)
    cols = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url"]
    full = read_archive(spark, path).where(F.col("record_type") == "response")
    full = full.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_digest": F.sha2("payload", 256)}).select(*cols)
    light = read_archive(spark, path, payload=False).where(F.col("record_type") == "revisit").select(*cols)
    return full.unionByName(light)
