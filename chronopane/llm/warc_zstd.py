"""WARC archives compressed with a Zstandard dictionary.

An archive is a leading skippable frame that holds the dictionary (itself compressed) and then
one frame per record, compressed individually with that dictionary, so any record can be read
from its offset. The dictionary is built from a bounded sample of the records.

Of records with equal payloads (by SHA-1 digest and length) of at least ``least_bytes`` the one
with the smallest page_id is a response and the others are revisits that refer to it. The first
of each payload is found in a partial aggregate over digests, so a page repeated a million times
is one row per task there, and the join back may be split where a digest is hot.

Tasks write archives of bounded size under names of their own attempt, in the folder that all
machines share, and report them in a manifest that Spark commits; files of lost or repeated
attempts aren't in it and are never read.

Defined results: null html is an empty payload; null ids are kept, and come after all others in
the choice of a response; if rows repeat the smallest id of a payload, each of them is a
response. A table without rows makes no archive.
"""

from __future__ import annotations

import base64
import hashlib
import io
import re
import struct
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir, thinned

#: The dictionary's frame, the record's line ends and version.
DICTIONARY_MAGIC = 0x184D2A5D
CRLF, VERSION = b"\r\n", b"WARC/1.1"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
#: Bounds: records and bytes of each that a dictionary learns from, its size, compressed bytes of an archive.
SAMPLE_RECORDS, SAMPLE_BYTES, DICTIONARY_BYTES, ARCHIVE_BYTES = 1000, 16_384, 65_536, 16 << 20
DATE = "2024-01-01T00:00:00Z"


def record_id(page_id) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, str(page_id))}>"


def record(page_id, url: str | None, payload: bytes, digest: str, size: int, refers_to=None) -> bytes:
    """One WARC record; a revisit (``refers_to`` given) has the HTTP head only."""
    target = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or "about:blank")
    block = HTTP if refers_to is not None else HTTP + payload
    head = [VERSION, b"WARC-Type: " + (b"revisit" if refers_to is not None else b"response"), f"WARC-Target-URI: {target}".encode(), f"WARC-Date: {DATE}".encode(), f"WARC-Record-ID: {record_id(page_id)}".encode(), b"Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha1:{digest}".encode(), f"WARC-Payload-Length: {size}".encode()]
    if page_id is not None:
        head.append(f"WARC-Page-ID: {page_id}".encode())
    if refers_to is not None:
        head += [b"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers_to)}".encode(), f"WARC-Refers-To-Page-ID: {refers_to}".encode()]
    head.append(f"Content-Length: {len(block)}".encode())
    return CRLF.join(head) + CRLF * 2 + block + CRLF * 2


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = data.partition(CRLF * 2)
    lines = head.split(CRLF)
    if not lines[0].startswith(b"WARC/"):
        raise ValueError("not a WARC record")
    fields = dict(x.decode().split(": ", 1) for x in lines[1:])
    return fields, rest[: int(fields["Content-Length"])]


def train_dictionary(samples: list[bytes], size: int = DICTIONARY_BYTES) -> bytes:
    """A trained dictionary, or the samples themselves where they are too few to train."""
    import zstandard

    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[:size] or VERSION


def dictionary_frame(dictionary: bytes) -> bytes:
    import zstandard

    body = zstandard.ZstdCompressor(level=12).compress(dictionary)
    return struct.pack("<II", DICTIONARY_MAGIC, len(body)) + body


def read_archive(data: bytes):
    """All records of an archive: offset, fields and block."""
    import zstandard

    magic, size = struct.unpack_from("<II", data)
    if magic != DICTIONARY_MAGIC:
        raise ValueError("no leading dictionary frame")
    body = data[8 : 8 + size]
    # the dictionary may be stored as it is or as a frame of its own
    dictionary = zstandard.ZstdDecompressor().decompress(body) if body[:4] == b"\x28\xb5\x2f\xfd" else body
    make = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(dictionary))
    at = 8 + size
    view = memoryview(data)
    while at < len(data):
        one = make.decompressobj()
        out = io.BytesIO()
        k = at
        while not one.eof:
            if k >= len(data):
                raise ValueError("an archive ends inside a record")
            out.write(one.decompress(view[k : k + (1 << 16)]))
            k += 1 << 16
        used = min(k, len(data)) - len(one.unused_data)
        fields, block = parse(out.getvalue())
        yield at, fields, block
        at = used


def open_folder(uri: str):
    """The file system and path of a folder that Spark names by URI."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("/") else re.sub("^file:", "file://", uri))


def with_roles(pages: DataFrame, page_id: str, url: str, html: str, least_bytes: int) -> DataFrame:
    """``page_id``, ``url``, ``payload``, ``digest``, ``size`` and ``refers_to`` of every record."""
    p = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.coalesce(F.col(html), F.lit("")).cast("binary").alias("payload"))
    p = p.withColumns({"digest": F.sha1("payload"), "size": F.octet_length("payload").cast("long")})
    first = p.select("digest", "size", "page_id").groupBy("digest", "size").agg(F.min("page_id").alias("first"))
    out = p.join(first, ["digest", "size"])
    again = (F.col("size") >= least_bytes) & F.col("first").isNotNull() & ~F.col("first").eqNullSafe(F.col("page_id"))
    out = out.withColumn("refers_to", F.when(again, F.col("first")))
    return out.withColumn("payload", F.when(F.col("refers_to").isNull(), F.col("payload"))).drop("first")


def write_archives(pages: DataFrame, folder: str, page_id: str = "page_id", url: str = "url", html: str = "html", least_bytes: int = 0, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Writes all rows as archives into ``folder``; returns the committed manifest (``path``, ``records``, ``bytes``)."""
    # bounded: SAMPLE_RECORDS hashes of ids are chosen first, and only then as many records of SAMPLE_BYTES each fetched
    rows = pages.select(F.xxhash64(page_id).alias("k"), F.coalesce(F.col(html), F.lit("")).alias("h"), F.col(url).cast("string").alias("u"))
    near = thinned(rows, F.col("k"), pages.count(), SAMPLE_RECORDS)
    chosen = near.select("k").distinct().orderBy("k").limit(SAMPLE_RECORDS)
    taken = near.join(F.broadcast(chosen), "k", "left_semi")
    # of rows with equal ids one is enough
    seen = taken.groupBy("k").agg(F.min_by(F.struct(F.substring("h", 1, SAMPLE_BYTES).alias("h"), "u"), F.xxhash64("h", "u")).alias("r")).orderBy("k").select("k", "r.h", "r.u").collect()
    samples = []
    for r in seen:
        payload = r["h"].encode()
        samples.append(record(r["k"], r["u"], payload, base64.b32encode(hashlib.sha1(payload).digest()).decode(), len(payload)))
    dictionary = train_dictionary(samples)

    def write(batches):
        import zstandard

        system, base = open_folder(folder)
        # the level is that of the records; digests of the dictionary are computed once
        words = zstandard.ZstdCompressionDict(dictionary)
        words.precompute_compress(level=3)
        make = zstandard.ZstdCompressor(dict_data=words)
        out, done, path, n = None, 0, "", 0
        for batch in batches:
            for r in batch.to_pylist():
                if out is None:
                    path = f"{base}/archives/{uuid.uuid4().hex}.warc.zst"
                    out = system.open_output_stream(path, compression=None)
                    lead = dictionary_frame(dictionary)
                    out.write(lead)
                    done, n = len(lead), 0
                digest = base64.b32encode(bytes.fromhex(r["digest"])).decode()
                frame = make.compress(record(r["page_id"], r["url"], r["payload"] or b"", digest, r["size"], r["refers_to"]))
                out.write(frame)
                done, n = done + len(frame), n + 1
                if done >= archive_bytes:
                    out.close()
                    out = None
                    yield pa.record_batch([[path.rpartition("/")[2]], pa.array([n], pa.int64()), pa.array([done], pa.int64())], ["path", "records", "bytes"])
        if out is not None:
            out.close()
            yield pa.record_batch([[path.rpartition("/")[2]], pa.array([n], pa.int64()), pa.array([done], pa.int64())], ["path", "records", "bytes"])

    system, base = open_folder(folder)
    system.create_dir(f"{base}/archives", recursive=True)
    spark = pages.sparkSession
    with_roles(pages, page_id, url, html, least_bytes).mapInArrow(write, "path string, records long, bytes long").write.parquet(f"{folder}/manifest")
    return spark.read.parquet(f"{folder}/manifest")


RECORDS = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, html string"


def read_archives(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """The records of all archives in the manifest; payloads of responses are checked against their digests."""

    def read(batches):
        for batch in batches:
            for path, data in zip(batch.column(0), batch.column(1)):
                rows = []
                for _, f, block in read_archive(data.as_py()):
                    page = int(f["WARC-Page-ID"]) if "WARC-Page-ID" in f else None
                    kind, digest, size = f["WARC-Type"], f["WARC-Payload-Digest"].removeprefix("sha1:"), int(f["WARC-Payload-Length"])
                    html = None
                    if kind == "response":
                        payload = block.partition(CRLF * 2)[2]
                        if len(payload) != size or base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest:
                            raise ValueError(f"a payload in {path} differs from its digest")
                        html = payload.decode("utf-8", "replace")
                    rows.append((page, f["WARC-Target-URI"], size, digest, kind, int(f["WARC-Refers-To-Page-ID"]) if kind == "revisit" else None, html))
                    if len(rows) >= 256:
                        yield to_batch(rows)
                        rows = []
                if rows:
                    yield to_batch(rows)

    def to_batch(rows):
        types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string())
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), types)], ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "html"])

    # one row per archive reaches the driver: a name
    names = [r["path"] for r in manifest.select("path").collect()]
    if not names:
        return spark.createDataFrame([], RECORDS)
    files = spark.read.format("binaryFile").load([f"{folder}/archives/{n}" for n in names]).select("path", "content")
    return files.mapInArrow(read, RECORDS)


def archive_pages(pages: DataFrame, least_bytes: int = 0, folder: str | None = None) -> DataFrame:
    """Writes the pages, reads them back and returns their records without the html."""
    spark = pages.sparkSession
    folder = folder or shared_dir(spark)
    return read_archives(spark, folder, write_archives(pages, folder, least_bytes=least_bytes)).drop("html", "url")


#: The same for DuckDB.
SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, octet_length(encode(html))::BIGINT AS payload_bytes, unhex(sha1(html))::BIT::VARCHAR AS bits, min(page_id) OVER (PARTITION BY sha1(html)) AS first FROM p)
SELECT page_id, payload_bytes,
    list_aggregate(list_transform(range(32), lambda i: substring('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (lpad(substring(bits, (5 * i + 1)::INT, 5), 32, '0')::BIT::INT), 1)), 'string_agg', '') AS payload_digest,
    CASE WHEN first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
    CASE WHEN first = page_id THEN NULL ELSE first END AS refers_to
FROM d
"""
