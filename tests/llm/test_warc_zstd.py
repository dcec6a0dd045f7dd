import base64
import hashlib
import os

import zstandard

from chronopane.llm import warc_zstd as wz
from chronopane.llm.queries import op8_warc_zstd


def test_record_round_trip():
    r = wz.record(7, "http://a/b c\r\nX: y", "é".encode(), "D", 2)
    fields, block = wz.parse(r)
    assert fields["WARC-Target-URI"] == "http://a/b%20c%0D%0AX:%20y" and block.endswith("é".encode())
    fields, block = wz.parse(wz.record(8, None, b"", "D", 2, refers_to=7))
    assert fields["WARC-Type"] == "revisit" and fields["WARC-Refers-To"] == wz.record_id(7) and block == wz.HTTP


def test_archive_layout(spark, tmp_path):
    rows = [(3, "http://a", "same"), (1, "http://b", "same"), (2, None, None), (None, "http://c", "same"), (5, "http://d", "x" * 200_000), (1, "http://b", "same")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    folder = f"file://{tmp_path}"
    manifest = wz.write_archives(pages, folder, archive_bytes=1)
    names = sorted(os.listdir(tmp_path / "archives"))
    assert sorted(r["path"] for r in manifest.collect()) == names and len(names) == 6
    data = (tmp_path / "archives" / names[0]).read_bytes()
    assert int.from_bytes(data[:4], "little") == wz.DICTIONARY_MAGIC
    size = int.from_bytes(data[4:8], "little")
    words = zstandard.ZstdCompressionDict(zstandard.ZstdDecompressor().decompress(data[8 : 8 + size]))
    assert zstandard.ZstdDecompressor(dict_data=words).decompress(data[8 + size :]).startswith(b"WARC/1.1\r\n")
    # a file that no manifest lists is never read
    (tmp_path / "archives" / "lost.warc.zst").write_bytes(b"broken")
    got = sorted(((r["page_id"] or 0, r["record_type"], r["refers_to"], r["payload_bytes"]) for r in wz.read_archives(spark, folder, manifest).collect()), key=str)
    assert got == sorted([(0, "revisit", 1, 4), (1, "response", None, 4), (1, "response", None, 4), (2, "response", None, 0), (3, "revisit", 1, 4), (5, "response", None, 200_000)], key=str)


def test_least_bytes_and_empty_table(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab"), (3, "u", "abc"), (4, "u", "abc")], "page_id long, url string, html string")
    got = {r["page_id"]: r["record_type"] for r in wz.archive_pages(pages, least_bytes=3).collect()}
    assert got == {1: "response", 2: "response", 3: "response", 4: "revisit"}
    assert wz.archive_pages(pages.limit(0)).count() == 0


def test_query_and_texts(spark, sf, tmp_path):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    want = {r["page_id"]: r["html"] or "" for r in pages.collect()}
    first = {}
    for i in sorted(want):
        first.setdefault(want[i], i)
    for r in op8_warc_zstd(spark, sf).collect():
        raw = want[r["page_id"]].encode()
        assert r["payload_bytes"] == len(raw) and r["payload_digest"] == base64.b32encode(hashlib.sha1(raw).digest()).decode()
        f = first[want[r["page_id"]]]
        assert (r["record_type"], r["refers_to"]) == (("response", None) if f == r["page_id"] else ("revisit", f))
    folder = f"file://{tmp_path}"
    read = wz.read_archives(spark, folder, wz.write_archives(pages, folder)).where("record_type = 'response'").collect()
    assert all(r["html"] == want[r["page_id"]] for r in read)
