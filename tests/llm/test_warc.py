import gzip
from pathlib import Path

import pytest

from tagatlas.llm import shared, warc


def pages(spark, rows):
    return spark.createDataFrame(rows, "page_id long, url string, html string")


def rows_of(df):
    return {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in df.collect()}


def test_revisits_name_the_greatest_id(spark):
    html = "<p>é</p>\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\n\r\n"
    got = rows_of(warc.resolved_pages(pages(spark, [(1, "u", html), (2, "v", "other"), (3, "w", html), (9, "x", html), (4, None, None), (5, "bad\r\nurl", "")])))
    digest = warc.payload_digest(html.encode())
    assert got[9] == (len(html.encode()), digest, "response", None)
    assert got[1] == got[3] == (len(html.encode()), digest, "revisit", 9)
    assert got[2][2] == "response" and got[5][2] == "response"
    assert got[4] == (0, "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ", "revisit", 5)


def test_small_payloads_are_kept(spark):
    got = rows_of(warc.resolved_pages(pages(spark, [(1, "u", "ab"), (2, "v", "ab"), (3, "u", "long enough"), (4, "u", "long enough")]), 5))
    assert [got[k][2] for k in (1, 2, 3, 4)] == ["response", "response", "revisit", "response"]


def test_null_ids_and_ties(spark):
    got = warc.resolved_pages(pages(spark, [(None, "u", "a"), (7, "v", "a"), (7, "v", "a"), (None, "x", "b"), (None, "y", "b")])).collect()
    assert sorted((str(r.page_id), r.record_type, r.refers_to) for r in got if r.payload_digest == warc.payload_digest(b"a")) == [("7", "response", None), ("7", "response", None), ("None", "revisit", 7)]
    assert [r.record_type for r in got if r.payload_digest == warc.payload_digest(b"b")] == ["response", "response"]


def test_empty_table(spark):
    assert warc.resolved_pages(pages(spark, [(1, "u", "x")]).limit(0)).count() == 0


def test_archives_are_plain_gzip_of_whole_records(spark):
    raw, clean = (shared.fresh_path(spark, x) for x in ("raw", "clean"))
    source = pages(spark, [(k, f"http://h/{k}", "page %d " % (k % 3) * 50) for k in range(30)])
    index = warc.written_archives(source, raw)
    files = warc.deduplicated_archives(index, raw, clean)
    names = [r.file for r in files.collect()]
    text = b"".join(gzip.decompress(Path(clean.removeprefix("file://"), n).read_bytes()) for n in names)
    assert text.count(b"WARC/1.1\r\n") == 30 and text.count(b"WARC-Type: revisit") == 27
    assert text.count(b"WARC-Refers-To: <urn:uuid:") == 27
    back = warc.read_archives(files, clean, payloads=True).where("record_type = 'response'").collect()
    assert sorted(bytes(r.payload).decode() for r in back) == sorted("page %d " % k * 50 for k in range(3))


def test_torn_archives_are_noticed():
    whole = warc.packed({"WARC-Type": "response"}, b"x" * 1000)
    import io

    assert warc.unpacked(next(iter(warc.members(io.BytesIO(whole))))).block == b"x" * 1000
    with pytest.raises(ValueError):
        list(warc.members(io.BytesIO(whole[:-20])))


def test_files_roll_over(spark, monkeypatch):
    monkeypatch.setattr(warc, "FILE_RECORDS", 4)
    archive = warc.Archive(shared.fresh_path(spark, "roll"), "a")
    places = [archive.add({"WARC-Type": "response"}, b"%d" % k) for k in range(10)]
    archive.close()
    assert [p[0] for p in places] == ["a-00000.warc.gz"] * 4 + ["a-00001.warc.gz"] * 4 + ["a-00002.warc.gz"] * 2
    found = archive.store.get_file_info(warc.fs.FileSelector(archive.root))
    assert sorted(f.base_name for f in found) == ["a-00000.warc.gz", "a-00001.warc.gz", "a-00002.warc.gz"]
