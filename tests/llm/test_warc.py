import hashlib
import io

import pytest
import zstandard

from cubefind.llm import warc
from cubefind.llm.warc import ArchiveWriter, WarcError, parse, read_archive, record, round_trip

PAGES = "page_id long, url string, html string, extra int"


def rows():
    big = "<p>é " + "x" * 300
    out = [(i, f"http://h{i % 3}.example/{i}", f"<html>{i}" + "word " * (i * 7 % 90), 0) for i in range(80)]
    out += [(100, "http://a/ b\r\nWARC-Type: x", big, 1), (90, None, big, 1), (95, "u", big, 1), (96, "u", "", 0), (97, "u", None, 0), (98, "u", "short", 0), (99, "u", "short", 0)]
    return out


def brute(rows):
    groups = {}
    for k, (p, _, h, _) in enumerate(rows):
        groups.setdefault(h or "", []).append((p is None, p or 0, k))
    out = []
    for k, (p, _, h, _) in enumerate(rows):
        data = (h or "").encode()
        best = min(groups[h or ""])[2]
        again = len(data) >= 100 and best != k
        out.append((str(p), len(data), hashlib.sha256(data).hexdigest(), "revisit" if again else "response", str(rows[best][0] if again else None)))
    return sorted(out)


def check(spark, data):
    got = round_trip(spark.createDataFrame(data, PAGES).repartition(3).cache()).collect()
    assert sorted((str(r.page_id), r.payload_bytes, r.payload_digest, r.record_type, str(r.refers_to)) for r in got) == brute(data)


def test_round_trip(spark):
    check(spark, rows())


def test_edges(spark):
    check(spark, [(1, "u", "y" * 200, 0), (1, "u", "y" * 200, 0), (None, "u", "y" * 200, 0), (None, None, None, None)])
    assert round_trip(spark.createDataFrame([], PAGES)).count() == 0


def test_several_files_and_payloads(spark, monkeypatch):
    folder, files = warc.write_archives(spark.createDataFrame(rows(), PAGES), roll=4000)
    assert files.count() > 3
    got = {r.record_id: bytes(r.payload) for r in warc.read_archives(folder, files).where("record_type = 'response'").collect()}
    assert sorted(got.values()) == sorted((h or "").encode() for k, (p, _, h, _) in enumerate(rows()) if p not in (95, 100))


def archive(tmp_path, records):
    writer = ArchiveWriter(f"file://{tmp_path}", 1 << 30)
    for r in records:
        writer.add(r)
    writer.finish()
    return (tmp_path / writer.files[0][0]).read_bytes()


def test_reader_rejects_what_is_malformed(tmp_path):
    good = [record("response", str(i), f"http://x/{i}", i, b"<p>%d" % i * 40) for i in range(30)]
    data = archive(tmp_path, good)
    assert len(list(read_archive(io.BytesIO(data), chunk=100))) == 30
    assert [r["offset"] for r in read_archive(io.BytesIO(data), chunk=7)] == [r["offset"] for r in read_archive(io.BytesIO(data))]
    bad = {
        "dictionary frame": data[8 + int.from_bytes(data[4:8], "little") :],
        "is cut": data[:-5],
        "bad frame": data[:-40] + bytes(40),
        "frame is cut": data[:20],
    }
    for say, d in bad.items():
        with pytest.raises(WarcError, match=say):
            list(read_archive(io.BytesIO(d)))


@pytest.mark.parametrize(
    "old, new, say",
    [
        (b"WARC/1.1", b"WARC/9.9", "no WARC"),
        (b"WARC-Date: ", b"Other-Date: ", "missing"),
        (b"Content-Length: ", b"Content-Length: 1", "Content-Length"),
        (b"<p>1", b"<p>2", "digest"),
        (b"WARC-Date: ", b"WARC-Type: response\r\nWARC-Date: ", "repeated"),
        (b"WARC-Type: response", b"WARC-Type: warcinfo", "unknown"),
        (b"WARC-Type: response", b"WARC-Type: revisit", "revisit"),
    ],
)
def test_parse_rejects(old, new, say):
    data = record("response", "1", "http://x/", 1, b"<p>1" * 9)
    assert parse(data)["payload"] == b"<p>1" * 9
    with pytest.raises(WarcError, match=say):
        parse(data.replace(old, new, 1))


def test_compressed_dictionary(tmp_path):
    data = archive(tmp_path, [record("response", "1", "u", 1, b"abc" * 50)])
    n = int.from_bytes(data[4:8], "little")
    small = zstandard.ZstdCompressor().compress(data[8 : 8 + n])
    again = data[:4] + len(small).to_bytes(4, "little") + small + data[8 + n :]
    assert [r["payload"] for r in read_archive(io.BytesIO(again))] == [b"abc" * 50]
