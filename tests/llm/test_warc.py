from hashlib import sha256

import pytest

from corpuslab.llm import warc

BIG = "x" * 150


def test_round_trip_and_lookup(spark):
    rows = [
        (3, "http://www.Example.com/a?b=1#z", f"<p>é\r\n\r\nWARC/1.1{BIG}", 1), (1, "https://user@www.example.com:443/a?b=1", f"<p>é\r\n\r\nWARC/1.1{BIG}", 1), (2, "http://b.org", "short", 1),
        (4, "http://b.org/\n", "short", 1), (5, None, None, 1), (-6, "", "", 1), (None, "x", BIG, 1), (9, "http://b.org?q", BIG, 1),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, length int")
    index = warc.archive_and_index(pages)
    got = {r.page_id: r for r in index.captures().collect()}
    fetched = index.fetch(warc.keys_of(pages)).collect()
    assert len(got) == len(rows) == len(fetched) and {r.page_id: r for r in fetched} == got
    for page, _, html, _ in rows:
        data = (html or "").encode()
        assert got[page].payload_bytes == len(data) and got[page].payload_digest == sha256(data).hexdigest()
    assert (got[3].record_type, got[3].refers_to) == ("revisit", 1) and got[1].record_type == "response"
    assert got[9].record_type == "revisit" and got[9].refers_to is None and got[None].record_type == "response"
    assert all(got[p].record_type == "response" for p in (2, 4, 5, -6))
    found = index.lookup("com,example,www)/a?b=1")
    assert [x["page_id"] for x in found] == [1, 3]
    fields, block = warc.record_at(found[0]["archive"], found[0]["start"], found[0]["length"])
    assert fields["warc-type"] == "response" and block.partition(b"\r\n\r\n")[2] == rows[0][2].encode()
    assert index.lookup("com,none)/") == [] and [x["page_id"] for x in index.lookup("org,b)/?q")] == [9]
    assert warc.archive_and_index(pages.limit(0)).captures().count() == 0


def test_lookups_across_blocks(spark, monkeypatch):
    monkeypatch.setattr(warc, "BLOCK_LINES", 7)
    monkeypatch.setattr(warc, "GROUP_BLOCKS", 3)
    pages = spark.range(300).selectExpr("id AS page_id", "concat('http://h', id % 20, '.net/', if(id % 20 = 3, 'same', string(id))) AS url", "concat('page ', id) AS html")
    index = warc.archive_and_index(pages)
    assert index.blocks.count() >= 300 // 7 and len(index.top()) > 4
    keys = spark.createDataFrame([(f"net,h{i % 20})/{i}",) for i in (0, 41, 299)] + [("net,h3)/same",), ("net,h3)/none",), ("",), ("zzz",)], "url_key string")
    want = {0, 41, 299, *range(3, 300, 20)}
    assert {r.page_id for r in index.locate(keys).collect()} == want and sorted(r.page_id for r in index.fetch(keys).collect()) == sorted(want)
    assert index.fetch(warc.keys_of(pages)).count() == 300
    assert [x["page_id"] for x in index.lookup("net,h3)/same")] == list(range(3, 300, 20))
    for page in (0, 41, 299):
        (found,) = index.lookup(f"net,h{page % 20})/{page}")
        assert warc.record_at(found["archive"], found["start"], found["length"])[1].endswith(f"page {page}".encode())


def test_only_the_ranges_asked_for_are_read(tmp_path):
    bodies = [b"x" * 10, b"y" * 5_000_000, b"", b"WARC/1.1\r\n\r\n" * 3]
    records = [b"WARC/1.1\r\nContent-Length: %d\r\n\r\n" % len(b) + b for b in bodies]
    path = tmp_path / "part-0"
    path.write_bytes(b"".join(r + b"\r\n\r\n" for r in records))
    reader = warc.RangeReader()
    walked = list(warc.walk_records(reader, f"file:{path}"))
    assert [block for *_, block in walked] == bodies
    for (start, length, *_), record in zip(walked, records):
        reader.asked.clear()
        assert reader.read(f"file:{path}", start, length) == record and reader.asked == [(start, len(record))]
    reader.close()
    (tmp_path / "part-1").write_bytes(records[1][:-1])
    with pytest.raises(ValueError):
        list(warc.walk_records(reader, f"file:{tmp_path}/part-1"))
