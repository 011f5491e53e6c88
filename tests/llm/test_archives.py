import hashlib

from gramloom.llm import warc


def test_round_trip(spark, tmp_path):
    long = "<p>é\r\n\r\nWARC/1.1\r\n</p>" * 20
    pages = [(5, "http://a/1", long), (2, "http://a/2", long), (9, None, None), (3, "u\r\nv", "short"), (4, "w", "short"), (7, "x", long + "!")]
    warc.write_archives(spark.createDataFrame(pages, "page_id long, url string, html string"), str(tmp_path / "out"))
    got = {r["page_id"]: r for r in warc.read_records(warc.read_index(spark, str(tmp_path / "out"))).collect()}
    assert set(got) == {p for p, _, _ in pages}
    for page, _, html in pages:
        payload = (html or "").encode()
        r = got[page]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(payload), hashlib.sha256(payload).hexdigest())
        assert (r["record_type"], r["refers_to"]) == (("revisit", 2) if page == 5 else ("response", None))


def test_reads_are_coalesced():
    assert [x[2:] for x in warc.coalesced([(0, 10), (12, 5), (10_000_000, 3)], gap=100)] == [(0, 2), (2, 3)]


def test_null_and_repeated_pages_ties_and_extra_columns(spark, tmp_path):
    long, other = "x" * 150, "é" * 80
    pages = [(3, "b", long), (3, "a", long), (None, "n", long), (3, "a", other), (None, None, "tiny"), (None, None, "tiny"), (8, "z", other), (None, "q", "y" * 100), (None, "q", "y" * 100)]
    rows = spark.createDataFrame([(*p, 1, "c") for p in pages], "page_id long, url string, html string, size int, first string")
    warc.write_archives(rows, str(tmp_path / "out"))
    index = warc.read_index(spark, str(tmp_path / "out"))
    got = warc.read_records(index).collect()
    assert len(got) == len(pages) == index.count()
    kinds = sorted((str(r["page_id"]), r["payload_bytes"], r["record_type"], str(r["refers_to"])) for r in got)
    assert kinds == sorted([
        ("3", 150, "response", "None"), ("3", 150, "revisit", "3"), ("None", 150, "revisit", "3"), ("3", 160, "response", "None"), ("8", 160, "revisit", "3"),
        ("None", 4, "response", "None"), ("None", 4, "response", "None"), ("None", 100, "response", "None"), ("None", 100, "revisit", "None"),
    ])
    for r in got:
        if r["record_type"] == "response":
            assert hashlib.sha256(bytes(r["payload"])).hexdigest() == r["payload_digest"]


def test_many_records_of_many_archives(spark, tmp_path):
    pages = [(k, f"u{k % 7}", ("p%d " % (k % 400)) * (k % 50 + 20)) for k in range(3000)]
    warc.write_archives(spark.createDataFrame(pages, "page_id long, url string, html string"), str(tmp_path / "out"), archive_bytes=50_000)
    got = {r["page_id"]: r for r in warc.read_records(warc.read_index(spark, str(tmp_path / "out")).where("page_id % 3 = 0")).collect()}
    assert len(got) == 1000
    first = {}
    for k, _, html in pages:
        first.setdefault(html, k)
    for k, _, html in pages:
        if k % 3 == 0:
            assert got[k]["payload_digest"] == hashlib.sha256(html.encode()).hexdigest()
            assert got[k]["refers_to"] == (None if first[html] == k or len(html) < 100 else first[html])


def test_empty_table(spark, tmp_path):
    warc.write_archives(spark.createDataFrame([], "page_id long, url string, html string"), str(tmp_path / "out"))
    assert warc.read_records(warc.read_index(spark, str(tmp_path / "out"))).collect() == []
