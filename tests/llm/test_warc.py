import base64
import hashlib

import pytest
from pyspark.sql import functions as F

from prepscope.llm import warc

PAGES = [(5, "http://a/", "same"), (2, "http://b/", "same"), (9, "http://c/", "x" * 5000), (7, None, None), (8, "http://d/\r\nX: y", ""), (11, "http://e/", "é日😀" * 700), (11, "http://e/", "é日😀" * 700), (12, "u", "\r\n\r\nWARC/1.1\r\n"), (13, "u", "é日😀" * 700)]


def brute(pages, least):
    out, first = [], {}
    for i, _, h in sorted(pages, key=lambda p: p[0]):
        p = (h or "").encode()
        again = p in first and len(p) >= least
        out.append((i, len(p), base64.b32encode(hashlib.sha1(p).digest()).decode(), "revisit" if again else "response", first[p] if again else None))
        first.setdefault(p, i)
    return sorted(out, key=str)


@pytest.mark.parametrize("least", [0, 5, 10**9])
@pytest.mark.parametrize("chunk", [7, 1 << 18])
def test_round_trip(spark, least, chunk):
    df = spark.createDataFrame(PAGES, "page_id long, url string, html string").withColumn("record_type", F.lit("x")).repartition(3)
    chunks = warc.write_archives(df, least=least, chunk=chunk)
    got = [(r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.read_archives(chunks).collect()]
    assert sorted(got, key=str) == brute(PAGES, least)
    assert max(len(r.data) for r in chunks.collect()) < chunk + 1500


def test_archives_are_warc_files(spark):
    df = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    chunks = warc.write_archives(df, chunk=100, archives=2)
    kinds, payload = [], {}
    for archive in range(2):
        data = b"".join(warc.archive_bytes(chunks, archive))
        while data:  # a plain reader: headers, Content-Length bytes, two line ends
            head, _, rest = data.partition(b"\r\n\r\n")
            fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:] if ": " in x)
            n = int(fields["Content-Length"])
            assert head.startswith(b"WARC/1.1") and rest[n : n + 4] == b"\r\n\r\n"
            kinds.append(fields["WARC-Type"])
            payload[fields["X-Page-ID"]] = rest[:n].partition(b"\r\n\r\n")[2]
            data = rest[n + 4 :]
    assert sorted(kinds) == ["response"] * 5 + ["revisit"] * 4
    assert payload["9"] == b"x" * 5000


def test_damage_is_found(spark):
    df = spark.createDataFrame([(1, "u", "abcdef" * 10)], "page_id long, url string, html string")
    bad = warc.write_archives(df, chunk=20).withColumn("data", F.when(F.col("chunk_no") == 1, F.lit(b"z" * 20)).otherwise(F.col("data")))
    with pytest.raises(Exception, match="does not match its digest"):
        warc.read_archives(bad).collect()


def test_each_chunk_is_checked(spark):
    df = spark.createDataFrame([(1, "u", "abcdef" * 10)], "page_id long, url string, html string")
    chunks = warc.write_archives(df, chunk=20)
    assert [r.digest for r in chunks.orderBy("chunk_no").collect()] == [hashlib.sha1(("abcdef" * 10).encode()[:n]).digest() for n in (20, 40, 60)]
    bad = chunks.withColumn("digest", F.when(F.col("chunk_no") == 1, F.lit(b"z" * 20)).otherwise(F.col("digest")))
    with pytest.raises(Exception, match="a chunk of .* does not match its digest"):
        warc.read_archives(bad).collect()


def test_payloads_are_cut_before_they_are_dealt(spark):
    df = spark.createDataFrame([(1, "u", "abcdef" * 1000)], "page_id long, url string, html string")
    assert max(len(r.body) for r in warc.pieces(df, 100).collect()) == 100
    plan = warc.decide(df)
    assert not {"html", "payload", "body"} & set(plan.columns)


def test_repeated_rows_stay_apart(spark):
    rows = [(1, "u", "x" * 50)] * 3 + [(1, "v", "x" * 50), (None, "u", "y"), (None, "u", "y")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    for least, responses in ((0, 2), (10, 3), (100, 6)):
        got = warc.read_archives(warc.write_archives(df, least=least, chunk=16)).collect()
        assert len(got) == 6 and sum(r.record_type == "response" for r in got) == responses


def test_empty(spark):
    df = spark.createDataFrame([], "page_id long, url string, html string")
    assert warc.read_archives(warc.write_archives(df)).count() == 0
