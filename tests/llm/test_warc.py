"""WARC round trip and revisit resolution."""

import base64
import hashlib

from gridsieve.llm import warc

HTML = ["<p>a</p>", None, "", "<p>a</p>", "x\r\n\r\nWARC/1.1\r\n", "é" * 50000, "<p>a</p>", "x\r\n\r\nWARC/1.1\r\n", "\r\n\r\n"]


def test_round_trip(spark, sf_dir, tmp_path):
    odd = spark.createDataFrame([(i, None if i == 4 else f"http://x/{i} y", t, "clash", 0) for i, t in enumerate(HTML)], "page_id long, url string, html string, payload_digest string, refers_to int")
    for k, rows in enumerate((odd, spark.read.parquet(f"{sf_dir}/pages.parquet"), odd.where("false"))):
        warc.write_archives(rows, f"{tmp_path}/{k}")
        got = {r["page_id"]: r for r in warc.read_archives(spark, f"{tmp_path}/{k}").collect()}
        html = {r["page_id"]: (r["html"] or "").encode() for r in rows.collect()}
        last = {}
        for i, h in html.items():
            last[h] = max(i, last.get(h, -1))
        assert got.keys() == html.keys()
        for i, h in html.items():
            r = got[i]
            assert r["payload_bytes"] == len(h) and r["payload_digest"] == base64.b32encode(hashlib.sha1(h).digest()).decode() and r["intact"]
            assert (r["record_type"], r["refers_to"]) == (("response", None) if last[h] == i else ("revisit", last[h]))


def test_short_payloads_stay_and_rows_repeat(spark, tmp_path):
    rows = spark.createDataFrame([(1, "u", "aa"), (2, "u", "aa"), (2, "u", "aa"), (3, "u", "aaaa"), (4, "u", "aaaa")], "page_id long, url string, html string")
    found = {(r["page_id"], r["refers_to"]) for r in warc.resolve(warc.headers_of(rows), 3).collect()}
    assert found == {(1, None), (2, None), (3, 4), (4, None)}
    warc.write_archives(rows, f"{tmp_path}/w")
    assert sorted((r["page_id"], r["refers_to"] or 0) for r in warc.read_archives(spark, f"{tmp_path}/w").collect()) == [(1, 2), (2, 0), (2, 0), (3, 4), (4, 0)]
