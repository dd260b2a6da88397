import hashlib

import duckdb

from crowdgrid.llm.common import local_path
from crowdgrid.llm.queries import ORACLES, op4_warc
from crowdgrid.llm.warc import base32_sha1, read_archive, write_archive


def test_whole_table_against_sql(spark, sf):
    duckdb.sql(f"create or replace view pages as select * from '{sf}/pages.parquet'")
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    got = sorted(tuple(r) for r in op4_warc(spark, sf).select(*names).collect())
    assert got == sorted(duckdb.sql(ORACLES["op4_warc"]).fetchall())


def test_edges_and_determinism(spark):
    big = "<p>" + "é" * 70000
    rows = [(k, f"http://x/{k}\nüber", big if k % 3 else "same", 1) for k in range(-5, 60)] + [(100, None, None, 2), (101, "", "", 3), (200, "http://r", "twice", 4), (200, "http://r", "twice", 4), (None, "u", "same", 5), (None, "u", "lone", 5)]
    made = []
    for n in (2, 5):
        table = spark.createDataFrame(rows, "page_id long, url string, html string, at int").repartition(n)
        manifest = write_archive(table, target=1 << 20, roll=2000)
        assert manifest.count() > 5
        made.append(sorted((r.at, r.records, r.sha256) for r in manifest.collect()))
        for r in manifest.collect():
            assert hashlib.sha256(open(local_path(r.path), "rb").read()).hexdigest() == r.sha256
        out = read_archive(manifest).collect()
    assert made[0] == made[1]
    assert sorted((r.page_id is None, r.page_id or 0) for r in out) == sorted((r[0] is None, r[0] or 0) for r in rows)
    by = {}
    for r in out:
        by.setdefault(r.page_id, []).append(r)
    top = {}
    for i, _, html, _ in rows:
        if i is not None:
            top[html or ""] = max(i, top.get(html or "", i))
    for i, _, html, _ in rows:
        for r in by[i]:
            if i is None or i == 200:
                continue
            data = (html or "").encode()
            assert r.payload_digest == base32_sha1(data) and r.payload_bytes == len(data)
            assert (r.record_type, r.refers_to) == (("response", None) if i == top[html or ""] else ("revisit", top[html or ""]))
    assert sorted((r.record_type, r.refers_to) for r in by[200]) == [("response", None), ("revisit", 200)]
    assert sorted((r.record_type, r.refers_to) for r in by[None]) == [("response", None), ("revisit", top["same"])]
    small = read_archive(write_archive(table, min_bytes=5)).where("payload_bytes < 5").collect()
    assert {r.record_type for r in small} == {"response"}
    assert read_archive(write_archive(table.limit(0))).count() == 0
