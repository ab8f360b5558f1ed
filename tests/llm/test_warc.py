import base64
import gzip
import hashlib
import io
import json
import os

import pytest

from setcontain.llm import warc
from setcontain.llm.common import staged_path

PAGES = [(1, "http://a", "<p>x</p>"), (2, "http://b", "<p>x</p>"), (3, "http://c\r\nX: 1", None), (4, None, ""), (5, "http://e", "é\r\n\r\nWARC/1.0\r\n\r\n"), (6, "http://f", "y" * 300_000), (None, "http://g", "<p>x</p>"), (7, "http://b", "one\n")]


def _pages(spark, rows=PAGES):
    return spark.createDataFrame([(i, u, h, "extra") for i, u, h in rows], "page_id long, url string, html string, record_type string")


def brute(rows):
    top = {}
    for i, _, h in rows:
        if i is not None:
            top[h or ""] = max(i, top.get(h or "", i))
    out = []
    for i, _, h in rows:
        data = (h or "").encode()
        other = top.get(h or "")
        late = other is not None and other != i
        out.append((i, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "revisit" if late else "response", other if late else None))
    return sorted(out, key=str)


def test_round_trip(spark):
    assert sorted((tuple(r) for r in warc.round_trip(_pages(spark)).collect()), key=str) == brute(PAGES)
    assert warc.round_trip(_pages(spark, [])).count() == 0


def test_archives_have_members_and_sidecars(spark):
    raw, out = staged_path(spark, "t-raw"), staged_path(spark, "t-out")
    warc.write_archives(_pages(spark).select("page_id", "url", "html").coalesce(1), raw)
    whole = [f for f in os.listdir(raw.removeprefix("file://")) if f.endswith(".gz")]
    assert len(whole) == 1
    made = warc.normalise(spark, raw, out).collect()
    assert len(made) == 1 and made[0]["n_records"] == len(PAGES)
    data = open(made[0]["archive"], "rb").read()
    index = [json.loads(x) for x in open(made[0]["sidecar"])]
    assert made[0]["n_bytes"] == len(data) == index[-1]["offset"] + index[-1]["length"]
    types = []
    for entry in index:
        member = data[entry["offset"] : entry["offset"] + entry["length"]]
        (fields, _, content), = warc.records(warc.inflate(io.BytesIO(member)))
        assert fields["warc-record-id"] == entry["record_id"] and int(fields["content-length"]) == len(content)
        types.append((fields["warc-type"], entry["type"], "warc-refers-to" in fields, content.endswith(b"\r\n\r\n")))
    ids = {e["page_id"]: e["record_id"] for e in index}
    first = warc._fields(next(warc.records(warc.inflate(io.BytesIO(data))))[1])
    assert {("revisit", "revisit", True, True), ("response", "response", False, False)} <= set(types) and len(set(ids.values())) == len(PAGES)
    assert first["warc-payload-digest"].startswith("sha1:") and first.get("warc-refers-to", ids["2"]) == ids["2"]
    # An archive read as one stream holds the same records as the raw one.
    plain = gzip.decompress(open(os.path.join(raw.removeprefix("file://"), whole[0]), "rb").read())
    assert gzip.decompress(data) == plain and b"".join(warc.inflate(io.BytesIO(data), 1000)) == plain


def test_broken_streams_are_refused():
    with pytest.raises(ValueError):
        list(warc.inflate(io.BytesIO(gzip.compress(b"x" * 1000)[:-9])))
    with pytest.raises(ValueError):
        list(warc.records(iter([b"WARC/1.0\r\nContent-Length: 5\r\n\r\nab"])))
    with pytest.raises(ValueError):
        list(warc.records(iter([b"WARC/1.0\r\nContent-Length"])))


def test_small_payloads_stay_responses(spark):
    rows = [(1, "u", "abc"), (2, "u", "abc"), (3, "u", "x" * 9), (4, "u", "x" * 9), (4, "v", "x" * 9), (None, "w", "x" * 9)]
    got = [(r["page_id"], r["record_type"], r["refers_to"]) for r in warc.round_trip(_pages(spark, rows), 5).collect()]
    assert sorted(got, key=str) == sorted([(1, "response", None), (2, "response", None), (3, "revisit", 4), (4, "response", None), (4, "response", None), (None, "revisit", 4)], key=str)


def test_repeated_rows_and_null_ids_alone(spark):
    rows = [(1, "u", "a")] * 3 + [(None, "u", "b"), (None, "v", "b"), (2, "w", "a")]
    assert sorted((tuple(r) for r in warc.round_trip(_pages(spark, rows)).collect()), key=str) == brute(rows)
