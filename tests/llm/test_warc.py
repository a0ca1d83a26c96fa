import base64
import glob
import gzip
import hashlib
import io

import pytest

from hashsample.llm.warc import deduplicated_archives, members, parse, payload_of, record


def expected(rows, least=0):
    best, out = {}, []
    for i, _, h in rows:
        p = (h or "").encode()
        if len(p) >= least:
            best[p] = max(best.get(p, -1), -1 if i is None else i)
    for i, _, h in rows:
        p = (h or "").encode()
        response = len(p) < least or best[p] == (-1 if i is None else i)
        out.append((i, len(p), base64.b32encode(hashlib.sha1(p).digest()).decode(), "response" if response else "revisit", None if response else best[p]))
    return sorted(out, key=str)


ROWS = [(i, f"http://e.org/{i}\r\nX: y", ["<p>Ünï</p>", None, "", "a\r\n\r\nb", "x" * 200_000][i % 5] if i % 3 else f"<b>{i}</b>") for i in range(60)] + [(100, None, "WARC/1.1\r\nfoo"), (None, "u", "<p>Ünï</p>"), (None, "u", "only here")]


@pytest.mark.parametrize("least", [0, 5])
def test_round_trip(spark, tmp_path, least):
    d = spark.createDataFrame([(u, h, i, "k") for i, u, h in ROWS], "url string, html string, page_id long, kind string").repartition(5)
    got = deduplicated_archives(d, str(tmp_path / str(least)), least).collect()
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.kind, r.refers_to) for r in got), key=str) == expected(ROWS, least)
    known = {r.record_id for r in got if r.kind == "response"}
    assert all(r.refers_to_record in known for r in got if r.kind == "revisit") and len({r.record_id for r in got}) == len(ROWS)
    bodies = {}
    for f in glob.glob(str(tmp_path / str(least) / "deduplicated" / "*.gz")):
        raw = open(f, "rb").read()
        assert gzip.decompress(raw).startswith(b"WARC/1.1\r\n")
        for _, _, content in members(io.BytesIO(raw), 97):
            h, block = parse(content)
            if h["warc-type"] == "response" and h["x-page-id"]:
                bodies[int(h["x-page-id"])] = payload_of(h, block)
    text = {i: (h or "").encode() for i, _, h in ROWS if i is not None}
    assert bodies and all(bodies[i] == text[i] for i in bodies)
    assert not glob.glob(str(tmp_path / str(least) / "**" / "*.part"), recursive=True)


def test_broken():
    with pytest.raises(ValueError):
        list(members(io.BytesIO(record([("WARC-Type", "x")], b"abc")[:-5])))
    with pytest.raises(ValueError):
        parse(b"WARC/1.1\r\nContent-Length: 5\r\n\r\nabc\r\n\r\n")


def test_empty(spark, tmp_path):
    assert deduplicated_archives(spark.createDataFrame([], "page_id long, url string, html string"), str(tmp_path)).count() == 0
