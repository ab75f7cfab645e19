import gzip
import hashlib
from pathlib import Path

import pytest

from rr.llm import warc

ROWS = [
    (3, "http://a", "x" * 200, "k"), (1, "http://b", "x" * 200, "k"), (2, None, "x" * 200, "k"), (4, "http://c", "short", "k"), (5, "http://d\n x", "short", "k"),
    (6, "u", None, "k"), (7, "u", "é\r\n\r\nWARC/1.1" * 30, "k"), (None, "u", "y" * 150, "k"), (9, "u", "y" * 150, "k"), (7, "u", "é\r\n\r\nWARC/1.1" * 30, "k"), (8, "u", "", None),
]
SCHEMA = "page_id long, url string, html string, digest string"


def brute(rows):
    first = {}
    for i, html in rows:
        b = (html or "").encode()
        if len(b) >= 100 and i is not None:
            first[b] = min(i, first.get(b, i))
    out = []
    for i, html in rows:
        b = (html or "").encode()
        other = len(b) >= 100 and i is not None and first[b] != i
        out.append((i, len(b), hashlib.sha256(b).hexdigest(), "revisit" if other else "response", first[b] if other else None))
    return sorted(out, key=str)


def test_round_trip(spark, sf, tmp_path):
    for n, pages in enumerate([spark.createDataFrame(ROWS, SCHEMA), spark.read.parquet(f"{sf}/pages.parquet"), spark.createDataFrame([], SCHEMA)]):
        path = str(tmp_path / str(n))
        warc.write_archive(pages, path)
        got = [tuple(r)[:5] for r in warc.read_archive(spark, path).collect()]
        rows = [(r.page_id, r.html) for r in pages.collect()]
        assert sorted(got, key=str) == brute(rows)
        n_stored = spark.read.parquet(f"{path}/payloads").count()
        assert n_stored == len({(h or "") for _, h in rows})
        warc.export(spark, path, str(tmp_path / f"out{n}"))
        found = [x for f in Path(tmp_path / f"out{n}").glob("part-*") for x in warc.parse(gzip.decompress(f.read_bytes()))]
        assert len(found) == len(rows)
        texts = {}
        for i, h in rows:
            texts.setdefault(i, h or "")
        for x in found:
            i = x["WARC-Record-ID"][len("<urn:page:") : -1]
            if x["WARC-Type"] == "response":
                assert x["payload"].decode() == texts[None if i == "none" else int(i)]


def test_damage(spark, tmp_path):
    path = str(tmp_path / "a")
    warc.write_archive(spark.createDataFrame(ROWS, SCHEMA), path)
    other = spark.read.parquet(f"{path}/payloads").selectExpr("digest", "concat(payload, cast('!' as binary)) payload")
    other.write.parquet(f"{tmp_path}/b/payloads")
    spark.read.parquet(f"{path}/headers").write.parquet(f"{tmp_path}/b/headers")
    with pytest.raises(Exception, match="digest"):
        warc.read_archive(spark, f"{tmp_path}/b").collect()
