"""A content-addressed WARC archive: payloads once by a verified digest, record headers apart, joined on reading.

``write_archive`` makes two tables under a path: ``payloads`` (digest, payload) with each distinct payload once,
and ``headers`` with the exact header block of one WARC record a page. ``records`` rebuilds the bytes of the original
records by a join; ``read_archive`` parses those and checks every payload against its digest. A
record whose payload has ``least`` bytes or more and was seen with a smaller page_id is a revisit that refers to the
record of the smallest; all others are responses. ``export`` writes the records as plain WARC files.

Payloads are addressed by SHA-256, and reading fails if a stored payload does not have its digest. Null html is an
empty payload; null urls have an empty target; a null page_id is written as such and never referred to. Repeated
rows give repeated records. An empty table gives an empty archive. Long payloads are kept whole. Other columns are left
out, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rr.plans.lineage import shuffles_deleted

LEAST = 100
EOL = "\r\n"


def _described(pages: DataFrame, least: int) -> DataFrame:
    """Each page's digest, size, record type and reference, without its payload."""
    body = F.encode(F.coalesce(F.col("html").cast("string"), F.lit("")), "UTF-8")
    url = F.regexp_replace(F.coalesce(F.col("url").cast("string"), F.lit("")), r"[\x00-\x20\x7f]", "")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), url.alias("url"), F.sha2(body, 256).alias("digest"), F.octet_length(body).cast("long").alias("size"))
    firsts = rows.where(F.col("size") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1 and first is not null")
    rows = rows.join(firsts.drop("n"), "digest", "left")
    again = F.coalesce(F.col("page_id") != F.col("first"), F.lit(False))
    return rows.select("page_id", "url", "digest", "size", F.when(again, "revisit").otherwise("response").alias("type"), F.when(again, F.col("first")).alias("refers_to"))


def _header(date: str):
    """The header block of a WARC record, up to and with its empty line."""
    urn = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("none")), F.lit(">"))
    revisit = F.col("type") == "revisit"
    fields = [
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.col("type")),
        F.concat(F.lit("WARC-Record-ID: "), urn(F.col("page_id"))),
        F.lit(f"WARC-Date: {date}"),
        F.concat(F.lit("WARC-Target-URI: "), F.col("url")),
        F.concat(F.lit("WARC-Payload-Digest: sha256:"), F.col("digest")),
        F.when(revisit, F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To: "), urn(F.col("refers_to")))),
        F.when(revisit, F.concat(F.lit("X-Payload-Length: "), F.col("size").cast("string"))),
        F.lit("Content-Type: text/html; charset=utf-8"),
        F.concat(F.lit("Content-Length: "), F.when(revisit, F.lit("0")).otherwise(F.col("size").cast("string"))),
    ]
    return F.concat(F.concat_ws(EOL, *fields), F.lit(EOL + EOL))


def write_archive(pages: DataFrame, path: str, least: int = LEAST, date: str = "2000-01-01T00:00:00Z") -> None:
    """Write a record for every row of ``pages`` (page_id, url, html) under ``path``."""
    with shuffles_deleted(pages.sparkSession):
        _described(pages, least).select("page_id", _header(date).alias("header")).write.parquet(f"{path}/headers")
        body = F.encode(F.coalesce(F.col("html").cast("string"), F.lit("")), "UTF-8")
        payloads = pages.select(F.sha2(body, 256).alias("digest"), body.alias("payload"))
        once = payloads.withColumn("nth", F.row_number().over(Window.partitionBy("digest").orderBy("digest"))).where("nth = 1")
        once.select("digest", "payload").write.parquet(f"{path}/payloads")


def _field(name: str):
    return F.regexp_extract("header", rf"(?:^|\n){name}: ([^\r\n]*)\r\n", 1)


def _number(name: str):
    return F.when(_field(name) != "", _field(name)).try_cast("long")


def _page(name: str):
    urn = F.regexp_extract(_field(name), r"<urn:page:(-?\d+)>", 1)
    return F.when(urn != "", urn).try_cast("long")


def records(spark, path: str) -> DataFrame:
    """page_id, the bytes of every record as first written (header block, payload if any, closing lines) and the page's
    payload, which a revisit's record doesn't hold."""
    headers = spark.read.parquet(f"{path}/headers").withColumn("digest", F.regexp_extract(_field("WARC-Payload-Digest"), r"^sha256:([0-9a-f]{64})$", 1))
    rows = headers.join(spark.read.parquet(f"{path}/payloads"), "digest", "left")
    held = F.when(_field("WARC-Type") == "response", F.coalesce("payload", F.lit(b""))).otherwise(F.lit(b""))
    return rows.select("page_id", F.concat(F.encode("header", "UTF-8"), held, F.lit(b"\r\n\r\n")).alias("record"), "payload")


def read_archive(spark, path: str) -> DataFrame:
    """One row a record: page_id, payload_bytes, payload_digest, record_type, refers_to and the exact header, read off the
    rebuilt records.

    Fails if a record's payload is missing, isn't what its digest says, or is of another size than the record states.
    """
    whole = records(spark, path)
    text = F.decode("record", "UTF-8")
    end = F.instr(text, EOL + EOL) + 3
    rows = whole.select("record", "payload", F.substring(text, F.lit(1), end).alias("header"))
    size = F.octet_length(F.encode("header", "UTF-8"))
    rows = rows.select("header", "payload", F.expr("substring(record, octet_length(encode(header, 'UTF-8')) + 1)").alias("rest"), (F.octet_length("record") - size - 4).cast("long").alias("held"))
    stated = F.regexp_extract(_field("WARC-Payload-Digest"), r"^sha256:([0-9a-f]{64})$", 1)
    kind = _field("WARC-Type")
    # a response brings its payload along; a revisit's is the one stored under its digest
    body = F.when(kind == "response", F.expr("substring(rest, 1, cast(held as int))")).otherwise(F.col("payload"))
    rows = rows.select("header", stated.alias("stated"), kind.alias("record_type"), _page("WARC-Record-ID").alias("page_id"), _page("WARC-Refers-To").alias("refers_to"), F.coalesce(_number("X-Payload-Length"), _number("Content-Length")).alias("length"), body.alias("body"))
    rows = rows.withColumns({"digest": F.sha2("body", 256), "bytes": F.octet_length("body").cast("long")})
    sound = F.col("digest").eqNullSafe(F.col("stated")) & F.col("bytes").eqNullSafe(F.col("length"))
    checked = F.when(sound, F.col("bytes")).otherwise(F.raise_error(F.lit("a record's payload is missing or doesn't match its digest or size")).cast("long"))
    return rows.select("page_id", checked.alias("payload_bytes"), F.col("digest").alias("payload_digest"), "record_type", "refers_to", "header")


def export(spark, path: str, out: str, codec: str = "gzip") -> None:
    """Write the archive's records as WARC text files under ``out``; each file is a run of whole records."""
    text = records(spark, path).select(F.expr("decode(substring(record, 1, octet_length(record) - 4), 'UTF-8')").alias("value"))
    text.write.option("lineSep", EOL + EOL).option("compression", codec).text(out)


def parse(data: bytes) -> list[dict]:
    """Records of one uncompressed WARC file, in order: header fields and ``payload``."""
    out, at = [], 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8").split(EOL)
        fields = dict(x.split(": ", 1) for x in lines[1:])
        size = int(fields["Content-Length"])
        out.append({**fields, "version": lines[0], "payload": data[end + 4 : end + 4 + size]})
        at = end + 4 + size + 4
    return out
