"""WARC archives with revisit resolution (operator 1).

Headers (digest and id) are shuffled by payload digest, pre-aggregated to the largest id; revisits are joined to the
original response and archives are written with fresh headers. A digest that holds a large part of all rows is dealt over
salts: the aggregate knows which salts a digest has, so its answer is sent to each of these and nowhere else.

Archives are written through Spark's own writers, so that any store Spark reads will do: a record is one row whose separator is
the blank lines that end a WARC record. They are read back between blank lines as a stream and framed by Content-Length, so that a task holds one
record and a batch; the payload digest of a response is computed anew from the bytes read.

Defined results: a null payload is empty; a null id has no header and reads back as null; repeated rows of the largest id are
all responses; with only null ids in a group all its records are responses. An empty table gives archives without records. Further columns of the
input are ignored. A very long payload is one record.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import lean, shared_dir, slices

ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"  # base32
LINE = "\r\n"
#: Records of one archive file at most.
FILE_RECORDS = 2_000
SALTS = 64


def base32_sha1(data: Column) -> Column:
    """20 bits are five hexadecimal digits and four letters."""
    hexed = F.sha1(data)
    out = []
    for group in range(8):
        bits = F.conv(F.substring(hexed, 1 + 5 * group, 5), 16, 10).cast("int")
        out += [F.substring(F.lit(ALPHABET), F.shiftright(bits, shift).bitwiseAND(31) + 1, F.lit(1)) for shift in (15, 10, 5, 0)]
    return F.concat(*out)


def captures(pages: DataFrame, id_col: str, url_col: str, payload: Column) -> DataFrame:
    """(id, url, payload binary, digest) of each row."""
    body = F.coalesce(payload.cast("binary"), F.lit(b""))
    return pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).cast("string").alias("url"), body.alias("payload"), base32_sha1(body).alias("digest"))


def resolve_revisits(records: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Adds ``refers_to``: the id of the response that the record revisits, or null for a response.

    Among records with the same digest and at least ``least_bytes`` the largest id is the response.
    """
    salted = records.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int"))
    large = F.length("payload") >= least_bytes
    # a group and salt, then a group: partial maxima before both shuffles
    by_salt = salted.filter(large).groupBy("digest", "salt").agg(F.max("id").alias("top"), F.count(F.lit(1)).alias("n"))
    by_digest = by_salt.groupBy("digest").agg(F.max("top").alias("top"), F.sum("n").alias("n"), F.collect_set("salt").alias("salts"))
    answers = by_digest.filter("n > 1").select("digest", F.explode("salts").alias("salt"), "top")
    joined = salted.join(answers, ["digest", "salt"], "left")
    is_revisit = large & F.col("top").isNotNull() & ~F.col("top").eqNullSafe(F.col("id"))
    return joined.withColumn("refers_to", F.when(is_revisit, F.col("top"))).drop("salt", "top")


def record_bytes(captured_at: str) -> Column:
    """A WARC record without the blank lines at its end, as bytes in a string column."""

    def head(name: str, value: Column) -> Column:
        return F.when(value.isNotNull(), F.concat(F.lit(name + ": "), value, F.lit(LINE))).otherwise("")

    revisit = F.col("refers_to").isNotNull()
    size = F.length("payload").cast("string")
    urn = lambda c: F.concat(F.lit("<urn:page:"), c.cast("string"), F.lit(">"))
    header = F.concat(
        F.lit("WARC/1.1" + LINE),
        F.when(revisit, F.lit("WARC-Type: revisit" + LINE)).otherwise("WARC-Type: response" + LINE),
        head("WARC-Record-ID", urn(F.col("id"))),
        F.lit(f"WARC-Date: {captured_at}{LINE}"),
        # a header value has no line ends
        head("WARC-Target-URI", F.regexp_replace(F.regexp_replace("url", "\r", "%0D"), "\n", "%0A")),
        head("WARC-Payload-Digest", F.concat(F.lit("sha1:"), "digest")),
        F.when(revisit, F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest" + LINE)).otherwise(""),
        head("WARC-Refers-To", urn(F.col("refers_to"))),
        head("X-Payload-Length", size),
        F.lit("Content-Type: text/html; charset=utf-8" + LINE),
        head("Content-Length", F.when(revisit, F.lit("0")).otherwise(size)),
        F.lit(LINE),
    )
    return F.concat(header.cast("binary"), F.when(revisit, F.lit(b"")).otherwise(F.col("payload"))).cast("string")


def write_archives(resolved: DataFrame, path: str, captured_at: str = "2024-01-01T00:00:00Z") -> None:
    (
        resolved.select(record_bytes(captured_at).alias("value"))
        .write.option("lineSep", LINE * 2).option("compression", "gzip").option("maxRecordsPerFile", FILE_RECORDS)
        .text(path)
    )


BLANK = b"\r\n\r\n"


class Framer:
    """Cuts a stream of bytes, of which it is given what lies between blank lines, into records by their lengths; holds one record at a time."""

    def __init__(self):
        self.parts: list[bytes] = []  # of the present record's block
        self.header: dict[str, str] | None = None
        self.left = 0  # bytes of the block that have not come yet

    def __call__(self, piece: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
        """Records that are complete with this piece and the blank line after it."""
        data = piece + BLANK
        while data:
            if self.header is None:
                # blank lines between records, of which a file's last ones may be missing
                data = data.lstrip(b"\r\n")
                if not data:
                    return
                head, _, data = data.partition(BLANK)
                lines = head.decode().split(LINE)
                self.header = {k.lower(): v for k, _, v in (x.partition(": ") for x in lines[1:])}
                self.left = int(self.header["content-length"])
            took = data[: self.left]
            self.parts.append(took)
            self.left -= len(took)
            data = data[len(took) :]
            if not self.left:
                block, self.parts = b"".join(self.parts), []
                header, self.header = self.header, None
                yield header, block


READ_SCHEMA = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, block binary, intact boolean"


def read_archives(spark: SparkSession, path: str, blocks: bool = False) -> DataFrame:
    """One row per record; ``intact`` tells whether a response's digest is that of its bytes."""

    names = [x.split()[0] for x in READ_SCHEMA.split(", ")]
    kinds = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary(), "boolean": pa.bool_()}
    schema = pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in READ_SCHEMA.split(", ")])

    def row(h: dict[str, str], block: bytes) -> dict:
        own = lambda x: int(x.removeprefix("<urn:page:").removesuffix(">")) if x else None
        revisit, said = h["warc-type"] == "revisit", h["warc-payload-digest"].removeprefix("sha1:")
        found = said if revisit else base64.b32encode(hashlib.sha1(block).digest()).decode()
        values = (own(h.get("warc-record-id")), h.get("warc-target-uri"), h["warc-type"], own(h.get("warc-refers-to")), int(h["x-payload-length"]) if revisit else len(block), found, block if blocks else None, found == said)
        return dict(zip(names, values, strict=True))

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        framer = Framer()
        for batch in batches:
            for part in slices(batch, 0):
                # bytes as they are: a payload need not be text
                pieces = part.column(0).cast(pa.binary()).to_pylist()
                rows = [row(h, block) for piece in pieces for h, block in framer(piece)]
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=schema)

    # a file is compressed as a whole, so it is read by one task from its start to its end
    return spark.read.option("lineSep", LINE * 2).option("pathGlobFilter", "*.gz").text(path).mapInArrow(run, READ_SCHEMA)


def deduplicated_archives(spark: SparkSession, pages: DataFrame, payload: Column, id_col: str = "page_id", url_col: str = "url", least_bytes: int = 0, path: str | None = None) -> DataFrame:
    """Writes the archives of ``pages`` and reads them back."""
    path = path or shared_dir(spark)
    write_archives(resolve_revisits(captures(pages, id_col, url_col, payload), least_bytes), path)
    return read_archives(spark, path)
