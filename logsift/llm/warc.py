"""WARC archives: written with Spark's own writer, read with a Python data source.

Writing is all DataFrame operations: each row becomes the bytes of one WARC/1.1
record and Spark's text writer, with CRLF as line separator, puts them into files;
it works on any file system and commits only whole tasks. Payloads of at least
MIN_REVISIT bytes that are equal are stored once: the record with the smallest
page_id is a ``response``, others are ``revisit`` records without payload.

``spark.read.format("warc")`` plans one partition for files of up to
``partition_bytes`` together; it takes filters on record_type and on the
header columns away from Spark, reads headers first and, where a record is
rejected or no payload column is asked for (option ``payload=false``), seeks past
the block without decoding it.

Null html is an empty payload; null urls write no target; line ends in urls are
percent-encoded, so they can't forge headers. Repeated rows, and ties for the
smallest page_id, all are responses. A null page_id has no id header, is last in
order, and comes back as null. An empty table gives an archive without records.
Other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, In, InputPartition

from .scratch import new_path, open_fs, stored

MIN_REVISIT = 100
#: Groups of equal payloads (about 100 bytes each) that are sent to all executors; more are joined by digest.
BROADCAST_GROUPS = 200_000
DATE = "2024-01-01T00:00:00Z"
SCHEMA = "record_type string, record_id string, target_uri string, page_id long, payload_bytes long, payload_digest string, refers_to long, payload binary"


def uuid_of(id_):
    m = F.md5(F.concat(F.lit("page:"), id_.cast("string")))
    return F.concat_ws("-", F.substring(m, 1, 8), F.substring(m, 9, 4), F.substring(m, 13, 4), F.substring(m, 17, 4), F.substring(m, 21, 12))


def records(pages: DataFrame) -> DataFrame:
    """page_id and record: the bytes of each page's WARC record, without the last CRLF."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("string")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", body.alias("body"))
    rows = rows.withColumn("size", F.octet_length("body")).withColumn("digest", F.sha2(F.col("body").cast("binary"), 256))
    # the groups are counted before anything is joined, so a group with a third of all rows is one row here
    groups = rows.where(F.col("size") >= MIN_REVISIT).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").select("digest", "first")
    groups = stored(groups, "copies")
    # the payloads stay where they are while the table of groups is small
    small = groups.count() <= BROADCAST_GROUPS
    rows = rows.join(F.broadcast(groups) if small else groups, "digest", "left")
    again = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    end = "\r\n"
    head = lambda name, value: F.when(value.isNotNull(), F.concat(F.lit(f"{name}: "), value, F.lit(end))).otherwise(F.lit(""))
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{end}Content-Type: text/html; charset=utf-8{end}Content-Length: "), F.col("size").cast("string"), F.lit(end + end))
    block = F.when(again, F.lit("")).otherwise(F.concat(http, F.col("body")))
    url = F.regexp_replace(F.regexp_replace("url", "\r", "%0D"), "\n", "%0A")
    record = F.concat(
        F.lit(f"WARC/1.1{end}WARC-Type: "), F.when(again, F.lit("revisit")).otherwise(F.lit("response")), F.lit(end),
        F.lit("WARC-Record-ID: <urn:uuid:"), F.coalesce(uuid_of(F.col("page_id")), F.expr("uuid()")), F.lit(f">{end}WARC-Date: {DATE}{end}"),
        head("WARC-Target-URI", url), head("X-Page-Id", F.col("page_id").cast("string")),
        F.lit("WARC-Payload-Digest: sha256:"), F.col("digest"), F.lit(f"{end}X-Payload-Length: "), F.col("size").cast("string"), F.lit(end),
        F.when(again, F.concat(F.lit(f"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest{end}WARC-Refers-To: <urn:uuid:"), uuid_of(F.col("first")), F.lit(f">{end}X-Refers-To-Page-Id: "), F.col("first").cast("string"), F.lit(end))).otherwise(F.lit("")),
        F.lit(f"Content-Type: application/http; msgtype=response{end}Content-Length: "), F.octet_length(block).cast("string"), F.lit(end + end), block, F.lit(end),
    )
    return rows.select("page_id", record.alias("record"))


def write(pages: DataFrame, path: str) -> str:
    records(pages).select("record").write.option("lineSep", "\r\n").text(path)
    return path


class Piece(InputPartition):
    def __init__(self, files: list[str]):
        self.files = files


class WarcReader(DataSourceReader):
    HEADERS = {"record_type": b"warc-type", "record_id": b"warc-record-id", "target_uri": b"warc-target-uri", "page_id": b"x-page-id", "payload_digest": b"warc-payload-digest", "refers_to": b"x-refers-to-page-id"}

    def __init__(self, options: dict):
        self.path = options["path"]
        self.payload = str(options.get("payload", "true")).lower() != "false"
        self.most = int(options.get("partition_bytes", 16 << 20))
        self.wanted: dict[str, set] = {}

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, (EqualTo, In)) and len(f.attribute) == 1 and f.attribute[0] in self.HEADERS:
                values = {f.value} if isinstance(f, EqualTo) else set(f.value)
                name = f.attribute[0]
                self.wanted[name] = self.wanted[name] & values if name in self.wanted else values
            else:
                yield f

    def partitions(self):
        from pyarrow import fs as pafs

        fs, folder = open_fs(self.path)
        infos = [x for x in fs.get_file_info(pafs.FileSelector(folder)) if x.is_file and x.size and not x.base_name.startswith(("_", "."))]
        packed, total = [[]], 0
        for x in sorted(infos, key=lambda x: x.path):
            if packed[-1] and total + x.size > self.most:
                packed.append([])
                total = 0
            packed[-1].append(x.base_name)
            total += x.size
        return [Piece([f"{self.path.rstrip('/')}/{n}" for n in p]) for p in packed]  # at least one, if empty

    def read(self, partition):
        for name in partition.files:
            fs, path = open_fs(name)
            with fs.open_input_file(path) as f:
                yield from self.file(f, f.size())

    def file(self, f, size: int):
        """Rows of one archive file; buffered here, so that headers cost no read each and skipped blocks none at all."""
        buffer, start, step = b"", 0, 1 << 20  # buffer holds the bytes of the file from start on

        def fill(a: int, b: int) -> None:
            nonlocal buffer, start
            if a < start or b > start + len(buffer):
                f.seek(a)
                start, buffer = a, f.read(max(step, b - a))

        at = 0
        while at < size:
            ahead = 4096
            fill(at, min(size, at + ahead))
            while (end := buffer.find(b"\r\n\r\n", at - start)) < 0:
                if at + ahead >= size:
                    raise ValueError(f"no end of headers at {at}")
                ahead *= 4
                fill(at, min(size, at + ahead))
            lines = buffer[at - start : end].split(b"\r\n")
            if not lines[0].startswith(b"WARC/"):
                raise ValueError(f"no record at {at}: {lines[0][:40]!r}")
            head = {}
            for line in lines[1:]:
                k, _, v = line.partition(b": ")
                head[k.lower()] = v
            block = start + end + 4
            length = int(head[b"content-length"])
            row = self.fields(head)
            if all(row[k] in v for k, v in self.wanted.items()):
                payload = None
                if self.payload and length:
                    fill(block, block + length)
                    data = buffer[block - start : block - start + length]
                    payload = data[data.find(b"\r\n\r\n") + 4 :]
                yield (*(row[k] for k in ("record_type", "record_id", "target_uri", "page_id", "payload_bytes", "payload_digest", "refers_to")), payload)
            at = block + length + 4

    @staticmethod
    def fields(head: dict) -> dict:
        text = lambda k: head[k].decode("utf-8", "replace") if k in head else None
        number = lambda k: int(head[k]) if k in head else None
        digest = text(b"warc-payload-digest")
        return {
            "record_type": text(b"warc-type"), "record_id": (text(b"warc-record-id") or "").strip("<>") or None, "target_uri": text(b"warc-target-uri"), "page_id": number(b"x-page-id"),
            "payload_bytes": number(b"x-payload-length"), "payload_digest": digest.rpartition(":")[2] if digest else None, "refers_to": number(b"x-refers-to-page-id"),
        }


class WarcSource(DataSource):
    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return WarcReader(self.options)


def load(spark: SparkSession, path: str, **options) -> DataFrame:
    spark.dataSource.register(WarcSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("warc").options(path=path, **options).load()


def verified(rows: DataFrame) -> DataFrame:
    """rows of the source; digest and size of stored payloads taken from their bytes, of revisits from their headers."""
    stored = F.col("record_type") == "response"
    body = F.coalesce("payload", F.lit(b""))
    return rows.withColumns({"payload_bytes": F.when(stored, F.octet_length(body).cast("long")).otherwise(F.col("payload_bytes")), "payload_digest": F.when(stored, F.sha2(body, 256)).otherwise(F.col("payload_digest"))})


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = write(spark.read.parquet(f"{sf_dir}/pages.parquet"), new_path(spark, "warc"))
    return verified(load(spark, path)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = f"""
with p as (
  select page_id, coalesce(html, '') as body, sha256(coalesce(html, '')) as digest, strlen(coalesce(html, ''))::bigint as n from pages),
g as (select *, min(page_id) over (partition by digest) as first from p)
select page_id, n as payload_bytes, digest as payload_digest,
  case when n >= {MIN_REVISIT} and page_id <> first then 'revisit' else 'response' end as record_type,
  case when n >= {MIN_REVISIT} and page_id <> first then first end as refers_to
from g
"""
