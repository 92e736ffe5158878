"""WARC archives: written as text rows by Spark, read by a Python data source.

Writing stays inside Spark's own writer: a record is one string (headers, blank
line, payload) and the line separator is the blank pair of lines that ends a
record, so any file system and its commit protocol serve.  Payload digests are
SHA-1 in base32.  Of records with equal payloads the one with the largest id is
the response, the others become revisits without a payload.

Reading (`format("warc")`): partitions are groups of whole files, which the
writer keeps to `FILE_RECORDS` records; with the option splitBytes, byte ranges
that start at the next record head (fit for payloads without records inside).  Record-type and header
predicates are decided on the header block; a payload that nobody asked for, or
of a record that fails a predicate, is skipped unread.

Edge cases: null html is an empty payload (and duplicates any other); repeated
rows with one id stay one record each; an empty table writes an empty archive
and reads back as no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition
from pyspark.sql.types import StructType

from .common import fresh_path, keep_hashed, materialize, read_table, small_batches

END = "\r\n\r\n"
FILE_RECORDS = 20_000
GROUP_BYTES = 64 << 20
#: Parts that the rows of one repeated payload are dealt over.
SALTS = 16
#: Fixed value: the base32 alphabet.
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
SCHEMA = "record_id string, record_type string, target_uri string, refers_to string, payload_digest string, content_length long, payload_bytes long, headers map<string,string>, payload binary"


def sha1_base32(data: Column) -> Column:
    """SHA-1 of bytes as 32 upper-case base32 letters, from built-in functions only."""
    code = F.sha1(data)
    letters = []
    for k in range(8):  # five hex digits are four letters
        v = F.conv(F.substring(code, 5 * k + 1, 5), 16, 10).cast("int")
        letters += [F.substring(F.lit(BASE32), F.shiftright(v, s).bitwiseAND(31) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*letters)


def plan_records(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Add payload length, digest, and for each page whether it is the response or which one it revisits.

    Repeated digests are found on (id, digest, length) alone; payloads whose digest
    cannot be among them (a bit table of fixed size) go to the writer as they are.
    """
    body = F.coalesce(F.col("html"), F.lit(""))
    small_batches(pages.sparkSession)
    rows = pages.select("page_id", F.coalesce(F.col("url"), F.lit("")).alias("url"), body.alias("html"))
    rows = rows.withColumn("payload_bytes", F.octet_length("html").cast("long")).withColumn("payload_digest", sha1_base32(F.col("html").cast("binary")))
    key = ["payload_digest", "payload_bytes"]
    last = rows.filter(F.col("payload_bytes") >= min_bytes).groupBy(*key).agg(F.max("page_id").alias("last"), F.count("*").alias("n")).filter("n > 1").drop("n")
    last = materialize(last, "repeated")
    salted = last.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))  # one payload may be a third of all
    again = keep_hashed(rows, last, key[0]).withColumn("salt", F.pmod(F.xxhash64("page_id", "url"), F.lit(SALTS)).cast("int")).join(salted, [*key, "salt"], "left")
    refers = F.when(F.col("last") != F.col("page_id"), F.col("last")).alias("refers_to")
    return again.select(*rows.columns, refers).union(keep_hashed(rows, last, key[0], rest=True).select(*rows.columns, F.lit(None).cast("long").alias("refers_to")))


def _line(name: str, value: Column) -> Column:
    return F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))


def write_warc(records: DataFrame, folder: str) -> None:
    """One record per row: page_id, url, html, payload_bytes, payload_digest, refers_to."""
    revisit = F.col("refers_to").isNotNull()
    safe = F.regexp_replace("url", r"[\r\n]+", " ")
    uid = lambda c: F.concat(F.lit("<urn:page:"), c.cast("string"), F.lit(">"))
    kind = F.when(revisit, "revisit").otherwise("response")
    text = F.concat(
        F.lit("WARC/1.1\r\n"),
        _line("WARC-Type", kind),
        _line("WARC-Record-ID", uid(F.col("page_id"))),
        _line("WARC-Target-URI", safe),
        _line("WARC-Date", F.lit("2024-01-01T00:00:00Z")),
        F.when(revisit, F.concat(_line("WARC-Refers-To", uid(F.col("refers_to"))), _line("WARC-Profile", F.lit("http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")))).otherwise(""),
        _line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("payload_digest"))),
        _line("X-Payload-Length", F.col("payload_bytes").cast("string")),
        _line("Content-Type", F.lit("text/html; charset=utf-8")),
        _line("Content-Length", F.when(revisit, F.lit("0")).otherwise(F.col("payload_bytes").cast("string"))),
        F.lit("\r\n"),
        F.when(revisit, "").otherwise(F.col("html")),
    )
    records.select(text.alias("value")).write.option("lineSep", END).option("maxRecordsPerFile", FILE_RECORDS).text(folder)


class _Files(InputPartition):
    """Byte ranges of archive files; a record belongs to the range that its first byte lies in."""

    def __init__(self, ranges: list[tuple[str, int, int]]):
        super().__init__(0)
        self.ranges = ranges


class WarcReader(DataSourceReader):
    #: header name that a pushed column predicate is decided on
    HEADERS = {"record_type": "warc-type", "record_id": "warc-record-id", "target_uri": "warc-target-uri", "payload_digest": "warc-payload-digest"}

    def __init__(self, schema: StructType, options: dict[str, str]):
        self.schema, self.names = schema, schema.fieldNames()
        self.path = options["path"]
        self.split = int(options.get("splitbytes", 0))
        self.wanted: dict[str, set[str]] = {}
        if kinds := options.get("recordtypes"):
            self.wanted["record_type"] = set(kinds.split(","))
        self.payloads = options.get("payload", "true").lower() != "false" and "payload" in self.names

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        store, where = fs.FileSystem.from_uri(self.path) if ":" in self.path else (fs.LocalFileSystem(), self.path)
        infos = [i for i in store.get_file_info(fs.FileSelector(where, recursive=True)) if i.is_file and not i.base_name.startswith(("_", "."))]
        out, group, held = [], [], 0
        most = self.split or GROUP_BYTES
        for i in sorted(infos, key=lambda i: i.path):
            for lo in range(0, i.size, self.split or max(1, i.size)):
                size = min(self.split or i.size, i.size - lo)
                if group and held + size > most:
                    out.append(_Files(group))
                    group, held = [], 0
                group.append((i.path, lo, lo + size))
                held += size
        return [*out, _Files(group)]

    def read(self, partition: _Files) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store = fs.FileSystem.from_uri(self.path)[0] if ":" in self.path else fs.LocalFileSystem()
        kind = {"string": pa.string(), "bigint": pa.int64(), "binary": pa.binary(), "map<string,string>": pa.map_(pa.string(), pa.string())}
        arrow = pa.schema([(f.name, kind[f.dataType.simpleString()]) for f in self.schema.fields])
        rows, held = [], 0
        for path, lo, hi in partition.ranges:
            with store.open_input_file(path) as f:
                for row in self._records(f, lo, hi):
                    rows.append({n: row[n] for n in self.names})
                    held += len(row["payload"] or b"")
                    if len(rows) >= 2_000 or held > 8 << 20:
                        yield pa.RecordBatch.from_pylist(rows, schema=arrow)
                        rows, held = [], 0
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema=arrow)

    def _records(self, f, lo: int, hi: int) -> Iterator[dict]:
        """Records that start in [lo, hi): header first, payload only on demand."""
        window, base = b"", lo
        at = lo

        def have(n: int) -> bool:
            """Make at..at+n available in the window."""
            nonlocal window, base
            if base <= at and at + n <= base + len(window):
                return True
            f.seek(at)
            window, base = f.read(max(n, 1 << 18)), at
            return len(window) >= n

        if lo:  # find the first record start: a version line after the end mark, with a record head that parses
            at = max(0, lo - 4)
            mark = (END + "WARC/1.1\r\n").encode()
            while True:
                have(1 << 18)
                hit = window.find(mark, at - base)
                if hit >= 0:
                    at = base + hit + 4
                    head = self._head(window[at - base : at - base + 8192])
                    if head is not None and {"warc-type", "warc-record-id", "content-length"} <= head[0].keys():
                        break
                    continue
                if len(window) < 1 << 18 or base >= hi:
                    return
                at = base + len(window) - len(mark)
        while at < hi:
            if not have(1):
                return
            have(8192)
            head = self._head(window[at - base :])
            if head is None:
                if not window[at - base :].strip():
                    return
                raise ValueError(f"no WARC header at byte {at}")
            fields, size = head
            length = int(fields.get("content-length", 0))
            row = self._row(fields, length)
            if row is not None:
                if self.payloads and row["record_type"] != "revisit":
                    at += size
                    have(length)
                    row["payload"] = window[at - base : at - base + length]
                    at -= size
                yield row
            at += size + length + 4

    @staticmethod
    def _head(block: bytes) -> tuple[dict[str, str], int] | None:
        end = block.find(b"\r\n\r\n")
        if end < 0 or not block.startswith(b"WARC/1."):
            return None
        lines = block[:end].decode("utf-8", "replace").split("\r\n")[1:]
        return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}, end + 4

    def _row(self, fields: dict[str, str], length: int) -> dict | None:
        row = {
            "record_id": fields.get("warc-record-id"), "record_type": fields.get("warc-type"), "target_uri": fields.get("warc-target-uri"),
            "refers_to": fields.get("warc-refers-to"), "payload_digest": fields.get("warc-payload-digest", "").removeprefix("sha1:") or None,
            "content_length": length, "payload_bytes": int(fields.get("x-payload-length", length)), "headers": None, "payload": None,
        }
        if any(row[c] not in values for c, values in self.wanted.items()):
            return None
        if "headers" in self.names:
            row["headers"] = fields
        return row


class PushdownWarcReader(WarcReader):
    """Used where the session allows Python sources to take filters."""

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for x in filters:
            name = getattr(x, "attribute", ("",))[0]
            if name in self.HEADERS and isinstance(x, EqualTo | In):
                values = {x.value} if isinstance(x, EqualTo) else set(x.value)
                self.wanted[name] = self.wanted.get(name, values) & values
            else:
                yield x


class WarcSource(DataSource):
    """spark.read.format("warc"): options path, recordTypes, payload, splitBytes."""

    @classmethod
    def name(cls) -> str:
        return "warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema: StructType) -> DataSourceReader:
        options = {k.lower(): v for k, v in self.options.items()}
        return (PushdownWarcReader if options.get("pushdown") == "true" else WarcReader)(schema, options)


def read_warc(spark: SparkSession, folder: str, record_types: str | None = None, payload: bool = True, schema: str | None = None) -> DataFrame:
    """Records of all archives below a folder."""
    spark.dataSource.register(WarcSource)
    push = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false") == "true"
    reader = spark.read.format("warc").option("pushdown", str(push).lower()).option("payload", str(payload).lower())
    if schema:
        reader = reader.schema(schema)
    return (reader.option("recordTypes", record_types) if record_types else reader).load(folder)


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write an archive of all pages and read it back: responses with their payloads, revisits from headers alone."""
    folder = fresh_path(spark, "warc")
    write_warc(plan_records(read_table(spark, sf_dir, "pages")), folder)
    number = lambda c: F.regexp_extract(c, r"(-?\d+)>$", 1).cast("long")
    heads = "record_id string, record_type string, refers_to string, payload_digest string, payload_bytes long"
    full = read_warc(spark, folder, "response", schema=f"{heads}, payload binary")
    full = full.withColumns({"payload_digest": sha1_base32(F.col("payload")), "payload_bytes": F.octet_length("payload").cast("long")}).drop("payload")
    back = full.union(read_warc(spark, folder, "revisit", payload=False, schema=heads))
    return back.select(number("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.when(F.col("refers_to").isNotNull(), number("refers_to")).alias("refers_to"))


#: DuckDB has SHA-1 but no base32: 160 bits are 32 letters, taken from 8 groups of 5 hex digits.
_SHA = "sha1(coalesce(html, ''))"
_GROUP = "('0x' || substr(s, {at}, 5))::BIGINT"
_LETTERS = " || ".join(f"substr('{BASE32}', ({_GROUP.format(at=5 * k + 1)} >> {shift} & 31)::INT + 1, 1)" for k in range(8) for shift in (15, 10, 5, 0))
ORACLE_SQL = f"""
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, coalesce(html, '') AS body, {_SHA} AS s FROM pages),
     k AS (SELECT *, max(page_id) OVER (PARTITION BY body) AS last FROM p)
SELECT page_id, payload_bytes, {_LETTERS} AS payload_digest,
       CASE WHEN page_id = last THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = last THEN NULL ELSE last END AS refers_to
FROM k
"""
