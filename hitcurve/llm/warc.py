"""WARC archives: writing with payload deduplication, reading with boundary-chain verification.

Writing is plain Spark: a record is one line of a text file whose line separator is
the blank lines that end a record, so any store that Spark can write to will do. Of
records with equal payloads the one with the largest page_id is the response, the
others are revisits that hold its id and no payload. Only digests that occur more than
once are joined to the pages, so payloads aren't shuffled and a digest of very many pages
is one row; should that table be large, adaptive execution can split its join.

Reading: tasks take byte ranges of files, as Spark splits text, and emit every place
that looks like a record start with the offset of the successor that its header
states. Within a range, pointer jumping follows these links out of it; over the links
between ranges, a table of (file, offset, exit), jumps double until nothing new is
reached from the files' starts. What is not reachable, as magic inside payloads, goes.
Sizes and digests are taken from the payloads as they pass; records that cross the end
of a range are put together from their pieces in a second pass. Compressed files are one
range each. Nothing holds more than a line, or a record that crosses ranges.

Null html counts as empty; equal empty payloads revisit like others. Among repeated
rows of the largest page_id all are responses; record ids hold the row and so differ. A
null page_id is smaller than all others and reads back null. A null url gives no target
line. Empty tables give empty archives, extra columns are ignored, payloads of any length
that a row can hold are whole. A file that doesn't begin with a record, whose chain
doesn't end where the file does, or whose payload has another digest, is an error.
"""

from __future__ import annotations

import base64
import hashlib
import re
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hitcurve.storage import dropping_shuffle_files, materialise, shared_path

RECORD_END = "\r\n\r\n"
END = RECORD_END.encode()
BASE32_DIGITS, BASE32 = "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
MAGIC = re.compile(rb"WARC/1\.[01]\r\n")
FIELDS = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"
FOUND = f"path string, split long, unit long, total long, off long, start long, after long, exit long, whole boolean, stated string, {FIELDS}, payload binary"
UNIT_RECORDS = 50_000
MOST_RANGES = 200_000


def base32_of_hex(hex_digest):
    """Column: the upper-case base32 of 40 hexadecimal digits."""
    groups = [F.lpad(F.conv(F.substring(hex_digest, at, 10), 16, 32), 8, "0") for at in (1, 11, 21, 31)]
    return F.translate(F.concat(*groups), BASE32_DIGITS, BASE32)


def records(pages: DataFrame, least_bytes: int = 0, date: str | None = None) -> DataFrame:
    """One column `value`: a WARC record for each row of pages (page_id, url, html), dated now unless a date is given."""
    payload = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"), F.monotonically_increasing_id().alias("row"))
    payload = payload.withColumns({"hex": F.sha1("html"), "size": F.octet_length("html").cast("long")})
    groups = payload.where(F.col("size") >= least_bytes).groupBy("hex", "size").agg(F.max(F.struct("page_id", "row")).alias("keep"), F.count(F.lit(1)).alias("copies"))
    repeated = materialise(groups.where("copies > 1").select("hex", "size", "keep"), "repeated-payloads")
    joined = payload.join(repeated, ["hex", "size"], "left")
    revisit = F.col("keep").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("keep.page_id"))
    named = lambda page, row: F.concat(F.lit("<urn:page:"), F.coalesce(F.col(page).cast("string"), F.lit("null")), F.lit(":"), F.col(row).cast("string"), F.lit(">"))
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))
    now = F.lit(date) if date else F.date_format(F.to_utc_timestamp(F.current_timestamp(), F.current_timezone()), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"), line("Content-Length", F.col("size").cast("string")), F.lit("\r\n"))
    block_size = F.octet_length("http") + F.when(F.col("revisit"), F.lit(0)).otherwise(F.col("size"))
    head = F.concat(
        F.lit("WARC/1.1\r\n"),
        line("WARC-Type", F.when(F.col("revisit"), F.lit("revisit")).otherwise(F.lit("response"))),
        line("WARC-Record-ID", named("page_id", "row")),
        line("WARC-Date", now),
        F.coalesce(line("WARC-Target-URI", F.regexp_replace(F.regexp_replace("url", "\r", "%0D"), "\n", "%0A")), F.lit("")),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), base32_of_hex(F.col("hex")))),
        F.when(F.col("revisit"), F.concat(line("WARC-Profile", F.lit(REVISIT_PROFILE)), line("WARC-Refers-To", named("keep.page_id", "keep.row")))).otherwise(F.lit("")),
        line("Content-Type", F.lit("application/http; msgtype=response")),
        line("Content-Length", block_size.cast("string")),
        F.lit("\r\n"),
    )
    made = joined.withColumn("revisit", revisit).withColumn("http", http)
    return made.select(F.concat(head, "http", F.when(F.col("revisit"), F.lit("")).otherwise(F.col("html"))).alias("value"))


def write(pages: DataFrame, path: str, least_bytes: int = 0, compression: str = "none", date: str | None = None) -> None:
    """Write archives of pages to a new folder; with "gzip" each is compressed as a whole and then read in one task."""
    with dropping_shuffle_files(pages.sparkSession):
        records(pages, least_bytes, date).write.option("lineSep", RECORD_END).option("compression", compression).text(path)


def reachable(successor: np.ndarray) -> np.ndarray:
    """Mask of the places that the chain from place 0 reaches; successor holds places, len(successor) where it ends.

    Each round doubles the length of the jumps, and with it the reached part of the chain.
    """
    n = len(successor)
    jump, mask = np.append(successor, n), np.zeros(n + 1, bool)
    mask[: min(1, n)] = True
    while True:
        grown = mask.copy()
        grown[jump[mask]] = True
        if (grown == mask).all():
            return mask[:n]
        mask, jump = grown, jump[jump]


def headers_of(data: bytes) -> dict[str, str]:
    lines = data.decode("utf-8", "replace").split("\r\n")
    return {k.strip().lower(): v.strip() for k, colon, v in (x.partition(":") for x in lines) if colon}


def _page(value: str | None) -> int | None:
    name = (value or "").removeprefix("<urn:page:").removesuffix(">").partition(":")[0]
    return int(name) if name.lstrip("-").isdigit() else None


class Block:
    """A record's block as its bytes pass: http header, then payload, sized and digested."""

    def __init__(self, headers: dict, off: int, start: int, size: int, keep: bool) -> None:
        self.headers, self.off, self.start, self.rest, self.after, self.exit = headers, off, start, size, start + size + len(END), 0
        self.http: bytes | None = None
        self.sha, self.size, self.pieces = hashlib.sha1(), 0, [] if keep else None

    def take(self, data: bytes) -> bool:
        """Take what of data belongs to the block; whether the block is whole."""
        own = data if len(data) <= self.rest else data[: self.rest]
        self.rest -= len(own)
        if self.http is None:
            end = own.find(END)
            self.http, own = (own[:end], own[end + len(END) :]) if end >= 0 else (b"", own)
        self.sha.update(own)
        self.size += len(own)
        if self.pieces is not None:
            self.pieces.append(own)
        return not self.rest

    def fields(self) -> dict:
        stated = self.headers.get("warc-payload-digest", "").removeprefix("sha1:")
        known = {"page_id": _page(self.headers.get("warc-record-id")), "url": self.headers.get("warc-target-uri"), "record_type": self.headers.get("warc-type"), "refers_to": _page(self.headers.get("warc-refers-to")), "stated": stated or None}
        if self.rest:
            return known
        if known["record_type"] == "revisit":
            sizes = re.findall(rb"(?im)^content-length:\s*(\d+)", self.http or b"")
            return known | {"payload_bytes": int(sizes[0]) if sizes else None, "payload_digest": stated, "payload": b"" if self.pieces is not None else None}
        return known | {"payload_bytes": self.size, "payload_digest": base64.b32encode(self.sha.digest()).decode(), "payload": None if self.pieces is None else b"".join(self.pieces)}


class Range:
    """The candidates of one byte range, whose offsets count from its first line."""

    def __init__(self, path: str, split: int, payloads: bool) -> None:
        self.key, self.payloads = {"path": path, "split": split}, payloads
        self.at, self.unit = 0, 0
        self.open: list[Block] = []
        self.of_unit: list[Block] = []
        self.rows: list[dict] = []

    def line(self, data: bytes) -> None:
        end = self.at + len(data) + len(END)
        if self.open:
            passing = data + END
            self.open = [x for x in self.open if not x.take(passing)]
        if b"WARC/1." in data:
            for m in MAGIC.finditer(data):
                headers = headers_of(data[m.end() :])
                size = headers.get("content-length", "")
                if size.isascii() and size.isdigit():
                    found = Block(headers, self.at + m.start(), end, int(size), self.payloads)
                    self.of_unit.append(found)
                    if found.rest:
                        self.open.append(found)
        self.at = end
        if len(self.of_unit) >= UNIT_RECORDS:
            self.close_unit()

    def close_unit(self) -> None:
        """Follow links within the unit: each candidate gets the first offset on its chain that is no candidate of the unit."""
        offs, after = np.array([x.off for x in self.of_unit], np.int64), np.array([x.after for x in self.of_unit], np.int64)
        n = len(offs)
        place = np.searchsorted(offs, after)
        jump = np.append(np.where((place < n) & (offs[np.minimum(place, max(n - 1, 0))] == after), place, np.arange(n)), n) if n else np.zeros(1, np.int64)
        while True:
            further = jump[jump]
            if (further == jump).all():
                break
            jump = further
        waiting = {id(x) for x in self.open}
        for x, last in zip(self.of_unit, jump[:n].tolist(), strict=True):
            x.exit, x.unit = int(after[last]), self.unit
            if id(x) not in waiting:
                self.add(x)
        self.waiting = [*getattr(self, "waiting", []), *(x for x in self.of_unit if id(x) in waiting)]
        self.of_unit, self.unit = [], self.unit + 1

    def add(self, x: Block) -> None:
        self.rows.append(self.key | {"unit": x.unit, "off": x.off, "start": x.start, "after": x.after, "exit": x.exit, "whole": not x.rest} | x.fields())

    def close(self) -> list[dict]:
        self.close_unit()
        for x in self.waiting:
            self.add(x)
        return [*self.rows, self.key | {"total": self.at}]

    def taken(self) -> list[dict]:
        rows, self.rows = self.rows, []
        return rows


def lines_of(spark, path: str) -> DataFrame:
    """(value, path, split): what lies between blank lines, in the order of each byte range."""
    return spark.read.option("lineSep", RECORD_END).text(path).select(F.col("value").cast("binary"), F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_block_start").alias("split"))


def _by_range(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[str, int, bytes]]:
    for batch in batches:
        paths, splits = batch.column(1).to_pylist(), batch.column(2).to_pylist()
        for value, path, split in zip(batch.column(0), paths, splits, strict=True):
            yield path, split, value.as_py()


def candidates(spark, path: str, payloads: bool = False) -> DataFrame:
    """All candidates and, for each byte range, a row with its length (total)."""
    target = spark.createDataFrame([], FOUND).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        kinds, now = to_arrow_schema(target), None
        for at, split, data in _by_range(batches):
            if now is None or (now.key["path"], now.key["split"]) != (at, split):
                if now is not None:
                    yield pa.RecordBatch.from_pylist(now.close(), schema=kinds)
                now = Range(at, split, payloads)
            now.line(data)
            if len(now.rows) >= UNIT_RECORDS:
                yield pa.RecordBatch.from_pylist(now.taken(), schema=kinds)
        if now is not None:
            yield pa.RecordBatch.from_pylist(now.close(), schema=kinds)

    return lines_of(spark, path).mapInArrow(run, target)


def placed(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Candidates with offsets in their files, and (path, split, base, end): where ranges begin, and their files end."""
    whole = Window.partitionBy("path")
    totals = found.where("total IS NOT NULL").select("path", "split", "total")
    bases = totals.select("path", "split", (F.sum("total").over(whole.orderBy("split")) - F.col("total")).alias("base"), F.sum("total").over(whole).alias("end"))
    moved = found.where("total IS NULL").join(bases, ["path", "split"])
    return moved.withColumns({c: F.col(c) + F.col("base") for c in ("off", "start", "after", "exit")}), bases


def entries(links: DataFrame) -> DataFrame:
    """(path, off) of the links (path, off, exit) that the chains from offset 0 pass, by jumps that double."""
    links = materialise(links.distinct(), "links")
    reached, jump, n = links.where("off = 0").select("path", "off"), links, -1
    while True:
        reached = materialise(reached, "reached")
        count = reached.count()
        if count == n:
            return reached
        n = count
        further = reached.join(jump, ["path", "off"]).select("path", F.col("exit").alias("off")).join(links, ["path", "off"], "left_semi")
        reached = reached.unionAll(further).distinct()
        step = jump.select("path", F.col("off").alias("exit"), F.col("exit").alias("beyond"))
        jump = materialise(jump.join(step, ["path", "exit"]).select("path", "off", F.col("beyond").alias("exit")), "jumps")


def verified(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The candidates on the chains from the files' starts, and where ranges begin; an error if a chain doesn't span its file."""
    moved, bases = placed(found)
    starts = bases.select("path", F.lit(0).cast("long").alias("off")).unionAll(moved.select("path", F.col("exit").alias("off"))).distinct()
    links = moved.select("path", "off", "exit", "split", "unit").join(starts, ["path", "off"], "left_semi")
    links = materialise(links, "chain-links")
    met = entries(links.select("path", "off", "exit"))
    on_chain = links.join(met, ["path", "off"])
    last = on_chain.groupBy("path").agg(F.max("exit").alias("last"))
    bad = bases.groupBy("path").agg(F.max("end").alias("end")).where("end > 0").join(last, "path", "left").where("last IS NULL OR last != end").select("path", "end", "last").first()
    if bad is not None:
        raise ValueError(f"{bad[0]} doesn't start with a record" if bad[2] is None else f"the chain of records of {bad[0]} ends at {bad[2]} of {bad[1]} bytes")

    def follow(key, rows, entry):
        if not len(entry) or not len(rows):
            return rows.iloc[:0]
        rows = rows.sort_values("off")
        offs, after = rows["off"].to_numpy(), rows["after"].to_numpy()
        first = int(np.searchsorted(offs, int(entry["off"].iloc[0])))
        offs, after, rows = offs[first:], after[first:], rows.iloc[first:]
        place = np.searchsorted(offs, after)
        known = (place < len(offs)) & (offs[np.minimum(place, len(offs) - 1)] == after)
        return rows[reachable(np.where(known, place, len(offs)))]

    # offsets alone are grouped by unit; the fields follow by offset
    chain = moved.select("path", "split", "unit", "off", "after").groupBy("path", "split", "unit").cogroup(on_chain.select("path", "split", "unit", "off").groupBy("path", "split", "unit"))
    kept = chain.applyInPandas(follow, "path string, split long, unit long, off long, after long").select("path", "off")
    return moved.join(kept, ["path", "off"], "left_semi"), bases


def crossing(spark, path: str, records: DataFrame, bases: DataFrame, payloads: bool) -> DataFrame:
    """Records that no range holds whole, from their pieces; files are taken in groups with at most MOST_RANGES of them on average."""
    parts = max(1, -(-records.count() // MOST_RANGES))
    fields, whole = [f.split()[0] for f in FIELDS.split(", ")], None
    schema = "path string, off long, at long, piece binary"
    for part in range(parts):
        group = F.pmod(F.xxhash64("path"), F.lit(parts)) == part
        held: dict = {}
        for row in records.where(group).select("path", "start", "after", "off").toLocalIterator():
            held.setdefault(row[0], ([], {}))[0].append((row[1], row[2] - len(END), row[3]))
        for at, split, base in bases.where(group).select("path", "split", "base").toLocalIterator():
            if at in held:
                held[at][1][split] = base
        for spans, _ in held.values():
            spans.sort()
        shared = spark.sparkContext.broadcast(held)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            now, at = None, 0
            for path, split, data in _by_range(batches):
                if path not in shared.value:
                    continue
                spans, starts = shared.value[path]
                if now != (path, split):
                    now, at = (path, split), starts[split]
                data += END
                i = max(0, bisect_right(spans, (at,)) - 1)
                while i < len(spans) and spans[i][0] < at + len(data):
                    low, high, off = spans[i]
                    if high > at:
                        piece = data[max(0, low - at) : high - at]
                        yield pa.RecordBatch.from_pydict({"path": [path], "off": pa.array([off], pa.int64()), "at": pa.array([at], pa.int64()), "piece": pa.array([piece], pa.binary())})
                    i += 1
                at += len(data)

        made = lines_of(spark, path).mapInArrow(run, schema)
        whole = made if whole is None else whole.unionAll(made)
    joined = whole.groupBy("path", "off").agg(F.array_sort(F.collect_list(F.struct("at", "piece"))).alias("pieces"))

    def put_together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                block = Block({"warc-type": row["record_type"], "warc-payload-digest": row["stated"] or ""}, 0, 0, sum(len(x["piece"]) for x in row["pieces"]), payloads)
                # the http header may lie in two pieces
                block.take(b"".join(x["piece"] for x in row["pieces"]))
                told = block.fields()
                yield pa.RecordBatch.from_pydict({"path": [row["path"]], "off": pa.array([row["off"]], pa.int64()), "payload_bytes": pa.array([told["payload_bytes"]], pa.int64()), "payload_digest": pa.array([told["payload_digest"]], pa.string()), "payload": pa.array([told["payload"]], pa.binary())})

    known = records.select("path", "off", "record_type", "stated").join(joined, ["path", "off"])
    told = known.mapInArrow(put_together, "path string, off long, payload_bytes long, payload_digest string, payload binary")
    rest = [c for c in records.columns if c not in ("payload_bytes", "payload_digest", "payload")]
    return records.select(*rest).join(told, ["path", "off"]).select(*fields, "stated", "payload")


def read(spark, path: str, payloads: bool = False) -> DataFrame:
    """The records of all archives in a folder; with payloads also their bytes."""
    found = materialise(candidates(spark, path, payloads), "record-candidates")
    records, bases = verified(found)
    records = materialise(records, "records")
    fields = [f.split()[0] for f in FIELDS.split(", ")]
    out = records.where("whole").select(*fields, "stated", "payload")
    cut = records.where("NOT whole")
    if not cut.isEmpty():
        out = out.unionByName(crossing(spark, path, cut, bases, payloads))
    intact = (F.col("record_type") == "revisit") | F.col("stated").isNull() | (F.col("stated") == F.col("payload_digest"))
    digest = F.when(F.coalesce(intact, F.lit(False)), F.col("payload_digest")).otherwise(F.raise_error(F.concat(F.lit("a payload is damaged, of page "), F.coalesce(F.col("page_id").cast("string"), F.lit("null")))))
    return out.withColumn("payload_digest", digest).select(*fields, *(["payload"] if payloads else []))


def query(spark, sf_dir: str) -> DataFrame:
    path = shared_path(spark, "archives")
    write(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    return read(spark, path).drop("url")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
d AS (SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, sha1(html) AS hex, max(page_id) OVER (PARTITION BY html) AS keep FROM p)
SELECT page_id, payload_bytes,
  array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(1 + ((CAST('0x' || substr(hex, CAST((i // 4) * 5 + 1 AS INT), 5) AS BIGINT) >> CAST((3 - i % 4) * 5 AS INT)) & 31) AS INT), 1)), '') AS payload_digest,
  CASE WHEN page_id = keep THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> keep THEN keep END AS refers_to
FROM d
"""
