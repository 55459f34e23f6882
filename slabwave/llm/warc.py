"""WARC archives of pages, each record compressed on its own, and their capture index, merged from locally sorted runs."""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Callable, Iterator
from urllib.parse import urlsplit

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, delete_path, scratch_path, sized_partitions

END = "\r\n\r\n"
HTTP = "HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "
#: Fixed value: the profile of a revisit record with an identical payload.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
INDEX = "urlkey string, captured string, page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, run string, offset long, length long"
INDEX_NAMES = [x.split()[0] for x in INDEX.split(", ")]


def base32_of_hex(digest: Column) -> Column:
    """Upper-case base32 of a hexadecimal SHA-1: five hexadecimal digits are four of base 32."""
    parts = [F.lpad(F.conv(F.substring(digest, k + 1, 5), 16, 32), 4, "0") for k in range(0, 40, 5)]
    return F.translate(F.concat(*parts), "0123456789ABCDEFGHIJKLMNOPQRSTUV", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")


def clean_url(url_col: str) -> Column:
    return F.regexp_replace(F.regexp_replace(F.col(url_col).cast("string"), "\r", "%0D"), "\n", "%0A")


def capture_time(id_col: str, time_col: str | None) -> Column:
    when = F.col(time_col).cast("timestamp") if time_col else F.timestamp_seconds(F.lit(1704067200) + F.pmod(F.coalesce(F.col(id_col).cast("long"), F.lit(0)), F.lit(1 << 33)))
    return F.date_format(when, "yyyy-MM-dd'T'HH:mm:ss'Z'")


def payload_digests(pages: DataFrame, body_col: str = "html", id_col: str = "page_id", url_col: str = "url", time_col: str | None = None) -> DataFrame:
    """(_id, _url, _when, _sha, _n): SHA-1 and size of each payload in UTF-8; a null payload is empty."""
    body = F.coalesce(F.col(body_col), F.lit("")).cast("binary")
    return pages.select(F.col(id_col).cast("long").alias("_id"), clean_url(url_col).alias("_url"), capture_time(id_col, time_col).alias("_when"), F.sha1(body).alias("_sha"), F.octet_length(body).cast("long").alias("_n"))


def capture_records(pages: DataFrame, digests: DataFrame, id_col: str = "page_id", url_col: str = "url", body_col: str = "html", time_col: str | None = None, least: int = 0) -> DataFrame:
    """(_n long, record string): one WARC record for each row, and its payload's size.

    Of rows whose UTF-8 payloads are equal and of ``least`` bytes at least, the
    one with the largest id is a response and the others revisit it, with the
    response's URL and date in the standard fields and its id in one of our
    own; a null payload is empty; ids that are null come before all others;
    rows that repeat an id and a payload are captures of the same rank, so both
    are responses. Without ``time_col`` a capture's time is its id in seconds
    of 2024 on. Each record has a name of its own.
    """
    s = Scratch(pages.sparkSession)
    body = F.coalesce(F.col(body_col), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("_id"), clean_url(url_col).alias("_url"), capture_time(id_col, time_col).alias("_when"), body.alias("_body"))
    rows = rows.withColumn("_sha", F.sha1(F.col("_body").cast("binary"))).withColumn("_n", F.octet_length("_body").cast("long"))
    # only payloads that two rows share have a leader; ids, URLs, times and digests are all that this gathers
    lead = F.max(F.struct("_id", "_url", "_when"))
    leaders = digests.where(F.col("_n") >= least).groupBy("_sha", "_n").agg(lead.alias("_first"), F.count(F.lit(1)).alias("_c")).where("_c > 1").select("_sha", "_n", "_first")
    rows = rows.join(s.table(leaders, "leaders"), ["_sha", "_n"], "left").withColumn("_lead", F.col("_first._id"))
    again = F.col("_lead").isNotNull() & ~F.col("_lead").eqNullSafe(F.col("_id"))

    def field(name: str, value: Column) -> Column:
        return F.when(value.isNotNull(), F.concat(F.lit(f"{name}: "), value, F.lit("\r\n"))).otherwise("")

    block = F.when(again, F.lit("")).otherwise(F.concat(F.lit(HTTP), F.col("_n").cast("string"), F.lit(END), F.col("_body")))
    name = F.sha1(F.concat_ws(" ", F.coalesce(F.col("_id").cast("string"), F.lit("-")), F.coalesce("_when", F.lit("-")), F.coalesce("_url", F.lit("-")), F.monotonically_increasing_id().cast("string")).cast("binary"))
    uuid = F.concat_ws("-", *[F.substring(name, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))])
    refers = F.concat(F.lit(f"WARC-Profile: {PROFILE}\r\n"), field("WARC-Refers-To-Target-URI", F.col("_first._url")), field("WARC-Refers-To-Date", F.col("_first._when")), field("WARC-Refers-To-Page", F.col("_lead").cast("string")))
    head = F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: "), F.when(again, "revisit").otherwise("response"), F.lit("\r\n"),
        field("WARC-Record-ID", F.concat(F.lit("<urn:uuid:"), uuid, F.lit(">"))),
        field("WARC-Date", F.col("_when")), field("WARC-Target-URI", F.col("_url")),
        field("WARC-Payload-Digest", F.concat(F.lit("sha1:"), base32_of_hex(F.col("_sha")))),
        field("WARC-Payload-Length", F.col("_n").cast("string")), field("WARC-Page-ID", F.col("_id").cast("string")),
        F.when(again, refers).otherwise(""),
        F.lit("Content-Type: application/http; msgtype=response\r\nContent-Length: "), F.octet_length(block).cast("string"), F.lit(END), block, F.lit(END),
    )
    return rows.select("_n", head.alias("record"))


def packed(record: bytes) -> bytes:
    """A record as a gzip member, which ends in a zero byte: the high byte of its size, or an empty member after it."""
    z = zlib.compressobj(6, zlib.DEFLATED, 31)
    out = z.compress(record) + z.flush()
    if out[-1]:
        z = zlib.compressobj(6, zlib.DEFLATED, 31)
        out += z.flush()
    return out


#: Payloads of at most so many bytes share files; a class's files have as many records as fill ``file_bytes``.
CLASSES = (1 << 15, 1 << 18, 1 << 21, 1 << 24)


def write_archives(pages: DataFrame, folder: str, records_per_file: int | None = None, file_bytes: int = 64 << 20, **columns) -> None:
    """Gzipped WARC files by Spark's own writer, each record a member of its own, so that an index entry is a place to read from.

    The writer puts the byte 0 after each row: it is the last byte of each
    member. A file has ``records_per_file`` records at most; by default pages
    are written by classes of payload size, with as many records a file as
    fill ``file_bytes`` at the class's upper end, so a file's payloads are
    ``file_bytes`` at most, or one record.
    """
    s = Scratch(pages.sparkSession)
    names = {k: v for k, v in columns.items() if k != "least"}
    digests = s.table(payload_digests(pages, **names), "digests")
    records = capture_records(pages, digests, **columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, len(b), 64):
                yield pa.RecordBatch.from_arrays([pa.array([packed(x.as_buffer())[:-1] for x in b.column(0).slice(lo, 64).cast(pa.binary())], pa.binary())], names=["member"])

    def write(part: DataFrame, most: int) -> None:
        # a string of Spark is bytes: the text writer leaves them as they are
        part.select("record").mapInArrow(run, "member binary").select(F.col("member").cast("string").alias("value")).write.mode("append").option("lineSep", "\0").option("maxRecordsPerFile", most).text(folder)

    if records_per_file is not None:
        return write(records, records_per_file)
    place = F.lit(0)
    for edge in CLASSES:
        place = place + (F.col("_n") > edge).cast("int")
    used = sorted(r["c"] for r in digests.select(place.alias("c")).distinct().collect()) or [0]
    for c in used:
        part = records if len(used) == 1 else records.where(place == c)
        write(part, max(1, file_bytes // CLASSES[c]) if c < len(CLASSES) else 1)


def url_key(url: str | None) -> str:
    """Sort key of a URL: host labels reversed, then path and query, lower-cased; what isn't a URL is its own key."""
    try:
        p = urlsplit((url or "").strip())
        host, port = p.hostname or "", p.port
    except ValueError:
        return (url or "").lower()
    if not host:
        return (url or "").lower()
    host = host.removeprefix("www.")
    port = "" if port in (None, 80, 443) else f":{port}"
    return (",".join(reversed(host.split("."))) + port + ")" + (p.path or "/") + (f"?{p.query}" if p.query else "")).lower()


def members(data: memoryview, chunk: int = 1 << 16) -> Iterator[tuple[int, int, bytes]]:
    """(offset, length, bytes) of each gzip member, an empty one being part of that before it."""
    at, held = 0, None
    while at < len(data):
        z, out, lo = zlib.decompressobj(31), [], at
        while not z.eof:
            if lo >= len(data):
                raise ValueError(f"a member is cut off at {at}")
            out.append(z.decompress(data[lo : lo + chunk]))
            lo += len(data[lo : lo + chunk])
        end, body = lo - len(z.unused_data), b"".join(out)
        if held and body:
            yield held
            held = None
        held = (held[0], end - held[0], held[2]) if held else (at, end - at, body)
        at = end
    if held:
        yield held


def parse_record(data: bytes) -> tuple[dict[str, str], int, int]:
    """(fields, payload's start, payload's end) of one record; its length must say where it ends."""
    stop = data.index(b"\r\n\r\n")
    lines = data[:stop].decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = stop + 4
    end = block + int(fields["Content-Length"])
    body = data.index(b"\r\n\r\n", block, end) + 4 if fields["WARC-Type"] == "response" else end
    if data[end:] != b"\r\n\r\n":
        raise ValueError("a record's length is wrong")
    return fields, body, end


def _index_rows(run: str, raw) -> list[tuple]:
    rows = []
    for offset, length, data in members(memoryview(raw)):
        f, lo, hi = parse_record(data)
        digest, n = f["WARC-Payload-Digest"].removeprefix("sha1:"), int(f["WARC-Payload-Length"])
        if f["WARC-Type"] == "response":
            if hi - lo != n or base64.b32encode(hashlib.sha1(memoryview(data)[lo:hi]).digest()).decode() != digest:
                raise ValueError(f"a payload differs from its digest at {offset} of {run}")
        page, url, refers = f.get("WARC-Page-ID"), f.get("WARC-Target-URI"), f.get("WARC-Refers-To-Page")
        rows.append((url_key(url), f.get("WARC-Date"), None if page is None else int(page), url, f["WARC-Type"], n, digest, None if refers is None else int(refers), run, offset, length))
    return sorted(rows, key=capture_order)


def capture_order(r: tuple) -> tuple:
    """URL key, time, page; nulls first."""
    return (r[0] or "", r[1] or "", r[2] is not None, r[2] or 0)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"string": pa.string(), "long": pa.int64()}
    cols = list(zip(*rows, strict=True)) if rows else [[] for _ in INDEX_NAMES]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[x.split()[1]]) for c, x in zip(cols, INDEX.split(", "), strict=True)], names=INDEX_NAMES)


def capture_runs(spark, folder: str) -> DataFrame:
    """Index rows of all archives in ``folder``; those of one archive are a run, sorted by URL key, time and page.

    Payloads are held against their digests on the way.
    """
    files = spark.read.format("binaryFile").load(folder).select("path", "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(len(b)):
                rows = _index_rows(b.column(0)[k].as_py().rsplit("/", 1)[-1], b.column(1)[k].as_buffer())
                for lo in range(0, len(rows), 10_000):
                    yield _batch(rows[lo : lo + 10_000])

    return files.mapInArrow(run, INDEX)


def loser_tree_merge(runs: list[list[tuple]], order: Callable[[tuple], tuple]) -> Iterator[tuple]:
    """The rows of sorted runs in one order; ties go to the earlier run.

    A tree over the runs holds in each inner node the loser of the match below
    it and the overall winner above the root, so each row costs one match for
    each level.
    """
    runs = [r for r in runs if r]
    k = len(runs)
    if not k:
        return
    at = [0] * k
    heads: list = [order(r[0]) for r in runs]

    def beats(a: int, b: int) -> bool:
        if heads[a] is None or heads[b] is None:
            return heads[b] is None and (heads[a] is not None or a < b)
        return heads[a] < heads[b] or (heads[a] == heads[b] and a < b)

    losers = [0] * k
    winners = [0] * k + list(range(k))
    for node in range(k - 1, 0, -1):
        a, b = winners[2 * node], winners[2 * node + 1]
        winners[node], losers[node] = (a, b) if beats(a, b) else (b, a)
    best = winners[1]
    while heads[best] is not None:
        run = runs[best]
        yield run[at[best]]
        at[best] += 1
        heads[best] = order(run[at[best]]) if at[best] < len(run) else None
        node = (best + k) // 2
        while node:
            if beats(losers[node], best):
                losers[node], best = best, losers[node]
            node //= 2


def in_order(rows: list[tuple]) -> list[tuple]:
    keys = [capture_order(r) for r in rows]
    return rows if all(a <= b for a, b in zip(keys, keys[1:], strict=False)) else sorted(rows, key=capture_order)


def merge_runs(runs: DataFrame, rows_per_task: int = 200_000) -> DataFrame:
    """All index rows in one global order of URL key, time and page: partition by partition, and within each.

    Ranges of the whole key are dealt to tasks, so captures of one host or one
    URL spread over several. A task has its slice of every run and merges them
    by a loser tree. Runs are sorted where they are made and a shuffle keeps
    the order of what a task sends, so nothing is sorted here; a slice that
    came in parts out of order would be put in order first. A task holds about
    ``rows_per_task`` index rows, never a payload.
    """
    n = sized_partitions(runs.sparkSession, -(-runs.count() // rows_per_task))
    key = [F.col("urlkey").asc_nulls_first(), F.col("captured").asc_nulls_first(), F.col("page_id").asc_nulls_first()]
    dealt = runs.repartitionByRange(n, *key)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slices: dict[str, list[tuple]] = {}
        for b in batches:
            for r in zip(*(c.to_pylist() for c in b.columns), strict=True):
                slices.setdefault(r[8], []).append(r)
        out: list[tuple] = []
        for r in loser_tree_merge([in_order(slices[k]) for k in sorted(slices)], capture_order):
            out.append(r)
            if len(out) == 10_000:
                yield _batch(out)
                out = []
        if out:
            yield _batch(out)

    return dealt.select(*INDEX_NAMES).mapInArrow(run, INDEX)


def archive_and_index(pages: DataFrame, folder: str | None = None, keep: bool = False, **options) -> DataFrame:
    """Writes archives of all pages to ``folder`` (default: the shared scratch folder), reads them back and returns their merged index.

    An empty table gives no rows; urls and payloads may be null, very long or
    hold line breaks. offset and length are those of the record's member in the
    compressed file ``run``. Unless ``keep``, the archives go once the runs
    have been read from them.
    """
    spark, s = pages.sparkSession, Scratch(pages.sparkSession)
    folder = folder or scratch_path(spark, "warc")
    write_archives(pages, folder, **options)
    runs = s.table(capture_runs(spark, folder), "runs")
    if not keep:
        delete_path(spark, folder)
    return merge_runs(runs)
