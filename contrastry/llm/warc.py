"""WARC archives with a two-level capture index.

Writing: a record for each page, one gzip member each, in archive files that roll at a bounded size.
Of records with equal payloads of at least min_revisit_bytes, the one with the smallest page_id is a
response and the others are revisits that refer to it and carry no payload. Payloads are equal if both
their SHA-1 and their SHA-256 are: SHA-1 names them in records, but collisions of it can be made.
Roles are decided on digests alone, and payloads meet them by their own places in the table (or by a
broadcast of the repeated digests, if these are few), so a payload that a third of the rows hold is
spread over all tasks.

Index, level one: lines of reversed-host URL key, page and place (file, offset, length), range-
partitioned and sorted by key and page, cut into gzip blocks of a bounded number of lines. Level two:
beside each index file a sparse directory with the first line of each block. A table of the index
files with their first and last lines, one row a file, tells which directory to open.

Looking up: asked keys are range-partitioned and sorted like the index, so a task needs few files. For
each key it binary-searches the files, their directory, and the lines of the block that it reads by range;
the last directories and the last block are kept. The places found are then dealt by stretches of
archive files and the records read by range. Nothing of the index is held anywhere as a whole.

Files are written through pyarrow's filesystems under names that no other attempt uses, and only the
rows of the attempt that succeeded name them: a task that is run again leaves an unreferenced file.

Defined results: null html is an empty payload; a null url is archived as urn:null:<page_id>; rows
repeated with the same page_id and html are all responses (none is smaller), with another html each
is judged by its own payload; rows without page_id are responses unless an equal payload has one;
empty tables give no rows; columns other than page_id, url and html are not read.
"""

from __future__ import annotations

import base64
import bisect
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from datetime import datetime, timedelta, timezone
from functools import lru_cache
from urllib.parse import quote, urlsplit

import pandas as pd
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, ship, small_batches, table, with_places, work_dir

EPOCH = datetime(2024, 1, 1, tzinfo=timezone.utc)
ENTRY = "surt string, page_id long, file string, offset long, length long"
FILES = "first_key string, first_page long, last_key string, last_page long, file string, n_blocks long, n_lines long"
FILE_COLUMNS = ["first_key", "first_page", "last_key", "last_page", "file", "n_blocks", "n_lines"]
#: Up to so many digests of repeated payloads are broadcast; more are joined by a shuffle.
BROADCAST_DIGESTS = 200_000
RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def reversed_host_key(url: str | None) -> str:
    """Sort key of a URL: host labels from the right, then port, path and query, all lower case; no fragment."""
    try:
        parts = urlsplit((url or "").strip())
        host, port = parts.hostname or "", f":{parts.port}" if parts.port else ""
    except ValueError:
        return "invalid)" + (url or "").lower()
    query = f"?{parts.query}" if parts.query else ""
    return ",".join(reversed(host.split("."))) + port + ")" + (parts.path or "/").lower() + query.lower()


def index_key(url: str | None) -> str:
    """The key as it stands in the index, percent-quoted: the one form that is dealt, sorted, stored and looked up."""
    return quote(reversed_host_key(url), safe=",):/?=&;+~.-_%", errors="surrogatepass")


def _record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'page {page_id}')}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, sha1: bytes, refers_to: int | None, is_revisit: bool) -> bytes:
    """One WARC/1.1 record, not compressed."""
    digest = "sha1:" + base64.b32encode(sha1).decode()
    uri = quote(url, safe=":/?#[]@!$&'()*+,;=%~") if url is not None else f"urn:null:{page_id}"
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if is_revisit else 'response'}", f"WARC-Record-ID: {_record_id(page_id)}", f"WARC-Target-URI: {uri}",
        f"WARC-Date: {(EPOCH + timedelta(seconds=(page_id or 0) % 31_536_000)).strftime('%Y-%m-%dT%H:%M:%SZ')}",
        f"WARC-Payload-Digest: {digest}", f"X-Payload-Length: {len(payload)}", "Content-Type: application/http;msgtype=response",
    ]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if is_revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {_record_id(refers_to)}", f"X-Refers-To-Page-Id: {refers_to}"]
    block = http if is_revisit else http + payload
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Header fields (lower-case names), type and payload of one uncompressed record."""
    top, _, rest = raw.partition(b"\r\n\r\n")
    lines = top.decode().split("\r\n")
    if not lines[0].startswith("WARC/1."):
        raise ValueError("not a WARC record")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    block = rest[: int(fields["content-length"])]
    if len(block) != int(fields["content-length"]):
        raise ValueError("the record is cut short")
    return fields | {"payload": block.partition(b"\r\n\r\n")[2]}


def roles(pages: DataFrame, min_revisit_bytes: int = 0) -> DataFrame:
    """page_id, url, payload, sha1, refers_to and is_revisit of every row of pages (page_id, url, html)."""
    html = F.encode(F.coalesce("html", F.lit("")), "utf-8")
    placed = with_places(pages.select("page_id", "url", "html"), "warc-pages").withColumn("payload", html)
    digests = placed.select("page_id", F.unhex(F.sha1("payload")).alias("sha1"), F.unhex(F.sha2("payload", 256)).alias("sha256"), F.octet_length("payload").alias("bytes"), "place_file", "place_row")
    digests = materialise(digests, "warc-digests")
    repeated = digests.groupBy("sha1", "sha256").agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    repeated = materialise(repeated.filter("first_id is not null").select("sha1", "sha256", "first_id"), "warc-repeated")
    later = F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id")) & (F.col("bytes") >= min_revisit_bytes)
    decided = [F.when(later, F.col("first_id")).alias("refers_to"), later.alias("is_revisit")]
    whole = ["page_id", "url", "payload"]
    if repeated.limit(BROADCAST_DIGESTS + 1).count() <= BROADCAST_DIGESTS:
        known = placed.select(*whole, F.unhex(F.sha1("payload")).alias("sha1"), F.unhex(F.sha2("payload", 256)).alias("sha256"), F.octet_length("payload").alias("bytes"))
        return known.join(F.broadcast(repeated), ["sha1", "sha256"], "left").select(*whole, "sha1", *decided)
    place = ["place_file", "place_row"]
    roles_ = digests.join(repeated, ["sha1", "sha256"], "left").select(*place, "sha1", *decided)
    return placed.select(*whole, *place).join(roles_, place).drop(*place)


def _writer(folder: str, roll_bytes: int, level: int):
    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = pafs.FileSystem.from_uri(folder)
        out, name, at = None, "", 0
        for batch in batches:
            entries = []
            for page_id, url, payload, sha1, refers_to, is_revisit in batch[["page_id", "url", "payload", "sha1", "refers_to", "is_revisit"]].itertuples(index=False, name=None):
                if out is None:
                    name, at = f"part-{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(f"{root}/{name}", compression=None)
                page_id, refers_to = None if pd.isna(page_id) else int(page_id), None if pd.isna(refers_to) else int(refers_to)
                packer = zlib.compressobj(level, zlib.DEFLATED, 31)
                member = packer.compress(build_record(page_id, url, bytes(payload), bytes(sha1), refers_to, bool(is_revisit))) + packer.flush()
                out.write(member)
                entries.append((index_key(url), page_id, name, at, len(member)))
                at += len(member)
                if at >= roll_bytes:
                    out.close()
                    out = None
            yield _frame(entries, ["surt", "page_id", "file", "offset", "length"])
        if out is not None:
            out.close()

    return write


def _frame(rows: list[tuple], names: list[str]) -> pd.DataFrame:
    whole = {"page_id", "refers_to", "offset", "length", "payload_bytes", "first_page", "last_page", "n_blocks", "n_lines"}
    return pd.DataFrame({n: pd.array([r[i] for r in rows], dtype="Int64" if n in whole else "object") for i, n in enumerate(names)})


def _order(surt: str, page_id: int | None) -> tuple:
    """Sort key of an index line, as Spark sorts it: null pages first."""
    return (surt, page_id is not None, page_id or 0)


def _packed(lines: list[tuple]) -> bytes:
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress("".join("\t".join("" if x is None else str(x) for x in r) + "\n" for r in lines).encode()) + packer.flush()


def _block_writer(folder: str, lines_per_block: int):
    """Sorted index lines to one index file of blocks and its directory; a row about the file."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = pafs.FileSystem.from_uri(folder)
        name, at, held, out = f"index-{uuid.uuid4().hex}.gz", 0, [], None
        blocks: list[tuple] = []
        n_lines, last = 0, None

        def flush(rows: list[tuple]) -> None:
            nonlocal at, out
            out = out or store.open_output_stream(f"{root}/{name}", compression=None)
            member = _packed(rows)
            out.write(member)
            blocks.append((rows[0][0], rows[0][1], at, len(member), len(rows)))
            at += len(member)

        for batch in batches:
            for surt, page_id, file, offset, length in batch.itertuples(index=False, name=None):
                last = (surt, None if pd.isna(page_id) else int(page_id), file, offset, length)
                held.append(last)
                n_lines += 1
                if len(held) == lines_per_block:
                    flush(held)
                    held = []
        if held:
            flush(held)
        if out is None:
            yield _frame([], FILE_COLUMNS)
            return
        out.close()
        with store.open_output_stream(f"{root}/{name}.directory", compression=None) as d:
            d.write(_packed(blocks))
        yield _frame([(blocks[0][0], blocks[0][1], last[0], last[1], name, len(blocks), n_lines)], FILE_COLUMNS)

    return write


def _range(store, root: str, file: str, offset: int, length: int) -> bytes:
    with store.open_input_file(f"{root}/{file}") as f:
        f.seek(offset)
        return f.read(length)


def _lines(raw: bytes) -> list[tuple]:
    out = []
    for line in zlib.decompress(raw, 31).decode().splitlines():
        surt, page_id, file, offset, length = line.split("\t")
        out.append((surt, int(page_id) if page_id else None, file, int(offset), int(length)))
    return out


class CaptureIndex:
    """The two levels as one process sees them. files: (first surt, first page, last surt, last page, file, ...) of each index file, in order."""

    def __init__(self, folder: str, files: list[tuple], keep: int = 4):
        self.store, self.root = pafs.FileSystem.from_uri(folder)
        self.files = files
        self.lasts = [_order(f[2], f[3]) for f in files]
        self.directory = lru_cache(keep)(self._directory)
        self.block = lru_cache(keep)(self._block)

    def _directory(self, file: str) -> tuple[list[tuple], list[tuple]]:
        with self.store.open_input_file(f"{self.root}/{file}.directory") as f:
            raw = zlib.decompress(f.read(), 31).decode()
        blocks = [(s, int(p) if p else None, int(at), int(size)) for s, p, at, size, _ in (line.split("\t") for line in raw.splitlines())]
        return [_order(b[0], b[1]) for b in blocks], blocks

    def _block(self, file: str, offset: int, length: int) -> tuple[list[tuple], list[tuple]]:
        lines = _lines(_range(self.store, self.root, file, offset, length))
        return [_order(x[0], x[1]) for x in lines], lines

    def between(self, low: tuple, high: tuple) -> Iterator[tuple]:
        """Index lines whose order lies from low to high: binary searches among files, blocks and lines."""
        for f in range(bisect.bisect_left(self.lasts, low), len(self.files)):
            file = self.files[f]
            if _order(file[0], file[1]) > high:
                return
            firsts, blocks = self.directory(file[4])
            # Lines equal to the first of a block may end the block before it.
            for b in range(max(0, bisect.bisect_left(firsts, low) - 1), len(blocks)):
                if firsts[b] > high:
                    return
                keys, lines = self.block(file[4], blocks[b][2], blocks[b][3])
                yield from lines[bisect.bisect_left(keys, low) : bisect.bisect_right(keys, high)]


def _keys(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        yield pd.DataFrame({"surt": [index_key(u) for u in batch["url"]], "page_id": batch["page_id"].astype("Int64").array})


def _finder(folder: str, files: list[tuple]):
    def find(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        index = CaptureIndex(folder, files)
        for batch in batches:
            found = []
            for surt, page_id in batch[["surt", "page_id"]].itertuples(index=False, name=None):
                at = _order(surt, None if pd.isna(page_id) else int(page_id))
                found += index.between(at, at)
            yield _frame(found, ["surt", "page_id", "file", "offset", "length"])

    return find


def _record_reader(folder: str, with_payload: bool):
    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = pafs.FileSystem.from_uri(folder)
        held, name = None, None
        for batch in batches:
            rows = []
            for file, offset, length in batch[["file", "offset", "length"]].itertuples(index=False, name=None):
                if file != name:
                    held, name = (held.close() if held else None) or store.open_input_file(f"{root}/{file}"), file
                held.seek(offset)
                r = parse_record(zlib.decompress(held.read(length), 31))
                number = lambda k: int(r[k]) if k in r else None
                full = r["warc-type"] == "response"
                n = len(r["payload"]) if full else number("x-payload-length")
                uri = r["warc-target-uri"]
                rows.append((number("x-page-id"), None if uri.startswith("urn:null:") else uri, n, r["warc-payload-digest"].removeprefix("sha1:"), r["warc-type"], number("x-refers-to-page-id"), r["payload"] if full and with_payload else None))
            yield _frame(rows, ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"])
        if held:
            held.close()

    return read


@dataclass
class Archive:
    """Archive files and their two-level index in one folder; files has a row for each index file (at most one a partition)."""

    spark: SparkSession
    folder: str
    files: list[tuple]

    def entries(self, captures: DataFrame) -> DataFrame:
        """Index lines of the given captures (page_id, url), found by binary search; repeated captures are asked for once and give all their lines."""
        asked = captures.select("page_id", "url").mapInPandas(_keys, "surt string, page_id long").distinct()
        dealt = asked.repartitionByRange("surt", "page_id").sortWithinPartitions("surt", "page_id")
        return dealt.mapInPandas(_finder(self.folder, self.files), ENTRY)

    def read(self, entries: DataFrame, with_payload: bool = False, stretch: int = 1 << 20) -> DataFrame:
        """The records at the given places, dealt by stretches of archive files and read by range in order of place."""
        placed = entries.repartition(F.col("file"), (F.col("offset") / stretch).cast("long")).sortWithinPartitions("file", "offset")
        return placed.mapInPandas(_record_reader(self.folder, with_payload), RECORD)

    def open_index(self) -> "CaptureIndex":
        return CaptureIndex(self.folder, self.files)

    def lookup(self, url: str | None) -> list[dict]:
        """Records captured from a URL, by a search on this machine."""
        index, key = self.open_index(), index_key(url)
        return [parse_record(zlib.decompress(_range(index.store, index.root, f, o, n), 31)) for _, _, f, o, n in index.between((key,), (key, True, float("inf")))]


def write_archive(pages: DataFrame, min_revisit_bytes: int = 0, roll_bytes: int = 64 << 20, lines_per_block: int = 1000, level: int = 4) -> Archive:
    """Archive all rows of pages (page_id, url, html) under the shared folder and index them."""
    spark = pages.sparkSession
    ship(spark)
    folder = work_dir(spark, "warc")
    store, root = pafs.FileSystem.from_uri(folder)
    store.create_dir(root, recursive=True)
    with small_batches(spark):
        entries = materialise(roles(pages, min_revisit_bytes).mapInPandas(_writer(folder, roll_bytes, level), ENTRY), "warc-entries")
    dealt = entries.repartitionByRange("surt", "page_id").sortWithinPartitions("surt", "page_id")
    files = materialise(dealt.mapInPandas(_block_writer(folder, lines_per_block), FILES), "warc-files").collect()  # a row for each partition of the index
    return Archive(spark, folder, sorted((tuple(r) for r in files), key=lambda r: _order(r[0], r[1])))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archive every page, then look all pages up in the two-level index and read their records."""
    pages = table(spark, sf_dir, "pages")
    archive = write_archive(pages)
    return archive.read(archive.entries(pages)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
