"""Reading gzipped WARC files by byte ranges.

A task looks for gzip magic in its range, decodes each candidate, and takes it for a member only if it is a WARC header
to begin with and decodes to its end with a right checksum. It owns the members that start inside its range, reads the
last one beyond it, and follows the chain from member to member. Magic within a member, even that of a whole member
stored there, can only deceive a task about where its chain begins. So a first pass decodes without keeping anything
and notes where each range's chain begins and ends; a range whose chain begins before the end of the one before it is
decoded again from there. The second pass then reads the records, each range from its true beginning.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Callable, Iterator
from typing import BinaryIO

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.llm.store import hadoop_path, make_folder, open_folder

SPLIT_BYTES = 64 << 20
_MAGIC = b"\x1f\x8b\x08"
_CHUNK, _STEP = 1 << 20, 1 << 16
SCHEMA = "path string, offset long, record int, type string, uri string, record_id string, headers map<string,string>, payload binary"


class _Window:
    """Random access to a file through one held chunk."""

    def __init__(self, file: BinaryIO, size: int) -> None:
        self.file, self.size, self.at, self.data = file, size, 0, b""

    def read(self, at: int, n: int) -> bytes:
        if not (self.at <= at and at + min(n, self.size - at) <= self.at + len(self.data)):
            self.file.seek(at)
            self.at, self.data = at, self.file.read(max(n, _CHUNK))
        return self.data[at - self.at : at - self.at + n]

    def find(self, at: int, end: int) -> int:
        """The first magic that starts in [at, end), or -1."""
        while at < end:
            data = self.read(at, min(_STEP, end + 2 - at))
            if (i := data.find(_MAGIC)) >= 0 and at + i < end:
                return at + i
            at += max(1, len(data) - 2)
        return -1


class _Member:
    """The decoded bytes of the member at a place, read as they are asked for."""

    def __init__(self, window: _Window, at: int) -> None:
        self.window, self.place, self.inflate, self.data, self.at = window, at, zlib.decompressobj(31), b"", 0

    def more(self) -> bytes:
        """Some more decoded bytes; none at the member's end. Raises zlib.error, or EOFError where the file is cut."""
        while not self.inflate.eof:
            data = self.window.read(self.place, _STEP)
            if not data:
                raise EOFError
            self.place += len(data)
            if out := self.inflate.decompress(data):
                return out
        return b""

    def end(self) -> int:
        return self.place - len(self.inflate.unused_data)

    def until(self, mark: bytes) -> bytes | None:
        """The bytes up to a mark, which is passed over; None where the member has none left."""
        parts, seen = [self.data[self.at :]], 0
        while True:
            whole = parts[0] if len(parts) == 1 else b"".join(parts)
            if (i := whole.find(mark, max(0, seen - len(mark)))) >= 0:
                self.data, self.at = whole, i + len(mark)
                return whole[:i]
            seen, parts = len(whole), [whole, self.more()]
            if not parts[1]:
                self.data, self.at = whole, 0
                return None

    def take(self, n: int) -> bytes:
        """So many bytes, fewer at the member's end."""
        parts, have = [self.data[self.at : self.at + n]], min(n, len(self.data) - self.at)
        self.at += have
        while have < n:
            self.data, self.at = self.more(), 0
            if not self.data:
                break
            parts.append(self.data[: n - have])
            self.at = len(parts[-1])
            have += self.at
        return b"".join(parts)


def _member_end(window: _Window, at: int) -> int | None:
    """The place after the member at a place; None if it is no WARC member, or isn't whole."""
    member, start = _Member(window, at), b""
    try:
        while len(start) < 5 and (data := member.more()):
            start += data
        if not start.startswith(b"WARC/"):
            return None
        while member.more():
            pass
    except (zlib.error, EOFError):
        return None
    return member.end()


def _records(member: _Member) -> Iterator[tuple[dict[str, str], bytes]]:
    """The records of one member; what doesn't parse ends it."""
    while (head := member.until(b"\r\n\r\n")) is not None and head.startswith(b"WARC/"):
        lines = head.decode("utf-8", "replace").split("\r\n")[1:]
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        length = headers.get("content-length", "")
        if not length.isascii() or not length.isdigit():
            return
        yield headers, member.take(int(length))
        member.take(4)


def chain(file: BinaryIO, size: int, start: int, end: int) -> tuple[int | None, int]:
    """(first, after) of the members found from start on that begin before end: the place of the first one, None if
    there is none, and the place after the last one (end, if there is none)."""
    window, at, first, after = _Window(file, size), start, None, end
    while (at := window.find(at, min(end, size))) >= 0:
        stop = _member_end(window, at)
        if stop is None:
            at += 1
            continue
        first = at if first is None else first
        at = after = stop
    return first, after


def true_starts(ranges: list[tuple[int, int, int | None, int]], again: Callable[[int, int], tuple[int | None, int]]) -> list[tuple[int, int]]:
    """(from, end) of each range to read: where a reader of the whole file would look for the first member of the range.

    ranges: (start, end, first, after) in order, the last two as chain() gives them. again(start, end) gives them anew
    where the first member found lies inside a member of the range before.
    """
    place, out = 0, []
    for start, end, first, after in ranges:
        begin = max(place, start)
        if begin < end:
            if first is not None and first < begin:
                first, after = again(begin, end)
            out.append((begin, end))
            place = max(place, after)
    return out


def scan_range(file: BinaryIO, size: int, start: int, end: int) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset of the member, number in it, headers, payload) of the records whose member is found from start on and
    begins before end. With a range's true start, the ranges together give what one reader of the whole file does."""
    window, at = _Window(file, size), start
    while (at := window.find(at, min(end, size))) >= 0:
        stop = _member_end(window, at)
        if stop is None:
            at += 1
            continue
        for n, (headers, payload) in enumerate(_records(_Member(window, at))):
            yield at, n, headers, payload
        at = stop


def read_warc(spark: SparkSession, folder: str, split_bytes: int = SPLIT_BYTES) -> DataFrame:
    """A row for each record of the files named *.warc.gz in a folder; see SCHEMA.

    Any split gives the rows that reading each file from its beginning gives. A member of any size is decoded piece by
    piece; one that holds all records is read by one task. What isn't a whole member is skipped, empty files and
    folders without such files give no rows. Headers have lower-case names, of repeated ones the last counts.
    """
    system, path = hadoop_path(spark, folder)
    files = [(str(s.getPath().toString()), s.getLen()) for s in system.listStatus(path) if s.getPath().getName().endswith(".warc.gz") and s.getLen()]
    ranges = max(1, min(sum(-(-size // split_bytes) for _, size in files), 1 << 16))
    starts = spark.createDataFrame(files, "path string, size long").select("path", "size", F.explode(F.sequence(F.lit(0).cast("long"), F.col("size") - 1, F.lit(split_bytes).cast("long"))).alias("start"))

    def chains(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for path, size, start in zip(*(c.to_pylist() for c in batch.columns)):
                system, inner = open_folder(path)
                with system.open_input_file(inner) as file:
                    out.append((path, size, start, start + split_bytes, *chain(file, size, start, start + split_bytes)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), [pa.string(), *[pa.int64()] * 5])], names=["path", "size", "start", "end", "first", "after"])

    def reconciled(table: pa.Table) -> pa.Table:
        table = table.sort_by("start")
        path, size = table["path"][0].as_py(), table["size"][0].as_py()

        def again(start: int, end: int) -> tuple[int | None, int]:
            system, inner = open_folder(path)
            with system.open_input_file(inner) as file:
                return chain(file, size, start, end)

        found = true_starts([*zip(*(table[c].to_pylist() for c in ("start", "end", "first", "after")))], again)
        columns = [pa.array([path] * len(found)), pa.array([size] * len(found), pa.int64()), *(pa.array([r[k] for r in found], pa.int64()) for k in (0, 1))]
        return pa.Table.from_arrays(columns, names=["path", "size", "start", "end"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, size, start, end in zip(*(c.to_pylist() for c in batch.columns)):
                system, inner = open_folder(path)
                with system.open_input_file(inner) as file:
                    rows, held = [], 0
                    for offset, n, headers, payload in scan_range(file, size, start, end):
                        rows.append((path, offset, n, headers.get("warc-type"), headers.get("warc-target-uri"), headers.get("warc-record-id"), list(headers.items()), payload))
                        held += len(payload)
                        if held > 8 << 20:
                            yield _rows(rows)
                            rows, held = [], 0
                    if rows:
                        yield _rows(rows)

    noted = starts.repartition(ranges).mapInArrow(chains, "path string, size long, start long, end long, first long, after long")
    true = noted.groupBy("path").applyInArrow(reconciled, "path string, size long, start long, end long")
    return true.repartition(ranges).mapInArrow(run, SCHEMA)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    types = [pa.string(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.binary()]
    names = ["path", "offset", "record", "type", "uri", "record_id", "headers", "payload"]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=names)


def _header_value(text: str) -> str:
    return text.replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A").replace(" ", "%20")


def page_record(page_id: int | None, url: str | None, html: str | None) -> bytes:
    """One response record. A null column has no header; a null html has no payload, an empty one an empty body."""
    body = b"" if html is None else b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n" + html.encode("utf-8", "surrogatepass")
    lines = ["WARC/1.0", "WARC-Type: response", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id} {url}')}>", "WARC-Date: 2024-01-01T00:00:00Z"]
    lines += [f"WARC-Target-URI: {_header_value(url)}"] if url is not None else []
    lines += [f"X-Page-Id: {page_id}"] if page_id is not None else []
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}", "", ""]
    return "\r\n".join(lines).encode() + body + b"\r\n\r\n"


def write_pages(pages: DataFrame, folder: str) -> int:
    """Write (page_id, url, html) as one WARC file per partition, a gzip member per record; gives the number of records.

    A task that runs again writes the same file again. Null columns, empty and very long texts and repeated rows are
    written as they are (see page_record), other columns aren't; no pages give no records.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, inner = open_folder(folder)
        n = 0
        with system.open_output_stream(f"{inner}/part-{TaskContext.get().partitionId():06d}.warc.gz", compression=None) as out:
            for batch in batches:
                for row in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html"))):
                    deflate = zlib.compressobj(6, zlib.DEFLATED, 31)
                    out.write(deflate.compress(page_record(*row)) + deflate.flush())
                    n += 1
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], names=["n"])

    make_folder(pages.sparkSession, folder)
    return pages.select(F.col("page_id").cast("long"), "url", "html").mapInArrow(run, "n long").agg(F.sum("n")).first()[0] or 0


def pages_of(records: DataFrame) -> DataFrame:
    """(page_id, url, html) of response records that page_record wrote."""
    text = F.col("payload").cast("string")
    uri = F.col("uri")
    for code, plain in (("%20", " "), ("%0A", "\n"), ("%0D", "\r"), ("%25", "%")):
        uri = F.replace(uri, F.lit(code), F.lit(plain))
    return records.where("type = 'response'").select(
        F.col("headers")["x-page-id"].cast("long").alias("page_id"), uri.alias("url"),
        F.when(F.length("payload") > 0, F.substring(text, F.instr(text, "\r\n\r\n") + 4, F.length(text))).alias("html"),
    )
