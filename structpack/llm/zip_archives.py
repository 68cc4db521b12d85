"""Web archives packaged in ZIP: a reader that extracts nothing, and the writer that makes such packages.

A package holds `archive/*.warc.gz` (a gzip member for each record), `indexes/*.cdxj` (a line for each record: key, time,
JSON with file, offset and length) and `datapackage.json`, all stored without compression. The reader seeks to the end of
the package, parses the end record, where needed the ZIP64 locator and end record, and the central directory with its
ZIP64 fields; the local header of a member tells where its bytes start. From the indexes it makes runs of records that lie
next to each other, up to `run_bytes` long; each run is one range read, by whatever executor gets it.

Files are opened through pyarrow's file systems by URI (local, HDFS, S3), so a cluster's shared store works as a local
folder does. A package is written under a name of its own and then moved, so a task that is repeated replaces it whole.

Defined results: NULL url or html come back as NULL, empty ones as empty; rows repeated exactly come back as often; an
empty table makes no package, and a folder without packages gives no rows. A member that is compressed, encrypted or not
where the directory says raises ValueError with the package's name, as does one whose record is cut short.
"""

from __future__ import annotations

import gzip
import io
import json
import posixpath
import struct
import zipfile
import zlib
from collections.abc import Iterator
from typing import NamedTuple
from urllib.parse import urlsplit
from uuid import uuid4

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structpack.llm.common import load, shared_dir

RUN_BYTES, PACKAGE_BYTES = 4 << 20, 256 << 20
STAMP = "20200101000000"


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (pafs.LocalFileSystem(), uri)


# ---- ZIP directories


class Member(NamedTuple):
    name: str
    method: int
    flags: int
    stored: int
    size: int
    header: int


def _tail(f, size: int) -> tuple[bytes, int]:
    start = max(0, size - 22 - 65535)
    f.seek(start)
    return f.read(size - start), start


def directory(f, size: int, where="package") -> list[Member]:
    """Members by the central directory of a ZIP file of `size` bytes, with 64-bit fields where there are such."""
    tail, start = _tail(f, size)
    at = tail.rfind(b"PK\5\6")
    while at >= 0 and (len(tail) < at + 22 or at + 22 + struct.unpack_from("<H", tail, at + 20)[0] != len(tail)):
        at = tail.rfind(b"PK\5\6", 0, at)
    if at < 0:
        raise ValueError(f"{where}: no end of central directory")
    total, length, offset = struct.unpack_from("<HII", tail, at + 10)
    if 0xFFFF == total or 0xFFFFFFFF in (length, offset):
        loc = tail[at - 20 : at] if at >= 20 else b""
        if loc[:4] == b"PK\6\7":
            f.seek(struct.unpack_from("<Q", loc, 8)[0])
            end = f.read(56)
            if end[:4] != b"PK\6\6":
                raise ValueError(f"{where}: no ZIP64 end record where its locator points")
            total, length, offset = struct.unpack_from("<QQQ", end, 32)
    f.seek(offset)
    raw = f.read(length)
    out, i = [], 0
    for _ in range(total):
        if raw[i : i + 4] != b"PK\1\2":
            raise ValueError(f"{where}: the central directory breaks off")
        flags, method, stored, size_, n, m, k, header = struct.unpack_from("<4xHH8xIIHHH8xI", raw, i + 4)
        name, extra = raw[i + 46 : i + 46 + n], raw[i + 46 + n : i + 46 + n + m]
        wide, j = b"", 0
        while j + 4 <= len(extra):
            tag, z = struct.unpack_from("<HH", extra, j)
            if tag == 1:
                wide = extra[j + 4 : j + 4 + z]
            j += 4 + z
        fields = []
        for value in (size_, stored, header):
            if value == 0xFFFFFFFF and len(wide) >= 8:
                value, wide = struct.unpack_from("<Q", wide)[0], wide[8:]
            fields.append(value)
        out.append(Member(name.decode("utf-8" if flags & 0x800 else "cp437"), method, flags, fields[1], fields[0], fields[2]))
        i += 46 + n + m + k
    return out


def data_start(f, m: Member, where="package") -> int:
    """Where the bytes of a stored member begin."""
    if m.method or m.flags & 1:
        raise ValueError(f"{where}: {m.name} is compressed or encrypted")
    f.seek(m.header)
    head = f.read(30)
    if head[:4] != b"PK\3\4":
        raise ValueError(f"{where}: no local header for {m.name}")
    return m.header + 30 + sum(struct.unpack_from("<HH", head, 26))


# ---- reading


def _index_batches(run_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(package, start, length, records): range reads that cover all indexed records."""
        for b in batches:
            for uri in b.column(0).to_pylist():
                fs, path = open_fs(uri)
                spans = []
                with fs.open_input_file(path) as f:
                    members = directory(f, f.size(), uri)
                    data = {posixpath.basename(m.name): data_start(f, m, uri) for m in members if m.name.startswith("archive/") and not m.name.endswith("/")}
                    for m in members:
                        if not m.name.startswith("indexes/") or m.name.endswith("/"):
                            continue
                        f.seek(data_start(f, m, uri))
                        raw = f.read(m.size)
                        for line in (gzip.decompress(raw) if m.name.endswith(".gz") else raw).splitlines():
                            if b"{" in line:
                                x = json.loads(line[line.index(b"{") :])
                                if x["filename"] not in data:
                                    raise ValueError(f"{uri}: the index names {x['filename']}, which isn't there")
                                spans.append((data[x["filename"]] + int(x["offset"]), int(x["length"])))
                spans.sort()
                runs: list[list[int]] = []
                for at, n in spans:
                    if runs and runs[-1][0] + runs[-1][1] == at and runs[-1][1] + n <= run_bytes:
                        runs[-1][1] += n
                        runs[-1][2] += 1
                    else:
                        runs.append([at, n, 1])
                cols = list(zip(*runs)) if runs else [(), (), ()]
                yield pa.RecordBatch.from_arrays([pa.array([uri] * len(runs), pa.string()), *[pa.array(c, pa.int64()) for c in cols]], names=["package", "start", "length", "records"])

    return run


def records_in(raw: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record in consecutive gzip members."""
    while raw:
        z = zlib.decompressobj(31)
        data = z.decompress(raw)
        if not z.eof:
            raise ValueError("a record is cut short")
        raw = z.unused_data
        head, _, rest = data.partition(b"\r\n\r\n")
        lines = head.decode().split("\r\n")
        headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        n = int(headers["content-length"])
        if len(rest) < n:
            raise ValueError("a record is cut short")
        yield headers, rest[:n]


def _fetch_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["page_id", "url", "html", "package"]
    opened, fs, path = None, None, None
    for b in batches:
        for uri, start, length in zip(*[b.column(i).to_pylist() for i in range(3)]):
            if uri != opened:
                (fs, path), opened = open_fs(uri), uri
            with fs.open_input_file(path) as f:
                f.seek(start)
                raw = f.read(length)
            rows = []
            try:
                for h, block in records_in(raw):
                    if h.get("warc-type") != "response":
                        continue
                    _, _, body = block.partition(b"\r\n\r\n")
                    page = h.get("x-page-id")
                    rows.append((int(page) if page else None, h.get("warc-target-uri"), None if h.get("x-no-payload") else body.decode("utf-8", "replace"), uri))
            except (ValueError, zlib.error) as e:
                raise ValueError(f"{uri}, bytes {start} to {start + length}: {e}") from e
            cols = list(zip(*rows)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), *[pa.array(c, pa.string()) for c in cols[1:]]], names=names)


def packages(folder: str) -> list[str]:
    """URIs of the packages in a folder; the part before the path is the folder's own."""
    fs, path = open_fs(folder)
    found = fs.get_file_info(pafs.FileSelector(path, recursive=True, allow_not_found=True))
    base = folder[: len(folder) - len(path)] if folder.endswith(path) else folder.split("://")[0] + "://"
    return sorted(base + x.path for x in found if x.is_file and x.path.endswith((".wacz", ".zip")))


def read_packages(spark: SparkSession, uris: list[str], run_bytes=RUN_BYTES) -> DataFrame:
    """(page_id, url, html, package): the response records of all packages."""
    listed = spark.createDataFrame([(u,) for u in uris], "uri string").repartition(max(1, min(len(uris), 10_000)))
    runs = listed.mapInArrow(_index_batches(run_bytes), "package string, start long, length long, records long")
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    spread = runs.repartition(tasks, F.xxhash64("package", "start"))
    return spread.mapInArrow(_fetch_batches, "page_id long, url string, html string, package string")


# ---- writing


def warc_record(page_id: int | None, url: str | None, html: str | None) -> bytes:
    body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n" + (html or "").encode("utf-8", "replace")
    head = ["WARC/1.1", "WARC-Type: response", f"WARC-Record-ID: <urn:uuid:{uuid4()}>", "WARC-Date: 2020-01-01T00:00:00Z"]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(c if c.isprintable() else "%" + c.encode().hex().upper() for c in url))
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if html is None:
        head.append("X-No-Payload: 1")
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return gzip.compress("\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n", 3, mtime=0)


def sort_key(url: str) -> str:
    """A URL with its host reversed, as indexes sort it."""
    u = urlsplit(url)
    return ",".join(reversed((u.hostname or "").split("."))) + ")" + (u.path or "/") + (f"?{u.query}" if u.query else "")


def write_package(out, rows: Iterator[tuple]) -> int:
    """Writes one package to an open binary stream; out needn't be seekable."""
    with zipfile.ZipFile(out, "w", zipfile.ZIP_STORED, allowZip64=True) as z:
        index, at = [], 0
        with z.open("archive/data.warc.gz", "w", force_zip64=True) as m:
            for page_id, url, html in rows:
                raw = warc_record(page_id, url, html)
                m.write(raw)
                entry = {"url": url or "", "mime": "text/html", "filename": "data.warc.gz", "offset": str(at), "length": str(len(raw))}
                index.append(f"{sort_key(url or '')} {STAMP} {json.dumps(entry)}\n")
                at += len(raw)
        z.writestr("indexes/index.cdxj", "".join(sorted(index)))
        z.writestr("datapackage.json", json.dumps({"profile": "data-package", "resources": [{"path": "archive/data.warc.gz", "bytes": at}, {"path": "indexes/index.cdxj"}]}))
    return len(index)


def _write_batches(folder: str, package_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        fs, path = open_fs(folder)
        rows = (r for b in batches for r in zip(*[b.column(i).to_pylist() for i in range(3)]))
        nr, ahead = 0, next(rows, None)
        while ahead is not None:
            name = f"{path}/part-{TaskContext.get().partitionId():05d}-{nr:03d}.wacz"
            held = 0

            def some():
                nonlocal ahead, held
                while ahead is not None and held < package_bytes:
                    now, ahead = ahead, next(rows, None)
                    held += len(now[2] or "")
                    yield now

            temporary = f"{name}.{uuid4().hex}.tmp"
            with fs.open_output_stream(temporary) as out:
                n = write_package(out, some())
            fs.move(temporary, name)
            nr += 1
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64())], names=["package", "records"])

    return run


def write_packages(pages: DataFrame, folder: str, page_id="page_id", url="url", html="html", package_bytes=PACKAGE_BYTES) -> int:
    """Writes pages as packages into a folder, several a task; returns how many records there are."""
    fs, path = open_fs(folder)
    fs.create_dir(path, recursive=True)
    three = pages.select(F.col(f"`{page_id}`").cast("long"), F.col(f"`{url}`").cast("string"), F.col(f"`{html}`").cast("string"))
    return three.mapInArrow(_write_batches(folder, package_bytes), "package string, records long").agg(F.sum("records")).first()[0] or 0


def in_memory(rows: list[tuple]) -> bytes:
    """One package as bytes."""
    out = io.BytesIO()
    write_package(out, iter(rows))
    return out.getvalue()


def query(spark, sf_dir: str) -> DataFrame:
    """Packs the whole table of pages, then reads it back by range reads."""
    folder = f"{shared_dir(spark)}/packages-{uuid4().hex}"
    write_packages(load(spark, sf_dir, "pages"), folder)
    return read_packages(spark, packages(folder)).drop("package")


SQL = "select page_id, url, html from pages"
