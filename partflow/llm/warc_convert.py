r"""Legacy archive converter: ARC files of both versions to WARC files with synthesised identifiers and digests.

An ARC record is a space-separated header line, a declared number of bytes and a line feed. A version block at the
start of a file says which header fields follow: version 1 has address, IP, date, type and length; version 2 adds
result code, checksum, location, offset and file name before the length. Records are found by their declared lengths
alone, so a payload may hold anything. A converted record gets a WARC-Record-ID derived from its archive and offset
(a file name is new in each run), a WARC-Date from the 14-digit ARC date, a WARC-Type, and block and payload digests; of records with
equal payloads one is the response, the others are revisits that refer to it and carry no payload.

Archives are gzip files with a member for each record, at most ARCHIVE_BYTES of records long unless one record is
longer, written and read as streams. A task writes under a name of its own and names the finished file in its output,
so the file of a lost or repeated task is never read.

Defined results. A null html is an empty payload. A null url is written as ``-``. Rows with a null page_id, and rows
that repeat a page_id, are records of their own; a revisit then refers to the largest page_id of its group, and of
records that share it the first by place (archive, offset) is the response. An empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
import io
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import quote

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partflow.llm.common import Workspace, table

ARCHIVE_BYTES = 64 << 20
CHUNK = 1 << 20
# The header fields of the two ARC versions, as their version blocks list them.
ARC_FIELDS = {
    1: "URL IP-address Archive-date Content-type Archive-length",
    2: "URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length",
}
ROW_HEADER = b"X-Page-Id: "
RECORD_SCHEMA = "archive string, place long, page_id long, payload_bytes long, payload_digest string"
RESULT_SCHEMA = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, warc_date string"


def digest(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def storage(folder: str):
    """The file system of a shared folder, and the folder's path in it."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(folder)


class MemberWriter:
    """A gzip file with a member for each record."""

    def __init__(self, folder: str, name: str) -> None:
        files, at = storage(folder)
        files.create_dir(at, recursive=True)
        self.name, self.out, self.bytes, self.count = name, files.open_output_stream(f"{at}/{name}"), 0, 0

    def add(self, record: bytes) -> None:
        packer = zlib.compressobj(1, zlib.DEFLATED, 31)
        self.out.write(packer.compress(record) + packer.flush())
        self.bytes += len(record)
        self.count += 1

    def close(self) -> None:
        self.out.close()


class MemberReader(io.RawIOBase):
    """The bytes of a gzip file of many members, as a stream."""

    def __init__(self, folder: str, name: str) -> None:
        files, at = storage(folder)
        self.source, self.left, self.unpack = files.open_input_stream(f"{at}/{name}"), b"", None

    def readable(self) -> bool:
        return True

    def readinto(self, into) -> int:
        while True:
            if self.unpack is None:
                self.left = self.left or self.source.read(CHUNK)
                if not self.left:
                    return 0
                self.unpack = zlib.decompressobj(31)
            got = self.unpack.decompress(self.left or self.source.read(CHUNK), len(into))
            self.left = self.unpack.unconsumed_tail or self.unpack.unused_data
            if self.unpack.eof:
                self.unpack = None
            if got:
                into[: len(got)] = got
                return len(got)


def stream(folder: str, name: str) -> io.BufferedReader:
    return io.BufferedReader(MemberReader(folder, name), CHUNK)


# ---------------------------------------------------------------- ARC


def arc_version_block(version: int, name: str) -> bytes:
    body = f"{version} 0 partflow\n{ARC_FIELDS[version]}\n".encode()
    tail = f"text/plain {len(body)}\n" if version == 1 else f"text/plain 200 - - 0 {name} {len(body)}\n"
    return f"filedesc://{name} 0.0.0.0 19960101000000 {tail}".encode() + body + b"\n"


def arc_record(version: int, name: str, offset: int, url: str | None, date: str, mime: str, block: bytes) -> bytes:
    head = [quote(url or "-", safe="%:/?#[]@!$&'()*+,;=-._~"), "0.0.0.0", date, mime]
    if version == 2:
        head += ["200", digest(block), "-", str(offset), name]
    return " ".join([*head, str(len(block))]).encode() + b"\n" + block + b"\n"


def read_arc(file: io.BufferedReader) -> Iterator[tuple[int, dict[str, str], bytes]]:
    """(offset in the unpacked file, header fields, block) of each record; the version block comes first and tells the fields."""
    fields, at = None, 0
    while line := file.readline():
        if not line.strip():
            at += len(line)
            continue
        parts = line.decode("utf-8", "replace").rstrip("\r\n").split(" ")
        length = int(parts[-1])
        block = file.read(length)
        if len(block) != length:
            raise ValueError("an archive ends inside a record")
        if fields is None:
            version = int(block.split(b" ", 1)[0])
            fields = ARC_FIELDS[version].split(" ")
        else:
            if len(parts) != len(fields):
                raise ValueError(f"{len(parts)} header fields; this version has {len(fields)}")
            yield at, dict(zip(fields, parts, strict=True)), block
        at += len(line) + length


def payload_of(block: bytes) -> tuple[bytes, bytes]:
    """Header block and entity of an HTTP response."""
    head, _, body = block.partition(b"\r\n\r\n")
    return head, body


def row_id(head: bytes) -> int | None:
    for line in head.split(b"\r\n"):
        if line.startswith(ROW_HEADER):
            value = line[len(ROW_HEADER) :]
            return int(value) if value else None
    return None


def write_arcs(pages: DataFrame, folder: str) -> DataFrame:
    """Legacy archives of ``pages`` (page_id, url, html), of version 1 and 2 by turns; a row (archive) for each."""

    def write(frames: Iterator) -> Iterator:
        import pandas as pd

        out, made = None, 0
        for frame in frames:
            for page, url, html in zip(frame["page_id"].array, frame["url"].array, frame["html"].array, strict=True):
                if out is None or out.bytes >= ARCHIVE_BYTES:
                    if out:
                        out.close()
                        yield pd.DataFrame({"archive": [out.name]})
                    made += 1
                    version, name = 1 + made % 2, f"{uuid.uuid4().hex}.arc.gz"
                    out = MemberWriter(folder, name)
                    out.add(arc_version_block(version, name))
                page = None if page is None or page != page else int(page)
                body = (html or "").encode("utf-8", "surrogatepass")
                block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n" + ROW_HEADER + (b"" if page is None else str(page).encode()) + f"\r\nContent-Length: {len(body)}\r\n\r\n".encode() + body
                # The table has no capture time; the row number stands for seconds since the first archives.
                second = abs(page or 0) % 86_400
                date = f"19970101{second // 3600:02}{second // 60 % 60:02}{second % 60:02}"
                out.add(arc_record(version, name, out.bytes, url, date, "text/html", block))
        if out:
            out.close()
            yield pd.DataFrame({"archive": [out.name]})

    return pages.select(F.col("page_id").cast("string").alias("page_id"), F.col("url").cast("string").alias("url"), "html").mapInPandas(write, "archive string")


def arc_index(archives: DataFrame, folder: str) -> DataFrame:
    """RECORD_SCHEMA: the place, id and payload digest of every record."""

    def index(frames: Iterator) -> Iterator:
        import pandas as pd

        columns = [c.split()[0] for c in RECORD_SCHEMA.split(", ")]
        for frame in frames:
            for archive in frame["archive"]:
                rows = []
                for at, _, block in read_arc(stream(folder, archive)):
                    head, body = payload_of(block)
                    rows.append((archive, at, row_id(head), len(body), digest(body)))
                yield pd.DataFrame(rows, columns=columns).astype({"page_id": "Int64"})

    return archives.select("archive").mapInPandas(index, RECORD_SCHEMA)


def decisions(index: DataFrame) -> DataFrame:
    """archive and its revisits (place, refers_to, target archive and place), at most one entry for a record of it."""
    best = index.groupBy("payload_digest", "payload_bytes").agg(
        F.count("*").alias("n"),
        F.max(F.struct(F.col("page_id"), F.reverse(F.col("archive")).alias("back"), (-F.col("place")).alias("up"))).alias("best"),
    )
    many = best.where("n > 1").select("payload_digest", "payload_bytes", F.col("best.page_id").alias("refers_to"), F.reverse("best.back").alias("to_archive"), (-F.col("best.up")).alias("to_place"))
    revisits = index.join(many, ["payload_digest", "payload_bytes"]).where((F.col("archive") != F.col("to_archive")) | (F.col("place") != F.col("to_place")))
    return revisits.groupBy("archive").agg(F.collect_list(F.struct("place", "refers_to", "to_archive", "to_place")).alias("revisits"))


# ---------------------------------------------------------------- WARC


def record_id(archive: str, place: int) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{archive}#{place}')}>"


def warc_date(date: str) -> str:
    return f"{date[:4]}-{date[4:6]}-{date[6:8]}T{date[8:10]}:{date[10:12]}:{date[12:14]}Z"


def warc_record(kind: str, fields: dict[str, str], block: bytes) -> bytes:
    head = {"WARC-Type": kind, **fields, "WARC-Block-Digest": f"sha1:{digest(block)}", "Content-Type": "application/http; msgtype=response", "Content-Length": str(len(block))}
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items()).encode() + b"\r\n" + block + b"\r\n\r\n"


def read_warc(file: io.BufferedReader) -> Iterator[tuple[dict[str, str], bytes]]:
    while line := file.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError("not the start of a WARC record")
        fields = {}
        while (line := file.readline()).strip():
            name, _, value = line.decode().partition(":")
            fields[name] = value.strip()
        block = file.read(int(fields["Content-Length"]))
        if fields["WARC-Block-Digest"] != f"sha1:{digest(block)}":
            raise ValueError(f"a block differs from its digest: {fields['WARC-Record-ID']}")
        yield fields, block


def convert(archives: DataFrame, folder: str, out_folder: str) -> DataFrame:
    """Converts each archive; a row (archive) for each WARC file. ``archives``: archive and its revisits."""

    def run(frames: Iterator) -> Iterator:
        import pandas as pd

        for frame in frames:
            for archive, revisits in zip(frame["archive"], frame["revisits"], strict=True):
                refers = {} if revisits is None else {r["place"]: r for r in revisits}
                out = MemberWriter(out_folder, f"{archive.removesuffix('.arc.gz')}-{uuid.uuid4().hex}.warc.gz")
                for at, head, block in read_arc(stream(folder, archive)):
                    http, body = payload_of(block)
                    fields = {"WARC-Record-ID": record_id(archive, at), "WARC-Date": warc_date(head["Archive-date"]), "WARC-Target-URI": head["URL"], "WARC-IP-Address": head["IP-address"], "WARC-Payload-Digest": f"sha1:{digest(body)}"}
                    if to := refers.get(at):
                        refers_to = to["refers_to"]
                        fields |= {"WARC-Refers-To": record_id(to["to_archive"], to["to_place"]), "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "X-Refers-To-Page": "" if refers_to is None or refers_to != refers_to else str(int(refers_to))}
                        block = http + b"\r\n\r\n"
                    out.add(warc_record("revisit" if to else "response", fields, block))
                out.close()
                yield pd.DataFrame({"archive": [out.name]})

    return archives.mapInPandas(run, "archive string")


def read_back(archives: DataFrame, folder: str) -> DataFrame:
    """RESULT_SCHEMA from the WARC files. A revisit's payload size is that of its HTTP header, as its block has none."""

    def read(frames: Iterator) -> Iterator:
        import pandas as pd

        columns = [c.split()[0] for c in RESULT_SCHEMA.split(", ")]
        for frame in frames:
            for archive in frame["archive"]:
                rows = []
                for fields, block in read_warc(stream(folder, archive)):
                    head, body = payload_of(block)
                    declared = int(head.rpartition(b"Content-Length: ")[2].split(b"\r\n")[0])
                    kind, of = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha1:")
                    if kind == "response" and (len(body) != declared or digest(body) != of):
                        raise ValueError(f"a payload differs from its digest: {fields['WARC-Record-ID']}")
                    to = fields.get("X-Refers-To-Page")
                    rows.append((row_id(head), declared, of, kind, int(to) if to else None, fields["WARC-Record-ID"], fields["WARC-Date"]))
                yield pd.DataFrame(rows, columns=columns).astype({"page_id": "Int64", "refers_to": "Int64"})

    return archives.mapInPandas(read, RESULT_SCHEMA)


def spread(archives: DataFrame) -> DataFrame:
    """The rows (archive, ...) dealt one to a partition: their bytes are names, so sizes would put all into one task."""
    return archives.repartitionByRange(max(1, archives.select("archive").count()), "archive")


def op1_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "op1")
    arcs = ws.keep(write_arcs(table(spark, sf_dir, "pages"), ws.path("arc")), "arcs", compact=True)
    index = ws.keep(arc_index(spread(arcs), ws.path("arc")), "index", merge=True)
    todo = ws.keep(arcs.join(decisions(index), "archive", "left"), "todo", merge=True)
    warcs = ws.keep(convert(spread(todo), ws.path("arc"), ws.path("warc")), "warcs", merge=True)
    return read_back(spread(warcs), ws.path("warc"))
