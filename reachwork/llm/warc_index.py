"""WARC archives with a two-level capture index.

``write_archives`` writes each partition of the pages as one archive of gzip members (a
record each), equal payloads once as ``response`` and otherwise as ``revisit`` records.
``build_index`` sorts the captures by reversed-host URL key and page into compressed blocks of
lines, a range of keys a partition, and keeps a sparse directory: first and last key of each
block.  ``lookup_all`` answers a table of (url, page) requests: each goes to its range of keys
(a binary search over one key a partition), finds its block by a binary search in that range's
directory and its lines by one in the block.  ``fetch`` reads the byte ranges, in the order of
the files.  ``Directory.lookup`` is the same for one url.  ``read_back`` reads everything that
the index lists.  ``check_revisits`` finds the response that each revisit refers to and
compares size and digest with the payload that was read there.

Files are written with pyarrow's file systems below the session's shared folder, so any
executor can read what another wrote.  A task writes to a name of its own attempt and the
staged manifest lists only finished files: a lost or repeated task leaves an unlisted file
at worst.

Defined results: a null html is an empty payload; a null url is an empty target;
payloads below ``least`` bytes are always responses; rows that repeat a ``page_id`` are
records of their own (the response of a group is the row with the largest page_id, and of
those the one with the largest url; rows that repeat it entirely are responses too); rows without ``page_id`` are written with an empty id and
read back as null; an empty table gives no archive; extra columns are ignored.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import uuid
import zlib

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachwork.llm.common import fresh_path, lean, stage

#: Smaller payloads are stored every time.
LEAST_BYTES = 1000
#: Captures in a compressed block of the index.
BLOCK_LINES = 3000
# Fixed value: all records carry one date, so that archives are the same in every run.
DATE = "2024-01-01T00:00:00Z"


def url_key(url: str) -> str:
    """Reversed-host key: ``http://www.a.example.org:80/x?q#f`` is ``org,example,a)/x?q``."""
    m = re.match(r"(?:[A-Za-z][A-Za-z0-9+.\-]*:)?(?://)?(?:[^/?#@]*@)?([^/?#:]*)(?::(\d+))?([^#]*)", url or "")
    host, port, rest = m.group(1).lower(), m.group(2), m.group(3)
    host = re.sub(r"^www\d*\.", "", host)
    port = "" if port in (None, "80", "443") else ":" + port
    return ",".join(reversed(host.split("."))) + port + ")" + (rest or "/")


def _one_line(url: str) -> str:
    return re.sub(r"[\r\n]", lambda m: "%%%02X" % ord(m.group()), url)


def record(kind: str, page_id: str, url: str, payload: bytes | None, digest: str, size: int, refers_to: str = "", refers_url: str = "") -> bytes:
    """One uncompressed WARC/1.1 record; a revisit has headers of the response but no payload."""
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % size
    block += payload or b""
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{page_id}>", f"WARC-Date: {DATE}",
        "WARC-Target-URI: " + _one_line(url), f"WARC-Payload-Digest: sha1:{digest}",
        "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if kind == "revisit":
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Refers-To-Target-URI: " + _one_line(refers_url)]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Headers, HTTP headers and payload of a record."""
    head, rest = raw.split(b"\r\n\r\n", 1)
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    headers = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
    block = rest[: int(headers["Content-Length"])]
    http, payload = block.split(b"\r\n\r\n", 1)
    own = re.search(rb"\r\nContent-Length: (\d+)", http)
    return {"headers": headers, "payload": payload, "http_length": int(own.group(1)) if own else len(payload)}


def _gz(raw: bytes) -> bytes:
    z = zlib.compressobj(6, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def _un_gz(raw: bytes) -> bytes:
    return zlib.decompress(raw, 31)


def _open(path: str):
    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


def planned(pages: DataFrame, least: int = LEAST_BYTES) -> DataFrame:
    """``pages`` with ``digest``, ``size`` and, for a revisit, ``refers_to`` and ``refers_url``.

    Groups are found from (digest, page_id) alone, pre-aggregated before the shuffle; html
    moves at most once, to meet the groups of two or more.  A digest of very many copies is
    split by the adaptive skew join, as the groups' side has one row for it."""
    html = F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary")
    rows = pages.select(
        "page_id", F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), html.alias("payload"),
        F.sha1(html).alias("digest"), F.octet_length(html).cast("long").alias("size"),
    )
    big = rows.where(F.col("size") >= least).select("page_id", "url", "digest", "size")
    best = (
        big.groupBy("digest", "size").agg(F.max(F.struct("page_id", "url")).alias("best"), F.count("*").alias("n"))
        .where("n > 1").select("digest", "size", F.col("best.page_id").alias("top"), F.col("best.url").alias("refers_url"))
    )
    return rows.join(best, ["digest", "size"], "left")


def write_archives(pages: DataFrame, root: str, least: int = LEAST_BYTES) -> DataFrame:
    """Write archives below ``root``; staged captures: ``url_key, page_id, kind, file, start, length``."""
    out = planned(pages, least).mapInArrow(lean(_write_batches(root)), "url_key string, page_id long, kind string, file string, start long, length long, digest string")
    return stage(out, "warc-captures")


def _write_batches(root: str):
    def run(batches):
        fs, base = _open(root)
        fs.create_dir(base, recursive=True)
        name, out, at = f"{uuid.uuid4().hex}.warc.gz", None, 0
        fields = ["url_key", "page_id", "kind", "file", "start", "length", "digest"]
        for batch in batches:
            got = {f: [] for f in fields}
            for row in batch.to_pylist():
                if out is None:
                    out = fs.open_output_stream(f"{base}/{name}", compression=None)
                top = row["top"]
                again = top is not None and (row["page_id"] != top or row["url"] != row["refers_url"])
                pid = "" if row["page_id"] is None else str(row["page_id"])
                kind = "revisit" if again else "response"
                raw = _gz(record(kind, pid, row["url"], None if again else row["payload"], row["digest"], row["size"], str(top), row["refers_url"] or ""))
                out.write(raw)
                for f, v in zip(fields, (url_key(row["url"]), row["page_id"], kind, name, at, len(raw), row["digest"])):
                    got[f].append(v)
                at += len(raw)
            yield pa.RecordBatch.from_arrays([pa.array(got[f], pa.int64() if f in ("page_id", "start", "length") else pa.string()) for f in fields], fields)
        if out is not None:
            out.close()

    return run


def _escape(key: str) -> str:
    return key.replace("%", "%25").replace(" ", "%20").replace("\t", "%09").replace("\n", "%0A").replace("\r", "%0D")


def _unescape(key: str) -> str:
    return re.sub("%([0-9A-F]{2})", lambda m: chr(int(m.group(1), 16)) if m.group(1) in ("25", "20", "09", "0A", "0D") else m.group(), key)


#: Columns of the index: a row a block, in the order of ``part`` and ``block``.
INDEX = "part int, block int, first_key string, first_page long, last_key string, last_page long, lines int, data binary"
INDEX_TYPES = (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int32(), pa.binary())


def build_index(captures: DataFrame, block_lines: int = BLOCK_LINES) -> DataFrame:
    """Compressed blocks of captures, sorted by key and page.

    A range sort deals keys (with page_id, so that a hot key splits) to partitions; each
    partition is cut into blocks.  ``part`` orders partitions, ``block`` orders inside one."""
    n = max(1, int(captures.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ranged = captures.repartitionByRange(n, "url_key", "page_id").sortWithinPartitions("url_key", "page_id", "file", "start")
    return stage(ranged.withColumn("part", F.spark_partition_id()).mapInArrow(lean(_block_batches(block_lines)), INDEX), "warc-index")


def _block_batches(block_lines: int):
    def pack(part, number, keys, lines):
        row = (part, number, *keys[0], *keys[-1], len(lines), _gz("\n".join(lines).encode()))
        return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, INDEX_TYPES)], [c.split()[0] for c in INDEX.split(", ")])

    def run(batches):
        keys, lines, number, part = [], [], 0, 0
        for batch in batches:
            for r in batch.to_pylist():
                part = r["part"]
                keys.append((r["url_key"], r["page_id"]))
                lines.append(" ".join((_escape(r["url_key"]), "-" if r["page_id"] is None else str(r["page_id"]), r["kind"], r["file"], str(r["start"]), str(r["length"]), r["digest"])))
                if len(lines) >= block_lines:
                    yield pack(part, number, keys, lines)
                    keys, lines, number = [], [], number + 1
        if lines:
            yield pack(part, number, keys, lines)

    return run


def _place(key: str, page: int | None) -> tuple:
    """Sort key of a capture, as Spark sorts them: null pages first."""
    return key, page is not None, page or 0


def _url_keys(batches):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array([url_key(u) for u in batch.column("url").to_pylist()], pa.string()), batch.column("page_id")], ["url_key", "page_id"])


def lookup_all(index: DataFrame, requests: DataFrame) -> DataFrame:
    """``file, start, length`` of every capture of the (url, page_id) pairs in ``requests``.

    The driver holds one key for each partition of the index; a task holds the directory and
    the compressed blocks of one range of keys."""
    wanted = requests.select(F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), "page_id").mapInArrow(lean(_url_keys), "url_key string, page_id long").distinct()
    heads = sorted((r["part"], _place(r["first_key"], r["first_page"])) for r in index.where("block = 0").select("part", "first_key", "first_page").collect())  # a row a partition
    if not heads:
        return requests.sparkSession.createDataFrame([], "file string, start long, length long")
    routed = wanted.mapInArrow(lean(_route_batches(heads)), "part int, url_key string, page_id long")
    blocks = index.select("part", F.col("block"), "first_key", "first_page", "last_key", "last_page", "data")
    none = lambda kind: F.lit(None).cast(kind)
    asked = routed.select(
        "part", none("int").alias("block"), F.col("url_key").alias("first_key"), F.col("page_id").alias("first_page"), none("string").alias("last_key"), none("long").alias("last_page"), none("binary").alias("data"),
    )
    near = blocks.unionByName(asked).repartition(len(heads), "part").sortWithinPartitions("part", F.col("block").asc_nulls_last(), "first_key", "first_page")
    return near.mapInArrow(lean(_lookup_batches), "file string, start long, length long")


def _route_batches(heads: list[tuple]):
    """Each request to the last partition that begins at or before it."""
    parts, first = [h[0] for h in heads], [h[1] for h in heads]

    def run(batches):
        for batch in batches:
            at = [max(0, bisect.bisect_right(first, _place(k, p)) - 1) for k, p in zip(batch.column("url_key").to_pylist(), batch.column("page_id").to_pylist())]
            yield pa.RecordBatch.from_arrays([pa.array([parts[i] for i in at], pa.int32()), batch.column("url_key"), batch.column("page_id")], ["part", "url_key", "page_id"])

    return run


class _Range:
    """Directory and blocks of one range of keys; the block read last stays open."""

    def __init__(self, part: int):
        self.part, self.first, self.last, self.data = part, [], [], []
        self.open_block, self.places, self.lines = -1, [], []

    def find(self, place: tuple) -> list[list[str]]:
        """Lines of a capture: binary search in the directory, then in the block or blocks."""
        out, at = [], bisect.bisect_left(self.last, place)
        while at < len(self.first) and self.first[at] <= place:
            if self.open_block != at:
                self.lines = [x.split(" ") for x in _un_gz(self.data[at]).decode().split("\n")]
                self.places = [_place(_unescape(x[0]), None if x[1] == "-" else int(x[1])) for x in self.lines]
                self.open_block = at
            out += self.lines[bisect.bisect_left(self.places, place) : bisect.bisect_right(self.places, place)]
            at += 1
        return out


def _lookup_batches(batches):
    now = None
    for batch in batches:
        file, start, length = [], [], []
        for part, block, key, page, last_key, last_page, data in zip(*(batch.column(c).to_pylist() for c in ("part", "block", "first_key", "first_page", "last_key", "last_page", "data"))):
            if now is None or now.part != part:
                now = _Range(part)
            if block is not None:
                now.first.append(_place(key, page))
                now.last.append(_place(last_key, last_page))
                now.data.append(data)
                continue
            for x in now.find(_place(key, page)):
                file.append(x[3])
                start.append(int(x[4]))
                length.append(int(x[5]))
        yield pa.RecordBatch.from_arrays([pa.array(file, pa.string()), pa.array(start, pa.int64()), pa.array(length, pa.int64())], ["file", "start", "length"])


def _entries(batches):
    for batch in batches:
        for data in batch.column("data").to_pylist():
            rows = [x.split(" ") for x in _un_gz(data).decode().split("\n")]
            yield pa.RecordBatch.from_arrays(
                [pa.array([r[3] for r in rows]), pa.array([int(r[4]) for r in rows], pa.int64()), pa.array([int(r[5]) for r in rows], pa.int64())], ["file", "start", "length"]
            )


RECORDS = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, refers_url string"


def fetch(entries: DataFrame, root: str) -> DataFrame:
    """Records at ``file, start, length``, read by byte range: ``page_id, url, record_type,
    payload_bytes, payload_digest, refers_to, refers_url``.

    Digest and size of a response are computed from its payload and compared with its headers; a
    revisit has no payload and brings both in its headers (see ``check_revisits``)."""
    # ranges of a file stay together and in order; a file is one partition's output
    near = entries.repartition("file").sortWithinPartitions("file", "start")
    return near.mapInArrow(lean(_read_batches(root)), RECORDS)


def read_back(index: DataFrame, root: str) -> DataFrame:
    """Every capture that the index lists, in the order of the files, without searching."""
    return fetch(index.select("data").mapInArrow(lean(_entries), "file string, start long, length long"), root)


def check_revisits(records: DataFrame) -> DataFrame:
    """``records``, staged, after every revisit's response has been found among them, with the
    digest and size that the revisit states; an error names revisits without one.

    References are pre-aggregated, so a response with very many revisits is one row."""
    records = stage(records, "warc-records")
    stated = records.where("record_type = 'revisit'").select(F.col("refers_to").alias("page_id"), F.col("refers_url").alias("url"), "payload_digest", "payload_bytes").distinct()
    held = records.where("record_type = 'response'").select("page_id", "url", "payload_digest", "payload_bytes")
    if lost := stated.join(held, ["page_id", "url", "payload_digest", "payload_bytes"], "left_anti").limit(5).collect():
        raise ValueError(f"no response for revisits of {[r['page_id'] for r in lost]}")
    return records


def _number(x: str):
    m = re.fullmatch(r"<urn:page:(-?\d+)>", x)
    return int(m.group(1)) if m else None


def _read_batches(root: str):
    def run(batches):
        fs, base = _open(root)
        name, f = None, None
        for batch in batches:
            out = {c.split()[0]: [] for c in RECORDS.split(", ")}
            for file, start, length in zip(*(batch.column(c).to_pylist() for c in ("file", "start", "length"))):
                if file != name:
                    if f is not None:
                        f.close()
                    name, f = file, fs.open_input_file(f"{base}/{file}")
                r = parse_record(_un_gz(f.read_at(length, start)))
                h = r["headers"]
                revisit = h["WARC-Type"] == "revisit"
                digest = h["WARC-Payload-Digest"].removeprefix("sha1:") if revisit else hashlib.sha1(r["payload"]).hexdigest()
                if digest != h["WARC-Payload-Digest"].removeprefix("sha1:"):
                    raise ValueError(f"payload of {h['WARC-Record-ID']} does not match its digest")
                for k, v in zip(out, (_number(h["WARC-Record-ID"]), h["WARC-Target-URI"], h["WARC-Type"], r["http_length"] if revisit else len(r["payload"]), digest, _number(h["WARC-Refers-To"]) if revisit else None, h["WARC-Refers-To-Target-URI"] if revisit else None)):
                    out[k].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.string() if k in ("url", "record_type", "payload_digest", "refers_url") else pa.int64()) for k, v in out.items()], list(out))
        if f is not None:
            f.close()

    return run


class Directory:
    """The sparse first level for single lookups: first and last key of each block, in memory."""

    def __init__(self, index: DataFrame, root: str):
        self.index, self.root = index, root
        self.rows = [tuple(r) for r in index.select("first_key", "last_key", "part", "block").orderBy("part", "block").collect()]
        self.last = [r[1] for r in self.rows]

    def lookup(self, url: str) -> list[dict]:
        """Records captured for ``url``: binary search, one block or the few that share the key, range reads."""
        key = url_key(url)
        at, out = bisect.bisect_left(self.last, key), []
        fs, base = _open(self.root)
        while at < len(self.rows) and self.rows[at][0] <= key:
            _, _, part, block = self.rows[at]
            data = self.index.where((F.col("part") == part) & (F.col("block") == block)).select("data").first()["data"]
            lines = _un_gz(bytes(data)).decode().split("\n")
            keys = [_unescape(x.split(" ", 1)[0]) for x in lines]
            for x in lines[bisect.bisect_left(keys, key) : bisect.bisect_right(keys, key)]:
                _, page_id, kind, file, start, length, digest = x.split(" ")
                with fs.open_input_file(f"{base}/{file}") as f:
                    raw = _un_gz(f.read_at(int(length), int(start)))
                out.append({"page_id": None if page_id == "-" else int(page_id), "kind": kind, "digest": digest} | parse_record(raw))
            at += 1
        return out


def archive(pages: DataFrame, root: str | None = None, least: int = LEAST_BYTES) -> tuple[DataFrame, DataFrame, str]:
    """(captures, index, folder of the archives)."""
    root = root or fresh_path(pages.sparkSession, "warc")
    captures = write_archives(pages, root, least)
    return captures, build_index(captures), root
