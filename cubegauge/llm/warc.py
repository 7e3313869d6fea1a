"""WARC archives: a writer with revisit records and a reader that salvages what damaged archives still hold.

The reader checks every gzip member and record (lengths, digests). Where a check fails it looks for the next member
magic or version line from which a record reads soundly, goes on there, and logs the bytes in between as a gap. Inside
a member the search goes on at the next version line of the decompressed bytes, those before a member's damage too.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import joined_with_lookup, map_arrow, read_table, staged, utf8

#: Fixed values of the format.
VERSION = b"WARC/1.1"
MAGIC = b"\x1f\x8b\x08"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
ARCHIVE_BYTES = 8 << 20
NS = "urn:page:"

ARCHIVE = "archive string, content binary"
RECORD = "archive string, offset long, length long, record_type string, record_id string, uri string, payload_digest string, refers_to string, payload_bytes long, payload binary, problem string"


def payload_digest(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_bytes(kind: str, record_id: str, uri: str | None, payload: bytes, size: int, digest: str, refers_to: str | None) -> bytes:
    """One record. A revisit has an empty block and keeps size and digest of the payload it stands for."""
    block = payload if kind == "response" else b""
    head = [
        ("WARC-Type", kind), ("WARC-Record-ID", f"<{record_id}>"), ("WARC-Date", "1970-01-01T00:00:00Z"),
        ("WARC-Target-URI", (uri or "").replace("\r", "%0D").replace("\n", "%0A")), ("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Block-Digest", f"sha1:{payload_digest(block)}"),
        ("X-Payload-Length", str(size)), ("Content-Type", "text/html"), ("Content-Length", str(len(block))),
    ]
    if kind == "revisit":
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", f"<{refers_to}>")]
    lines = b"".join(f"{k}: {v}\r\n".encode() for k, v in head)
    return VERSION + b"\r\n" + lines + b"\r\n" + block + b"\r\n\r\n"


def member(data: bytes, level: int = 3) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


#: Block digests of other algorithms are not checked.
_WITH_PAYLOAD = ("response", "resource")
ALGORITHMS = {"md5", "sha1", "sha224", "sha256", "sha384", "sha512"}


def digest_differs(labelled: str, block: bytes) -> bool:
    """Whether a digest of a known algorithm, in base 32 or hexadecimal digits, is not the block's."""
    name, _, value = labelled.strip().partition(":")
    name, value = name.lower().replace("-", ""), value.strip()
    if name not in ALGORITHMS:
        return False
    raw = hashlib.new(name, block).digest()
    return value.lower() != raw.hex() and value.upper().rstrip("=") != base64.b32encode(raw).decode().rstrip("=")


class Headers(dict):
    """Header values by name, whose case does not matter."""

    def __getitem__(self, name: str) -> str:
        return super().__getitem__(name.lower())

    def __setitem__(self, name: str, value: str) -> None:
        super().__setitem__(name.lower(), value)

    def __contains__(self, name: object) -> bool:
        return super().__contains__(str(name).lower())

    def get(self, name: str, default=None):
        return super().get(name.lower(), default)


def parse_record(data: bytes, at: int) -> tuple[Headers, bytes, int]:
    """Headers, block and end of the record at ``at``; ValueError if any check fails."""
    if data[at : at + 5] != b"WARC/":
        raise ValueError("no version line")
    stop = data.find(b"\r\n\r\n", at)
    if stop < 0:
        raise ValueError("headers without end")
    head = Headers()
    try:
        name = None
        for line in data[at:stop].decode().split("\r\n")[1:]:
            if line[:1] in (" ", "\t") and name:  # goes on from the line before
                head[name] += " " + line.strip()
                continue
            name, colon, value = line.partition(":")
            name = name.strip()
            if not colon or not name:
                raise ValueError("no header")
            if name not in head:
                head[name] = value.strip()
        size = int(head["Content-Length"])
    except (UnicodeDecodeError, KeyError, ValueError) as why:
        raise ValueError("damaged headers") from why
    block = data[stop + 4 : stop + 4 + size]
    end = stop + 8 + size
    if size < 0 or len(block) < size or data[end - 4 : end] != b"\r\n\r\n":
        raise ValueError("block cut short")
    if (want := head.get("WARC-Block-Digest")) and digest_differs(want, block):
        raise ValueError("block digest differs")
    if head.get("WARC-Type") in _WITH_PAYLOAD and not head.get("WARC-Truncated") and (want := head.get("WARC-Payload-Digest")) and digest_differs(want, payload_of(head, block)):
        raise ValueError("payload digest differs")
    return head, block, end


def payload_of(head: Headers, block: bytes) -> bytes:
    """What the record stands for: of an HTTP message its body as sent, else the block."""
    if head.get("Content-Type", "").lower().replace(" ", "").startswith("application/http"):
        return block.partition(b"\r\n\r\n")[2]
    return block


def inflate(data: bytes, at: int) -> tuple[bytes, int, str | None]:
    """Decompressed bytes of the member at ``at``, its end, and what is wrong with it; damaged, all that came before."""
    view, z, parts, pos, step = memoryview(data), zlib.decompressobj(31), [], at, 65536
    while not z.eof:
        if pos >= len(data):
            return b"".join(parts), pos, "member cut short"
        chunk = view[pos : pos + step]
        try:
            parts.append(z.decompress(chunk))
        except zlib.error:
            if step == 1:
                return b"".join(parts), pos, "damaged member"
            # Again up to this chunk, and through it byte by byte.
            z, step = zlib.decompressobj(31), 1
            parts = [z.decompress(view[i : min(i + 65536, pos)]) for i in range(at, pos, 65536)]
            continue
        pos += len(chunk)
    return b"".join(parts), pos - len(z.unused_data), None


def records_inside(plain: bytes) -> Iterator[tuple[int, int, dict | None, bytes | None, str | None]]:
    """(start, end, headers, block, problem) of records and gaps in the decompressed bytes of a member."""
    at, gap, why = 0, None, ""
    while at < len(plain):
        try:
            head, block, end = parse_record(plain, at)
        except ValueError as bad:
            if gap is None:
                gap, why = at, str(bad)
            at = plain.find(b"WARC/1.", at + 1)
            if at < 0:
                break
            continue
        if gap is not None:
            yield gap, at, None, None, why
            gap = None
        yield at, end, head, block, None
        at = end
    if gap is not None:
        yield gap, len(plain), None, None, why


def salvage(data: bytes) -> Iterator[tuple[int, int, dict | None, bytes | None, str | None]]:
    """(offset, length, headers, block, problem) of each record; gaps have a problem and no headers.

    Records have offset and length of their member, as have gaps inside a member that holds sound records. Records
    from a damaged member have length 0, since its bytes are logged as a gap, and its problem: no check of the whole
    member stands behind them, only their own.
    """
    at, gap, why = 0, None, ""
    while at < len(data):
        rows: list = []
        problem = None
        if data[at : at + 3] == MAGIC:
            plain, end, problem = inflate(data, at)
            found = list(records_inside(plain))
            if problem:
                yield from ((at, 0, head, block, f"from a {problem}") for _, _, head, block, _ in found if head is not None)
            elif found and all(f[2] is None for f in found):
                problem = found[0][4]
            else:
                rows = [(at, end - at, head, block, bad and f"{bad}: bytes {a} to {b} inside the member") for a, b, head, block, bad in found]
        else:
            try:
                head, block, end = parse_record(data, at)
                rows = [(at, end - at, head, block, None)]
            except ValueError as bad:
                problem = str(bad)
        if problem:
            if gap is None:
                gap, why = at, problem
            marks = [x for x in (data.find(MAGIC, at + 1), data.find(b"WARC/1.", at + 1)) if x >= 0]
            at = min(marks, default=len(data))
            continue
        if gap is not None:
            yield gap, at - gap, None, None, why
            gap = None
        yield from rows
        at = end
    if gap is not None:
        yield gap, len(data) - gap, None, None, why


def _write(compress: bool):
    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        def out():
            body = b"".join(parts)
            return pa.RecordBatch.from_arrays([pa.array([f"{hashlib.sha1(body).hexdigest()}.warc" + ".gz" * compress]), pa.array([body], pa.binary())], names=["archive", "content"])

        parts, size = [], 0
        for b in batches:
            for name, uri, body, n, digest, kind, refers in zip(*(b.column(c).to_pylist() for c in ("name", "uri", "payload", "payload_bytes", "sha1", "record_type", "refers_to"))):
                digest = base64.b32encode(bytes.fromhex(digest)).decode()
                rec = record_bytes(kind, NS + name, uri, body or b"", n, digest, None if refers is None else NS + refers)
                parts.append(member(rec) if compress else rec)
                size += len(parts[-1])
                if size >= ARCHIVE_BYTES:
                    yield out()
                    parts, size = [], 0
        if parts:
            yield out()

    return run


def _number(text: str | None) -> int:
    """Records of a damaged member may have any headers."""
    return int(text) if text and text.isascii() and text.isdigit() and len(text) < 19 else 0


def _read(with_payload: bool):
    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        kinds = [pa.string(), pa.int64(), pa.int64(), *[pa.string()] * 5, pa.int64(), pa.binary(), pa.string()]
        names = [f.split()[0] for f in RECORD.split(", ")]
        for b in batches:
            for archive, content in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                rows, held = [], 0
                for at, n, head, block, problem in salvage(content or b""):
                    if head is None:
                        rows.append((archive, at, n, "gap", None, None, None, None, None, None, problem))
                    else:
                        bare = lambda k: head[k].strip("<>").removeprefix(NS) if k in head else None
                        kind, body = head.get("WARC-Type"), payload_of(head, block)
                        own = kind in _WITH_PAYLOAD
                        digest = payload_digest(body) if own else head.get("WARC-Payload-Digest", "").removeprefix("sha1:")
                        size = len(body) if own else _number(head.get("X-Payload-Length"))
                        rows.append((archive, at, n, kind, bare("WARC-Record-ID"), head.get("WARC-Target-URI"), digest, bare("WARC-Refers-To"), size, body if with_payload else None, problem))
                    held += len(block or b"")
                    if held > 4 << 20 or len(rows) >= 4096:
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)

    return run


def plan_records(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Add record type and target to pages: equal payloads of at least ``min_bytes`` are stored once.

    The page with the largest page_id is the response and the others revisit it; rows that repeat that page_id are
    responses too, and where all page_ids of a payload are null every row is. Null html is the empty payload.
    """
    own = pages.select("page_id", "url", utf8(F.coalesce("html", F.lit(""))).alias("payload"))
    own = own.select("*", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha1("payload").alias("sha1"))
    many = own.where(F.col("payload_bytes") >= min_bytes).groupBy("sha1").agg(F.max("page_id").alias("first_id"), F.count("*").alias("n"))
    many = staged(many.where("n > 1").drop("n"), "repeated-payloads")
    own = joined_with_lookup(own, many, ["sha1"], "left", 80)
    revisit = (F.col("payload_bytes") >= min_bytes) & F.col("first_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first_id"))
    return own.select("*", F.when(revisit, "revisit").otherwise("response").alias("record_type"), F.when(revisit, F.col("first_id")).alias("target_id"))


def write_archives(pages: DataFrame, min_bytes: int = 0, compress: bool = True) -> DataFrame:
    """``pages(page_id, url, html)`` as archives ``(archive, content)``: gzip members of one record each.

    Each task cuts its records into archives of bounded size, named by their content so that a task run again writes
    the same. Revisit records carry no payload.
    """
    plan = plan_records(pages, min_bytes)
    body = F.when(F.col("record_type") == "response", F.col("payload"))
    rows = plan.select(F.coalesce(F.col("page_id").cast("string"), F.lit("")).alias("name"), F.col("url").alias("uri"), body.alias("payload"), "payload_bytes", "sha1", "record_type", F.col("target_id").cast("string").alias("refers_to"))
    return map_arrow(rows, _write(compress), ARCHIVE)


def read_archives(archives: DataFrame, with_payload: bool = True) -> DataFrame:
    """Records and gaps of ``archives(archive, content)``; gaps have type ``gap`` and say what failed.

    Only records recovered from a damaged member have a problem too.
    Null or empty content has no records. For files in any store that Spark reads, pass
    ``spark.read.format("binaryFile").load(path).select("path", "content")``.
    """
    two = archives.select(F.col(archives.columns[0]).alias("archive"), F.col("content"))
    return map_arrow(two, _read(with_payload), RECORD)


def op10_warc_salvage(spark, sf_dir: str) -> DataFrame:
    stored = staged(write_archives(read_table(spark, sf_dir, "pages")), "warc")
    found = read_archives(stored, with_payload=False)
    # These archives were just written: a gap in them is a fault of the store, and no result may hide it.
    lost = F.raise_error(F.concat(F.lit("gap in "), "archive", F.lit(": "), "problem")).cast("boolean")
    found = found.where(F.when(F.col("problem").isNotNull(), lost).otherwise(F.lit(True)))
    page = F.col("record_id").cast("long")
    return found.select(F.when(F.col("record_id") != "", page).alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast("long").alias("refers_to"))


# Base32 of a digest in SQL: its 160 bits in fives.
OP10_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
d AS (SELECT page_id, octet_length(b)::BIGINT AS payload_bytes, sha1(b) AS h FROM p),
g AS (SELECT h, max(page_id) AS first_id FROM d GROUP BY h),
u AS (SELECT h, string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', v + 1, 1), '' ORDER BY k) AS payload_digest
      FROM (SELECT h, k, (('0x' || substr(h, (k * 5) // 4 + 1, 2) || CASE WHEN (k * 5) // 4 + 2 > 40 THEN '0' ELSE '' END)::INTEGER
                          >> (8 - (k * 5) % 4 - 5)) & 31 AS v
            FROM g, range(32) AS r(k)) GROUP BY h)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> first_id THEN first_id END AS refers_to
FROM d JOIN g USING (h) JOIN u USING (h)
"""
