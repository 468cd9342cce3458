"""Content-addressed media columns: payloads in tar shards, rows that point into them.

A payload is stored as an 8-bit greyscale PNG, 192 samples to a line, in a tar member
named by the payload's SHA-256.  Each task appends the payloads of its rows to a tar
shard of its own in the shared folder; equal payloads of a task are stored once.
The rows carry digest, shard, offset and length.  ``headers`` fills the metadata columns
from the first bytes of each stored form alone; ``read_back`` decodes whole payloads.

A shard's name has a random part, and its rows are committed as a table, so a task that
is run again writes another shard and no row points into a half-written one.

Defined cases: a null text is an empty one; an empty text is one line of spaces; repeated
rows share a stored form; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import io
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkage_engine.storage import new_path, stash

LINE = 192
#: Fixed value: the first bytes of every PNG file.
_SIGNATURE = b"\x89PNG\r\n\x1a\n"
HEADER_BYTES = 33
POINTERS = "doc_id long, n_bytes long, digest string, shard string, offset long, length long"


def padded(raw: bytes) -> bytes:
    """Spaces up to a positive multiple of the line."""
    return raw + b" " * (max(LINE, -(-len(raw) // LINE) * LINE) - len(raw))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def encode(payload: bytes, level: int = 1) -> bytes:
    """PNG whose samples are the payload's bytes, line by line."""
    lines = np.frombuffer(payload, dtype=np.uint8).reshape(-1, LINE)
    raw = np.zeros((len(lines), LINE + 1), dtype=np.uint8)
    raw[:, 1:] = lines
    head = struct.pack(">IIBBBBB", LINE, len(lines), 8, 0, 0, 0, 0)
    return _SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(raw.tobytes(), level)) + _chunk(b"IEND", b"")


def decode(stored: bytes) -> bytes:
    """Samples of a PNG of this module; its checksums are verified."""
    if stored[:8] != _SIGNATURE:
        raise ValueError("not a PNG file")
    at, body = 8, []
    while at < len(stored):
        if at + 12 > len(stored):
            raise ValueError("cut PNG chunk")
        (n,) = struct.unpack(">I", stored[at : at + 4])
        if at + 12 + n > len(stored):
            raise ValueError("cut PNG chunk")
        kind, data = stored[at + 4 : at + 8], stored[at + 8 : at + 8 + n]
        if zlib.crc32(kind + data) != struct.unpack(">I", stored[at + 8 + n : at + 12 + n])[0]:
            raise ValueError("damaged PNG chunk")
        if kind == b"IDAT":
            body.append(data)
        at += 12 + n
    raw = np.frombuffer(zlib.decompress(b"".join(body)), dtype=np.uint8).reshape(-1, LINE + 1)
    return raw[:, 1:].tobytes()


def parse_header(head: bytes) -> tuple[int, int, int, int]:
    """(width, height, bit depth, colour type) from the first bytes of a PNG."""
    if head[:8] != _SIGNATURE or head[12:16] != b"IHDR":
        raise ValueError("not a PNG header")
    return struct.unpack(">IIBB", head[16:26])


@cache
def _opened(root: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(root)


class _Ranges:
    """Range reads; one shard stays open, rows of a task come in shard order."""

    def __init__(self):
        self.name, self.file = None, None

    def read(self, shard: str, offset: int, length: int) -> bytes:
        if shard != self.name:
            self.close()
            system, path = _opened(shard.rsplit("/", 1)[0])
            self.file, self.name = system.open_input_file(f"{path}/{shard.rsplit('/', 1)[1]}"), shard
        return self.file.read_at(length, offset)

    def close(self) -> None:
        if self.file is not None:
            self.file.close()
        self.file = self.name = None


def store(docs: DataFrame, root: str | None = None, level: int = 1) -> DataFrame:
    """Write the payloads of all rows; (doc_id, n_bytes, digest, shard, offset, length)."""
    root = root or new_path(docs.sparkSession, "media")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, path = _opened(root)
        system.create_dir(path, recursive=True)
        name = f"shard-{uuid.uuid4().hex}.tar"
        out, at, seen = None, 0, {}
        try:
            for batch in batches:
                rows = []
                for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    raw = (text or "").encode("utf-8")
                    payload = padded(raw)
                    digest = hashlib.sha256(payload).hexdigest()
                    if digest not in seen:
                        if out is None:
                            out = system.open_output_stream(f"{path}/{name}")
                        body = encode(payload, level)
                        info = tarfile.TarInfo(f"{digest[:2]}/{digest}.png")
                        info.size = len(body)
                        head = info.tobuf(tarfile.USTAR_FORMAT)
                        out.write(head)
                        out.write(body)
                        out.write(b"\0" * (-len(body) % 512))
                        seen[digest] = (at + len(head), len(body))
                        at += len(head) + len(body) + -len(body) % 512
                    rows.append((doc, len(raw), digest, f"{root}/{name}", *seen[digest]))
                cols = list(zip(*rows)) if rows else [()] * 6
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[f.split()[0] for f in POINTERS.split(", ")])
        finally:
            if out is not None:
                out.write(b"\0" * 1024)
                out.close()

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(scan, POINTERS)
    return stash(rows, "pointers")


def headers(pointers: DataFrame) -> DataFrame:
    """Metadata columns from range reads of the header alone: width, height, bit_depth, colour_type."""
    schema = POINTERS + ", width long, height long, bit_depth long, colour_type long"

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files = _Ranges()
        for batch in batches:
            found = [parse_header(files.read(s, o, HEADER_BYTES)) for s, o in zip(batch.column(3).to_pylist(), batch.column(4).to_pylist())]
            cols = list(zip(*found)) if found else [()] * 4
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(c, pa.int64()) for c in cols)], names=[f.split()[0] for f in schema.split(", ")])
        files.close()

    return pointers.mapInArrow(scan, schema)


def feature(payload: bytes) -> str:
    """Counts of the samples by their upper four bits, and the number of different samples."""
    hist = np.bincount(np.frombuffer(payload, dtype=np.uint8), minlength=256)
    return "h16=" + ",".join(map(str, hist.reshape(16, 16).sum(axis=1).tolist())) + f";distinct={int((hist > 0).sum())}"


def read_back(pointers: DataFrame) -> DataFrame:
    """Stored forms read by range, decoded and described."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width long, height long"

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files = _Ranges()
        for batch in batches:
            rows = []
            for doc, n, digest, shard, offset, length, width, height in zip(*(batch.column(i).to_pylist() for i in range(8))):
                body = files.read(shard, offset, length)
                payload = decode(body)
                got = hashlib.sha256(payload).hexdigest()
                if got != digest or len(payload) != width * height:
                    raise ValueError(f"stored payload of {doc} does not match its address")
                rows.append((doc, n, len(payload), got, zlib.crc32(payload[-16:]), len(body), hashlib.sha256(body).hexdigest(), feature(payload), width, height))
            cols = list(zip(*rows)) if rows else [()] * 10
            kinds = [pa.string() if "string" in f else pa.int64() for f in schema.split(", ")]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=[f.split()[0] for f in schema.split(", ")])
        files.close()

    return headers(pointers).drop("bit_depth", "colour_type").mapInArrow(scan, schema)
