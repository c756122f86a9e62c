"""Media columns: signature sniffing, correction of declared types, carving (operator 9).

One Aho-Corasick automaton holds the magic bytes of all known formats and finds every place where one may begin. A
validator for each format then reads the header there and the lengths that it states; only a structure that holds up
counts. The one at byte 0 is the true type of the value, whatever was declared; the others are embedded media and are
carved, those inside an accepted span (a picture's own parts) excepted.

A null value has no type (null), an empty one neither; both carve nothing. Very long values take linear time: an end
mark is looked for once for all places that lack one, and a chain of blocks that leads nowhere is followed once, however
many headers lead into it. Columns other than the named ones are not read.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import slices

#: Magic bytes of each format, and how far before them the format begins.
SIGNATURES = (
    ("image/png", b"\x89PNG\r\n\x1a\n", 0),
    ("image/jpeg", b"\xff\xd8\xff", 0),
    ("image/gif", b"GIF87a", 0),
    ("image/gif", b"GIF89a", 0),
    ("image/bmp", b"BM", 0),
    ("image/webp", b"WEBPVP8", 8),
    ("audio/wav", b"WAVEfmt ", 8),
    ("image/x-portable-graymap", b"P5\n", 0),
    ("audio/basic", b".snd", 0),
    ("application/pdf", b"%PDF-1.", 0),
    ("application/zip", b"PK\x03\x04", 0),
    ("application/gzip", b"\x1f\x8b\x08", 0),
)


def wav(samples: bytes, rate: int = 8000) -> bytes:
    """RIFF file of 8-bit mono samples."""
    odd = len(samples) & 1
    return struct.pack("<4sI4s4sIHHIIHH4sI", b"RIFF", 36 + len(samples) + odd, b"WAVE", b"fmt ", 16, 1, 1, rate, rate, 1, 8, b"data", len(samples)) + samples + b"\0" * odd


def graymap(samples: bytes, width: int = 24) -> bytes:
    """Binary graymap; the samples must fill its rows."""
    assert len(samples) % width == 0
    return b"P5\n%d %d\n255\n" % (width, len(samples) // width) + samples


class Held:
    """A value under inspection, with what failed places have in common."""

    def __init__(self, value: bytes):
        self.value, self.data, self.last, self.dead = value, memoryview(value), {}, set()

    def find(self, mark: bytes, at: int) -> int:
        """The first place of the mark from there on, or -1; no search where the last one lies before."""
        if mark not in self.last:
            self.last[mark] = self.value.rfind(mark)
        return self.value.find(mark, at) if at <= self.last[mark] else -1


def _chunks(data: memoryview, at: int, end: int):
    while at + 8 <= end:
        kind, size = bytes(data[at : at + 4]), struct.unpack_from("<I", data, at + 4)[0]
        yield kind, at + 8, size
        at += 8 + size + (size & 1)


def _riff(data: memoryview, at: int) -> int:
    if len(data) - at < 12 or data[at : at + 4] != b"RIFF":
        return 0
    size = 8 + struct.unpack_from("<I", data, at + 4)[0]
    return size if at + size <= len(data) else 0


def wav_samples(data: memoryview, at: int = 0) -> memoryview | None:
    """The data chunk of a well-formed 8-bit file that begins at the place."""
    size = _riff(data, at)
    if not size or data[at + 8 : at + 12] != b"WAVE":
        return None
    form = None
    for kind, begin, n in _chunks(data, at + 12, at + size):
        if begin + n > at + size:
            return None
        if kind == b"fmt " and n >= 16:
            code, channels, rate, per_second, block, bits = struct.unpack_from("<HHIIHH", data, begin)
            if not channels or block != channels * (bits + 7) // 8 or per_second != rate * block:
                return None
            form = code
        elif kind == b"data":
            return data[begin : begin + n] if form is not None else None
    return None


def _wav(held: Held, at: int) -> int:
    data = held.data
    return _riff(data, at) if wav_samples(data, at) is not None else 0


def _webp(held: Held, at: int) -> int:
    data = held.data
    size = _riff(data, at)
    return size if size and data[at + 8 : at + 12] == b"WEBP" and all(begin + n <= at + size for _, begin, n in _chunks(data, at + 12, at + size)) else 0


def _png(held: Held, at: int) -> int:
    data, p, chunks = held.data, at + 8, []
    # the chain of lengths first, the checksums only where it ends as it should
    while True:
        if p + 12 > len(data) or ("png", p) in held.dead:
            break
        n, kind = struct.unpack_from(">I4s", data, p)
        if p + 12 + n > len(data) or not kind.isalpha() or (not chunks and (kind != b"IHDR" or n != 13)):
            break
        chunks.append(p)
        p += 12 + n
        if kind == b"IEND":
            ends = [*chunks[1:], p]
            bad = next((k for k, (a, b) in enumerate(zip(chunks, ends, strict=True)) if zlib.crc32(data[a + 4 : b - 4]) != struct.unpack_from(">I", data, b - 4)[0]), None)
            if bad is None:
                return p - at
            chunks = chunks[: bad + 1]  # the sound ones behind it may be another picture's
            break
    held.dead.update(("png", c) for c in chunks[1:])
    return 0


def _jpeg(held: Held, at: int) -> int:
    data, p, frame, passed = held.data, at + 2, False, []
    while p + 4 <= len(data) and data[p] == 0xFF and ("jpeg", p, frame) not in held.dead:
        passed.append(("jpeg", p, frame))
        mark = data[p + 1]
        if mark == 0xFF:
            p += 1
            continue
        n = struct.unpack_from(">H", data, p + 2)[0]
        if n < 2 or p + 2 + n > len(data):
            break
        frame |= 0xC0 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC)
        p += 2 + n
        if mark == 0xDA:
            if frame and (end := held.find(b"\xff\xd9", p)) >= 0:
                return end + 2 - at
            break
    held.dead.update(passed)
    return 0


def _gif(held: Held, at: int) -> int:
    data, passed = held.data, []

    def blocks(p: int) -> int:
        while p < len(data) and data[p]:
            if ("gif block", p) in held.dead:
                return len(data)
            passed.append(("gif block", p))
            p += 1 + data[p]
        return p + 1

    if len(data) - at < 14:
        return 0
    flags, p = data[at + 10], at + 13
    p += 3 << (flags & 7) + 1 if flags & 0x80 else 0
    pictures = 0
    while p < len(data) and ("gif", p, pictures > 0) not in held.dead:
        if data[p] == 0x3B:
            if pictures:
                return p + 1 - at
            break
        passed.append(("gif", p, pictures > 0))
        if data[p] == 0x21:
            p = blocks(p + 2)
        elif data[p] == 0x2C and p + 10 < len(data):
            flags = data[p + 9]
            p = blocks(p + 11 + (3 << (flags & 7) + 1 if flags & 0x80 else 0))
            pictures += 1
        else:
            break
    # sub-blocks are dead only where they run off the end, or else another picture may end in them
    if p < len(data):
        passed = [x for x in passed if x[0] == "gif"]
    held.dead.update(passed)
    return 0


def _bmp(held: Held, at: int) -> int:
    data = held.data
    if len(data) - at < 30:
        return 0
    size, reserved, pixels, header, width, height, planes, bits = struct.unpack_from("<IIIIiiHH", data, at + 2)
    fits = at + size <= len(data) and pixels < size and header in (40, 52, 56, 108, 124) and 14 + header <= pixels
    return size if fits and not reserved and planes == 1 and bits in (1, 4, 8, 16, 24, 32) and width > 0 and height and pixels + (width * bits + 31) // 32 * 4 * abs(height) <= size else 0


def graymap_samples(data: memoryview, at: int = 0) -> memoryview | None:
    """The samples of a one-byte graymap with the plain header that graymap() writes."""
    head = bytes(data[at : at + 40]).split(b"\n", 3)
    if len(head) < 4 or head[0] != b"P5" or head[2] != b"255":
        return None
    sides = head[1].split(b" ")
    if len(sides) != 2 or not all(s.isdigit() and len(s) < 10 for s in sides):
        return None
    begin, n = at + sum(len(h) + 1 for h in head[:3]), int(sides[0]) * int(sides[1])
    return data[begin : begin + n] if n and begin + n <= len(data) else None


def _graymap(held: Held, at: int) -> int:
    data = held.data
    got = graymap_samples(data, at)
    return 0 if got is None else bytes(data[at : at + 40]).split(b"\n255\n")[0].__len__() + 5 + len(got)


def _basic(held: Held, at: int) -> int:
    data = held.data
    if len(data) - at < 24:
        return 0
    head, n, code, rate, channels = struct.unpack_from(">5I", data, at + 4)
    return head + n if 24 <= head < 1 << 16 and 0 < n < 0xFFFFFFFF and 1 <= code <= 27 and rate and channels and at + head + n <= len(data) else 0


def _pdf(held: Held, at: int) -> int:
    end = held.find(b"%%EOF", at)
    return end + 5 - at if end > at else 0


def _zip(held: Held, at: int) -> int:
    data, p, passed = held.data, at, []
    while p + 30 <= len(data) and data[p : p + 4] == b"PK\x03\x04" and ("zip", p) not in held.dead:
        passed.append(("zip", p))
        flags, packed, name, extra = struct.unpack_from("<H", data, p + 6)[0], *struct.unpack_from("<I", data, p + 18), *struct.unpack_from("<HH", data, p + 26)
        if flags & 8:
            break
        p += 30 + name + extra + packed
    files = p > at
    while p + 46 <= len(data) and data[p : p + 4] == b"PK\x01\x02" and ("zip", p) not in held.dead:
        passed.append(("zip", p))
        p += 46 + sum(struct.unpack_from("<HHH", data, p + 28))
    if files and p + 22 <= len(data) and data[p : p + 4] == b"PK\x05\x06":
        return p + 22 + struct.unpack_from("<H", data, p + 20)[0] - at
    held.dead.update(passed)
    return 0


def _gzip(held: Held, at: int) -> int:
    data = held.data
    try:
        stream, p = zlib.decompressobj(31), at
        while not stream.eof and p < len(data):
            stream.decompress(data[p : p + 65536])
            p = min(len(data), p + 65536)
        return p - len(stream.unused_data) - at if stream.eof else 0
    except zlib.error:
        return 0


VALIDATORS = {"image/png": _png, "image/jpeg": _jpeg, "image/gif": _gif, "image/bmp": _bmp, "image/webp": _webp, "audio/wav": _wav, "image/x-portable-graymap": _graymap, "audio/basic": _basic, "application/pdf": _pdf, "application/zip": _zip, "application/gzip": _gzip}


@lru_cache(maxsize=1)
def _automaton():
    import ahocorasick

    trie = ahocorasick.Automaton()
    for kind, magic, before in SIGNATURES:
        trie.add_word(magic.decode("latin-1"), (kind, len(magic) - 1 + before))
    trie.make_automaton()
    return trie


def sniff(value: bytes) -> list[tuple[str, int, int]]:
    """(type, start, length) of every well-formed object that lies in no other, by start."""
    held, found, reach = Held(value), [], 0
    hits = [(end - back, kind) for end, (kind, back) in _automaton().iter(value.decode("latin-1")) if end >= back]
    for at, kind in sorted(hits):
        if at >= reach and (n := VALIDATORS[kind](held, at)):
            found.append((kind, at, n))
            reach = at + n
    return found


def inspect(media: DataFrame, id_col: str, value_col: str, declared_col: str | None = None, carve: bool = True, budget: int = 1 << 20) -> DataFrame:
    """id, declared, detected, corrected (declared and detected differ), length (of the object at byte 0), trailing
    (bytes behind it), carved: array of type, start, length and, where carve is set, bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, value_col, budget):
            rows = []
            said = part.column(declared_col).to_pylist() if declared_col else [None] * part.num_rows
            for key, value, claim in zip(part.column(id_col).to_pylist(), part.column(value_col).to_pylist(), said, strict=True):
                found = sniff(value) if value else []
                own = found[0] if found and found[0][1] == 0 else None
                rows.append({id_col: key, "declared": claim, "detected": own and own[0], "corrected": (own is not None) and own[0] != claim, "length": own[2] if own else 0, "trailing": len(value or b"") - (own[2] if own else 0), "carved": [{"kind": k, "start": a, "length": n, "bytes": value[a : a + n] if carve else None} for k, a, n in found if a]})
            yield pa.RecordBatch.from_pylist(rows, schema=shape(part.column(id_col).type))

    def shape(key: pa.DataType) -> pa.Schema:
        return pa.schema([(id_col, key), ("declared", pa.string()), ("detected", pa.string()), ("corrected", pa.bool_()), ("length", pa.int64()), ("trailing", pa.int64()), ("carved", pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("bytes", pa.binary())])))])

    kind = media.schema[id_col].dataType.simpleString()
    return media.select(*dict.fromkeys([id_col, value_col, *([declared_col] if declared_col else [])])).mapInArrow(run, f"`{id_col}` {kind}, declared string, detected string, corrected boolean, length bigint, trailing bigint, carved array<struct<kind:string,start:bigint,length:bigint,bytes:binary>>")


def as_samples(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", unit: int = 576, fill: int = 255, encode=wav, budget: int = 1 << 20) -> DataFrame:
    """id, n_bytes, media (binary): each text's bytes, filled up to a positive multiple of unit, as 8-bit samples.

    encode is wav or graymap."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, text_col, budget):
            texts = [(t or "").encode() for t in part.column(text_col).to_pylist()]
            media = [encode(t + bytes([fill]) * (max(1, -(-len(t) // unit)) * unit - len(t))) for t in texts]
            yield pa.RecordBatch.from_arrays([part.column(id_col), pa.array([len(t) for t in texts], pa.int64()), pa.array(media, pa.binary())], [id_col, "n_bytes", "media"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_bytes bigint, media binary")


def read_samples(media: DataFrame, keep: list[str], value_col: str = "media", declared: str = "application/octet-stream", budget: int = 1 << 20) -> DataFrame:
    """The columns of keep and payload (binary; null where no sample format is found), feature: what sniffing says of
    the value, as the corrected type, its span, the bytes behind it and the carved spans; and carved, an array of the
    kind, start, length and bytes of what lies within the samples."""

    pieces = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("bytes", pa.binary())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, value_col, budget):
            payloads, features, carved = [], [], []
            for value in part.column(value_col).to_pylist():
                found = sniff(value) if value else []
                own = found[0] if found and found[0][1] == 0 else (None, 0, 0)
                reader = {"audio/wav": wav_samples, "image/x-portable-graymap": graymap_samples}.get(own[0])
                payloads.append(reader(memoryview(value)) if reader else None)
                # what lies within the samples is looked for as well: the object at byte 0 hides it otherwise
                within = value if payloads[-1] is None else bytes(payloads[-1])
                inner = found[1:] if payloads[-1] is None else sniff(within)
                carved.append([{"kind": k, "start": a, "length": n, "bytes": within[a : a + n]} for k, a, n in inner])
                features.append(f"{declared}>{own[0]};length={own[2]};trailing={len(value or b'') - own[2]};carved=" + ",".join(f"{k}@{a}+{n}" for k, a, n in inner))
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(payloads, pa.binary()), pa.array(features, pa.string()), pa.array(carved, pieces)], [*keep, "payload", "feature", "carved"])

    shape = ", ".join(f"`{c}` {media.schema[c].dataType.simpleString()}" for c in keep)
    return media.select(*dict.fromkeys([*keep, value_col])).mapInArrow(run, f"{shape}, payload binary, feature string, carved array<struct<kind:string,start:bigint,length:bigint,bytes:binary>>")
