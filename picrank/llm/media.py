"""Media columns: signature sniffing, format validation, type correction and carving.

One Aho-Corasick automaton over all magic bytes finds every place where a known format may begin. A validator of
that format then walks its structure (sizes, chunks, checksums) and says where the file ends, or that there is
none. A payload's type is what validates at its start, whatever its declared type says; what validates further
inside is embedded media and can be carved out. Within a validated file no further search is made unless asked for.

Edge cases: null bytes give a null type and nothing carved; empty bytes give the type `empty`; a signature without
a valid structure counts as nothing; repeated rows give repeated results; extra columns are kept by `sniff`; a file
that runs beyond the payload's end is not valid.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, non_null_text, text_batches

# ---------------------------------------------------------------- validators: (bytes, start) -> end or None


def wav_end(b: bytes, at: int) -> int | None:
    """RIFF size, form WAVE, a fmt chunk before data, all chunks inside."""
    if len(b) < at + 12 or b[at + 8 : at + 12] != b"WAVE":
        return None
    end = at + 8 + struct.unpack_from("<I", b, at + 4)[0]
    if end > len(b):
        return None
    p, seen = at + 12, []
    while p + 8 <= end:
        name, n = b[p : p + 4], struct.unpack_from("<I", b, p + 4)[0]
        if p + 8 + n > end:
            return None
        seen.append(name)
        p += 8 + n + (n & 1)
    return end if p in (end, end + 1) and b"fmt " in seen and b"data" in seen[seen.index(b"fmt ") :] else None


def png_end(b: bytes, at: int) -> int | None:
    """IHDR first, every chunk's CRC right, IEND last."""
    p, first = at + 8, True
    while p + 12 <= len(b):
        n, kind = struct.unpack_from(">I", b, p)[0], b[p + 4 : p + 8]
        if p + 12 + n > len(b) or first != (kind == b"IHDR") or zlib.crc32(b[p + 4 : p + 8 + n]) != struct.unpack_from(">I", b, p + 8 + n)[0]:
            return None
        p, first = p + 12 + n, False
        if kind == b"IEND":
            return p
    return None


def gif_end(b: bytes, at: int) -> int | None:
    """Screen, colour tables, blocks of length-led parts, trailer."""
    if len(b) < at + 13:
        return None
    flags = b[at + 10]
    p = at + 13 + (3 << ((flags & 7) + 1) if flags & 0x80 else 0)
    images = 0

    def parts(p: int) -> int | None:
        while p < len(b) and b[p]:
            p += 1 + b[p]
        return p + 1 if p < len(b) else None

    while p is not None and p < len(b):
        if b[p] == 0x3B:
            return p + 1 if images else None
        if b[p] == 0x21:
            p = parts(p + 2)
        elif b[p] == 0x2C and p + 10 < len(b):
            local = b[p + 9]
            p = parts(p + 10 + (3 << ((local & 7) + 1) if local & 0x80 else 0) + 1)
            images += 1
        else:
            return None
    return None


def jpeg_end(b: bytes, at: int) -> int | None:
    """Marker segments up to a scan, then entropy-coded data up to the end marker."""
    p, frame = at + 2, False
    while p + 4 <= len(b) and b[p] == 0xFF:
        mark = b[p + 1]
        if mark == 0xD9:
            return p + 2 if frame else None
        n = struct.unpack_from(">H", b, p + 2)[0]
        if n < 2 or p + 2 + n > len(b):
            return None
        frame |= 0xC0 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC)
        p += 2 + n
        if mark == 0xDA:
            while True:
                p = b.find(b"\xff", p)
                if p < 0 or p + 1 >= len(b):
                    return None
                if b[p + 1] == 0 or 0xD0 <= b[p + 1] <= 0xD7:
                    p += 2
                else:
                    break
    return None


def bmp_end(b: bytes, at: int) -> int | None:
    """File size, pixel offset and header size agree, as do width, height and depth with the pixels' size."""
    if len(b) < at + 54:
        return None
    size, zero, pixels, header, width, height, planes, depth = struct.unpack_from("<IIIIiiHH", b, at + 2)
    row = (abs(width) * depth + 31) // 32 * 4
    fits = zero == 0 and planes == 1 and depth in (1, 4, 8, 16, 24, 32) and header in (40, 52, 56, 108, 124) and 14 + header <= pixels <= size
    return at + size if fits and width > 0 and at + size <= len(b) and pixels + row * abs(height) == size else None


def au_end(b: bytes, at: int) -> int | None:
    if len(b) < at + 24:
        return None
    start, size, coding, rate, channels = struct.unpack_from(">IIIII", b, at + 4)
    return at + start + size if 24 <= start < 4096 and 1 <= coding <= 27 and 0 < rate < 400_000 and 0 < channels < 64 and at + start + size <= len(b) else None


def gzip_end(b: bytes, at: int) -> int | None:
    """The whole member inflates and its checksum holds."""
    d = zlib.decompressobj(31)
    try:
        p = at
        while p < len(b) and not d.eof:
            d.decompress(b[p : p + 65536])
            p += 65536
    except zlib.error:
        return None
    return min(p, len(b)) - len(d.unused_data) if d.eof else None


_ahead: dict[bytes, tuple[int, int]] = {}


def ahead(b: bytes, token: bytes, at: int) -> int:
    """The first place of token from `at` on, -1 if none; kept per payload, so that many starts search it once."""
    since, place = _ahead.get(token, (at + 1, 0))
    if not (since <= at and (place < 0 or at <= place)):
        place = b.find(token, at)
        _ahead[token] = at, place
    return place


def pdf_end(b: bytes, at: int) -> int | None:
    end = ahead(b, b"%%EOF", at)
    return end + 5 if end > 0 and 0 <= ahead(b, b"startxref", at) < end else None


def pgm_end(b: bytes, at: int) -> int | None:
    """Three decimal fields, one white space, then width x height samples of one or two bytes."""
    p, fields = at + 2, []
    for _ in range(3):
        while p < len(b) and b[p] in b" \t\r\n":
            p += 1
        q = p
        while q < len(b) and 48 <= b[q] <= 57 and q - p < 10:
            q += 1
        if p == q or q >= len(b) or b[q] not in b" \t\r\n":
            return None
        fields.append(int(b[p:q]))
        p = q
    width, height, top = fields
    end = p + 1 + width * height * (1 if top < 256 else 2)
    return end if b[at + 2] in b" \t\r\n" and width and height and 0 < top < 65536 and end <= len(b) else None


#: Magic bytes, media type, validator.
FORMATS: list[tuple[bytes, str, Callable[[bytes, int], int | None]]] = [
    (b"RIFF", "audio/wav", wav_end),
    (b"\x89PNG\r\n\x1a\n", "image/png", png_end),
    (b"GIF87a", "image/gif", gif_end),
    (b"GIF89a", "image/gif", gif_end),
    (b"\xff\xd8\xff", "image/jpeg", jpeg_end),
    (b"BM", "image/bmp", bmp_end),
    (b".snd", "audio/basic", au_end),
    (b"\x1f\x8b\x08", "application/gzip", gzip_end),
    (b"%PDF-", "application/pdf", pdf_end),
    (b"P5", "image/x-portable-graymap", pgm_end),
]

_automaton = None


def automaton():
    global _automaton
    if _automaton is None:
        import ahocorasick

        _automaton = ahocorasick.Automaton()
        for magic, kind, check in FORMATS:
            _automaton.add_word(magic.decode("latin-1"), (len(magic), kind, check))
        _automaton.make_automaton()
    return _automaton


def find_media(payload: bytes, nested: bool = False) -> list[tuple[int, int, str]]:
    """(start, length, type) of every validated file in the payload, in order."""
    found, free = [], 0
    _ahead.clear()
    for last, (n, kind, check) in automaton().iter(payload.decode("latin-1")):
        start = last - n + 1
        if start < free and not nested:
            continue
        if (end := check(payload, start)) is not None:
            found.append((start, end - start, kind))
            free = max(free, end)
    return sorted(found)


# ---------------------------------------------------------------- DataFrame operators


def sniff(df: DataFrame, bytes_col: str = "media", declared_col: str = "declared_type", nested: bool = False) -> DataFrame:
    """`df` with media_type (what validates at byte 0, else the catch-all type), corrected (declared differs) and
    embedded (array of start, length, media_type of files further inside)."""
    kept = [f for f in df.schema.fields if f.name not in ("media_type", "corrected", "embedded")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        item = pa.struct([("start", pa.int64()), ("length", pa.int64()), ("media_type", pa.string())])
        for batch in text_batches(batches):
            kinds, wrong, inner = [], [], []
            said = batch.column(batch.schema.get_field_index(declared_col)).to_pylist()
            for blob, declared in zip(batch.column(batch.schema.get_field_index(bytes_col)), said, strict=True):
                b = blob.as_py()
                found = find_media(b, nested) if b else []
                kind = None if b is None else "empty" if not b else found[0][2] if found and found[0][0] == 0 else "application/octet-stream"
                kinds.append(kind)
                wrong.append(kind is not None and kind != declared)
                inner.append([dict(zip(("start", "length", "media_type"), x, strict=True)) for x in found if x[0]])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(kinds, pa.string()), pa.array(wrong, pa.bool_()), pa.array(inner, pa.list_(item))], names=[*batch.schema.names, "media_type", "corrected", "embedded"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept)
    return df.select([f.name for f in kept]).mapInArrow(run, f"{schema}, media_type string, corrected boolean, embedded array<struct<start:bigint,length:bigint,media_type:string>>")


def carve(sniffed: DataFrame, bytes_col: str = "media") -> DataFrame:
    """One row per embedded file of `sniff`'s result: its columns, with start, length, media_type and the bytes."""
    rest = [c for c in sniffed.columns if c not in ("embedded", "media_type", "corrected", bytes_col)]
    return sniffed.select(*rest, bytes_col, F.explode("embedded").alias("e")).select(*rest, "e.start", "e.length", "e.media_type", F.expr(f"substring({bytes_col}, cast(e.start as int) + 1, cast(e.length as int))").alias("carved"))


def wav(payload: bytes, rate: int = 8000) -> bytes:
    """The payload as 8-bit mono samples."""
    pad = len(payload) & 1
    return b"RIFF" + struct.pack("<I", 36 + len(payload) + pad) + b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, rate, rate, 1, 8) + b"data" + struct.pack("<I", len(payload)) + payload + b"\0" * pad


def wav_samples(b: bytes) -> bytes:
    p = 12
    while b[p : p + 4] != b"data":
        p += 8 + (n := struct.unpack_from("<I", b, p + 4)[0]) + (n & 1)
    return b[p + 8 : p + 8 + struct.unpack_from("<I", b, p + 4)[0]]


def store_texts(docs: DataFrame, block: int = 64, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, declared_type, media): every text, zero-padded to a positive multiple of `block`, as a WAV file."""

    def run(batches):
        for batch in text_batches(batches):
            sizes, blobs = [], []
            for text in batch.column(1):
                raw = (text.as_py() or "").encode()
                sizes.append(len(raw))
                blobs.append(wav(raw + bytes(-len(raw) % block or (block if not raw else 0))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(["application/octet-stream"] * len(sizes)), pa.array(blobs, pa.binary())], names=["doc_id", "n_bytes", "declared_type", "media"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), non_null_text(text_col)).mapInArrow(run, "doc_id long, n_bytes long, declared_type string, media binary")


def sample_features(samples: bytes) -> str:
    """Loudness, centre crossings, entropy and a 16-bin histogram of 8-bit samples, as text."""
    x = np.frombuffer(samples, np.uint8)
    count = np.bincount(x, minlength=256)
    share = count[count > 0] / len(x)
    values = np.arange(256) - 128
    rms = float(np.sqrt((count * values**2).sum() / len(x)))
    high = x >= 128
    crossings = int((high[1:] != high[:-1]).sum())
    entropy = float(-(share * np.log2(share)).sum())
    return f"rms={rms:.4f};crossings={crossings};entropy={entropy:.4f};hist={','.join(map(str, count.reshape(16, 16).sum(axis=1).tolist()))}"


def media_digests(docs: DataFrame) -> DataFrame:
    """Stores the texts, reads the stored files back, sniffs them, digests what the samples hold and carves it for
    files of other formats (n_carved, and a digest of their bytes in a row)."""
    stored = materialise(store_texts(docs), "media")

    def run(batches):
        for batch in text_batches(batches):
            rows = []
            for kind, blob in zip(batch.column(batch.schema.get_field_index("media_type")).to_pylist(), batch.column(batch.schema.get_field_index("media")), strict=True):
                b = blob.as_py()
                if kind != "audio/wav":
                    raise ValueError(f"a stored file reads back as {kind}")
                payload = wav_samples(b)
                carved = find_media(payload)
                digest = hashlib.sha256(b"".join(payload[at : at + n] for at, n, _ in carved)).hexdigest() if carved else None
                rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(b), hashlib.sha256(b).hexdigest(), sample_features(payload), len(carved), digest))
            names = ["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "n_carved", "carved_sha256"]
            types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.string()]
            columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)]
            corrected = batch.column(batch.schema.get_field_index("corrected"))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns, batch.column(batch.schema.get_field_index("media_type")), corrected], names=["doc_id", "n_bytes", *names, "media_type", "corrected"])

    out = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_carved int, carved_sha256 string, media_type string, corrected boolean"
    return sniff(stored).mapInArrow(run, out)
