"""Media columns: signature sniffing.

An Aho-Corasick automaton finds all magic byte sequences of a value in one pass. Behind each, a format
validator walks the structure (chunks, boxes, segments, checksums, trailers) and gives the length, or
rejects it. A validated object at offset 0 that spans the value decides the type, whatever was
declared; validated objects further in are carved out.
"""

from __future__ import annotations

import hashlib
import json
import struct
import zlib

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.llm import _common as C

PAD = 64
RATE = 8000


# Validators: (bytes, offset, notes on this value) -> length of a whole object there, or 0. What would make
# many signatures of one value scan the same bytes again is kept in the notes.


def _png(b, o, notes):
    p = o + 8
    first = True
    while p + 12 <= len(b):
        n = struct.unpack_from(">I", b, p)[0]
        kind = bytes(b[p + 4 : p + 8])
        end = p + 12 + n
        if end > len(b) or first and (kind != b"IHDR" or n != 13) or zlib.crc32(b[p + 4 : p + 8 + n]) != struct.unpack_from(">I", b, p + 8 + n)[0]:
            return 0
        if kind == b"IEND":
            return end - o
        first, p = False, end
    return 0


def _jpeg(b, o, notes):
    p = o + 2
    while p + 2 <= len(b):
        if b[p] != 0xFF:
            return 0
        mark = b[p + 1]
        if mark == 0xD9:
            return p + 2 - o
        if mark == 0xFF:
            p += 1
            continue
        if 0xD0 <= mark <= 0xD8 or mark in (0, 1) or p + 4 > len(b):
            return 0
        n = struct.unpack_from(">H", b, p + 2)[0]
        if n < 2:
            return 0
        p += 2 + n
        if mark == 0xDA:  # entropy-coded data ends at a marker that is no stuffing and no restart
            while True:
                p = b.find(b"\xff", p)
                if p < 0 or p + 1 >= len(b):
                    return 0
                if b[p + 1] == 0 or 0xD0 <= b[p + 1] <= 0xD7:
                    p += 2
                else:
                    break
    return 0


def _gif(b, o, notes):
    if o + 13 > len(b):
        return 0
    flags = b[o + 10]
    p = o + 13 + (3 << (flags & 7) + 1 if flags & 128 else 0)

    def blocks(p):
        while p < len(b) and b[p]:
            p += b[p] + 1
        return p + 1

    while p < len(b):
        if b[p] == 0x3B:
            return p + 1 - o
        if b[p] == 0x21:
            p = blocks(p + 2)
        elif b[p] == 0x2C and p + 10 <= len(b):
            flags = b[p + 9]
            p = blocks(p + 11 + (3 << (flags & 7) + 1 if flags & 128 else 0))
        else:
            return 0
    return 0


def _bmp(b, o, notes):
    if o + 54 > len(b):
        return 0
    size, zero, at, head, w, h, planes, bits = struct.unpack_from("<IIIIiiHH", b, o + 2)
    ok = not zero and head in (12, 40, 52, 56, 108, 124) and planes == 1 and bits in (1, 4, 8, 16, 24, 32) and 14 + head <= at <= size and w > 0 and h
    return size if ok and o + size <= len(b) else 0


def _riff(b, o, notes):
    if o + 12 > len(b):
        return 0
    n = struct.unpack_from("<I", b, o + 4)[0] + 8
    if n < 20 or o + n > len(b):
        return 0
    p, seen = o + 12, 0
    while p + 8 <= o + n:
        p += 8 + (k := struct.unpack_from("<I", b, p + 4)[0]) + (k & 1)
        seen += 1
    return n if seen and p == o + n else 0


def _wav(b, o, notes):
    n = _riff(b, o, notes)
    return n if n and b[o + 8 : o + 16] == b"WAVEfmt " else 0


def _webp(b, o, notes):
    n = _riff(b, o, notes)
    return n if n and b[o + 8 : o + 15] == b"WEBPVP8" else 0


def _avi(b, o, notes):
    n = _riff(b, o, notes)
    return n if n and b[o + 8 : o + 16] == b"AVI LIST" else 0


def _gzip(b, o, notes):
    if o + 18 > len(b) or b[o + 3] & 0xE0:
        return 0
    flags, p = b[o + 3], o + 10
    if flags & 4:
        p += 2 + int.from_bytes(b[p : p + 2], "little")
    for flag in (8, 16):  # name and comment end with a zero
        if flags & flag:
            zero = notes.get("zero", -1)
            if zero < p:
                zero = notes["zero"] = b.find(b"\0", p) if p < len(b) else len(b)
                if zero < 0:
                    zero = notes["zero"] = len(b)
            p = zero + 1
    p += 2 * (flags >> 1 & 1)
    d, view, crc, size = zlib.decompressobj(-15), memoryview(b), 0, 0
    try:
        while not d.eof and p < len(b):
            rest = view[p : p + (1 << 14)]
            p += len(rest)
            while len(rest) and not d.eof:
                out = d.decompress(rest, 1 << 16)
                crc, size, rest = zlib.crc32(out, crc), size + len(out), d.unconsumed_tail
    except zlib.error:
        return 0
    p += 8 - len(d.unused_data)
    return p - o if d.eof and p <= len(b) and struct.unpack_from("<II", b, p - 8) == (crc, size & 0xFFFFFFFF) else 0


def _zip(b, o, notes):
    if "zip" not in notes:  # the end record tells where its archive begins
        notes["zip"], e = {}, b.find(b"PK\5\6")
        while e >= 0:
            if e + 22 <= len(b):
                size, start, note = struct.unpack_from("<IIH", b, e + 12)
                if e + 22 + note <= len(b):
                    notes["zip"].setdefault(e - start - size, e + 22 + note)
            e = b.find(b"PK\5\6", e + 4)
    return notes["zip"].get(o, o) - o


def _pdf(b, o, notes):
    if "pdf" not in notes:
        e = b.rfind(b"%%EOF")
        notes["pdf"] = e, b.rfind(b"startxref", 0, max(e, 0))
    e, x = notes["pdf"]
    if x < o or not (o + 7 < len(b) and chr(b[o + 5]).isdigit() and b[o + 6] == 46):
        return 0
    e += 5
    return e + (2 if b[e : e + 2] == b"\r\n" else 1 if b[e : e + 1] in (b"\n", b"\r") else 0) - o


def _mp4(b, o, notes):
    o0 = p = o - 4
    if p < 0:
        return 0
    kinds = set()
    while p + 8 <= len(b):
        n, kind = struct.unpack_from(">I", b, p)[0], bytes(b[p + 4 : p + 8])
        if n == 1 and p + 16 <= len(b):
            n = struct.unpack_from(">Q", b, p + 8)[0]
        if kind not in _BOXES or n < 8 or kind == b"ftyp" and p > o0:
            break
        if p + n > len(b):
            return 0
        kinds.add(kind)
        p += n
    return p - o0 if {b"ftyp", b"moov"} <= kinds else 0


_BOXES = {b"ftyp", b"moov", b"mdat", b"free", b"skip", b"moof", b"mfra", b"meta", b"uuid", b"styp", b"sidx", b"wide"}


def _ogg(b, o, notes):
    ends, p, chain = notes.setdefault("ogg", {}), o, []
    while p not in ends:  # where the stream ends whose page is at p; 0: nowhere
        chain.append(p)
        n = b[p + 26] if p + 27 <= len(b) and b[p : p + 4] == b"OggS" and b[p + 4] == 0 else -1
        if n < 0 or p + 27 + n > len(b):
            ends[p] = 0
            break
        after = p + 27 + n + sum(b[p + 27 : p + 27 + n])
        if b[p + 5] & 4:
            ends[p] = after if after <= len(b) else 0
            break
        p = after
    for q in chain:
        ends[q] = ends[p]
    return max(0, ends[o] - o)


def _flac(b, o, notes):
    p = o + 4
    if p + 4 > len(b) or b[p] & 127 or int.from_bytes(b[p + 1 : p + 4], "big") != 34:
        return 0
    while p + 4 <= len(b):
        last, p = b[p] & 128, p + 4 + int.from_bytes(b[p + 1 : p + 4], "big")
        if last:  # frames have no total length: they reach to the end, if the first begins here
            return len(b) - o if p + 2 <= len(b) and b[p] == 0xFF and b[p + 1] & 0xFC == 0xF8 else 0
    return 0


#: Magic bytes, what lies before them, media type, validator (fixed values of the formats).
SIGNATURES = (
    (b"\x89PNG\r\n\x1a\n", 0, "image/png", _png),
    (b"\xff\xd8\xff", 0, "image/jpeg", _jpeg),
    (b"GIF87a", 0, "image/gif", _gif),
    (b"GIF89a", 0, "image/gif", _gif),
    (b"BM", 0, "image/bmp", _bmp),
    (b"RIFF", 0, "audio/wav", _wav),
    (b"RIFF", 0, "image/webp", _webp),
    (b"RIFF", 0, "video/avi", _avi),
    (b"\x1f\x8b\x08", 0, "application/gzip", _gzip),
    (b"PK\3\4", 0, "application/zip", _zip),
    (b"%PDF-", 0, "application/pdf", _pdf),
    (b"ftyp", 4, "video/mp4", _mp4),
    (b"OggS", 0, "audio/ogg", _ogg),
    (b"fLaC", 0, "audio/flac", _flac),
)


class Sniffer:
    def __init__(self):
        self.trie = ahocorasick.Automaton()
        by: dict[str, list] = {}
        for magic, before, kind, check in SIGNATURES:
            by.setdefault(magic.decode("latin-1"), []).append((before, kind, check))
        for magic, found in by.items():
            self.trie.add_word(magic, (len(magic), found))
        self.trie.make_automaton()

    def objects(self, value: bytes) -> list[tuple[int, int, str]]:
        """(offset, length, type) of all validated objects, in order; objects inside an earlier one are included."""
        out, notes = [], {}
        for end, (n, found) in self.trie.iter(value.decode("latin-1")):
            at = end + 1 - n
            for before, kind, check in found:
                if at >= before and (size := check(value, at, notes)):
                    out.append((at - before, size, kind))
                    break
        return sorted(out)


_SNIFFER: list[Sniffer] = []


def sniffer() -> Sniffer:
    if not _SNIFFER:
        _SNIFFER.append(Sniffer())
    return _SNIFFER[0]


def describe(value: bytes | None, declared: str | None) -> tuple[str | None, bool, int, list[tuple[int, int, str]]]:
    """(type, corrected, length of the leading object, embedded objects) of a value.

    Null gives (None, False, 0, []). A value that does not begin with a valid object keeps its declared
    type unless that is a type this table can check, which is then withdrawn (octet-stream).
    """
    if value is None:
        return None, False, 0, []
    found = sniffer().objects(value)
    lead = next((x for x in found if x[0] == 0), None)
    inner = [x for x in found if x is not lead]
    known = {k for _, _, k, _ in SIGNATURES}
    if lead:
        kind = lead[2]
    else:
        kind = "application/octet-stream" if declared is None or declared in known else declared
    return kind, kind != declared, lead[1] if lead else 0, inner


def sniff(df: DataFrame, value: str, declared: str | None = None) -> DataFrame:
    """``df`` with media_type, corrected, media_length and carved (offset, length, type, content).

    Null values give null types and nothing carved; empty values are octet streams; other columns pass
    through, and where one has the name of a new column, the new one gets an underscore; repeated rows
    are treated alike.
    """
    new = lambda name: C.fresh(name, df.columns)
    schema = T.StructType(
        [
            *df.schema.fields,
            T.StructField(new("media_type"), T.StringType()),
            T.StructField(new("corrected"), T.BooleanType()),
            T.StructField(new("media_length"), T.LongType()),
            T.StructField(new("carved"), T.ArrayType(T.StructType([T.StructField("offset", T.LongType()), T.StructField("length", T.LongType()), T.StructField("type", T.StringType()), T.StructField("content", T.BinaryType())]))),
        ]
    )
    at, says = df.columns.index(value), df.columns.index(declared) if declared else None
    carved_type = pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64()), ("type", pa.string()), ("content", pa.binary())]))

    def run(it):
        for b in C.batches(it):
            values = b.column(at).to_pylist()
            rows = [describe(v, d) for v, d in zip(values, b.column(says).to_pylist() if says is not None else [None] * len(values))]
            carved = [[{"offset": o, "length": n, "type": k, "content": v[o : o + n]} for o, n, k in r[3]] for v, r in zip(values, rows)]
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows]), pa.array([r[2] for r in rows], pa.int64()), pa.array(carved, carved_type)], names=schema.names
            )

    return df.mapInArrow(run, schema)


def wav_of(payload: bytes) -> bytes:
    """A mono 8-bit PCM file whose samples are the payload (a multiple of two bytes)."""
    return b"RIFF" + struct.pack("<I", 36 + len(payload)) + b"WAVEfmt " + struct.pack("<IHHIIHH", 16, 1, 1, RATE, RATE, 1, 8) + b"data" + struct.pack("<I", len(payload)) + payload


def samples_of(wav: bytes) -> bytes:
    """The samples of a file of 8-bit PCM, found by walking its chunks."""
    p = 12
    while p + 8 <= len(wav):
        n = struct.unpack_from("<I", wav, p + 4)[0]
        if wav[p : p + 4] == b"data":
            return wav[p + 8 : p + 8 + n]
        p += 8 + n + (n & 1)
    raise ValueError("no data chunk")


def store_texts(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, n_bytes, media, declared): UTF-8 padded with zeros to a positive multiple of PAD, as 8-bit samples."""

    def run(it):
        for b in C.batches(it):
            raw = [t.encode("utf-8", "surrogatepass") if t else b"" for t in b.column(1).to_pylist()]
            media = [wav_of(r + b"\0" * (-len(r) % PAD or (0 if r else PAD))) for r in raw]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(r) for r in raw], pa.int64()), pa.array(media, pa.binary()), pa.array(["application/octet-stream"] * len(raw))], names=schema.names)

    schema = T.StructType([docs.schema[id_col], T.StructField("n_bytes", T.LongType()), T.StructField("media", T.BinaryType()), T.StructField("declared", T.StringType())])
    return docs.select(id_col, F.col(text).alias("t")).mapInArrow(run, schema)


def media_digest(media: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The columns of a sniffed media table (``sniff``) read back as numbers and digests."""
    schema = T.StructType([media.schema[id_col]] + [T.StructField(c, t) for c, t in (("n_bytes", T.LongType()), ("payload_bytes", T.LongType()), ("payload_sha256", T.StringType()), ("tail_crc32", T.LongType()), ("media_bytes", T.LongType()), ("media_sha256", T.StringType()), ("feature", T.StringType()))])

    def run(it):
        for b in C.batches(it):
            out = []
            for n, m, kind, fixed, size, carved in zip(*(c.to_pylist() for c in b.columns[1:])):
                p = samples_of(m)
                feature = {"type": kind, "corrected": fixed, "length": size, "carved": [[c["offset"], c["length"], c["type"]] for c in carved]}
                wave = np.frombuffer(p, np.uint8)
                feature |= {"mean": round(float(wave.mean()), 4), "peak": int(wave.max()), "zeros": int(len(wave) - np.count_nonzero(wave))}
                out.append((n, len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-PAD:]), len(m), hashlib.sha256(m).hexdigest(), json.dumps(feature, separators=(",", ":"))))
            cols = list(zip(*out)) or [[]] * 7
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))], names=schema.names)

    return media.select(id_col, "n_bytes", "media", "media_type", "corrected", "media_length", F.expr("transform(carved, c -> named_struct('offset', c.offset, 'length', c.length, 'type', c.type))").alias("carved")).mapInArrow(run, schema)


def op1_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document stored as 8-bit samples under a wrong declared type, read back, sniffed and digested."""
    stored = C.settle(store_texts(C.read_table(spark, sf_dir, "documents")))
    return media_digest(sniff(stored, "media", "declared"))
