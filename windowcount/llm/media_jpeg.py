"""Media columns: payloads kept in baseline JPEG files, read back, and described by DC-only luminance thumbnails.

Writer.  A payload of 192-byte units is stored as quantised coefficients: each unit is one minimum coded unit of three 8x8
blocks (no subsampling), each byte less 128 is one coefficient, in zigzag order.  Coefficients are entropy coded without
loss, so the bytes come back exactly.  Every unit is a restart interval, which makes the intervals independent.

Reader.  Markers are parsed (SOF0, DQT, DHT, DRI, SOS, COM), the scan is cut at restart markers and unstuffed, and all
intervals are Huffman-decoded in lock step: one numpy step decodes one symbol of every interval that still runs.  It
takes any baseline file with one interleaved scan without subsampling or with one component, with or without restart
markers.  The luminance thumbnail is built from the DC coefficients alone: one pixel a block.

Defined results: null text = empty text, stored as one unit of blanks; equal texts give equal rows; nothing is cut, images
grow to the square root of the payload on each side.  Empty table: empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ._common import documents, extended, per_worker, plain, ship

UNIT = 192
STEP = 2  # of every quantiser
BLOCK_BYTES = 1 << 20  # payload that one numpy block of the reader takes


def _canonical(lengths: dict[int, int]) -> dict[int, tuple[int, int]]:
    """symbol -> (code, bits), canonical by (bits, order of the dict)."""
    code, out, last = 0, {}, 0
    for symbol, bits in sorted(lengths.items(), key=lambda x: x[1]):
        code <<= bits - last
        out[symbol], last = (code, bits), bits
        code += 1
    return out


# Code lengths by category.  Text less 128 falls into categories 4 and 5 for lower-case letters and 7 for blanks.
DC_BITS = {5: 2, 4: 2, 7: 2, 6: 4, 3: 4, 8: 5, 2: 5, 1: 6, 0: 7}
AC_BITS = {0x05: 1, 0x04: 3, 0x07: 3, 0x06: 4, 0x03: 4, 0x08: 5, 0x02: 6, 0x01: 7, 0x00: 8} | {run * 16 + size: 15 for run in range(1, 16) for size in range(1, 9)} | {0xF0: 15}


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _huffman_segment(kind: int, bits: dict[int, int]) -> bytes:
    order = sorted(bits.items(), key=lambda x: x[1])
    counts = bytes(sum(1 for _, b in order if b == n) for n in range(1, 17))
    return _segment(0xC4, bytes([kind]) + counts + bytes(s for s, _ in order))


def _tables():
    """For every coefficient value -128..255 the code with its extra bits, and how many bits; for DC and AC."""
    import numpy as np

    out = []
    for bits in (DC_BITS, AC_BITS):
        codes, word, size = _canonical(bits), np.zeros(256, np.int64), np.zeros(256, np.int64)
        for byte in range(256):
            v = byte - 128
            cat = abs(v).bit_length()
            code, n = codes[cat] if cat else (0, 0)
            word[byte], size[byte] = (code << cat) | (v if v >= 0 else v + (1 << cat) - 1), n + cat
        out.append((word, size, codes))
    return out


def write_jpeg(payload: bytes) -> bytes:
    """A baseline JPEG file whose coefficients are the payload (a positive multiple of 192 bytes)."""
    import numpy as np

    (dc_word, dc_size, dc_codes), (ac_word, ac_size, ac_codes) = per_worker("jpeg tables", _tables)
    units = len(payload) // UNIT
    wide = int(np.ceil(np.sqrt(units)))
    high = -(-units // wide)
    data = np.frombuffer(payload, np.uint8).reshape(-1, 64)
    word, size = ac_word[data], ac_size[data]
    word[:, 0], size[:, 0] = dc_word[data[:, 0]], dc_size[data[:, 0]]
    word, size = word.reshape(units, UNIT), size.reshape(units, UNIT)
    # zero coefficients but the DC are runs: units that have any (byte 128, no part of plain text) are coded one by one
    odd = np.flatnonzero((data == 128).reshape(units, UNIT).any(1))
    ends = np.cumsum(size, axis=1)
    room = -(-ends[:, -1] // 8)
    base = np.concatenate([[0], np.cumsum(room + 4)])  # 4: a word may reach beyond the interval's end
    # two 32-bit words take each code; no two codes share a bit, so sums are unions
    at = (base[:-1, None] * 8 + ends - size).ravel()
    flat, bits = word.ravel(), size.ravel()
    spread = flat << (64 - (at & 31) - bits - 1)  # one bit less than 64 keeps the sign bit free
    slots = int(base[-1] // 4 + 3)
    first = np.bincount(at >> 5, (spread >> 31).astype(np.float64), slots)
    second = np.bincount((at >> 5) + 1, ((spread & 0x7FFFFFFF) << 1).astype(np.float64), slots)
    stream = (first + second).astype(np.uint64).astype(">u4").view(np.uint8)
    parts, odd_set = [], set(odd.tolist())
    rooms, last_bits, starts = room.tolist(), (ends[:, -1] & 7).tolist(), base.tolist()
    raw = stream.tobytes()
    for u in range(units):
        if u in odd_set:
            body = _slow_unit(payload[u * UNIT : (u + 1) * UNIT], dc_codes, ac_codes)
        else:
            body = raw[starts[u] : starts[u] + rooms[u]]
            if last_bits[u]:  # ones fill the last byte
                body = body[:-1] + bytes([body[-1] | (0xFF >> last_bits[u])])
        parts.append(body.replace(b"\xff", b"\xff\x00"))
        parts.append(bytes([0xFF, 0xD0 + (u & 7)]))
    for u in range(units, wide * high):  # units of zeros fill the rectangle
        parts.append(_slow_unit(bytes([128]) * UNIT, dc_codes, ac_codes).replace(b"\xff", b"\xff\x00"))
        parts.append(bytes([0xFF, 0xD0 + (u & 7)]))
    parts.pop()
    head = b"\xff\xd8" + _segment(0xFE, b"payload %d" % len(payload)) + _segment(0xDB, b"\x00" + bytes([STEP]) * 64)
    head += _segment(0xC0, struct.pack(">BHHB", 8, 8 * high, 8 * wide, 3) + b"".join(bytes([c, 0x11, 0]) for c in (1, 2, 3)))
    head += _huffman_segment(0x00, DC_BITS) + _huffman_segment(0x10, AC_BITS) + _segment(0xDD, struct.pack(">H", 1))
    return head + _segment(0xDA, b"\x03\x01\x00\x02\x00\x03\x00\x00\x3f\x00") + b"".join(parts) + b"\xff\xd9"


def _slow_unit(unit: bytes, dc_codes: dict, ac_codes: dict) -> bytes:
    """One unit's entropy-coded bytes, with runs of zeros."""
    bits = ""

    def put(code: tuple[int, int], v: int = 0, size: int = 0) -> str:
        out = format(code[0], f"0{code[1]}b")
        return out + (format(v if v >= 0 else v + (1 << size) - 1, f"0{size}b") if size else "")

    for block in range(0, len(unit), 64):
        values = [b - 128 for b in unit[block : block + 64]]
        size = abs(values[0]).bit_length()
        bits += put(dc_codes[size], values[0], size)
        run = 0
        last = max((k for k in range(1, 64) if values[k]), default=0)
        for k in range(1, last + 1):
            if values[k] == 0:
                run += 1
                continue
            while run > 15:
                bits += put(ac_codes[0xF0])
                run -= 16
            size = abs(values[k]).bit_length()
            bits += put(ac_codes[run * 16 + size], values[k], size)
            run = 0
        if last < 63:
            bits += put(ac_codes[0x00])
    bits += "1" * (-len(bits) % 8)
    return int(bits, 2).to_bytes(len(bits) // 8, "big")


class Header:
    """What the markers before the scan say."""

    def __init__(self, data: bytes):
        self.quant: dict[int, bytes] = {}
        self.huffman: dict[int, tuple[bytes, bytes]] = {}
        self.restart, self.comment, at = 0, b"", 2
        if data[:2] != b"\xff\xd8":
            raise ValueError("no start of image")
        while True:
            marker, size = data[at + 1], struct.unpack_from(">H", data, at + 2)[0]
            body = data[at + 4 : at + 2 + size]
            at += 2 + size
            if marker == 0xDB:
                while body:
                    n = 128 if body[0] >> 4 else 64
                    self.quant[body[0] & 15], body = body[1 : 1 + n], body[1 + n :]
            elif marker == 0xC4:
                while body:
                    n = sum(body[1:17])
                    self.huffman[body[0]], body = (body[1:17], body[17 : 17 + n]), body[17 + n :]
            elif marker == 0xC0:
                _, self.height, self.width, n = struct.unpack_from(">BHHB", body)
                self.parts = {body[6 + 3 * i]: (body[7 + 3 * i], body[8 + 3 * i]) for i in range(n)}
            elif marker == 0xDD:
                self.restart = struct.unpack(">H", body)[0]
            elif marker == 0xFE:
                self.comment = body
            elif marker == 0xDA:
                self.scan = [(body[1 + 2 * i], body[2 + 2 * i]) for i in range(body[0])]
                break
            elif 0xC1 <= marker <= 0xCF and marker != 0xC8:
                raise ValueError("not a baseline file")
        if len(self.scan) > 1 and any(s != 0x11 for s, _ in self.parts.values()) or len(self.scan) != len(self.parts):
            raise ValueError("only one scan without subsampling is read")
        self.data_at = at
        self.units = -(-self.width // 8) * -(-self.height // 8)


def _lookup(table: tuple[bytes, bytes]):
    """For every 16 bits: bits of the code * 256 + symbol."""
    import numpy as np

    out, code, k = np.zeros(65536, np.int32), 0, 0
    for n, count in enumerate(table[0], 1):
        for _ in range(count):
            out[code << (16 - n) : (code + 1) << (16 - n)] = n * 256 + table[1][k]
            code, k = code + 1, k + 1
        code <<= 1
    return out


def read_coefficients(files: list[bytes]) -> list:
    """For each file (units, blocks, 64) coefficients in zigzag order; intervals of all files run in lock step."""
    import numpy as np

    heads = [Header(f) for f in files]
    groups: dict = {}
    for i, h in enumerate(heads):
        tables = tuple((h.huffman[t >> 4], h.huffman[0x10 | (t & 15)]) for _, t in h.scan)
        groups.setdefault((tables, h.restart or 0 if h.restart else -h.units), []).append(i)
    out: list = [None] * len(files)
    for (tables, per), members in groups.items():
        per = abs(per) or 1
        segments, lanes = [], []
        for i in members:
            end = len(files[i]) - 2 if files[i].endswith(b"\xff\xd9") else len(files[i])
            body = files[i][heads[i].data_at : end]
            found = _intervals(body) if heads[i].restart else [body]
            segments += [x.replace(b"\xff\x00", b"\xff") for x in found]
            lanes.append((i, len(found)))
        counts = []
        for i, n in lanes:
            counts += [per] * (n - 1) + [heads[i].units - per * (n - 1)]
        decoded = _lock_step(segments, tables, per, np.asarray(counts))
        at = 0
        for i, n in lanes:
            whole = decoded[at : at + n].reshape(-1, len(tables), 64)[: heads[i].units]
            out[i], at = whole, at + n
    return out


def _intervals(body: bytes) -> list[bytes]:
    """The scan cut at its restart markers, which are the only 0xFF followed by 0xD0 to 0xD7."""
    import numpy as np

    data = np.frombuffer(body, np.uint8)
    cut = np.flatnonzero((data[:-1] == 0xFF) & ((data[1:] & 0xF8) == 0xD0))
    starts, stops = [0, *(cut + 2).tolist()], [*cut.tolist(), len(body)]
    return [body[a:b] for a, b in zip(starts, stops)]


def _lock_step(segments: list[bytes], tables: tuple, per: int, counts):
    """(intervals, per * components, 64) coefficients; DC prediction starts anew in each interval."""
    import numpy as np

    n, parts = len(segments), len(tables)
    blocks = per * parts
    out = np.zeros((n, blocks, 64), np.int16)
    sizes = np.fromiter(map(len, segments), np.int64, n)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    data = np.frombuffer(b"".join(segments) + b"\xff" * 8, np.uint8).astype(np.uint64)
    window = np.zeros(len(data) - 4, np.uint64)  # five bytes from each byte on
    for k in range(5):
        window |= data[k : k + len(window)] << np.uint64(32 - 8 * k)
    window = window.view(np.int64)
    luts = [(_lookup(d), _lookup(a)) for d, a in tables]
    bit = starts[:-1] * 8
    previous = np.zeros((parts, n), np.int64)
    flat = out.reshape(-1)
    for block in range(blocks):
        dc, ac = luts[block % parts]
        alive = np.flatnonzero(counts > block // parts)
        pos = bit[alive]
        got = window[pos >> 3]
        entry = dc[(got >> (24 - (pos & 7))) & 0xFFFF]
        pos += entry >> 8
        size = (entry & 15).astype(np.int64)
        previous[block % parts, alive] += _extended(window, pos, size)
        pos += size
        flat[(alive * blocks + block) * 64] = previous[block % parts, alive]
        k = np.ones(len(alive), np.int64)
        base = (alive * blocks + block) * 64
        lane = alive
        while len(lane):
            got = window[pos >> 3]
            entry = ac[(got >> (24 - (pos & 7))) & 0xFFFF]
            symbol = entry & 255
            pos += entry >> 8
            size = (symbol & 15).astype(np.int64)
            k += symbol >> 4
            value = _extended(window, pos, size)
            pos += size
            if symbol.min() > 0:  # the usual step: neither ends of blocks nor long runs
                flat[base + np.minimum(k, 63)] = value  # a run of 16 zeros sets a zero
                k += 1
                over = k > 63
            else:
                some = symbol > 0
                flat[(base + np.minimum(k, 63))[some]] = value[some]
                k += 1
                over = ~some | (k > 63)
            if over.any():
                bit[lane[over]] = pos[over]
                stay = ~over
                lane, pos, k, base = lane[stay], pos[stay], k[stay], base[stay]
    return out


def _extended(window, pos, size):
    """The signed values of the next `size` bits."""
    raw = (window[pos >> 3] >> (40 - (pos & 7) - size)) & ((1 << size) - 1)
    return raw - ((raw < (1 << size >> 1)) & (size > 0)) * ((1 << size) - 1)


def thumbnail(coefficients, head: Header):
    """DC-only luminance: one pixel a block."""
    import numpy as np

    wide = -(-head.width // 8)
    dc = coefficients[:, 0, 0].astype(np.int64) * head.quant[head.parts[head.scan[0][0]][1]][0]
    return np.clip(128 + dc // 8, 0, 255).astype(np.uint8).reshape(-1, wide)


def _means(picture, parts: int, axis: int):
    """Mean of all pixels of each of `parts` stretches along an axis; a shorter axis repeats its pixels."""
    import numpy as np

    n = picture.shape[axis]
    starts = np.arange(parts) * n // parts
    if n < parts:
        return np.take(picture, starts, axis)
    sizes = np.diff([*starts, n])
    return np.add.reduceat(picture, starts, axis) / (sizes[:, None] if axis == 0 else sizes)


def difference_hash(picture) -> str:
    """64 bits: whether each of 8x8 cells of the thumbnail is brighter than its right neighbour, a cell being the mean of all its pixels."""
    import numpy as np

    cell = _means(_means(picture.astype(np.float64), 8, 0), 9, 1)
    return np.packbits(cell[:, :-1] > cell[:, 1:]).tobytes().hex()


def padded(text: str) -> tuple[bytes, int]:
    raw = text.encode()
    return raw + b" " * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw)), len(raw)


def store(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): each whole text as a baseline JPEG file."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                made = [padded(t) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([n for _, n in made], pa.int64()), pa.array([write_jpeg(p) for p, _ in made], pa.binary())], names=["doc_id", "n_bytes", "media"])

    return plain(docs, "doc_id", "text").mapInArrow(run, extended(docs.select("doc_id").schema, "n_bytes long, media binary"))


def describe(media: DataFrame) -> DataFrame:
    """media columns (doc_id, n_bytes, media) read back: payload, width, height, thumbnail hash and digests."""
    ship(media.sparkSession)

    def block(part: pa.RecordBatch) -> pa.RecordBatch:
        import numpy as np

        files = part.column("media").to_pylist()
        rows = []
        for data, coefficients in zip(files, read_coefficients(files)):
            head = Header(data)
            length = int(head.comment.split()[1])
            payload = (coefficients.reshape(-1)[:length] + 128).astype(np.uint8).tobytes()
            dhash = difference_hash(thumbnail(coefficients, head))
            rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(data), hashlib.sha256(data).hexdigest(), f"{head.width}x{head.height}:{dhash}", head.width, head.height, dhash))
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.string()]
        columns = [pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)]
        return pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("n_bytes"), *columns], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = [x.as_buffer().size for x in batch.column("media")]
            at, total = 0, 0
            for i, s in enumerate(sizes):
                total += s
                if total >= BLOCK_BYTES or i == len(sizes) - 1:
                    yield block(batch.slice(at, i + 1 - at))
                    at, total = i + 1, 0

    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height", "thumbnail_hash"]
    schema = extended(media.select("doc_id", "n_bytes").schema, "payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int, thumbnail_hash string")
    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, schema)


def op3_media_jpeg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return describe(store(documents(spark, sf_dir)))


QUERIES = {"op3_media_jpeg": op3_media_jpeg}
