"""Media columns: baseline JPEG written and read in numpy.

A payload is stored losslessly as the quantised coefficients of grey baseline images: 64 bytes are one 8x8 block, in scan
order, each coefficient being the byte less 128. Restart markers end every RESTART blocks, so that a whole Arrow slice of
images is Huffman-decoded in lock step, one lane for each restart interval. The reader takes any baseline image of one scan
(several components, subsampling, any tables, with or without restart markers) and derives the DC-only luminance
thumbnail and a 64-bit difference hash of it.

A null text is an empty one; an empty payload is one block of bytes 0. Equal texts give equal values. Payloads over
4 GB (65,535 pixels a side) and progressive or arithmetic images and those of several scans are refused with a ValueError; a null or broken media value
gives null features. Repeated rows give repeated results and other columns are passed by.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracewalk.llm.common import steps, text_bytes

RESTART, UNIT, SIDE = 4, 64, 8191
#: Symbols of this writer's Huffman tables by a rule: sizes 1 to 8 without a run get 4 bits, all other AC symbols 9, DC sizes 4.
DC_SYMBOLS = list(range(12))
AC_SHORT = list(range(1, 9))
AC_LONG = [0x00, 0xF0, 0x09, 0x0A] + [16 * run + size for run in range(1, 16) for size in range(1, 11)]


def _dht(kind: int, by_length: dict[int, list[int]]) -> bytes:
    return bytes([kind]) + bytes(len(by_length.get(n, ())) for n in range(1, 17)) + bytes(x for n in sorted(by_length) for x in by_length[n])


TABLES = _dht(0x00, {4: DC_SYMBOLS}) + _dht(0x10, {4: AC_SHORT, 9: AC_LONG})


def canonical(counts: bytes, symbols: bytes) -> list[tuple[int, int, int]]:
    """(code, length, symbol) of a table as its marker gives it."""
    out, code, at = [], 0, 0
    for length in range(1, 17):
        for symbol in symbols[at : at + counts[length - 1]]:
            out.append((code, length, symbol))
            code += 1
        at += counts[length - 1]
        code <<= 1
    return out


def _writer_codes() -> tuple[np.ndarray, np.ndarray]:
    code, length = np.zeros(512, np.int64), np.zeros(512, np.int64)
    at = 0
    for base in (0, 256):
        counts = TABLES[at + 1 : at + 17]
        n = sum(counts)
        for c, k, s in canonical(counts, TABLES[at + 17 : at + 17 + n]):
            code[base + s], length[base + s] = c, k
        at += 17 + n
    return code, length


_CODE, _LENGTH = _writer_codes()
_BITS = np.array([int(x).bit_length() for x in range(2048)])


def header(width: int, height: int, n_bytes: int) -> bytes:
    def segment(marker: int, body: bytes) -> bytes:
        return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body

    return b"\xff\xd8" + segment(0xFE, b"n_bytes" + struct.pack(">Q", n_bytes)) + segment(0xDB, bytes([0]) + b"\x01" * 64) + segment(0xC0, struct.pack(">BHHB", 8, height, width, 1) + bytes([1, 0x11, 0])) + segment(0xC4, TABLES) + segment(0xDD, struct.pack(">H", RESTART)) + segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0]))


def encode_scans(blocks: np.ndarray, per_image: np.ndarray) -> list[bytes]:
    """Entropy-coded data, with restart markers and the end marker, of grey images of per_image blocks each (int16 rows of 64)."""
    n = len(blocks)
    image = np.repeat(np.arange(len(per_image)), per_image)
    first = np.cumsum(per_image) - per_image
    inside = np.arange(n) - first[image]
    value = blocks.astype(np.int64)
    value[:, 0] -= np.where(inside % RESTART == 0, 0, np.append(0, value[:-1, 0]))
    segments = -(-per_image // RESTART)
    segment_of = (np.cumsum(segments) - segments)[image] + inside // RESTART
    flat = value.reshape(-1)
    keep = flat != 0
    keep[::64] = True
    at = np.flatnonzero(keep)
    k = at & 63
    run = np.where(k == 0, 0, np.diff(at, prepend=-1) - 1)
    v = flat[at]
    size = _BITS[np.abs(v)]
    symbol = np.where(k == 0, size, 256 + 16 * (run & 15) + size)
    bits = (_CODE[symbol] << size) | np.where(v < 0, v + (1 << size) - 1, v)
    length = _LENGTH[symbol] + size
    where = at >> 6
    long_runs = np.flatnonzero(run > 15)
    ended = np.flatnonzero(blocks[:, 63] == 0)
    if len(long_runs) or len(ended):
        times = run[long_runs] >> 4
        place = np.concatenate([np.repeat(long_runs, times), np.searchsorted(at, ended * 64 + 64)])
        extra = np.concatenate([np.full(int(times.sum()), 256 + 0xF0), np.full(len(ended), 256)])
        own = np.concatenate([np.repeat(where[long_runs], times), ended])
        order = np.argsort(place * 2 + (extra == 256 + 0xF0), kind="stable")  # an end of block precedes what opens the next one
        bits, length, where = (np.insert(a, place[order], b[order]) for a, b in ((bits, _CODE[extra]), (length, _LENGTH[extra]), (where, own)))
    token_segment = segment_of[where]
    upto = np.cumsum(length)
    opens = np.flatnonzero(np.diff(token_segment, prepend=-1))
    closes = np.append(opens[1:], len(length)) - 1
    base = upto[opens] - length[opens]
    n_bits = upto[closes] - base
    n_bytes = (n_bits + 7) >> 3
    start = np.cumsum(n_bytes) - n_bytes
    off = upto - length - base[token_segment] + start[token_segment] * 8
    first_byte = off >> 3
    word = bits << (40 - length - (off & 7))
    heads = np.flatnonzero(np.diff(first_byte, prepend=-1))
    total = np.add.reduceat(word, heads)
    where_byte = first_byte[heads]
    out = np.zeros(int(n_bytes.sum()) + 5, np.int64)
    for i in range(5):
        out[where_byte + i] += (total >> (32 - 8 * i)) & 255
    out = out[:-5]
    out[start + n_bytes - 1] |= (1 << ((8 - n_bits % 8) % 8)) - 1
    stuffed = out == 255
    seg_of_byte = np.repeat(np.arange(len(start)), n_bytes)
    place = np.arange(len(out)) + np.cumsum(stuffed) - stuffed + 2 * seg_of_byte
    size_all = len(out) + int(stuffed.sum()) + 2 * len(start)
    media = np.zeros(size_all, np.uint8)
    media[place] = out
    ends = place[start + n_bytes - 1] + 1 + stuffed[start + n_bytes - 1]
    number = np.arange(len(start)) - np.repeat(np.cumsum(segments) - segments, segments)
    last = np.cumsum(segments) - 1
    mark = 0xD0 + number % 8
    mark[last] = 0xD9
    media[ends], media[ends + 1] = 0xFF, mark
    raw, cut = media.tobytes(), np.append(0, ends[last] + 2)
    return [raw[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]


def store(data: np.ndarray, offsets: np.ndarray) -> list[bytes]:
    """An image for each payload of a buffer."""
    n_bytes = np.diff(offsets)
    units = np.maximum(1, -(-n_bytes // UNIT))
    wide = np.ceil(np.sqrt(units)).astype(np.int64)
    high = -(-units // wide)
    if len(units) and wide.max() > SIDE:
        raise ValueError("a payload is too large for one image")
    per_image = wide * high
    start = np.cumsum(per_image) - per_image
    blocks = np.zeros(int(per_image.sum()) * UNIT, np.int16)
    shift = start * UNIT - offsets[:-1]
    padded = np.repeat(start * UNIT, units * UNIT) + (np.arange(int(units.sum()) * UNIT) - np.repeat((np.cumsum(units) - units) * UNIT, units * UNIT))
    blocks[padded] = -128
    blocks[np.arange(len(data)) + np.repeat(shift, n_bytes)] = data.astype(np.int16) - 128
    scans = encode_scans(blocks.reshape(-1, UNIT), per_image)
    return [header(int(8 * w), int(8 * h), int(n)) + scan for w, h, n, scan in zip(wide, high, n_bytes, scans, strict=True)]


_LAYOUTS: dict[bytes, dict] = {}


def parse(media: bytes) -> dict:
    """Markers of a baseline image: size, components, tables, restart interval and where the scan lies."""
    scan = media.find(b"\xff\xda")
    if media[:2] != b"\xff\xd8" or scan < 0:
        raise ValueError("not a JPEG image")
    at, out = 2, {"restart": 0, "quant": {}, "huff": {}, "note": b""}
    while True:
        if at + 4 > len(media) or media[at] != 0xFF:
            raise ValueError("a marker is missing")
        marker, size = media[at + 1], struct.unpack_from(">H", media, at + 2)[0]
        if marker == 0xFF:
            at += 1
            continue
        body = media[at + 4 : at + 2 + size]
        if marker == 0xFE:
            out["note"] = body
        elif marker == 0xDB:
            while body:
                wide = body[0] >> 4
                n = 128 if wide else 64
                out["quant"][body[0] & 15] = np.frombuffer(body[1 : 1 + n], ">u2" if wide else np.uint8).astype(np.int64)
                body = body[1 + n :]
        elif marker == 0xC0:
            _, out["height"], out["width"], n = struct.unpack_from(">BHHB", body)
            out["components"] = [(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)]
        elif 0xC1 <= marker <= 0xCF and marker not in (0xC4, 0xC8, 0xCC):
            raise ValueError("only baseline images can be read")
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                out["huff"][body[0]] = body[1 : 17 + n]
                body = body[17 + n :]
        elif marker == 0xDD:
            out["restart"] = struct.unpack(">H", body)[0]
        elif marker == 0xDA:
            out["order"] = [(body[1 + 2 * i], body[2 + 2 * i]) for i in range(body[0])]
            out["scan"] = at + 2 + size
            break
        at += 2 + size
    parts = {c[0]: c for c in out["components"]}
    if len(out["order"]) != len(parts):
        raise ValueError("only images of one scan can be read")
    alone = len(parts) == 1
    units = []  # component, DC table, AC table of each block of an MCU
    for i, (c, tables) in enumerate(out["order"]):
        _, h, v, _ = parts[c]
        units += [(i, tables >> 4, tables & 15)] * (1 if alone else h * v)
    out["units"] = units
    top_h, top_v = (1, 1) if alone else (max(c[1] for c in parts.values()), max(c[2] for c in parts.values()))
    out["mcus"] = (-(-out["width"] // (8 * top_h)), -(-out["height"] // (8 * top_v)))
    out["luma"] = (1, 1) if alone else parts[out["order"][0][0]][1:3]
    out["step"] = int(out["quant"][parts[out["order"][0][0]][3]][0])
    out["key"] = (tuple(units), tuple(sorted(out["huff"].items())))
    return out


_LOOKUPS: dict[tuple, np.ndarray] = {}


def _lookup(huff: dict[int, bytes]) -> np.ndarray:
    """length * 256 + symbol for every 16 bits, of DC tables 0 to 3 and then AC tables 0 to 3."""
    key = tuple(sorted(huff.items()))
    if key not in _LOOKUPS:
        if len(_LOOKUPS) > 16:
            _LOOKUPS.clear()
        out = np.zeros((8, 1 << 16), np.int64)
        for kind, body in huff.items():
            row = out[(kind & 3) + 4 * (kind >> 4)]
            for code, length, symbol in canonical(body[:16], body[16:]):
                row[code << (16 - length) : (code + 1) << (16 - length)] = length * 256 + symbol
        _LOOKUPS[key] = out.reshape(-1)
    return _LOOKUPS[key]


def _lanes(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Scan data without stuffed bytes and markers, and where each restart interval begins."""
    ff = np.flatnonzero(raw[:-1] == 0xFF)
    after = raw[ff + 1]
    keep = np.ones(len(raw), bool)
    keep[ff[after == 0] + 1] = False
    marks = ff[after != 0]
    keep[marks] = keep[marks + 1] = False
    upto = np.cumsum(keep)
    return raw[keep], np.append(0, upto[marks])


def decode(images: list[bytes], heads: list[dict]) -> list[np.ndarray]:
    """Quantised coefficients, rows of 64 in scan order, of images that share tables and MCU layout."""
    units = heads[0]["units"]
    lookup, per_mcu = _lookup(heads[0]["huff"]), len(units)
    part = np.array([u[0] for u in units])
    dc = np.array([u[1] for u in units]) << 16
    ac = np.array([4 + u[2] for u in units]) << 16
    data, starts, counts, total = [], [], [], []
    at = 0
    for image, head in zip(images, heads, strict=True):
        raw, begin = _lanes(np.frombuffer(image, np.uint8, offset=head["scan"]))
        mcus = head["mcus"][0] * head["mcus"][1]
        each = head["restart"] or mcus
        n = -(-mcus // each)
        if len(begin) < n:
            raise ValueError("the scan ends too early")
        starts.append(begin[:n] + at)
        counts.append(np.minimum(each, mcus - np.arange(n) * each) * per_mcu)
        total.append(mcus * per_mcu)
        data.append(raw)
        at += len(raw)
    data.append(np.full(8, 255, np.uint8))
    buffer = np.concatenate(data).astype(np.int64)
    window = (buffer[:-4] << 32) | (buffer[1:-3] << 24) | (buffer[2:-2] << 16) | (buffer[3:-1] << 8) | buffer[4:]
    pos, left = np.concatenate(starts) * 8, np.concatenate(counts)
    limit = len(window) * 8 - 1
    base = (np.cumsum(left) - left) * 64
    out = np.zeros(int(left.sum()) * 64, np.int16)
    last = np.zeros((len(left), int(part.max()) + 1), np.int64)
    lane, k, unit = np.arange(len(left)), np.zeros(len(left), np.int64), np.zeros(len(left), np.int64)
    single = per_mcu == 1
    while len(lane):
        w, shift = window[pos >> 3], pos & 7
        is_dc = k == 0
        table = np.where(is_dc, dc[0], ac[0]) if single else np.where(is_dc, dc[unit], ac[unit])
        entry = lookup[table + ((w >> (24 - shift)) & 0xFFFF)]
        if not entry.all():
            raise ValueError("a code isn't in its table")
        length, symbol = entry >> 8, entry & 255
        size = symbol & 15
        v = (w >> (40 - shift - length - size)) & ((1 << size) - 1)
        v -= np.where((size > 0) & (v < (1 << size) >> 1), (1 << size) - 1, 0)
        if is_dc.any():
            d = np.flatnonzero(is_dc)
            c = 0 if single else part[unit[d]]
            last[lane[d], c] += v[d]
            v[d] = last[lane[d], c]
            symbol[d] = size[d] | 0x100
        k += (symbol >> 4) & 15
        ended = symbol == 0
        put = np.flatnonzero(size > 0) if not is_dc.any() else np.flatnonzero((size > 0) | is_dc)
        if len(put) and int(k[put].max()) > 63:
            raise ValueError("a run leaves its block")
        out[base[put] + k[put]] = v[put]
        k += 1
        pos = pos + length + size
        full = ended | (k > 63)
        if full.any():
            f = np.flatnonzero(full)
            k[f] = 0
            base[f] += 64
            left[f] -= 1
            if not single:
                unit[f] = (unit[f] + 1) % per_mcu
            if (left[f] == 0).any():
                go = left > 0
                lane, k, unit, pos, base, left = lane[go], k[go], unit[go], pos[go], base[go], left[go]
        if len(pos) and int(pos.max()) > limit:
            raise ValueError("the scan ends too early")
    cut = np.append(0, np.cumsum(total))
    rows = out.reshape(-1, 64)
    return [rows[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]


def read_all(images: list[bytes]) -> list[tuple[dict, np.ndarray]]:
    """Header and coefficients of every image; those with the same tables are decoded together."""
    heads = [parse(x) for x in images]
    groups: dict[tuple, list[int]] = {}
    for i, h in enumerate(heads):
        groups.setdefault(h["key"], []).append(i)
    out: list = [None] * len(images)
    for group in groups.values():
        for i, rows in zip(group, decode([images[i] for i in group], [heads[i] for i in group]), strict=True):
            out[i] = (heads[i], rows)
    return out


def thumbnail(head: dict, rows: np.ndarray) -> np.ndarray:
    """Mean luminance of every luma block (0 to 255), from DC coefficients alone."""
    wide, high = head["mcus"]
    h, v = head["luma"]
    dc = rows[:, 0].reshape(-1, len(head["units"]))[:, : h * v].astype(np.float64)
    grid = dc.reshape(high, wide, v, h).transpose(0, 2, 1, 3).reshape(high * v, wide * h)
    return np.clip(np.rint(grid * head["step"] / 8 + 128), 0, 255).astype(np.uint8)[: -(-head["height"] // 8), : -(-head["width"] // 8)]


def difference_hash(image: np.ndarray) -> str:
    """64 bits: whether each of 8x9 samples is darker than its right neighbour."""
    h, w = image.shape
    sample = image[np.ix_(np.arange(8) * h // 8, np.arange(9) * w // 9)]
    return np.packbits(sample[:, :-1] < sample[:, 1:]).tobytes().hex()


def features(head: dict, rows: np.ndarray) -> str:
    return f"{head['width']}x{head['height']}:{difference_hash(thumbnail(head, rows))}"


def payload(head: dict, rows: np.ndarray) -> tuple[int, bytes]:
    """n_bytes and the padded payload of an image that store() wrote."""
    n = struct.unpack(">Q", head["note"][7:15])[0]
    size = max(1, -(-n // UNIT)) * UNIT
    return n, (rows.reshape(-1)[:size] + 128).astype(np.uint8).tobytes()


def store_media(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key and the image (binary) of every text."""
    source = df.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text", 2 << 20):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(store(*text_bytes(batch.column(1))), pa.binary())], names=[key, "media"])

    return source.mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, media binary")


def media_features(df: DataFrame, media: str = "media", key: str = "doc_id") -> DataFrame:
    """key, width, height, thumbnail (binary rows), thumb_wide and feature of every image; nulls where it can't be read."""
    source = df.select(F.col(key).alias("__key"), F.col(media).alias("__media"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for x in batch.column(1).to_pylist():
                try:
                    head, rows = read_all([x or b""])[0]
                    small = thumbnail(head, rows)
                    out.append((head["width"], head["height"], small.tobytes(), small.shape[1], features(head, rows)))
                except (ValueError, KeyError, IndexError, struct.error):
                    out.append((None,) * 5)
            columns = [pa.array([r[i] for r in out], kind) for i, kind in enumerate((pa.int32(), pa.int32(), pa.binary(), pa.int32(), pa.string()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=[key, "width", "height", "thumbnail", "thumb_wide", "feature"])

    return source.mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, width int, height int, thumbnail binary, thumb_wide int, feature string")


def media_columns(df: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Store every text as an image, read the stored bytes back and describe both; narrow, no shuffle."""
    source = df.select(F.col(key).alias("__key"), F.col(text).cast("string").alias("__text"))
    names = [key, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, "__text", 2 << 20):
            images = store(*text_bytes(batch.column(1)))
            rows = []
            for image, (head, coefficients) in zip(images, read_all(images), strict=True):
                n, body = payload(head, coefficients)
                rows.append((n, len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-64:]), len(image), hashlib.sha256(image).hexdigest(), features(head, coefficients), head["width"], head["height"]))
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds))], names=names)

    return source.mapInArrow(run, f"`{key}` {df.schema[key].dataType.simpleString()}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int")
