import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
import pytest

from tracewalk.llm import media
from tracewalk.llm.common import text_bytes

TEXTS = ["", "a", "a" * 64, "a" * 65, "\x00" * 300, "é" * 500, "b" * 63 + "\x80\x80", "À" * 900, ("x" + "\u0080" * 40) * 9, "The end.\n" * 4000]


def test_payloads_survive():
    images = media.store(*text_bytes(pa.array(TEXTS)))
    for text, (head, rows) in zip(TEXTS, media.read_all(images), strict=True):
        raw = text.encode()
        n, body = media.payload(head, rows)
        assert n == len(raw) and body == raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))


def test_query_columns(odd):
    got = {r["n_bytes"]: r for r in media.media_columns(odd).collect()}
    empty = got[0]
    assert empty["payload_bytes"] == 64 and empty["payload_sha256"] == hashlib.sha256(bytes(64)).hexdigest() and empty["tail_crc32"] == zlib.crc32(bytes(64))
    same = [r for r in media.media_columns(odd).collect() if r["doc_id"] in (1, 2)]
    assert same[0]["media_sha256"] == same[1]["media_sha256"] and same[0]["feature"] == same[1]["feature"]
    assert media.media_columns(odd.limit(0)).count() == 0


def colour_image(restart: int) -> tuple[bytes, np.ndarray]:
    """A small image of three components, luma 2x1, written bit by bit with this module's tables."""
    rng = np.random.default_rng(0)
    wide, high = 3, 2
    blocks = np.zeros((wide * high, 4, 64), int)
    blocks[:, :, 0] = rng.integers(-40, 40, (wide * high, 4))
    blocks[:, :, 5] = rng.integers(-3, 4, (wide * high, 4))
    blocks[:, :, 40] = rng.integers(-200, 200, (wide * high, 4))
    code, length = media._CODE, media._LENGTH
    bits, out, last, number = "", b"", [0, 0, 0], 0

    def close():
        nonlocal bits
        bits += "1" * (-len(bits) % 8)
        raw = bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\x00")
        bits = ""
        return raw

    def put(symbol, value, size):
        nonlocal bits
        bits += format(code[symbol], f"0{length[symbol]}b")
        if size:
            bits += format(value if value > 0 else value + (1 << size) - 1, f"0{size}b")

    for m in range(wide * high):
        if restart and m and m % restart == 0:
            out += close() + bytes([0xFF, 0xD0 + number % 8])
            number, last = number + 1, [0, 0, 0]
        for i, c in enumerate((0, 0, 1, 2)):
            diff = int(blocks[m, i, 0]) - last[c]
            last[c] = int(blocks[m, i, 0])
            put(abs(diff).bit_length(), diff, abs(diff).bit_length())
            run = 0
            for k in range(1, 64):
                v = int(blocks[m, i, k])
                if not v:
                    run += 1
                    continue
                while run > 15:
                    put(256 + 0xF0, 0, 0)
                    run -= 16
                size = abs(v).bit_length()
                put(256 + 16 * run + size, v, size)
                run = 0
            if run:
                put(256, 0, 0)
    out += close() + b"\xff\xd9"
    seg = lambda marker, body: struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body
    frame = struct.pack(">BHHB", 8, high * 8, wide * 16, 3) + bytes([1, 0x21, 0, 2, 0x11, 0, 3, 0x11, 0])
    head = b"\xff\xd8" + seg(0xDB, bytes([0]) + b"\x08" + b"\x01" * 63) + seg(0xC0, frame) + seg(0xC4, media.TABLES) + (seg(0xDD, struct.pack(">H", restart)) if restart else b"") + seg(0xDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0]))
    return head + out, blocks.reshape(-1, 64)


@pytest.mark.parametrize("restart", [0, 1, 4])
def test_colour_images(restart):
    image, blocks = colour_image(restart)
    head, rows = media.read_all([image])[0]
    assert np.array_equal(rows, blocks)
    small = media.thumbnail(head, rows)
    assert small.shape == (2, 6)
    assert small[0, 1] == np.clip(blocks[1, 0] * 8 / 8 + 128, 0, 255) and small[0, 2] == blocks[4, 0] + 128 and small[1, 0] == blocks[12, 0] + 128


def test_broken_images_give_nulls(spark):
    image, _ = colour_image(0)
    df = spark.createDataFrame([(1, bytearray(image)), (2, None), (3, bytearray(b"nothing")), (4, bytearray(image[:-20]))], "doc_id long, media binary")
    got = {r["doc_id"]: r["feature"] for r in media.media_features(df).collect()}
    assert got[1] and got[2] is None and got[3] is None and got[4] is None
    with pytest.raises(ValueError):
        media.parse(image.replace(b"\xff\xc0", b"\xff\xc2"))


def test_store_then_features(spark, documents):
    stored = media.store_media(documents.limit(20))
    assert media.media_features(stored).where("feature is not null").count() == 20
