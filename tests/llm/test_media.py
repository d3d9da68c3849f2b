import hashlib
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from loopsql.llm import media
from loopsql.llm import webp_lossless as webp

RNG = np.random.default_rng(3)
NOISE = RNG.integers(0, 1 << 32, (13, 17), dtype=np.uint32)
SMOOTH = ((np.arange(13)[:, None] * 5 + np.arange(17)[None, :] * 3) % 256).astype(np.uint32) * np.uint32(0x010101) | np.uint32(0xFF000000)
IMAGES = [NOISE, SMOOTH, np.tile(SMOOTH, (3, 2)), np.full((5, 7), 0x12345678, np.uint32), NOISE[:1, :1]]


def same(image, options=None):
    assert (webp.decode(webp.encode(image, options)) == image).all()


@pytest.mark.parametrize("image", IMAGES)
def test_plain_cache_and_references(image):
    for o in (webp.Options(), webp.Options(cache_bits=4), webp.Options(back_references=True), webp.Options(cache_bits=3, back_references=True, tile_bits=2)):
        same(image, o)


@pytest.mark.parametrize("mode", range(14))
def test_predictors(mode):
    for image in IMAGES:
        n = webp.split_size(image.shape[1], 2) * webp.split_size(image.shape[0], 2)
        same(image, webp.Options([(webp.PREDICTOR, 2, np.full(n, mode << 8 | 0xFF000000))]))


def test_colour_transforms():
    for image in IMAGES:
        n = webp.split_size(image.shape[1], 3) * webp.split_size(image.shape[0], 3)
        table = RNG.integers(0, 1 << 24, n).astype(np.uint32) | np.uint32(0xFF000000)
        same(image, webp.Options([(webp.CROSS_COLOUR, 3, table), (webp.SUBTRACT_GREEN,)], back_references=True))


@pytest.mark.parametrize("colours", [1, 2, 3, 4, 5, 16, 17, 200])
def test_palettes(colours):
    image = RNG.integers(0, 1 << 32, colours, dtype=np.uint32)[RNG.integers(0, colours, (9, 21))]
    same(image, webp.Options([(webp.PALETTE,)], cache_bits=5, back_references=True))


def test_predictor_values():
    """Hand-checked values of the select, clamped and averaging predictors."""
    left, top, corner = 0x00102030, 0x00405060, 0x00203040
    assert webp.predicted(12, left, top, 0, corner) == 0x00304050
    assert webp.predicted(7, left, top, 0, corner) == 0x00283848
    assert webp.predicted(11, left, top, 0, corner) == top
    assert webp.predicted(13, left, top, 0, corner) == 0x002C3C4C


def padded(b):
    return b.ljust(max(64, -(-len(b) // 64) * 64), b"\0")


@settings(max_examples=60, deadline=None)
@given(st.one_of(st.binary(max_size=900), st.text(alphabet="ab c", max_size=900).map(str.encode), st.lists(st.sampled_from([b"the quick ", b"brown fox ", b"\xff\0", b"x" * 70]), max_size=90).map(b"".join)))
def test_bytes(payload):
    assert webp.payload_of(webp.decode(webp.encode_bytes(padded(payload)))) == padded(payload)


def test_stored_bytes_use_the_format(monkeypatch):
    """Text goes through copies and prefix codes of several lengths, few different bytes through the palette."""
    text = " ".join(f"word{i % 97} other{i % 13} {i * i % 1009}" for i in range(5000)).encode()
    seen = []
    plain = webp.Prefix.__init__
    monkeypatch.setattr(webp.Prefix, "__init__", lambda self, lengths: seen.append({n for n in lengths if n}) or plain(self, lengths))
    file = webp.encode_bytes(padded(text))
    assert len(file) < len(text) / 2 and len(webp.copies(np.frombuffer(text, np.uint8))) > 100
    assert webp.payload_of(webp.decode(file)) == padded(text) and max(map(len, seen)) > 4
    assert len(webp.encode_bytes(padded(b"0123456789" * 500))) < 200  # two pixels in one


def test_waves_restore_what_predictors_took():
    rng = np.random.default_rng(9)
    for width, height in ((1, 9), (9, 1), (2, 2), (23, 31), (64, 5)):
        pixels = rng.integers(0, 1 << 32, width * height, dtype=np.uint32)
        modes = rng.integers(0, 16, webp.split_size(width, 2) * webp.split_size(height, 2)).astype(np.uint32) << 8
        taken = webp.predict_pass(pixels, width, height, modes, 2, False)
        assert (webp.predict_pass(taken, width, height, modes, 2, True) == pixels).all()
        one, two = ([int(x) for x in v] for v in (pixels, taken))
        for at in range(width + 1, width * height):
            y, x = divmod(at, width)
            if x:
                mode = int(modes[(y >> 2) * webp.split_size(width, 2) + (x >> 2)]) >> 8
                p = webp.predicted(mode, one[at - 1], one[at - width], one[at - width + 1], one[at - width - 1])
                assert two[at] == webp.joined((a - b) & 255 for a, b in zip(webp.channels(one[at]), webp.channels(p), strict=True))


def test_broken_files():
    good = webp.encode_bytes(padded(b"some text that is not very long, but long enough " * 9))
    for k in [*range(0, 20, 7), *range(26, len(good), 7)]:  # but for the size of the image
        bad = good[:k] + bytes([good[k] ^ 0x5A]) + good[k + 1 :]
        try:
            webp.decode_all(bad)
        except (ValueError, IndexError):
            pass
        try:
            webp.decode_all(good[:k])
            raise AssertionError("a cut file was read")
        except (ValueError, IndexError):
            pass


def test_long_payloads():
    text = "ab" * (33 * webp.MAX_SIDE) + "".join(chr(97 + i * i % 23) for i in range(90_000))
    n, size, file = media.text_image(text)
    assert n == len(text) > webp.MOST and file.count(b"WEBPVP8L") == 2
    assert webp.payload_of(webp.decode_all(file)) == text.encode().ljust(size, b"\0")


def test_stored_features(docs, texts, no_docs):
    got = media.stored_features(docs).collect()
    assert len(got) == len(texts) and media.stored_features(no_docs).count() == 0
    by_id = dict(texts)
    for r in got:
        raw = (by_id[r.doc_id] or "").encode()
        payload = raw.ljust(max(64, -(-len(raw) // 64) * 64), b"\0")
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    one = {(r.media_sha256, r.feature) for r in got if r.doc_id in (1, 2)}
    assert len(one) == 1


def test_decode_column(spark, tmp_path):
    rows = [(1, webp.encode(NOISE, webp.Options(cache_bits=2))), (2, None), (3, b"not an image at all, really"), (4, b"")]
    got = {r.id: r for r in media.decode_images(spark.createDataFrame(rows, "id long, media binary"), "id", "media").collect()}
    assert (got[1].width, got[1].height, got[1].pixels) == (17, 13, NOISE.view(np.int32).ravel().tolist())
    assert got[2].pixels is None and got[2].error is None and got[3].error and got[4].error
    kept = media.write_pixels(spark.createDataFrame(rows, "id long, media binary"), f"file://{tmp_path}/pixels")
    assert {r.id: r.pixels for r in kept.collect()} == {i: got[i].pixels for i in got}


def test_copies_are_read_without_a_call_for_each_number(monkeypatch):
    """A payload of many copies: a few hundred reads for the codes, however many copies follow, and none that sorting by hash would spoil."""

    rng = np.random.default_rng(4)
    words = [bytes(rng.integers(97, 123, n, dtype=np.uint8)) + b" " for n in rng.integers(7, 30, 40)]
    payload = b"".join(words[k] for k in rng.integers(0, 40, 4000))
    payload = payload.ljust(-(-len(payload) // 64) * 64, b"\0")
    reads = []
    number, coded = webp.Reader.read, webp.Prefix.read
    monkeypatch.setattr(webp.Reader, "read", lambda self, n: reads.append(n) or number(self, n))
    monkeypatch.setattr(webp.Prefix, "read", lambda self, bits: reads.append(0) or coded(self, bits))
    assert len(webp.copies(np.frombuffer(payload, np.uint8))) > 2000
    assert webp.payload_of(webp.decode_all(webp.encode_payload(payload))) == payload
    assert len(reads) < 2000
    monkeypatch.setattr(webp, "SPREAD", np.uint64(0))  # all hashes collide
    assert webp.payload_of(webp.decode_all(webp.encode_payload(payload))) == payload


def test_bits_are_packed_as_one_by_one():

    rng = np.random.default_rng(6)
    sizes = rng.integers(0, 33, 3000)
    values = rng.integers(0, 1 << 32, 3000) & ((1 << sizes) - 1)
    bits = webp.Writer()
    bits.write(5, 3)
    bits.extend(values, sizes)
    whole, at = 5, 3
    for v, n in zip(values.tolist(), sizes.tolist(), strict=True):
        whole, at = whole | v << at, at + n
    assert bits.getvalue() == whole.to_bytes(at + 7 >> 3, "little") and webp.Writer().getvalue() == b""
