import base64
import struct

import numpy as np
import pytest

from gapfill.llm import webp


def image(h, w, colours=None, seed=0):
    rng = np.random.default_rng(seed)
    px = rng.integers(0, 256, (h, w, 4)).astype(np.uint8)
    if colours:
        px = rng.integers(0, 256, (colours, 4)).astype(np.uint8)[rng.integers(0, colours, (h, w))]
    px[1:3] = px[0]
    return px


@pytest.mark.parametrize("options", [
    {}, {"transforms": ("green",)}, {"transforms": ("predictor",)}, {"transforms": ("cross",)},
    {"transforms": ("predictor", "cross", "green")}, {"references": True}, {"cache_bits": 5},
    {"references": True, "cache_bits": 10, "group_bits": 2}, {"group_bits": 3, "transforms": ("green", "predictor")},
])
def test_round_trip(options):
    px = image(9, 13)
    assert np.array_equal(webp.decode(webp.encode(px, **options)), px)


@pytest.mark.parametrize("colours", [1, 2, 4, 5, 16, 17, 200])
def test_palette_round_trip(colours):
    px = image(23, 21, colours)
    for more in ({}, {"references": True, "cache_bits": 3}):
        assert np.array_equal(webp.decode(webp.encode(px, transforms=("palette",), **more)), px)


def test_near_offsets_are_the_formats():
    near = webp.near_offsets()
    assert len(near) == 120 and near[:8] == [(0, 1), (1, 0), (1, 1), (-1, 1), (0, 2), (2, 0), (1, 2), (-1, 2)] and near[-1] == (8, 7)


@pytest.mark.parametrize("n", [64, 128, 6400, 1 << 20, (1 << 20) + 64])
def test_store_is_lossless_and_readable_by_both_ways(n, monkeypatch):
    payload = np.random.default_rng(n).integers(0, 256, n).astype(np.uint8).tobytes()
    stored = webp.store(payload)
    assert webp.decode(stored).reshape(-1)[:n].tobytes() == payload
    if n <= 6400:
        monkeypatch.setattr(webp, "_flat_pixels", lambda *a: None)
        assert webp.decode(stored).reshape(-1)[:n].tobytes() == payload


def payloads():
    rng = np.random.default_rng(5)
    words = ["alpha", "beta", "gamma", "delta", "\u00e9t\u00e9", "\u65e5\u672c"]
    yield bytes(64)
    yield b"x" * 70_016
    yield b"abcd" * 16 + b"efgh" * 16
    yield bytes(range(256)) * 3
    yield rng.integers(0, 256, 40_000).astype(np.uint8).tobytes()
    yield np.repeat(rng.integers(0, 256, 5_000).astype(np.uint8), 4).tobytes()
    yield " ".join(words[k] for k in rng.integers(0, 6, 9_000)).encode()
    yield from (rng.integers(97, 97 + n, 640).astype(np.uint8).tobytes() for n in (1, 2, 3, 9, 26))


@pytest.mark.parametrize("payload", [p + b"\0" * (-len(p) % 64) for p in payloads()])
def test_stored_images_read_in_step_and_one_by_one(payload, monkeypatch):
    files = webp.stored_images(payload)
    assert all(len(f) <= webp.TILE_BYTES + 200 for f in files)
    assert b"".join(px.tobytes() for px in webp.decode_all(files)) == payload
    monkeypatch.setattr(webp, "_flat_pixels", lambda *a: None)
    assert b"".join(webp.decode(f).tobytes() for f in files) == payload


def test_images_of_different_kinds_are_read_together():
    files = [f for p in payloads() for f in webp.stored_images(p + b"\0" * (-len(p) % 64))]
    files += [webp.encode(image(9, 13), ("predictor", "cross", "green"), references=True, cache_bits=4, group_bits=2), webp.encode(image(40, 3), ("green",))]
    assert all(np.array_equal(a, webp.decode(f)) for a, f in zip(webp.decode_all(files), files, strict=True))
    assert webp.decode_all([]) == []
    text = next(p for p in payloads() if p.startswith(b"\xc3") or b"alpha" in p)
    stored = webp.stored_images(text + b"\0" * (-len(text) % 64))
    assert sum(map(len, stored)) < 0.7 * len(text)
    with pytest.raises(ValueError):
        webp.decode_all([stored[0][:-400], stored[0]])


def test_file_of_another_encoder():
    """A widely published lossless file of one transparent pixel, plain and behind another chunk of an extended container."""
    data = base64.b64decode("UklGRhoAAABXRUJQVlA4TA0AAAAvAAAAEAcQERGIiP4HAA==")
    assert webp.decode(data).shape == (1, 1, 4) and webp.decode(data)[0, 0, 3] == 0
    more = b"VP8X" + struct.pack("<I", 10) + bytes(10) + b"ICCP" + struct.pack("<I", 3) + b"abc\0"
    extended = b"RIFF" + struct.pack("<I", len(data) - 8 + len(more)) + b"WEBP" + more + data[12:]
    assert np.array_equal(webp.decode(extended), webp.decode(data))


def test_broken_files_are_refused():
    good = webp.encode(image(4, 4))
    for bad in (b"", good[:30], b"x" + good[1:]):
        with pytest.raises(ValueError):
            webp.decode(bad)


def test_media_columns(spark):
    rows = [(1, "abc"), (2, None), (3, ""), (4, "é" * 40), (None, "abc"), (5, "x" * 300_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "text as width", "1 as rows")
    out = {(r.doc_id): r for r in webp.media_columns(df).collect()}
    assert out[2].payload_bytes == 64 and out[2].media_sha256 == out[3].media_sha256
    assert out[1].media_sha256 == out[None].media_sha256 and out[1].n_bytes == 3
    assert out[4].n_bytes == 80 and out[4].payload_bytes == 128 and out[5].payload_bytes == 300_032
    assert webp.media_columns(df.limit(0)).collect() == []
    files = spark.createDataFrame([(1, webp.store(b"a" * 64)), (2, None), (3, b"junk")], "id int, media binary")
    got = {r.id: r for r in webp.pixel_columns(files).collect()}
    assert bytes(got[1].pixels) == b"a" * 64 and got[2].width is None and got[3].pixels is None
