import numpy as np
import pytest
from pyspark.sql import functions as F

from pairlab.operators import features as FE
from pairlab.operators import formats as FO
from pairlab.operators import images as I
from pairlab.operators import png


def test_geometry(spark):
    sizes = {(1280, 960): (640, 480), (640, 640): (640, 640), (500, 1000): (320, 640), (100, 50): (100, 50), (10000, 1): (640, 1)}
    df = spark.createDataFrame(list(sizes), "w int, h int")
    w, h = I.fit(F.col("w"), F.col("h"))
    got = {(r.w, r.h): (r.a, r.b) for r in df.select("w", "h", w.alias("a"), h.alias("b")).collect()}
    assert got == sizes and all(I.fit_size(*k) == v for k, v in sizes.items())
    dpi = spark.createDataFrame([(300,), (72,), (50,), (None,)], "d int")
    assert [r.v for r in dpi.select(I.cap_density(F.col("d")).alias("v")).collect()] == [72, 72, 50, None]


@pytest.mark.parametrize("shape", [(5, 7), (5, 7, 3), (1, 1), (3, 1, 3)])
def test_png_round_trip(shape):
    px = np.random.default_rng(0).integers(0, 256, shape).astype(np.uint8)
    back, dpi = png.decode(png.encode(px, 72))
    assert (back == px).all() and dpi == 72
    for broken in (b"", b"x" * 50, png.encode(px)[:-20], png.encode(px)[:40]):
        with pytest.raises(ValueError):
            png.decode(broken)


def test_filters_of_other_encoders():
    import struct
    import zlib

    px = np.random.default_rng(1).integers(0, 256, (5, 6)).astype(np.uint8)
    raw, before = b"", np.zeros(6, dtype=int)
    for y, row in enumerate(px.astype(int)):
        left, corner = np.concatenate([[0], row[:-1]]), np.concatenate([[0], before[:-1]])
        paeth = [min((a, b, c), key=lambda v: abs(a + b - c - v)) for a, b, c in zip(left, before, corner)]
        guess = [np.zeros(6, int), left, before, (left + before) // 2, np.array(paeth)][y]
        raw += bytes([y]) + bytes(((row - guess) & 255).astype(np.uint8))
        before = row
    data = png.SIGNATURE + png._chunk(b"IHDR", struct.pack(">IIBBBBB", 6, 5, 8, 0, 0, 0, 0)) + png._chunk(b"IDAT", zlib.compress(raw)) + png._chunk(b"IEND", b"")
    assert (png.decode(data)[0] == px).all()


def test_bicubic():
    flat = np.full((40, 30, 3), 77, dtype=np.uint8)
    assert (I.resize_bicubic(flat, 10, 13) == 77).all()
    ramp = np.tile(np.arange(0, 200, 2, dtype=np.uint8), (4, 1))
    small = I.resize_bicubic(I.to_rgb(ramp), 25, 1)[0, :, 0].astype(int)
    assert (np.diff(small) > 0).all() and abs(int(small.mean()) - int(ramp.mean())) <= 1
    assert np.allclose(I.weights(17, 5).sum(axis=1), 1) and np.allclose(I.cubic(np.array([0.0, 1.0, 2.0])), [1, 0, 0])


def test_normalise(spark):
    grey = np.arange(64, dtype=np.uint8).reshape(8, 8)
    wide = np.zeros((10, 1300), dtype=np.uint8)
    rows = [("a", png.encode(grey, 300)), ("b", png.encode(wide)), ("c", b"junk"), ("d", None), ("e", png.encode(grey[:1, :1]))]
    df = spark.createDataFrame(rows, "media_id string, bytes binary")
    got = {r.media_id: r for r in I.normalise(df, min_side=2).collect()}
    assert [got[k].reason for k in "abcde"] == [None, None, "format", "missing", "too_small"]
    assert (got["a"].width, got["a"].height, got["a"].dpi) == (8, 8, 72) and (got["b"].width, got["b"].height) == (640, 4)
    px, dpi = png.decode(bytes(got["a"].png))
    assert px.shape == (8, 8, 3) and (px[:, :, 0] == grey).all() and dpi == 72


def test_fetch_reads_a_file_tree(spark, tmp_path):
    (tmp_path / "x.png").write_bytes(png.encode(np.zeros((3, 2), np.uint8)))
    (tmp_path / "y.png").write_bytes(b"nothing")
    got = {r.media_id: r.reason for r in I.validate(I.files(spark, str(tmp_path))).collect()}
    assert got == {"x": None, "y": "format"}


def test_regions(spark):
    v = spark.createDataFrame([(1, [float(i) for i in range(64)])], "vec_id long, embedding array<float>")
    r = FE.attach_regions(spark.createDataFrame([(1,)], "image_id long"), FE.regions(v)).first()
    assert len(r.regions) == 36 and r.regions_ok and r.regions[3].feat == [float(i) for i in range(3, 11)]
    short = FE.attach_regions(spark.createDataFrame([(1,)], "image_id long"), FE.regions(v, 35)).first()
    assert not short.regions_ok


def test_other_formats_round_trip():
    rng = np.random.default_rng(3)
    for shape in ((5, 7), (1, 1), (40, 33)):
        grey, rgb = rng.integers(0, 256, shape).astype(np.uint8), rng.integers(0, 256, (*shape, 3)).astype(np.uint8)
        for data, want in ((FO.encode_bmp(grey, 72), I.to_rgb(grey)), (FO.encode_bmp(rgb), rgb), (FO.encode_pnm(grey), grey), (FO.encode_pnm(rgb), rgb), (FO.encode_gif(grey), I.to_rgb(grey))):
            px, dpi = FO.DECODERS[FO.sniff(data)](data)
            assert (px == want).all() and dpi in (None, 72)
            for broken in (data[: len(data) // 2], data[:9]):
                with pytest.raises(ValueError):
                    FO.DECODERS[FO.sniff(data)](broken)


@pytest.mark.parametrize("colour,depth", [(0, 1), (0, 2), (0, 4), (0, 16), (2, 16), (3, 8), (3, 2), (4, 8), (6, 8)])
def test_png_kinds_of_other_encoders(colour, depth):
    import struct
    import zlib

    rng, w, h = np.random.default_rng(5), 11, 6
    values = rng.integers(0, 1 << depth, (h, w, png.SAMPLES[colour]))
    flat = values.reshape(h, -1)
    if depth == 16:
        rows = flat.astype(">u2").view(np.uint8).reshape(h, -1)
    else:
        bits = (flat[:, :, None] >> np.arange(depth - 1, -1, -1) & 1).reshape(h, -1).astype(np.uint8)
        rows = np.packbits(bits, axis=1)
    step = max(1, depth * png.SAMPLES[colour] // 8)
    filtered = rows.astype(int).copy()
    filtered[:, step:] -= rows[:, :-step].astype(int)  # filter 1 on every row
    raw = b"".join(b"\x01" + (r & 255).astype(np.uint8).tobytes() for r in filtered)
    palette = rng.integers(0, 256, (1 << min(depth, 8), 3)).astype(np.uint8)
    data = png.SIGNATURE + png._chunk(b"IHDR", struct.pack(">IIBBBBB", w, h, depth, colour, 0, 0, 0)) + (png._chunk(b"PLTE", palette.tobytes()) if colour == 3 else b"") + png._chunk(b"IDAT", zlib.compress(raw)) + png._chunk(b"IEND", b"")
    px = png.decode(data)[0]
    eight = (values >> 8 if depth == 16 else values * 255 // ((1 << depth) - 1)).astype(np.uint8)
    want = palette[values[:, :, 0]] if colour == 3 else eight[:, :, :3] if colour in (2, 6) else eight[:, :, 0]
    assert (px == want).all()


def test_the_jvm_decodes_jpeg_and_others(spark, tmp_path):
    jvm = spark.sparkContext._jvm
    rng = np.random.default_rng(6)
    px = np.kron(rng.integers(0, 256, (5, 100, 3)), np.ones((8, 8, 1))).astype(np.uint8)  # 40 x 800
    image = jvm.java.awt.image.BufferedImage(800, 40, 1)
    for y in range(0, 40, 8):
        for x in range(0, 800, 8):
            r, g, b = map(int, px[y, x])
            graphics = image.createGraphics()
            graphics.setColor(jvm.java.awt.Color(r, g, b))
            graphics.fillRect(x, y, 8, 8)
    for kind in ("jpg", "png", "gif", "bmp"):
        assert jvm.javax.imageio.ImageIO.write(image, kind, jvm.java.io.File(f"{tmp_path}/{kind}.{kind}"))
    (tmp_path / "broken.jpg").write_bytes(b"\xff\xd8\xff\xe0 no picture")
    got = {r.media_id: r for r in I.normalise_decoded(I.load(spark, str(tmp_path))).collect()}
    assert got["broken"].reason == "format" and got["broken"].png is None
    for kind in ("jpg", "png", "gif", "bmp"):
        out = png.decode(got[kind].png)[0].astype(int)
        assert got[kind].reason is None and (got[kind].width, got[kind].height) == (640, 32) and out.shape == (32, 640, 3)
        assert kind == "gif" or np.abs(out - I.resize_bicubic(px, 640, 32).astype(int)).mean() < 12
    heads = {r.media_id: (r.width, r.height, r.reason) for r in I.validate(I.files(spark, str(tmp_path))).collect()}
    assert heads["png"] == heads["gif"] == heads["bmp"] == (800, 40, None) and heads["jpg"] == heads["broken"] == (None, None, None)
    # the decoders in Python read what the JVM writes
    own = {r.media_id: r for r in I.normalise(I.files(spark, str(tmp_path))).collect()}
    assert own["jpg"].reason == "format" and [(k, own[k].reason, own[k].width) for k in ("png", "gif", "bmp")] == [(k, None, 640) for k in ("png", "gif", "bmp")]
    assert all(own[k].png == got[k].png for k in ("png", "gif", "bmp"))


def test_fetch_tells_what_is_missing_and_tries_again(spark, tmp_path):
    (tmp_path / "a").mkdir()
    (tmp_path / "a" / "x.png").write_bytes(b"123")
    df = spark.createDataFrame([(1, "a", "a/x.png"), (2, "a", "a/y.png"), (3, "b", None), (4, "b", "a/x.png")], "media_id long, host string, place string")
    got = {r.media_id: (r.bytes and bytes(r.bytes), r.reason) for r in I.fetch(df, I.FileFetcher(f"file://{tmp_path}")).collect()}
    assert got == {"1": (b"123", None), "2": (None, "missing"), "3": (None, "missing"), "4": (b"123", None)}

    def flaky(place):
        import os

        marks = [f for f in os.listdir(tmp_path) if f.startswith("try")]
        (tmp_path / f"try{len(marks)}").touch()
        if len(marks) < 2 or place != "good":
            raise OSError("down")
        return b"ok"

    one = spark.createDataFrame([(1, "h", "good")], "media_id long, host string, place string")
    assert [(bytes(r.bytes), r.reason) for r in I.fetch(one, flaky, pause=0.01).collect()] == [(b"ok", None)]
    assert [r.reason for r in I.fetch(one.withColumn("place", F.lit("bad")), flaky, pause=0.01).collect()] == ["failed"]


def test_release_files(spark, tmp_path):
    from pairlab.sources import sinks as SI
    from pairlab.sources.archive import SCHEMA, FeatureArchive

    grey = png.encode(np.arange(64, dtype=np.uint8).reshape(8, 8))
    ready = I.normalise(spark.createDataFrame([("a", grey), ("a", grey), ("b", b"junk")], "media_id string, bytes binary"))
    manifest = SI.write_pngs(ready, f"{tmp_path}/png").collect()
    assert [m.media_id for m in manifest] == ["a", "a"] and len({m.path for m in manifest}) == 2  # rows of one image don't overwrite each other
    vectors = spark.createDataFrame([(i, [float(i), 0.5]) for i in range(10)] + [(99, None)], "row_id long, vec array<double>")
    made = SI.write_embeddings({("e", "image"): vectors, ("e", "text"): vectors.where("row_id < 0")}, f"{tmp_path}/t")
    assert made.agg(F.sum("rows")).first()[0] == 10 and {r.dims for r in made.collect()} == {2}
    assert sorted((r.row_id, list(r.vec)) for r in SI.read_tensor(made).collect()) == [(i, [float(i), 0.5]) for i in range(10)]
    regions = FE.regions(spark.createDataFrame([(1, [0.1] * 64), (1, [0.2] * 64), (2, [0.3] * 64)], "vec_id long, embedding array<double>"))
    spark.dataSource.register(FeatureArchive)
    SI.write_archives(regions, f"{tmp_path}/arc")
    SI.write_archives(regions.where("image_id = 2"), f"{tmp_path}/arc")
    (tmp_path / "arc" / "lost").mkdir()
    (tmp_path / "arc" / "lost" / "9.npz").write_bytes(b"left by a lost task")
    back = spark.read.format("feature_archive").schema(SCHEMA).load(f"{tmp_path}/arc").collect()
    assert sorted((r.image_id, round(r.feats[0][0], 3)) for r in back) == [(1, 0.1), (1, 0.2), (2, 0.3), (2, 0.3)]
