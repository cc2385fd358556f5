"""Queries of the image stage and of region features."""

from __future__ import annotations

from pyspark.sql import functions as F

from pairlab.operators import alignment as AL
from pairlab.operators import features as FE
from pairlab.operators import images as I
from pairlab.plans.registry import query
from pairlab.session import durable, fresh_path
from pairlab.sources import sinks as SI
from pairlab.sources.captions import table


def geometry(spark, sf_dir):
    """Sizes and densities from the digits of each document's md5."""
    hexed = lambda a, n: F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), a, n), 16, 10).cast("int")
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return docs.select(F.col("doc_id").alias("image_id"), (hexed(1, 3) + 1).alias("width"), (hexed(4, 3) + 1).alias("height"), F.when(F.col("doc_id") % 7 > 0, hexed(7, 3) % 600).alias("dpi"))


GEOMETRY = """WITH g AS (SELECT doc_id AS image_id, CAST('0x' || md5(CAST(doc_id AS VARCHAR))[1:3] AS INTEGER) + 1 AS width, CAST('0x' || md5(CAST(doc_id AS VARCHAR))[4:6] AS INTEGER) + 1 AS height,
    CASE WHEN doc_id % 7 > 0 THEN CAST('0x' || md5(CAST(doc_id AS VARCHAR))[7:9] AS INTEGER) % 600 END AS dpi FROM documents)"""


@query(
    "image_fit",
    f"""{GEOMETRY} SELECT image_id, CAST(CASE WHEN greatest(width, height) <= 640 THEN width WHEN width >= height THEN 640 ELSE greatest(1, width * 640 // height) END AS INTEGER) AS new_width,
    CAST(CASE WHEN greatest(width, height) <= 640 THEN height WHEN width >= height THEN greatest(1, height * 640 // width) ELSE 640 END AS INTEGER) AS new_height FROM g""",
)
def image_fit(spark, sf_dir):
    w, h = I.fit(F.col("width"), F.col("height"))
    return geometry(spark, sf_dir).select("image_id", w.alias("new_width"), h.alias("new_height"))


@query("image_density", f"{GEOMETRY} SELECT image_id, CASE WHEN dpi IS NOT NULL THEN least(dpi, 72) END AS new_dpi FROM g")
def image_density(spark, sf_dir):
    return geometry(spark, sf_dir).select("image_id", I.cap_density(F.col("dpi")).alias("new_dpi"))


@query(
    "image_validate",
    f"""{GEOMETRY} SELECT image_id, CASE WHEN image_id % 13 = 0 THEN NULL WHEN image_id % 5 = 0 THEN NULL ELSE CAST(width AS BIGINT) END AS width, CASE WHEN image_id % 13 = 0 THEN NULL WHEN image_id % 5 = 0 THEN NULL ELSE CAST(height AS BIGINT) END AS height,
    CASE WHEN image_id % 13 = 0 THEN 'missing' WHEN image_id % 5 = 0 THEN 'format' WHEN least(width, height) < 100 THEN 'too_small' END AS reason FROM g""",
)
def image_validate(spark, sf_dir):
    """Headers written from the geometry, some missing and some with a wrong signature, judged from their bytes."""
    be = lambda c: F.lpad(F.hex(c), 8, "0")
    magic = F.when(F.col("image_id") % 5 == 0, "89504E480D0A1A0A").otherwise("89504E470D0A1A0A")
    data = F.unhex(F.concat(magic, F.lit("0000000D49484452"), be("width"), be("height"), F.lit("0802000000"), F.lit("00" * 12)))
    df = geometry(spark, sf_dir).select("image_id", F.when(F.col("image_id") % 13 > 0, data).alias("bytes"))
    return I.validate(df, 100).select("image_id", "width", "height", "reason")


@query("image_normalise")
def image_normalise(spark, sf_dir):
    df = I.normalise(I.rasters(table(spark, sf_dir, "embeddings")), min_side=2)
    return df.select("media_id", "width", "height", "dpi", "reason", F.sha1("png").alias("png_sha1"))


@query("image_rejects", "SELECT CASE WHEN vec_id % 7 = 0 THEN 'format' WHEN vec_id % 11 = 0 THEN 'too_small' ELSE 'kept' END AS reason, count(*) AS images FROM embeddings GROUP BY 1")
def image_rejects(spark, sf_dir):
    df = I.normalise(I.rasters(table(spark, sf_dir, "embeddings")), min_side=2)
    return df.groupBy(F.coalesce("reason", F.lit("kept")).alias("reason")).agg(F.count(F.lit(1)).alias("images"))


@query(
    "image_formats",
    """SELECT CASE vec_id % 4 WHEN 0 THEN 'png' WHEN 1 THEN 'bmp' WHEN 2 THEN 'pgm' ELSE 'gif' END AS format, CASE WHEN vec_id % 7 = 0 THEN 'format' WHEN vec_id % 11 = 0 THEN 'too_small' ELSE 'kept' END AS reason, count(*) AS images
    FROM embeddings GROUP BY ALL""",
)
def image_formats(spark, sf_dir):
    """Files of four formats, normalised to PNG or rejected, by format."""
    df = I.normalise(I.rasters(table(spark, sf_dir, "embeddings"), mixed=True), min_side=2)
    return df.groupBy("format", F.coalesce("reason", F.lit("kept")).alias("reason")).agg(F.count(F.lit(1)).alias("images"))


_PIXELS = """WITH t AS (SELECT vec_id, list_min(e) AS lo, CASE WHEN list_max(e) > list_min(e) THEN list_max(e) - list_min(e) ELSE 1 END AS span, e FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings)),
    s AS (SELECT vec_id, 8 * (1 + vec_id % 90) AS width, 8 * (1 + vec_id % 5) AS height, list_sum(list_transform(e, lambda x: CAST(round_even((x - lo) / span * 255, 0) AS BIGINT))) AS tile FROM t WHERE vec_id % 7 <> 0 AND vec_id % 11 <> 0)
    SELECT CAST(vec_id AS VARCHAR) AS media_id, width, height, CAST(3 * tile * (width // 8) * (height // 8) AS BIGINT) AS pixel_sum FROM s WHERE width <= 640"""


@query("image_pixel_sums", _PIXELS)
def image_pixel_sums(spark, sf_dir):
    """Pixels of the PNG files that come out for images which needn't shrink: grey ones have three equal channels."""
    ready = I.normalise(I.rasters(table(spark, sf_dir, "embeddings"), mixed=True), min_side=2)
    before = I.fit(8 * (1 + F.col("media_id").cast("long") % 90), 8 * (1 + F.col("media_id").cast("long") % 5))
    unchanged = before[0] == 8 * (1 + F.col("media_id").cast("long") % 90)
    return I.pixel_sums(ready.where(unchanged))


@query("release_pngs", "SELECT count(*) AS images, count(*) AS files, count(*) AS same_bytes FROM embeddings WHERE vec_id % 7 <> 0 AND vec_id % 11 <> 0")
def release_pngs(spark, sf_dir):
    """Single PNG files written, found again under the names of the manifest, and compared byte by byte."""
    ready = durable(I.normalise(I.rasters(table(spark, sf_dir, "embeddings")), min_side=2), "ready")
    folder = fresh_path(spark, "pngs")
    manifest = SI.write_pngs(ready, folder)
    found = I.files(spark, folder, "*.png").select("media_id", F.sha1("bytes").alias("found"))
    both = ready.where("png IS NOT NULL").select("media_id", F.sha1("png").alias("own")).join(manifest.select("media_id", "path"), "media_id").join(found, "media_id", "left")
    return both.agg(F.count(F.lit(1)).alias("images"), F.count("found").alias("files"), F.count_if(F.col("own") == F.col("found")).alias("same_bytes"))


#: Strengths that stand for the two encoders.
ENCODERS = {"DE16": 0.35, "DE32": 0.3}


@query(
    "release_tensors",
    " UNION ALL ".join(
        f"SELECT '{e}' AS encoder, '{m}' AS modality, count(*) AS vectors, round(sum(list_sum(list_transform({c}, lambda x: CAST(CAST(x AS FLOAT) AS DOUBLE)))), 4) AS vec_sum FROM ({AL.pairs_sql(a)})"
        for e, a in ENCODERS.items() for m, c in (("image", "img"), ("text", "txt"))
    ),
)
def release_tensors(spark, sf_dir):
    """Embedding tensors of two encoders and both modalities, written as matrices with row ids and read back."""
    vectors, folder = table(spark, sf_dir, "embeddings"), fresh_path(spark, "tensors")
    tensors = {(e, m): AL.pairs(vectors, a).select(F.col("id").alias("row_id"), F.col(c).alias("vec")) for e, a in ENCODERS.items() for m, c in (("image", "img"), ("text", "txt"))}
    manifest = SI.write_embeddings(tensors, folder)
    out = None
    for e, m in tensors:
        back = SI.read_tensor(manifest.where((F.col("encoder") == e) & (F.col("modality") == m)))
        total = F.aggregate("vec", F.lit(0.0), lambda s, x: s + x.cast("double"))
        part = back.agg(F.count_distinct("row_id").alias("vectors"), F.round(F.sum(total), 4).alias("vec_sum")).select(F.lit(e).alias("encoder"), F.lit(m).alias("modality"), "*")
        out = part if out is None else out.unionAll(part)
    return out


@query(
    "regions",
    """WITH b AS (SELECT vec_id AS image_id, CAST(embedding AS DOUBLE[]) AS e, unnest(range(0, 36)) AS i FROM embeddings),
    f AS (SELECT image_id, (10 + i % 3) * CAST(10 + i % 2 AS DOUBLE) AS area, e[i % 57 + 1 : i % 57 + 8] AS feat FROM b)
    SELECT image_id, count(*) AS boxes, round(avg(area), 6) AS mean_area, round(sum(list_sum(feat)), 5) AS feat_sum, TRUE AS regions_ok FROM f GROUP BY image_id""",
)
def regions(spark, sf_dir):
    vectors = table(spark, sf_dir, "embeddings")
    df = FE.attach_regions(vectors.select(F.col("vec_id").alias("image_id")), FE.regions(vectors))
    area = lambda b: (b[2] - b[0]) * (b[3] - b[1])
    total = lambda f: F.aggregate(f, F.lit(0.0), lambda s, x: s + x)
    return df.select(
        "image_id", F.size("regions").cast("long").alias("boxes"), F.round(F.aggregate("regions", F.lit(0.0), lambda s, r: s + area(r["box"])) / F.size("regions"), 6).alias("mean_area"),
        F.round(F.aggregate("regions", F.lit(0.0), lambda s, r: s + total(r["feat"])), 5).alias("feat_sum"), "regions_ok",
    )


@query(
    "region_overlap",
    """WITH b AS (SELECT i, CAST(i % 6 AS DOUBLE) * 10 AS x1, CAST(i // 6 AS DOUBLE) * 10 AS y1, CAST(i % 6 AS DOUBLE) * 10 + 10 + i % 3 AS x2, CAST(i // 6 AS DOUBLE) * 10 + 10 + i % 2 AS y2 FROM range(0, 36) t(i)),
    p AS (SELECT a.i, greatest(0, least(a.x2, b.x2) - greatest(a.x1, b.x1)) * greatest(0, least(a.y2, b.y2) - greatest(a.y1, b.y1)) AS inter, (a.x2 - a.x1) * (a.y2 - a.y1) + (b.x2 - b.x1) * (b.y2 - b.y1) AS both_areas FROM b a JOIN b ON b.i = a.i + 1)
    SELECT vec_id AS image_id, CAST(i AS INTEGER) AS box, round(inter / (both_areas - inter), 6) AS iou FROM p CROSS JOIN embeddings""",
)
def region_overlap(spark, sf_dir):
    """How much each region of an image overlaps the next one."""
    pair = lambda i: F.round(FE.overlap(F.get("regions", i)["box"], F.get("regions", i + 1)["box"]), 6)
    overlaps = F.transform(F.sequence(F.lit(0), F.size("regions") - 2), pair)
    return FE.regions(table(spark, sf_dir, "embeddings")).select("image_id", F.posexplode(overlaps).alias("box", "iou"))


@query("embeddings_attached", "SELECT doc_id AS row_id, doc_id % (SELECT count(*) FROM embeddings) AS emb_id, round(list_sum(CAST(embedding AS DOUBLE[])), 5) AS vec_sum FROM documents JOIN embeddings ON vec_id = doc_id % (SELECT count(*) FROM embeddings)")
def embeddings_attached(spark, sf_dir):
    vectors = table(spark, sf_dir, "embeddings")
    n = F.broadcast(vectors.agg(F.count(F.lit(1)).alias("n")))  # one row
    df = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("row_id")).crossJoin(n).select("row_id", (F.col("row_id") % F.col("n")).alias("emb_id"))
    df = FE.attach_embeddings(df, vectors)
    return df.select("row_id", "emb_id", F.round(F.aggregate(F.col("de16_image").cast("array<double>"), F.lit(0.0), lambda s, x: s + x), 5).alias("vec_sum"))
