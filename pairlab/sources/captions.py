"""Caption sources: files in several formats, and caption views over the given tables.

Every view has row_id, media_id, caption, lang, source. Row ids are made from the source's own
keys, so they are stable for joins whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

SOURCE_SCHEMA = StructType([StructField("row_id", LongType()), StructField("media_id", StringType()), StructField("caption", StringType())])
LINES_PER_DOC, TURNS = 1 << 24, 1 << 16  # places that a document's or a conversation's row ids have
COLUMNS = ["row_id", "media_id", "caption", "lang", "source"]
UNITS = ("line", "doc", "page", "benchmark", "turn", "catalog")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def row_id(key: str, number: str | None = None, places: int = LINES_PER_DOC):
    """A row id that no other key has; numbers past the places, and keys too large for them, are errors."""
    at = F.col(key).cast("long") * places
    if number is None:
        return at.alias("row_id")
    n = F.col(number).cast("long")
    return (at + F.when(n.between(0, places - 1), n).otherwise(F.raise_error(F.lit(f"{number} has more than {places} values for a key")).cast("long"))).alias("row_id")


def spread(df: DataFrame) -> DataFrame:
    """Rows of a table with too few files or row groups to fill the cluster, dealt out once; larger tables stay as they lie."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < 2 * cores else df


def read_captions(spark: SparkSession, path: str, fmt: str = "csv", schema: StructType | None = None) -> DataFrame:
    """Captions from a file or folder: csv, json, parquet, orc with a fixed schema; text has one
    caption a line, html a file's title; both keep the file as media id."""
    if fmt == "csv":
        return spark.read.schema(schema or SOURCE_SCHEMA).options(header=True, quote='"', escape='"', multiLine=True).csv(path)
    if fmt in ("json", "parquet", "orc"):
        return getattr(spark.read.schema(schema or SOURCE_SCHEMA), fmt)(path)
    if fmt in ("text", "html"):
        rows = spark.read.text(path, wholetext=fmt == "html").select("value", F.col("_metadata.file_path").alias("media_id"))
        caption = F.trim("value") if fmt == "text" else F.trim(F.regexp_extract("value", r"(?is)<title>(.*?)</title>", 1))
        rows = rows.select(F.xxhash64("media_id", "value").alias("row_id"), "media_id", caption.alias("caption"))
        return rows.where("caption <> ''")
    raise ValueError(f"unknown caption format: {fmt}")


def captions(spark: SparkSession, sf_dir: str, unit: str = "line") -> DataFrame:
    """The caption view ``unit`` over the tables of ``sf_dir``."""
    if unit in ("line", "doc"):
        docs = spread(table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source"))
        if unit == "doc":
            return docs.where(F.trim("text") != "").select(row_id("doc_id"), F.col("doc_id").alias("media_id"), F.trim("text").alias("caption"), "lang", "source")
        lines = docs.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
        lines = lines.withColumn("caption", F.trim("line")).where("caption <> ''")
        return lines.select(row_id("doc_id", "line_no"), F.col("doc_id").alias("media_id"), "caption", "lang", "source")
    no_lang = [F.lit(None).cast("string").alias("lang"), F.lit(unit).alias("source")]
    if unit == "benchmark":
        rows = table(spark, sf_dir, "benchmark").where(F.trim("text") != "")
        return rows.select(F.col("item_id").alias("row_id"), F.col("item_id").alias("media_id"), F.trim("text").alias("caption"), *no_lang)
    if unit == "turn":
        rows = table(spark, sf_dir, "conversations").where(F.trim("text") != "")
        return rows.select(row_id("conv_id", "turn", TURNS), F.col("conv_id").alias("media_id"), F.trim("text").alias("caption"), *no_lang)
    if unit == "page":
        pages = table(spark, sf_dir, "pages")
        texts = F.concat(F.regexp_extract_all("html", F.lit("<title>([^<]*)</title>"), F.lit(1)), F.regexp_extract_all("html", F.lit("<p>([^<]*)</p>"), F.lit(1)))
        rows = pages.select("page_id", F.posexplode(texts).alias("n", "raw")).withColumn("caption", F.trim("raw")).where("caption <> ''")
        return rows.select(row_id("page_id", "n"), F.col("page_id").alias("media_id"), "caption", *no_lang)
    if unit == "catalog":
        # name-heavy captions: part of a supplier in a nation, bought by a customer of the same rank
        part, supplier = table(spark, sf_dir, "part"), table(spark, sf_dir, "supplier")
        nation = F.broadcast(table(spark, sf_dir, "nation"))  # 25 rows
        n_suppliers = supplier.agg(F.count(F.lit(1)).alias("n_suppliers"))
        rows = part.crossJoin(F.broadcast(n_suppliers)).withColumn("s_suppkey", F.col("p_partkey") % F.col("n_suppliers"))
        rows = rows.join(supplier, "s_suppkey").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
        caption = F.concat(F.lit("Photo of "), F.initcap("p_name"), F.lit(" by "), "s_name", F.lit(" from "), F.initcap("n_name"), F.lit(", "), F.col("p_brand"), F.lit(" size "), F.col("p_size").cast("string"), F.lit("."))
        return rows.select(F.col("p_partkey").alias("row_id"), F.col("s_suppkey").alias("media_id"), caption.alias("caption"), *no_lang)
    raise ValueError(f"unknown caption view: {unit}")


def captions_sql(unit: str = "line") -> str:
    """The same view in DuckDB's SQL."""
    none = "CAST(NULL AS VARCHAR) AS lang"
    if unit == "line":
        return f"""SELECT doc_id * {LINES_PER_DOC} + (i - 1) AS row_id, doc_id AS media_id, trim(part) AS caption, lang, source
            FROM (SELECT doc_id, lang, source, unnest(string_split(text, chr(10))) AS part, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS i FROM documents) WHERE trim(part) <> ''"""
    if unit == "doc":
        return f"SELECT doc_id * {LINES_PER_DOC} AS row_id, doc_id AS media_id, trim(text) AS caption, lang, source FROM documents WHERE trim(text) <> ''"
    if unit == "benchmark":
        return f"SELECT item_id AS row_id, item_id AS media_id, trim(text) AS caption, {none}, 'benchmark' AS source FROM benchmark WHERE trim(text) <> ''"
    if unit == "turn":
        return f"SELECT conv_id * {TURNS} + turn AS row_id, conv_id AS media_id, trim(text) AS caption, {none}, 'turn' AS source FROM conversations WHERE trim(text) <> ''"
    if unit == "page":
        return f"""SELECT page_id * {LINES_PER_DOC} + (i - 1) AS row_id, page_id AS media_id, trim(part) AS caption, {none}, 'page' AS source
            FROM (SELECT page_id, unnest(l) AS part, unnest(range(1, len(l) + 1)) AS i FROM (SELECT page_id, list_concat(regexp_extract_all(html, '<title>([^<]*)</title>', 1), regexp_extract_all(html, '<p>([^<]*)</p>', 1)) AS l FROM pages))
            WHERE trim(part) <> ''"""
    if unit == "catalog":
        cap = lambda c: f"array_to_string(list_transform(string_split(lower({c}), ' '), lambda w: upper(w[1]) || w[2:]), ' ')"
        return f"""SELECT p_partkey AS row_id, s_suppkey AS media_id,
            concat('Photo of ', {cap('p_name')}, ' by ', s_name, ' from ', {cap('n_name')}, ', ', p_brand, ' size ', CAST(p_size AS VARCHAR), '.') AS caption, {none}, 'catalog' AS source
            FROM part JOIN supplier ON s_suppkey = p_partkey % (SELECT count(*) FROM supplier) JOIN nation ON s_nationkey = n_nationkey"""
    raise ValueError(unit)
