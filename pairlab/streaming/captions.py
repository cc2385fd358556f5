"""Captions as a stream: stateless annotation and rules, windows, duplicates, the five-image cap as state."""

from __future__ import annotations

from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pairlab.operators import annotate as A
from pairlab.operators import filters as FL
from pairlab.session import fresh_path, ship_package

ARRIVAL = "event_id long, ts timestamp, row_id long, media_id long, caption string"


def read(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Files of arrivals, one or more for each trigger."""
    return spark.readStream.schema(ARRIVAL).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def filtered(arrivals: DataFrame, rules: list[FL.Rule] | None = None) -> DataFrame:
    """Annotation and rules are row by row, so the batch code is the stream code."""
    return FL.apply(A.annotate(arrivals), FL.default_rules() if rules is None else rules)


def tumbling(arrivals: DataFrame, size: str = "1 hour", late: str = "2 hours") -> DataFrame:
    return arrivals.withWatermark("ts", late).groupBy(F.window("ts", size)).agg(F.count(F.lit(1)).alias("captions"), F.sum(F.length("caption")).alias("chars"))


def sliding(arrivals: DataFrame, size: str = "1 hour", slide: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    return arrivals.withWatermark("ts", late).groupBy(F.window("ts", size, slide)).agg(F.count(F.lit(1)).alias("captions"))


def sessions(arrivals: DataFrame, gap: str = "20 minutes", late: str = "2 hours") -> DataFrame:
    return arrivals.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "media_id").agg(F.count(F.lit(1)).alias("captions"))


def deduplicated(arrivals: DataFrame, late: str = "2 hours") -> DataFrame:
    """The first arrival of a row within the watermark; keys older than it leave the state."""
    return arrivals.withWatermark("ts", late).dropDuplicatesWithinWatermark(["row_id"])


DIGEST, NO_CAPTION = 32, bytes(32)  # SHA-256 of a caption, and what stands for none


def _unpacked(caps: bytes, counts: bytes, images: bytes) -> dict[bytes, list[int]]:
    ids, held, at = np.frombuffer(images, "<i8").tolist(), {}, 0
    for i, n in enumerate(np.frombuffer(counts, "<i4").tolist()):
        held[caps[i * DIGEST : (i + 1) * DIGEST]] = ids[at : at + n]
        at += n
    return held


def _packed(held: dict[bytes, list[int]]) -> tuple[bytes, bytes, bytes]:
    counts = np.fromiter(map(len, held.values()), "<i4", len(held))
    return b"".join(held), counts.tobytes(), np.fromiter(chain.from_iterable(held.values()), "<i8", int(counts.sum())).tobytes()


def capped(arrivals: DataFrame, k: int = 5, buckets: int = 4096) -> DataFrame:
    """At most ``k`` different images for each caption over the whole stream.

    A call for each caption would cost far more than its few rows do, so the state is kept by ``buckets`` of captions: for each
    caption its digest and its k image ids at most, so a caption of any frequency takes little. A trigger reads and
    writes the buckets that its captions fall into; more buckets make those smaller and the calls more."""

    def keep(key: tuple, frames, state: GroupState):
        held = _unpacked(*state.get) if state.exists else {}
        rows, images = [], []
        for f in frames:
            f = f.sort_values(["ts", "row_id"])
            for cap, row, image in zip(f["cap"].tolist(), f["row_id"].tolist(), f["media_id"].tolist()):
                seen = held.setdefault(cap, [])
                if len(seen) < k and image not in seen:
                    seen.append(image)
                    rows.append(row)
                    images.append(image)
        if rows:
            state.update(_packed(held))
        yield pd.DataFrame({"row_id": np.array(rows, np.int64), "media_id": np.array(images, np.int64)})

    ship_package(arrivals.sparkSession)
    cap = F.coalesce(F.unhex(F.sha2("caption", 256)), F.lit(NO_CAPTION)).alias("cap")
    keyed = arrivals.select(F.pmod(F.xxhash64("caption"), F.lit(buckets)).alias("bucket"), "ts", "row_id", "media_id", cap)
    return keyed.groupBy("bucket").applyInPandasWithState(keep, "row_id long, media_id long", "caps binary, counts binary, images binary", "append", GroupStateTimeout.NoTimeout)


def joined(arrivals: DataFrame, words: DataFrame) -> DataFrame:
    """Stream-static join: arrivals that hold a listed word."""
    toks = arrivals.select("event_id", F.explode(F.array_distinct(F.transform(A.tokens("caption"), F.lower))).alias("word"))
    return toks.join(words, "word")


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns what it wrote, exactly once: a Parquet sink for appended rows,
    otherwise each batch's whole result replaces the last."""
    spark = df.sparkSession
    out, state = fresh_path(spark, "stream"), fresh_path(spark, "stream_state")
    if mode == "append":
        writer = df.writeStream.format("parquet").option("path", out)
    else:
        writer = df.writeStream.foreachBatch(lambda batch, epoch: batch.write.mode("overwrite").parquet(out)).outputMode(mode)
    query = writer.option("checkpointLocation", state).trigger(availableNow=True).start()
    query.awaitTermination()
    if query.exception() is not None:
        raise RuntimeError(str(query.exception()))
    return spark.read.schema(df.schema).parquet(out)
