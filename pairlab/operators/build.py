"""The corpus build as a whole: captions to a split, capped, filtered corpus with its funnel.

Each stage is written once and read by the next, so any of them can be redone by itself; the funnel is taken while
the annotated table is read for filtering anyway."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlab.operators import annotate as A
from pairlab.operators import dedup as D
from pairlab.operators import features as FE
from pairlab.operators import filters as FL
from pairlab.operators import images as I
from pairlab.operators import split as S
from pairlab.session import durable
from pairlab.sources.sinks import write_release


@dataclass
class Config:
    rules: list[FL.Rule] | None = None
    images_per_caption: int = 5
    cap_mode: str = "keep_k"
    n_test: int = 5000
    seed: int = 0
    group: str | None = None
    min_side: int = 1
    limit: int = I.LIMIT
    folder: str | None = None  # where the release goes, if anywhere
    columns: list[str] = field(default_factory=lambda: list(A.PAIR_COLUMNS))


@dataclass
class PairCorpus:
    train: DataFrame
    test: DataFrame
    funnel: DataFrame
    rejected: DataFrame | None = None


def build(captions: DataFrame, config: Config = Config(), images: DataFrame | None = None, embeddings: DataFrame | None = None) -> PairCorpus:
    """*(action)* Annotates, filters, caps, joins usable images, splits, and writes the release if asked to.

    ``captions`` has row_id, media_id, caption; ``images`` media_id and bytes; ``embeddings`` vec_id, matched to row_id by rank."""
    rules = FL.default_rules() if config.rules is None else config.rules
    # two phases: what only needs tokens is decided before tags, entities and languages exist
    early = [r for r in rules if r.name in ("tokens", "sentences", "sentence_length", "blocklist")]
    late = [r for r in rules if r not in early]
    first = durable(A.structure(captions), "structure")
    second = durable(A.linguistics(FL.apply(first, early)), "linguistics")
    kept = FL.apply(second, late)
    capped = durable(D.cap_images(kept, config.images_per_caption, config.cap_mode), "capped")
    steps = FL.funnel(first, early).unionByName(FL.funnel(second, late).where("stage_no > 0").withColumn("stage_no", F.col("stage_no") + len(early)))
    steps = steps.select("stage_no", "stage", "kept").unionAll(_stage(capped, len(rules) + 1, "image_cap"))
    rejected = None
    if images is not None:
        ready = durable(I.normalise(images, config.min_side, config.limit), "images")
        rejected = ready.where("reason IS NOT NULL").select("media_id", "reason")
        usable = ready.where("reason IS NULL").select(F.col("media_id").alias("_m"), F.concat("media_id", F.lit(".png")).alias("image_file"))
        capped = durable(capped.join(usable, F.col("media_id").cast("string") == F.col("_m")).drop("_m"), "with_images")
        steps = steps.unionAll(_stage(capped, len(rules) + 2, "images"))
    else:
        capped = capped.withColumn("image_file", F.concat(F.col("media_id").cast("string"), F.lit(".png")))
    capped = capped.withColumns({"emb_id": F.col("row_id"), "region_file": F.concat(F.col("media_id").cast("string"), F.lit(".npz"))})
    if embeddings is not None:
        capped = FE.attach_embeddings(capped, embeddings)
    both = durable(S.train_test(capped, config.n_test, config.seed, config.group), "corpus")
    own = [*config.columns, *[c for c in both.columns if c.startswith("de")]]
    if config.folder:
        write_release(both.select(*own, "split"), config.folder)
    train, test = (both.where(F.col("split") == s).select(*own) for s in ("train", "test"))
    return PairCorpus(train, test, _funnel(steps), rejected)


def _stage(df: DataFrame, number: int, name: str) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias("kept")).select(F.lit(number).alias("stage_no"), F.lit(name).alias("stage"), "kept")


def _funnel(steps: DataFrame) -> DataFrame:
    """The stages' counts with what each dropped and the share gone so far."""
    order = Window.orderBy("stage_no")  # a row for each stage
    before, total = F.lag("kept").over(order), F.first("kept").over(order)
    out = steps.withColumns({"dropped": F.coalesce(before - F.col("kept"), F.lit(0)), "total": total})
    return out.select("stage_no", "stage", "kept", "dropped", F.round(100 * (1 - F.try_divide("kept", "total")), 4).alias("reduction_pct"))
