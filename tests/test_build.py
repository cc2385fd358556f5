from pairlab.operators import annotate as A
from pairlab.operators import build as B
from pairlab.operators import images as I
from pairlab.plans.corpus import lines


def test_build_with_images_and_release(spark, tiny, tmp_path):
    vectors = spark.read.parquet(f"{tiny}/embeddings.parquet")
    found = B.build(lines(spark, tiny), B.Config(n_test=20, min_side=2, folder=f"{tmp_path}/release"), images=I.rasters(vectors))
    train, test = found.train.collect(), found.test.collect()
    assert len(test) == 20 and not {r.row_id for r in train} & {r.row_id for r in test}
    assert found.train.columns == A.PAIR_COLUMNS
    rejected = {r.media_id for r in found.rejected.collect()}
    assert rejected and not rejected & {str(r.media_id) for r in train + test}
    kept = [r.kept for r in found.funnel.orderBy("stage_no").collect()]
    assert kept == sorted(kept, reverse=True) and len(kept) == 9
    steps = found.funnel.orderBy("stage_no").collect()
    assert [r.stage for r in steps] == ["captions", "tokens", "sentences", "sentence_length", "blocklist", "entities", "language", "image_cap", "images"]
    assert [r.dropped for r in steps] == [0, *(a - b for a, b in zip(kept, kept[1:]))] and kept[-1] == len(train) + 20
    back = spark.read.parquet(f"{tmp_path}/release")
    assert back.where("split = 'test'").count() == 20 and back.count() == len(train) + 20
