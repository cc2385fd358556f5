"""Hand-made captions with known answers."""

import pytest
from pyspark.sql import functions as F

from pairlab.operators import annotate as A
from pairlab.operators import dedup as D
from pairlab.operators import filters as FL
from pairlab.operators import split as S


def frame(spark, rows):
    return spark.createDataFrame([(i, i, c) for i, c in enumerate(rows)], "row_id long, media_id long, caption string")


def kept(df, *rules):
    return sorted(r.row_id for r in FL.apply(df, list(rules)).collect())


def sentence(n, end="."):
    return " ".join(["word"] * (n - 1)) + end


def test_token_bounds_are_inclusive(spark):
    df = A.structure(frame(spark, [sentence(n) for n in (9, 10, 300, 301)]))
    assert kept(df, FL.token_bounds()) == [1, 2]


def test_sentence_bounds_and_lengths(spark):
    df = A.structure(frame(spark, ["", sentence(5), " ".join([sentence(5)] * 7), " ".join([sentence(5)] * 8)]))
    assert kept(df, FL.sentence_bounds()) == [1, 2]
    short = A.structure(frame(spark, [sentence(4) + " " + sentence(9), sentence(5) + " " + sentence(9)]))
    assert kept(short, FL.min_sentence_len()) == [1]
    assert kept(short, FL.min_sentence_len(rule="max")) == [0, 1]


def test_spans_tile_the_tokens(spark):
    r = A.structure(frame(spark, [sentence(5) + " " + sentence(7)])).first()
    assert [tuple(s) for s in r.sent_spans] == [(0, 5), (5, 12)] and (r.sent_len_min, r.sent_len_max, r.n_tok) == (5, 7, 12)
    empty = A.annotate(frame(spark, [""])).first()
    assert (empty.n_tok, empty.n_sent, empty.sent_spans, empty.ratio_ent) == (0, 0, [], None)


@pytest.mark.parametrize("rule,want", [("below", [0]), ("at_most", [0, 1]), ("literal", [2]), ("inverse", [0, 1, 2])])
def test_entity_ratio_variants(spark, rule, want):
    df = spark.createDataFrame([(i, r) for i, r in enumerate((0.7, 0.8, 0.9))], "row_id long, ratio_ent double")
    assert kept(df, FL.entity_ratio(0.8, rule)) == want


def test_language_variants(spark):
    rows = [["en", "en"], ["en", "de"], ["de", "de"], ["en", "und"]]
    df = spark.createDataFrame(list(enumerate(rows)), "row_id long, sent_langs array<string>")
    assert kept(df, FL.language()) == [0]
    assert kept(df, FL.language(undetermined="keep")) == [0, 3]
    assert kept(df, FL.language(rule="any_english")) == [0, 1, 3]


def test_blocklist_variants(spark):
    df = A.structure(frame(spark, ["Sarcasm", "sarcasm", "sarcasms"]))
    assert kept(df, FL.blocklist()) == [2]
    assert kept(df, FL.blocklist(match="substring")) == []
    assert kept(df, FL.blocklist(match="lemma")) == []
    assert kept(df, FL.blocklist(case_sensitive=True)) == [0, 2]
    words = spark.createDataFrame([("SARCASM",)], "word string")
    assert [r.row_id for r in FL.blocklist_join(df, words).collect()] == [2]
    with pytest.raises(ValueError):
        FL.blocklist(["w"] * 20_000)


def test_flags_and_funnel_agree(spark, small):
    from pairlab.plans.corpus import annotated_lines

    df = annotated_lines(spark, small)
    rules = FL.default_rules()
    steps = FL.funnel(df, rules).orderBy("stage_no").collect()
    counts = [s.kept for s in steps]
    assert counts == sorted(counts, reverse=True) and counts[-1] == FL.apply(df, rules).count()
    flagged = FL.apply(df, rules, "flag")
    assert flagged.where("drop_reason IS NULL").count() == counts[-1]
    assert flagged.where("(drop_reason IS NULL) != (size(failed) = 0)").count() == 0
    left_out = {r.rule: r.without for r in FL.ablate(df, rules).collect()}
    assert all(v >= counts[-1] for v in left_out.values())


def test_annotation_invariants(spark, tiny):
    from pairlab.plans.corpus import annotated_lines

    df = annotated_lines(spark, tiny)
    bad = df.where(
        (F.length("tags") != F.col("n_tok"))
        | (F.size("sent_spans") != F.col("n_sent"))
        | (F.abs(F.col("ratio_noun") + F.col("ratio_propn") - F.col("ratio_nominal")) > 1e-9)
        | ~F.col("ratio_ent").between(0, 1)
        | (F.size(A.pos("sent_tags")) != F.col("n_tok"))
    )
    assert bad.count() == 0
    r = A.annotate(frame(spark, ["The old Silver Lake in France was quickly mapped in 1889."])).first()
    assert A.annotate(frame(spark, ["x"])).select(A.pos("sent_tags").alias("p")).first().p == ["NOUN"]
    assert r.ent_texts == ["Silver Lake", "France", "1889"] and r.ent_types == ["NAME", "GPE", "DATE"]


def test_model_backed_engine(spark):
    df = frame(spark, ["a b c", "d"])
    out = A.annotate(df, engine=lambda b: b.assign(n=b.caption.str.split().str.len())[["row_id", "n"]], schema="row_id long, n long")
    assert sorted(map(tuple, out.collect())) == [(0, 3), (1, 1)]
    with pytest.raises(ValueError):
        A.annotate(df, engine=lambda b: b)


def test_cap_on_images(spark):
    rows = [(c * 100 + i, c * 100 + (i if c < 8 else min(i, 4)), f"caption {c}") for c, n in ((5, 5), (6, 6), (7, 7), (8, 6)) for i in range(n)]
    df = spark.createDataFrame(rows, "row_id long, media_id long, caption string")
    size = lambda d: {r.caption: r["count"] for r in d.groupBy("caption").count().collect()}
    assert size(D.cap_images(df)) == {f"caption {c}": 5 for c in (5, 6, 7, 8)}
    assert size(D.cap_images(df, mode="drop_group")) == {"caption 5": 5, "caption 8": 5}
    once = D.cap_images(df).select("row_id", "media_id", "caption")
    assert D.verify_cap(once) and not D.verify_cap(df) and D.cap_images(once).count() == once.count()
    assert "WindowGroupLimit" in D.cap_images(df)._jdf.queryExecution().toString()


def test_splits(spark):
    df = spark.createDataFrame([(i, f"c{i // 3}") for i in range(100)], "row_id long, caption string")
    a, b = S.train_test(df, 10), S.train_test(df.repartition(7), 10)
    test = sorted(r.row_id for r in a.where("split = 'test'").collect())
    assert len(test) == 10 and test == sorted(r.row_id for r in b.where("split = 'test'").collect()) and a.count() == 100
    assert test != sorted(r.row_id for r in S.train_test(df, 10, seed=1).where("split = 'test'").collect())
    assert S.leakage(S.train_test(df, 10, group="caption")).count() == 0 and S.leakage(a).count() > 0
    assert 10 <= S.train_test(df, 10, group="caption").where("split = 'test'").count() <= 12
    assert S.by_fraction(df, 1.0).where("split = 'test'").count() == 100
    assert "TakeOrderedAndProject" in S.train_test(df, 10)._jdf.queryExecution().toString()


def test_paper_arithmetic():
    assert round(100 * (1 - 304_317 / 3.8e6), 2) == 91.99 and 304_317 - 3_431 == 300_886 == 295_886 + 5_000
    assert round(59.8 / 11.34, 1) == 5.3 and round(59.8 / 13.49, 1) == 4.4
