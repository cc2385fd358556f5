"""Python functions on the SQL surface: vectorised scalars, an aggregate, table functions."""

from __future__ import annotations

import re

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from pairlab.operators.readability import VOWELS


def syllables_arrow(words: pa.Array) -> pa.Array:
    """Syllables of lower-cased words over a whole Arrow batch."""
    groups = pc.count_substring_regex(words, VOWELS)
    silent = pc.cast(pc.match_substring_regex(words, "[^aeiouyl]e$"), pa.int32())
    return pc.max_element_wise(pc.subtract(pc.cast(groups, pa.int32()), silent), pa.scalar(1, pa.int32()))


def cubic_weight(x: pd.Series) -> pd.Series:
    from pairlab.operators.images import cubic

    return pd.Series(cubic(x.to_numpy(dtype=float)))


def recall_at(rank: pd.Series, k: pd.Series) -> float:
    return 100.0 * float((rank <= k).mean())


class Sentences:
    """TABLE of a caption's sentences: sent_no, n_tok, sentence."""

    def eval(self, caption: str):
        for i, s in enumerate(x for x in re.split(r"(?<=[.!?])\s+", caption or "") if re.search(r"\S", x)):
            yield i, len(re.findall(r"[^\W_]+|[^\s\w]|_", s)), s.strip()


class Funnel:
    """Over TABLE(captions): rows that pass each bound in turn, from this partition's counts."""

    def __init__(self):
        self.counts = [0, 0, 0]

    def eval(self, row):
        self.counts[0] += 1
        if 10 <= row["n_tok"] <= 300:
            self.counts[1] += 1
            if 1 <= row["n_sent"] <= 7:
                self.counts[2] += 1

    def terminate(self):
        yield from enumerate(self.counts)


def syllables_udf():
    return F.arrow_udf(syllables_arrow, "int")


def weights_udf():
    return F.pandas_udf(cubic_weight, "double")


def recall_udaf():
    """Grouped aggregate: recall of a rank column at k."""
    return F.pandas_udf(recall_at, "double", F.PandasUDFType.GROUPED_AGG)


def sentences_udtf():
    return F.udtf(Sentences, returnType="sent_no int, n_tok int, sentence string")


def funnel_udtf():
    return F.udtf(Funnel, returnType="stage int, kept int")


def register(spark: SparkSession) -> None:
    """The SQL names: syllables, cubic_weight, caption_sentences, funnel_counts, and a SQL function for ratios."""
    spark.udf.register("syllables", syllables_udf())
    spark.udf.register("cubic_weight", weights_udf())
    spark.udtf.register("caption_sentences", sentences_udtf())
    spark.udtf.register("funnel_counts", funnel_udtf())
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION share_of(part DOUBLE, whole DOUBLE) RETURNS DOUBLE RETURN try_divide(part, whole)")


