"""Caption filters: named rules with costs, reasons, a one-pass funnel and ablations."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairlab.functions import lexicon as lex

LITERAL_WORDS = 10_000  # larger blocklists are joined, not written into the plan


@dataclass(frozen=True)
class Rule:
    name: str
    keep: Column  # true where a caption survives
    cost: int = 1  # cheap rules run first where order is free


def token_bounds(lo: int = 10, hi: int = 300) -> Rule:
    return Rule("tokens", F.col("n_tok").between(lo, hi), 1)


def sentence_bounds(lo: int = 1, hi: int = 7) -> Rule:
    return Rule("sentences", F.col("n_sent").between(lo, hi), 1)


def min_sentence_len(least: int = 5, rule: str = "min") -> Rule:
    """'min': every sentence has ``least`` tokens; 'max': the longest one has."""
    return Rule("sentence_length", F.col({"min": "sent_len_min", "max": "sent_len_max"}[rule]) >= least, 1)


def entity_ratio(bound: float = 0.8, rule: str = "below") -> Rule:
    """'below' and 'at_most' bound the share of entity tokens, 'literal' asks for more than it,
    'inverse' asks the same of all tokens over entity tokens (true wherever there are none)."""
    share = F.coalesce("ratio_ent", F.lit(0.0))
    keep = {"below": share < bound, "at_most": share <= bound, "literal": share > bound, "inverse": F.coalesce(F.try_divide(F.lit(1.0), share) > bound, F.lit(True))}[rule]
    return Rule("entities", keep, 3)


def language(lang: str = "en", rule: str = "all_english", undetermined: str = "drop") -> Rule:
    """All or any sentence in ``lang``; with undetermined='keep' sentences of no known language are no objection."""
    langs = F.col("sent_langs")
    if rule == "all_english":
        known = [lang, "und"] if undetermined == "keep" else [lang]
        keep = F.forall(langs, lambda x: x.isin(known)) & (F.size(langs) > 0)
    else:
        keep = F.exists(langs, lambda x: x == lang)
    return Rule("language", keep, 4)


def blocklist(words: list[str] | None = None, match: str = "token", case_sensitive: bool = False) -> Rule:
    words = lex.BLOCKLIST if words is None else words
    if len(words) > LITERAL_WORDS:
        raise ValueError("use blocklist_join for lists of this size")
    low = words if case_sensitive else [w.lower() for w in words]
    if match == "substring":
        text = F.col("caption") if case_sensitive else F.lower("caption")
        keep = F.lit(True)
        for w in low:
            keep = keep & ~text.contains(w)
    elif match in ("token", "lemma"):
        toks = F.col("toks") if case_sensitive else F.transform("toks", F.lower)
        if match == "lemma":  # a plural s is no other word
            toks = F.concat(toks, F.transform(toks, lambda t: F.regexp_replace(t, "s$", "")))
        keep = ~F.arrays_overlap(toks, F.array(*map(F.lit, low))) if low else F.lit(True)
    else:
        raise ValueError(match)
    return Rule("blocklist", keep, 5)


def blocklist_join(df: DataFrame, words: DataFrame, key: str = "row_id") -> DataFrame:
    """The token rule against a word table of any size: an anti join on the rows that hold a listed word. Spark
    broadcasts the words if they are few."""
    listed = words.select(F.lower("word").alias("t")).distinct()
    hits = df.select(key, F.explode(F.array_distinct(F.transform("toks", F.lower))).alias("t")).join(listed, "t", "left_semi").select(key).distinct()
    return df.join(hits, key, "left_anti")


def default_rules() -> list[Rule]:
    """The stages in the published order."""
    return [token_bounds(), sentence_bounds(), min_sentence_len(), entity_ratio(), language(), blocklist()]


def cheap_first(rules: list[Rule]) -> list[Rule]:
    return sorted(rules, key=lambda r: r.cost)


def _ok(rule: Rule) -> Column:
    return F.coalesce(rule.keep, F.lit(False))


def _passed(rules: list[Rule]) -> Column:
    out = F.lit(True)
    for r in rules:
        out = out & _ok(r)
    return out


def apply(df: DataFrame, rules: list[Rule], mode: str = "drop") -> DataFrame:
    """'drop' keeps survivors; 'flag' keeps all rows and adds drop_reason (first failing rule) and failed (all of them)."""
    if mode == "drop":
        for r in rules:
            df = df.where(r.keep)
        return df
    reason = F.lit(None).cast("string")
    for r in reversed(rules):
        reason = F.when(~_ok(r), r.name).otherwise(reason)
    failed = F.array_compact(F.array(*[F.when(~_ok(r), r.name) for r in rules]))
    return df.withColumns({"drop_reason": reason, "failed": failed})


def funnel(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """stage_no, stage, kept, dropped, reduction_pct in one pass over ``df``, which is read once."""
    # the number of rules passed in order; its counts give every stage
    depth = F.lit(len(rules))
    for k in range(len(rules) - 1, -1, -1):
        depth = F.when(~_ok(rules[k]), k).otherwise(depth)
    counts = df.select(depth.alias("d")).agg(*[F.count_if(F.col("d") >= k).alias(f"c{k}") for k in range(len(rules) + 1)])
    names = ["captions", *[r.name for r in rules]]
    rows = F.array(*[F.struct(F.lit(k).alias("stage_no"), F.lit(n).alias("stage"), F.col(f"c{k}").alias("kept"), (F.col(f"c{max(k - 1, 0)}") - F.col(f"c{k}")).alias("dropped"), F.col("c0").alias("total")) for k, n in enumerate(names)])
    out = counts.select(F.inline(rows))
    return out.select("stage_no", "stage", "kept", "dropped", F.round(100 * (1 - F.try_divide("kept", "total")), 4).alias("reduction_pct"))


def ablate(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """rule, alone (kept by it only), without (kept by all others), in one pass."""
    marks = df.select(*[_ok(r).alias(f"k{i}") for i, r in enumerate(rules)])
    cols = []
    for i in range(len(rules)):
        others = F.lit(True)
        for j in range(len(rules)):
            others = others & F.col(f"k{j}") if j != i else others
        cols += [F.count_if(F.col(f"k{i}")).alias(f"a{i}"), F.count_if(others).alias(f"w{i}")]
    counts = marks.agg(*cols)
    return counts.select(F.inline(F.array(*[F.struct(F.lit(r.name).alias("rule"), F.col(f"a{i}").alias("alone"), F.col(f"w{i}").alias("without")) for i, r in enumerate(rules)])))


# the same rules in DuckDB's SQL


def keep_sql(name: str, bound: float = 0.8) -> str:
    words = ", ".join(f"'{w}'" for w in lex.BLOCKLIST)
    return {
        "tokens": "(n_tok BETWEEN 10 AND 300)",
        "sentences": "(n_sent BETWEEN 1 AND 7)",
        "sentence_length": "(sent_len_min >= 5)",
        "entities": f"(coalesce(ratio_ent, 0) < {bound})",
        "language": "(len(sent_langs) > 0 AND len(list_filter(sent_langs, lambda x: x <> 'en')) = 0)",
        "blocklist": f"(len(list_filter(toks, lambda t: lower(t) IN ({words}))) = 0)",
    }[name]


STAGES = ["tokens", "sentences", "sentence_length", "entities", "language", "blocklist"]


def passed_sql(names=STAGES) -> str:
    return "(" + " AND ".join(keep_sql(n) for n in names) + ")" if names else "TRUE"
