"""Caption annotation: tokens, sentences, tags, entities, languages, counts and ratios.

Everything is a Column over the caption, so the rules engine stays in the JVM and adds no
shuffle. Each sentence's tags are one string, a letter for each token, which turns counting into string
arithmetic and entity search into run search. The rules are approximate by design; ``annotate`` takes any batch
function as a model-backed engine instead."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from pairlab.functions import lexicon as lex

TOKEN = r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]"
BREAK = "\x1e"

STAT_TYPES = {
    "toks": "array<string>", "n_tok": "int", "sent_spans": "array<struct<start:int,end:int>>", "n_sent": "int", "sent_len_min": "int", "sent_len_max": "int", "n_ent": "int",
    "ent_types": "array<string>", "ent_texts": "array<string>", "n_noun": "int", "n_propn": "int", "n_conj": "int", "n_verb": "int", "n_sym": "int", "n_num": "int", "n_adp": "int", "n_adj": "int",
    "ratio_ent": "double", "ratio_noun": "double", "ratio_propn": "double", "ratio_nominal": "double",
}
TAG_COLUMNS = {"n_noun": "N", "n_propn": "P", "n_verb": "V", "n_sym": "Y", "n_num": "M", "n_adp": "A", "n_adj": "J"}
#: The columns of a released pair, in order.
PAIR_COLUMNS = ["row_id", "media_id", "caption", *STAT_TYPES, "image_file", "emb_id", "region_file"]


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def tokens(text: Column | str) -> Column:
    return F.regexp_extract_all(_col(text), F.lit(TOKEN), F.lit(0))


def sentences(text: Column | str) -> Column:
    """Tokens of each sentence; a sentence ends at terminators before white space."""
    parts = F.split(F.regexp_replace(_col(text), r"([.!?]+)(\s+|$)", "$1" + BREAK), BREAK)
    return F.filter(F.transform(parts, tokens), lambda s: F.size(s) > 0)


def spans(sent_toks: Column | str) -> Column:
    """Half-open token ranges of the sentences."""
    empty = F.array().cast("array<struct<start:int,end:int>>")

    def grow(acc: Column, s: Column) -> Column:
        begin = F.when(F.size(acc) > 0, F.element_at(acc, -1)["end"]).otherwise(F.lit(0))
        return F.concat(acc, F.array(F.struct(begin.alias("start"), (begin + F.size(s)).alias("end"))))

    # sizes first: the accumulator then never drags the tokens along
    return F.aggregate(_col(sent_toks), empty, grow)


def tag_letter(token: Column, low: Column, first: bool) -> Column:
    """Tag of a token, given its lower-cased form and whether it begins its sentence.

    One set tells most words apart from the closed classes before any class is looked at; the classes are disjoint
    from numbers and marks, so the order of tests doesn't matter there."""
    letter = lex.LETTER
    closed = F.when(low.isin(lex.CLOSED["DET"]), letter["DET"])
    for tag, words in lex.CLOSED.items():
        closed = closed.when(low.isin(words), letter[tag])
    ends = lambda group: reduce(lambda a, b: a | b, [low.endswith(e) for e in group])
    by_end = F.when(ends(lex.ADVERB_END), letter["ADV"]).when(ends(lex.VERB_END), letter["VERB"]).when(ends(lex.ADJECTIVE_END), letter["ADJ"]).otherwise(letter["NOUN"])
    named = lambda capital: by_end if first else F.when(capital, letter["PROPN"]).otherwise(by_end)
    out = F.when(low.isin([w for words in lex.CLOSED.values() for w in words]), closed)
    # plain letters need no pattern
    out = out.when((low >= "a") & (low < "{"), named((token >= "A") & (token < "[")))
    out = out.when(token.isin(lex.SYMBOLS), letter["SYM"]).when(token.rlike(r"^\p{N}+$"), letter["NUM"])
    return out.when(token.rlike(r"^[\p{L}\p{N}]"), named(token.rlike(r"^\p{Lu}"))).otherwise(letter["PUNCT"])


def lowered(sent_toks: Column | str) -> Column:
    return F.transform(_col(sent_toks), lambda s: F.transform(s, F.lower))


def sentence_tags(sent_toks: Column | str, sent_low: Column | str | None = None) -> Column:
    """One string of tag letters for each sentence."""

    def tags(s: Column, low: Column) -> Column:
        inner = F.array_join(F.zip_with(s, low, lambda t, w: tag_letter(t, w, False)), "")
        return F.concat(tag_letter(F.get(s, F.lit(0)), F.get(low, F.lit(0)), True), F.substring(inner, F.lit(2), F.length(inner)))

    return F.zip_with(_col(sent_toks), lowered(sent_toks) if sent_low is None else _col(sent_low), tags)


def pos(sent_tags: Column | str) -> Column:
    """Tag names in token order."""
    names = {v: k for k, v in lex.LETTER.items()}
    letters = F.filter(F.split(F.array_join(_col(sent_tags), ""), ""), lambda c: c != "")

    def name(c: Column) -> Column:
        out = F.when(c == "N", "NOUN")
        for letter, tag in names.items():
            out = out.when(c == letter, tag)
        return out

    return F.transform(letters, name)


def tag_count(tags: Column | str, letters: str) -> Column:
    """Number of tokens with one of ``letters``, over the joined tag string."""
    joined = _col(tags)
    return F.length(joined) - F.length(F.regexp_replace(joined, f"[{letters}]", ""))


def conj_letters(conj_tags: tuple[str, ...] | str = ("CONJ", "CCONJ")) -> str:
    """The coordinating letter, also the subordinating one where asked for; 'literal' counts neither."""
    return "" if conj_tags == "literal" else "".join(lex.LETTER[t] for t in conj_tags if t in lex.LETTER)


DEP_LABEL = {"D": "det", "A": "case", "C": "cc", "U": "punct", "M": "nummod", "S": "mark", "X": "aux", "J": "amod", "B": "advmod"}


def dep_counts(sent_tags: Column | str) -> Column:
    """Coarse head labels by tag, one root for each sentence with a verb, noun or name; approximate."""
    tags = _col(sent_tags)
    joined = F.array_join(tags, "")
    entries = [F.struct(F.lit(label).alias("k"), tag_count(joined, letter).alias("v")) for letter, label in DEP_LABEL.items()]
    entries.append(F.struct(F.lit("root").alias("k"), F.size(F.filter(tags, lambda s: s.rlike("[NPVX]"))).alias("v")))
    return F.map_from_entries(F.filter(F.array(*entries), lambda e: e["v"] > 0))


ENTITY = "array<struct<type:string,text:string,start:int,end:int>>"


def entities(sent_toks: Column | str, sent_tags: Column | str) -> Column:
    """Maximal runs of name and number tokens, with coarse types and token ranges in the sentence."""

    def of_sentence(toks: Column, tags: Column) -> Column:
        inside = lambda i: F.substring(tags, i, F.lit(1)).isin("P", "M")
        starts = F.filter(F.sequence(F.lit(1), F.length(tags)), lambda i: inside(i) & ((i == 1) | ~F.substring(tags, i - 1, F.lit(1)).isin("P", "M")))

        def entity(i: Column) -> Column:
            run = F.regexp_extract(F.substring(tags, i, F.length(tags)), "^[PM]+", 0)
            own = F.slice(toks, i, F.length(run))
            low = F.transform(own, F.lower)
            kind = (
                F.when(~run.contains("P"), F.when(F.element_at(own, 1).rlike("^[12][0-9][0-9][0-9]$"), "DATE").otherwise("CARDINAL"))
                .when(F.exists(low, lambda w: w.isin(lex.PLACES)), "GPE")
                .when(F.exists(low, lambda w: w.isin(lex.ORG_WORDS)), "ORG")
                .otherwise("NAME")
            )
            return F.struct(kind.alias("type"), F.array_join(own, " ").alias("text"), (i - 1).alias("start"), (i - 1 + F.length(run)).alias("end"))

        return F.transform(starts, entity)

    both = F.zip_with(_col(sent_toks), _col(sent_tags), lambda s, t: F.struct(s.alias("s"), t.alias("t")))
    return F.flatten(F.transform(both, lambda x: F.when(x["t"].rlike("[PM]"), of_sentence(x["s"], x["t"])).otherwise(F.array().cast(ENTITY))))


def languages(sent_low: Column | str) -> Column:
    """Language of each sentence of lower-cased tokens by stop words: most votes, the first of the list at a tie, 'und' at none."""

    def among(words: list[str]):
        return lambda t: t.isin(words)

    def language(stops: Column) -> Column:
        counted = F.array(*[F.struct(F.size(F.filter(stops, among(w))).alias("v"), F.lit(-k).alias("k"), F.lit(lang).alias("lang")) for k, (lang, w) in enumerate(lex.STOP_WORDS.items())])
        return F.when(F.size(stops) == 0, "und").otherwise(F.array_max(counted)["lang"])

    every = sorted({w for words in lex.STOP_WORDS.values() for w in words})
    return F.transform(F.transform(_col(sent_low), lambda s: F.filter(s, lambda t: t.isin(every))), language)


def once(df: DataFrame, **columns: Column) -> DataFrame:
    """Adds costly columns so that they are computed once for each row.

    A filter on a computed column is pushed below the projection with the expression written out, once for every use. Nothing
    is pushed through a generator, so here one makes a single row of each."""
    return df.select("*", F.inline(F.array(F.struct(*[c.alias(k) for k, c in columns.items()]))))


def structure(captions: DataFrame) -> DataFrame:
    """The cheap part: tokens, sentences and their sizes."""
    df = once(captions, sent_toks=sentences("caption"))
    sizes = F.transform("sent_toks", F.size)
    df = once(df, n_sent=F.size("sent_toks"), n_tok=F.aggregate(sizes, F.lit(0), lambda a, x: a + x), sent_len_min=F.coalesce(F.array_min(sizes), F.lit(0)), sent_len_max=F.coalesce(F.array_max(sizes), F.lit(0)))
    return df.withColumns({"toks": F.flatten("sent_toks"), "sent_spans": spans("sent_toks")})


def linguistics(df: DataFrame, conj_tags=("CONJ", "CCONJ")) -> DataFrame:
    """The costly part, over ``structure``: tags, counts, entities, languages, ratios."""
    df = once(df, sent_low=lowered("sent_toks"))
    df = once(df, sent_tags=sentence_tags("sent_toks", "sent_low"), sent_langs=languages("sent_low")).drop("sent_low")
    df = once(df, tags=F.array_join("sent_tags", ""), ents=entities("sent_toks", "sent_tags"))
    letters = conj_letters(conj_tags)
    counts = {k: tag_count("tags", v) for k, v in TAG_COLUMNS.items()}
    counts["n_conj"] = tag_count("tags", letters) if letters else F.lit(0)
    df = df.withColumns({**counts, "n_ent": F.size("ents"), "ent_types": F.transform("ents", lambda e: e["type"]), "ent_texts": F.transform("ents", lambda e: e["text"])})
    covered = F.aggregate("ents", F.lit(0), lambda acc, e: acc + e["end"] - e["start"])
    share = lambda c: F.try_divide(c.cast("double"), F.col("n_tok").cast("double"))
    return df.withColumns(
        {"ratio_ent": share(covered), "ratio_noun": share(F.col("n_noun")), "ratio_propn": share(F.col("n_propn")), "ratio_nominal": share(F.col("n_noun") + F.col("n_propn"))}
    )


def annotate(captions: DataFrame, engine: str | Callable[[pd.DataFrame], pd.DataFrame] = "rules", columns: list[str] | None = None, schema: StructType | str | None = None) -> DataFrame:
    """All statistics in one narrow pass. ``engine`` may be a batch function over pandas frames with
    ``schema`` for what it returns (a model is loaded once for each Python worker by closing over it);
    ``columns`` prunes what is computed."""
    if engine == "rules":
        df = linguistics(structure(captions))
        return df if columns is None else df.select(*captions.columns, *columns)
    if schema is None:
        raise ValueError("a model-backed engine needs the schema of what it returns")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield engine(b)

    return captions.mapInPandas(run, schema)


# the same rules in DuckDB's SQL, for the oracles


def _words(words) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


def tag_sql(token: str, place: str) -> str:
    """``place`` is 1-based here."""
    case = [f"WHEN regexp_full_match({token}, '\\p{{N}}+') THEN 'M'", f"WHEN {token} IN ({_words(lex.SYMBOLS)}) THEN 'Y'", f"WHEN NOT regexp_matches({token}, '^[\\p{{L}}\\p{{N}}]') THEN 'U'"]
    case += [f"WHEN lower({token}) IN ({_words(w)}) THEN '{lex.LETTER[t]}'" for t, w in lex.CLOSED.items()]
    case.append(f"WHEN {place} > 1 AND regexp_matches({token}, '^\\p{{Lu}}') THEN 'P'")
    case += [f"WHEN regexp_matches(lower({token}), '{e}') THEN '{t}'" for e, t in ((f"({'|'.join(g)})$", t) for g, t in ((lex.ADVERB_END, "B"), (lex.VERB_END, "V"), (lex.ADJECTIVE_END, "J")))]
    return "CASE " + " ".join(case) + " ELSE 'N' END"


def structure_sql(captions: str) -> str:
    """CTE text whose last table is ``structured``."""
    return f"""captions AS ({captions}),
cut AS (SELECT *, list_filter(list_transform(string_split(regexp_replace(caption, '([.!?]+)(\\s+|$)', '\\1' || chr(30), 'g'), chr(30)), lambda s: regexp_extract_all(s, '[\\p{{L}}\\p{{N}}]+|[^\\s\\p{{L}}\\p{{N}}]')), lambda s: len(s) > 0) AS sent_toks FROM captions),
structured AS (SELECT *, flatten(sent_toks) AS toks, len(sent_toks) AS n_sent, coalesce(list_sum(list_transform(sent_toks, lambda s: len(s))), 0) AS n_tok,
    coalesce(list_min(list_transform(sent_toks, lambda s: len(s))), 0) AS sent_len_min, coalesce(list_max(list_transform(sent_toks, lambda s: len(s))), 0) AS sent_len_max FROM cut)"""


def linguistics_sql() -> str:
    """More CTE text over ``structured``; its last table is ``annotated``."""
    vote = {lang: f"len(list_filter(s, lambda t: lower(t) IN ({_words(w)})))" for lang, w in lex.STOP_WORDS.items()}
    most = f"greatest({', '.join(vote.values())})"
    language = "CASE " + f"WHEN {most} = 0 THEN 'und' " + " ".join(f"WHEN {v} = {most} THEN '{lang}'" for lang, v in vote.items()) + " END"
    inside = lambda i: f"x.t[{i}] IN ('P', 'M')"
    run = "regexp_extract(x.t[i:], '^[PM]+')"
    own = f"x.s[i : i + len({run}) - 1]"
    low = f"list_transform({own}, lambda w: lower(w))"
    kind = (
        f"CASE WHEN NOT contains({run}, 'P') THEN CASE WHEN regexp_full_match(x.s[i], '[12][0-9][0-9][0-9]') THEN 'DATE' ELSE 'CARDINAL' END"
        f" WHEN len(list_filter({low}, lambda w: w IN ({_words(lex.PLACES)}))) > 0 THEN 'GPE' WHEN len(list_filter({low}, lambda w: w IN ({_words(lex.ORG_WORDS)}))) > 0 THEN 'ORG' ELSE 'NAME' END"
    )
    entity = f"{{'type': {kind}, 'text': array_to_string({own}, ' '), 'len': len({run})}}"
    starts = f"list_filter(range(1, len(x.t) + 1), lambda i: {inside('i')} AND (i = 1 OR NOT {inside('i - 1')}))"
    counts = ", ".join(f"len(tags) - len(regexp_replace(tags, '[{v}]', '', 'g')) AS {k}" for k, v in [*TAG_COLUMNS.items(), ("n_conj", conj_letters())])
    return f"""tagged AS (SELECT *, list_transform(sent_toks, lambda s: array_to_string(list_transform(s, lambda t, i: {tag_sql('t', 'i')}), '')) AS sent_tags,
    list_transform(sent_toks, lambda s: {language}) AS sent_langs FROM structured),
found AS (SELECT *, array_to_string(sent_tags, '') AS tags,
    flatten(list_transform(list_transform(range(1, len(sent_toks) + 1), lambda k: {{'s': sent_toks[k], 't': sent_tags[k]}}), lambda x: list_transform({starts}, lambda i: {entity}))) AS ents FROM tagged),
annotated AS (SELECT *, {counts}, len(ents) AS n_ent, list_transform(ents, lambda e: e.type) AS ent_types, list_transform(ents, lambda e: e.text) AS ent_texts,
    CASE WHEN n_tok > 0 THEN coalesce(list_sum(list_transform(ents, lambda e: e.len)), 0) / CAST(n_tok AS DOUBLE) END AS ratio_ent,
    CASE WHEN n_tok > 0 THEN n_noun / CAST(n_tok AS DOUBLE) END AS ratio_noun, CASE WHEN n_tok > 0 THEN n_propn / CAST(n_tok AS DOUBLE) END AS ratio_propn,
    CASE WHEN n_tok > 0 THEN (n_noun + n_propn) / CAST(n_tok AS DOUBLE) END AS ratio_nominal FROM found)"""
