"""URL verdicts by a path-template tree, all in DataFrame operations.

Rules decide the urls they fit. What they decide also labels the tree that judges the others. Per host, paths become
templates: digit runs and long hexadecimal segments turn into wildcards, as do rare children of a node with many. Label counts
are summed up the tree, level by level to the host and the whole table. At each level, siblings within a host whose share of blocked urls
doesn't differ from their parent's by a two-proportion test are merged into one branch with their counts together. From the
top down, a branch's purity is its share of blocked labels smoothed towards its parent's purity, so a branch without labels
takes that of its nearest labelled ancestor. A template is rejected when its purity reaches a bound.

The tree keeps ``depth`` segments of a path (3 unless told otherwise); urls that differ only past them share one template.

Defined cases: null urls and urls without ``://`` have empty host and path and no rule, and are judged like any others by the
tree, as the branch of the empty host; with no labels at all everything is allowed; repeated rows are judged alike; an
empty table gives an empty result; null page ids stay null; columns beside id and url are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairlab.llm.common import discard, durable

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: The seed rules of the given table: verdict, host, path.
SEED_RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))


@dataclass(frozen=True)
class TreeParams:
    depth: int = 3  # segments kept; deeper ones share one branch
    fanout: int = 32  # a node with more children turns its rare ones into a wildcard
    support: int = 20  # a child of such a node with fewer urls is rare
    smoothing: float = 2.0  # weight of the parent's purity in a branch's
    z: float = 1.96  # branches within this many standard errors of the parent are alike
    reject: float = 0.8  # least smoothed share of blocked labels that rejects a template


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, url.substr(F.instr(url, "://") + 3, F.length(url))).otherwise("")
    return F.translate(F.regexp_extract(rest, "^([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, url.substr(F.instr(url, "://") + 3, F.length(url))).otherwise("")
    return F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def rule_case(host: Column, path: Column, rules, pick) -> Column:
    """``pick`` of the longest rule that fits, null if none does."""
    out: Column | None = None
    for rule in sorted(rules, key=lambda r: -len(r[1] + r[2])):
        fits = ((host == rule[1]) | host.endswith("." + rule[1])) & path.startswith(rule[2])
        out = F.when(fits, pick(rule)) if out is None else out.when(fits, pick(rule))
    return out if out is not None else F.lit(None).cast("string")


def segment(path: Column, i: int, depth: int) -> Column:
    """Template of the i-th segment; the one past ``depth`` stands for all deeper ones."""
    parts = F.split(path, "/")
    if i > depth:
        return F.when(F.size(parts) > depth + 1, F.lit("**")).otherwise("")
    seg = F.coalesce(F.get(parts, F.lit(i)), F.lit(""))
    return F.when(seg.rlike("^[0-9a-f-]{16,}$"), F.lit("{h}")).otherwise(F.regexp_replace(seg, "[0-9]+", "{n}"))


def template_tree(labelled: DataFrame, p: TreeParams) -> DataFrame:
    """One row for each (host, s1..sN+1) template with its verdict; ``labelled`` has the segments and label."""
    levels = [f"s{i}" for i in range(1, p.depth + 2)]
    nodes = labelled.groupBy("host", *levels).agg(
        F.count(F.lit(1)).alias("n"), F.count_if(F.col("label") == "block").alias("blocked"), F.count_if(F.col("label").isNotNull()).alias("known")
    )
    nodes = durable(nodes, "templates").withColumn("t0", F.lit(""))
    # generalise level by level: rare children of nodes with many children share a wildcard
    path: list[str] = []
    for i, s in enumerate(levels, 1):
        at = ["host", *path]
        kids = nodes.groupBy(*at, s).agg(F.sum("n").alias("kid_n"))
        wide = kids.groupBy(*at).agg(F.count(F.lit(1)).alias("fan")).where(F.col("fan") > p.fanout)
        if wide.isEmpty():  # most levels of most tables: nothing to join
            nodes = nodes.withColumn(f"t{i}", F.col(s))
        else:
            rare = kids.where(F.col("kid_n") < p.support).join(wide, at).select(*at, s, F.lit("*").alias("wild"))
            nodes = nodes.join(rare, [*at, s], "left").withColumn(f"t{i}", F.coalesce("wild", s)).drop("wild")
        path.append(f"t{i}")
    nodes = durable(nodes, "nodes")
    written = [nodes]
    total = nodes.agg(F.sum("blocked").alias("b"), F.sum("known").alias("k"))
    purity = total.select(F.coalesce(F.try_divide("b", "k"), F.lit(0.0)).alias("purity"))  # one row
    names = ["host", *path]
    for i in range(1, len(names) + 1):
        at, above = names[:i], names[: i - 1]
        level = nodes.groupBy(*at).agg(F.sum("blocked").cast("double").alias("b"), F.sum("known").cast("double").alias("k"))
        if not above:  # a host's own counts
            level = level.crossJoin(F.broadcast(purity.withColumnRenamed("purity", "pp"))).withColumns({"mb": F.col("b"), "mk": F.col("k")})
        else:
            level = level.join(purity.select(*above, F.col("b").alias("pb"), F.col("k").alias("pk"), F.col("purity").alias("pp")), above)
            share = F.try_divide("pb", "pk")
            error = F.sqrt(F.try_divide(share * (1 - share), F.col("k")))
            alike = (F.col("k") > 0) & (F.abs(F.try_divide("b", "k") - share) <= p.z * error)
            level = durable(level.withColumn("alike", F.coalesce(alike, F.lit(False))), "level")
            written.append(level)
            merged = level.where("alike").groupBy(*above).agg(F.sum("b").alias("mb"), F.sum("k").alias("mk"))
            level = level.join(merged, above, "left").withColumns({m: F.when(F.col("alike"), F.col(m)).otherwise(F.col(o)) for m, o in (("mb", "b"), ("mk", "k"))})
        purity = durable(level.select(*at, "b", "k", ((F.col("mb") + p.smoothing * F.col("pp")) / (F.col("mk") + p.smoothing)).alias("purity")), "purity")
        written.append(purity)
    verdicts = purity.select("host", *path, F.when(F.col("purity") >= p.reject, "block").otherwise("allow").alias("judged"))
    tree = durable(nodes.select("host", *levels, *path).join(verdicts, ["host", *path]).select("host", *levels, "judged"), "tree")
    discard(*written)
    return tree


def judge(pages: DataFrame, rules=SEED_RULES, params: TreeParams = TreeParams(), id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict for every page."""
    url = F.coalesce(F.col(url_col).cast("string"), F.lit(""))
    base = pages.select(F.col(id_col).cast("long").alias("page_id"), host_of(url).alias("host"), path_of(url).alias("path"))
    host, path = F.col("host"), F.col("path")
    base = base.withColumns({"rule": rule_case(host, path, rules, lambda r: r[1] + r[2]), "label": rule_case(host, path, rules, lambda r: r[0])})
    levels = {f"s{i}": segment(path, i, params.depth) for i in range(1, params.depth + 2)}
    base = base.withColumns(levels)
    tree = template_tree(base, params)
    return (
        base.join(tree, ["host", *levels], "left")
        .select("page_id", "host", "path", "rule", F.coalesce("label", "judged", F.lit("allow")).alias("verdict"))
    )


def _sql_case(rules, pick) -> str:
    return "CASE " + " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{pick(v, h, p)}'" for v, h, p in sorted(rules, key=lambda r: -len(r[1] + r[2]))) + " END"


def oracle(params: TreeParams = TreeParams(), rules=SEED_RULES) -> str:
    """The same verdicts in DuckDB's SQL."""
    p, levels = params, [f"s{i}" for i in range(1, params.depth + 2)]
    seg = ", ".join(
        f"CASE WHEN regexp_full_match(coalesce(parts[{i + 1}], ''), '[0-9a-f-]{{16,}}') THEN '{{h}}' ELSE regexp_replace(coalesce(parts[{i + 1}], ''), '[0-9]+', '{{n}}', 'g') END AS s{i}"
        for i in range(1, p.depth + 1)
    )
    steps, path = [], []
    at_table = "nodes0"
    for i, s in enumerate(levels, 1):
        at = ", ".join(["host", *path])
        steps.append(f"kids{i} AS (SELECT {at}, {s}, sum(n) AS kid_n, count(*) OVER (PARTITION BY {at}) AS fan FROM {at_table} GROUP BY {at}, {s})")
        on = " AND ".join(f"a.{c} = b.{c}" for c in ["host", *path, s])
        steps.append(f"nodes{i} AS (SELECT a.*, CASE WHEN b.kid_n < {p.support} AND b.fan > {p.fanout} THEN '*' ELSE a.{s} END AS t{i} FROM {at_table} a JOIN kids{i} b ON {on})")
        at_table = f"nodes{i}"
        path.append(f"t{i}")
    names = ["host", *path]
    total = f"SELECT CAST(sum(blocked) AS DOUBLE) AS b, CAST(sum(known) AS DOUBLE) AS k FROM {at_table}"
    counts = lambda at: f"SELECT {at}, CAST(sum(blocked) AS DOUBLE) AS b, CAST(sum(known) AS DOUBLE) AS k FROM {at_table} GROUP BY {at}"
    steps.append(f"purity1 AS MATERIALIZED (SELECT host, c.b, c.k, (c.b + {p.smoothing} * coalesce(t.b / nullif(t.k, 0), 0)) / (c.k + {p.smoothing}) AS purity FROM ({counts('host')}) c CROSS JOIN ({total}) t)")
    for i in range(2, len(names) + 1):
        at, above = ", ".join(names[:i]), ", ".join(names[: i - 1])
        near = f"abs(c.b / nullif(c.k, 0) - u.b / nullif(u.k, 0)) <= {p.z} * sqrt(u.b / nullif(u.k, 0) * (1 - u.b / nullif(u.k, 0)) / nullif(c.k, 0))"
        steps += [
            f"level{i} AS MATERIALIZED (SELECT c.*, u.purity AS pp, coalesce(c.k > 0 AND {near}, FALSE) AS alike FROM ({counts(at)}) c JOIN purity{i - 1} u USING ({above}))",
            f"merged{i} AS (SELECT {above}, sum(b) AS mb, sum(k) AS mk FROM level{i} WHERE alike GROUP BY {above})",
            f"purity{i} AS MATERIALIZED (SELECT {at}, b, k, (CASE WHEN alike THEN mb ELSE b END + {p.smoothing} * pp) / (CASE WHEN alike THEN mk ELSE k END + {p.smoothing}) AS purity FROM level{i} LEFT JOIN merged{i} USING ({above}))",
        ]
    return f"""
WITH cut AS (SELECT page_id, CASE WHEN instr(coalesce(url, ''), '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
split_url AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{UPPER}', '{LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
base0 AS (SELECT *, {_sql_case(rules, lambda v, h, q: h + q)} AS rule, {_sql_case(rules, lambda v, h, q: v)} AS label, string_split(path, '/') AS parts FROM split_url),
base AS (SELECT page_id, host, path, rule, label, {seg}, CASE WHEN len(parts) > {p.depth + 1} THEN '**' ELSE '' END AS s{p.depth + 1} FROM base0),
nodes0 AS (SELECT host, {', '.join(levels)}, count(*) AS n, count(*) FILTER (WHERE label = 'block') AS blocked, count(label) AS known FROM base GROUP BY ALL),
{', '.join(steps)},
tree AS (SELECT host, {', '.join(levels)}, CASE WHEN purity >= {p.reject} THEN 'block' ELSE 'allow' END AS judged FROM {at_table} JOIN purity{len(names)} USING ({', '.join(names)}))
SELECT page_id, host, path, rule, coalesce(label, judged, 'allow') AS verdict FROM base LEFT JOIN tree USING (host, {', '.join(levels)})
"""
