import math
import random
import re
from collections import Counter

from pairlab.llm import queries, url_filters


def parts(url):
    if not url or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest).group()
    path = re.match(r"[^?#]*", rest[len(host) :]).group()
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host), path


def rule(host, path):
    fits = [(h + p, v) for v, h, p in url_filters.SEED_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits, key=lambda f: len(f[0])) if fits else (None, None)


def brute(urls, rules=url_filters.SEED_RULES, p=url_filters.TreeParams()):
    """Verdict of each url, by dictionaries."""
    pages = []
    for url in urls:
        host, path = parts(url)
        fits = [(len(h + q), v) for v, h, q in rules if (host == h or host.endswith("." + h)) and path.startswith(q)]
        segments = (path.split("/")[1:] + [""] * p.depth)[: p.depth]
        segments = ["{h}" if re.fullmatch("[0-9a-f-]{16,}", s) else re.sub("[0-9]+", "{n}", s) for s in segments]
        pages.append([(host, *segments, "**" if len(path.split("/")) > p.depth + 1 else ""), max(fits)[1] if fits else None])
    for level in range(1, p.depth + 2):
        kids = Counter(k[: level + 1] for k, _ in pages)
        fan = Counter(k[:-1] for k in kids)
        for page in pages:
            k = page[0]
            if fan[k[:level]] > p.fanout and kids[k[: level + 1]] < p.support:
                page[0] = (*k[:level], "*", *k[level + 1 :])
    blocked, known = Counter(), Counter()
    for k, v in pages:
        for n in range(len(k) + 1):
            blocked[k[:n]] += v == "block"
            known[k[:n]] += v is not None
    nodes = {k[:n] for k, _ in pages for n in range(1, len(k) + 1)}
    alike = set()
    for k in nodes:
        if len(k) > 1 and known[k]:
            share = blocked[k[:-1]] / known[k[:-1]]
            if abs(blocked[k] / known[k] - share) <= p.z * math.sqrt(share * (1 - share) / known[k]):
                alike.add(k)
    purity = {(): blocked[()] / known[()] if known[()] else 0.0}
    for k in sorted(nodes, key=len):
        branch = [x for x in alike if x[:-1] == k[:-1]] if k in alike else [k]
        purity[k] = (sum(blocked[x] for x in branch) + p.smoothing * purity[k[:-1]]) / (sum(known[x] for x in branch) + p.smoothing)
    return [v or ("block" if purity[k] >= p.reject else "allow") for k, v in pages]


def check(got, urls, rules=url_filters.SEED_RULES):
    verdicts = brute([u for _, u in urls], rules)
    for (i, url), verdict in zip(urls, verdicts):
        host, path = parts(url)
        assert (got[i].host, got[i].path, got[i].verdict) == (host, path, verdict), url
        if rules is url_filters.SEED_RULES:
            assert got[i].rule == rule(host, path)[0]


def test_query_against_brute_force(spark, small, rows):
    urls = [(r.page_id, r.url) for r in spark.read.parquet(f"{small}/pages.parquet").select("page_id", "url").collect()]
    got = {r.page_id: r for r in queries.QUERIES["op9_url_filters"](spark, small).collect()}
    assert len(got) == len(urls)
    check(got, urls)
    judged = [r.verdict for r in got.values() if r.rule is None]
    assert "block" in judged and "allow" in judged  # the tree itself decides both ways


def test_trees_against_brute_force(spark):
    rnd = random.Random(3)
    rules = (("block", "a.org", "/shop/"), ("allow", "a.org", "/news/"), ("block", "b.org", "/x/1"), ("block", "b.org", "/x/2"), ("allow", "b.org", "/y/"), ("block", "c.net", "/p/q/r/"), ("allow", "c.net", "/p/s/"))
    urls = []
    for i in range(1500):
        host = rnd.choice(["a.org", "www.a.org", "b.org", "c.net", "d.com"])
        depth = rnd.randint(0, 6)
        segments = [rnd.choice(["shop", "news", "x", "y", "p", "q", "r", "s", str(rnd.randint(0, 40)), f"w{rnd.randint(0, 60)}z", "0123456789abcdef0"]) for _ in range(depth)]
        urls.append((i, f"http://{host}/" + "/".join(segments) + rnd.choice(["", "/", "?q=1"])))
    pages = spark.createDataFrame(urls, "page_id long, url string")
    check({r.page_id: r for r in url_filters.judge(pages, rules).collect()}, urls, rules)


def test_an_ancestor_decides(spark):
    rules = (("block", "spam.org", "/a/b/"),)
    urls = [f"http://spam.org/a/b/{i}" for i in range(30)] + ["http://spam.org/a/c/d/e/f/g", "http://spam.org/z", "http://ham.org/a/b/1"]
    got = {r.page_id: r.verdict for r in url_filters.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()}
    # nothing under /a/c or /z has a label: the host's purity judges them, and the whole table's judges the other host
    assert got[30] == got[31] == "block" and got[32] == "block"
    rules = (*rules, ("allow", "ham.net", "/"))
    urls += [f"http://ham.net/{i}" for i in range(30)]
    got = {r.page_id: r.verdict for r in url_filters.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()}
    assert got[30] == got[31] == "block" and got[32] == "allow"


def test_odd_urls(spark):
    urls = [None, "", "no scheme/x", "http://", "http://A.COM", "HTTP://User@B.net:80/es/x?q#f", "x://www.example.com/en/1", "x://eexample.com/en/", "http://é.NET/fr/#", "a://b://c/d"]
    pages = spark.createDataFrame([(i, u, "h", "r") for i, u in enumerate(urls)] + [(None, "http://a.net/es/", "h", "r")], "page_id long, url string, host string, rule string")
    for r in url_filters.judge(pages).collect():
        if r.page_id is not None:
            host, path = parts(urls[r.page_id])
            assert (r.host, r.path, r.rule) == (host, path, rule(host, path)[0])
        else:
            assert r.verdict == "block"
    assert url_filters.judge(pages.where("page_id < 0")).count() == 0


def test_templates_generalise_and_reject(spark):
    rules = (("block", "shop.org", "/item/"), ("allow", "shop.org", "/about/"))
    urls = [f"http://shop.org/item/{i}" for i in range(60)] + [f"http://shop.org/about/{i}" for i in range(20)]
    urls += [f"http://shop.org/w{chr(97 + i % 26)}{chr(97 + i // 26)}/x" for i in range(80)]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: r.verdict for r in url_filters.judge(pages, rules).collect()}
    assert all(got[i] == "block" for i in range(60)) and all(got[i] == "allow" for i in range(60, 160))
    # a template mostly blocked by narrow rules takes its unruled urls along
    rules = tuple(("block", "spam.org", f"/p/{i}/") for i in range(30))
    pages = spark.createDataFrame([(i, f"http://spam.org/p/{i}/x") for i in range(40)], "page_id long, url string")
    assert {r.verdict for r in url_filters.judge(pages, rules).collect()} == {"block"}
