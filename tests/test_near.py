import random

from pairlab.operators import dedup


def brute(captions, threshold=0.8, shingle=5):
    sets = []
    for _, c in captions:
        w = [] if c is None else [x for x in c.lower().split() if x]
        sets.append({tuple(w[i : i + shingle]) for i in range(len(w) - shingle + 1)} if len(w) > shingle else {tuple(w)})
    group = list(range(len(captions)))
    for i in range(len(captions)):
        for j in range(i):
            a, b = captions[i][1], captions[j][1]
            if a is not None and b is not None and (a == b or len(sets[i] & sets[j]) >= threshold * len(sets[i] | sets[j])) and group[i] != group[j]:
                old = group[i]
                group = [group[j] if g == old else g for g in group]
    least = {}
    for (i, _), g in zip(captions, group):
        least[g] = min(least.get(g, i), i)
    return sorted((i, least[g]) for (i, _), g in zip(captions, group))


def families(rnd, n):
    out = []
    while len(out) < n:
        words = [rnd.choice("abcdefghijklmnop") + str(rnd.randint(0, 9)) for _ in range(rnd.randint(1, 60))]
        for _ in range(rnd.randint(1, 6)):  # drifting copies
            out.append((len(out) * 7 % 1009 + 1009 * len(out), " ".join(words)))
            if rnd.random() < 0.8 and words:
                words = list(words)
                words[rnd.randrange(len(words))] = "x" + str(rnd.randint(0, 99))
    return out[:n] + [(1, None), (2, None), (3, ""), (4, "  "), (5, out[0][1])]


def classes(spark, captions, **k):
    df = spark.createDataFrame([(i, c, "x") for i, c in captions], "row_id long, caption string, cid string")
    return sorted(map(tuple, dedup.near(df, **k).collect()))


def test_classes_against_all_pairs(spark):
    captions = families(random.Random(6), 500)
    assert classes(spark, captions) == brute(captions)


def test_large_groups_are_compared_in_blocks(spark):
    rnd = random.Random(7)
    base = [f"w{i}" for i in range(60)]
    captions = []
    for i in range(200):  # all share most shingles; many are alike only over others
        words = list(base)
        for _ in range(rnd.randint(0, 4)):
            words[rnd.randrange(60)] = f"z{rnd.randint(0, 5)}"
        captions.append((i, " ".join(words)))
    assert classes(spark, captions, block=16) == brute(captions)


def test_lines_against_all_pairs(spark, tiny):
    from pairlab.sources.captions import captions as view

    rows = [(r.row_id, r.caption) for r in view(spark, tiny, "line").collect() if r.row_id < 60 << 24]
    assert len(rows) > 300 and classes(spark, rows) == brute(rows)


def test_no_captions(spark):
    assert classes(spark, []) == []
