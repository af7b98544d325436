"""Links between members of large buckets, against all pairs compared."""

import random

from isospark.llm import near_dedup

from . import brute


def near_all(docs, threshold=0.8):
    """{doc_id: least id of its class}: every pair compared, none left out for size or frequency."""
    bags = {i: brute.shingles(t) for i, t in docs}
    parent = {i: i for i in bags}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for x in bags:
        for y in bags:
            if x < y and (a := bags[x]) and (b := bags[y]):
                j = brute.set_jaccard(a, b)
                if j < threshold and (max(a.values()) > 1 or max(b.values()) > 1):
                    j = max(j, brute.probability_jaccard(a, b))
                if j >= threshold:
                    p, q = root(x), root(y)
                    parent[max(p, q)] = min(p, q)
    return {i: root(i) for i in bags}


def classes(spark, rows):
    got = near_dedup.near_classes(spark.createDataFrame(rows, "doc_id long, text string"))
    return {r.doc_id: r.class_id for r in got.collect()}


def template(n, seed):
    """Texts on one template, two and two at a similarity of 0.80 to 0.87, the others mostly at 0.65 to 0.75."""
    rnd, words, rows = random.Random(seed), [f"w{i}" for i in range(400)], []
    for k in range(n // 2):
        w = list(words)
        for at in rnd.sample(range(2, 398), 4):
            w[at] = f"v{k}_{at}"
        for side in (0, 1):
            own = list(w)
            for at in rnd.sample(range(2, 398), 3 + k % 2):
                own[at] = f"u{k}_{side}_{at}"
            rows.append((2 * k + side, " ".join(own)))
    rnd.shuffle(rows)
    return rows


def test_links_between_non_leading_members_of_one_template(spark):
    rows = template(300, 11)
    want = near_all(rows)
    assert 100 < sum(i != c for i, c in want.items()) < 280
    assert classes(spark, rows) == want


def test_set_links_between_texts_whose_counts_differ(spark):
    """The same shingles, some of them many times in one text only: set Jaccard above 0.8, probability Jaccard far below."""
    rows = []
    for k in range(6):
        line = [f"w{k}_{i}" for i in range(5)]
        words = line + line[:4] + [f"x{k}_{i}" for i in range(100)]
        rows += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(line * 300 + line[:4] + words[9:]))]
    want = near_all(rows)
    assert sorted(set(want.values())) == list(range(0, 12, 2))
    for a, b in zip(rows[::2], rows[1::2]):
        assert brute.probability_jaccard(brute.shingles(a[1]), brute.shingles(b[1])) < 0.5
    assert classes(spark, rows) == want
