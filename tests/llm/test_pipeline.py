from pyspark.sql import functions as F

import corpus_pipeline

from . import brute


def test_stages_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    left = {r.doc_id: r for r in docs if not brute.quality(r.text)[-1]}
    best = {}
    for i, r in left.items():
        best[r.text] = max(i, best.get(r.text, -1))
    left = {i: r for i, r in left.items() if best[r.text] == i}
    classes = brute.near([(i, r.text) for i, r in left.items()])
    left = {i: r for i, r in left.items() if classes[i] == i}
    sources = {}
    for r in left.values():
        sources[r.source] = sources.get(r.source, 0) + len(brute.WORD.findall(r.text))
    out = corpus_pipeline.run(spark, sf).collect()
    count = {}
    for r in out:
        count[r.doc_id] = count.get(r.doc_id, 0) + 1
        assert r.decoded_sha256 == brute.sha(left[r.doc_id].text) and r.n_tokens == len(r.ids)
    assert count.keys() == left.keys() and set(count.values()) <= {1, 2}
    top, low = max(sources.values()), min(sources.values())
    longest = max(len(brute.WORD.findall(r.text)) for r in left.values())
    for s, n in sources.items():
        placed = sum(count[i] * len(brute.WORD.findall(r.text)) for i, r in left.items() if r.source == s)
        ratio = top / n
        from math import log

        alpha = max(0.0, 1 - log(2) / log(top / low))
        assert abs(placed - n * ratio ** (1 - alpha)) <= longest


def test_empty_documents(spark, tmp_path):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").where("doc_id < 0")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


ODD = [("", "s"), (None, "s"), ("w " * 30_000, "s"), (" ".join(f"u{i}" for i in range(40)), "s"), (" ".join(f"u{i}" for i in range(40)), None), (" ".join(f"u{i}" for i in range(41)), "t"), (" ".join(f"v{i}" for i in range(30_000)), None)]
CLASH = "doc_id long, text string, lang string, source string, n_chars long, host string, kept boolean, n_words int, copies int, row long, copy string, mix_id long, class_id long, ids string"


def odd_rows(spark):
    """Nulls in every column, repeated rows, one id for different texts, columns named like ours."""
    rows = [(i, t, "en", s, 1, "mine", False, -1, -2, -3, "c", -4, -5, "x") for i, (t, s) in enumerate(ODD)]
    rows += [rows[3], rows[3], (3, " ".join(f"z{i}" for i in range(50)), *rows[0][2:]), (None,) * 14, (None, " ".join(f"y{i}" for i in range(50)), *[None] * 12)]
    return spark.createDataFrame(rows, CLASH).repartition(3)


def test_stages_on_odd_rows(spark):
    docs = odd_rows(spark)
    stages = dict(corpus_pipeline.STAGES)
    key = lambda d: sorted(map(str, d.collect()))
    kept = stages["quality_rules"](spark, docs, "")
    assert kept.columns == docs.columns and key(kept) == sorted(str(r) for r in docs.collect() if not brute.quality(r.text)[-1])
    once = stages["exact_dedup"](spark, kept, "")
    assert once.columns == docs.columns and once.count() == kept.select("text").distinct().count() and set(key(once)) <= set(key(kept))
    apart = stages["near_dedup"](spark, once, "")
    left = once.collect()
    classes = brute.near(list(enumerate(r.text for r in left)))
    first = {}
    for i, r in enumerate(left):
        rank = (r.doc_id is None, r.doc_id or 0)
        first[classes[i]] = min(first.get(classes[i], (rank, str(r))), (rank, str(r)))
    assert apart.columns == docs.columns and key(apart) == sorted(s for _, s in first.values())
    mixed = stages["mixing"](spark, apart, "")
    times = [mixed.where(F.col("text") == r.text).count() for r in apart.collect()]
    assert mixed.columns == docs.columns and set(key(mixed)) == set(key(apart)) and set(times) <= {1, 2}
    assert stages["bpe"](spark, mixed, "").count() == mixed.count()
    none = docs.where(F.lit(False))
    for name in ("quality_rules", "exact_dedup", "near_dedup", "mixing"):
        assert stages[name](spark, none, "").count() == 0


def test_near_stage_keeps_rows_apart_that_share_an_id(spark):
    rows = [(1, " ".join(f"{c}{i}" for i in range(60)), "en", "s", 1) for c in "ab"] + [(2, " ".join(f"a{i}" for i in range(61)), "en", "s", 1)]
    r = corpus_pipeline.one_of_similar(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), "")
    assert sorted((x.doc_id, x.text[:2]) for x in r.collect()) == [(1, "a0"), (1, "b0")]
