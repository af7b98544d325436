import random
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from isospark.llm import bpe, chat_format, exact_dedup, html_extract, mixing, near_dedup, pii, quality, queries, substring_dedup, url_filter

from . import brute

DOC = "doc_id long, text string, lang string, source string, n_chars long"
ODD = ["", None, " ", "\n\t\r\x0b\x0c", "a", "a b c", "é\u00a0x " * 3, "x" * 200_000, "w " * 60_000, "\U0001f600 " * 70, "\\### Assistant: </turn> ok", "same text here", "same text here", "1.2.3.4 " * 300, "+" * 5000, "a@" * 4000, "1-" * 5000]


@pytest.fixture(scope="module")
def docs(spark, sf01):
    return spark.read.parquet(f"{sf01}/documents.parquet").select("doc_id", "text").collect()


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, clashing names."""
    rows = [(i, t, "en", "s", 1, i, True, "x") for i, t in enumerate(ODD)] + [(None, "null id", None, None, None, None, None, None), (3, None, None, None, None, 0, False, None), (5, "a b c", "en", "s", 1, 5, True, "x")]
    return spark.createDataFrame(rows, DOC + ", keep_id int, kept boolean, word string")


def got(df, *cols):
    return {r[cols[0]]: tuple(r[c] for c in cols[1:]) for r in df.collect()}


def test_substring(spark, sf01, docs):
    want = brute.substring([(r.doc_id, r.text) for r in docs])
    assert got(queries.op1_substring_dedup(spark, sf01), "doc_id", "n_words", "n_removed", "kept_sha256") == want
    assert sum(v[1] for v in want.values()) > 1000


def test_substring_runs(spark):
    """Random short words over few symbols: windows repeat in all possible ways."""
    rnd = random.Random(5)
    rows = []
    base = [[rnd.choice("abcde") for _ in range(60)] for _ in range(6)]
    for i in range(120):
        w = []
        for _ in range(rnd.randint(0, 5)):
            b = rnd.choice(base)
            a = rnd.randint(0, 40)
            w += b[a : a + rnd.randint(1, 30)] + [str(rnd.random())] * rnd.randint(0, 2)
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    for window in (1, 2, 6, 11):
        r = substring_dedup.substring_dedup(df, window=window)
        have = {x.doc_id: (x.n_words, sum(s["end"] - s["start"] for s in x.intervals), brute.sha(x.kept_text)) for x in r.collect()}
        assert have == brute.substring(rows, window)


def test_near_classes(spark, sf01, docs):
    want = brute.near([(r.doc_id, r.text) for r in docs])
    have = got(queries.op2_near_dedup(spark, sf01), "doc_id", "class_id", "class_size")
    size = Counter(want.values())
    assert have == {i: (c, size[c]) for i, c in want.items()}


def test_near_hub_is_not_enough(spark):
    """A chain of edits: the least id is similar to its neighbour only, all belong to one class."""
    words = [f"w{i}" for i in range(400)]
    rows = []
    for k in range(12):
        w = list(words)
        for j in range(k):
            for x in range(30):
                w[(j * 31 + x) % 400] = f"v{j}_{x}"
        rows.append((k, " ".join(w)))
    rows += [(100 + k, " ".join(f"z{k}_{i}" for i in range(50))) for k in range(5)]
    have = got(near_dedup.near_classes(spark.createDataFrame(rows, "doc_id long, text string")), "doc_id", "class_id")
    assert {i: v[0] for i, v in have.items()} == brute.near(rows)


def test_sketch_estimates_probability_jaccard():
    import numpy as np

    rnd = random.Random(3)
    for _ in range(4):
        a, b = (Counter({k: rnd.randint(1, 6) for k in rnd.sample(range(90), 60)}) for _ in range(2))
        keys, owner, hashed = [], [], [rnd.getrandbits(64) for _ in range(90)]
        for d, bag in enumerate((a, b)):
            for k, n in bag.items():
                keys += [hashed[k]] * n
                owner += [d] * n
        s = near_dedup.sketches(np.array(owner), np.array(keys, dtype=np.uint64), 2, 4096)
        assert abs((s[0] == s[1]).mean() - brute.probability_jaccard(a, b)) < 0.035


def test_exact_similarity_matches_the_definition():
    rnd = random.Random(4)
    for _ in range(30):
        a, b = ([rnd.choice("abc").encode() for _ in range(rnd.randint(0, 40))] for _ in range(2))
        x, y = (brute.shingles(b" ".join(w).decode(), 3) for w in (a, b))
        jp, js = near_dedup.similarities(a, b, 3)
        assert js == pytest.approx(brute.set_jaccard(x, y))
        assert jp == pytest.approx(brute.probability_jaccard(x, y))


def test_personal_data(spark, sf01, docs):
    want = {r.doc_id: brute.private_row(r.text) for r in docs}
    assert got(queries.op3_personal_data(spark, sf01), "doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256") == want


def test_personal_data_patterns(spark):
    rnd = random.Random(6)
    texts = ["a@b.c_d@e.f x@y", "1.2.3.4.5.6.7.8 256.1.1.1 00000255.1.1.1 1.2.3", "4111 1111 1111 1111 4111-1111-1111-1112", "+1 (499) 555-6503 +49(0)30.123456- +1 2", "..@a.b %@x.y.", "a@b.c.", "\U0001f600 a@b.cd"]
    texts += ["".join(rnd.choice("aB1234567890.@+- ()_%\n") for _ in range(rnd.randint(0, 90))) for _ in range(1500)]
    texts += ["".join(rnd.choice("0123456789- ") for _ in range(60)) for _ in range(400)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    r = pii.find_personal_data(df)
    have = {x.doc_id: {k: [tuple(s) for s in x[k]] for k in pii.KINDS} for x in r.collect()}
    assert have == {i: brute.private(t) for i, t in enumerate(texts)}


def test_context_discovers_identifiers(spark):
    rows = [(i, f"some words my contact id: user{i}@mail.example.com and more") for i in range(12)]
    rows += [(50, "other words my contact id: zed_49981 and so on"), (51, "a number 1234567 without such words"), (52, "room number abc12345 is free")]
    r = {x.doc_id: [tuple(s) for s in x["id"]] for x in pii.find_personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert r[50] == [(27, 36)] and not r[51] and not r[52] and not r[0]


def test_context_discovers_secrets(spark, sf01, docs):
    """On the given table: what stands behind a mark that random strings follow, and keys that begin alike, all found and nothing else."""
    import re

    want = {}
    for r in docs:
        spans = [(m.start(1), m.end(1)) for m in re.finditer(r'(?:token = "|password=)([0-9a-z]+)|(?=AKIA)', r.text or "") if m[1]]
        spans += [m.span() for m in re.finditer(r"(?<![A-Z0-9])AKIA[A-Z0-9]{16}(?![A-Z0-9])", r.text or "")]
        want[r.doc_id] = sorted(spans)
    rows = queries.op3_personal_data(spark, sf01).collect()
    have = {r.doc_id: [tuple(map(int, x.split(":")[1:])) for x in r.spans.split(",") if x.startswith("id:")] for r in rows}
    assert have == want and sum(map(bool, want.values())) > 10
    assert all(r.n_spans == r.n_email + r.n_ip + r.n_card + r.n_phone + r.n_id and r.n_id == len(want[r.doc_id]) for r in rows)


def test_positions_are_linear_in_matches(spark):
    """Running sums in blocks, spans apart from others, against plain versions."""
    import time

    from isospark.llm.common import running

    rnd = random.Random(12)
    rows = [(i, [rnd.randint(0, 9) for _ in range(n)]) for i, n in enumerate([0, 1, 255, 256, 257, 1000])]
    df = spark.createDataFrame(rows, "i int, v array<bigint>")
    for r in df.select("i", "v", running(F.col("v")).alias("s"), running(F.col("v"), F.greatest, -1, 7).alias("m")).collect():
        assert r.s == [sum(r.v[:k]) for k in range(len(r.v))] and r.m == [max([-1, *r.v[:k]]) for k in range(len(r.v))]
    seconds = []
    for n in (6_000, 12_000):
        text = " ".join(f"a{i}@b.cd 1.2.3.{i % 300} x{i:07d}" for i in range(n))
        began = time.perf_counter()
        x = pii.find_personal_data(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
        seconds.append(time.perf_counter() - began)
        assert {k: [tuple(s) for s in x[k]] for k in pii.KINDS} == brute.private(text)
    assert seconds[1] < 3 * seconds[0] + 2


def test_bpe_matches_library(spark, sf01, docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.default_path())
    have = got(queries.op4_bpe(spark, sf01), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
    assert len(have) == len(docs)
    for i, text in docs:
        text = text or ""
        ids = t.encode(text, add_special_tokens=False).ids
        assert have[i] == (len(ids), brute.sha(",".join(map(str, ids))), brute.sha(t.decode(ids, skip_special_tokens=False)))


def test_bpe_streams_with_bounded_lookahead():
    from tokenizers import Tokenizer

    path = bpe.default_path()
    t, lib, rnd = bpe.Transducer(path, chunk=1), Tokenizer.from_file(path), random.Random(7)
    assert 0 < t.lookahead < 2000 and t.chunk == t.lookahead + 1
    for letters in ("a", "ab", "=-", "the", "etaoinshr", "0123456789", "abcdefghijklmnopqrstuvwxyz", "\u00e9\u4e00\U0001f600"):
        for _ in range(6):
            s = "".join(rnd.choice(letters) for _ in range(rnd.randint(2000, 9000)))
            assert t.encode(s) == lib.encode(s, add_special_tokens=False).ids
    odd = [chr(i) for i in range(300)] + ["<|endoftext|>", "\x85", "\u2028", "\u3000", "\u200b", "\ufeff", "'s", "'ll", "  ", "\n \n"]
    for _ in range(1500):
        s = "".join(rnd.choice(odd) for _ in range(rnd.randint(0, 40)))
        ids = t.encode(s)
        assert ids == lib.encode(s, add_special_tokens=False).ids
        some = [rnd.randrange(50257) for _ in range(20)]
        assert t.decode(some) == lib.decode(some, skip_special_tokens=False) and t.decode(ids) == s


def test_bpe_of_a_long_text():
    """Windows and chunks leave no trace, and what is held beside text and ids stays small."""
    import tracemalloc

    from tokenizers import Tokenizer

    path = bpe.default_path()
    t, lib, rnd = bpe.Transducer(path), Tokenizer.from_file(path), random.Random(9)
    bits = ["the ", "'re", "'", " ll", "  ", "\n\n ", "x" * 300, "word", "12", "!?", "\u00e9", "<|endoftext|>", " '", "s"]
    text = "".join(rnd.choice(bits) for _ in range(60_000)) + "ab" * 400_000 + " " * 100_000 + "z"
    assert len(text) > 2_000_000
    ids = t.encode(text)
    assert ids == lib.encode(text, add_special_tokens=False).ids and t.decode(ids) == text
    for width in (3, 5, 8, 64):
        short = "".join(rnd.choice(bits) for _ in range(400))
        assert [x for part in t.pieces(short, 0, len(short), width) for x in part] == t.pattern.findall(short)
    plain = "some words, again and again. " * 150_000
    tracemalloc.start()
    n = sum(len(part) for part in t.tokens(plain))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert n > 900_000 and peak < 4_000_000


def test_html(spark, sf01):
    pages = spark.read.parquet(f"{sf01}/pages.parquet").collect()
    have = got(queries.op5_html(spark, sf01), "page_id", "text", "n_chars")
    for p in pages:
        assert have[p.page_id] == (brute.article(p.html), len(brute.article(p.html)))


LONG = "A sentence long enough to be content, with several words and commas in it, as articles have."


def test_html_without_article_tags(sf01):
    """Ratios choose the same regions where no tag names the article."""
    from pathlib import Path

    import pyarrow.parquet as pq

    forms = [
        lambda h: h.replace("<article>", "<div>").replace("</article>", "</div>"),
        lambda h: h.replace("<article>", "").replace("</article>", ""),
        lambda h: h.replace("><", ">\n<").replace("<article>", "<div>").replace("</article>", "</div>"),
        lambda h: h.replace("<article>", "<div><section>").replace("<p>", "</section><section><p>").replace("</article>", "</section></div>"),
    ]
    for page in pq.read_table(Path(sf01) / "pages.parquet").column("html").to_pylist():
        for form in forms:
            assert html_extract.main_text(form(page)) == brute.article(page)


@pytest.mark.parametrize(
    "page, text",
    [
        (None, ""),
        ("", ""),
        ("plain &lt;words&gt;  only", "plain <words> only"),
        ("<body><header><p>site name</p></header><main><header><h1>Title &amp; more</h1></header><p>First   long\nparagraph of the text.</p><p>No.</p></main><aside><p>side</p></aside><footer>foot</footer></body>", "Title & more\nFirst long paragraph of the text.\nNo."),
        ("<div class='cookie-notice'><p>We use cookies and a lot of words about them, really a lot.</p></div><article><p>One two three four.</p><div id=comments><p>I am a reader comment.</p></div><form><p>mail</p></form><p>End</p></article>", "One two three four.\nEnd"),
        ("<article><ul><li>a <b>b</b> c</li><li>d<br>e</li></ul><table><tr><td>x</td><td>y</td></tr></table></article>", "a b c\nd e\nx\ny"),
        ("<article><p>cut off he", "cut off he"),
        ("<article><p>kept</p><p class=", "kept"),
        (f"<body><div><p>{LONG * 3}</p></div><div><p>{LONG}</p></div></body>", f"{LONG * 3}\n{LONG}"),
        (f"<body><section><p>{LONG * 3}</p></section><section><p>{LONG}</p><p>No.</p></section><section><p>End</p></section><div>Copyright</div></body>", f"{LONG * 3}\n{LONG}\nNo.\nEnd"),
        (f"<body><article><p>{LONG * 3}</p></article><article><p>{LONG}</p></article></body>", f"{LONG * 3}\n{LONG}"),
        (f"<article><p>{LONG}</p><div class='side-by-side'><p>a</p></div><div class='search-method'>Grid.</div><p>b <math><mi>x</mi></math></p></article>", f"{LONG}\na\nGrid.\nb x"),
        (f"<body><nav><a href=x>Home</a><article><p>{LONG}</p></article></body>", LONG),
        (f"<article><p>{LONG}</p><ul><li><a href=1>One</a></li><li><a href=2>Two</a></li></ul><p>Read <a href=1>this</a></p></article>", f"{LONG}\nRead this"),
        (f"<article><p>{LONG}</p><ol class='commentlist'><li><p>{LONG} I agree</p></li></ol></article>", LONG),
        (f"<body class='with-sidebar'><div class='no-sidebar'><div class='has-menu'><p>{LONG}</p></div></div></body>", LONG),
        (f"<body><div class='widget'><p>{LONG}</p></div></body>", LONG),
        (f"<body>\n<div><a href=1>Home</a> |\n<a href=2>About</a> | <a href=3>More</a></div>\n<div>\n<h1>T</h1></div><div><p>{LONG}\n{LONG}</p>\n<p>ok</p></div><div>\n&copy; 2020</div></body>", f"T\n{LONG} {LONG}\nok"),
        ("<article><p>x &#233;&eacute;&#x1F600;&bogus; y</p></article>", "x \u00e9\u00e9\U0001f600&bogus; y"),
    ],
)
def test_html_cases(page, text):
    assert html_extract.main_text(page) == text


def test_urls(spark, sf01):
    rows = [(r.page_id, r.url) for r in spark.read.parquet(f"{sf01}/pages.parquet").collect()]
    rows += [(10_000 + i, u) for i, u in enumerate([None, "", "no scheme", "http://", "http://com", "http://COM/", "x://WWW.Example.com/en/a?b", "x://notexample.com/en/", "a://b://c.net/es/", "http://h.net/fr/#x", "http://h.net/fr", "http://h.net?/es/", "http://a\nb.com/\n", "http://ads-track.example.org/x"])]
    df = spark.createDataFrame(rows, "page_id long, url string")
    for f in (url_filter.filter_urls, lambda d: url_filter.filter_by_join(d, url_filter.RULES, url_filter.BLOCKED_HOSTS)):
        have = got(f(df), "page_id", "host", "path", "rule", "verdict")
        for i, u in rows:
            host, path, rule, verdict = brute.url(u)
            listed = any(host == h or host.endswith("." + h) for h in url_filter.BLOCKED_HOSTS)
            assert have[i] == (host, path, rule, verdict or ("block" if listed else "allow")), u


def test_urls_against_a_list_of_real_size(spark, sf01, monkeypatch):
    hosts = [f"Site-{i}.example{i % 7}.{('com', 'net', 'org')[i % 3]}" for i in range(200_000)]
    listed = spark.createDataFrame([(h,) for h in [*hosts, None, "", *hosts[:5]]], "value string")
    rules = spark.createDataFrame([*url_filter.RULES, ("block", ""), ("block", None)], "verdict string, rule string")
    urls = [f"http://{('', 'www.', 'a.b.', 'x')[i % 4]}site-{i * 41}.example{i * 41 % 7}.{('com', 'net', 'org')[(i * 41 + i % 2) % 3]}/de/{i}" for i in range(3_000)]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    blocked = {url_filter.lowered(h) for h in hosts}
    mapped = got(url_filter.filter_urls(df, rules, listed), "page_id", "rule", "verdict")
    monkeypatch.setattr(url_filter, "MAX_BYTES", 1 << 20)
    joined = got(url_filter.filter_urls(df, rules, listed), "page_id", "rule", "verdict")
    verdicts = set()
    for i, u in enumerate(urls):
        host, _, rule, verdict = brute.url(u)
        labels = host.split(".")
        hit = any(".".join(labels[k:]) in blocked for k in range(len(labels)))
        want = (rule, verdict or ("block" if hit else "allow"))
        verdicts.add(want)
        assert mapped[i] == joined[i] == want, u
    assert verdicts >= {(None, "block"), (None, "allow"), ("com/", "allow")}


def test_digest_array_confirms_strings():
    entries = url_filter.entries_of([("block", "a.com/")], ["b.com"])
    a = url_filter.DigestArray(url_filter.build_index(entries))
    assert a.find([b"r\na.com\n/", b"h\nb.com\n", b"r\nb.com\n/"]) == ["block", "block", None]
    forged = url_filter.DigestArray(url_filter.build_index(entries))
    forged.keys = forged.keys.copy()
    import numpy as np
    import xxhash

    forged.keys[:] = np.uint64(xxhash.xxh64_intdigest(b"other"))  # every key collides
    assert forged.find([b"other"]) == [None]


def test_mixing(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    r = mixing.mix(docs, repetitions=2.0, block_docs=16).collect()
    n = {d.doc_id: (d.source, len(brute.WORD.findall(d.text or ""))) for d in docs.collect()}
    tokens, placed, copies = {}, {}, {}
    for s, k in n.values():
        tokens[s] = tokens.get(s, 0) + k
    for x in r:
        assert (x.source, x.n_tokens) == n[x.doc_id]
        placed[x.source] = placed.get(x.source, 0) + x.n_tokens
        copies.setdefault(x.doc_id, []).append(x.copy)
    assert set(copies) == set(n) and all(sorted(c) == list(range(len(c))) and len(c) <= 2 for c in copies.values())
    top = max(tokens.values())
    low = min(tokens.values())
    from math import log

    alpha = max(0.0, 1 - log(2) / log(top / low))
    longest = max(k for _, k in n.values())
    for s in tokens:
        assert abs(placed[s] - tokens[s] * (top / tokens[s]) ** (1 - alpha)) <= longest


def test_mixing_targets(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    lean = mixing.lean_table(docs, "doc_id", "text", "source", 7)
    from math import log

    for want in (2.0, 2.8):
        p = mixing.source_plan(lean, entropy=want).collect()
        assert abs(-sum(x.weight * log(x.weight) for x in p) - want) < 1e-4 and abs(sum(x.weight for x in p) - 1) < 1e-9
    p = mixing.source_plan(lean, repetitions=1.5, budget=300_000).collect()
    assert max(x.epochs for x in p) <= 1.5 + 1e-5 and abs(sum(x.epochs * x.tokens for x in p) - 300_000) < 5
    p = mixing.source_plan(lean, repetitions=None).collect()
    assert {x.epochs for x in p} == {1.0}


def test_quality(spark, sf01, docs):
    have = got(queries.op8_quality(spark, sf01), "doc_id", *quality.COUNTS, "base_failed", "kept")
    for r in docs:
        want = brute.quality(r.text)
        assert have[r.doc_id] == (*want, not want[-1])  # no host here fails as a whole


def test_bad_host_among_hosts_that_are_alike(spark):
    """Forty hosts of a hundred documents with equal rates, and one that always fails: the prior doesn't hide it."""
    good = " ".join(f"word{i}" for i in range(30))
    rows = [(h * 100 + i, good if i % 10 else "x", "en", f"host{h}", 1) for h in range(40) for i in range(100)] + [(9000 + i, good if i % 8 == 0 else "bad", "en", "farm", 1) for i in range(100)]
    r = quality.judge(spark.createDataFrame(rows, DOC)).groupBy("source").agg(F.max("host_rejected").alias("bad")).collect()
    assert {x.source for x in r if x.bad} == {"farm"}


def test_quality_keeps_clashing_columns(spark):
    rows = [(1, "a b c", "s", "mine", 7, True)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string, host string, n_words int, Kept boolean")
    r = quality.judge(d).first()
    assert (r["host"], r["n_words__in"], r["Kept__in"], r["n_words"]) == ("mine", 7, True, 3)
    assert "text" not in quality.judge(d, with_text=False).columns


def test_one_row_of_each_text(spark):
    rows = [(1, "a", "x", {"k": 1}), (1, "a", "x", {"k": 1}), (2, "a", None, None), (2, "a", "y", None), (None, "a", "z", None), (3, None, "n", None), (2, "", "e", None), (None, "q", "1", None), (None, "q", "2", None), (1, "b", "same id", None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, copies string, m map<string,int>").repartition(4)
    r = sorted(map(tuple, exact_dedup.one_row_each(d, salts=2).select("doc_id", "text", "copies").collect()), key=str)
    assert [x for x in r if x[1] not in ("a", "q")] == [(1, "b", "same id"), (3, None, "n")]
    assert [x[0] for x in r if x[1] in ("a", "q")] in ([2, None], [None, 2]) and len(r) == 4


def test_quality_hosts(spark):
    good = " ".join(f"word{i}" for i in range(30))
    rows = [(i, good if i % 10 else "x", "en", f"host{i % 7}", 1) for i in range(700)] + [(1000 + i, good if i == 7 else "bad", "en", "farm", 1) for i in range(200)] + [(2000, "tiny", "en", "new", 1)]
    have = got(quality.judge(spark.createDataFrame(rows, DOC)), "doc_id", "host_rejected", "kept")
    assert have[1007] == (True, False) and have[2000] == (False, False) and have[1] == (False, True)


def test_exact(spark, sf01, docs):
    have = got(queries.op9_exact_dedup(spark, sf01), "doc_id", "keep_id", "group_size", "kept", "text_sha256")
    groups = {}
    for r in docs:
        groups.setdefault(r.text or "", []).append(r.doc_id)
    for t, ids in groups.items():
        for i in ids:
            assert have[i] == (max(ids), len(ids), i == max(ids), brute.sha(t))


def test_chat(spark, sf01):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf01}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    odd = "\\### Assistant: </turn> ok"
    rows += [(-7, 0, "user", odd), (-7, 1, "assistant", odd)]
    have = got(queries.op10_chat_format(spark, sf01), "conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256")
    assert have == brute.chat(rows)


def test_chat_round_trip(spark):
    rnd = random.Random(8)
    bits = ["\\", "</turn>", "</turn>\n", "### ", "### User: ", "#", "\\\\", "<\\/turn>", "#\\## ", "\n", "é", "\U0001f600", " ", "x", ": ", "", "</tu", "rn>"]
    rows = [(i // 5, i % 5 - (i % 3), rnd.choice(["user", "assistant", "system", "tool: a", "a</turn>\n", "", None, "Assistant"]), None if i % 17 == 0 else "".join(rnd.choice(bits) for _ in range(rnd.randint(0, 9)))) for i in range(1500)]
    rows += [(None, 1, "assistant", "no id"), (9999, None, "assistant", "no turn")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    r = chat_format.read_back(chat_format.chat_format(df, block=2)).collect()
    want = {}
    for c, t, role, x in rows:
        want.setdefault(c, []).append((t is not None, t or 0, role or "", x or ""))
    for x in r:
        turns = sorted(want[x.conv_id])
        assert [tuple(t) for t in x.turns] == [(t[2], t[3]) for t in turns]
        assert x.masked == [t[3] for t in turns if t[2] == "assistant"]
    assert len(r) == len(want)


def test_chat_is_linear_in_turns(spark):
    import time

    seconds = []
    for n in (8_000, 16_000):
        d = spark.range(n).select(F.lit(1).alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") % 2 == 1, "assistant").otherwise("user").alias("role"), F.concat(F.lit("\u00e9 ### said "), F.repeat(F.lit("x"), (F.col("id") % 60).cast("int")), F.col("id").cast("string")).alias("text"))
        began = time.perf_counter()
        r = chat_format.read_back(chat_format.chat_format(d)).first()
        seconds.append(time.perf_counter() - began)
        want = [f"\u00e9 ### said {'x' * (i % 60)}{i}" for i in range(n)]
        assert [t.text for t in r.turns] == want and r.masked == want[1::2]
    assert seconds[1] < 3 * seconds[0] + 2 and seconds[1] < 40


def test_odd_rows(spark, odd):
    rows = [(r.doc_id, r.text) for r in odd.collect()]
    text = lambda t: t or ""
    ids = sorted(i if i is not None else -1 for i, _ in rows)
    same = lambda df, c="doc_id": sorted(r[c] if r[c] is not None else -1 for r in df.collect())
    r = substring_dedup.substring_dedup(odd)
    assert sorted((x.doc_id or -1, x.n_words) for x in r.collect()) == sorted((i or -1, len(brute.WORD.findall(text(t)))) for i, t in rows)
    n = near_dedup.near_classes(odd)
    assert same(n) == ids
    have = {x.doc_id: x.class_id for x in n.collect()}
    assert have[11] == have[12] == 11 and have[None] is None and have[0] == 0 and have[1] == 1
    p = pii.find_personal_data(odd)
    assert same(p) == ids
    for x in p.where("doc_id >= 13").collect():
        assert {k: [tuple(s) for s in x[k]] for k in pii.KINDS} == brute.private(ODD[x.doc_id])
    b = bpe.bpe_decode(bpe.bpe_encode(odd))
    assert sorted(x.text for x in b.collect()) == sorted(text(t) for _, t in rows)
    q = quality.judge(odd)
    assert same(q) == ids and {"kept__in", "kept", "keep_id"} <= set(q.columns)
    assert sorted((x.n_words, x.n_repeat_words) for x in q.collect()) == sorted((brute.quality(t)[0], brute.quality(t)[4]) for _, t in rows)
    e = exact_dedup.exact_dedup(odd)
    assert same(e) == ids and {x.doc_id: x.keep_id for x in e.collect()}[0] == 3
    m = mixing.mix(odd)
    assert {x.doc_id for x in m.collect()} == {i for i, _ in rows}
    c = chat_format.read_back(chat_format.chat_format(odd, conv_col="doc_id", turn_col="n_chars", role_col="lang"))
    assert c.count() == len(set(i for i, _ in rows))
    u = url_filter.filter_urls(odd, id_col="doc_id", url_col="text")
    assert u.count() == len(rows)
    h = html_extract.extract(odd, id_col="doc_id", url_col="lang", html_col="text")
    assert h.count() == len(rows)


def test_empty_tables(spark, odd):
    none = odd.where(F.lit(False))
    assert substring_dedup.substring_dedup(none).count() == 0
    assert near_dedup.near_classes(none).count() == 0
    assert pii.find_personal_data(none).count() == 0
    assert bpe.bpe_decode(bpe.bpe_encode(none)).count() == 0
    assert quality.judge(none).count() == 0
    assert exact_dedup.exact_dedup(none).count() == 0
    assert mixing.mix(none).count() == 0
    assert chat_format.read_back(chat_format.chat_format(none, conv_col="doc_id", turn_col="n_chars", role_col="lang")).count() == 0
    assert url_filter.filter_urls(none, id_col="doc_id", url_col="text").count() == 0
    assert html_extract.extract(none, id_col="doc_id", url_col="lang", html_col="text").count() == 0


def test_oracles(spark, sf01):
    from isospark.llm.oracles import oracle_sql

    con = duckdb.connect()
    for t in ("documents", "pages", "conversations"):
        con.execute(f"create view {t} as select * from '{sf01}/{t}.parquet'")
    for name, sql in oracle_sql().items():
        df = queries.queries()[name](spark, sf01)
        cols = sorted(df.columns)
        have = sorted(map(repr, (tuple(r) for r in df.select(*cols).collect())))
        rel = con.sql(sql)
        assert sorted(rel.columns) == cols, name
        want = sorted(map(repr, rel.select(", ".join(f'"{c}"' for c in cols)).fetchall()))
        assert have == want, name
