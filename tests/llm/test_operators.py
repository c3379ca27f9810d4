"""Operators on small tables: against SQL, brute force, round trips and held-out labels."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from densecore.llm import block_naming, jaccard_join, language_id, line_dedup, mixing, packing, projection_dedup, registry, sharding, tables, toxicity, wrappers

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
ODD = [
    (1, "", "en", "a", 0), (2, None, None, None, None), (3, "  \t\n ", "en", "a", 5), (4, "one", "en", "b", 3), (5, "one two", "de", "b", 7),
    (6, "one  two", "de", "b", 8), (6, "one  two", "de", "b", 8), (None, "one two", "fr", None, 7), (7, "Wort " * 3000, "de", "a", 15000), (8, "Wort " * 3000, "de", "c", 15000), (9, "x\u0000y 1 2 3", "en", "c", 9), (10, "ẞ é 漢字 🙂", "xx", "c", 9),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows, and extra columns with clashing names."""
    from pyspark.sql import functions as F

    extra = spark.createDataFrame(ODD, DOCS)
    for name in ("keep_id", "shard", "score", "kept", "copies", "component_id", "target"):
        extra = extra.withColumn(name, F.lit("clash"))
    return extra


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_against_sql(same, name):
    same(registry.queries()[name], registry.oracle_sql()[name])


# --- 1


def brute_components(docs, width, threshold):
    shingler = jaccard_join.Shingler(width)
    sets = {i: set(shingler.set_of(t).tolist()) for i, t in docs}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in sets.items():
        for j, y in sets.items():
            if i < j and x and y:
                both = len(x & y)
                if threshold[1] * both >= threshold[0] * (len(x) + len(y) - both):
                    a, b = sorted((find(i), find(j)))
                    root[b] = a
    return {i: (len(x), find(i)) for i, x in sets.items()}


@pytest.mark.parametrize(("width", "threshold"), [(3, (90, 100)), (5, (80, 100))])
def test_jaccard_join_is_exact(spark, width, threshold):
    rng = np.random.default_rng(3)
    words = [f"w{k}" for k in range(60)]
    docs, base = [], [" ".join(rng.choice(words, 40)) for _ in range(12)]
    for i in range(120):
        own = base[i % 12].split()
        for _ in range(int(rng.integers(0, 4))):
            own[int(rng.integers(0, len(own)))] = str(rng.choice(words))
        docs.append((i, " ".join(own)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.similar_documents(spark.createDataFrame(docs, "doc_id bigint, text string"), width, threshold).collect()}
    assert got == brute_components(docs, width, threshold)


def test_jaccard_bounds_hold():
    rng = np.random.default_rng(1)
    for n in (3, 70, 900):
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: n // 2], rng.integers(0, 2**63, n // 3).astype(np.uint64)]))
        assert jaccard_join.least_difference(jaccard_join.parities(a), jaccard_join.parities(b)) <= len(np.setxor1d(a, b))
        assert int(np.bitwise_count(jaccard_join.signature(a) ^ jaccard_join.signature(b)).sum()) <= len(np.setxor1d(a, b))


def test_jaccard_odd_rows(odd, none):
    got = sorted(((r.doc_id, r.n_shingles, r.component_id) for r in jaccard_join.similar_documents(odd).collect()), key=str)
    assert len(got) == len(ODD)
    by = {r[0]: r for r in got}
    assert by[1][1] == by[2][1] == by[3][1] == 0 and by[5][2] == by[6][2] == 5 and by[8][2] == 7 and by[None][2] is None
    assert jaccard_join.similar_documents(none).isEmpty()


# --- 2


def test_projection_recall(spark):
    rng = np.random.default_rng(0)
    centres = rng.normal(size=(300, 32))
    vectors = np.concatenate([centres, centres[:100] + rng.normal(size=(100, 32)) * 0.2, np.repeat(centres[:1], 3, 0)])
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>")
    unit = vectors / np.linalg.norm(vectors, axis=1)[:, None]
    close = unit @ unit.T >= 0.9
    got = {r.vec_id: r for r in projection_dedup.near_dedup(table).collect()}
    want = close.sum(1) - 1
    assert all(got[i].n_links <= want[i] for i in got)
    assert sum(r.n_links for r in got.values()) >= 0.95 * want.sum()
    assert all(r.kept == (r.vec_id == r.component_id) for r in got.values())


def test_projection_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [2.0, 0.0]), (4, None), (5, [0.0, 0.0]), (6, [nan, 1.0]), (7, [inf, 1.0]), (8, [None, 1.0]), (9, []), (10, [1e200, 1e-200]), (11, [0.0, 1.0]), (12, [1.0, 0.0, 0.0])]
    got = {r.vec_id: (r.n_links, r.component_id) for r in projection_dedup.near_dedup(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).collect()}
    assert got[1] == got[2] == got[3] == got[10] == (3, 1)
    assert all(got[k] == (0, k) for k in (4, 5, 6, 7, 8, 9, 11, 12))
    assert projection_dedup.near_dedup(spark.createDataFrame([], "vec_id bigint, embedding array<float>")).isEmpty()


def test_projection_dense_groups(spark):
    """Thousands of distinct near copies around two centres, chained by one vector between them."""
    rng = np.random.default_rng(5)

    def around(centre, n, cosine):
        off = rng.normal(size=(n, 64))
        off -= np.outer(off @ centre, centre)
        off /= np.linalg.norm(off, axis=1)[:, None]
        return np.sqrt(cosine) * centre + np.sqrt(1 - cosine) * off

    one = np.eye(64)[0]
    two = np.cos(0.6) * np.eye(64)[0] + np.sin(0.6) * np.eye(64)[1]
    between = (one + two) / np.linalg.norm(one + two)
    vectors = np.concatenate([around(one, 3000, 0.935), around(two, 1500, 0.96), between[None], rng.normal(size=(500, 64))])
    unit = vectors / np.linalg.norm(vectors, axis=1)[:, None]
    want = (unit @ unit.T >= 0.9).sum(1) - 1
    assert want[:3000].mean() > 2500
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>")
    got = {r.vec_id: r for r in projection_dedup.near_dedup(table).collect()}
    assert [got[i].n_links for i in range(len(vectors))] == want.tolist()
    assert {got[i].component_id for i in range(4501)} == {0}


def test_projection_passes_grow():
    assert projection_dedup.passes_for(200, 0.9, 128) == projection_dedup.PASSES
    grown = [projection_dedup.passes_for(10**k, 0.9, 128) for k in (5, 6, 7, 8)]
    assert grown == sorted(set(grown)) and grown[0] > projection_dedup.PASSES


# --- 3


def test_block_naming_with_weak_hash(spark, odd, none):
    from pyspark.sql import functions as F

    texts = ["ab" * k for k in range(1, 30)] + ["ab" * 7, "ba" * 7, "a b", "a  b", " a b"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    strong = block_naming.exact_dedup(docs, block=4)
    weak = block_naming.exact_dedup(docs, block=4, key=lambda b: F.length(b).cast("bigint"))
    rows = lambda df: sorted(map(tuple, df.select("doc_id", "keep_id", "group_size", "kept").collect()))
    assert rows(strong) == rows(weak)
    groups = defaultdict(list)
    for i, t in enumerate(texts):
        groups[re.sub(r"[\x20\x09-\x0d]+", " ", t)].append(i)
    assert rows(strong) == sorted((i, g[0], len(g), i == g[0]) for g in groups.values() for i in g)
    out = block_naming.exact_dedup(odd).collect()
    assert len(out) == len(ODD) and sum(r.kept for r in out) == len({r.text_sha256 for r in out})
    assert block_naming.exact_dedup(none).isEmpty()


# --- 4 and 8


def test_toxicity_held_out(spark):
    spark_dir = "/root/testdata/sf0.1"
    docs, labels = tables.read(spark, spark_dir, "documents").select("doc_id", "text"), tables.read(spark, spark_dir, "labels")
    got = {r.doc_id: r for r in toxicity.query(spark, spark_dir).collect()}
    truth = {r.doc_id: r.toxic for r in labels.collect() if got[r.doc_id].held_out}
    hits = [got[i].predicted for i, y in truth.items() if y]
    false = [got[i].predicted for i, y in truth.items() if not y]
    assert len(got) == docs.count()
    assert np.mean(hits) > 0.6 and np.mean(false) < 0.05
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in got.items())


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(4, 1), (5, 0), (7, None)], "doc_id bigint, toxic int")
    model = toxicity.train(odd, labels)
    got = toxicity.predict(odd, model).collect()
    assert len(got) == len(ODD) and all(0 <= r.score <= 1 for r in got)
    assert toxicity.predict(none, model).isEmpty()
    torn = labels.union(spark.createDataFrame([(4, 0), (5, 0), (5, 0)], "doc_id bigint, toxic int"))
    assert {r.predicted for r in toxicity.predict(odd, toxicity.train(odd, torn)).collect()} == {0}  # 4 has both labels and teaches nothing
    one = toxicity.train(odd, labels.where("toxic = 0"))
    assert {r.predicted for r in toxicity.predict(odd, one).collect()} == {0}


def test_language_held_out(spark, sf):
    got = {r.doc_id: r for r in language_id.query(spark, "/root/testdata/sf0.01").collect()}
    truth = {r.doc_id: r.lang for r in tables.read(spark, "/root/testdata/sf0.01", "documents").collect()}
    held = [i for i, r in got.items() if r.held_out]
    assert np.mean([got[i].lang_pred == truth[i] for i in held]) > 0.95
    assert all(0 <= r.score <= 1 for r in got.values())


def test_language_odd_rows(odd, none):
    model = language_id.NaiveBayes.fit(odd)
    got = {r.doc_id: r.lang_pred for r in language_id.predict(odd, model).collect()}
    assert got[1] == got[2] == got[3] == "und" and got[7] == "de"
    assert language_id.predict(none, model).isEmpty()
    assert language_id.NaiveBayes.fit(none).score(["word"])[0] == ["und"]


# --- 5

PAGE = """<!DOCTYPE html><html><head><title>T &amp; U</title><script>var a="</p><p>no</p>";</script><style>p{{}}</style></head><body><header><a href=/>Site</a></header>
<nav><ul><li><a>Menu</a></li></ul></nav><div class="cookie-notice">We use cookies</div><article><h1>T &amp; U {1}</h1><p>First {0}<br>line <b>bold.<p>Second &lt;{0}&gt; &#233;&nbsp;x</p>
<!-- gone --><aside>Side</aside><div class="ad-box">Buy</div><form><input value=q>Search</form></article><section id="comments"><p>I disagree with all of this.</p></section><footer>&copy; 2024</footer></body></html>"""


def test_wrapper_extraction(spark):
    rows = [(i, f"http://h{i % 2}.example/{i}", PAGE.format(" ".join([f"word{i}"] * 5), i)) for i in range(12)] + [(50, "http://h0.example/x", None), (51, None, "plain text only"), (52, "http://h0.example/y", "<p>cut off <b>here")]
    got = {r.page_id: r for r in wrappers.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    for i in range(12):
        word = " ".join([f"word{i}"] * 5)
        assert got[i].text == f"T & U {i}\nFirst {word} line bold.\nSecond <{word}> é x"
    assert got[50].text == "" and got[50].n_chars == 0 and got[51].text == "plain text only" and got[52].text == "cut off here"


def test_wrapper_of_each_layout(spark):
    """A long notice of one layout, common or rare on its host, is told from the article; so it is on a host of three pages."""
    notice = {k: f"Layout {k} repeats this sentence on each of its pages, although it is longer than eighty characters and no part of them." for k in "abc"}
    page = "<html><body><div class={0}><p>{1}</p><p>The article {2} starts with words {2} of its own.</p><p>And {2} ends with others, {2} times {2}, in a {2} second paragraph that is long enough {2}.</p></div></body></html>"
    kinds = ["a"] * 290 + ["b"] * 300 + ["c"] * 10
    rows = [(i, f"http://big.example/{i}", page.format(k, notice[k], f"w{i}")) for i, k in enumerate(kinds)] + [(1000 + i, f"http://small.example/{i}", page.format("a", notice["a"], f"v{i}")) for i in range(3)]
    got = wrappers.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()
    assert len(got) == len(rows) and all(r.text.startswith("The article") and len(r.text.split("\n")) == 2 for r in got)


PLAIN = "<html><body><div><p>{menu}</p><p>Home</p></div><div><h2>{title}</h2><p>{notice}</p>{paragraphs}</div><div><table><tr><td>{foot}</td></tr></table></div></body></html>"
NOTICE = "This site repeats the same paragraph of about one hundred and twenty characters on each of its pages, between other texts."


def plain_pages(words, n=12):
    """Pages without telling tags or names, and their articles."""
    for k in range(n):
        body = [" ".join(f"w{k}x{j}y{i}" for i in range(words)) for j in range(1 + k % 4)]
        page = PLAIN.format(menu=f"m{k}", title=f"title {k}", notice=NOTICE, paragraphs="".join(f"<p>{b}</p>" for b in body), foot=f"f{k}")
        yield page, "\n".join([f"title {k}", *body])


@pytest.mark.parametrize("words", [20, 100])
def test_wrapper_decides_what_is_text(words):
    pages = list(plain_pages(words))
    model = wrappers.Model.infer([wrappers.Page(p) for p, _ in pages])
    assert all(model.matches(wrappers.Page(p)) and model.text(wrappers.Page(p)) == t for p, t in pages)
    assert model.fixed == {NOTICE, "Home"}
    # a page that was not sampled
    page, text = list(plain_pages(words, 30))[-1]
    assert model.text(wrappers.Page(page)) == text
    # without the wrapper the template's texts, or the menu, stay on every page
    without = wrappers.Model(None, {}, [])
    assert all(without.text(wrappers.Page(p)) != t for p, t in pages)


def test_wrapper_tells_equal_elements_by_their_places(spark):
    rows = [(i, f"http://plain.example/{i}", p) for i, (p, _) in enumerate(plain_pages(40, 40))]
    got = {r.page_id: r.text for r in wrappers.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {i: t for i, (_, t) in enumerate(plain_pages(40, 40))}


def test_alignment_resolves_mismatches():
    assert wrappers.aligned(["<p>", "=a", "</p>"], ["<p>", "=b", "</p>"]) == ["<p>", "#", "</p>"]
    assert wrappers.aligned(["<p>", "=a", "</p>"], ["<p>", "=a", "</p>"]) == ["<p>", "=a", "</p>"]
    assert wrappers.aligned(["<h1>", "#", "</h1>", "<hr/>"], ["<hr/>"]) == [("?", ("<h1>", "#", "</h1>")), "<hr/>"]
    assert wrappers.aligned([("?", ("<h1>", "#", "</h1>")), "<hr/>"], ["<h1>", "#", "</h1>", "<hr/>"]) == [("?", ("<h1>", "#", "</h1>")), "<hr/>"]
    assert wrappers._folded(["<p>", "#", "</p>"] * 3) == [("+", ("<p>", "#", "</p>"))]
    once = wrappers.Model(wrappers.expression([("?", ("<p>", "#", "</p>")), "<hr/>"], codes := {}) + "()", codes, [])
    assert once.matches(wrappers.Page("<p>a</p><hr>")) and once.matches(wrappers.Page("<hr>")) and not once.matches(wrappers.Page("<p>a</p><p>b</p><hr>"))


def test_wrapper_keeps_long_and_odd_pages(spark):
    from pyspark.sql import functions as F

    long = "<body>" + "".join(f"<{t}>word{k}</{t}>" for k in range(3000) for t in ("p", "h3", "h4")[: 1 + k % 3]) + "</body>"
    frame = spark.createDataFrame([(1, "http://a.example/1", long)] * 3 + [(None, None, None), (2, "", "")], "page_id bigint, url string, html string")
    got = wrappers.extract(frame.withColumn("host", F.lit("x")).withColumn("layout", F.lit(1)).withColumn("model", F.lit("y")).withColumn("text", F.lit("z"))).collect()
    assert sorted(r.text.count("\n") for r in got) == [0, 0, 5999, 5999, 5999] and [r.text for r in got if r.page_id != 1] == ["", ""]
    assert wrappers.extract(frame.limit(0)).isEmpty()


def test_wrapper_is_a_union_free_expression():
    pages = [wrappers.Page(f"<body><h1>title {k}</h1>" + f"<p>text {k}</p>" * k + (f"<h2>end {k}</h2>" if k % 2 else "") + "</body>") for k in (1, 2, 3, 5)]
    model = wrappers.Model.infer(pages)
    assert all(model.matches(p) for p in pages) and "|" not in model.wrapper
    assert model.matches(wrappers.Page("<body><h1>t</h1>" + "<p>x</p>" * 9 + "</body>"))
    assert not model.matches(wrappers.Page("<body><table><tr><td>x</td></tr></table></body>"))


# --- 6


def test_packing_round_trip(spark, odd, none):
    from tokenizers import Tokenizer

    path = packing.tokenizer_path()
    plain = Tokenizer.from_file(path)
    texts = [t for _, t, *_ in ODD] + ["a <|endoftext|> b", "<|endoftext|><|endoftext|>", "x<|endoftext|>\n y <|endoftext", " <|endoftext|> "]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(900 + k, f"a {k} <|endoftext|> \n b  c") for k in range(50)], "doc_id bigint, text string").repartition(3)
    pieces = packing.pack(docs, path, length=64).collect()
    ids = defaultdict(dict)
    places = set()
    for p in pieces:
        found = np.frombuffer(p.ids, "<u4")
        assert len(found) == p.length and p.offset + p.length <= 64
        ids[p.doc_id][p.start] = found
        places |= {(p.sequence_id, p.offset + k) for k in range(p.length)}
    for r in docs.collect():
        joined = np.concatenate([ids[r.doc_id][k] for k in sorted(ids[r.doc_id])]).tolist()
        assert joined == [*plain.encode(r.text or "", add_special_tokens=False).ids, 0]
    total = sum(p.length for p in pieces)
    assert places == {(k // 64, k % 64) for k in range(total)}
    assert packing.packed_digest(none).isEmpty()
    lengths = Counter()
    for p in packing.packed_digest(odd).collect():
        lengths[p.doc_id] += p.length
    want = Counter()
    for i, t, *_ in ODD:
        want[i] += len(plain.encode(t or "", add_special_tokens=False).ids) + 1
    assert lengths == want
    with pytest.raises(ValueError, match="offset"):
        packing.pack(docs.selectExpr("doc_id AS offset", "text"), path, keep=["offset"])


# --- 7


def brute_spans(rows, least):
    """Units by splitting, digests as texts, stretches by marking code points."""
    found, first, copies = [], {}, Counter()
    for i, text in rows:
        own = {(m.start(), m.end()) for p in (line_dedup.LINE, line_dedup.SENTENCE) for m in re.finditer(p, text or "")}
        found += [(i, a, b, " ".join(text[a:b].encode().lower().decode().split())) for a, b in own]
    for i, a, b, t in sorted(found):
        first.setdefault(t, (i, a, b))
        copies[t] += 1
    out = []
    for i, text in rows:
        end = None
        for j, a, b, t in sorted(found, key=lambda u: (u[0], u[1], -u[2])):
            if j == i and first[t] != (i, a, b):
                if end is None or a > end:
                    out.append([i, a, b])
                end = b if end is None or a > end else max(end, b)
                out[-1][2] = end
    text_of = dict(rows)
    return sorted((i, a, b, len(text_of[i][a:b].split())) for i, a, b in out if len(text_of[i][a:b].split()) >= least)


def test_line_dedup_keeps_first(spark, odd, none):
    shared = "This passage of several words stands in many places. It has a short one. Yes! And 3.5 more of them, with commas, which go on and on.\nIts second line is repeated as well, of course. "
    common = "A line that stands in many documents.\n"
    rows = [(5, "Alone here with my own words today. " + shared), (2, "x. " + shared.upper() + shared), (9, shared * 2), (4, None), (6, common + "One of its own."), (7, "Another of its own.\n" + common), (8, " \n.. \n" + shared + "\n\n end.of" + shared)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    spans = line_dedup.repeated_spans(docs)
    got = sorted((r.doc_id, r.start, r.end, r.n_words) for r in spans.collect())
    assert got == brute_spans(rows, line_dedup.LEAST_WORDS) and {g[0] for g in got} == {2, 5, 8, 9}
    assert {r.keep_doc_id for r in spans.collect()} <= {2, 8}
    every = line_dedup.repeated_spans(docs, 1).collect()
    assert sorted((r.doc_id, r.start, r.end, r.n_words) for r in every) == brute_spans(rows, 1) and 7 in {r.doc_id for r in every}
    cut = {r.doc_id: r for r in line_dedup.remove_spans(docs, spans).collect()}
    assert shared.strip() not in cut[9].text and cut[4].text is None and cut[6].text == rows[4][1] and "Its second line" not in cut[5].text
    text, removed = rows[0][1], cut[5].removed
    assert text[: removed[0]["start"]] + text[removed[0]["end"] :] == cut[5].text
    assert line_dedup.repeated_spans(none).isEmpty()
    # of the equal long rows 7 and 8 the second goes; repeated rows of one id are one document
    long = line_dedup.repeated_spans(odd).collect()
    assert [(r.doc_id, r.keep_doc_id, r.start, r.n_words) for r in long] == [(8, 7, 0, 3000)]


# --- 9


def test_mixing_targets_and_copies(spark, odd, none):
    rows = [(i, "w " * (1 + i % 40), f"s{i % 5}") for i in range(4000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string").withColumn("size", tables.word_count("text"))
    got = mixing.systematic_copies(docs).collect()
    by = defaultdict(list)
    for r in got:
        assert r.taken <= 3 * r.size
        by[r.source].append(r)
    assert abs(sum(v[0].target for v in by.values()) - sum(r.size for r in got)) < 1e-6 * len(got)
    for own in by.values():
        assert abs(sum(r.taken for r in own) - own[0].target) <= 3 * max(r.size for r in own)
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, mixing.systematic_copies(docs.repartition(7)).collect()), key=str)
    copies = Counter(r.doc_id for r in mixing.mix(docs.drop("size")).collect())
    assert copies == Counter({r.doc_id: r.copies for r in got if r.copies})
    sized = odd.withColumn("size", tables.word_count("text"))
    assert mixing.systematic_copies(sized).count() == len(ODD) and mixing.systematic_copies(sized.limit(0)).isEmpty()


# --- 10


def test_feistel_is_a_permutation(spark):
    from pyspark.sql import functions as F

    for n in (1, 2, 3, 10, 97, 1000):
        out = sorted(r[0] for r in spark.range(n).select(sharding.permuted(F.col("id"), n, 5)).collect())
        assert out == list(range(n))


def test_sharding_against_sql(spark, odd):
    import duckdb

    for docs in (odd.select("doc_id", "text"), odd.select("doc_id", "text").limit(1), odd.select("doc_id", "text").limit(0), odd.select("doc_id", "text").union(odd.select("doc_id", "text"))):
        con = duckdb.connect()
        con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR)")
        if rows := [tuple(r) for r in docs.collect()]:
            con.executemany("INSERT INTO documents VALUES (?, ?)", rows)
        want = con.execute(f"SELECT doc_id, size, text_crc32, shard, slot FROM ({sharding.ORACLE})").fetchall()
        digest = sharding.digest(docs)
        got = sharding.shard_rows(digest, ["doc_id", "size", "text_crc32"]).select("doc_id", "size", "text_crc32", "shard", "slot").collect()
        assert sorted(map(str, want)) == sorted(str(tuple(r)) for r in got)
        # equal texts, a quarter of the rows or more, still leave counts at most one apart
        counts = Counter(r.shard for r in got)
        assert not got or max(counts.values()) - min(counts.get(k, 0) for k in range(8)) <= 1


def test_language_against_brute_force(spark):
    """Counts, log probabilities and posteriors by plain loops over words, n-grams and languages."""
    from densecore.llm.grams import packed_grams

    rows = [("the cat and the hat", "en"), ("der Hund und die Katze", "de"), ("le chat et le chien", "fr"), ("and that is that", "en"), (None, "fr"), ("nobody's", None)]
    model = language_id.NaiveBayes.fit(spark.createDataFrame(rows, "text string, lang string"))
    assert model.languages == ["de", "en", "fr"]

    def grams(text):
        return Counter(int(g) for _, found in packed_grams([text], language_id.ORDERS, language_id.BUCKETS) for g in found)

    counts = {lang: sum((grams(t) for t, of in rows if of == lang and t), Counter()) for lang in model.languages}
    total = {lang: sum(c.values()) + 0.5 * language_id.BUCKETS for lang, c in counts.items()}
    texts = ["the dog", "das Haus und der Hund", "le chien", "123 456", "", None, "chat " * 3000, "zz"]
    pred, score = language_id.NaiveBayes(model.languages, model.log_probability).score(texts)
    for text, p, s in zip(texts, pred, score, strict=True):
        own = grams(text or "")
        if not any(c.isalpha() for c in text or ""):
            assert (p, s) == ("und", 0)
            continue
        logs = {lang: sum(n * np.log((counts[lang][g] + 0.5) / total[lang]) for g, n in own.items()) for lang in model.languages}
        best = max(logs, key=logs.get)
        assert p == best and s == pytest.approx(1 / sum(np.exp(v - logs[best]) for v in logs.values()), abs=1e-3) and 0 <= s <= 1


def test_sharding_law(spark, odd, none):
    got = sharding.shard_rows(sharding.digest(odd), ["doc_id", "size", "text_crc32"]).collect()
    assert sorted(Counter(r.shard for r in got).values()) == [1] * 4 + [2] * 4
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    again = sharding.shard_rows(sharding.digest(odd.repartition(5)), ["doc_id", "size", "text_crc32"]).collect()
    pick = lambda rows: sorted((str(r.doc_id), r.size, r.shard, r.slot) for r in rows)
    assert pick(got) == pick(again)
    assert sharding.shard_rows(sharding.digest(none), ["doc_id"]).isEmpty()


def test_a_tokenising_worker_holds_a_bounded_number_of_stretches():
    from densecore.llm import packing

    encoder = packing.Encoder(packing.tokenizer_path())
    for k in range(0, 500_000, 5_000):
        encoder.encode(" ".join(f"w{i}" for i in range(k, k + 5_000)))
    assert len(encoder.later) + len(encoder.older) <= 320_000


def test_tokenising_tasks_receive_few_texts_at_once(spark, monkeypatch):
    tokenise, most = packing._tokenise, 1_000

    def watched(*args):
        run = tokenise(*args)

        def checked(batches):
            def seen():
                for batch in batches:
                    if batch.num_rows > most:
                        raise ValueError(f"{batch.num_rows} texts at once")
                    yield batch

            yield from run(seen())

        return checked

    monkeypatch.setattr(packing, "_tokenise", watched)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    docs = spark.range(0, 5_000, 1, 1).selectExpr("id AS doc_id", "'a b c' AS text")
    assert packing.pack(docs, packing.tokenizer_path()).selectExpr("sum(length)").first()[0] == 5_000 * 4
    assert spark.conf.get(key) == before


def test_shingling_keeps_no_words_and_one_sort_finds_the_distinct():
    shingler = jaccard_join.Shingler(3)
    text = " ".join(f"w{i % 700}" for i in range(2_000))
    hashes = shingler.sequences(shingler.words(text))
    assert shingler.words("A b").tolist() == [xxhash.xxh3_64_intdigest(w) >> 2 for w in (b"a", b"b")]
    assert jaccard_join.distinct(hashes).tolist() == sorted(set(hashes.tolist()))
    assert jaccard_join.distinct(hashes[:0]).tolist() == []
    assert vars(shingler) == {"width": 3}
