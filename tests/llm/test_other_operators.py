"""Vectors, pages, the pipeline, and the registered queries."""

import random
import time

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from bitpyramid.llm import components, htmltext, labelledpages, queries, simhash, vafile
from bitpyramid.llm.common import read


TREE = htmltext.trained()


def plain_top_k(vectors, every, k):
    ok = [(i, np.floor(64 * np.array(v, float)).astype(int)) for i, v in vectors if i is not None and v and None not in v and np.isfinite(np.array(v, float)).all()]
    out = set()
    for q, x in ok:
        if q % every == 0:
            found = sorted(((-int(x @ y), i) for i, y in ok if i != q and len(y) == len(x)))[:k]
            out |= {(q, n + 1, i, -s) for n, (s, i) in enumerate(found)}
    return out


@pytest.mark.parametrize("block", [4096, 9])
def test_top_k_equals_brute_force(spark, monkeypatch, block):
    monkeypatch.setattr(vafile, "VECTORS_IN_BLOCK", block)
    monkeypatch.setattr(vafile, "QUERIES_IN_BLOCK", block)
    r = random.Random(2)
    same = [r.uniform(-1, 1) for _ in range(8)]
    rows = [(i, same if i % 3 == 0 else [r.uniform(-1, 1) for _ in range(8)]) for i in range(120)]
    rows += [(200, None), (220, [None] * 8), (240, [float("nan")] * 8), (260, [float("inf")] + [0.0] * 7), (280, []), (300, [0.5] * 5), (301, [0.25] * 5), (None, [0.1] * 8), (302, [1000.0] * 8)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("rank", F.lit(1))
    exact = [(i, None if v is None else [None if x is None else float(np.float32(x)) for x in v]) for i, v in rows]
    got = {tuple(x) for x in vafile.top_k_of_every(table, 20, 5).collect()}
    assert got == plain_top_k(exact, 20, 5)
    assert vafile.top_k_of_every(table.limit(0)).count() == 0


def test_bounds_hold_and_spare_most_exact_vectors(spark, monkeypatch):
    rng = np.random.default_rng(0)
    v = (64 * rng.normal(0, 0.12, (3000, 64))).astype(np.int64)
    for cells in (4, 16, 64):
        monkeypatch.setattr(vafile, "CELLS", cells)
        grid = vafile.Grid(v.min(axis=0), v.max(axis=0))
        sums, (least, most) = grid.sums(grid.cells(v), v[:50]), grid.slack(v[:50])
        exact = v[:50] @ v.T
        assert (sums + least[:, None] <= exact).all() and (exact <= sums + most[:, None]).all()
    reads = []
    real = vafile._read
    monkeypatch.setattr(vafile, "_read", lambda pairs, *rest: reads.append(pairs.count()) or real(pairs, *rest))
    frame = spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, v array<long>")
    found = vafile.top_k(frame, frame.where("vec_id < 5"), 20).collect()
    want = {q: sorted(((-int(v[q] @ v[j]), j) for j in range(3000) if j != q))[:20] for q in range(5)}
    assert len(found) == 100 and all((-r.score, r.vec_id) == want[r.query_id][r.rank - 1] for r in found)
    assert sum(reads) < 0.2 * 5 * 3000


def test_rows_that_share_an_id(spark):
    """Candidates count each; queries that share an id are ranked together."""
    rows = [(20, [1, 0]), (20, [0, 2]), (1, [5, 0]), (1, [0, 3]), (2, [1, 1])]
    frame = spark.createDataFrame(rows, "vec_id long, v array<long>")
    got = [(r.query_id, r.rank, r.vec_id, r.score) for r in vafile.top_k(frame, frame.where("vec_id = 20"), 4).collect()]
    assert sorted(got) == [(20, 1, 1, 6), (20, 2, 1, 5), (20, 3, 2, 2), (20, 4, 2, 1)]


def test_top_k_equals_sql(spark, sf):
    con = duckdb.connect()
    con.sql(f"create view embeddings as select * from '{sf}/embeddings.parquet'")
    got = queries.QUERIES["op5_top_k"](spark, sf)
    want = con.sql(queries.ORACLE_SQL["op5_top_k"])
    at = [want.columns.index(c) for c in got.columns]
    assert {tuple(r) for r in got.collect()} == {tuple(r[i] for i in at) for r in want.fetchall()}


def test_marginals_equal_enumeration():
    model = htmltext.trained()
    nodes = htmltext.parse("<div class='menu'><p>a b</p></div><article><p>Some words here, and more.</p><p>x</p></article>")[:7]
    n = len(nodes)
    total, ones = 0.0, np.zeros(n)
    for labels in np.ndindex(*[2] * n):
        if labels[0]:
            continue
        w = 0.0
        for i in range(n):
            w += sum(model.emit.get(f, model.unseen)[labels[i]] for f in htmltext.look_of(nodes, i))
            if i:
                w += model.passed.get(htmltext.family(nodes[i].tag, nodes[i].parent), [[np.log(0.5)] * 2] * 2)[labels[nodes[i].parent]][labels[i]]
        total += np.exp(w)
        ones += np.exp(w) * np.array(labels)
    assert np.allclose(model.marginals(nodes), ones / total, atol=1e-6)


def test_broken_pages_take_linear_time():
    for shape in ("<div ", '<div "', "<a<", "<!", "<!--", '<b>"', "<i '", '<div>"</section>', "</p>", "<li>"):
        for end in ("", ">"):
            began = time.time()
            assert isinstance(htmltext.main_text(shape * (200_000 // len(shape)) + end, TREE), str)
            assert time.time() - began < 10, shape
    nodes = htmltext.parse("<article><p title='a>b' class=\"x\">one</p><p a=\"" + "y>" * 400 + "\">two</p>1 < 2 <3 <div \"open>three")
    assert ["".join(n.text) for n in nodes if n.tag == "#text"] == ["one", "two", "1 < 2 <3 "]


def test_extraction_on_unseen_layouts():
    model = htmltext.trained()
    wrong = runs = 0
    for page in labelledpages.pages(120, seed=99):
        nodes = htmltext.parse(page)
        for node, p in zip(nodes, model.marginals(nodes), strict=True):
            if node.tag == "#text" and not node.hidden:
                runs += 1
                wrong += (p >= 0.5) != bool(node.label)
    assert wrong < 0.01 * runs


def test_extracted_text(spark, sf):
    page = (
        "<html><head><title>T</title><style>p{}</style><script>var a='<p>';</script></head><body><nav><ul><li><a href=1>Home</a><li><a href=2>More</a></ul></nav><div class='cookie-notice'>We use cookies here, ok?</div>"
        "<article><h1>A &amp; B</h1><p>First&nbsp;part,\n  with <b>bold</b> &#233; text.<br>and more<p>Second part follows, also here.</p><ul><li>one thing<li>another thing</ul></article>"
        "<section class='comments'><div class='comment'><p>Great article, thank you for it.</p></div></section><footer>&copy; somebody</footer>"
    )
    rows = [(1, "u", page), (2, "u", None), (3, "u", ""), (4, None, "<article><p>cut &am"), (5, "u", "<article>" + "<div><p>deep, very deep.</p>" * 3000)]
    got = {r.page_id: r for r in htmltext.extract(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("x"))).collect()}
    assert got[1].text.split("\n") == ["A & B", "First part, with bold é text. and more", "Second part follows, also here.", "one thing", "another thing"]
    assert got[2].text == got[3].text == "" and got[4].text == "cut &am" and got[5].text.count("\n") == 2999 and got[1].n_chars == len(got[1].text)
    assert htmltext.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    import html
    import re

    for r in htmltext.extract(read(spark, sf, "pages")).join(read(spark, sf, "pages").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*?)(</article>|$)", r.html, re.S)[1]
        parts = (" ".join(html.unescape(re.sub(r"<[^>]*>", " ", p)).split()) for p in re.split(r"</?(?:p|h1)>", inner))
        assert r.text == "\n".join(p for p in parts if p)


def test_pipeline(spark, sf):
    docs = read(spark, sf, "documents")
    start = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = docs
        docs = stage(spark, docs, sf).cache()
        assert docs.schema == before.schema, name
        assert docs.count() <= before.count()
    assert docs.count() > 0.6 * start
    groups = simhash.near_duplicates(docs, 5, 4)
    assert groups.count() == groups.select("component_id").distinct().count() == docs.count()
    packed = corpus_pipeline.packed(spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == docs.count()
    assert corpus_pipeline.run(spark, sf).count() == packed.count()


def plain_shingles(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def test_near_copies_equal_brute_force_by_jaccard(spark, sf, monkeypatch):
    """Copies with words changed here and there, on both sides of similarity 0.8."""
    monkeypatch.setattr(simhash, "TEXTS_IN_TASK", 7)
    r = random.Random(12)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(500)]
    texts = []
    for _ in range(12):
        base = [r.choice(words) for _ in range(150)]
        for _ in range(8):
            own = list(base)
            for _ in range(r.randint(0, 7)):
                own[r.randrange(len(own))] = r.choice(words)
            texts.append(" ".join(own))
    r.shuffle(texts)
    sets = [plain_shingles(t) for t in texts]
    near = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    apart = sum((simhash.fingerprint(texts[i], 5) ^ simhash.fingerprint(texts[j], 5)).bit_count() > 4 for i, j in near)
    assert apart > 0.3 * len(near) > 0
    nodes, least = components.union_find(*np.array(near).T)
    gone = {n for n, c in zip(nodes.tolist(), least.tolist(), strict=True) if n != c}
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    kept = {x.doc_id for x in corpus_pipeline.near_copies(spark, docs, sf).collect()}
    assert kept == set(range(len(texts))) - gone


def test_stages_take_odd_rows(spark, sf):
    schema = "doc_id long, text string, lang string, source string, n_chars long, score double, rejected string"
    rows = [(None, None, None, None, None, None, None), (1, "", "en", "s", 0, 1.0, "x"), (2, "The of and th", "en", "s", 12, 1.0, "x"), (2, "The of and th", "en", "s", 12, 1.0, "x")]
    for frame in (spark.createDataFrame(rows, schema), spark.createDataFrame([], schema)):
        docs = frame
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, sf)
            assert docs.columns == frame.columns
        assert corpus_pipeline.packed(spark, docs, sf).count() == (1 if frame.head(1) else 0)


def test_each_operator_has_its_query():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.QUERIES) == list(range(1, 11)) and len(corpus_pipeline.STAGES) == 5
