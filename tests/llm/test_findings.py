"""Cases in which operators once did less than the whole job."""

import numpy as np

from pyspark.sql import functions as F

from nestbag.llm import ann, components, htmltext, quality, simhash


def test_long_lists_of_drawn_sets_lose_no_pair(spark):
    """All pairs agree on bytes 0 and 1 and none on the six after them."""
    x = np.zeros((40, 32), np.uint8)
    x[:, 2:8] = np.arange(40)[:, None]
    prints = spark.createDataFrame([(bytearray(r.tobytes()),) for r in x], "fp binary")
    lists = {}
    for r in simhash.index_rows(prints, [(0, 1)], None, hot=10).collect():
        lists.setdefault(r["key"], set()).add(bytes(r["fp"]))
    names = [r.tobytes() for r in x]
    assert len(lists) > 1
    assert all(any(a in m and b in m for m in lists.values()) for a in names for b in names)


BODY = "<p>The first paragraph, with commas, is long enough to count as prose here.</p><p>The second one, also long, goes on about the same thing for a while.</p>"


def test_wrappers_of_the_article_stay():
    whole = htmltext.extract(f"<body><div>{BODY}</div></body>")
    assert whole.count("\n") == 1
    for name in ("site-content has-sidebar", "content with-sidebar", "page no-ads", "post-comments-open", "layout-sidebar-left"):
        assert htmltext.extract(f'<body><div class="{name}"><div>{BODY}</div></div></body>') == whole, name
    assert htmltext.extract(f"<body><form><div>{BODY}</div></form></body>") == whole
    assert htmltext.extract("<body><article><p>Here <math><mi>x</mi></math> is a number, and the text goes on.</p></article></body>").startswith("Here x is")
    side = '<div class="sidebar"><p>Some links, and more.</p></div><form><p>Your name</p></form>'
    assert htmltext.extract(f'<body><div class="content has-sidebar"><article>{BODY}</article>{side}</div></body>') == whole


def test_a_hot_id_does_not_change_the_ranking(spark):
    ids = [i for i in range(200)]
    docs = spark.createDataFrame([(i, ("good text of words " if i % 2 else "!!! *** 111 ") * (3 + i % 7)) for i in ids], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in ids], "doc_id long, quality int")
    hot = docs.unionByName(docs.where("doc_id < 4").crossJoin(spark.range(200)).select("doc_id", "text"))
    assert quality.fit_ranker(hot, labels, max_rows=60) == quality.fit_ranker(docs, labels, max_rows=60)


def test_long_vectors_are_searched(spark):
    rng = np.random.default_rng(1)
    rows = [(i, rng.normal(size=160).astype(float).tolist()) for i in range(40)]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, vec array<float>"), vector_col="vec").collect()
    assert {r["query_id"] for r in got} == {0, 20} and len(got) == 40


def test_scores_choose_the_container_on_pages_without_semantic_tags():
    prose = "<p>%s, with commas, and with enough words, to be read as prose by anyone who looks.</p>"
    story, aside = "".join(prose % f"Story {i}" for i in range(6)), prose % "Other"
    page = f"<body><div id=a><p>Short.</p></div><div id=b>{story}</div><div id=c><p>Links <a href=x>one, two, three, four, five, six, seven</a></p></div></body>"
    text = htmltext.extract(page)
    assert [x.split(",")[0] for x in text.split("\n")] == [f"Story {i}" for i in range(6)]
    text = htmltext.extract(f"<body><div id=a>{story}{story}</div><div id=b><p>Short.</p></div></body>")
    assert text.count("Story") == 12 and "Short" not in text


def test_a_declared_article_wins_only_by_its_points():
    prose = "<p>%s, with commas, and with enough words, to be read as prose by anyone who looks.</p>"
    teaser = "<article><p>See <a href=x>this, that, and a lot more of it, all in one link</a></p></article>"
    story = "".join(prose % f"Story {i}" for i in range(6))
    assert htmltext.extract(f"<body>{teaser}<div>{story}</div></body>").count("Story") == 6
    assert "this, that" not in htmltext.extract(f"<body>{teaser}<div>{story}</div></body>")
    assert htmltext.extract(f"<body><article><header><h1>Title</h1></header><div><div>{story}</div></div></article><div>x</div></body>").startswith("Title\nStory 0")


def test_words_inside_class_names_drop_nothing():
    for name in ("social-history", "ad-hoc story", "navigational-charts", "comment-theory", "header-files"):
        page = f'<body><article><h1>T</h1><p>One, two, three.</p><div class="{name}"><p>Kept, all of it.</p></div></article></body>'
        assert "Kept, all of it." in htmltext.extract(page), name
    for name in ("ad", "site-footer", "mainNav", "sidebar left", "related-posts", "cookie_banner", "comments-list"):
        page = f'<body><article><h1>T</h1><p>One, two, three.</p><div class="{name}"><p>Gone, all of it.</p></div></article></body>'
        assert "Gone" not in htmltext.extract(page), name


def test_deep_pages_are_read_like_flat_ones():
    prose = "<p>Some text, and more of it, goes on here, long enough to be prose. It ends.</p>"
    for depth in (10, 1000, 50_000):
        page = "<body>" + "<div>" * depth + f"<nav>menu</nav><form><p>your name</p></form>{prose}{prose}" + "</div>" * depth + "<footer>foot</footer></body>"
        assert htmltext.extract(page) == "\n".join(["Some text, and more of it, goes on here, long enough to be prose. It ends."] * 2)


def test_pages_with_nulls_ties_and_nothing(spark):
    half = "<div>" + "<p>The same points, the same size.</p>" * 3 + "</div>"
    rows = [(1, "u", f"<body>{half}{half}</body>", "k"), (1, "u", None, None), (2, None, "", "k"), (None, "v", "no markup, at all", "k"), (3, "w", "x" * 300_000, "k")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = htmltext.extract_pages(pages).collect()
    by = {(r["page_id"], r["url"]): r["text"] for r in got if r["text"]}
    assert len(got) == 5 and by[1, "u"].count("\n") == 5 and by[None, "v"] == "no markup, at all" and len(by[3, "w"]) == 300_000
    assert htmltext.extract_pages(pages.limit(0)).count() == 0


def test_few_edges_are_joined_at_once_with_the_result_of_the_rounds(spark, monkeypatch):
    rng = np.random.default_rng(5)
    pairs = [(int(a), int(b)) for a, b in rng.integers(-200, 200, (260, 2))] + [(1000 + i, 1001 + i) for i in range(60)] + [(None, 3)]
    edges = spark.createDataFrame(pairs, "a long, b long")
    raw = edges.select(F.unhex(F.lpad(F.hex("a"), 16, "0")).alias("a"), F.unhex(F.lpad(F.hex("b"), 16, "0")).alias("b"))
    for some in (edges, raw, edges.limit(0)):
        rounds = {(r["node"], r["root"]) for r in components.connected_components(some, few=0).collect()}
        with monkeypatch.context() as m:
            m.setattr(components, "_large_star", None)  # no round is run
            got = components.connected_components(some)
            assert got.dtypes == [(x, some.dtypes[0][1]) for x in ("node", "root")]
            assert {(r["node"], r["root"]) for r in got.collect()} == rounds
