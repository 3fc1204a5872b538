"""Embeddings, pages, conversations, components and the pipeline."""

import duckdb
import numpy as np
import pytest

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("in_task", [0, 3, 1000])
def test_components(spark, in_task):
    from planreuse.llm.components import components

    chain = [(i, i + 1) for i in range(40)] + [(100, 102), (102, 101), (7, 7), (None, 3)] + [(900, 800 + i) for i in range(20)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(chain, "a long, b long"), in_task=in_task).collect()}
    assert got == {i: 0 for i in range(41)} | {100: 100, 101: 100, 102: 100} | {i: 800 for i in (*range(800, 820), 900)}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_near_duplicate_vectors(spark):
    from planreuse.llm.cap_filters import least_reached, near_duplicates

    rng = np.random.default_rng(3)
    base = rng.normal(size=(60, 64))
    rows = [(i, v) for i, v in enumerate(base)]
    rows += [(100 + i, base[i % 3] + 0.15 * rng.normal(size=64)) for i in range(90)]
    rows += [(300 + i, base[5]) for i in range(20)]  # equal vectors
    x = np.array([v for _, v in rows]).astype(np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    ok = x @ x.T >= 0.95
    np.fill_diagonal(ok, False)
    order = [i for i, _ in rows]
    comp = least_reached(len(rows), *np.nonzero(ok))
    odd = [(900, None), (901, [0.0] * 64), (902, [float("nan")] * 64), (903, [None] + [1.0] * 63), (904, []), (None, [1.0] * 64), (905, [float("inf")] * 64), (906, [1.0, 0.0, -1.0])]
    odd += [(910, [1.0, 2.0, 3.0, 4.0]), (911, [1.0, 2.0, 3.0, 4.0]), (912, [2.0, 4.0, 6.0, 8.5]), (913, [4.0, -3.0, 2.0, 1.0]), (914, [7.0]), (915, [2.0]), (916, [-1.0])]  # other dimensions
    df = spark.createDataFrame([(i, [float(a) for a in v]) for i, v in rows] + odd, "vec_id long, embedding array<float>").selectExpr("vec_id", "embedding", "1 as rep", "2 as v", "'z' as label")
    got = {r["vec_id"]: r for r in near_duplicates(df).collect()}
    for k, i in enumerate(order):
        assert (got[i]["n_links"], got[i]["component_id"]) == (int(ok[k].sum()), order[comp[k]])
    for i in (900, 901, 902, 903, 904, 905, 906):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (0, i, True)
    assert {i: (got[i]["n_links"], got[i]["component_id"]) for i in range(910, 917)} == {910: (2, 910), 911: (2, 910), 912: (2, 910), 913: (0, 913), 914: (1, 914), 915: (1, 914), 916: (0, 916)}
    blocks = {r["vec_id"]: r["n_links"] for r in near_duplicates(df, block=16).collect()}
    assert blocks == {i: r["n_links"] for i, r in got.items()}
    assert near_duplicates(df.limit(0)).count() == 0


@pytest.mark.parametrize(("dims", "n"), [(64, 10_000), (64, 300_000), (8, 10_000), (300, 10_000)])
def test_cap_recall(dims, n):
    """Share of pairs at 0.95 and 0.96 that have a filter in common, with codes as large as for n vectors."""
    from planreuse.llm.cap_filters import ProductCode, code_size

    rng = np.random.default_rng(2)
    words, blocks, filters, tables = code_size(dims, n, 5, 8)
    codes = [ProductCode.draw(dims, filters, words, blocks, seed=11 + i) for i in range(tables)]
    for cosine, least in ((0.9501, 0.96), (0.96, 0.97)):
        u, w = (x / np.linalg.norm(x, axis=1)[:, None] for x in rng.normal(size=(2, 400, dims)))
        w -= (w * u).sum(1)[:, None] * u
        v = cosine * u + np.sqrt(1 - cosine**2) * w / np.linalg.norm(w, axis=1)[:, None]
        found = np.zeros(400, bool)
        for code in codes:
            a, b = (set(zip(*(k.tolist() for k in code.decode(x @ code.rotation)), strict=True)) for x in (u, v))
            found[[r for r, _ in a & b]] = True
        assert found.mean() >= least


def test_near_duplicate_query_equals_brute_force(spark):
    """The whole table, and the same with planted near copies."""
    import __spark_entry__
    from planreuse.llm.cap_filters import least_reached, near_duplicates

    table = spark.read.parquet(f"{SF}/embeddings.parquet")
    own = [(r["vec_id"], r["embedding"]) for r in table.select("vec_id", "embedding").collect()]
    rng = np.random.default_rng(9)
    planted = own + [(10**6 + i, [float(a) for a in np.array(v) + rng.normal(size=len(v)) * np.linalg.norm(v) / np.sqrt(len(v)) * s]) for i, (_, v) in enumerate(own) for s in (0.1, 0.25, 0.33)]
    for rows, got in ((own, __spark_entry__.queries()["op5_embedding_near_dedup"](spark, SF)), (planted, near_duplicates(spark.createDataFrame(planted, "vec_id long, embedding array<float>")))):
        x = np.array([v for _, v in rows]).astype(np.float32).astype(float)
        x /= np.linalg.norm(x, axis=1)[:, None]
        ok = x @ x.T >= 0.95
        np.fill_diagonal(ok, False)
        ids = np.array([i for i, _ in rows])
        order = np.argsort(ids, kind="stable")
        comp = np.empty(len(ids), np.int64)
        comp[order] = ids[order][least_reached(len(ids), *np.nonzero(ok[np.ix_(order, order)]))]
        found = sum(r["n_links"] for r in got.collect())
        assert found <= ok.sum() and found >= 0.97 * ok.sum()
        if rows is own:
            assert sorted((r["vec_id"], r["component_id"]) for r in got.collect()) == sorted(zip(ids.tolist(), comp.tolist(), strict=True))


PAGES = [
    ("just text &amp; more", "just text & more"),
    ("", ""),
    ("<p>a<p>b<br>c", "a\nb c"),
    ("<div><ul><li>one<li>two</ul></div>", "one\ntwo"),
    ("<article><header><h1>Head</h1></header><p>x\n y</p></article>", "Head\nx y"),
    ('<body><script>var a="<p>"</script><p>hello</p><form><p>no</p></form>', "hello"),
    ("<nav><p>x</body>", ""),
    ("<html><body><nav><a href=x>m</a></nav><article><h1>T</h1><p>" + "word " * 50 + "</p><p>more &copy; text</p></article><aside>side " + "x " * 200 + '</aside><div id="comments"><p>' + "bad " * 90 + "</p></div><footer>c</footer></body></html>", "T\n" + " ".join(["word"] * 50) + "\nmore © text"),
    ('<body><div class="content"><div class=section><p>' + "a b " * 30 + "</p><p>" + "c d " * 30 + "</p></div><div class=section><p>" + "e f " * 40 + "</p></div></div><div class=cookie-notice>" + "we use cookies " * 30 + "</div></body>", " ".join(["a b"] * 30) + "\n" + " ".join(["c d"] * 30) + "\n" + " ".join(["e f"] * 40)),
]


@pytest.mark.parametrize(("page", "text"), PAGES)
def test_page_text(page, text):
    from planreuse.llm.html_text import extract

    assert extract(page) == text


P = "<p>" + "x y " * 50 + "</p>"
SECTIONS = [
    # headings and unequal sections
    ("<body><div class=content><h1>Title text</h1><div>" + 3 * P + "</div><h2>Next</h2><div>" + P + "</div></div></body>", ["Title text", 3, "Next", 1]),
    # a caption between sections, a wrapper level without siblings, and a section beside the wrapper
    ("<body><div><div><div>" + 3 * P + "</div><div>Caption</div><div>" + P + "</div></div></div><section>" + 2 * P + "</section></body>", [3, "Caption", 1, 2]),
    # links and short blocks after the text stay out, also between sections
    ("<body><div><a href=a>Start</a> <a href=b>Shop</a></div><h1>Title text</h1><div>" + 3 * P + "</div><div><a href=c>One</a><a href=d>Two</a></div><div>" + P + "</div><div>All rights reserved</div></body>", ["Title text", 3, 1]),
    # no body, bare text between sections
    ("<div>" + 3 * P + "</div>bare <b>and bold</b><div>" + P + "</div>", [3, "bare and bold", 1]),
]


FORTY = "word " * 40


@pytest.mark.parametrize(
    ("inside", "kept"),
    [
        (f'<section id="related-work"><p>{FORTY}</p></section>', True),
        (f'<section id="search"><p>{FORTY}</p></section>', True),
        (f'<div class="related-posts"><p>{FORTY}</p></div>', False),
        (f'<div class="cookie-notice"><p>{FORTY}</p></div>', False),
        (f'<div id="comments"><p>{FORTY}</p></div>', False),
        (f'<div class="commentBox2"><p>{FORTY}</p></div>', False),
        ('<h2 id="search">word</h2>', True),
        ('<h3 class="notice">word</h3>', True),
        ('<ul><li><a href="x">word one</a></li><li><a href="y">word two</a></li></ul>', True),
    ],
)
def test_names_inside_an_article(inside, kept):
    """Names tell notices and comments, not what a section is about; references stay."""
    from planreuse.llm.html_text import extract

    text = extract(f"<body><nav><a href=a>menu</a></nav><article><h1>Title</h1><p>{'text ' * 40}</p>{inside}</article></body>")
    assert text.startswith("Title\ntext") and ("word" in text) == kept


def test_page_query_equals_articles(spark):
    """The whole table against the articles' blocks by Python's own parser."""
    from html.parser import HTMLParser

    import __spark_entry__

    class Articles(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.depth, self.blocks = 0, [""]

        def handle_starttag(self, tag, attrs):
            self.depth += tag == "article"
            if tag == "br":
                self.blocks[-1] += " "
            elif tag not in ("b", "a", "i", "em"):
                self.blocks.append("")

        def handle_endtag(self, tag):
            self.depth -= tag == "article"
            if tag not in ("b", "a", "i", "em"):
                self.blocks.append("")

        def handle_data(self, data):
            if self.depth:
                self.blocks[-1] += data

    want = []
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        p = Articles()
        p.feed(r["html"] or "")
        p.close()
        text = "\n".join(t for b in p.blocks if (t := " ".join(b.split())))
        want.append((r["page_id"], r["url"], text, len(text)))
    assert sorted(map(tuple, __spark_entry__.queries()["op7_html_extraction"](spark, SF).collect())) == sorted(want)


@pytest.mark.parametrize(("page", "parts"), SECTIONS)
def test_page_sections(page, parts):
    from planreuse.llm.html_text import extract

    want = [t for x in parts for t in ([x] if isinstance(x, str) else [("x y " * 50).strip()] * x)]
    assert extract(page) == "\n".join(want)


def test_pages(spark):
    from planreuse.llm.html_text import extract_pages

    df = spark.createDataFrame([(1, "u", None), (None, None, "<p>x</p>"), (2, "v", "<p>" * 3000 + "deep"), (2, "v", "<div>" * 3000 + "deep")], "page_id long, url string, html string").withColumn("text", __import__("pyspark.sql.functions", fromlist=["lit"]).lit("clash"))
    assert sorted((r["text"], r["n_chars"]) for r in extract_pages(df).collect()) == [("", 0), ("deep", 4), ("deep", 4), ("x", 1)]
    assert extract_pages(df.limit(0)).count() == 0


def test_preferences(spark):
    from planreuse.llm.preferences import clean_turns, format_preferences

    good = [(1, 0, "user", "hi"), (1, 1, "assistant", "yes <|x"), (2, 0, "user", "a"), (3, 0, None, None), (1, 0, "user", "hi"), (None, 0, "user", "z"), (4, 0, "user", "only")]
    bad = [(1, 0, "user", "hi"), (1, 1, "assistant", "no"), (1, 2, "user", "why"), (2, 0, "user", "a"), (3, 0, "unknown", "")]
    a, b = (clean_turns(spark.createDataFrame(x, "pair long, turn long, role string, text string").selectExpr("*", "'q' as n"), "pair") for x in (good, bad))
    got = {r["id"]: r for r in format_preferences(a, b).collect()}
    assert set(got) == {1, 2, 3}
    assert got[1]["prompt"] == "<|user|>\nhi<|end|>\n" and got[1]["chosen"] == "<|assistant|>\nyes < |x<|end|>\n"
    assert got[1]["rejected_mask"] == "24:1,20:0" and (got[2]["chosen"], got[2]["n_prompt_turns"], got[3]["n_prompt_turns"]) == ("", 1, 1)
    assert format_preferences(a.limit(0), b).count() == 0


def test_swapped_pairs_as_rows_and_arrays(spark):
    """Ties of turn numbers, repeated rows, nulls and conversations without a partner, by both ways."""
    from planreuse.llm.preferences import clean_turns, format_pairs, format_preferences, swapped_endings, swapped_pairs

    rows = [(2, 0, "user", "hi"), (2, 1, "assistant", "a"), (2, 1, "assistant", "b"), (2, 1, "assistant", "b"), (3, 0, "user", "hi"), (3, 5, None, None), (4, 0, "user", "x"), (None, 0, "user", "y"), (5, None, "user", "z"), (6, 0, "user", "same"), (7, 0, "user", "same")]
    t = clean_turns(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), "conv_id")
    a, b = format_preferences(*swapped_endings(t.distinct())), format_pairs(swapped_pairs(t))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) and {r["id"] for r in b.collect()} == {2, 3, 6, 7}


def test_preference_query_equals_sql(spark):
    import __spark_entry__ as entry

    c = duckdb.connect()
    c.execute(f"CREATE VIEW conversations AS SELECT * FROM '{SF}/conversations.parquet'")
    name = "op6_preference_formatting"
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(str(r[x]) for x in cols) for r in df.collect())
    assert got == sorted(tuple(map(str, r)) for r in c.execute(f"SELECT {', '.join(cols)} FROM ({entry.oracle_sql()[name]})").fetchall())
    assert "ArrowEvalPython" not in df._jdf.queryExecution().executedPlan().toString()
