from edgemine.llm import main_text as mt

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><article>no</article>";</script></head><body>
<header>site</header><nav><ul><li><a href="/a">menu</a></li></ul></nav><!-- ad <p>no</p> --><div class="ad">buy</div>
<div class="cookie-notice">cookies</div><form><input value="x"><label>mail</label></form>
<article><h1>Head &amp; shoulders</h1><p><b>One</b> two&nbsp;&lt;three&gt;<br>four<p>five
  six<aside>side</aside><div class="comments"><p>reader</p></div><ul><li>a<li>b</ul><table><tr><td>c<td>d</table><a href="x">li</a>nk</article>
<aside>more</aside><footer>&copy; end</footer></body></html>"""


def test_one_page():
    assert mt.main_text(PAGE) == "Head & shoulders One two <three> four five six a b c d link"


def test_malformed_pages():
    assert mt.main_text(None) == mt.main_text("") == mt.main_text("<nav>x") == ""
    assert mt.main_text("plain  text &amp; more") == "plain text & more"
    assert mt.main_text("<nav><ul><li>menu<article><p>body") == "body"
    assert mt.main_text("<body><p>a < b <p>c") == "a < b c"
    assert mt.main_text("<article><p>x<script>if (a<b) {}") == "x"
    assert mt.main_text('<div id=header>no</div><div class="post content">yes <span class=ad>no</span></div>') == "yes"
    assert mt.main_text("<article>" + "<div>" * 3000 + "deep" + "</div>" * 3000 + "</article>") == "deep"
    assert mt.main_text("<article>a</article><article>b</article><div>c</div>") == "a b"
    assert len(mt.main_text("<article>" + "<p>word " * 50000)) == 50000 * 5 - 1


def test_site_style_is_removed(spark):
    rows = [(i, f"https://a.example.com/{i}", f'<body><div class="top"><div>Welcome to the site</div></div><div class="text"><p>story {i} is new</p></div></body>') for i in range(8)]
    rows += [(100, None, None), (101, "no url", "<p>alone</p>"), (102, "https://b.example.com/", '<div class="top"><div>Welcome to the site</div></div><p>b</p>')]
    rows += [(200 + i, "https://c.example.com/", "<article><p>the same article</p></article>") for i in range(9)]
    got = {r.page_id: (r.url, r.text) for r in mt.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i][1] == f"story {i} is new" for i in range(8))
    assert got[100] == (None, "") and got[101] == ("no url", "alone") and got[102][1] == "Welcome to the site b"
    assert all(got[200 + i][1] == "the same article" for i in range(9))
    assert mt.extracted(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_large_style_tables_join_by_salt(spark, monkeypatch):
    monkeypatch.setattr(mt, "BROADCAST_HOSTS", 0)
    test_site_style_is_removed(spark)


def test_repeated_paragraphs_are_removed_and_repeated_articles_stay(spark):
    notice = '<div class="x1"><h3>Letters</h3><p>Subscribe to our weekly letter</p></div><div class="x2"><p class="x3">All rights kept</p></div>'
    story = "<p>Story {0} tells a long and winding tale of number {0}, which no other page has.</p>"
    rows = [(i, f"https://a.example.com/{i}", f'<body>{notice}<div class="x4"><h2>Part</h2>{story.format(i)}<p>End of {i}</p></div></body>') for i in range(30)]
    same = '<div class="x4"><p>The first half of the same article.</p><p>The second half of the same article.</p></div>'
    rows += [(100 + i, f"https://b.example.com/{i}", f'<body><div class="x5"><p>Seen {i} times</p></div>{notice}{same}</body>') for i in range(200)]
    rows += [(400, "https://c.example.com/", "<body>" + 6 * '<div class="x6"><p>said again</p></div>' + "<p>and once</p></body>")]
    got = {r.page_id: r.text for r in mt.extracted(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i] == f"Part Story {i} tells a long and winding tale of number {i}, which no other page has. End of {i}" for i in range(30))
    assert all(got[100 + i] == f"Seen {i} times The first half of the same article. The second half of the same article." for i in range(200))
    assert got[400] == " ".join(["said again"] * 6 + ["and once"])


def given_pages(spark, anonymous):
    """The given pages, and with ``anonymous`` every element that tells its purpose by tag or class renamed to a plain one."""
    import pandas as pd

    rows = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url", "html").toPandas()
    if anonymous:
        for old, new in (("<nav>", '<div class="x1">'), ("</nav>", "</div>"), ('<div class="ad">', '<div class="x2">'), ("<article>", '<div class="x3">'), ("</article>", "</div>"), ("<footer>", '<div class="x4">'), ("</footer>", "</div>")):
            rows["html"] = rows["html"].str.replace(old, new, regex=False)
    return pd.DataFrame(rows)


def test_the_tree_finds_articles_without_the_help_of_tags(spark):
    schema = "page_id long, url string, html string"
    plain, renamed = given_pages(spark, False), given_pages(spark, True)
    want = {int(i): mt.main_text(h) for i, h in zip(plain.page_id, plain.html)}
    for pages in (plain, renamed):
        got = {r.page_id: r.text for r in mt.extracted(spark.createDataFrame(pages, schema)).collect()}
        assert got == want
    off = {int(i): mt.main_text(h) for i, h in zip(renamed.page_id, renamed.html)}
    assert not any(off[i] == want[i] for i in want)


def test_tree_against_brute_force(spark):
    import math
    from collections import Counter, defaultdict

    rows = [r for r in given_pages(spark, True).itertuples(index=False) if r.page_id % 5 == 0]
    host = lambda url: (url or "").partition("://")[2].split("/")[0].split("?")[0].split("#")[0].lower()
    seen: dict = defaultdict(lambda: [Counter(), Counter(), 0, 0, 0])
    for r in rows:
        pages = set()
        kinds: dict = defaultdict(dict)
        todo = [mt.parsed(r.html)]
        mt._measured(todo[0])
        while todo:
            node = todo.pop()
            todo += [c for c in node.children if not c.noise]
            if node.path and node.tag not in mt.INLINE:
                kinds[node.path][" ".join(c.tag for c in node.children), node.digest] = None
                seen[host(r.url), node.path][3] += node.size
                pages.add(node.path)
        for path, pairs in kinds.items():
            for layout, content in pairs:
                seen[host(r.url), path][0][layout] += 1
                seen[host(r.url), path][1][content] += 1
            seen[host(r.url), path][2] += 1

    def entropy(counts):
        m = sum(counts.values())
        return -sum(n / m * math.log(n / m) for n in counts.values()) / math.log(m) if m > 1 else 1.0

    df = spark.createDataFrame([(host(r.url), r.html) for r in rows], "host string, html string")
    got = {(r.host, r.path): r for r in mt.site_styles(df).collect()}
    assert got.keys() == seen.keys()
    for key, (layouts, contents, pages, size, _) in seen.items():
        assert (got[key].pages, got[key]["size"]) == (pages, size)
        assert abs(got[key].importance - max(entropy(layouts), entropy(contents))) < 1e-9


def test_clashing_columns_and_repeated_rows(spark):
    rows = [(1, "https://a.example.com/", "<article>x y</article>", "t", "h")] * 3 + [(None, None, None, None, None)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string, host string")
    got = mt.extracted(df).collect()
    assert sorted(map(str, ((r.page_id, r.text) for r in got))) == sorted(map(str, [(1, "x y")] * 3 + [(None, "")]))
