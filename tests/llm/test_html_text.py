import html

from slicetext.llm import html_text


def test_article_of_given_pages(spark, small):
    """What stands between article tags, read another way, is what is extracted."""
    import re

    pages = spark.read.parquet(f"{small}/pages.parquet").toPandas()
    got = {r["page_id"]: r for r in html_text.op1_block_tree_text(spark, small).collect()}
    assert len(got) == len(pages)
    for p in pages.itertuples():
        body = p.html[p.html.index("<article>") + 9 : p.html.index("</article>")].replace("<br>", " ")
        want = [" ".join(html.unescape(re.sub(r"<[^>]+>", "", x)).split()) for x in re.split(r"</?(?:p|h1|div|ul|li)\b[^>]*>", body)]
        assert got[p.page_id]["text"] == "\n".join(x for x in want if x)
        assert got[p.page_id]["n_chars"] == len(got[p.page_id]["text"]) and got[p.page_id]["url"] == p.url


def test_other_layouts():
    page = """<html><head><title>T</title><style>p{x:y}</style></head><body class="nav-open"><header><a href=/>Site name</a></header><nav>Home</nav>
    <div id="cookie-banner">We use cookies on this site</div><main><h1>News &amp; more</h1><p>First   paragraph of
    the <b>text</b>&nbsp;here<br>goes on for some words, <a href=x>a link</a> in it.<p>So.<script>var a="</p><p>no";</script>
    <form>Search <input name=q><button>Go</button></form><aside>Other stories of today</aside><!-- <p>no</p> --><p>Last &lt;one&gt;.</p></main>
    <section class="comments"><p>I disagree with all of this, said a reader.</p></section><footer>(c) us</footer></body></html>"""
    assert html_text.main_text(page) == "News & more\nFirst paragraph of the text here goes on for some words, a link in it.\nSo.\nLast <one>."


def test_odd_pages(spark):
    for page in (None, "", "<", "<p", "</p></div>", "<!-- never closed", "<script>x", "<p>" * 3000, "a" * 100_000):
        assert isinstance(html_text.main_text(page), str)
    rows = [(1, "u", "<article><p>Some words</p></article>", "x"), (1, "u", "<article><p>Some words</p></article>", "x"), (None, None, None, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_text.extracted(pages).collect()
    assert sorted((r["page_id"] or 0, r["text"], r["n_chars"]) for r in got) == [(0, "", 0), (1, "Some words", 10), (1, "Some words", 10)]
    assert html_text.extracted(pages.limit(0)).count() == 0


def used(node):
    return set() if isinstance(node, bool) else {html_text.FEATURES[node[0]]} | used(node[2]) | used(node[3])


def test_tree_fits_its_table_by_neighbours():
    right = total = 0
    for page in html_text.labelled():
        found = html_text.blocks(page)
        for block, row in zip(found, html_text.features(found)):
            right += html_text.decide(html_text.tree(), row) == block.around.wanted
            total += 1
    assert right / total > 0.95 and total > 1000
    assert {"words", "linked"} <= used(html_text.tree()) and len(used(html_text.tree()) & {"words before", "linked before", "words after", "linked after"}) >= 2


def test_names_that_mislead_or_are_unknown():
    say = "The committee met on a late afternoon to talk about how the old bridge could be kept open for people who walk"
    menu, foot = "<div><a href=a>Home</a> <a href=b>News of today</a> <a href=c>About</a></div>", "<div><a href=r>Privacy</a> <a href=t>Terms</a></div>"
    for wrapper in ("div", "div class='no-sidebar'", "div class='main-container has-sidebar'", "div class='story-tags-test'", "div class=x81", "section", "td", "article"):
        page = f"{menu}<{wrapper}><h1>A title of some words</h1><p>{say}.</p><p>Terse.</p><p>{say} again.</p></{wrapper.split()[0]}>{foot}"
        assert html_text.main_text(page) == f"A title of some words\n{say}.\nTerse.\n{say} again.", wrapper
    page = f"<div class=sidebar-wrap><main><h1>Title</h1><p>{say}</p><div class=ad-slot>{say}</div><p><a href=x>This is mostly a link</a> ok</p></main></div>"
    assert html_text.main_text(page) == f"Title\n{say}\nThis is mostly a link ok"
    assert html_text.main_text("<p>Terse.</p>") == "Terse."


def test_broken_quotes_and_depth():
    assert html_text.main_text('<article><p>Hello <a href="x>link world</p><p>Second one.</p></article>') == "Hello link world\nSecond one."
    import time

    for page in ("<div>" * 50_000 + "x" + "</p>" * 50_000, '<a "' * 100_000, "<b><a>" * 50_000 + "</b></a>" * 50_000, "<p \"" * 50_000 + "<p '" * 50_000, "<!--" * 50_000, "<x y=" * 50_000):
        began = time.time()
        html_text.main_text(page)
        assert time.time() - began < 1.5
