import pytest
from hypothesis import given
from hypothesis import strategies as st

from steadyframe.llm.html_extract import blocks, densities, extract, extract_pages, main_nodes, tree

FULL = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>if (a < b) "</p>";</script></head><body>
<header><h1>Site</h1></header><nav><ul><li><a href=/a>Home</a><li><a href=/b>About</a></ul></nav>
<div id="cookie-notice">We use cookies.</div><aside class="sidebar"><p>Side</p></aside>
<div class=ad>Buy!</div><article><h1>Head &amp; line</h1><p>First   <b>bold</b>
text<p>Second&nbsp;one &lt;tag&gt;<ul><li>item one<li>item two</ul><form><input><button>Send</button></form><div class="advert">Buy more</div>
<table><tr><td>a<td>b</table><blockquote>Quote</blockquote><!-- <p>no</p> --><script>x</script></article>
<section class="comments"><p>First!</p></section><footer>&copy; foot</footer></body></html>"""


def test_article_without_what_surrounds_it():
    assert extract(FULL) == "Head & line\nFirst bold text\nSecond one <tag>\nitem one\nitem two\na\nb\nQuote"


def test_no_article_element():
    page = "<body><div class=menu><a href=1>one</a><a href=2>two</a></div><div><div>" + "<p>" + "Words of the text go on and on here. " * 5 + "</p>" * 1 + "<p>" + "More words in a second paragraph follow. " * 4 + "</p></div></div><div><a href=3>x</a> <a href=4>y</a></div></body>"
    got = extract(page)
    assert got.startswith("Words of the text") and "More words" in got and "one" not in got.split("\n")[0].split()[:1]


@pytest.mark.parametrize("page", [None, "", "plain text", "<", "<p", "<p>a<p>b", "</div></p>", "<b><i>x</b></i>", "<!-- open", "<script>never closed", "&#x110000; &bogus; &#0;"])
def test_any_input_has_a_result(page):
    assert isinstance(extract(page), str)


@given(st.text(alphabet="<>/=\"' abpdiv!-&;", max_size=200))
def test_no_input_fails(page):
    extract(page)


def test_densities_are_per_tag_and_less_with_links():
    root = tree("<body><div id=x><p>long text of words without links at all</p></div><div id=y><p><a>long text of words without links at all</a></p></div></body>")
    a, b = (n for n in densities(root) if n.tag == "div")
    assert a.chars == b.chars and a.density > b.density


def test_deep_pages_do_not_recurse():
    assert extract("<div>" * 20_000 + "x") == "x"


def test_frame(spark):
    df = spark.createDataFrame([(1, "u", "<article><p>é</p></article>", "k"), (2, None, None, "k")], "page_id long, url string, html string, text string")
    assert [tuple(r) for r in extract_pages(df).orderBy("page_id").collect()] == [(1, "u", "é", 1), (2, None, "", 0)]


def test_blocks_under_the_threshold_are_left_out():
    text = "".join(f"<p>{'Words of the text go on and on here. ' * n}</p>" for n in (5, 4, 6))
    links = "<div class=box7>" + "".join(f"<a href={i}>Other page number {i}</a> " for i in range(8)) + "</div>"
    kept = ["Title of the text", *(("Words of the text go on and on here. " * n).strip() for n in (5, 4, 6))]
    page = f"<body><div class=wrap><div><h1>Title of the text</h1></div>{links}<div class=post>{text}</div><ul><li><a href=1>One more</a><li><a href=2>And another</a></ul></div></body>"
    assert extract(page).split("\n") == kept
    assert extract(f"<body><div class=wrap><h1>Title of the text</h1>{text}{links}</div></body>").split("\n") == kept
    short = f"<body><div class=wrap>{text}<p>Yes.</p><ul><li>one<li>two</ul><table><tr><td>a<td>b</table><p><a href=x>Source</a></p></div></body>"
    assert extract(short).split("\n")[-6:] == ["Yes.", "one", "two", "a", "b", "Source"]


@pytest.mark.parametrize("mark", ["content no-sidebar", "page has-sidebar", "post category-social", "with-comments", "single_with_comments", "page sidebar", "related-content"])
def test_containers_that_mention_a_noise_word_stay(mark):
    text = "".join(f"<p>{'Words of the text go on and on here. ' * n}</p>" for n in (5, 4, 6))
    kept = [("Words of the text go on and on here. " * n).strip() for n in (5, 4, 6)]
    beside = "<div class=sidebar><p>Side text</p></div><div class=comments>" + "<div class=comment-body><p>One comment of some words.</p></div>" * 30 + "</div>"
    for tag in ("div", "section"):
        inner = f"<{tag} class='{mark}'>{text}{beside}</{tag}>"
        assert extract(f"<body><p>Top</p>{inner}</body>").split("\n")[-3:] == kept
        assert extract(f"<body><article><h1>T</h1>{inner}</article></body>").split("\n") == ["T", *kept]


@pytest.mark.parametrize(
    ("inside", "want"),
    [
        ("<p data-x=it's>I don't know</p>", "I don't know"),
        ('<p title="foo>Some text</p>', "Some text"),
        ("<p title='a > b' class=x>Some text</p>", "Some text"),
        ("<p title = \"it's\" data-y='say \"hi\"'>Some text</p>", "Some text"),
        ("<p class='search-results-discussion'>Some text</p>", "Some text"),
        ("<div class='share-price'>Some text</div>", "Some text"),
        ("<p class='legal-analysis'>Some text</p>", "Some text"),
        ("<p class=legal>Some text</p>", "Some text"),
        ("<section id='related-work'>Some text</section>", "Some text"),
        ("<![CDATA[abcdef", "abcdef"),
        ("<![CDATA[abcdef]]>", "abcdef"),
        ("<div class='ad-slot'>Buy</div><div id=cookieNotice>We use</div><ul class='share-buttons'><li>x</ul><div class='comment-list'>First!</div><p>Some text", "Some text"),
        ("<br/><img src=a/b><p/>Some<b/> text", "Some text"),
    ],
)
def test_attributes_and_names(inside, want):
    page = f"<body><nav><a href=/>Home</a></nav><article><h1>Head</h1>{inside}"
    assert extract(page) == f"Head\n{want}"


def test_all_articles_of_a_page():
    text = "Words of the text go on and on here. " * 6
    page = f"<body><article><p>{text}</p></article><div class=ad>Buy</div><article><p>{text}</p><article><p>{text}</p></article></article><article><a href=x>Teaser of another page</a></article></body>"
    assert extract(page).split("\n") == [text.strip()] * 3


def brute_density(x, share):
    """The composite density by its definition, each node from its whole subtree."""
    import math

    def walk(n, linked):
        for k in n.kids:
            if isinstance(k, str):
                yield ("c", len("".join(k.split())), linked)
            elif not k.noise:
                here = linked or k.tag == "a"
                yield ("t", 1, here)
                yield from walk(k, here)

    seen = list(walk(x, False))
    c, t = (sum(v for kind, v, _ in seen if kind == w) for w in "ct")
    lc, lt = (sum(v for kind, v, link in seen if kind == w and link) for w in "ct")
    if not c:
        return 0.0
    base = math.log(c / max(1, c - lc) * lc + share * c + math.e)
    return c / max(1, t) * max(0.0, math.log(c / max(1, lc) * max(1, t) / max(1, lt)) / base)


@st.composite
def trees(draw, depth=4):
    if depth == 0 or draw(st.booleans()):
        return draw(st.sampled_from(["word ", "several words of text ", "x", ""]))
    tag = draw(st.sampled_from(["div", "p", "a", "section", "b"]))
    return f"<{tag}>" + "".join(draw(st.lists(trees(depth=depth - 1), max_size=4))) + f"</{tag}>"


@given(st.lists(trees(), max_size=5))
def test_densities_and_the_core_against_their_definition(parts):
    root = tree("<body>" + "".join(parts) + "</body>")
    nodes = densities(root)
    body = next(x for x in nodes if x.tag == "body")
    for x in nodes:
        assert x.density == pytest.approx(brute_density(x, body.link_chars / body.chars if body.chars else 0.0))
        assert x.total == pytest.approx(sum(k.density for k in x.kids if not isinstance(k, str) and not k.noise))
    core = max(nodes, key=lambda x: x.total)
    (found,) = main_nodes(root)
    assert core is found or core in list(_below(found)) or found in list(_below(core))
    assert list(blocks(found)) == extract("<body>" + "".join(parts) + "</body>").split("\n") or not list(blocks(found))


def _below(x):
    for k in x.kids:
        if not isinstance(k, str):
            yield k
            yield from _below(k)


def test_repeated_rows_empty_tables_and_very_long_pages(spark):
    long = "<article>" + "<p>word</p>" * 50_000 + "</article>"
    rows = [(1, "u", "<p>x</p>", "n"), (1, "u", "<p>x</p>", "n"), (2, None, "", "n"), (3, "v", long, "n")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = sorted(((r.page_id, r.n_chars) for r in extract_pages(df).collect()))
    assert got == [(1, 1), (1, 1), (2, 0), (3, 50_000 * 5 - 1)]
    assert extract_pages(df.limit(0)).count() == 0
