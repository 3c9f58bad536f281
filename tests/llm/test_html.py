import random
from html.parser import HTMLParser

from graphlattice.llm import html_extraction as h
from graphlattice.llm.catalogue import op6_html_extraction


class ArticleText(HTMLParser):
    """Independent reading of the given pages: blocks of the article element."""

    BLOCKS = {"p", "h1", "h2", "div", "ul", "li", "br", "article"}

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.inside, self.parts = 0, []

    def handle_starttag(self, tag, attrs):
        self.inside += tag == "article"
        if tag in self.BLOCKS:
            self.parts.append(" ")

    def handle_endtag(self, tag):
        self.inside -= tag == "article"
        if tag in self.BLOCKS:
            self.parts.append(" ")

    def handle_data(self, data):
        if self.inside:
            self.parts.append(data)


def test_given_pages(spark):
    folder = "/root/testdata/sf0.001"
    pages = {r["page_id"]: r for r in spark.read.parquet(f"{folder}/pages.parquet").collect()}
    got = op6_html_extraction(spark, folder).collect()
    assert len(got) == len(pages)
    for r in got:
        reader = ArticleText()
        reader.feed(pages[r["page_id"]]["html"])
        reader.close()
        assert r["text"] == " ".join("".join(reader.parts).split())
        assert r["n_chars"] == len(r["text"]) and r["url"] == pages[r["page_id"]]["url"]


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>if (a < b) {{ x("</p><p>no") }}</script></head><body>
<header>Site</header><nav><ul><li>Home</ul></nav><div class="cookie-notice">We use cookies</div><div id="page"><div class="content">
<h1>{0}</h1><p>First &amp; <b>bo</b>ld {1}<br>line<p>Second&nbsp;{1} &lt;tag&gt;
<div class="share">Share this</div><form><input name=q><button>Go</button></form><!-- gone --><ul><li>one<li>two</ul></div>
<aside>side</aside><section class="comments"><p>reader says {0}</p></section></div><div class="advert">buy</div><footer>&copy; {1}</footer></body></html>"""


def test_wrapper_and_boilerplate():
    pages = [PAGE.format(f"Title {k}", f"words {k * 7} of page {k}") for k in range(6)]
    wrapper = h.induce(pages)
    assert wrapper["path"].startswith("html/body/div")
    for k, page in enumerate(pages):
        want = f"Title {k} First & bold words {k * 7} of page {k} line Second words {k * 7} of page {k} <tag> one two"
        assert h.extract(page, wrapper) == want
        assert h.extract(page) == want


def test_identical_and_broken_pages():
    page = "<html><body><nav>m</nav><article><h1>A</h1><p>same text</article><footer>f"
    assert h.induce([page, page]) == {}
    assert h.extract(page, {}) == "A same text"
    assert h.extract("<article><p>cut <b>off") == "cut off"
    assert h.extract("plain &eacute; text < 3") == "plain é text < 3"
    assert h.extract(None) == h.extract("") == h.extract("<script>x</script>") == ""
    deep = "<div>" * 3000 + "low" + "</div>" * 3000
    assert h.extract(deep) == "low"


def test_tree_matching_is_maximal():
    a, b = h.parse("<ul><li>1</li><p>x</p><li>2</li></ul>"), h.parse("<ul><li>1</li><li>2</li><li>3</li></ul>")
    assert len(h.match_trees(a, b)) == 4  # root, ul and two items
    assert [x.tag for x, _ in h.match_trees(a, b)][:2] == ["#root", "ul"]


def test_rows(spark):
    rows = [(1, "http://a.example/x", PAGE.format("A", "b")), (1, "http://a.example/x", PAGE.format("A", "b")), (2, None, None), (3, "::bad::", ""), (4, "http://a.example/y", PAGE.format("C", "d"))]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 AS text", "2 AS host")
    got = sorted(map(tuple, h.extract_pages(frame).collect()), key=repr)
    assert len(got) == 5 and got.count((2, None, "", 0)) == 1 and (3, "::bad::", "", 0) in got
    assert [g[2] for g in got if g[0] == 4] == ["C First & bold d line Second d <tag> one two"]
    assert sorted(map(tuple, h.extract_pages(frame, broadcast_hosts=0).collect()), key=repr) == got
    assert h.extract_pages(frame.limit(0)).count() == 0


STORY = """<html><body><div class="cards"><article class="card"><a href=x>teaser {0}</a></article></div><div class="story" id="s{0}"><h1>Title {0}</h1>{1}</div></body></html>"""


def test_varying_slots_decide_against_article_tags():
    body = lambda k: "".join(f"<p>paragraph {j} of story {k} with words of its own {k * j}</p>" for j in range(6))
    pages = [STORY.format(k, body(k)) for k in range(5)]
    wrapper = h.induce(pages)
    for k, page in enumerate(pages):
        want = " ".join([f"Title {k}", *[f"paragraph {j} of story {k} with words of its own {k * j}" for j in range(6)]])
        assert h.extract(page, wrapper) == want
    assert h.extract("<body><main><p>elsewhere</main>", wrapper) == "elsewhere"


def test_no_title_beside_the_body_is_lost():
    page = "<html><body><article><h1>Title {0}</h1><div>{1}</div></article><div>note {0}</div></body></html>"
    pages = [page.format(k, f"<p>words {k} " * 40) for k in range(4)]
    wrapper = h.induce(pages)
    assert all(h.extract(p, wrapper).startswith(f"Title {k} words {k}") for k, p in enumerate(pages))


def size_by_hand(a, b):
    """Nodes of the largest matching, by the plain recursion."""
    if a.tag != b.tag:
        return 0
    left, right = h.elements(a), h.elements(b)
    best = [[0] * (len(right) + 1) for _ in range(len(left) + 1)]
    for i, x in enumerate(left, 1):
        for j, y in enumerate(right, 1):
            best[i][j] = max(best[i - 1][j], best[i][j - 1], best[i - 1][j - 1] + size_by_hand(x, y))
    return 1 + best[-1][-1]


def test_matching_of_long_lists_is_maximal_and_in_order():
    rng = random.Random(3)

    def some(depth):
        return "".join(f"<{t}>{some(depth - 1) if depth else 'x'}</{t}>" for t in rng.choices(["div", "section", "b"], k=rng.randint(0, 5)))

    for _ in range(60):
        a, b = h.parse(some(2)), h.parse(some(2))
        pairs = h.match_trees(a, b)
        assert len(pairs) == size_by_hand(a, b)
        assert all(x.tag == y.tag and (x.parent is None or (x.parent, y.parent) in pairs) for x, y in pairs)
    a, b = (h.parse("<html><body><div><div><article>" + "<p>t</p>" * n + "<div>end</div>" + "<ul></ul>" * m + "</article></div></div></body></html>") for n, m in ((15, 3), (40, 30)))
    assert [x.tag for x, _ in h.match_trees(a, b)].count("div") == 3
    many = [h.parse("<ul>" + "<li><a>x</a></li>" * n + "</ul>") for n in (2000, 2500)]
    assert len(h.match_trees(*many)) == 2 + 2 * 2000


def test_template_after_a_varying_number_of_paragraphs_is_dropped():
    long = "all rights to this text are kept by its owner and no part of it may be copied " * 5
    page = "<html><body><article>{0}<div>Follow us</div><div>{1}</div></article></body></html>"
    for n in (2, 3, 6):  # pages of the host
        pages = [page.format("".join(f"<p>page {k} paragraph {j}</p>" for j in range(15 + 9 * k)), long) for k in range(n)]
        wrapper = h.induce(pages)
        for k, p in enumerate(pages):
            assert h.extract(p, wrapper) == " ".join(f"page {k} paragraph {j}" for j in range(15 + 9 * k))


def test_names_that_only_sound_like_asides_are_kept():
    page = """<html><body><article class="post"><h1>Report {0}</h1><p>lead {0}</p><div class="related-work"><p>earlier work {0}</p></div>
    <div class="share-prices"><p>prices rose {0}</p></div><section id="alert-systems"><p>sirens {0}</p></section><div class="searchlight"><p>beam {0}</p></div>
    <div class="share-buttons"><p>tweet {0}</p></div><div id="siteFooter"><p>imprint {0}</p></div><div class="comment-list"><p>reader {0}</p></div><div class="AD"><p>buy {0}</p></div></article></body></html>"""
    pages = [page.format(k) for k in range(5)]
    for wrapper in (h.induce(pages), None):
        for k, p in enumerate(pages):
            assert h.extract(p, wrapper) == f"Report {k} lead {k} earlier work {k} prices rose {k} sirens {k} beam {k}"


def test_deep_and_long_pages_take_time_in_proportion():
    import time

    deep = [f"<html><body><article><p>start {k}</p>" + "<div>" * 20_000 + f"low {k}" + "</div>" * 20_000 + "</article></body></html>" for k in range(3)]
    at = time.perf_counter()
    wrapper = h.induce(deep)
    assert [h.extract(p, wrapper) for p in deep] == [f"start {k} low {k}" for k in range(3)]
    assert [h.extract(p) for p in deep] == [f"start {k} low {k}" for k in range(3)]
    stray = "<div>" * 20_000 + "</span>" * 20_000 + "end"
    assert h.extract(stray) == "end"
    long = "<html><body><article>" + "<p>word word word</p>" * 100_000 + "</article></body></html>"
    assert len(h.extract(long)) == 100_000 * 15 - 1
    assert time.perf_counter() - at < 60


def test_pages_by_alignment_alone():
    """Pages without any telling tag or name: constant parts go, varying ones stay, whatever lies between."""
    rng = random.Random(6)
    top = "<div><div><span>Daily</span><span>Home</span><span>World</span></div></div>"
    end = "<div><span>All rights kept by the paper</span></div>"
    pages, want = [], []
    for k in range(6):
        blocks = [" ".join(rng.choice("alpha beta gamma delta".split()) for _ in range(rng.randint(5, 40))) + f" {k}.{j}" for j in range(rng.randint(3, 9))]
        pages.append(f"<html><body>{top}<div><div>" + "".join(f"<p>{b}</p>" for b in blocks) + f"</div></div>{end}</body></html>")
        want.append(" ".join(blocks))
    wrapper = h.induce(pages)
    assert [h.extract(p, wrapper) for p in pages] == want
    pairs = h.match_trees(h.parse(pages[0]), h.parse(pages[1]))
    assert len(pairs) == size_by_hand(h.parse(pages[0]), h.parse(pages[1]))
