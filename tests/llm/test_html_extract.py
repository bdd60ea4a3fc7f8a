import random
import re
import time
from collections import Counter

from sigmamatch.llm.html_extract import best, cut, extract, read_page

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
<header>Site head</header><nav><ul><li><a href="/a">Home</a></li></ul></nav><div class="ad">Buy &amp; win</div>
<div id="cookie-notice">We use cookies</div><div class="content-12"><h1>Title &amp; more</h1><p><b>First
 part<br><p>second <a href="x">link</a> word&nbsp;here<p>third &lt;3<form>name <input></form>
<aside>see also</aside><ul><li>one<li>two</ul></div><div class="comments"><p>Reader says hi</p></div><footer>&copy; x</footer>"""
WANT = "Title & more First part second link word here third <3 one two"


def test_one_page():
    found, nodes = read_page(PAGE)
    assert cut(found, nodes, None) == WANT
    assert cut(*read_page(PAGE), best(nodes).key) == WANT
    assert best(nodes).where() == "#>html>body>div.content-"


def test_what_stays_outside():
    lead = "<body><nav><a href=a>x</a></nav><div class=post><p>the lead</p><div class=text>" + "a long body " * 50 + "</div></div>"
    assert cut(*read_page(lead), None).startswith("the lead a long body")
    parts = "<body><div class=head2><a href=a>menu</a></div><div class=content>" + "long part " * 40 + "</div><div class=content>short part</div><div class=content><a href=b>teaser of another</a></div>"
    found, nodes = read_page(parts)
    path = next(n for n in nodes if n.label == "div.content").key
    text = cut(found, nodes, path)
    assert text.endswith("long part short part") and "teaser" not in text


def test_odd_markup():
    for page, want in [("", ""), ("plain  text", "plain text"), ("<p>a<!-- x > y --><p title='a>b'>b</p", "a b"), ("<", "<"), ("a < b", "a < b")]:
        text = cut(*read_page(page), None)
        assert re.sub(r"</p$", "", text).strip() == want


def test_deep_and_long_pages(spark):
    n = 100_000
    rows = [
        (0, "http://h/0", "<article>x</article>" + "<div>" * n + "deep"), (1, "http://h/1", "<article>" + "<div><p>a" * n),
        (2, "http://h/2", "<div>" * n + "</span>" * n + "<p>end" * 1000), (3, "http://h/3", "<ul><li>" * n + "<div>y</div>" * 1000),
        (4, "http://h/4", "<article><p>" + "word " * 400_000),
    ]
    began = time.time()
    out = {r.page_id: r for r in extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert out[1].n_chars == 2 * n - 1 and out[2].text == " ".join(["end"] * 1000) and out[4].n_chars == 5 * 400_000 - 1
    assert time.time() - began < 120


def made_page(rng: random.Random, layout: int, host: int) -> tuple[str, str]:
    """A page and its main text; the layout is the host's."""
    vocab = ["river", "stone", "caf&eacute;", "light", "over", "the", "a", "of", "wind &amp; rain", "house", "1 &lt; 2"]
    plain = {"caf&eacute;": "café", "wind &amp; rain": "wind & rain", "1 &lt; 2": "1 < 2"}
    said: list[str] = []

    def words(n: int, main: bool = False) -> str:
        out = [rng.choice(vocab) for _ in range(n)]
        if main:
            said.append(" ".join(plain.get(w, w) for w in out))
        return " ".join(out)

    def par(main: bool = True) -> str:
        k = rng.randrange(3)
        n = rng.randint(3, 60)
        return f"<p>{words(n, main)}</p>" if k else f"<p>{words(n, main)}"

    nav = "<nav>" + "".join(f"<a href='/{i}'>{words(2)}</a> " for i in range(rng.randint(2, 9))) + "</nav>"
    head = rng.choice(["<header>" + words(4) + "</header>", f"<div class='masthead'>{words(3)}</div>", ""]) + nav
    extra = [f"<div class='ad ad-{rng.randrange(9)}'>{words(8)}</div>", f"<aside>{words(20)}</aside>", "<div id='cookie-consent'>" + words(9) + "</div>", f"<div class='sidebar'><ul><li><a href=x>{words(5)}</a></ul></div>", "<form>" + words(3) + "<input></form>"]
    tail = rng.choice(["", "<div class='comments'>" + par(False) * 4 + "</div>", "<section class='related'>" + f"<a href=y>{words(4)}</a>" * 3 + "</section>"]) + f"<footer>{words(6)}</footer>"
    title = f"<h1>{words(4, True)}</h1>"
    body = "".join(par() for _ in range(rng.randint(1, 12)))
    main = [
        lambda: f"<article>{title}{body}</article>",
        lambda: f"<div class='wrap'><div class='post-body post{rng.randrange(99)}'>{title}{body}</div></div>",
        lambda: f"<main><div class='c{host}'>{title}{body}{rng.choice(extra)}</div></main>",
        lambda: f"<table><tr><td class='left'><a href=q>{words(3)}</a></td><td class='entry'>{title}{body}</td></tr></table>",
        lambda: f"<div id='x'><div class='story'>{title}<div class='text'>{body}</div></div></div>",
    ][layout]()
    return "<html><head><title>t</title></head><body>" + head + rng.choice(extra) + main + rng.choice(extra) + tail + "</body></html>", " ".join(said)


def test_recall_and_precision_on_made_pages(spark):
    rng, rows, want = random.Random(8), [], {}
    for i in range(600):
        host = i % 20
        page, want[i] = made_page(rng, host % 5, host)
        rows.append((i, f"https://h{host}.example/{i}", page))
    got = {r.page_id: r.text for r in extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    both = right = kept = exact = 0
    for i, text in want.items():
        a, b = Counter(text.split()), Counter(got[i].split())
        both, right, kept, exact = both + (a & b).total(), right + a.total(), kept + b.total(), exact + (text == got[i])
    assert both / right >= 0.99 and both / kept >= 0.99 and exact >= 0.95 * len(want), (both / right, both / kept, exact / len(want))


def test_paths_by_host(spark):
    rows = [(i, "http://Host.example/%d" % i, PAGE) for i in range(5)]
    # here a marked listing beats the article, but the host's pages agree on another path
    odd = PAGE.replace('<div class="content-12">', '<div class="story">' + "filler text " * 40 + '</div><div class="content-7">')
    rows += [(9, "https://host.example/9", odd), (10, None, None), (11, "x", ""), (12, "http://other.example", "<body><p>alone"), (0, "http://Host.example/0", PAGE), (None, "http://Host.example/n", PAGE)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as text", "2 as host", "3 as path", "4 as shown", "5 as votes", "6 as n_chars")
    rows = extract(df).collect()
    out = {r.page_id: (r.text, r.n_chars) for r in rows}
    assert len(rows) == 11 and sum(r.page_id == 0 for r in rows) == 2 and out[None][0] == WANT
    assert out[0] == (WANT, len(WANT)) and out[9][0] == WANT
    assert out[10] == ("", 0) and out[11] == ("", 0) and out[12][0] == "alone"
    assert extract(df.limit(0)).count() == 0
