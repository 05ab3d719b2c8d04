"""Main text of pages: hand-made layouts, odd markup, and the given pages against their article elements."""

import re
from html import escape, unescape
from math import e, log

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from linkveil.llm import htmltext
from linkveil.llm.htmltext import extract, main_text

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var x="<p>no</p>";</script></head><body>
<header><a href="/">Site</a> Tagline of the site</header><nav><ul><li><a href="/a">One</a><li><a href="/b">Two</a></ul></nav>
<div class="cookie-notice">We use cookies. Accept?</div><aside><p>Related reading</p></aside><div id="ad-1" class="ad">Buy now</div>
{body}
<section id="comments"><p>First! I disagree with everything that was written here, at some length.</p></section>
<form><p>Subscribe</p><input type="text"></form><footer>&copy; 2024 &middot; Imprint</footer></body></html>"""

ARTICLE = "<h1>A  title &amp; more</h1><p>First <b>bold</b> and <a href='x'>linked</a>\n  text.</p><p>Second &lt;para&gt;<br>after a break.<ul><li>item one<li>item two</ul><!-- no --><table><tr><td>cell</table>"
TEXT = "A title & more\nFirst bold and linked text.\nSecond <para> after a break.\nitem one\nitem two\ncell"


@pytest.mark.parametrize("body", ["<article>{}</article>", "<main><article>{}</article></main>", "<div class='content'><div>{}</div></div>", "<div id=main>{}</div>"])
def test_layouts(body):
    assert main_text(PAGE.format(body=body.format(ARTICLE))) == TEXT


def test_short_article_beside_long_noise():
    page = PAGE.format(body="<article><h1>Short.</h1><p><b>Only this.<br></article>").replace("Imprint", "Imprint " * 200)
    assert main_text(page) == "Short.\nOnly this."


@pytest.mark.parametrize(
    ("html", "text"),
    [
        (None, ""),
        ("", ""),
        ("   ", ""),
        ("plain words", "plain words"),
        ("<p>unclosed <b>tags", "unclosed tags"),
        ("<body><p>a</p><p>b</p>", "a\nb"),
        ("<div><p>x</i></p></span></div>", "x"),
        ("<p>1 < 2 & 3</p>", "1 < 2 & 3"),
        ("<script>only code</script>", ""),
        ("<p>" + "&nbsp;" * 3 + "</p>", ""),
        ("<p>&#233;&#xE9;&eacute;</p>", "ééé"),
        ("<p title='a>b'>t</p>", "t"),
        ("<p>İ<script>x</script>y</p>", "İy"),
        ("<html><head><title>t</title><meta x><p>no end of the head</p>", "no end of the head"),
        ("<html><head><title>t</title>gone</head><p>kept</p>", "kept"),
    ],
)
def test_odd_markup(html, text):
    assert main_text(html) == text


def para(n, mark):
    return (mark + " " + "some words of a text " * 100)[:n]


def lost(html, marks):
    got = main_text(html)
    return [m for m in marks if f"{m} " not in got]


@pytest.mark.parametrize("outer", ["<article>{}</article>", "<main><div>{}</div></main>", "<div class='content'>{}</div>", "{}"])
def test_text_outside_the_densest_container(outer):
    ps = lambda first, n: "".join(f"<p>{para(300, f'm{i}x')}</p>" for i in range(first, first + n))
    page = f"<h1>{para(40, 'headx')}</h1><p>{para(250, 'leadx')}</p><div>{ps(0, 10)}</div><p>{para(350, 'closex')}</p>"
    marks = ["headx", "leadx", "closex", *(f"m{i}x" for i in range(10))]
    assert lost("<html><body>" + outer.format(page) + "</body></html>", marks) == []
    sections, at = "", 0
    for n in (6, 3, 3, 1):
        sections += f"<section><h2>{para(40, f'h{at}x')}</h2>{ps(at, n)}</section>"
        at += n
    marks = [f"m{i}x" for i in range(13)] + [f"h{i}x" for i in (0, 6, 9, 12)]
    assert lost("<html><body>" + outer.format(sections) + "</body></html>", marks) == []


def test_links_in_an_article_outside_the_densest_container_go():
    page = "<article><ul><li><a href=x>Elsewhere</a></li></ul><p>" + para(90, "leadx") + "</p><div>" + f"<p>{para(300, 'mx')}</p>" * 10 + "</div></article>"
    assert "Elsewhere" not in main_text(page) and "leadx" in main_text(page)


@pytest.mark.parametrize("page", ["<body>{}</body>", "{}", "<html><body>{}"])
def test_text_directly_in_the_body(page):
    inner = para(400, "introx") + "<br>more <i>text</i><div>" + f"<p>{para(300, 'mx')}</p>" * 10 + "</div>closing text<div><a href=a>Home</a></div><a href=b>Next page</a>"
    got = main_text(page.format(inner))
    assert lost(page.format(inner), ["introx", "more"]) == [] and "more text" in got and got.endswith("\nclosing text")


def test_very_deep_and_very_long():
    assert main_text("<div>" * 5000 + "deep" + "</div>" * 5000) == "deep"
    assert main_text("<div><p>some words</p>" * 20000).count("\n") == 19999
    assert main_text("<div>x" * 20000 + "</foo></b>" * 20000).count("\n") == 19999
    assert main_text("<article>" + "<p>word</p>" * 30000 + "</article>").count("\n") == 29999


def article(html):
    """The blocks of the one article of a given page, by plain means."""
    inner = html[html.index("<article>") + 9 : html.index("</article>")]
    parts = re.split(r"</?(?:p|h1)>", inner)
    return "\n".join(x for x in (" ".join(unescape(re.sub(r"<[^>]*>", " ", p)).split()) for p in parts) if x)


def test_given_pages(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r["page_id"]: r["text"] for r in extract(pages).collect()}
    for r in pages.collect():
        assert got[r["page_id"]] == article(r["html"])


def without_names(html):
    return re.sub(r"""\s(?:class|id|role)=(?:"[^"]*"|'[^']*'|[^\s>]+)""", "", html)


def without_elements(html):
    return re.sub(r"<(/?)(?:nav|article|footer|header|aside|main|section|form)\b", r"<\1div", html)


def whole(html):
    """All text of the body: what is left when nothing is decided."""
    runs = htmltext.measure(htmltext.parse(html))[1]
    return "\n".join(" ".join("".join(r.texts).split()) for r in runs)


def test_density_decides_without_names(spark):
    """Without class, id and role nearly all given pages keep their text, and most do without telling elements; the whole body is never it."""
    pages = [r["html"] for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()]
    wanted = [article(x) for x in pages]
    same = lambda change: sum(main_text(change(x)) == w for x, w in zip(pages, wanted, strict=True)) / len(pages)
    assert same(without_names) >= 0.99
    assert same(lambda x: without_elements(without_names(x))) >= 0.85
    assert not any(whole(x) == w or whole(without_names(x)) == w for x, w in zip(pages, wanted, strict=True))


@pytest.mark.parametrize("outer", ["<div>{}</div>", "<div><div>{}</div></div>"])
def test_layout_without_any_name(outer):
    ps = "".join(f"<p>{para(300, f'm{i}x')}</p>" for i in range(6))
    menu = "<div>" + "".join(f"<div><a href=/{i}>Link number {i}</a></div>" for i in range(12)) + "</div>"
    advert, legal = "<div>Buy this now, only today and only here.</div>", "<div>All rights are with the house.</div>"
    got = main_text(f"<body>{menu}{advert}" + outer.format(f"<h1>{para(40, 'headx')}</h1>{ps}<p>Short end.</p>") + f"{advert}{legal}{menu}</body>")
    assert got.startswith("headx") and got.endswith("\nShort end.") and got.count("\n") == 7


def test_a_telling_name_around_everything_drops_nothing():
    page = "<body><div class='sidebar-left menu'><article><div class='entry-header'><h1>Headline</h1></div>" + f"<p>{para(300, 'mx')}</p>" * 4 + "</article></div></body>"
    assert main_text(page).startswith("Headline\nmx") and main_text(page).count("mx") == 4


@pytest.mark.parametrize("head", ["<header><h1>Headline here</h1></header>", "<div class='entry-header'><h1>Headline here</h1></div>", "<div class='header'><h1>Headline here</h1></div>"])
def test_headings_inside_an_article_stay(head):
    page = f"<body><header><h1>Site name</h1></header><article>{head}" + f"<p>{para(200, 'mx')}</p>" * 3 + "<footer>Filed under things</footer><div class='share'>Send this to friends</div></article></body>"
    got = main_text(page)
    assert got.startswith("Headline here\nmx") and got.count("\n") == 3


# A second implementation, on trees instead of markup: a node is (name, class, parts), a part is a node, a text or ("a", text).


def plain_main(tree):
    nodes, up = [], {}

    def walk(n, above):
        nodes.append(n)
        up[id(n)] = above
        for x in n[2]:
            if isinstance(x, list):
                walk(x, n)

    walk(tree, None)
    kids = lambda n: [x for x in n[2] if isinstance(x, list)]
    over = lambda n: [] if n is None else [n, *over(up[id(n)])]
    under = lambda n: [n] + [y for x in kids(n) for y in under(x)]

    def weight(n):
        w = 1.0
        for x in over(n):
            within = any(y[0] in ("article", "main") for y in over(up[id(x)]))
            bad = x[0] in ("nav", "footer", "aside", "form") or x[1] in ("ad", "menu", "comments") and x[0] not in ("article", "main") or x[0] == "header" and not within
            w *= 0.001 if bad else 1.0
        return w

    def runs(n):
        out, now = [], []
        for x in [*n[2], None]:
            if x is None or isinstance(x, list):
                if any((y if isinstance(y, str) else y[1]).strip() for y in now):
                    out.append((n, now))
                now = []
                out += runs(x) if x is not None else []
            else:
                now.append(x)
        return out

    size = lambda t: len(re.sub(r"\s", "", t))
    text = lambda parts: "".join(x if isinstance(x, str) else x[1] for x in parts)
    linked = lambda parts: sum(size(x[1]) for x in parts if isinstance(x, tuple))
    count = lambda parts: sum(isinstance(x, tuple) and not (i and isinstance(parts[i - 1], tuple)) for i, x in enumerate(parts))

    def formula(c, t, lc, lt):
        all_links = sum(linked(p) for _, p in runs(tree))
        share = all_links / max(1, sum(size(text(p)) for _, p in runs(tree)))
        top = 1 + log(max(1.0, c / max(1, lc) * max(1, t) / max(1, lt)))
        return c / max(1, t) * top / (1 + log(log(c / max(1, c - lc) * lc + share * c + e)))

    of_run = lambda r: weight(r[0]) * formula(size(text(r[1])), 1, linked(r[1]), count(r[1]))

    def of_node(n):
        own = runs(n)
        c = sum(size(text(p)) for _, p in own)
        return weight(n) * formula(c, len(under(n)) - 1, sum(linked(p) for _, p in own), sum(count(p) for _, p in own)) if c else 0.0

    total = lambda n: sum(of_run(r) for r in runs(n) if r[0] is n) + sum(of_node(x) for x in kids(n))

    def levels(n):  # breadth first, as ties go to the outermost
        out = [n]
        for x in out:
            out += kids(x)
        return out

    best = lambda n: max(levels(n), key=lambda x: total(x) * (2 if x[0] in ("article", "main") else 1))
    core = best(tree)
    while core[0] not in ("article", "main"):
        below = [b for b in (best(c) for c in kids(core) if kids(c)) if kids(b) and total(b) >= 0.8 * total(core)]
        if not below:
            break
        core = max(below, key=total)

    def mean(n):
        found = [(size(text(r[1])) * weight(r[0]), of_run(r)) for r in runs(n)]
        return sum(c * d for c, d in found) / sum(c for c, _ in found) if found else 0.0

    limit = min(map(mean, over(core))) / 2
    scope = ([x for x in over(core) if x[0] in ("article", "main")] or [None])[-1]
    inside = lambda n, top: any(x is top for x in over(n))
    verdicts = []
    for r in runs(tree):
        node, links, dense = r[0], linked(r[1]) * 3 > size(text(r[1])) * 2, of_run(r)
        if inside(node, core):
            ok = (weight(node) >= weight(core) or dense >= limit) and not (links and core is tree)
        elif links:
            ok = False
        elif scope and inside(node, scope):
            ok = weight(node) >= weight(scope) or dense >= limit
        elif scope:
            ok = dense / 8 >= limit
        else:
            ok = dense >= limit or any(x is node for x in over(core)) or (None if node[0] == "h2" and weight(node) >= weight(core) else False)
        verdicts.append([r, ok])
    for at in reversed(range(len(verdicts))):
        if verdicts[at][1] is None:
            verdicts[at][1] = at + 1 < len(verdicts) and verdicts[at + 1][1] and verdicts[at + 1][0][0][0] != "h2"
    return "\n".join(" ".join(text(r[1]).split()) for r, ok in verdicts if ok)


def markup(tree):
    name, names, parts = tree
    inner = "".join(markup(x) if isinstance(x, list) else escape(x) if isinstance(x, str) else f"<a href='#'>{escape(x[1])}</a>" for x in parts)
    return f"<{name}" + (f' class="{names}"' if names else "") + f">{inner}</{name}>"


words = st.integers(1, 60).map(lambda n: "some & words " * n)
leaf = st.one_of(words, words.map(lambda t: ("a", t[:20])))
element = lambda parts: st.tuples(st.sampled_from("div div section article main nav footer header aside h2".split()), st.sampled_from(["", "", "", "ad", "menu", "comments", "post"]), parts).map(list)
paragraph = st.lists(leaf, max_size=3).map(lambda x: ["div", "", x])
trees = st.lists(st.recursive(st.one_of(leaf, paragraph), lambda inner: element(st.lists(inner, max_size=5)), max_leaves=25), min_size=1, max_size=5).map(lambda x: ["body", "", x])


@given(trees)
@settings(max_examples=600, deadline=None, derandomize=True)
def test_against_plain(tree):
    assert main_text(markup(tree)) == plain_main(tree)


def test_edge_rows(spark):
    rows = [(1, None, None, "x"), (1, None, None, "x"), (None, "u", "<p>t</p>", None), (2, "v", "", ""), (2, "v", "", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = sorted((tuple(r) for r in extract(df).collect()), key=str)
    assert got == sorted([(1, None, ""), (1, None, ""), (None, "u", "t"), (2, "v", ""), (2, "v", "")], key=str)
    assert extract(df.limit(0)).count() == 0 and extract(df.limit(0)).columns == ["page_id", "url", "text"]
