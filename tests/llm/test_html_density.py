"""The choice of the main text by densities, against a recursive reading of the definition."""

import math

import pytest

from seqshield.llm import html_extract as H

SOUP = (
    "<body><div>" + "".join(f"<a href={i}>Section {i}</a>" for i in range(8)) + "</div><div><div><p>The first paragraph says a lot about the thing, at length.</p>"
    "<p>The second goes on.</p><ul><li><a href=q>one more to read</a></li><li><a href=q>two more to read</a></li></ul></div></div><div><a href=9>Imprint</a> <a href=8>Privacy</a></div></body>"
)
ARTICLE = "The first paragraph says a lot about the thing, at length. The second goes on."


def parts(n):
    return [c for c in n.children if isinstance(c, H.Node) and not c.furniture and c.tag not in H.RAW]


def chars(n):
    return sum(len("".join(c.split())) for c in n.children if isinstance(c, str)) + sum(map(chars, parts(n)))


def tags(n):
    return sum(1 + tags(c) for c in parts(n))


def link_chars(n):
    return chars(n) if n.tag == "a" else sum(map(link_chars, parts(n)))


def link_tags(n):
    return tags(n) if n.tag == "a" else sum((c.tag == "a") + link_tags(c) for c in parts(n))


def density(n, body):
    c, t, lc, lt = chars(n), max(1, tags(n)), link_chars(n), max(1, link_tags(n))
    if not c:
        return 0.0
    base = math.log(c / max(1, c - lc) * lc + link_chars(body) / max(1, chars(body)) * c + math.e)
    x = c / max(1, lc) * t / lt
    return c / t * (math.log(x, base) if x > 1 and base > 1 else math.log(max(x, 1)))


def density_sum(n, body):
    own = [c for c in n.children if isinstance(c, H.Node)]
    if not own:
        return density(n, body) if any(isinstance(c, str) and c.strip() for c in n.children) else 0.0
    return sum(density(c, body) for c in own if not c.furniture)


def test_densities_of_every_node_of_every_page(spark, data):
    pages = [r.html for r in spark.read.parquet(f"{data}/pages.parquet").collect()] + [SOUP]
    assert len(pages) > 20
    for page in pages:
        nodes, body = H.measure(H.parse(page))
        open_ = [n for n in nodes if not n.hidden]
        for n in open_:
            assert n.density == pytest.approx(density(n, body)) and n.sum == pytest.approx(density_sum(n, body))
        good = [n for n in open_ if chars(n)]
        if good:
            most = max(density_sum(n, body) for n in good)
            best = max((n for n in good if density_sum(n, body) >= H.TIE * most - 1e-9), key=lambda n: (n.tag in ("article", "main"), density_sum(n, body), chars(n)))
            around = [n for n in H._path(best) if n.tag in ("article", "main")]
            assert H._top(nodes, body) is (around or [best])[0]


def test_density_decides_where_nothing_is_marked(monkeypatch):
    assert H.main_text(SOUP) == ARTICLE
    monkeypatch.setattr(H, "density", lambda *a: 1.0)
    assert H.main_text(SOUP) != ARTICLE


@pytest.mark.parametrize("page", [
    "<div class='layout with-sidebar'><nav><a href=x>menu</a></nav><article><p>%s</p></article><aside>side</aside></div>",
    "<div class='post no-comments'><p>%s</p></div><div class=comments><p>" + "Much longer than the article. " * 20 + "</p></div>",
    "<form id=aspnetForm><div class=menu><a href=a>x</a><a href=b>y</a></div><div id=content><p>%s</p></div><div class=footer>foot</div></form>",
    "<div class='content-sidebar-wrap'><main><p>%s</p></main><div class='sidebar'>side text</div></div><div class='footer'>only</div>",
    "<div class='widget'><article><p>%s</p></article></div><div class='ad-banner'>buy now</div>",
    "<div class='page-header-fixed'><div class='main-nav'><a href=a>x</a></div><div><p>%s</p></div></div>",
    "<svg class=icon /><div><p>%s</p></div><div style='display: none'>" + "hidden words " * 40 + "</div>",
    "<nav><a href=x>menu</a></nav><div class='page has-notice'><div class='cookie-notice'>We use cookies.</div><article><header><a href=h>Home</a></header><p>%s</p><div class=ad>buy</div></article></div>",
])
def test_wrappers_are_not_furniture(page):
    assert H.main_text("<html><body>" + page % ARTICLE + "</body></html>") == ARTICLE


def test_pages_without_main_text():
    for page in ("<body><nav><a href=x>menu</a></nav><footer>copy</footer></body>", "<body><div class=footer>copy right</div></body>", "<body><form><input></form></body>"):
        assert H.main_text(page) == ""
