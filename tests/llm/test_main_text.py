"""Main text: pages that tags alone cannot settle, densities against a plain recount, and
what happens without densities."""

import math

import pytest

from comove.llm import html_text
from comove.llm.html_text import main_text, measure, parse

PARA = "lorem ipsum dolor sit amet " * 8
BODY = f"<h1>Title here</h1><p>{PARA}</p><p>{PARA}</p><p>Short end.</p>"
WANT = " ".join(("Title here " + PARA * 2 + "Short end.").split())
MENU = "<ul>" + "".join(f"<li><a href=/{i}>menu item {i}</a></li>" for i in range(8)) + "</ul>"
PAGES = {
    "article": f"<nav>{MENU}</nav><article>{BODY}</article><footer>foot text (c) 2020 all rights reserved</footer>",
    "form around the page": f"<form action=x><nav>{MENU}</nav><article>{BODY}</article><footer>foot text</footer></form>",
    "form around plain boxes": f"<form id=page><div>{MENU}</div><div>{BODY}</div><div>(c) Example corp</div></form>",
    "layout class around": f"<div class='layout sidebar-right'><nav>{MENU}</nav><article>{BODY}</article><aside>side text that is long enough to matter a bit more</aside></div>",
    "layout class, no article": f"<div class='layout sidebar-right'><div>{MENU}</div><div>{BODY}</div><div class=sidebar>side text is here</div></div><div>(c) Example corp</div>",
    "menu and footer without class words": f"<div>{MENU}</div><div>{BODY}</div><div>Copyright Example corp</div>",
    "longer reader comments": f"<article>{BODY}</article><section id=comments><div class=comment><p>{PARA}</p></div>" + f"<p>{PARA}</p>" * 12 + "</section>",
    "main and article": f"<header><h1>Site</h1></header><main><article>{BODY}</article><div class=related>{MENU}</div></main>",
    "sections": f"<div id=wrap><div>{MENU}</div><div><h1>Title here</h1><section><p>{PARA}</p></section><section><p>{PARA}</p><p>Short end.</p></section></div><div>(c) 2020</div></div>",
    "title outside": f"<div>{MENU}</div><h1>Title here</h1><div><p>{PARA}</p><p>{PARA}</p><p>Short end.</p></div><div>Copyright</div>",
    "menu inside": f"<article><h1>Title here</h1>{MENU}<p>{PARA}</p><p>{PARA}</p><p>Short end.</p><form><label>Email</label>Subscribe now</form></article>",
    "main holds a menu only": f"<main>{MENU}</main><div>{BODY}</div>",
    "a paragraph that is one link": f"<article><h1>Title here</h1><p><a href=x>{PARA}</a></p><p>{PARA}</p><p>Short end.</p></article>",
    "lines in boxes": f"<div class=top>{MENU}</div><div id=c><div><h1>Title here</h1></div><div>{PARA}</div><div>{PARA}</div><div>Short end.</div></div><div class=foot>bye</div>",
    "table layout": f"<table><tr><td colspan=2>{MENU}</td></tr><tr><td>{MENU}</td><td>{BODY}</td></tr><tr><td>Copyright 2020</td></tr></table>",
    "notice": f"<div class='cookie-notice'><p>We use cookies to make this site better for everyone who visits it today.</p><button>OK</button></div><article>{BODY}</article>",
    "hidden box": f"<div style='display:none'><p>{PARA}</p></div><article>{BODY}</article>",
    "hidden body": f"<body style='visibility:hidden'><nav>{MENU}</nav><div>{BODY}</div></body>",
    "own header and footer": f"<header>Site top</header><article><header><h1>Title here</h1></header><p>{PARA}</p><p>{PARA}</p><p>Short end.</p><footer>By X</footer></article>",
    "comment as article": f"<article>{BODY}</article><article class=comment><p>{PARA}</p></article>",
}


@pytest.mark.parametrize("name", PAGES)
def test_pages(name):
    assert main_text(f"<html><head><title>x</title></head><body>{PAGES[name]}</body></html>") == WANT


def test_short_article_beside_long_boilerplate():
    foot = "A rather long footer that says many things " + "more words " * 30
    assert main_text(f"<nav>{MENU}</nav><article><h1>T</h1><p>Tiny.</p></article><footer>{foot}</footer>") == "T Tiny."
    assert main_text(f"<div class=nav>{MENU}</div><div><h1>T</h1><p>Tiny.</p></div><div class=footer>{foot}</div>") == "T Tiny."


def test_pages_of_boilerplate_only_are_empty():
    for page in ("<nav>a</nav>", "<footer>b</footer>", "<div class=cookie-notice><p>We use cookies.</p></div>", "<script>x</script>", "<aside><p>a</p><p>b</p></aside>", "   "):
        assert main_text(page) == "", page


def test_references_and_white_space():
    assert main_text("<p>a&amp;<b>b</b>&nbsp; c\n d&#33;</p><p>AT&lt;T</p>") == "a&b c d! AT<T"
    long = "<article><h1>T</h1>" + "".join(f"<p>word{i} and more</p>" for i in range(30_000)) + "</article>"
    assert len(main_text(long).split()) == 1 + 3 * 30_000


def _counts(node):
    """(characters, tags, characters in links, link tags) below a node, by recursion."""
    c = t = lc = lt = 0
    for item in node.items:
        if isinstance(item, str):
            n = sum(x not in " \n" for x in item)
            c, lc = c + n, lc + n * _in_link(node)
        elif not item.never:
            a = _counts(item)
            c, t, lc, lt = c + a[0], t + a[1] + 1, lc + a[2], lt + a[3] + (item.tag == "a")
    return c, t, lc, lt


def _in_link(node):
    while node is not None:
        if node.tag == "a":
            return True
        node = node.parent
    return False


def _density(c, t, lc, lt, share):
    if c == 0:
        return 0.0
    if lc == 0:
        return c / max(1, t) * (1 + math.log(c))
    base = math.log(c / max(1, c - lc) * lc + share * c + math.e)
    return c / max(1, t) * math.log(max(1, c / lc * max(1, t) / max(1, lt))) / max(1, math.log(max(math.e, base)))


@pytest.mark.parametrize("name", PAGES)
def test_densities_against_a_plain_recount(name):
    root = parse(PAGES[name])
    order = measure(root)
    share = _counts(root)[2] / max(1, _counts(root)[0])
    for node in order:
        want = _counts(node)
        assert (node.chars, node.tags, node.link_chars, node.link_tags) == want
        assert node.density == pytest.approx(node.prior * _density(*want, share))
        if not any(isinstance(x, str) and x.strip() or not isinstance(x, str) and x.tag in html_text.INLINE for x in node.items):
            assert node.total == pytest.approx(sum(x.density for x in node.items if not isinstance(x, str) and not x.never))


def test_without_densities_the_text_is_another(monkeypatch):
    """With every density zero, each page but those that have nothing to leave out changes."""
    real = measure

    def flat(root):
        order = real(root)
        for node in order:
            node.density = node.total = 0.0
        return order

    monkeypatch.setattr(html_text, "measure", flat)
    monkeypatch.setattr(html_text, "_composite", lambda *a: 0.0)
    same = [name for name in PAGES if main_text(f"<body>{PAGES[name]}</body>") == WANT]
    assert set(same) <= {"a paragraph that is one link"}
