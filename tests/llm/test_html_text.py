"""Hostile pages, and the order of words against an independent walker."""

import random
import time
from html.parser import HTMLParser

import pytest

from ccengine.llm.html_text import page_text

VOID = {"br", "hr", "img", "wbr", "meta", "link", "input"}


class Walker(HTMLParser):
    """Words of what isn't hidden, by the standard library's reading of a page."""

    def __init__(self):
        super().__init__()
        self.open, self.words = [], []

    def handle_starttag(self, tag, attrs):
        if tag not in VOID:
            a = dict(attrs)
            self.open.append((tag, tag in ("script", "style", "template", "noscript") or "hidden" in a or "none" in (a.get("style") or "")))

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)  # the slash closes nothing in HTML

    def handle_endtag(self, tag):
        if tag not in VOID and any(t == tag for t, _ in self.open):
            while self.open.pop()[0] != tag:
                pass

    def handle_data(self, data):
        if not any(gone for _, gone in self.open):
            self.words += data.split()


def some_page(rng, budget=60):
    count = iter(range(10**6))
    word = lambda: f"w{next(count)}{rng.choice(['', '&amp;', '&#65;', '&eacute;', chr(34), chr(39)])}"
    attr = lambda: rng.choice(["", " class=x", " title=it's", " data-a='>'", ' data-b="<p>"', " hidden", " style='display:none'", " a=b/", " x = y", " =z", " aria-hidden=true", " colspan=²", " /"])

    def inline(depth):
        t = rng.choice(["b", "i", "span", "a", "em", "code", "sub"])
        return f"<{t}{attr()}>{word()} {inline(depth - 1) if depth and rng.random() < 0.5 else ''}{word()}</{t}> "

    def block(depth):
        t = rng.choice(["div", "section", "p", "h2", "ul", "ol", "table", "blockquote", "article", "pre", "script", "template", "!--", "br", "dl"])
        inner = lambda: "".join(block(depth - 1) if depth and rng.random() < 0.6 else inline(2) for _ in range(rng.randrange(1, 4)))
        if t == "!--":
            return f"<!-- {word()} <p> {rng.choice(['', '--!', '- -'])}-->"
        if t == "script":
            return f"<script{attr()}>var a = '<p>{word()}';</script>"
        if t == "br":
            return "<br>" + word() + " "
        if t in ("p", "h2"):
            return f"<{t}{attr()}>{inline(2)}{word()}</{t}>"
        if t in ("ul", "ol"):
            return f"<{t}>" + "".join(f"<li{attr()}>{inner()}</li>" for _ in range(rng.randrange(1, 4))) + f"</{t}>"
        if t == "dl":
            return "<dl>" + "".join(f"<dt>{word()}</dt><dd>{inner()}</dd>" for _ in range(2)) + "</dl>"
        if t == "table":
            return "<table>" + "".join("<tr>" + "".join(f"<td{rng.choice(['', ' colspan=2', ' rowspan=2', ' colspan=0', ' rowspan=x'])}>{inline(1)}</td>" for _ in range(rng.randrange(1, 4))) + "</tr>" for _ in range(rng.randrange(1, 4))) + "</table>"
        return f"<{t}{attr()}>{inner()}</{t}>"

    return "".join(block(3) for _ in range(rng.randrange(1, 6)))


def words_of(text):
    """Words without the marks of lists and quotes."""
    return [w for w in text.replace("\n", " ").split() if "w" in w]


def test_every_visible_word_once_and_in_order():
    rng = random.Random(8)
    for _ in range(400):
        page = some_page(rng)
        walker = Walker()
        walker.feed(page)
        walker.close()
        assert words_of(page_text(page)) == [w for w in walker.words if "w" in w], page


@pytest.mark.parametrize("page,text", [
    ("<p title=it's>Hello world</p><p>don't go</p>", "Hello world\n\ndon't go"), ("<table><tr><td colspan='²'>a<td>b</table>", "a  b"), ("<table><tr><td colspan=" + "9" * 5000 + ">a<td>b<tr><td>c<td>d</table>", "a     b\nc  d"),
    ("<table><tr><td rowspan=2>a<td>b<tr><td>c</table>", "a  b\n   c"), ("<table><tr><td>a<td rowspan=0>b<tr><td>c<td>d</table>", "a  b\nc     d"), ("<table><tr><td colspan=2>wide title here<td>z<tr><td>a<td>b<td>c</table>", "wide title here  z\na  b             c"),
    ("<p aria-hidden=true>yes", "yes"), ("&#" + "0" * 5000 + "65; &#" + "9" * 6000 + ";", "A \ufffd"), ("<!-->a<!--->b<!-- c --!>d", "abd"), ("<a/b=c>k</a><a b=c/>l", "kl"), ("x<a b='c", "x"), ("a <3 b <", "a <3 b <"), ("<ol start=-" + "1" * 5000 + "><li value=²>x</ol>", "1. x"), ("<br/>a<div hidden=until-found>no</div><p style='color:red; DISPLAY : none'>no", "a"),
])
def test_odd_pages(page, text):
    assert page_text(page) == text


@pytest.mark.parametrize("tags", "div blockquote dl><dd ul><li table><tr><td span p b a svg><foreignobject math><mi svg><text select pre center form section button li dd td tr table table><tbody".split())
def test_deep_pages(tags):
    began = time.time()
    assert page_text(f"<{tags}>" * 100_000 + "deep").endswith("deep") and page_text((f"<{tags}>w " * 300 + f"</{tags.split('>')[0]}>" * 300) * 20).count("w") == 6000
    assert time.time() - began < 60


@pytest.mark.parametrize("piece", ["<a ", "<a b", "<a '", '<a b="', "<!--", "<!", "</", "<", "&", "<!---->", "<script>", "&#1", "<p>w", "<td>w", "<table><tr><td>a<td>b</table>"])
def test_long_pages(piece):
    began = time.time()
    page_text(piece * (1_000_000 // len(piece)))
    assert time.time() - began < 40


def test_alignment_is_bounded():
    page = "<table><tr><td>" + "x" * 100_000 + "<td>y" + "<tr><td><td>c" * 20_000 + "</table>"
    assert len(page_text(page)) < 40 * len(page)
    assert page_text("<table><tr>" + "".join(f"<td rowspan={2000 - i}>a" for i in range(800)) + "<tr><td>b" * 900).count("b") == 900
