"""The extractor on layouts that its labelled pages don't have."""

import re
import time

import pytest
from graphkeep.llm import html_main
from graphkeep.llm.html_labels import layouts

NAV = '<nav><a href="/">Home</a> <a href="/n">News</a> <a href="/c">Contact</a></nav>'
LINKS = "<ul><li><a href='/a'>One more</a></li><li><a href='/b'>Two more</a></li><li><a href='/c'>All of them</a></li></ul>"
TITLE = "The bridge is open again"
ONE = "After three years of work the old bridge over the river was opened again on Saturday, and hundreds of people walked across it."
TWO = "The mayor thanked the workers. Cars may use it from next week, while heavy lorries will have to take the northern road until autumn."
FOOT = "<footer><p>All rights reserved</p></footer>"
BODY = f"<h1>{TITLE}</h1><p>{ONE}</p><p>{TWO}</p>"
WHOLE = f"{TITLE} {ONE} {TWO}"

PAGES = {
    "no wrapper": NAV + BODY + FOOT,
    "div": f"{NAV}<div>{BODY}</div>{FOOT}",
    "nested div": f"{NAV}<div><div><div>{BODY}</div></div></div>{FOOT}",
    "story": f'{NAV}<div class="story">{BODY}</div>{FOOT}',
    "entry": f'{NAV}<div class="entry">{BODY}</div>{FOOT}',
    "article name": f'{NAV}<div class="article">{BODY}</div>{FOOT}',
    "id text": f'{NAV}<div id="text">{BODY}</div>{FOOT}',
    "unknown name": f'{NAV}<div class="zq-kk">{BODY}</div>{FOOT}',
    "article": f"{NAV}<article>{BODY}</article>{FOOT}",
    "main": f"{NAV}<main>{BODY}</main>{FOOT}",
    "role": f'{NAV}<div role="main">{BODY}</div>{FOOT}',
    "section": f"{NAV}<section>{BODY}</section>{FOOT}",
    "layout table": f"<table><tr><td>{LINKS}</td><td>{BODY}</td></tr></table>",
    "unnamed menu": f"{LINKS}<div>{BODY}</div>{LINKS}",
    "foreign names": f'<div class="kopfzeile"><a href="/">Start</a> <a href="/x">Themen</a></div><div class="inhalt">{BODY}</div><div class="fusszeile"><a href="/i">Impressum</a></div>',
    "comments": f'{NAV}<div class="c1">{BODY}</div><div id="comments"><h3>Comments</h3><p>At last it is done!</p><p>Too late, if you ask me.</p></div>{FOOT}',
    "advert between": f'{NAV}<div><h1>{TITLE}</h1><p>{ONE}</p><div class="advert"><p>Buy new shoes for spring now.</p></div><p>{TWO}</p></div>{FOOT}',
    "aside between": f"{NAV}<div><h1>{TITLE}</h1><p>{ONE}</p><aside><p>Read all about bridges.</p></aside><p>{TWO}</p></div>{FOOT}",
    "cookies first": f'<div class="cookie-consent"><p>We use cookies to make this site better for you.</p><a href="#">Accept</a></div>{NAV}<div>{BODY}</div>{FOOT}',
    "site title": f'<header><h2>The Valley Post</h2></header>{NAV}<div class="wide">{BODY}</div>{FOOT}',
    "sidebar": f'{NAV}<div class="left">{BODY}</div><div class="sidebar"><h3>Most read</h3>{LINKS}</div>{FOOT}',
    "newsletter": f"{NAV}<div>{BODY}</div><form><p>Get our letter every week</p><input></form>{FOOT}",
    "text in divs": f"{NAV}<div><h1>{TITLE}</h1><div>{ONE}</div><div>{TWO}</div></div>{FOOT}",
    "line breaks": f"{NAV}<div><h1>{TITLE}</h1>{ONE}<br><br>{TWO}</div>{FOOT}",
    "wrapped page": f'<div id="page"><div class="top">{NAV}</div><div class="middle">{BODY}</div><div class="footer">Imprint</div></div>',
    "links in text": f'{NAV}<div><h1>{TITLE}</h1><p>{ONE.replace("old bridge", "<a href=/x>old bridge</a>")}</p><p>{TWO}</p></div>{FOOT}',
}


@pytest.fixture(scope="module")
def weights():
    return html_main.standard_weights()


def shares(page, want, weights):
    got, want = html_main.main_text(f"<html><head><title>{TITLE} - The Valley Post</title></head><body>{page}</body></html>", weights).split(), want.split()
    both = sum(min(got.count(w), want.count(w)) for w in set(want))
    return both / len(want), both / max(len(got), 1)


def test_unseen_layouts(weights):
    found = {name: shares(page, WHOLE, weights) for name, page in PAGES.items()}
    assert len(found) >= 24
    assert min(r for r, _ in found.values()) > 0.5, found
    assert sum(r for r, _ in found.values()) / len(found) >= 0.97, found
    assert sum(p for _, p in found.values()) / len(found) >= 0.97, found


def test_layouts_by_the_rule_but_with_another_seed(weights):
    right = total = 0
    for page in layouts(200, seed=77):
        inside = " ".join(re.findall(r"\[\[(.*?)\]\]", page, re.S))
        want = re.sub(r"<[^>]*>", " ", re.sub(r"</?(?:a|b|em|strong|i)\b[^>]*>", "", inside)).split()
        got = html_main.main_text(re.sub(r"\[\[|\]\]", "", page), weights).split()
        right, total = right + sum(min(got.count(w), want.count(w)) for w in set(want)), total + len(want)
        assert got
    assert right / total >= 0.97


def test_deep_and_long_pages(weights):
    deep = "<div>" * 60000 + f"<p>{ONE}</p>"
    wide = f"<article>{'<p>' + ONE + '</p>'}" + f"<p>{ONE}</p>" * 20000 + "</article>"
    closed = "<div class='a b c'>" * 20000 + "</span>" * 20000 + f"<p>{ONE}</p>" + "</div>" * 20000
    start = time.time()
    assert html_main.main_text(wide, weights).count(ONE) == 20001
    for page in (deep, closed):
        html_main.main_text(page, weights)
    assert time.time() - start < 30


def test_clashing_columns_and_no_rows(spark):
    pages = spark.createDataFrame([(1, "u", f"<article><p>{ONE}</p></article>", "mine", 7)], "page_id long, url string, html string, text string, n_chars int")
    got = html_main.extract(pages).first()
    assert got.text == ONE and got.n_chars == 7
    assert html_main.report(pages).first().n_chars == len(ONE)
    assert html_main.report(pages.limit(0)).collect() == []
