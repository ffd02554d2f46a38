import time

import pytest

from docsim.llm.html_extract import extract, extract_pages

ONE = "First, long paragraph with several commas, and text to count as prose, which goes on for a while."
TWO = "Second paragraph of the article, which also has enough text in it, with commas, to score well here."
THREE = "Third one closes the story, it is as long as the others, and ends the article, as one would expect."
STORY = "".join(f"<p>{p}</p>" for p in (ONE, TWO, THREE))
WANT = "\n".join((ONE, TWO, THREE))
NAV = "<nav><a href=/>Home</a> <a href=/a>About</a></nav>"
FOOT = "<footer>Foot text &copy; 2020</footer>"
COMMENTS = f"<div id=comments><p>{ONE} {TWO}</p></div>"
PAGES = {
    "head is not closed": (f"<html><head><title>T</title><body>{NAV}<div>{STORY}</div>{FOOT}", WANT),
    "text in the head": (f"<head><title>T</title>{ONE}</head><p>{TWO}<p>{THREE}", WANT),
    "names that tell a state": (f"<body class='sidebar comments-open'>{NAV}<div class='content has-sidebar'>{STORY}</div>{COMMENTS}{FOOT}", WANT),
    "no-footer": (f"<body>{NAV}<div id='page' class='no-footer post'>{STORY}</div>{FOOT}", WANT),
    "a form around the page": (f"<body><form id=all>{NAV}<div>{STORY}</div>{FOOT}</form>", WANT),
    "a header around the page": (f"<body><div class='header-wrap'><div>{STORY}</div></div>{FOOT}", WANT),
    "an odd name": (f"<body>{NAV}<section class='story extra'>{STORY}</section>{FOOT}", WANT),
    "a title in the article's header": (f"<body><header><h1>Site</h1></header><article><header><h1>Title</h1></header>{STORY}</article>{COMMENTS}", "Title\n" + WANT),
    "a title before the container": (f"<body>{NAV}<h1>Title</h1><div class=content>{STORY}</div>{FOOT}", "Title\n" + WANT),
    "three boxes of text": (f"<body>{NAV}<div class=x>{ONE}</div><div class=x>{TWO}</div><div class=x>{THREE}</div>{FOOT}", WANT),
    "three boxes of paragraphs": (f"<body>{NAV}<div>" + "".join(f"<div><p>{p}</p></div>" for p in (ONE, TWO, THREE)) + f"</div><div class=sidebar><p>{ONE}</p></div>{FOOT}", WANT),
    "more comments than story": (f"<body>{NAV}<div class=entry>{STORY}</div><div class=comments>{STORY * 5}</div>", WANT),
    "comments that are articles": (f"<body><article>{STORY}</article><section id=comments><article class=comment>{STORY * 2}</article></section>", WANT),
    "a notice longer than the story": (f"<body><div class='cookie-notice'><p>{ONE}{TWO}</p></div><div><p>Short story, one sentence, that is all.</p></div>", "Short story, one sentence, that is all."),
    "a page laid out by tables": (f"<table><tr><td>{NAV}</td><td>{STORY}</td></tr></table>", WANT),
    "paragraphs alone": (f"<p>{ONE}<p>{TWO}<p>{THREE}", WANT),
    "a tag that stays open": (f"<body>{NAV}<p><b>{ONE}<p>{TWO}<p>{THREE}{FOOT}", WANT),
    "a list": (f"<body>{NAV}<ul><li>{ONE}<li>{TWO}<li>{THREE}</ul>{FOOT}", WANT),
    "an advert and a hidden part within": (f"<body><main><p>{ONE}</p><div class='ad-box'><p>{TWO}</p></div><p>{TWO}</p><div hidden><p>{ONE}</p></div><p>{THREE}</p></main>", WANT),
}


@pytest.mark.parametrize("name", PAGES)
def test_ordinary_pages(name):
    page, want = PAGES[name]
    assert extract(page) == want


@pytest.mark.parametrize("unit", ["<a '", '<a x="', "<a ", "<b>", "<div>", "<p>", "</p>", "<li>", "<!--", "<script>", "<div class='ad'>x", "<a href='x'>"])
def test_time_grows_with_the_page(unit):
    began = time.process_time()
    extract(unit * 2000)
    short = time.process_time() - began
    began = time.process_time()
    extract(unit * 16000)
    assert time.process_time() - began < 30 * max(short, 0.05)


def test_pages_of_any_kind_of_row(spark):
    schema = "page_id long, url string, html string, text string, n_chars string"
    long = f"<article>{STORY * 3000}</article>"
    rows = [(1, "u", None, "old", "x"), (2, None, "", None, None), (None, "u", f"<article>{STORY}</article>", None, None)] + [(3, "u", f"<article>{STORY}</article>", None, None)] * 2 + [(4, "u", long, None, None)]
    got = extract_pages(spark.createDataFrame(rows, schema)).collect()
    assert sorted((r["page_id"] or 0, r["text"] if r["page_id"] != 4 else "", r["n_chars"]) for r in got) == sorted([(1, "", 0), (2, "", 0), (0, WANT, len(WANT)), (3, WANT, len(WANT)), (3, WANT, len(WANT)), (4, "", 3000 * (len(WANT) + 1) - 1)])
    assert extract_pages(spark.createDataFrame([], schema)).count() == 0
