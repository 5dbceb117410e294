"""A labelled set of pages: what the main text of each is, by hand."""

import numpy as np
import pytest

from tierfold.llm import extract

A = "The first paragraph of the article runs on for a good number of words, as such paragraphs do."
B = "Another paragraph follows it, and it has a full stop as well as a comma or two."
ART = f"<article><h1>Head</h1><p>{A}</p><p>{B}</p></article>"
TEXT = f"Head\n\n{A}\n\n{B}"

PAGES = {
    "plain text": ("just text", "just text"),
    "article": (ART, TEXT),
    "whole page in a form": (f'<body><form id="aspnetForm"><nav><a href="/">Home</a></nav>{ART}<footer>(c)</footer></form></body>', TEXT),
    "whole page in a form without an article": (f"<body><form><h1>Head</h1><p>{A}</p><p>{B}</p><button>Go</button></form></body>", TEXT),
    "a form in the article": (f"<article><p>{A}</p><form><p>Subscribe to our letter and get the news in your box every day.</p></form><p>{B}</p></article>", f"{A}\n\n{B}"),
    "nothing but a form": ("<form><label>Name</label><p>Password</p><select><option>x</option></select></form>", ""),
    "a word around the only article": (f'<div class="comment-policy">{ART}</div>', TEXT),
    "a word on the body": (f'<body class="right-sidebar">{ART}</body>', TEXT),
    "a word around all text": (f'<div class="page has-sidebar"><h1>Head</h1><p>{A}</p><p>{B}</p></div>', TEXT),
    "comments are articles too": (f'{ART}<section id="comments"><article><p>What a very nice article this was to read, many thanks to you.</p></article></section>', TEXT),
    "a comment list": (f'{ART}<ol class="commentlist"><li><p>What a very nice article this was to read, many thanks to you.</p></li></ol>', TEXT),
    "related cards": (f'{ART}<div class="related"><article><h2>Card</h2><p>Some other article on the site that may be of interest to you.</p></article></div>', TEXT),
    "header of the article": (f'<header><h1>Site</h1></header><article><header class="page-header"><h1>Head</h1></header><p>{A}</p><p>{B}</p></article>', TEXT),
    "heading with a word": (f'<article><h2 id="related-work">Related work</h2><p>{A}</p></article>', f"Related work\n\n{A}"),
    "quotation with a word": (f'<article><p>{A}</p><blockquote class="notice"><p>{B}</p></blockquote></article>', f"{A}\n\n{B}"),
    "pull quote": (f'<article><p>{A}</p><aside class="pullquote"><p>A quote.</p></aside><p>{B}</p></article>', f"{A}\n\nA quote.\n\n{B}"),
    "unnamed pull quote": (f"<article><p>{A}</p><aside><p>It runs on for a good number of words, as paragraphs do.</p></aside><p>{B}</p></article>", f"{A}\n\nIt runs on for a good number of words, as paragraphs do.\n\n{B}"),
    "links aside in the article": (f"<article><p>{A}</p><aside><a href=x>More news</a></aside><p>{B}</p></article>", f"{A}\n\n{B}"),
    "sidebar": (f'{ART}<aside><p>{B}</p></aside><div class="sidebar"><p>{A}</p></div>', TEXT),
    "advert paragraph": (f'<article><p>{A}</p><p class="ad">Buy it now, for less than you think, today.</p><div class="advert">{B}</div></article>', A),
    "notices": (f'<div class="cookie-notice"><p>{A}</p></div>{ART}<div class="notice">{B}</div>', TEXT),
    "formula": ("<article><p>Let <math><mi>x</mi></math> be a number that is larger than all of the others.</p></article>", "Let x be a number that is larger than all of the others."),
    "formula with its source": ("<article><p>Let <math><semantics><mi>x</mi><annotation>\\x</annotation></semantics></math> be.</p></article>", "Let x be."),
    "drawing": (f"<article><p>{A}</p><figure><svg><title>t</title><text>Label</text></svg><figcaption>Caption</figcaption></figure></article>", f"{A}\n\nLabel\n\nCaption"),
    "fallback content": (f"<article><p>{A}</p><noscript><p>Shown without scripts.</p></noscript><object><p>Shown without plugins.</p></object></article>", f"{A}\n\nShown without scripts.\n\nShown without plugins."),
    "fallback outside": (f"<noscript>Please enable JavaScript to use this site as it was meant to be.</noscript>{ART}", TEXT),
    "quote in an unquoted value": ("<article><p title=it's>One two three four.</p><p data-x=a\"b>Five.</p></article>", "One two three four.\n\nFive."),
    "angle in a value": ('<article><p title="a > b">One two three four.</p></article>', "One two three four."),
    "link list": ("<ul><li><a href=a>One</a></li><li><a href=b>Two</a></li><li><a href=c>Three</a></li></ul>", ""),
    "links of the article": (f"<article><p>{A}</p><ul><li><a href=a>One</a></li><li><a href=b>Two</a></li></ul><p>{B}</p></article>", f"{A}\n\nOne\n\nTwo\n\n{B}"),
    "hidden": (f'{ART}<div style="display: none"><article><p>{A}</p></article></div><p hidden>{B}</p>', TEXT),
    "footer of the article": (f"<article><p>{A}</p><footer>Posted on Monday</footer></article>", A),
    "named by class": (f'<div class="menu"><a href=x>Home</a></div><div class="post-body"><p>{A}</p><p>{B}</p></div><div class="footer">All rights reserved.</div>', f"{A}\n\n{B}"),
    "references and spaces": ("<article><p>Fish &amp;\n\tchips&nbsp;&#x41; &lt;b&gt;</p></article>", "Fish & chips A <b>"),
    "unknown elements run on": ("<article><p>One <x-y>two</x-y> three<o:p></o:p>.</p></article>", "One two three."),
    "open paragraphs": (f"<article><p><b>{A}<br><p>{B}</article>", f"{A}\n\n{B}"),
}


@pytest.mark.parametrize("name", PAGES)
@pytest.mark.parametrize("trained", [False, True])
def test_page(name, trained, sf_dir):
    weights = extract.PRIOR if not trained else extract.train([p for p, _ in PAGES.values()])
    page, text = PAGES[name]
    assert extract.main_text(page, weights) == text


def test_given_pages_hold_their_articles(spark, sf_dir):
    """The given pages mark their article; its text is all there and nothing else, whatever the sample."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    found = {r["page_id"]: r["text"] for r in extract.extract(pages, extract.learn(pages)).collect()}
    for r in pages.collect():
        whole = r["html"].partition("<article>")[2].partition("</article>")[0]
        assert found[r["page_id"]] == extract.main_text(f"<article>{whole}</article>", np.zeros(6)), r["page_id"]


def test_deep_and_broken_pages_take_linear_time():
    for page in ("<div>" * 100_000 + "x", "<p title='" * 50_000, '<p title="x' * 50_000, "<svg>" * 50_000 + "<p>x", "<a =" * 50_000, "<!--" * 50_000, "<article><aside>" * 20_000 + "<p>x</p>" * 20_000):
        extract.main_text(page, extract.PRIOR)
