import time

from corpusql.llm import html_blocks as hb

TREE = hb.train()


def text(page):
    return hb.extract(page, TREE)


def test_marked_paragraphs_with_inline_tags_go_whole():
    main = "Main text of the article goes on for some words"
    page = f'<article><p>{main}</p><p class="advert">Buy <b>now</b> today and <i>save</i> big</p><ul><li class=ad>one <a href=x>two</a> three<li>kept</ul><p>{main}</article>'
    assert text(page) == f"{main}\nkept\n{main}"


def test_unclosed_quotes_and_names_inside_articles():
    assert text('<article><p title="x>broken quote text</p><p>other "quoted" text</p></article>') == 'broken quote text\nother "quoted" text'
    assert text("<article><p data-x=it's>one</p><p>two</p></article>") == "one\ntwo"
    assert text('<article><section class="related-work"><p>Earlier work</p></section><blockquote class="alert">Quote</blockquote></article>') == "Earlier work\nQuote"


def test_deep_nesting_is_linear():
    start = time.perf_counter()
    for page in ("<article>" + "<b class=ad>x" * 20_000 + "</b>" * 20_000 + "<p>end", "<div>" * 50_000 + "</p>" * 50_000 + "</div>" * 50_000, "<article>" + "<span>" * 50_000 + "t"):
        text(page)
    assert time.perf_counter() - start < 20
