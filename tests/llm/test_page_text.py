"""Page text against pages that are built from a known text, and what the window decides."""

import random
from html import escape

from twosite.llm import html_text as H


def built(rng, article):
    """A page, and the text that it was made of."""
    word = lambda: "".join(rng.choice("abcdéß") for _ in range(rng.randrange(2, 8)))
    say = lambda n: " ".join(word() for _ in range(n))
    advert = lambda: f'<div class="{rng.choice(("ad", "promo-box", "advert"))}"><p>{say(rng.randrange(2, 40))}</p></div>'
    blocks, body = [], []
    for _ in range(rng.randrange(3, 12)):
        text = say(rng.randrange(25, 80))
        a, b, c = text[:20], text[20:40], text[40:]
        blocks.append(text if not rng.randrange(3) else text.replace("  ", " "))
        shown = f"{escape(a)}<b>{escape(b)}</b>{escape(c)}" if rng.randrange(2) else escape(text).replace(" ", rng.choice(("\n ", "&nbsp;", " <!-- x --> ")), 1)
        body.append(f"<p>{shown}" + rng.choice(("</p>", "")))
        if not rng.randrange(4):
            body.append(advert())
    menu = "<nav><ul>" + "".join(f"<li><a href=/{word()}>{say(2)}</a></li>" for _ in range(rng.randrange(3, 9))) + "</ul></nav>"
    end = f'<section class=comments><p>{say(50)}</p></section><aside>{say(30)}</aside><footer>{say(9)}</footer>'
    tag = "article" if article else "div"
    page = f"<!DOCTYPE html><html><head><title>{say(3)}</title><script>var a = '<p>{say(9)}</p>';</script></head><body>{menu}{advert()}<{tag}>{''.join(body)}</{tag}>{end}</body></html>"
    return page, "\n".join(" ".join(x.split()) for x in blocks)


def test_built_pages_give_back_their_text():
    rng = random.Random(12)
    for n in range(300):
        page, text = built(rng, n % 2)
        assert H.main_text(page) == text


def test_the_window_decides_where_furniture_stands_between():
    long, few, many = "<p>" + "Words of a long paragraph. " * 30 + "</p>", "<p class=ad>Buy</p>" * 2, "<p class=ad>Buy</p>" * 3
    page = lambda between: f"<body><div>{long}{between}<p>Short end.</p></div></body>"
    ends = lambda html, **window: H.main_text(html, **window).endswith("Short end.")
    assert ends(page(few)) and not ends(page(many))
    assert not ends(page(few), window=2) and ends(page(many), window=4)


def test_unmarked_text_outside_of_an_article_is_judged_by_its_sums():
    article = "<article><h1>Head</h1><p>One short line.</p></article>"
    far = "<nav>a</nav><nav>b</nav><nav>c</nav>"
    more = "<div><p>" + "A preface that stands outside of the article element. " * 4 + "</p></div>"
    assert H.main_text(f"<body>{more}{far}{article}</body>").startswith("A preface") and H.main_text(f"<body><p>Top</p>{far}{article}</body>") == "Head\nOne short line."


def test_very_long_page():
    text = "x" * 300_000 + " end"
    assert H.main_text(f"<p>{text}</p>" + "<div>" * 3000) == text
