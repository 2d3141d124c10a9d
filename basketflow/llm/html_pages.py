"""Labelled pages to train the HTML model on, made from layouts that web pages commonly have.

``page(rng)`` gives markup in which ``data-main="1"`` opens the main text and ``data-main="0"`` ends it for an element inside (an
advert in an article, say). The mark is a label: the parser hands it to training and features never see it.
"""

from __future__ import annotations

import numpy as np

_SYLLABLES = "an be co de el fi gor hu in ka lo mer nu ost pra qui ra sen tor ul ver wa xi yo zu".split()


_MARKS = ("", "", "", "", ",", ".", "!!", "***")


def _words(rng: np.random.Generator, n: int) -> str:
    sizes, marks = rng.integers(1, 4, n), rng.integers(0, len(_MARKS), n)
    syllables = iter(rng.integers(0, len(_SYLLABLES), int(sizes.sum())).tolist())
    out = ["".join(_SYLLABLES[next(syllables)] for _ in range(k)) + _MARKS[m] for k, m in zip(sizes.tolist(), marks.tolist(), strict=True)]
    return " ".join(out).capitalize() + ("", ".", "?")[int(rng.integers(3))]


def _len(rng: np.random.Generator) -> int:
    return int(rng.choice([1, 2, 4, 8, 20, 60, 150]))


def _links(rng: np.random.Generator, n: int) -> str:
    return "".join(f'<li><a href="/{i}">{_words(rng, int(rng.integers(1, 4)))}</a></li>' for i in range(n))


def _block(rng: np.random.Generator) -> str:
    """A block of main text."""
    kind, text = int(rng.integers(0, 12)), _words(rng, _len(rng))
    if kind < 6:
        inline = str(rng.choice(["b", "em", "strong", "i", "span", "a", "code"]))
        other = f" <{inline}>{_words(rng, int(rng.integers(1, 6)))}</{inline}> {_words(rng, int(rng.integers(1, 20)))}" if rng.random() < 0.4 else ""
        return f"<p>{text}{other}" + ("</p>" if rng.random() < 0.9 else "")
    if kind == 6:
        return f"<h{int(rng.integers(1, 5))}>{_words(rng, int(rng.integers(1, 9)))}</h2>".replace("</h2>", "")
    if kind == 7:
        return f"<ul>{''.join(f'<li>{_words(rng, int(rng.integers(1, 20)))}</li>' for _ in range(int(rng.integers(1, 5))))}</ul>"
    if kind == 8:
        return f"<blockquote>{'<p>' * int(rng.integers(0, 2))}{text}</blockquote>"
    if kind == 9:
        return f"<table><tr><td>{_words(rng, 3)}</td><td>{_words(rng, 3)}</td></tr></table>"
    if kind == 10:
        return f"<p><b>{text}<br>"
    return f"<pre>{text}</pre>" if rng.random() < 0.5 else f"<figure><img src=x><figcaption>{text}</figcaption></figure>"


def _boilerplate(rng: np.random.Generator) -> str:
    """A part of a page outside the main text."""
    n, text = int(rng.integers(1, 9)), _words(rng, _len(rng))
    return str(
        rng.choice(
            [
                f"<nav><ul>{_links(rng, n)}</ul></nav>",
                f'<div class="menu"><ul>{_links(rng, n)}</ul></div>',
                f"<header><h1>{_words(rng, 3)}</h1><p>{text}</p></header>",
                f'<div id="header"><a href="/">{_words(rng, 2)}</a> {text}</div>',
                f"<footer>&copy; {_words(rng, 4)}<p>{text}</p></footer>",
                f'<div class="footer"><p>{text}</p><ul>{_links(rng, n)}</ul></div>',
                f"<aside><h3>{_words(rng, 2)}</h3><ul>{_links(rng, n)}</ul><p>{text}</p></aside>",
                f'<div class="sidebar"><h3>{_words(rng, 2)}</h3><p>{text}</p></div>',
                f'<div class="ad">{text}</div>',
                f'<div class="advert banner"><p>{text}</p></div>',
                f'<div id="ads-top"><a href="x">{text}</a></div>',
                f'<section class="sponsored promo"><p>{text}</p></section>',
                f'<div class="cookie-notice">{text} <button>OK</button></div>',
                f'<div class="notice consent"><p>{text}</p></div>',
                f'<form action="/s"><label>{_words(rng, 2)}</label><input><button>{_words(rng, 1)}</button></form>',
                f'<div class="newsletter"><form><p>{text}</p><input><button>{_words(rng, 1)}</button></form></div>',
                f'<section class="comments"><h2>{_words(rng, 1)}</h2><div class="comment"><p>{text}</p></div><div class="comment"><b>{_words(rng, 2)}</b><p>{_words(rng, 30)}</p></div></section>',
                f'<div id="comments"><article class="comment"><p>{text}</p></article></div>',
                f'<div class="related"><h3>{_words(rng, 2)}</h3><ul>{_links(rng, n)}</ul></div>',
                f'<div class="share social">{_words(rng, 3)}</div>',
                f'<div class="breadcrumb"><a>{_words(rng, 1)}</a> &gt; <a>{_words(rng, 1)}</a></div>',
                f'<div role="dialog" class="popup modal"><p>{text}</p></div>',
            ]
        )
    )


def page(rng: np.random.Generator) -> str:
    blocks = [_block(rng) for _ in range(int(rng.choice([1, 2, 3, 5, 8])))]
    if rng.random() < 0.7:
        blocks.insert(0, f"<h1>{_words(rng, int(rng.integers(1, 12)))}</h1>")
    for _ in range(int(rng.integers(0, 3))):
        inside = _boilerplate(rng)
        blocks.insert(int(rng.integers(1, len(blocks) + 1)), inside.replace(">", ' data-main="0">', 1))
    main = "".join(blocks)
    opening, end = [
        ("<article data-main=1>", "</article>"),
        ("<main data-main=1>", "</main>"),
        ('<div class="content" data-main=1>', "</div>"),
        ('<div id="main-content" data-main=1>', "</div>"),
        ('<div class="post entry" data-main=1>', "</div>"),
        ('<article class="post" data-main=1>', "</article>"),
        ("<main><article data-main=1>", "</article></main>"),
        ('<div class="wrapper"><div class="article-body" data-main=1>', "</div></div>"),
        ('<section class="article" data-main=1>', "</section>"),
    ][int(rng.choice(9, p=[0.3, 0.1, 0.1, 0.1, 0.1, 0.1, 0.08, 0.06, 0.06]))]
    before = "".join(_boilerplate(rng) for _ in range(int(rng.integers(0, 4))))
    after = "".join(_boilerplate(rng) for _ in range(int(rng.integers(0, 4))))
    wrap = ('<div class="container">', "</div>") if rng.random() < 0.3 else ("", "")
    body = f"{wrap[0]}{before}<!-- x -->{opening}{main}{end}{after}{wrap[1]}"
    if rng.random() < 0.25:  # fragments
        return body
    return f"<!DOCTYPE html><html><head><title>{_words(rng, 5)}</title><style>p{{}}</style><script>var x=1;</script></head><body>{body}</body></html>"
