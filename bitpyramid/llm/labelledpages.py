"""Labelled pages that the extraction model is trained on: layouts of common kinds filled with made-up words.

``data-label`` marks where content begins (1) or ends (0); elements inside inherit it.
"""

from __future__ import annotations

import random
import re

_SYLLABLES = "ba ko ri ten sul mar ve lo ni da fer ti gan po us el".split()


def _words(r: random.Random, low: int, high: int, marks: bool = True) -> str:
    made = ["".join(r.choice(_SYLLABLES) for _ in range(r.randint(1, 3))) for _ in range(r.randint(low, high))]
    if marks:
        made = [w + ("," if r.random() < 0.1 else "." if r.random() < 0.08 else "") for w in made]
    return " ".join(made).capitalize() + ("." if marks else "")


def _menu(r: random.Random) -> str:
    return "<ul>" + "".join(f'<li><a href="#">{_words(r, 1, 3, False)}</a></li>' for _ in range(r.randint(3, 9))) + "</ul>"


def _around(r: random.Random) -> tuple[str, str, str]:
    """What stands before, beside and after the content."""
    head = r.choice([
        f"<header><h1>{_words(r, 1, 3, False)}</h1><p>{_words(r, 3, 8)}</p></header><nav>{_menu(r)}</nav>",
        f'<nav class="menu">{_menu(r)}</nav>',
        f'<div id="header"><div class="logo">{_words(r, 1, 2, False)}</div>{_menu(r)}</div>',
        f'<div class="topbar"><a href="#">{_words(r, 1, 2, False)}</a> <a href="#">{_words(r, 1, 2, False)}</a></div>',
    ])
    notice = r.choice([
        f'<div class="cookie-notice"><p>{_words(r, 8, 30)}</p><button>Ok</button></div>', f'<div id="consent" role="alert">{_words(r, 6, 25)}</div>', "",
        f'<div class="ad">{_words(r, 3, 20)}</div>', f'<div class="advertisement"><p>{_words(r, 4, 30)}</p></div>', f'<section class="sponsored"><h3>{_words(r, 2, 6, False)}</h3><p>{_words(r, 6, 30)}</p></section>',
    ])
    side = r.choice([
        f'<aside><h3>{_words(r, 1, 3, False)}</h3>{_menu(r)}<p>{_words(r, 5, 30)}</p></aside>',
        f'<div class="sidebar"><h2>{_words(r, 1, 3, False)}</h2><p>{_words(r, 5, 40)}</p>{_menu(r)}</div>', "",
        f'<form action="#"><label>{_words(r, 1, 4, False)}</label><input name="q"><p>{_words(r, 3, 12)}</p></form>',
        f'<div class="related"><h3>{_words(r, 1, 3, False)}</h3>{_menu(r)}</div>',
    ])
    comments = r.choice([
        f'<section class="comments"><h2>{_words(r, 1, 2, False)}</h2>' + "".join(f'<article class="comment"><p>{_words(r, 5, 60)}</p></article>' for _ in range(r.randint(1, 4))) + "</section>",
        '<div id="comments">' + "".join(f'<div class="comment"><b>{_words(r, 1, 2, False)}</b><p>{_words(r, 5, 60)}</p></div>' for _ in range(r.randint(1, 4))) + "</div>",
        '<ol class="replies">' + "".join(f"<li><p>{_words(r, 5, 40)}</p></li>" for _ in range(r.randint(1, 4))) + "</ol>", "", "",
    ])
    foot = r.choice([
        f"<footer>&copy; {_words(r, 1, 3, False)} &middot; {_words(r, 5, 12)}</footer>", f'<div class="footer"><p>{_words(r, 4, 16)}</p>{_menu(r)}</div>',
        f'<footer><p>{_words(r, 3, 10)}</p><nav>{_menu(r)}</nav></footer>', f'<div id="bottom">{_words(r, 3, 9)}</div>',
    ])
    return head + notice, side, comments + foot


def _blocks(r: random.Random) -> str:
    kinds = [
        lambda: f"<p>{_words(r, 1, 140)}</p>", lambda: f"<p>{_words(r, 10, 200)}</p>", lambda: f"<p><b>{_words(r, 2, 60)}<br><p>{_words(r, 4, 90)}</p>",
        lambda: f"<h2>{_words(r, 1, 8, False)}</h2><p>{_words(r, 5, 80)}</p>", lambda: "<ul>" + "".join(f"<li>{_words(r, 2, 25)}</li>" for _ in range(3)) + "</ul>",
        lambda: f"<blockquote>{_words(r, 5, 50)}</blockquote>", lambda: f'<p>{_words(r, 3, 20)} <a href="#">{_words(r, 1, 3, False)}</a> {_words(r, 3, 40)}</p>',
        lambda: "<table>" + "".join(f"<tr><td>{_words(r, 1, 3, False)}</td><td>{_words(r, 1, 5, False)}</td></tr>" for _ in range(3)) + "</table>", lambda: f"<pre>{_words(r, 3, 30)}</pre>",
        lambda: f"<p>{_words(r, 1, 3)}</p>", lambda: f"<div>{_words(r, 3, 80)}</div>", lambda: f"<figure><figcaption>{_words(r, 3, 15)}</figcaption></figure>",
    ]
    return "".join(r.choice(kinds)() for _ in range(r.randint(1, 12)))


def pages(number: int = 240, seed: int = 7) -> list[str]:
    r, out = random.Random(seed), []
    for _ in range(number):
        before, side, after = _around(r)
        inner = f"<h1>{_words(r, 2, 10, False)}</h1>" * (r.random() < 0.8) + _blocks(r)
        if r.random() < 0.15:
            inner += f'<div class="{r.choice(["share", "ad", "related", "newsletter"])}" data-label="0"><p>{_words(r, 3, 20)}</p></div>' + _blocks(r)
        if r.random() < 0.15:
            inner += f'<aside data-label="0"><p>{_words(r, 3, 30)}</p></aside>' + f"<p>{_words(r, 5, 60)}</p>"
        if r.random() < 0.1:
            inner += f'<section class="comments" data-label="0"><div class="comment"><p>{_words(r, 5, 50)}</p></div></section>'
        main = r.choice([
            f'<article data-label="1">{inner}</article>', f'<article data-label="1">{inner}</article>', f'<main><article data-label="1">{inner}</article></main>',
            f'<main data-label="1">{inner}</main>', f'<div class="content" data-label="1">{inner}</div>', f'<div id="main"><div class="post-body" data-label="1">{inner}</div></div>',
            f'<div class="wrap"><section class="story" data-label="1">{inner}</section></div>', f'<div class="entry-content" data-label="1"><div>{inner}</div></div>',
            re.sub(r"<(p|h[12]|ul|blockquote|table|pre|figure)(?=[ >])", r'<\1 data-label="1"', f"<h1>{_words(r, 2, 9, False)}</h1>" + "".join(f"<p>{_words(r, 8, 160)}</p>" for _ in range(r.randint(1, 8)))),
        ])
        middle = main + side if r.random() < 0.6 else side + main
        out.append(f"<!DOCTYPE html><html><head><title>{_words(r, 2, 6, False)}</title></head><body>{before}{middle}{after}</body></html>")
    return out
