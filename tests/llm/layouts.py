"""Hand-written page layouts that the maker of training pages doesn't know, with their main text."""

from __future__ import annotations

import random

_WORDS = "harbour council vote river engine report yesterday morning people street figures winter market school bridge teacher after before which their would could under great small north since while again never about every other group water paper night light train field north music number family window because against between company several minister research weather kitchen garden history".split()


def _sentence(rng: random.Random, low: int, high: int) -> str:
    return " ".join(rng.choice(_WORDS) for _ in range(rng.randint(low, high))).capitalize() + "."


def _story(rng: random.Random, n: int) -> list[str]:
    return [" ".join(_sentence(rng, 7, 18) for _ in range(rng.randint(2, 5))) for _ in range(n)]


def _title(rng: random.Random) -> str:
    return _sentence(rng, 4, 8)[:-1]


def layouts(seed: int = 1) -> list[tuple[str, str, list[str]]]:
    """Name, page and main blocks in order."""
    rng = random.Random(seed)
    out: list[tuple[str, str, list[str]]] = []
    items = "".join(f'<li><a href="/{w}">{w}</a></li>' for w in rng.sample(_WORDS, 7))

    def page(name: str, body: str, main: list[str], head: str = "<head><title>x</title></head>") -> None:
        out.append((name, f"<!doctype html><html>{head}<body>{body}</body></html>", main))

    t, s = _title(rng), _story(rng, 6)
    page("wrapped article", f'<div class="wrap"><article><h1>{t}</h1>' + "".join(f"<p>{x}</p>" for x in s) + "</article></div>", [t, *s])
    t, s = _title(rng), _story(rng, 7)
    page("plain div", f"<div><ul>{items}</ul></div><div><h1>{t}</h1>" + "".join(f"<p>{x}</p>" for x in s) + "</div>", [t, *s])
    t, s = _title(rng), _story(rng, 8)
    page("unknown words", f'<div id="p-hd"><ul class="tabs">{items}</ul></div><div class="node-full"><div class="fld-body"><h2>{t}</h2>' + "".join(f'<p class="para">{x}</p>' for x in s) + f'</div></div><div class="sidebar"><h3>Latest</h3><ul>{items}</ul></div><footer><p>Copyright 2024 Example Ltd.</p></footer>', [t, *s])
    t, s = _title(rng), _story(rng, 6)
    page("post-body", f'<header><a href="/">Daily Paper</a></header><nav><ul>{items}</ul></nav><div class="post-body"><h1>{t}</h1>' + "".join(f"<p>{x}</p>" for x in s) + '</div><section class="comments"><h3>Comments</h3><div class="comment"><p>' + s[0][:60] + "</p></div><div class=comment><p>I do not agree with this at all.</p></div></section>", [t, *s])
    t, s = _title(rng), _story(rng, 6)
    page("table layout", f"<table><tr><td><ul>{items}</ul></td><td><h1>{t}</h1>" + "".join(f"<p>{x}</p>" for x in s) + "</td></tr></table>", [t, *s])
    t, s = _title(rng), _story(rng, 9)
    page("deep wrappers", '<div id="app"><div class="shell"><div class="shell-in"><main><div><div>' + f"<h1>{t}</h1>" + "".join(f"<div><p>{x}</p></div>" for x in s) + f'</div></div></main></div><aside class="rail"><ul>{items}</ul></aside></div></div>', [t, *s])
    t, s = _title(rng), _story(rng, 5)
    steps = [_sentence(rng, 5, 12) for _ in range(6)]
    page("list and quote", f"<nav><ul>{items}</ul></nav><article><h1>{t}</h1><p>{s[0]}</p><p>{s[1]}</p><ol>" + "".join(f"<li>{x}</li>" for x in steps) + f"</ol><blockquote>{s[2]}</blockquote><p>{s[3]}</p><p>{s[4]}</p></article><footer>All rights reserved</footer>", [t, s[0], s[1], *steps, s[2], s[3], s[4]])
    t, s = _title(rng), _story(rng, 7)
    page("advert within", f'<div class="content"><h1>{t}</h1>' + "".join(f"<p>{x}</p>" for x in s[:3]) + '<div class="advert"><p>Buy our new kettle today, half price.</p></div>' + "".join(f"<p>{x}</p>" for x in s[3:]) + f'</div><div id="cookie-notice"><p>We use cookies to improve this site.</p><button>Accept</button></div><form><p>Join our list</p><input><button>Send</button></form>', [t, *s])
    t, s = _title(rng), _story(rng, 6)
    page("text in divs", f'<div class="menu"><ul>{items}</ul></div><section><div>{t}</div>' + "".join(f"<div>{x}</div>" for x in s) + "</section>", [t, *s])
    t, s = _title(rng), _story(rng, 8)
    page("no head end", f"<h1>{t}</h1>" + "".join(f"<p>{x}" for x in s) + "<footer><p>About us</p></footer>", [t, *s], head="<head><title>x</title>")
    t, s = _title(rng), _story(rng, 12)
    page("long with icons", f'<nav><ul>{items}</ul></nav><main><h1>{t}</h1>' + "".join(f'<p>{x}</p><svg class="i"/>' for x in s) + '<iframe src="/v" /></main><footer><p>Imprint</p></footer>', [t, *s])
    t, s = _title(rng), _story(rng, 6)
    page("definition list", f'<article><h1>{t}</h1><p>{s[0]}</p><p>{s[1]}</p><dl><dt>harbour<dd>{s[2]}<dt>engine<dd>{s[3]}</dl><p>{s[4]}</p><p>{s[5]}</p></article><aside><h4>More</h4><ul>{items}</ul></aside>', [t, s[0], s[1], "harbour", s[2], "engine", s[3], s[4], s[5]])
    return out
