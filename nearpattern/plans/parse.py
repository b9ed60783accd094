"""Text syntax: ``(?x, 13, ?y) near(?y, 10, ?z) mutual(...) either(...) within(?p, 0.5, ?q, price)``."""

from __future__ import annotations

import re

from nearpattern.plans.model import Edge, Either, Item, Mutual, Near, Pattern, PatternError, Term, Var, Within

_PART = re.compile(r"\s*([a-z]*)\s*\(([^()]*)\)\s*[.;]?")
_CLAUSES = {"near": Near, "mutual": Mutual, "either": Either}


def _term(text: str) -> Term:
    if text.startswith("?") and text[1:].isidentifier():
        return Var(text[1:])
    if text.isdigit():
        return int(text)
    raise PatternError(f"neither a variable nor a constant: {text!r}")


def parse_pattern(text: str) -> Pattern:
    head: tuple[str, ...] = ()
    if m := re.match(r"\s*select\s+((?:\?\w+\s*)+)(?:where)?", text):
        head = tuple(v[1:] for v in m[1].split())
        text = text[m.end() :]
    items: list[Item] = []
    at = 0
    while text[at:].strip():
        m = _PART.match(text, at)
        if not m:
            raise PatternError(f"can't read: {text[at:][:40]!r}")
        name, args = m[1], [a.strip() for a in m[2].split(",")]
        if not name and len(args) == 3:
            items.append(Edge(*map(_term, args)))
        elif name in _CLAUSES and len(args) in (3, 4):
            if not args[1].isdigit():
                raise PatternError(f"k must be a whole number: {args[1]!r}")
            items.append(_CLAUSES[name](_term(args[0]), int(args[1]), _term(args[2]), *args[3:]))
        elif name == "within" and len(args) in (3, 4):
            items.append(Within(_term(args[0]), float(args[1]), _term(args[2]), *args[3:]))
        else:
            raise PatternError(f"unknown part: {m[0].strip()!r}")
        at = m.end()
    return Pattern(tuple(items), head)
