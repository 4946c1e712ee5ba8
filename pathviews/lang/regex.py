"""Regular expressions over edge labels: parser and position automaton.

Syntax: names of letters, digits and ``_ - : @`` inside; ``.`` concatenates, ``+`` unites, postfix ``*``, ``?``, ``^+``,
``^5``, ``{n}`` and ``{n,m}`` repeat; ``_`` alone is any label; ``()`` is the empty word and ``!`` the empty language.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pathviews.lang.automata import Nfa

ANY = "_"
TOKEN = re.compile(r"\s*(?:(\^\+)|(\^\d+)|(\{\d+(?:,\d*)?\})|([A-Za-z0-9$#~][\w:@\-$#~]*|_[A-Za-z0-9]\w*)|(_)|([.+*?()!]))")


class RegexError(ValueError):
    """An expression that can't be read."""


@dataclass(frozen=True)
class Regex:
    """kind: empty, epsilon, symbol, any, cat, alt, star."""

    kind: str
    symbol: str = ""
    parts: tuple[Regex, ...] = ()

    def symbols(self) -> set[str]:
        own = {self.symbol} if self.kind == "symbol" else set()
        return own.union(*(p.symbols() for p in self.parts))

    def has_any(self) -> bool:
        return self.kind == "any" or any(p.has_any() for p in self.parts)

    def __str__(self) -> str:
        match self.kind:
            case "empty":
                return "!"
            case "epsilon":
                return "()"
            case "symbol":
                return self.symbol
            case "any":
                return ANY
            case "cat":
                return ".".join(f"({p})" if p.kind == "alt" else str(p) for p in self.parts)
            case "alt":
                return " + ".join(map(str, self.parts))
            case _:
                return f"({self.parts[0]})*"


EMPTY, EPSILON, ANY_LABEL = Regex("empty"), Regex("epsilon"), Regex("any")


def symbol(name: str) -> Regex:
    return Regex("symbol", name)


def cat(*parts: Regex) -> Regex:
    flat: list[Regex] = []
    for p in parts:
        if p.kind == "empty":
            return EMPTY
        flat += p.parts if p.kind == "cat" else [] if p.kind == "epsilon" else [p]
    return EPSILON if not flat else flat[0] if len(flat) == 1 else Regex("cat", "", tuple(flat))


def alt(*parts: Regex) -> Regex:
    flat: list[Regex] = []
    for p in parts:
        for q in p.parts if p.kind == "alt" else (p,):
            if q.kind != "empty" and q not in flat:
                flat.append(q)
    return EMPTY if not flat else flat[0] if len(flat) == 1 else Regex("alt", "", tuple(flat))


def star(r: Regex) -> Regex:
    return EPSILON if r.kind in ("empty", "epsilon") else r if r.kind == "star" else Regex("star", "", (r,))


def word(*names: str) -> Regex:
    return cat(*map(symbol, names))


def parse_regex(text: str) -> Regex:
    tokens: list[str] = []
    at = 0
    text = text.rstrip()
    while at < len(text):
        m = TOKEN.match(text, at)
        if not m:
            raise RegexError(f"can't read {text[at:]!r}")
        tokens.append(m[0].strip())
        at = m.end()
    place = 0

    def peek() -> str:
        return tokens[place] if place < len(tokens) else ""

    def take() -> str:
        nonlocal place
        place += 1
        return tokens[place - 1]

    def union() -> Regex:
        parts = [chain()]
        while peek() == "+":
            take()
            parts.append(chain())
        return alt(*parts)

    def chain() -> Regex:
        parts = [power()]
        while peek() == ".":
            take()
            parts.append(power())
        return cat(*parts)

    def power() -> Regex:
        r = atom()
        while True:
            t = peek()
            if t == "*":
                r = star(r)
            elif t == "?":
                r = alt(r, EPSILON)
            elif t == "^+":
                r = cat(r, star(r))
            elif t.startswith("^"):
                r = cat(*[r] * int(t[1:]))
            elif t.startswith("{"):
                low, comma, high = t[1:-1].partition(",")
                need = [r] * int(low)
                if comma and not high:
                    r = cat(*need, star(r))
                else:
                    r = cat(*need, *[alt(r, EPSILON)] * (int(high or low) - int(low)))
            else:
                return r
            take()

    def atom() -> Regex:
        if place >= len(tokens):
            raise RegexError(f"{text!r} ends early")
        t = take()
        if t == "(":
            if peek() == ")":
                take()
                return EPSILON
            r = union()
            if place >= len(tokens) or take() != ")":
                raise RegexError(f"{text!r} lacks a closing parenthesis")
            return r
        if t == "!":
            return EMPTY
        if t == ANY:
            return ANY_LABEL
        if t in ".+*?)" or t[0] in "^{":
            raise RegexError(f"{t!r} stands where a label should in {text!r}")
        return symbol(t)

    r = union()
    if place < len(tokens):
        raise RegexError(f"{tokens[place]!r} is left over in {text!r}")
    return r


def to_nfa(r: Regex, labels: tuple[str, ...]) -> Nfa:
    """Position automaton without empty moves; ``_`` stands for every one of ``labels``."""
    names: list[tuple[str, ...]] = [()]
    follow: list[set[int]] = [set()]

    def walk(r: Regex) -> tuple[bool, set[int], set[int]]:
        if r.kind in ("empty", "epsilon"):
            return r.kind == "epsilon", set(), set()
        if r.kind in ("symbol", "any"):
            names.append((r.symbol,) if r.kind == "symbol" else labels)
            follow.append(set())
            i = len(names) - 1
            return False, {i}, {i}
        if r.kind == "alt":
            found = [walk(p) for p in r.parts]
            return any(f[0] for f in found), set().union(*(f[1] for f in found)), set().union(*(f[2] for f in found))
        if r.kind == "star":
            _, first, last = walk(r.parts[0])
            for i in last:
                follow[i] |= first
            return True, first, last
        empty, first, last = True, set(), set()
        for p in r.parts:
            e, f, l = walk(p)
            for i in last:
                follow[i] |= f
            first = first | f if empty else first
            last = last | l if e else l
            empty = empty and e
        return empty, first, last

    empty, first, last = walk(r)
    follow[0] = first
    arcs: list[dict[str, set[int]]] = [{} for _ in names]
    for i, after in enumerate(follow):
        for j in after:
            for s in names[j]:
                arcs[i].setdefault(s, set()).add(j)
    return Nfa(arcs, {0}, last | ({0} if empty else set()))
