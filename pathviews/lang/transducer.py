"""Finite transducers: images of words and languages, and the ones that rewriting uses.

An arc reads one symbol or nothing and writes one symbol or nothing.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable
from dataclasses import dataclass

from pathviews.lang.automata import Dfa, Nfa


@dataclass
class Transducer:
    """arcs[p]: (symbol read or "", state, symbol written or "")."""

    arcs: list[list[tuple[str, int, str]]]
    start: int
    finals: set[int]

    def outputs(self, word: Iterable[str], longest: int = 64) -> set[tuple[str, ...]]:
        """All outputs for one word, of bounded length."""
        word = tuple(word)
        seen = {(self.start, 0, ())}
        queue = deque(seen)
        found = set()
        while queue:
            p, at, out = queue.popleft()
            if at == len(word) and p in self.finals:
                found.add(out)
            for read, q, wrote in self.arcs[p]:
                if read and (at == len(word) or word[at] != read):
                    continue
                to = (q, at + bool(read), (*out, wrote) if wrote else out)
                if len(to[2]) <= longest and to not in seen:
                    seen.add(to)
                    queue.append(to)
        return found

    def image(self, language: Nfa | Dfa) -> Nfa:
        """The language of all outputs for words of ``language``: a product, then moves that write nothing are skipped."""
        n = language.nfa() if isinstance(language, Dfa) else language
        number: dict[tuple[int, int], int] = {}
        order: list[tuple[int, int]] = []

        def of(pair: tuple[int, int]) -> int:
            if pair not in number:
                number[pair] = len(order)
                order.append(pair)
            return number[pair]

        starts = {of((self.start, p)) for p in n.starts}
        writes: list[dict[str, set[int]]] = []
        silent: list[set[int]] = []
        i = 0
        while i < len(order):
            t, p = order[i]
            loud: dict[str, set[int]] = {}
            quiet: set[int] = set()
            for read, u, wrote in self.arcs[t]:
                for q in n.arcs[p].get(read, ()) if read else (p,):
                    j = of((u, q))
                    if wrote:
                        loud.setdefault(wrote, set()).add(j)
                    else:
                        quiet.add(j)
            writes.append(loud)
            silent.append(quiet)
            i += 1
        last = {i for i, (t, p) in enumerate(order) if t in self.finals and p in n.finals}
        reach = []
        for i in range(len(order)):
            seen, stack = {i}, [i]
            while stack:
                for j in silent[stack.pop()]:
                    if j not in seen:
                        seen.add(j)
                        stack.append(j)
            reach.append(seen)
        arcs: list[dict[str, set[int]]] = []
        for i in range(len(order)):
            own: dict[str, set[int]] = {}
            for j in reach[i]:
                for s, after in writes[j].items():
                    own.setdefault(s, set()).update(after)
            arcs.append(own)
        return Nfa(arcs, starts, {i for i in range(len(order)) if reach[i] & last})

    def inverse(self) -> Transducer:
        return Transducer([[(w, q, r) for r, q, w in a] for a in self.arcs], self.start, set(self.finals))


def compose(first: Transducer, second: Transducer) -> Transducer:
    """What ``second`` makes of the outputs of ``first``."""
    number = {(first.start, second.start): 0}
    order = [(first.start, second.start)]
    arcs: list[list[tuple[str, int, str]]] = []
    for p, q in order:
        moves = [(r, (u, q), "") for r, u, w in first.arcs[p] if not w] + [("", (p, v), x) for r, v, x in second.arcs[q] if not r]
        moves += [(r, (u, v), x) for r, u, w in first.arcs[p] if w for s, v, x in second.arcs[q] if s == w]
        own = []
        for r, to, x in moves:
            if to not in number:
                number[to] = len(order)
                order.append(to)
            own.append((r, number[to], x))
        arcs.append(own)
    return Transducer(arcs, 0, {i for (p, q), i in number.items() if p in first.finals and q in second.finals})


def _copies(views: dict[str, Nfa], first: int) -> tuple[dict[str, int], int]:
    at, base = first, {}
    for name, n in views.items():
        base[name] = at
        at += len(n.arcs)
    return base, at


def replacement_transducer(views: dict[str, Nfa], copy: Iterable[str]) -> Transducer:
    """Replaces any number of disjoint view words by the view's name, or leaves them: a hub copies symbols; leaving it
    walks a view's automaton in silence, and a step into one of its final states may write the name and return."""
    base, size = _copies(views, 1)
    arcs: list[list[tuple[str, int, str]]] = [[] for _ in range(size)]
    arcs[0] = [(s, 0, s) for s in copy]
    for name, n in views.items():
        for p, moves in enumerate(n.arcs):
            for s, after in moves.items():
                for q in after:
                    for source in ([base[name] + p] if p not in n.starts else [base[name] + p, 0]):
                        arcs[source].append((s, base[name] + q, ""))
                        if q in n.finals:
                            arcs[source].append((s, 0, name))
    return Transducer(arcs, 0, {0})


def expansion_transducer(views: dict[str, Nfa], copy: Iterable[str]) -> Transducer:
    """Replaces every view name by each word of the view, and copies the rest."""
    base, size = _copies(views, 1)
    arcs: list[list[tuple[str, int, str]]] = [[] for _ in range(size)]
    arcs[0] = [(s, 0, s) for s in copy]
    for name, n in views.items():
        arcs[0] += [(name, base[name] + p, "") for p in n.starts]
        for p, moves in enumerate(n.arcs):
            arcs[base[name] + p] += [("", base[name] + q, s) for s, after in moves.items() for q in after]
            if p in n.finals:
                arcs[base[name] + p].append(("", 0, ""))
    return Transducer(arcs, 0, {0})


def single_expansion_transducer(views: dict[str, Nfa], copy: Iterable[str]) -> Transducer:
    """Replaces exactly one occurrence of a view name, and copies the rest, view names included."""
    base, size = _copies(views, 2)
    arcs: list[list[tuple[str, int, str]]] = [[] for _ in range(size)]
    every = (*copy, *views)
    arcs[0], arcs[1] = [(s, 0, s) for s in every], [(s, 1, s) for s in every]
    for name, n in views.items():
        arcs[0] += [(name, base[name] + p, "") for p in n.starts]
        for p, moves in enumerate(n.arcs):
            arcs[base[name] + p] += [("", base[name] + q, s) for s, after in moves.items() for q in after]
            if p in n.finals:
                arcs[base[name] + p].append(("", 1, ""))
    return Transducer(arcs, 0, {1})


def delimiting_transducer(views: dict[str, Nfa], mark: str = "$") -> Transducer:
    """Cuts a word into view words, each between two marks; words that can't be cut whole are dropped."""
    base, size = _copies(views, 1)
    arcs: list[list[tuple[str, int, str]]] = [[] for _ in range(size)]
    for name, n in views.items():
        arcs[0] += [("", base[name] + p, mark) for p in n.starts]
        for p, moves in enumerate(n.arcs):
            arcs[base[name] + p] += [(s, base[name] + q, s) for s, after in moves.items() for q in after]
            if p in n.finals:
                arcs[base[name] + p].append(("", 0, mark))
    return Transducer(arcs, 0, {0})


def erasing_transducer(gone: Iterable[str], copy: Iterable[str]) -> Transducer:
    """Drops some symbols and copies the others."""
    return Transducer([[(s, 0, "") for s in gone] + [(s, 0, s) for s in copy]], 0, {0})


def context_transducer(side: str, marker: str, copy: Iterable[str]) -> Transducer:
    """Of words with one marker, keeps what stands left (or right) of it."""
    copy = tuple(copy)
    left = [(s, 0, s if side == "left" else "") for s in copy] + [(marker, 1, "")]
    return Transducer([left, [(s, 1, "" if side == "left" else s) for s in copy]], 0, {1})
