"""Finite automata: subset construction under a state budget, minimisation, boolean operations, enumeration."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

DEFAULT_BUDGET = 50_000


class StateBudgetExceeded(RuntimeError):
    """A construction needed more states than allowed."""


@dataclass
class Nfa:
    """States 0 .. n-1 without empty moves."""

    arcs: list[dict[str, set[int]]]
    starts: set[int]
    finals: set[int]

    def accepts(self, word: Iterable[str]) -> bool:
        now = set(self.starts)
        for s in word:
            now = set().union(*(self.arcs[p].get(s, ()) for p in now))
        return bool(now & self.finals)

    def size(self) -> tuple[int, int]:
        return len(self.arcs), sum(len(q) for a in self.arcs for q in a.values())


@dataclass
class Dfa:
    """Start state 0; a missing arc rejects."""

    arcs: list[dict[str, int]]
    finals: set[int]
    alphabet: tuple[str, ...] = field(default=())

    def accepts(self, word: Iterable[str]) -> bool:
        p = 0
        for s in word:
            p = self.arcs[p].get(s, -1)
            if p < 0:
                return False
        return p in self.finals

    def nfa(self) -> Nfa:
        return Nfa([{s: {q} for s, q in a.items()} for a in self.arcs], {0}, set(self.finals))

    def size(self) -> tuple[int, int]:
        return len(self.arcs), sum(map(len, self.arcs))


def determinize(n: Nfa, alphabet: Iterable[str], budget: int = DEFAULT_BUDGET) -> Dfa:
    start = frozenset(n.starts)
    number = {start: 0}
    arcs: list[dict[str, int]] = [{}]
    queue = deque([start])
    while queue:
        group = queue.popleft()
        moves: dict[str, set[int]] = {}
        for p in group:
            for s, after in n.arcs[p].items():
                moves.setdefault(s, set()).update(after)
        for s, after in moves.items():
            to = frozenset(after)
            if to not in number:
                if len(number) >= budget:
                    raise StateBudgetExceeded(f"more than {budget} states")
                number[to] = len(arcs)
                arcs.append({})
                queue.append(to)
            arcs[number[group]][s] = number[to]
    return Dfa(arcs, {i for g, i in number.items() if g & n.finals}, tuple(alphabet))


def useful(d: Dfa) -> Dfa:
    """Only states that are reachable and from which a final state is; the start always stays."""
    seen, queue = {0}, [0]
    while queue:
        for q in d.arcs[queue.pop()].values():
            if q not in seen:
                seen.add(q)
                queue.append(q)
    back: dict[int, set[int]] = {}
    for p in seen:
        for q in d.arcs[p].values():
            back.setdefault(q, set()).add(p)
    live = set(d.finals) & seen
    queue = list(live)
    while queue:
        for p in back.get(queue.pop(), ()):
            if p not in live:
                live.add(p)
                queue.append(p)
    order = [0, *sorted((live & seen) - {0})]
    number = {p: i for i, p in enumerate(order)}
    arcs = [{s: number[q] for s, q in d.arcs[p].items() if q in live} if p in live else {} for p in order]
    return Dfa(arcs, {number[p] for p in d.finals & live}, d.alphabet)


def minimize(d: Dfa) -> Dfa:
    """The least automaton of the same language, useless states removed (partition refinement by splitters)."""
    d = useful(d)
    n = len(d.arcs)
    sink = n
    symbols = sorted({s for a in d.arcs for s in a})
    back: dict[str, dict[int, list[int]]] = {s: {} for s in symbols}
    for p in range(n):
        for s in symbols:
            back[s].setdefault(d.arcs[p].get(s, sink), []).append(p)
    for s in symbols:
        back[s].setdefault(sink, []).append(sink)
    rest = (set(range(n)) | {sink}) - d.finals
    blocks: list[set[int]] = [b for b in (set(d.finals), rest) if b]
    of = {p: i for i, b in enumerate(blocks) for p in b}
    work = {(i, s) for i in range(len(blocks)) for s in symbols}
    while work:
        i, s = work.pop()
        touched: dict[int, set[int]] = {}
        for q in blocks[i]:
            for p in back[s].get(q, ()):
                touched.setdefault(of[p], set()).add(p)
        for j, part in touched.items():
            if len(part) == len(blocks[j]):
                continue
            other = blocks[j] - part
            small, large = (part, other) if len(part) <= len(other) else (other, part)
            blocks[j] = large
            blocks.append(small)
            k = len(blocks) - 1
            for p in small:
                of[p] = k
            for t in symbols:
                work.add((k, t))
    arcs: list[dict[str, int]] = [{} for _ in blocks]
    for i, b in enumerate(blocks):
        p = min(b)
        if p != sink:
            arcs[i] = {s: of[q] for s, q in d.arcs[p].items()}
    # numbered breadth-first by symbol, so equal languages give equal tables
    number, order = {of[0]: 0}, [of[0]]
    for i in order:
        for s in sorted(arcs[i]):
            if arcs[i][s] not in number:
                number[arcs[i][s]] = len(order)
                order.append(arcs[i][s])
    out = Dfa([{s: number[q] for s, q in arcs[i].items()} for i in order], {number[i] for i in order if blocks[i] & d.finals}, d.alphabet)
    return useful(out)


def complete(d: Dfa, alphabet: Iterable[str]) -> Dfa:
    symbols = tuple(alphabet)
    sink = len(d.arcs)
    arcs = [{s: a.get(s, sink) for s in symbols} for a in d.arcs] + [{s: sink for s in symbols}]
    return Dfa(arcs, set(d.finals), symbols)


def complement(d: Dfa, alphabet: Iterable[str]) -> Dfa:
    c = complete(d, alphabet)
    return Dfa(c.arcs, set(range(len(c.arcs))) - c.finals, c.alphabet)


def product(a: Dfa, b: Dfa, keep: str, alphabet: Iterable[str] | None = None, budget: int = DEFAULT_BUDGET) -> Dfa:
    """``keep``: and, or, minus."""
    symbols = tuple(alphabet if alphabet is not None else dict.fromkeys((*a.alphabet, *b.alphabet)))
    number = {(0, 0): 0}
    arcs: list[dict[str, int]] = [{}]
    finals: set[int] = set()
    queue = deque([(0, 0)])
    while queue:
        p, q = queue.popleft()
        i = number[p, q]
        x, y = p in a.finals, q in b.finals
        if (x and y) if keep == "and" else (x or y) if keep == "or" else (x and not y):
            finals.add(i)
        mine, other = (a.arcs[p] if p >= 0 else {}), (b.arcs[q] if q >= 0 else {})
        for s in mine.keys() | other.keys() if keep == "or" else mine.keys():
            to = (mine.get(s, -1), other.get(s, -1))
            if keep == "and" and to[1] < 0:
                continue
            if to not in number:
                if len(number) >= budget:
                    raise StateBudgetExceeded(f"more than {budget} states")
                number[to] = len(arcs)
                arcs.append({})
                queue.append(to)
            arcs[i][s] = number[to]
    return Dfa(arcs, finals, symbols)


def intersect(a: Dfa, b: Dfa) -> Dfa:
    return minimize(product(a, b, "and"))


def union(a: Dfa, b: Dfa) -> Dfa:
    return minimize(product(a, b, "or"))


def minus(a: Dfa, b: Dfa) -> Dfa:
    return minimize(product(a, b, "minus"))


def concat(a: Dfa, b: Dfa) -> Dfa:
    shift = len(a.arcs)
    arcs = [{s: {q} for s, q in x.items()} for x in a.arcs] + [{s: {q + shift} for s, q in x.items()} for x in b.arcs]
    for p in a.finals:
        for s, q in b.arcs[0].items():
            arcs[p].setdefault(s, set()).add(q + shift)
    finals = {q + shift for q in b.finals} | (set(a.finals) if 0 in b.finals else set())
    return minimize(determinize(Nfa(arcs, {0}, finals), dict.fromkeys((*a.alphabet, *b.alphabet))))


def star(a: Dfa) -> Dfa:
    arcs = [{s: {q} for s, q in x.items()} for x in a.arcs] + [{s: {q} for s, q in a.arcs[0].items()}]
    for p in a.finals:
        for s, q in a.arcs[0].items():
            arcs[p].setdefault(s, set()).add(q)
    top = len(a.arcs)
    return minimize(determinize(Nfa(arcs, {top}, set(a.finals) | {top}), a.alphabet))


def reverse(a: Dfa) -> Dfa:
    arcs: list[dict[str, set[int]]] = [{} for _ in a.arcs]
    for p, x in enumerate(a.arcs):
        for s, q in x.items():
            arcs[q].setdefault(s, set()).add(p)
    return minimize(determinize(Nfa(arcs, set(a.finals), {0}), a.alphabet))


def is_empty(d: Dfa) -> bool:
    return not useful(d).finals


def has_epsilon(d: Dfa) -> bool:
    return 0 in d.finals


def is_finite(d: Dfa) -> bool:
    u = useful(d)
    colour = [0] * len(u.arcs)
    for root in range(len(u.arcs)):
        stack = [(root, iter(u.arcs[root].values()))] if not colour[root] else []
        if stack:
            colour[root] = 1
        while stack:
            p, rest = stack[-1]
            q = next(rest, None)
            if q is None:
                colour[p] = 2
                stack.pop()
            elif colour[q] == 1:
                return False
            elif not colour[q]:
                colour[q] = 1
                stack.append((q, iter(u.arcs[q].values())))
    return True


def missing_word(part: Nfa | Dfa, whole: Nfa | Dfa, budget: int = DEFAULT_BUDGET) -> tuple[str, ...] | None:
    """A shortest word of ``part`` that ``whole`` lacks, or None. Pairs whose second set has a seen subset are pruned."""
    a, b = (x.nfa() if isinstance(x, Dfa) else x for x in (part, whole))
    kept: dict[int, list[frozenset[int]]] = {}
    queue: deque[tuple[int, frozenset[int], tuple[str, ...]]] = deque()
    count = 0

    def add(p: int, group: frozenset[int], path: tuple[str, ...]) -> None:
        nonlocal count
        own = kept.setdefault(p, [])
        if any(k <= group for k in own):
            return
        own[:] = [k for k in own if not group <= k] + [group]
        count += 1
        if count > budget:
            raise StateBudgetExceeded(f"more than {budget} states")
        queue.append((p, group, path))

    for p in sorted(a.starts):
        add(p, frozenset(b.starts), ())
    while queue:
        p, group, path = queue.popleft()
        if p in a.finals and not group & b.finals:
            return path
        for s in sorted(a.arcs[p]):
            after = frozenset().union(*(b.arcs[q].get(s, ()) for q in group))
            for q in sorted(a.arcs[p][s]):
                add(q, after, (*path, s))
    return None


def includes(whole: Nfa | Dfa, part: Nfa | Dfa) -> bool:
    return missing_word(part, whole) is None


def equivalent(a: Dfa, b: Dfa) -> bool:
    return includes(a, b) and includes(b, a)


def words(d: Dfa, longest: int) -> Iterator[tuple[str, ...]]:
    """Accepted words up to a length, by length and then alphabetically."""
    u = useful(d)
    layer = [((), 0)]
    for n in range(longest + 1):
        for w, p in layer:
            if p in u.finals:
                yield w
        if n == longest:
            return
        layer = [((*w, s), u.arcs[p][s]) for w, p in layer for s in sorted(u.arcs[p])]


def counts_by_length(d: Dfa, longest: int) -> list[int]:
    u = useful(d)
    now, out = {0: 1}, []
    for _ in range(longest + 1):
        out.append(sum(n for p, n in now.items() if p in u.finals))
        after: dict[int, int] = {}
        for p, n in now.items():
            for q in u.arcs[p].values():
                after[q] = after.get(q, 0) + n
        now = after
    return out


def shortest_word(d: Dfa) -> tuple[str, ...] | None:
    return missing_word(d, Nfa([{}], {0}, set()))


def from_words(found: Iterable[Iterable[str]], alphabet: Iterable[str] = ()) -> Dfa:
    arcs: list[dict[str, int]] = [{}]
    finals: set[int] = set()
    seen: dict[str, None] = dict.fromkeys(alphabet)
    for w in found:
        p = 0
        for s in w:
            seen[s] = None
            if s not in arcs[p]:
                arcs[p][s] = len(arcs)
                arcs.append({})
            p = arcs[p][s]
        finals.add(p)
    return minimize(Dfa(arcs, finals, tuple(seen)))
