"""Rewritings of a path query using views, and the tests that tell them apart.

A mixed word is a word over labels and view names. The contained set holds every mixed word all of whose expansions lie in
the query. The saturated rewriting keeps those words of it with no factor that could still be replaced by a view name
without leaving it; the exhausted one those with no factor in a view language at all; the view-only and
alphabet-restricted ones those over fewer symbols.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pathviews.lang.automata import (
    DEFAULT_BUDGET,
    Dfa,
    Nfa,
    StateBudgetExceeded,
    complement,
    determinize,
    has_epsilon,
    includes,
    is_empty,
    minimize,
    minus,
    missing_word,
    product,
    useful,
)
from pathviews.lang.regex import Regex, parse_regex, to_nfa
from pathviews.lang.transducer import (
    context_transducer,
    delimiting_transducer,
    erasing_transducer,
    expansion_transducer,
    replacement_transducer,
    single_expansion_transducer,
)

OTHER = "~other"
HOLE = "~hole"


class ViewError(ValueError):
    """A view that can't be used: it has the empty word, or no word."""


@dataclass
class Setting:
    """A query and its views over one alphabet, as minimal automata."""

    query: Dfa
    views: dict[str, Dfa]
    labels: tuple[str, ...]
    budget: int = DEFAULT_BUDGET

    @property
    def alphabet(self) -> tuple[str, ...]:
        return (*self.labels, *self.views)

    def view_nfas(self) -> dict[str, Nfa]:
        return {name: d.nfa() for name, d in self.views.items()}


def fold_alphabet(expressions: Iterable[Regex], labels: Iterable[str] | None = None) -> tuple[str, ...]:
    """The labels named anywhere, and one symbol for all others if a wildcard makes them matter."""
    expressions = list(expressions)
    named = sorted(set().union(*(e.symbols() for e in expressions)))
    rest = labels is None or set(labels) - set(named)
    return (*named, OTHER) if rest and any(e.has_any() for e in expressions) else tuple(named)


def language(expression: str | Regex, labels: tuple[str, ...], budget: int = DEFAULT_BUDGET) -> Dfa:
    r = parse_regex(expression) if isinstance(expression, str) else expression
    return minimize(determinize(to_nfa(r, labels), labels, budget))


def setting(query: str | Regex, views: dict[str, str | Regex], labels: Iterable[str] | None = None, on_epsilon: str = "error", budget: int = DEFAULT_BUDGET) -> Setting:
    """Parses and checks. A view with the empty word is an error, or loses it with ``on_epsilon="strip"``."""
    q = parse_regex(query) if isinstance(query, str) else query
    vs = {n: parse_regex(v) if isinstance(v, str) else v for n, v in views.items()}
    folded = fold_alphabet([q, *vs.values()], labels)
    if clash := set(folded) & set(vs):
        raise ViewError(f"{sorted(clash)} are both labels and views")
    found = {}
    for name, v in vs.items():
        d = language(v, folded, budget)
        if has_epsilon(d):
            if on_epsilon != "strip":
                raise ViewError(f"view {name} has the empty word")
            d = minus(d, Dfa([{}], {0}, folded))
        if is_empty(d):
            raise ViewError(f"view {name} has no word")
        found[name] = d
    return Setting(language(q, folded, budget), found, folded, budget)


def expand(mixed: Dfa | Nfa, s: Setting) -> Nfa:
    """All words that a mixed language stands for."""
    return expansion_transducer(s.view_nfas(), s.labels).image(mixed)


def expand_one(mixed: Dfa | Nfa, s: Setting) -> Nfa:
    """Mixed words with exactly one view name expanded."""
    return single_expansion_transducer(s.view_nfas(), s.labels).image(mixed)


def _view_steps(d: Dfa, view: Dfa) -> list[set[int]]:
    """For each state of a complete automaton, where words of the view lead."""
    out = []
    for p in range(len(d.arcs)):
        seen = {(p, 0)}
        stack = [(p, 0)]
        while stack:
            x, v = stack.pop()
            for s, w in view.arcs[v].items():
                to = (d.arcs[x][s], w)
                if to not in seen:
                    seen.add(to)
                    stack.append(to)
        out.append({x for x, v in seen if v in view.finals})
    return out


def replaced(d: Dfa, s: Setting, views: dict[str, Dfa] | None = None, symbols: tuple[str, ...] | None = None) -> Nfa:
    """The image under replacement of any number of view words: each view adds an arc over all its words' steps.

    The same language as the replacement transducer's image (tested), without its walking states.
    """
    c = Dfa(complement(complement(d, symbols or s.labels), symbols or s.labels).arcs, d.finals, d.alphabet)
    arcs: list[dict[str, set[int]]] = [{x: {q} for x, q in a.items()} for a in c.arcs]
    for name, view in (views or s.views).items():
        for p, after in enumerate(_view_steps(c, view)):
            if after:
                arcs[p].setdefault(name, set()).update(after)
    return Nfa(arcs, {0}, set(d.finals))


def contained(s: Setting) -> Dfa:
    """Every mixed word whose expansions all lie in the query."""
    outside = complement(s.query, s.labels)
    image = replaced(Dfa(outside.arcs, outside.finals, s.labels), s)
    return minimize(complement(determinize(image, s.alphabet, s.budget), s.alphabet))


def contained_by_transducer(s: Setting) -> Dfa:
    """The same by the replacement transducer itself."""
    outside = complement(s.query, s.labels)
    image = replacement_transducer(s.view_nfas(), s.labels).image(outside)
    return minimize(complement(determinize(image, s.alphabet, s.budget), s.alphabet))


def _over(d: Dfa, symbols: Iterable[str]) -> Dfa:
    keep = set(symbols)
    return minimize(Dfa([{x: q for x, q in a.items() if x in keep} for a in d.arcs], set(d.finals), d.alphabet))


def identity(s: Setting) -> Dfa:
    return s.query


def view_only(s: Setting) -> Dfa:
    return _over(contained(s), s.views)


def alphabet_restricted(s: Setting, keep: Iterable[str]) -> Dfa:
    return _over(contained(s), (*s.views, *keep))


def exhausted(s: Setting) -> Dfa:
    """Words of the contained set without any factor in a view language."""
    every = s.alphabet
    arcs: list[dict[str, set[int]]] = [{x: {0} for x in every}, {x: {1} for x in every}]
    finals = {1}
    for view in s.views.values():
        shift = len(arcs)
        arcs += [{} for _ in view.arcs]
        for p, moves in enumerate(view.arcs):
            for x, q in moves.items():
                for source in [p + shift] + [0] * (p == 0):
                    arcs[source].setdefault(x, set()).add(q + shift)
                    if q in view.finals:
                        arcs[source][x].add(1)
    factors = determinize(Nfa(arcs, {0}, finals), every, s.budget)
    return minus(contained(s), minimize(factors))


def saturated(s: Setting, method: str = "direct") -> Dfa:
    """Words of the contained set without an eligible factor.

    direct: subtract the words got by expanding exactly one view name of a word of the contained set.
    paired: mark one hole whose every filling stays contained, fill it with its contexts in place, subtract.
    split: the same with left and right contexts taken separately; may subtract too much and lose exactness.
    """
    whole = contained(s)
    if method == "direct":
        return minus(whole, determinize(expand_one(whole, s), s.alphabet, s.budget))
    result = whole
    for name in s.views:
        hole = one_hole(whole, s, name)
        if method == "paired":
            filled = expansion_transducer({HOLE: s.views[name].nfa()}, s.alphabet).image(hole)
        elif method == "split":
            left, right = left_contexts(hole, s), right_contexts(hole, s)
            filled = _joined(left, s.views[name], right)
        else:
            raise ValueError(f"no method {method}")
        result = minus(result, determinize(filled, s.alphabet, s.budget))
    return result


def one_hole(whole: Dfa, s: Setting, view: str) -> Dfa:
    """Words with one hole such that filling it with any word of the view gives a word of ``whole``."""
    outside = complement(whole, s.alphabet)
    image = replaced(Dfa(outside.arcs, outside.finals, s.alphabet), s, {HOLE: s.views[view]}, s.alphabet)
    marked = (*s.alphabet, HOLE)
    good = complement(determinize(image, marked, s.budget), marked)
    single = Dfa([{**{x: 0 for x in s.alphabet}, HOLE: 1}, {x: 1 for x in s.alphabet}], {1}, marked)
    return minimize(product(good, single, "and", marked, s.budget))


def left_contexts(hole: Dfa, s: Setting) -> Dfa:
    return minimize(determinize(context_transducer("left", HOLE, s.alphabet).image(hole), s.alphabet, s.budget))


def right_contexts(hole: Dfa, s: Setting) -> Dfa:
    return minimize(determinize(context_transducer("right", HOLE, s.alphabet).image(hole), s.alphabet, s.budget))


def _joined(*parts: Dfa) -> Nfa:
    arcs: list[dict[str, set[int]]] = []
    ends: set[int] = set()
    starts: set[int] = set()
    for i, d in enumerate(parts):
        shift = len(arcs)
        arcs += [{x: {q + shift} for x, q in a.items()} for a in d.arcs]
        if i == 0:
            starts = {0}
        else:
            for e in ends:
                for x, q in d.arcs[0].items():
                    arcs[e].setdefault(x, set()).add(q + shift)
        own = {q + shift for q in d.finals}
        ends = own | (ends if i and 0 in d.finals else set())
    return Nfa(arcs, starts, ends)


# --- tests -----------------------------------------------------------------------------------------------------------


def is_rewriting(mixed: Dfa, s: Setting) -> bool:
    return includes(s.query, expand(mixed, s))


def exactness(mixed: Dfa, s: Setting) -> tuple[bool, tuple[str, ...] | None]:
    """Whether the rewriting stands for the whole query, and a word it misses (or has too much) if not."""
    e = expand(mixed, s)
    missing = missing_word(s.query, e)
    if missing is None:
        missing = missing_word(e, s.query)
    return missing is None, missing


def is_exact(mixed: Dfa, s: Setting) -> bool:
    return exactness(mixed, s)[0]


def is_unrestricted_maximal(mixed: Dfa, s: Setting) -> bool:
    """No word has a factor in a view language."""
    for w in s.views.values():
        arcs: list[dict[str, set[int]]] = [{x: {0} for x in s.alphabet}] + [{} for _ in w.arcs]
        for p, moves in enumerate(w.arcs):
            for x, q in moves.items():
                arcs[p + 1].setdefault(x, set()).add(q + 1)
                if p == 0:
                    arcs[0][x].add(q + 1)
        for f in w.finals:
            for x in s.alphabet:
                arcs[f + 1].setdefault(x, set()).add(f + 1)
        if _meets(mixed.nfa(), Nfa(arcs, {0}, {f + 1 for f in w.finals})):
            return False
    return True


def _meets(a: Nfa, b: Nfa) -> bool:
    seen = {(p, q) for p in a.starts for q in b.starts}
    stack = list(seen)
    while stack:
        p, q = stack.pop()
        if p in a.finals and q in b.finals:
            return True
        for x, after in a.arcs[p].items():
            for to in itertools.product(after, b.arcs[q].get(x, ())):
                if to not in seen:
                    seen.add(to)
                    stack.append(to)
    return False


def is_saturated(mixed: Dfa, s: Setting) -> bool:
    """No word of the rewriting has an eligible factor."""
    return not _meets(mixed.nfa(), expand_one(contained(s), s))


def precedes(first: Dfa, second: Dfa, s: Setting, within_query: bool = False) -> bool:
    """Whether replacing some view words of ``first`` gives ``second``: each word of the second comes from one of the
    first, and each word of the first leads to one of the second. ``within_query``: both must be rewritings."""
    if within_query and not (is_rewriting(first, s) and is_rewriting(second, s)):
        return False
    mark = replacement_transducer(s.view_nfas(), s.alphabet)
    return includes(mark.image(first), second) and includes(mark.inverse().image(second), first)


def order_equivalent(first: Dfa, second: Dfa, s: Setting, within_query: bool = False) -> bool:
    return precedes(first, second, s, within_query) and precedes(second, first, s, within_query)


def eligible_factors(word: tuple[str, ...], s: Setting) -> list[tuple[str, int, int, tuple[str, ...]]]:
    """(view, start, end, word after replacing) for every eligible factor of a mixed word."""
    whole = contained(s)
    found = []
    for name, view in s.views.items():
        for i in range(len(word)):
            for j in range(i + 1, len(word) + 1):
                after = (*word[:i], name, *word[j:])
                if view.accepts(word[i:j]) and whole.accepts(after):
                    found.append((name, i, j, after))
    return found


# --- choices ---------------------------------------------------------------------------------------------------------

METHODS: dict[str, Callable[[Setting], Dfa]] = {
    "view_only": view_only,
    "exhausted": exhausted,
    "saturated": saturated,
    "contained": contained,
    "identity": identity,
}


def search_alphabet(s: Setting, cost: Callable[[tuple[str, ...]], float] | None = None, strategy: str = "levelwise") -> tuple[tuple[str, ...], list[tuple[str, ...]], int]:
    """(cheapest label subset with an exact restricted rewriting, all minimal ones, subsets tried).

    Exactness only grows with the subset, so levelwise search skips supersets of those found. The subset of all labels
    always succeeds.
    """
    cost = cost or len
    whole = contained(s)
    minimal: list[tuple[str, ...]] = []
    exact: list[tuple[str, ...]] = []
    tried = 0
    for n in range(len(s.labels) + 1):
        for keep in itertools.combinations(s.labels, n):
            above = any(set(m) <= set(keep) for m in minimal)
            if above and strategy == "levelwise":
                continue
            tried += 1
            if is_exact(_over(whole, (*s.views, *keep)), s):
                exact.append(keep)
                if not above:
                    minimal.append(keep)
    best = min(exact, key=lambda k: (cost(k), k))
    return best, minimal, tried


def trim(mixed: Dfa, s: Setting, weights: dict[str, float] | None = None) -> Dfa:
    """Drops label arcs, heaviest first, while the rewriting stays exact."""
    weights = weights or {}
    d = mixed
    arcs = [(p, x) for p, a in enumerate(d.arcs) for x in a if x in s.labels]
    for p, x in sorted(arcs, key=lambda a: (-weights.get(a[1], 1.0), a)):
        less = Dfa([{y: q for y, q in a.items() if (i, y) != (p, x)} for i, a in enumerate(d.arcs)], set(d.finals), d.alphabet)
        if missing_word(s.query, expand(useful(less), s)) is None:
            d = less
    return minimize(d)


#: Label subsets that the fallback tries, smallest first.
FALLBACK_SUBSETS = 256


def rewrite(query: str, views: dict[str, str], labels: Iterable[str] | None = None, budget: int = DEFAULT_BUDGET) -> tuple[str, Dfa, Setting]:
    """(method, rewriting, setting), always exact: saturated if it fits the budget, else restricted to the fewest labels
    that suffice within budget and ``FALLBACK_SUBSETS`` tries, else the query itself."""
    try:
        s = setting(query, views, labels, budget=budget)
        return "saturated", saturated(s), s
    except StateBudgetExceeded:
        pass
    free = setting(query, views, labels)
    s = Setting(free.query, free.views, free.labels, budget)
    try:
        whole = contained(s)
    except StateBudgetExceeded:
        return "identity", identity(free), free
    subsets = itertools.chain.from_iterable(itertools.combinations(s.labels, n) for n in range(len(s.labels)))
    for keep in itertools.islice(subsets, FALLBACK_SUBSETS):
        d = _over(whole, (*s.views, *keep))
        try:
            if is_exact(d, s):
                return "alphabet_restricted", d, s
        except StateBudgetExceeded:  # another subset's test may fit
            continue
    return "identity", identity(free), free


def compare(s: Setting, keep: Iterable[str] | None = None) -> list[dict]:
    """One row per method: whether it is saturated and exact, its states and label arcs."""
    subset = tuple(keep) if keep is not None else search_alphabet(s)[0]
    made = {"view_only": view_only(s), "alphabet_restricted": alphabet_restricted(s, subset), "exhausted": exhausted(s), "saturated": saturated(s)}
    return [
        {"method": m, "saturated": is_saturated(d, s), "exact": is_exact(d, s), "states": len(d.arcs), "label_arcs": sum(x in s.labels for a in d.arcs for x in a)}
        for m, d in made.items()
    ]


def stage_sizes(s: Setting) -> list[tuple[str, int, int]]:
    """(stage, states, arcs) along the construction of the saturated rewriting."""
    outside = complement(s.query, s.labels)
    image = replaced(Dfa(outside.arcs, outside.finals, s.labels), s)
    whole = contained(s)
    one = expand_one(whole, s)
    return [(n, *d.size()) for n, d in (("query", s.query), ("complement", outside), ("image", image), ("contained", whole), ("expand_one", one), ("saturated", saturated(s)))]


def delimited(s: Setting, mark: str = "$") -> Setting:
    """The query cut into view words between marks, and views between marks: exactness of its exhausted rewriting follows
    from exactness of the view-only rewriting of ``s``."""
    cut = delimiting_transducer(s.view_nfas(), mark).image(s.query)
    labels = (*s.labels, mark)
    views = {}
    for name, v in s.views.items():
        arcs = [{mark: 1}] + [{x: q + 1 for x, q in a.items()} for a in v.arcs] + [{}]
        for f in v.finals:
            arcs[f + 1] = {**arcs[f + 1], mark: len(arcs) - 1}
        views[name] = minimize(Dfa(arcs, {len(arcs) - 1}, labels))
    return Setting(minimize(determinize(cut, labels, s.budget)), views, labels, s.budget)


def reduction(s: Setting, mark: str = "$") -> dict[str, bool]:
    """Both sides of the reduction: view-only exact, marks erased give the query back, delimited exhausted exact."""
    d = delimited(s, mark)
    erased = erasing_transducer((mark,), s.labels).image(d.query)
    same = includes(s.query, erased) and includes(erased, s.query)
    return {"view_only_exact": is_exact(view_only(s), s), "erased_equal": same, "delimited_exhausted_exact": is_exact(exhausted(d), d) if not is_empty(d.query) else is_empty(s.query)}


def saturated_by_words(found: set[tuple[str, ...]], views: dict[str, set[tuple[str, ...]]]) -> set[tuple[str, ...]]:
    """The saturated rewriting of a finite language by its definition: collapse factors in all ways, test all expansions."""

    def fits(word: tuple[str, ...]) -> bool:
        parts = [[(x,)] if x not in views else sorted(views[x]) for x in word]
        return all(tuple(itertools.chain.from_iterable(p)) in found for p in itertools.product(*parts))

    seen = set(found)
    stack = list(found)
    while stack:
        w = stack.pop()
        for name, language_ in views.items():
            for v in language_:
                for i in range(len(w) - len(v) + 1):
                    if w[i : i + len(v)] == v:
                        to = (*w[:i], name, *w[i + len(v) :])
                        if to not in seen:
                            seen.add(to)
                            stack.append(to)
    whole = {w for w in seen if fits(w)}
    bad = set()
    for w in whole:
        for name, language_ in views.items():
            for v in language_:
                for i in range(len(w) - len(v) + 1):
                    if w[i : i + len(v)] == v and (*w[:i], name, *w[i + len(v) :]) in whole:
                        bad.add(w)
    return whole - bad
