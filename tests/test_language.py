import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pathviews.lang import automata as A
from pathviews.lang import regex as R
from pathviews.lang import transducer as T
from pathviews.plans import rewriting as P
from pathviews.registry.language import brute_words

AB = ("a", "b")
expressions = st.recursive(
    st.sampled_from(["a", "b", "_", "()"]),
    lambda e: st.one_of(st.tuples(e, e).map(lambda x: f"({x[0]}).({x[1]})"), st.tuples(e, e).map(lambda x: f"({x[0]})+({x[1]})"), e.map(lambda x: f"({x})*")),
    max_leaves=5,
)


@given(expressions)
@settings(max_examples=60, deadline=None)
def test_automata_accept_what_python_regexes_match(text):
    d = P.language(text, AB)
    assert set(A.words(d, 4)) == brute_words(text, AB, 4)
    assert set(A.words(A.complement(d, AB), 3)) == {w for k in range(4) for w in itertools.product(AB, repeat=k)} - brute_words(text, AB, 3)


@given(expressions, expressions)
@settings(max_examples=40, deadline=None)
def test_operations_and_containment(x, y):
    a, b = P.language(x, AB), P.language(y, AB)
    wa, wb = brute_words(x, AB, 4), brute_words(y, AB, 4)
    assert set(A.words(A.union(a, b), 4)) == wa | wb
    assert set(A.words(A.intersect(a, b), 4)) == wa & wb
    assert set(A.words(A.minus(a, b), 4)) == wa - wb
    missing = A.missing_word(a, b)
    assert (missing is None) == A.is_empty(A.minus(a, b))
    if missing is not None:
        assert a.accepts(missing) and not b.accepts(missing)


@pytest.mark.parametrize("text", ["a.", "(a", "a)", "*a", "a + + b", "a..b", "{2}"])
def test_bad_expressions(text):
    with pytest.raises(R.RegexError):
        R.parse_regex(text)


def test_budget():
    with pytest.raises(A.StateBudgetExceeded):
        P.language("(a+b)*.a.(a+b)^8", AB, budget=50)


def test_composition_and_inverse():
    views = {"m": P.language("a.b", AB).nfa()}
    replace = T.replacement_transducer(views, AB)
    assert replace.outputs("abab") == {tuple("abab"), ("m", "a", "b"), ("a", "b", "m"), ("m", "m")}
    back = T.compose(replace, T.expansion_transducer(views, AB))
    assert back.outputs("ab") == {("a", "b")}
    assert replace.inverse().outputs(("m",)) == {("a", "b")}


def test_finiteness_and_counts():
    assert A.is_finite(P.language("a.b + a^5", AB)) and not A.is_finite(P.language("a.b*", AB))
    assert A.counts_by_length(P.language("(a+b)*", AB), 5) == [1, 2, 4, 8, 16, 32]
    assert A.shortest_word(P.language("a.a + b", AB)) == ("b",)
    assert A.shortest_word(P.language("!", AB)) is None
