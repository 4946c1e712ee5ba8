import random

import pytest

from pathviews.lang import automata as A
from pathviews.plans import rewriting as P
from pathviews.registry.language import _setting_of

LETTERS = "ST"


def cases(seed, n):
    rng = random.Random(seed)
    word = lambda most: tuple(rng.choice(LETTERS) for _ in range(rng.randint(1, most)))
    for _ in range(n):
        yield {word(4) for _ in range(rng.randint(1, 5))}, {f"v{j}": {word(3) for _ in range(rng.randint(1, 2))} for j in range(rng.randint(1, 3))}


@pytest.mark.parametrize("seed", range(4))
def test_constructions_on_random_finite_languages(seed):
    for words, views in cases(seed, 60):
        s = _setting_of(words, views)
        d = P.saturated(s)
        assert set(A.words(d, 6)) == P.saturated_by_words(words, views)
        assert P.is_exact(d, s) and P.is_saturated(d, s) and P.is_rewriting(d, s)
        assert A.equivalent(d, P.saturated(s, "paired"))
        assert A.equivalent(P.contained(s), P.contained_by_transducer(s))
        e, v = P.exhausted(s), P.view_only(s)
        assert A.includes(d, e) and A.includes(P.contained(s), d) and A.includes(e, v)
        assert P.is_unrestricted_maximal(e, s)
        if len(views) == 1 and P.is_exact(e, s):
            assert A.equivalent(e, d)
        r = P.reduction(s)
        assert r["view_only_exact"] or not (r["erased_equal"] and r["delimited_exhausted_exact"])


def test_split_contexts_lose_a_word():
    s = P.setting("a.S.b + a.T.b + c.S.d + c.T.d + a.S.d", {"m": "S + T"})
    assert not P.is_exact(P.saturated(s, "split"), s)
    assert P.exactness(P.saturated(s, "split"), s)[1] == ("a", "S", "d")


def test_exact_exhausted_need_not_be_saturated():
    s = P.setting("S.x + S.y + T.x", {"v1": "S + T", "v2": "x + y", "v3": "S.x + T.x", "v4": "S.y"})
    e, d = P.exhausted(s), P.saturated(s)
    assert P.is_exact(e, s) and P.is_exact(d, s) and not A.equivalent(e, d)


def test_infinite_languages_are_exact_and_saturated():
    for q, v in (("(a+b)*.a", {"v": "a.b"}), ("_*.error._*.purchase", {"v": "_*.error"}), ("(a.b)*", {"v": "a.b", "w": "b.a"}), ("a.(b+c)*.d", {"v": "(b+c)^+"})):
        s = P.setting(q, v)
        d = P.saturated(s)
        assert P.is_exact(d, s) and P.is_saturated(d, s)
        t = P.trim(d, s)
        assert P.is_exact(t, s) and P.is_saturated(t, s)


def test_views_are_checked():
    with pytest.raises(P.ViewError):
        P.setting("a", {"v": "a*"})
    with pytest.raises(P.ViewError):
        P.setting("a", {"v": "!"})
    with pytest.raises(P.ViewError):
        P.setting("a", {"a": "a"})
    assert P.setting("a", {"v": "a*"}, on_epsilon="strip").views["v"].accepts(("a",))


def test_search_strategies_agree():
    for q, v in (("R1.R2 + R2^5", {"v1": "R1", "v2": "R2^5"}), ("a.b.c", {"v": "a.b"}), ("a + b", {"v": "a"})):
        s = P.setting(q, v)
        assert P.search_alphabet(s)[:2] == P.search_alphabet(s, strategy="brute")[:2]


def test_eligible_factors_of_words():
    s = P.setting("R.S.R.S + S.R.S.R + R.S.R.R.S.R + S.S + S.R.S.R.S + S.S.S", {"m": "R.S.R + S"})
    assert P.eligible_factors(("S", "m", "S"), s) == []
    assert ("m", 0, 1, ("m", "S")) in P.eligible_factors(("S", "S"), s)
