import itertools
import re

import pytest

from graphkeep.functions.regex import build_nfa, parse

EXPRESSIONS = ["c.(b.a+c)*.c", "a*", "(a+b)*.a.b", "a.(b+ε).c*", "((a.b)*+c)*", "ε", "a.a.a"]


@pytest.mark.parametrize("text", EXPRESSIONS)
@pytest.mark.parametrize("method", ["position", "reduced", "derivative"])
def test_automata_accept_the_language(text, method):
    r = parse(text)
    pattern = re.compile(r.pattern({x: x for x in r.labels()}))
    nfa = build_nfa(r, method)
    for n in range(6):
        for word in itertools.product("abc", repeat=n):
            assert bool(pattern.fullmatch("".join(word))) == nfa.accepts(list(word)), word


def test_start_has_no_incoming_transition():
    for text in EXPRESSIONS:
        for method in ("position", "reduced", "derivative"):
            assert all(t != 0 for _, _, t in build_nfa(text, method).transitions)


def test_sizes():
    r = parse("(view+signup).(click.error+view)*.purchase")
    assert (r.size(), r.count("concat"), r.count("union"), r.count("star")) == (6, 3, 2, 1)
    assert len(build_nfa("c.(b.a+c)*.c").states()) == 4


@pytest.mark.parametrize("bad", ["", "a.", "(a", "a)", "+a", "*"])
def test_malformed(bad):
    with pytest.raises(ValueError):
        parse(bad)
