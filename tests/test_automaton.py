import itertools
import re

import pytest

from gapseq.automaton import compile_regex

ALPHABET = ["a", "b", "c", "x1"]


@pytest.mark.parametrize("text,python", [("a+ [b c]2 d", "a+[bc]{2}d"), ("a* b", "a*b"), ("(a b | c)+", "(ab|c)+"), ("a{1,2} b? c", "a{1,2}b?c"), (". b .", "...".replace("...", ".b.")), ("a{2,}", "a{2,}"), ("[a|b]+ c", "[ab]+c"), ("a2 b", "aab")])
def test_same_language_as_regular_expressions(text, python):
    letters = "abcd"
    m = compile_regex(text, letters)
    for n in range(1, 6):
        for word in itertools.product(letters, repeat=n):
            assert m.is_valid([[c] for c in word]) == bool(re.fullmatch(python, "".join(word)))


def test_legal_is_having_all_transitions():
    m = compile_regex("a+ [b c]2 d", "abcd")
    assert m.is_legal([["a"], ["c"]]) and not m.is_valid([["a"], ["c"]])
    assert not m.is_legal([["a"], ["d"]])


def test_item_that_ends_in_a_digit():
    m = compile_regex("x1 a2", ALPHABET)
    assert m.is_valid([["x1"], ["a"], ["a"]])


def test_macros():
    m = compile_regex("/vow+ /prp", ["a", "b", "P"], {"a": ["vow"]}, ["P"])
    assert m.is_valid([["a"], ["P"]]) and not m.is_valid([["b"], ["P"]])
    assert compile_regex("/prp2", ["P", "Q"], property_items=["P", "Q"]).is_valid([["P"], ["Q"]])


def test_only_the_empty_word():
    m = compile_regex("(a){0}", "ab")
    assert not m.is_legal([["a"]]) and 0 in m.accept


def test_item_sets():
    m = compile_regex("a b", "ab")
    assert m.is_valid([["a", "b"]]) and not m.is_valid([["a", "b"]], "element")
    assert m.is_valid([["a", "c"], ["b"]], "element")


@pytest.mark.parametrize("text", ["(a", "a)", "*a", "[a", "a ]"])
def test_errors(text):
    with pytest.raises((ValueError, IndexError)):
        compile_regex(text, "ab")
