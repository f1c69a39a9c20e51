import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from grove.functions.pattern import Pattern, all_patterns, catalan


@st.composite
def patterns(draw, most=7):
    t = Pattern(((0, draw(st.sampled_from("AB: %"))),))
    for _ in range(draw(st.integers(0, most - 1))):
        t = t.expand(draw(st.integers(0, t.rml_depth)), draw(st.sampled_from("AB: %")))
    return t


@given(patterns())
@settings(max_examples=200, deadline=None)
def test_code_round_trip_and_steps(t):
    assert Pattern.from_code(t.code) == t
    grown = Pattern(t.nodes[:1])
    for p, label in t.steps():
        grown = grown.expand(p, label)
    assert grown == t


@given(patterns(), st.data())
@settings(max_examples=200, deadline=None)
def test_predecessor_undoes_expansion(t, data):
    p = data.draw(st.integers(0, t.rml_depth))
    assert t.expand(p, "C").predecessor() == t


@pytest.mark.parametrize("labels", [["A"], ["A", "B"]])
def test_every_pattern_once(labels):
    for k in range(1, 6):
        found = list(all_patterns(labels, k))
        assert len(found) == len(set(found)) == catalan(k - 1) * len(labels) ** k


def test_bad_sequences_are_refused():
    for nodes in [(), ((1, "A"),), ((0, "A"), (2, "B")), ((0, "A"), (0, "B"))]:
        with pytest.raises(ValueError):
            Pattern(nodes)


def test_render_and_branch():
    t = Pattern.from_code("0:p 1:b 2:#text 2:br 1:i")
    assert t.render() == "{p: {b: {#text, br}, i}}"
    assert t.rightmost_branch() == [0, 4]
    assert t.without(2).code == "0:p 1:b 2:br 1:i"
    assert t.without(0) is None and t.without(1) is None
