"""Rules: complements, refutation, natural sets; bounds and their golden values."""

import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from auditloom.functions.bounds import Bounds, error_conf, exact_binomial, exp_error_conf, min_inst, pess_error
from auditloom.logic.formula import And, Atom, Or, Rule, from_json, negate, to_dnf, to_json
from auditloom.logic.rulegen import generate_rules
from auditloom.logic.satisfy import Domain, can_add, is_natural_formula, is_natural_rule, is_natural_set, satisfiable, satisfiable_exact

D = {"a": Domain(("p", "q")), "b": Domain(("p", "q")), "c": Domain(("p", "q")), "n": Domain(None, 1, 3), "m": Domain(None, 1, 3), "k": Domain(None, 1, 3)}
ROWS = [dict(zip(("a", "b", "n", "m"), r, strict=True)) for r in itertools.product((None, "p", "q"), (None, "p", "q"), (None, 1, 2, 3), (None, 1, 2, 3))]
atoms = st.one_of(
    st.builds(Atom, st.sampled_from("ab"), st.sampled_from(["=", "<>"]), st.sampled_from("pq")),
    st.builds(Atom, st.sampled_from("nm"), st.sampled_from(["=", "<>", "<", ">"]), st.integers(1, 3)),
    st.builds(Atom, st.sampled_from("abnm"), st.sampled_from(["isnull", "isnotnull"])),
    st.builds(lambda s: Atom("n", s, "m", True), st.sampled_from(["=", "<>", "<", ">"])),
    st.builds(lambda s: Atom("a", s, "b", True), st.sampled_from(["=", "<>"])),
)
formulas = st.recursive(atoms, lambda f: st.one_of(st.lists(f, min_size=1, max_size=3).map(lambda x: And(*x)), st.lists(f, min_size=1, max_size=3).map(lambda x: Or(*x))), max_leaves=6)


@settings(max_examples=150, deadline=None)
@given(formulas)
def test_complement_and_normal_form(f):
    g, terms = negate(f), to_dnf(f)
    for row in ROWS:
        assert f.holds(row) != g.holds(row)
        assert f.holds(row) == any(all(t.holds(row) for t in term) for term in terms)
    assert from_json(to_json(f)) == f


@settings(max_examples=200, deadline=None)
@given(formulas)
def test_refutations_are_right(f):
    if satisfiable_exact(f, D):
        assert satisfiable(f, D)


def test_relational_chains():
    less = lambda x, y: Atom(x, "<", y, True)
    assert not satisfiable(And(less("n", "m"), less("m", "k"), less("k", "n")), D)
    assert not satisfiable(And(less("n", "m"), less("m", "k"), Atom("n", ">", 1)), D)
    assert not satisfiable(And(Atom("a", "=", "b", True), Atom("b", "=", "c", True), Atom("a", "<>", "c", True)), D)
    blind = And(Atom("a", "<>", "b", True), Atom("b", "<>", "c", True), Atom("a", "<>", "c", True))
    assert satisfiable(blind, D) and not satisfiable_exact(blind, D)


def test_natural_rules():
    p = lambda x, v: Atom(x, "=", v)
    assert not is_natural_rule(Rule("1", p("a", "p"), p("a", "q")), D)
    assert not is_natural_rule(Rule("2", And(p("a", "p"), p("a", "q")), p("b", "p")), D)
    assert not is_natural_rule(Rule("3", p("a", "p"), Atom("a", "<>", "q")), D)
    assert is_natural_rule(Rule("4", p("a", "p"), p("b", "p")), D)
    assert not can_add([Rule("4", p("a", "p"), p("b", "p"))], Rule("5", p("a", "p"), p("b", "q")), D)
    assert not can_add([Rule("4", p("a", "p"), p("b", "p"))], Rule("6", And(p("a", "p"), p("c", "p")), p("b", "p")), D)
    assert not can_add([Rule("4", p("a", "p"), p("b", "p"))], Rule("5", p("a", "p"), p("b", "q")), D, "global")
    assert not is_natural_formula(And(Atom("n", "<", 3), Atom("n", "<", 2)), D)


def test_random_rules():
    domains = {"x": Domain(tuple("abc")), "y": Domain(tuple("abcd")), "z": Domain(None, 0, 50)}
    a, b = (generate_rules(domains, 12, seed=7) for _ in range(2))
    assert a == b and len(a) == 12 and is_natural_set(a, domains)


@pytest.mark.parametrize("counts,value", [((100, 0), 0), ((99, 1), 0.009128), ((95, 5), 0.040084), ((90, 10), 0.067929), ((60, 40), 0.014248), ((50, 50), 0), ((999, 1), 0.000991)])
def test_expected_conf(counts, value):
    assert exp_error_conf(dict(zip("xy", counts, strict=True))) == pytest.approx(value, abs=1e-6)


def test_golden_numbers():
    p1, p2 = dict(zip("12345", (0.2, 0.2, 0.2, 0.1, 0.3), strict=True)), {"1": 0.2, "2": 0.8}
    assert [error_conf(p, n, "1") for n in (100, 1000) for p in (p1, p2)] == pytest.approx([0, 0.453392, 0.055126, 0.556794], abs=1e-6)
    assert [min_inst(c) for c in (0.5, 0.8, 0.9, 0.95, 0.99)] == [9, 25, 52, 106, 539]
    assert error_conf({"a": 16117 / 16118, "b": 1 / 16118}, 16118, "b") == pytest.approx(0.999444, abs=1e-6)
    assert error_conf({"a": 16117 / 16118, "b": 1 / 16118}, 16118, "b", Bounds("exact_binomial", 0.9)) == pytest.approx(0.999517, abs=1e-6)
    assert pess_error({"x": 100}) == pytest.approx(0.004529, abs=1e-6) and pess_error({"x": 90, "y": 10}) == pytest.approx(0.122081, abs=1e-6)
    assert exact_binomial(0, 10, -1, 0.95) == 0 and exact_binomial(10, 10, 1, 0.95) == 1
    assert min_inst(0.8, Bounds("hoeffding")) > 1 and error_conf({"a": 1.0}, min_inst(0.8, Bounds("hoeffding")), None, Bounds("hoeffding")) >= 0.8
