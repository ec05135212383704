"""Rule language, program checks, plan trees and worker counts."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import types as T

from ruleflow.lang import Atom, Const, RuleSyntaxError, Var, parse_atom, parse_rules
from ruleflow.ordering import ORDERINGS, Relation, Setting, by_statistics, grounded_part
from ruleflow.pattern import Pattern, remap
from ruleflow.program import RuleError, analyze, check_safe, classify, normalise, recursion_levels
from ruleflow.queries import EXAMPLES, compiled
from ruleflow.topology import channels, topology
from ruleflow.tree import verify_flow

L, I, S = T.LongType(), T.IntegerType(), T.StringType()


def test_rules_are_read():
    rules = parse_rules("p(X, 'a b', 3) <- q(X), X >= 2, not r(X). % note\nq(Y) :- s(Y).")
    assert rules.derived == ("p", "q") and set(rules.stored) == {"r", "s"}
    assert rules.rules[0].head.terms == (Var("X"), Const("a b"), Const(3))
    assert rules.rules[0].body[1] == Atom("ge", (Var("X"), Const(2))) and rules.rules[0].body[2].negated
    assert parse_atom("p(-1, 2.5, true)").terms == (Const(-1), Const(2.5), Const(True))


@pytest.mark.parametrize("text", ["p(X", "p(X) <- .", "p(X) <- q(X)", "not p(X) <- q(X).", "p(X) <- q(X). p(X, Y) <- q(X).", "p(x) <- q(x)."])
def test_bad_rules_are_refused(text):
    with pytest.raises(RuleSyntaxError):
        parse_rules(text)


def test_stored_and_derived_are_disjoint_or_split():
    rules = parse_rules("p(X) <- q(X).")
    with pytest.raises(RuleError):
        classify(rules, {"p", "q"})
    split = classify(rules, {"p", "q"}, split=True)
    assert any(a.pred == "p_stored" for r in split.rules for a in r.body)
    with pytest.raises(RuleError):
        classify(rules, set())


def test_safety():
    assert check_safe(parse_rules("p(X, Y) <- q(X)."))
    assert check_safe(parse_rules("p(X) <- q(X), Y < 3."))
    assert check_safe(parse_rules("p(X) <- q(X), not r(Y)."))
    assert not check_safe(parse_rules("p(X, Y) <- q(X), Y = X."))


def test_normal_form_has_variable_heads_and_no_constants():
    own = normalise(parse_rules("p(X, X, 3) <- q(X, 'a')."))
    rule = own.rules[0]
    assert len(set(rule.head.terms)) == 3
    assert all(isinstance(t, Var) for a in rule.body if not a.builtin for t in a.terms)


def test_levels_and_refused_negation():
    assert recursion_levels(parse_rules("a(X) <- b(X). c(X) <- a(X), d(X). d(X) <- c(X).")) == {"b": 0, "a": 1, "c": 2, "d": 2}
    with pytest.raises(RuleError):
        recursion_levels(parse_rules("a(X) <- b(X), not a(X)."))


def test_types_spread_and_conflict():
    own = analyze(parse_rules("p(X, Y) <- q(X, Y). p(X, Y) <- r(X, Y)."), {"q": [I, S], "r": [L, S]})
    assert own.types["p"] == [L, S]
    with pytest.raises(RuleError, match="meet"):
        analyze(parse_rules("p(X) <- q(X), r(X)."), {"q": [L], "r": [S]})
    with pytest.raises(RuleError, match="cannot be compared"):
        analyze(parse_rules("p(X) <- q(X)."), {"q": [T.MapType(S, S)]})


def test_signatures():
    p = lambda text: Pattern.parse(text)[0]
    assert p("p(X*, Y)").signature == p("p(U*, V)").signature
    assert p("p(X*, Y)").signature != p("p(X, Y*)").signature
    assert p("p(X, X)").signature != p("p(X, Y)").signature
    assert p("p(3, Y)").binding == "bf"
    assert remap({Var("X"): 1}, p("p(X*, Y)"), p("p(U*, V)")) == {Var("U"): 1}
    with pytest.raises(ValueError):
        remap({}, p("p(X*, Y)"), p("p(X, Y)"))


@pytest.mark.parametrize("example,ordering,counts", [("ex2", "as_written", (5, 3, 4, 6)), ("ex3", "most_given", (8, 6, 8, 14)), ("ex3", "by_level", (8, 6, 8, 14)), ("ex3", "as_written", (20, 13, 18, 34)), ("ex4", "as_written", (6, 4, 5, 9)), ("ex4", "most_given", (11, 7, 9, 18))])
def test_tree_sizes_and_workers(example, ordering, counts):
    tree = compiled(*EXAMPLES[example], ordering)
    top = topology(tree)
    assert (len(tree.nodes), top["lead"], top["inbox"], top["channel"]) == counts
    assert verify_flow(tree) == []


def test_channels_of_the_nested_path():
    tree = compiled(*EXAMPLES["ex2"], "as_written")
    a, r = "asks", "replies"
    assert set(channels(tree)) == {((a, 0), (a, 1)), ((a, 0), (a, 2)), ((a, 1), (r, 0)), ((a, 2), (r, 0)), ((a, 2), (a, 0)), ((r, 0), (a, 2))}


def test_positions_and_carry_of_the_mutual_example():
    tree = compiled(*EXAMPLES["ex3"], "most_given")
    assert [n.id for n in tree.nodes if tree.is_first(n)] == [0, 1, 2, 4, 5]
    assert [n.id for n in tree.nodes if tree.is_last(n)] == [0, 1, 4, 6, 7]
    assert [n.id for n in tree.leads()] == [0, 1, 2, 3, 4, 5] and tree[7].lead == 0
    assert [sorted(v.name for v in tree.carry_vars(n)) for n in tree.nodes] == [[], [], ["Y"], ["Z1"], [], ["Y"], [], []]
    assert tree.next(tree[2]).id == 3 and tree.prev(tree[7]).id == 3


def test_carry_of_the_four_literal_example():
    tree = compiled(*EXAMPLES["ex4"], "as_written")
    assert [sorted(v.name for v in tree.carry_vars(n)) for n in tree.nodes] == [[], [], ["X"], ["X", "Y"], ["W", "X", "Y"], ["Y"]]


def test_worst_order_leaves_a_pattern_free():
    tree = compiled("a(X, Y) <- b(X, Y). a(X, Y) <- b(X, Z), a(Z, Y).", "a(X*, Y)", "worst_order")
    assert any(n.pattern.pred == "a" and n.pattern.binding in ("ff", "fb") for n in tree.nodes)
    assert "computes a whole relation" in tree.explain()


def test_orderings_with_statistics_and_grounded_parts():
    rules = parse_rules("s(X, Y) <- q(X, T), t(T, Y), u(V, Y), s(X, V).")
    body = list(rules.rules[0].body)
    at = Setting(recursion_levels(rules), "s", {"q": Relation(100, (10, 10)), "t": Relation(5, (5, 5)), "u": Relation(9000, (3, 3))})
    assert [a.pred for a in grounded_part(body, {Var("X")}, at)] == ["q", "t", "u"]
    assert by_statistics(body, set(), at)[0].pred == "t"
    assert ORDERINGS["grounded_first"]([a for a in body if a.pred != "s"], set(), at)  # nothing grounded, nothing derived


@st.composite
def programs(draw):
    """Random rule sets over two derived and two stored binary predicates."""
    names = ["X", "Y", "Z", "W"]
    rules = []
    for head in ("d1", "d2"):
        rules.append(f"{head}(X, Y) <- {draw(st.sampled_from(['e1', 'e2']))}(X, Y).")
        for _ in range(draw(st.integers(0, 2))):
            n = draw(st.integers(1, 3))
            path = ["X", *draw(st.permutations(names[2:]))[: n - 1], "Y"]
            body = [f"{draw(st.sampled_from(['e1', 'e2', 'd1', 'd2']))}({path[i]}, {path[i + 1]})" for i in range(n)]
            rules.append(f"{head}(X, Y) <- {', '.join(body)}.")
    return " ".join(rules)


@settings(max_examples=60, deadline=None)
@given(programs(), st.sampled_from(["d1(X*, Y)", "d1(X, Y*)", "d1(X, Y)", "d1(X*, Y*)"]), st.sampled_from(sorted(ORDERINGS)))
def test_flow_properties_hold_on_random_programs(text, pattern, ordering):
    tree = compiled(text, pattern, ordering)
    assert verify_flow(tree) == []
    seen = {}
    for n in tree.nodes:
        assert seen.setdefault(n.pattern.signature, n.id) == n.lead
        assert not set(n.pattern.given) & set(n.pattern.sought_vars)
