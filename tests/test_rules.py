from linkrules.operators.rules import Rule, attr, attr_const, augment, below, chain, from_fd, from_json, implies, is_looser, link_rule, non_redundant, reflexive, same_entity, to_json


def test_order():
    assert is_looser({attr("age", 2)}, {attr("age", 1), attr("height", 5)})
    assert not is_looser({attr("age", 1), attr("height", 5)}, {attr("age", 2)})
    assert is_looser(set(), {attr("age", 1)})


def test_implication_between_rules():
    loose = Rule(frozenset([attr("age", below(2))]), frozenset([attr("weight", below(3))]))
    tight = Rule(frozenset([attr("age", below(1)), attr("height", below(5))]), frozenset([attr("weight", below(5))]))
    assert implies(loose, tight) and not implies(tight, loose)


def test_redundant_rule_goes():
    wide = link_rule(attr("name", 3))
    narrow = link_rule(attr("name", 2), attr_const("sex", "f"), attr_const("sex", "f", left="y"))
    assert non_redundant([narrow, wide]) == [wide]
    assert non_redundant([wide, wide]) == [wide]


def test_inference():
    r = link_rule(attr("name", 1))
    assert implies(r, augment(r, [attr("city")])) is False  # its right side grew too
    assert augment(r, [attr("name", 0)]).left == frozenset([attr("name", 0)])
    assert reflexive({attr("a", 0)}, {attr("a", 1)}) is not None and reflexive({attr("a", 1)}, {attr("a", 0)}) is None
    step = Rule(frozenset([attr("a", 1)]), frozenset([attr("b", 1)]))
    assert chain(step, Rule(frozenset([attr("b", 2)]), frozenset([same_entity()]))) == Rule(frozenset([attr("a", 1)]), frozenset([same_entity()]))


def test_round_trip_and_equality_form():
    rules = [from_fd(["a"], ["b"]), link_rule(attr("name", 2))]
    assert from_json(to_json(rules)) == rules
    assert link_rule(attr("name", 2)).equality_only() == link_rule(attr("name", 0))
