"""Rules: evaluation, text forms, checks, lineage."""

import pytest

from elastispark.model import SERVICE, TOPOLOGY, UNIT, VM
from elastispark.plans import rules as r
from elastispark.plans.rules import Add, Arith, Avg, Const, Div, Fold, Keep, Max, Metric, Min, Mul, Rule, Sub, Sum

VALUES = [2.0, 4.0, 9.0]


@pytest.mark.parametrize(("node", "want"), [(Sum("x"), 15), (Avg("x"), 5), (Max("x"), 9), (Min("x"), 2)])
def test_folds(node, want):
    assert r.evaluate(node, {node: VALUES}) == want
    assert r.evaluate(node, {node: []}) is None


def test_keep_and_arithmetic():
    keep = Keep("x")
    assert r.evaluate(keep, {keep: [7.0]}) == 7
    with pytest.raises(r.RuleError):
        r.evaluate(keep, {keep: VALUES})
    s = Sum("x")
    assert [r.evaluate(f(s, 3), {s: VALUES}) for f in (Add, Sub, Mul, Div)] == [18, 12, 45, 5]
    assert r.evaluate(Div(s, 0), {s: VALUES}) is None
    assert r.evaluate(Const(1.0), {}) == 1
    assert r.evaluate(r.chain(s, ("+", 1), ("*", 2)), {s: VALUES}) == 32


def test_cost_chain():
    cost, clients = Sum("costPerHour", TOPOLOGY), Keep("numberOfClients", TOPOLOGY, "event_processing")
    at = lambda n: r.evaluate(Div(cost, clients), {cost: [0.36, 0.12], clients: [n]})
    assert at(150) == pytest.approx(0.0032) and at(141) > 0.0034 > at(142)


def test_round_trips():
    rules = r.cost_rules("load_balancer", "event_processing") + r.performance_rules()
    assert r.rules_from_json(r.rules_to_json(rules)) == rules
    assert r.rules_from_xml(r.rules_to_xml(rules)) == rules
    text = "SERVICE.costPerClientHour = div(sum(costPerHour@SERVICE_TOPOLOGY), keep(numberOfClients@SERVICE_TOPOLOGY#event_processing))\nSERVICE_UNIT#event_worker.x = add(avg(cpuUsage@VM), set(2), 3)"
    parsed = r.rules_from_text(text)
    assert parsed[0].op == Div(Sum("costPerHour", TOPOLOGY), Keep("numberOfClients", TOPOLOGY, "event_processing"))
    assert parsed[1].target_ids == ("event_worker",) and parsed[1].op == Add(Avg("cpuUsage", VM), Const(2.0), 3)
    for bad in ("x = 1", "VM.x = nothing(1)", "VM.x = sum(a", "VM.x = 1 2"):
        with pytest.raises(r.RuleError):
            r.rules_from_text(bad)


def test_checks():
    raw = {VM: [Metric("cpu", "%"), Metric("count", "n"), Metric("twice", "a"), Metric("twice", "b")]}
    ok = [Rule(VM, Metric("c"), Const(1.0)), Rule(UNIT, Metric("cpu"), Avg("cpu", VM))]
    assert r.check_rules(ok, raw) == []
    bad = {
        "unknown metric": Rule(UNIT, Metric("a"), Avg("nothing", VM)),
        "cycle": Rule(UNIT, Metric("a"), Avg("a", UNIT)),
        "above target": Rule(UNIT, Metric("a"), Avg("cpu", SERVICE)),
        "one operand": Rule(UNIT, Metric("a"), Arith("DIV", (Avg("cpu", VM),))),
        "units differ": Rule(UNIT, Metric("a"), Add(Sum("cpu", VM), Sum("count", VM))),
        "unknown operator": Rule(UNIT, Metric("a"), Fold("MODE", Metric("cpu"), VM)),
        "ambiguous": Rule(UNIT, Metric("a"), Sum("twice", VM)),
        "unknown level": Rule("RACK", Metric("a"), Const(1.0)),
    }
    for word, rule in bad.items():
        assert any(word in p for p in r.check_rules([rule], raw)), word
    assert any("duplicate" in p for p in r.check_rules([ok[0], ok[0]], raw))


def test_lineage_and_pruning():
    rules = r.cost_rules("load_balancer", "event_processing") + r.performance_rules()
    need = r.relevant(rules, {(SERVICE, "costPerClientHour")})
    assert (VM, "activeConnections") in need and (VM, "numberOfVMs") in need and (VM, "cpuUsage") not in need
    live = r.live_rules(rules, {(SERVICE, "costPerClientHour")})
    assert {x.result.name for x in live} == {"numberOfVMs", "costPerHour", "numberOfClients", "costPerClientHour"}
    assert r.fold_constants(Mul(Const(2.0), Const(3.0))) == Const(6.0)
    grown = r.RuleSet(rules).with_added(Rule(UNIT, Metric("z"), Const(0.0)))
    assert grown.without(UNIT, "z").rules == rules
    assert r.evaluate(Sub(Const(1.0), Const(2.0)), {}) == -1
