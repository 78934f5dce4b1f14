"""Composition rules: expression trees over metrics, their text forms, checks and lineage."""

from __future__ import annotations

import json
import re
import xml.etree.ElementTree as ET
from dataclasses import dataclass, field

from ..model import LEVELS, RANK

#: Operator symbols and spelled names.
ALIASES = {"+": "ADD", "-": "SUB", "*": "MUL", "/": "DIV", "SET_VALUE": "SET", "PLUS": "ADD", "MINUS": "SUB", "TIMES": "MUL", "DIVIDE": "DIV", "MEAN": "AVG"}
ARITH = ("ADD", "SUB", "MUL", "DIV")
FOLDS = ("SUM", "AVG", "MAX", "MIN", "KEEP")


class RuleError(ValueError):
    pass


@dataclass(frozen=True)
class Metric:
    name: str
    unit: str | None = None
    dim: str | None = None

    def matches(self, other: Metric) -> bool:
        return self.name == other.name and self.unit in (None, other.unit) and self.dim in (None, other.dim)


@dataclass(frozen=True)
class Fold:
    """An aggregate of a metric over source elements; over the element itself if the levels agree."""

    kind: str
    ref: Metric
    source_level: str | None = None
    source_id: str | None = None


@dataclass(frozen=True)
class Const:
    value: float


@dataclass(frozen=True)
class Arith:
    kind: str
    operands: tuple


Node = Fold | Const | Arith


@dataclass(frozen=True)
class Rule:
    target: str
    result: Metric
    op: Node
    target_ids: tuple[str, ...] = ()
    version: int = 1


def Sum(name, level=None, source_id=None):  # noqa: N802
    return Fold("SUM", Metric(name), level, source_id)


def Avg(name, level=None, source_id=None):  # noqa: N802
    return Fold("AVG", Metric(name), level, source_id)


def Max(name, level=None, source_id=None):  # noqa: N802
    return Fold("MAX", Metric(name), level, source_id)


def Min(name, level=None, source_id=None):  # noqa: N802
    return Fold("MIN", Metric(name), level, source_id)


def Keep(name, level=None, source_id=None):  # noqa: N802
    return Fold("KEEP", Metric(name), level, source_id)


def _arith(kind):
    return lambda *operands: Arith(kind, tuple(Const(float(x)) if isinstance(x, (int, float)) else x for x in operands))


Add, Sub, Mul, Div = map(_arith, ARITH)


def chain(first: Node, *steps: tuple[str, float]) -> Node:
    """Operations in sequence, each fed by the one before: the left-deep case of a tree."""
    for kind, value in steps:
        first = Arith(ALIASES.get(kind, kind), (first, Const(float(value))))
    return first


def leaves(node: Node) -> list[Fold]:
    if isinstance(node, Fold):
        return [node]
    return [x for o in node.operands for x in leaves(o)] if isinstance(node, Arith) else []


def fold_constants(node: Node) -> Node:
    if not isinstance(node, Arith):
        return node
    ops = tuple(fold_constants(o) for o in node.operands)
    if all(isinstance(o, Const) for o in ops):
        value = evaluate(Arith(node.kind, ops), {})
        if value is not None:
            return Const(value)
    return Arith(node.kind, ops)


def evaluate(node: Node, sources: dict[Fold, list[float]]) -> float | None:
    """Plain evaluation over the values of the source elements; for tests and small calls."""
    if isinstance(node, Const):
        return node.value
    if isinstance(node, Fold):
        values = [v for v in sources.get(node, []) if v is not None]
        if not values:
            return None
        if node.kind == "KEEP":
            if len(values) > 1:
                raise RuleError("KEEP gives more than one value")
            return values[0]
        return {"SUM": sum, "AVG": lambda v: sum(v) / len(v), "MAX": max, "MIN": min}[node.kind](values)
    args = [evaluate(o, sources) for o in node.operands]
    if any(a is None for a in args):
        return None
    out = args[0]
    for a in args[1:]:
        if node.kind == "DIV":
            if a == 0:
                return None
            out /= a
        else:
            out = out + a if node.kind == "ADD" else out - a if node.kind == "SUB" else out * a
    return out


def to_dict(rule: Rule) -> dict:
    def node(n: Node) -> dict:
        if isinstance(n, Const):
            return {"op": "SET", "value": n.value}
        if isinstance(n, Fold):
            return {"op": n.kind, "metric": vars(n.ref), "source_level": n.source_level, "source_id": n.source_id}
        return {"op": n.kind, "operands": [node(o) for o in n.operands]}

    return {"target": rule.target, "target_ids": list(rule.target_ids), "result": vars(rule.result), "version": rule.version, "op": node(rule.op)}


def from_dict(d: dict) -> Rule:
    def node(x: dict) -> Node:
        kind = ALIASES.get(x["op"], x["op"])
        if kind == "SET":
            return Const(float(x["value"]))
        if kind in ARITH:
            return Arith(kind, tuple(node(o) for o in x["operands"]))
        return Fold(kind, Metric(**x["metric"]), x.get("source_level"), x.get("source_id"))

    return Rule(d["target"], Metric(**d["result"]), node(d["op"]), tuple(d.get("target_ids", ())), d.get("version", 1))


def rules_to_json(rules: list[Rule]) -> str:
    return json.dumps([to_dict(r) for r in rules])


def rules_from_json(text: str) -> list[Rule]:
    return [from_dict(d) for d in json.loads(text)]


def rules_to_xml(rules: list[Rule]) -> str:
    def node(parent: ET.Element, n: Node) -> None:
        if isinstance(n, Const):
            ET.SubElement(parent, "const", value=repr(n.value))
        elif isinstance(n, Fold):
            keys = {"kind": n.kind, "metric": n.ref.name, "unit": n.ref.unit, "dim": n.ref.dim, "from": n.source_level, "of": n.source_id}
            ET.SubElement(parent, "fold", {k: v for k, v in keys.items() if v is not None})
        else:
            child = ET.SubElement(parent, "arith", kind=n.kind)
            for o in n.operands:
                node(child, o)

    top = ET.Element("rules")
    for r in rules:
        keys = {"at": r.target, "ids": ",".join(r.target_ids) or None, "metric": r.result.name, "unit": r.result.unit, "dim": r.result.dim, "version": str(r.version)}
        node(ET.SubElement(top, "rule", {k: v for k, v in keys.items() if v is not None}), r.op)
    return ET.tostring(top, encoding="unicode")


def rules_from_xml(text: str) -> list[Rule]:
    def node(x: ET.Element) -> Node:
        if x.tag == "const":
            return Const(float(x.get("value")))
        if x.tag == "fold":
            return Fold(ALIASES.get(x.get("kind"), x.get("kind")), Metric(x.get("metric"), x.get("unit"), x.get("dim")), x.get("from"), x.get("of"))
        return Arith(ALIASES.get(x.get("kind"), x.get("kind")), tuple(node(c) for c in x))

    return [Rule(x.get("at"), Metric(x.get("metric"), x.get("unit"), x.get("dim")), node(x[0]), tuple(i for i in (x.get("ids") or "").split(",") if i), int(x.get("version", "1"))) for x in ET.fromstring(text)]


_TOKEN = re.compile(r"\s*([A-Za-z_][\w.-]*|-?\d+(?:\.\d+)?|[(),@#=])")


def rules_from_text(text: str) -> list[Rule]:
    """One rule a line: ``LEVEL#id.metric = div(sum(costPerHour@SERVICE_TOPOLOGY), keep(clients@VM#vm-1))``."""
    return [_parse_line(line) for line in text.splitlines() if line.strip()]


def _parse_line(line: str) -> Rule:
    head, _, body = line.partition("=")
    m = re.fullmatch(r"\s*([A-Z_]+)(?:#([\w-]+))?\.(\w+)\s*", head)
    if not m:
        raise RuleError(f"bad rule head {head!r}")
    tokens = _TOKEN.findall(body)
    at = 0

    def take(expected: str | None = None) -> str:
        nonlocal at
        if at >= len(tokens) or (expected and tokens[at] != expected):
            raise RuleError(f"expected {expected or 'more'} in {line!r}")
        at += 1
        return tokens[at - 1]

    def expression() -> Node:
        token = take()
        if re.fullmatch(r"-?\d+(?:\.\d+)?", token):
            return Const(float(token))
        kind = ALIASES.get(token.upper(), token.upper())
        take("(")
        if kind in FOLDS:
            name, level, ident = take(), None, None
            if at < len(tokens) and tokens[at] == "@":
                take("@")
                level = take()
            if at < len(tokens) and tokens[at] == "#":
                take("#")
                ident = take()
            take(")")
            return Fold(kind, Metric(name), level, ident)
        if kind not in ARITH and kind != "SET":
            raise RuleError(f"unknown operator {token}")
        operands = [expression()]
        while tokens[at : at + 1] == [","]:
            take(",")
            operands.append(expression())
        take(")")
        return operands[0] if kind == "SET" else Arith(kind, tuple(operands))

    node = expression()
    if at != len(tokens):
        raise RuleError(f"more than one expression in {line!r}")
    return Rule(m[1], Metric(m[3]), node, (m[2],) if m[2] else ())


def check_rules(rules: list[Rule], raw: dict[str, list[Metric]]) -> list[str]:
    """Problems of a rule set; ``raw`` names the metrics that each level has before composition."""
    problems, known = [], {lv: list(raw.get(lv, [])) for lv in LEVELS}
    seen: set[tuple] = set()
    for r in sorted(rules, key=lambda r: RANK.get(r.target, -1)):
        where = f"{r.target}.{r.result.name}"
        if r.target not in LEVELS:
            problems.append(f"{where}: unknown level")
            continue
        key = (r.target, r.result, r.target_ids)
        if key in seen:
            problems.append(f"{where}: duplicate result")
        seen.add(key)
        units: list[str | None] = []
        for leaf in leaves(r.op):
            level = leaf.source_level or r.target
            if leaf.kind not in FOLDS:
                problems.append(f"{where}: unknown operator {leaf.kind}")
            if RANK.get(level, 9) > RANK[r.target]:
                problems.append(f"{where}: source level above target level")
                continue
            found = [m for m in known.get(level, []) if leaf.ref.matches(m)]
            own = [x for x in rules if x.target == level and leaf.ref.matches(x.result)]
            if level == r.target and own and not found:
                problems.append(f"{where}: {leaf.ref.name} is not yet there (cycle or order)")
            elif not found:
                problems.append(f"{where}: unknown metric {leaf.ref.name} at {level}")
            elif len({(m.unit, m.dim) for m in found}) > 1:
                problems.append(f"{where}: ambiguous metric {leaf.ref.name}")
            units += [m.unit for m in found[:1]]
        problems += [f"{where}: {p}" for p in _arith_problems(r.op)]
        if isinstance(r.op, Arith) and r.op.kind in ("ADD", "SUB") and len({u for u in units if u}) > 1:
            problems.append(f"{where}: units differ")
        known[r.target].append(r.result)
    return problems


def _arith_problems(node: Node) -> list[str]:
    if not isinstance(node, Arith):
        return []
    out = [] if node.kind in ARITH else [f"unknown operator {node.kind}"]
    if len(node.operands) < 2:
        out.append(f"{node.kind} with one operand")
    return out + [p for o in node.operands for p in _arith_problems(o)]


def lineage(rules: list[Rule]) -> dict[tuple[str, str], set[tuple[str, str]]]:
    """(level, metric) -> the (level, metric) pairs that it is made of, directly."""
    out: dict[tuple[str, str], set[tuple[str, str]]] = {}
    for r in rules:
        out.setdefault((r.target, r.result.name), set()).update((x.source_level or r.target, x.ref.name) for x in leaves(r.op))
    return out


def relevant(rules: list[Rule], roots: set[tuple[str, str]]) -> set[tuple[str, str]]:
    """The roots and all that they derive from, down to raw metrics."""
    made, todo, out = lineage(rules), list(roots), set(roots)
    while todo:
        for source in made.get(todo.pop(), ()):
            if source not in out:
                out.add(source)
                todo.append(source)
    return out


def live_rules(rules: list[Rule], roots: set[tuple[str, str]]) -> list[Rule]:
    """The rules that the roots need; the rest never reaches a plan."""
    need = relevant(rules, roots)
    return [r for r in rules if (r.target, r.result.name) in need]


@dataclass
class RuleSet:
    rules: list[Rule] = field(default_factory=list)

    def with_added(self, *rules: Rule) -> RuleSet:
        return RuleSet([*self.rules, *rules])

    def without(self, target: str, name: str) -> RuleSet:
        return RuleSet([r for r in self.rules if (r.target, r.result.name) != (target, name)])


def cost_rules(clients_from: str, clients_target: str, price: float = 0.12) -> list[Rule]:
    """Cost template: count machines, price them per topology, divide by its clients, and the same for the service."""
    from ..model import COST, QUALITY, RESOURCE, SERVICE, TOPOLOGY, UNIT, VM

    count, cost = Metric("numberOfVMs", "count", RESOURCE), Metric("costPerHour", "$/h", COST)
    clients = Metric("numberOfClients", "clients/h", QUALITY)
    return [
        Rule(VM, count, Const(1.0)),
        Rule(UNIT, count, Sum("numberOfVMs", VM)),
        Rule(UNIT, cost, Mul(Sum("numberOfVMs", VM), price)),
        Rule(UNIT, clients, Sum("activeConnections", VM), (clients_from,)),
        Rule(TOPOLOGY, count, Sum("numberOfVMs", VM)),
        Rule(TOPOLOGY, cost, Mul(Sum("numberOfVMs", VM), price)),
        Rule(TOPOLOGY, clients, Keep("numberOfClients", UNIT, clients_from), (clients_target,)),
        Rule(TOPOLOGY, Metric("costPerClientHour", "$/client/h", COST), Div(Sum("costPerHour"), Keep("numberOfClients")), (clients_target,)),
        Rule(SERVICE, count, Sum("numberOfVMs", TOPOLOGY)),
        Rule(SERVICE, cost, Sum("costPerHour", TOPOLOGY)),
        Rule(SERVICE, clients, Keep("numberOfClients", TOPOLOGY, clients_target)),
        Rule(SERVICE, Metric("costPerClientHour", "$/client/h", COST), Div(Sum("costPerHour", TOPOLOGY), Keep("numberOfClients", TOPOLOGY, clients_target))),
    ]


def performance_rules() -> list[Rule]:
    from ..model import CLUSTER, QUALITY, RESOURCE, TOPOLOGY, UNIT, VM

    cpu = Metric("cpuUsage", "%", RESOURCE)
    return [
        Rule(UNIT, cpu, Avg("cpuUsage", VM)),
        Rule(CLUSTER, cpu, Avg("cpuUsage", VM)),
        Rule(UNIT, Metric("responseTime", "ms", QUALITY), Avg("responseTime", VM), ("event_worker",)),
        Rule(UNIT, Metric("throughput", "operations/h", QUALITY), Sum("throughput", VM), ("event_worker",)),
        Rule(UNIT, Metric("writeLatency", "ms", QUALITY), Avg("writeLatency", VM), ("data_controller",)),
        Rule(TOPOLOGY, Metric("responseTime", "ms", QUALITY), Keep("responseTime", UNIT, "event_worker"), ("event_processing",)),
        Rule(TOPOLOGY, Metric("throughput", "operations/h", QUALITY), Keep("throughput", UNIT, "event_worker"), ("event_processing",)),
    ]
