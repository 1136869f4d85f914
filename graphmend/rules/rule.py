"""Rules over two stars: plan-time objects, admissibility, text and JSON forms."""

from __future__ import annotations

import json
import re
from dataclasses import dataclass

OPERATORS = ("<=", ">=", "!=", "=", "<", ">")
FLIP = {"<": ">", ">": "<", "<=": ">=", ">=": "<=", "=": "=", "!=": "!="}
MODELS = ("jaccard", "token_jaccard", "cosine", "contains")
LEARNED: dict = {}  # name -> expression over two leaves, symmetric in them; see similarity.register


class RuleError(ValueError):
    pass


@dataclass(frozen=True)
class Step:
    """One edge of an arm: along (>) or against (<) its direction, to a vertex of a label."""

    edge: str
    along: bool
    label: str


@dataclass(frozen=True)
class Arm:
    """A path from the centre to a leaf and the leaf's attribute; no steps: a value of the centre itself."""

    name: str
    steps: tuple[Step, ...]
    attribute: str

    @property
    def key(self) -> tuple:
        """What makes two arms the same: path and attribute, not the name."""
        return (*((s.edge, s.along, s.label) for s in self.steps), self.attribute)

    @property
    def single(self) -> bool:
        """Whether a centre has at most one leaf: every edge is followed along."""
        return all(s.along for s in self.steps)

    @classmethod
    def value(cls, column: str, name: str | None = None) -> Arm:
        return cls(name or column, (), column)


@dataclass(frozen=True)
class Star:
    center: str
    arms: tuple[Arm, ...]

    def arm(self, name: str) -> Arm:
        for a in self.arms:
            if a.name == name:
                return a
        raise RuleError(f"{self.center} has no arm {name}")

    def size(self) -> int:
        """Pattern vertices: the centre, and for each arm its steps, or one value leaf."""
        return 1 + sum(max(1, len(a.steps)) for a in self.arms)

    def validate(self) -> None:
        names = [a.name for a in self.arms]
        if len(set(names)) != len(names):
            raise RuleError("two arms share a name")


@dataclass(frozen=True)
class Unary:
    """side.arm op constant"""

    side: str
    arm: str
    op: str
    constant: object


@dataclass(frozen=True)
class Cross:
    """l.arm op r.arm; arm id is the centre."""

    left: str
    op: str
    right: str


@dataclass(frozen=True)
class Model:
    """A model over two leaves whose value must reach theta."""

    name: str
    left: str
    right: str
    theta: float


Predicate = Unary | Cross | Model


@dataclass(frozen=True)
class Rule:
    """Two stars, a conjunction over them, and what must then hold."""

    name: str
    left: Star
    right: Star
    when: tuple[Predicate, ...]
    then: Unary | Cross
    limit: int = 10

    @property
    def kind(self) -> str:
        return "duplicate" if self.then == Cross("id", "=", "id") else "conflict"

    @property
    def cross(self) -> list[Cross | Model]:
        return [p for p in self.when if not isinstance(p, Unary)]

    def unary(self, side: str) -> list[Unary]:
        return [p for p in self.when if isinstance(p, Unary) and p.side == side]

    def size(self) -> int:
        return self.left.size() + self.right.size()

    @property
    def symmetric(self) -> bool:
        """Whether exchanging the sides gives the same rule."""
        if self.left != self.right or isinstance(self.then, Unary):
            return False
        if {(p.arm, p.op, p.constant) for p in self.unary("l")} != {(p.arm, p.op, p.constant) for p in self.unary("r")}:
            return False
        if any(p.left != p.right or (isinstance(p, Cross) and p.op not in ("=", "!=")) or getattr(p, "name", "") == "contains" for p in self.cross):
            return False
        return self.then.left == self.then.right and self.then.op in ("=", "!=")

    def needed(self, side: str) -> set[str]:
        """Arms whose values the second phase reads."""
        pick = (lambda p: p.left) if side == "l" else (lambda p: p.right)
        out = {pick(p) for p in self.cross}
        out |= {self.then.arm} if isinstance(self.then, Unary) and self.then.side == side else {pick(self.then)} if isinstance(self.then, Cross) else set()
        return out - {"id"}

    def validate(self) -> Rule:
        """Raises RuleError unless the rule is admissible.

        Cross predicates of the precondition join leaf and leaf or centre and centre, and a
        leaf carries one at most; constants are free.
        """
        for star in (self.left, self.right):
            star.validate()
        if self.size() > 2 * self.limit:
            raise RuleError(f"{self.size()} pattern vertices exceed {2 * self.limit}")
        for side, star in (("l", self.left), ("r", self.right)):
            used = [(p.left if side == "l" else p.right) for p in self.cross]
            leaves = [a for a in used if a != "id"]
            if len(set(leaves)) != len(leaves):
                raise RuleError("a leaf carries two cross predicates")
            for name in {*leaves, *(p.arm for p in self.unary(side)), *self.needed(side)} - {"id"}:
                star.arm(name)
        if any((p.left == "id") != (p.right == "id") for p in self.cross):
            raise RuleError("a cross predicate joins a centre and a leaf")
        for p in (*self.when, self.then):
            if not isinstance(p, Model) and p.op not in OPERATORS:
                raise RuleError(f"unknown operator {p.op}")
            if isinstance(p, Model) and p.name not in MODELS and p.name not in LEARNED:
                raise RuleError(f"unknown model {p.name}")
        return self


# Text form ---------------------------------------------------------------------
#   name: centre[arm, arm ...] ~ centre[...] : predicate & predicate -> predicate
#   arm: column | name=column | name <edge label >edge label.attribute


def _parse_arm(text: str) -> Arm:
    text = text.strip()
    if not re.search(r"[<>]", text):
        name, _, column = text.partition("=")
        return Arm.value(column.strip() or name.strip(), name.strip())
    name = re.match(r"\w+", text)[0]
    steps = re.findall(r"([<>])\s*(\w+)\s+(\w+)", text)
    attribute = re.search(r"\.(\w+)\s*$", text)
    if not steps or not attribute:
        raise RuleError(f"cannot read arm {text!r}")
    return Arm(name, tuple(Step(e, d == ">", v) for d, e, v in steps), attribute[1])


def _parse_star(text: str) -> Star:
    found = re.fullmatch(r"\s*(\w+)\s*\[(.*)\]\s*", text)
    if not found:
        raise RuleError(f"cannot read star {text!r}")
    return Star(found[1], tuple(_parse_arm(a) for a in found[2].split(",") if a.strip()))


def _constant(text: str) -> object:
    text = text.strip()
    return text[1:-1] if text[:1] == "'" else float(text) if "." in text else int(text)


def _parse_predicate(text: str) -> Predicate:
    text = text.strip()
    found = re.fullmatch(r"(\w+)\(\s*l\.(\w+)\s*,\s*r\.(\w+)\s*\)\s*>=\s*([\d.]+)", text)
    if found:
        return Model(found[1], found[2], found[3], float(found[4]))
    found = re.fullmatch(r"([lr])\.(\w+)\s*(<=|>=|!=|=|<|>)\s*(.+)", text, re.S)
    if not found:
        raise RuleError(f"cannot read predicate {text!r}")
    side, arm, op, rest = found.groups()
    other = re.fullmatch(r"([lr])\.(\w+)", rest.strip())
    if not other:
        return Unary(side, arm, op, _constant(rest))
    if other[1] == side:
        raise RuleError("a cross predicate needs both sides")
    return Cross(arm, op, other[2]) if side == "l" else Cross(other[2], FLIP[op], arm)


def parse_rule(text: str) -> Rule:
    found = re.fullmatch(r"\s*(\w+)\s*:\s*(\w+\s*\[.*?\])\s*~\s*(\w+\s*\[.*?\])\s*:\s*(.*?)\s*->\s*(.*)", text, re.S)
    if not found:
        raise RuleError(f"cannot read rule {text!r}")
    name, left, right, when, then = found.groups()
    consequence = _parse_predicate(then)
    if isinstance(consequence, Model):
        raise RuleError("a model cannot be a consequence")
    return Rule(name, _parse_star(left), _parse_star(right), tuple(_parse_predicate(p) for p in when.split("&")), consequence).validate()


def _arm_text(a: Arm) -> str:
    if not a.steps:
        return a.name if a.name == a.attribute else f"{a.name}={a.attribute}"
    return a.name + "".join(f" {'>' if s.along else '<'}{s.edge} {s.label}" for s in a.steps) + f".{a.attribute}"


def _predicate_text(p: Predicate) -> str:
    if isinstance(p, Model):
        return f"{p.name}(l.{p.left},r.{p.right})>={p.theta}"
    if isinstance(p, Cross):
        return f"l.{p.left}{p.op}r.{p.right}"
    return f"{p.side}.{p.arm}{p.op}" + (f"'{p.constant}'" if isinstance(p.constant, str) else repr(p.constant))


def rule_text(rule: Rule) -> str:
    star = lambda s: f"{s.center}[{', '.join(map(_arm_text, s.arms))}]"
    return f"{rule.name}: {star(rule.left)} ~ {star(rule.right)} : {' & '.join(map(_predicate_text, rule.when))} -> {_predicate_text(rule.then)}"


def to_json(rule: Rule) -> str:
    return json.dumps({"name": rule.name, "text": rule_text(rule), "kind": rule.kind, "size": rule.size()})


def from_json(text: str) -> Rule:
    return parse_rule(json.loads(text)["text"])
