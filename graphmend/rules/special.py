"""Relational constraints as rules: conditional functional dependencies, denial constraints, matching dependencies."""

from __future__ import annotations

from .rule import Arm, Cross, Model, Rule, RuleError, Star, Unary

NEGATION = {"=": "!=", "!=": "=", "<": ">=", ">": "<=", "<=": ">", ">=": "<"}


def _star(table: str, columns: list[str]) -> Star:
    return Star(table, tuple(Arm.value(c) for c in dict.fromkeys(columns)))


def cfd(name: str, table: str, lhs: list[str], rhs: str, pattern: dict[str, object] | None = None) -> Rule:
    """lhs -> rhs on the rows that match the constants of pattern."""
    pattern = pattern or {}
    star = _star(table, [*lhs, rhs, *pattern])
    when = [Cross(c, "=", c) for c in lhs] + [Unary(s, c, "=", v) for c, v in pattern.items() for s in "lr"]
    return Rule(name, star, star, tuple(when), Cross(rhs, "=", rhs)).validate()


def denial(name: str, table: str, predicates: list[tuple[str, str, str]]) -> Rule:
    """not (p1 and ... and pn) over two rows: the last predicate, negated, becomes the consequence."""
    if len(predicates) < 2:
        raise RuleError("a denial needs two predicates at least")
    star = _star(table, [c for a, _, b in predicates for c in (a, b)])
    *head, (a, op, b) = predicates
    return Rule(name, star, star, tuple(Cross(x, o, y) for x, o, y in head), Cross(a, NEGATION[op], b)).validate()


def matching_dep(name: str, table: str, similar: list[tuple[str, str, float]], equal: list[str]) -> Rule:
    """Rows alike by models and equal in columns denote one entity."""
    star = _star(table, [c for _, c, _ in similar] + equal)
    when = [Cross(c, "=", c) for c in equal] + [Model(m, c, c, t) for m, c, t in similar]
    return Rule(name, star, star, tuple(when), Cross("id", "=", "id")).validate()

