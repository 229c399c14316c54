"""Set expressions over named sketches: ``"A - (B | C) & D"``.

In each experiment the smallest register marks the element that the union would draw; the sets that hold this register
are those it belongs to.  The share of experiments whose membership pattern satisfies the formula, times the union's total, estimates
the weight of the expression.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from minweave.functions import estimators
from minweave.functions.algebra import INFINITY, union


@dataclass(frozen=True)
class Leaf:
    name: str


@dataclass(frozen=True)
class Node:
    kind: str  # or, and, minus
    left: Leaf | Node
    right: Leaf | Node


SetExpr = Leaf | Node
_TOKEN = re.compile(r"\s*(?:([A-Za-z_]\w*)|([|&()\-]))")


def parse(text: str) -> SetExpr:
    """Union |, intersection & (binds tighter), difference - (like |, from the left), parentheses."""
    tokens, at = [], 0
    while text[at:].strip():
        found = _TOKEN.match(text, at)
        if not found:
            raise ValueError(f"cannot read {text[at:]!r}")
        tokens.append(found[1] or found[2])
        at = found.end()

    def atom(i: int) -> tuple[SetExpr, int]:
        if i >= len(tokens):
            raise ValueError("the expression ends too early")
        if tokens[i] == "(":
            inner, i = chain(i + 1, ("|", "-"))
            if i >= len(tokens) or tokens[i] != ")":
                raise ValueError("a parenthesis is not closed")
            return inner, i + 1
        if not tokens[i][0].isalpha() and tokens[i][0] != "_":
            raise ValueError(f"a name is missing before {tokens[i]!r}")
        return Leaf(tokens[i]), i + 1

    def chain(i: int, signs: tuple[str, ...]) -> tuple[SetExpr, int]:
        below = (lambda j: chain(j, ("&",))) if "|" in signs else atom
        left, i = below(i)
        while i < len(tokens) and tokens[i] in signs:
            right, j = below(i + 1)
            left, i = Node({"|": "or", "-": "minus", "&": "and"}[tokens[i]], left, right), j
        return left, i

    made, end = chain(0, ("|", "-"))
    if end != len(tokens):
        raise ValueError(f"unexpected {tokens[end]!r}")
    return made


def leaves(expr: SetExpr) -> list[str]:
    """Names in order of appearance, once each."""
    if isinstance(expr, Leaf):
        return [expr.name]
    return list(dict.fromkeys(leaves(expr.left) + leaves(expr.right)))


def simplify(expr: SetExpr) -> SetExpr | None:
    """Idempotence, absorption and empty differences; None stands for the empty set."""
    if isinstance(expr, Leaf):
        return expr
    a, b = simplify(expr.left), simplify(expr.right)
    if expr.kind == "or":
        if a is None or b is None or a == b:
            return a if b is None else b if a is None else a
        if isinstance(b, Node) and b.kind == "and" and a in (b.left, b.right):
            return a
        if isinstance(a, Node) and a.kind == "and" and b in (a.left, a.right):
            return b
    elif expr.kind == "and":
        if a is None or b is None:
            return None
        if a == b:
            return a
        if isinstance(b, Node) and b.kind == "or" and a in (b.left, b.right):
            return a
        if isinstance(a, Node) and a.kind == "or" and b in (a.left, a.right):
            return b
    else:
        if a is None or a == b:
            return None
        if b is None:
            return a
        if isinstance(b, Node) and b.kind == "or" and a in (b.left, b.right):
            return None
    return Node(expr.kind, a, b)


def holds(expr: SetExpr, member: dict[str, bool]) -> bool:
    """The formula for given memberships."""
    if isinstance(expr, Leaf):
        return member[expr.name]
    a, b = holds(expr.left, member), holds(expr.right, member)
    return a or b if expr.kind == "or" else a and b if expr.kind == "and" else a and not b


def _formula(expr: SetExpr, member: dict[str, Column]) -> Column:
    if isinstance(expr, Leaf):
        return member[expr.name]
    a, b = _formula(expr.left, member), _formula(expr.right, member)
    return a | b if expr.kind == "or" else a & b if expr.kind == "and" else a & ~b


def only(expr: SetExpr, kind: str) -> bool:
    return isinstance(expr, Leaf) or expr.kind == kind and only(expr.left, kind) and only(expr.right, kind)


def share(expr: SetExpr, regs: dict[str, Column]) -> Column:
    """Share of the experiments that the expression wins."""
    names = leaves(expr)
    zipped = F.arrays_zip(*[regs[n].alias(f"r{i}") for i, n in enumerate(names)])

    def wins(z: Column) -> Column:
        low = F.least(*[z[f"r{i}"] for i in range(len(names))]) if len(names) > 1 else z["r0"]
        return _formula(expr, {n: z[f"r{i}"] == low for i, n in enumerate(names)}) & (low < F.lit(INFINITY))

    hits = F.size(F.filter(zipped, wins)).cast("double")
    return hits / F.size(regs[names[0]]).cast("double")


def estimate(expr: str | SetExpr, regs: dict[str, Column]) -> Column:
    """Weight of the expression; pure unions and unions less unions take the cheaper equal forms."""
    made = simplify(parse(expr) if isinstance(expr, str) else expr)
    if made is None:
        return F.lit(0.0)
    if only(made, "or"):
        return estimators.union_total(*[regs[n] for n in leaves(made)])
    if isinstance(made, Node) and made.kind == "minus" and only(made.left, "or") and only(made.right, "or"):
        return estimators.difference(union(*[regs[n] for n in leaves(made.left)]), union(*[regs[n] for n in leaves(made.right)]))
    return share(made, regs) * estimators.union_total(*[regs[n] for n in leaves(made)])
