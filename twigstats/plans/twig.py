"""Twig queries: tree patterns with child and descendant steps, branches and value predicates.

    twig  := step+ ['{' twig (',' twig)* '}']
    step  := ('/' | '//') (tag | '*') ['$' name] cond*
    cond  := '[' pred ']' | '[' path pred? ']'
    pred  := 'in' l '..' h | ('>' | '>=' | '<' | '<=' | '=') n | contains 's' | has_terms('t', ..) | any_terms(..) | no_terms(..)
             | jaccard('t', .., x)

The last step of a path, and a step before a group, are variables; so is a step marked with $. Conditions only filter, and
so do the unmarked steps between two variables: elements are bound to variables alone, so a pair that several middle steps join counts once.
"""

from __future__ import annotations

import json
import re
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.terms import terms

_TOKEN = re.compile(r"\s*(//|/|\[|\]|\{|\}|,|\(|\)|\.\.|>=|<=|>|<|=|'[^']*'|-?\d+(?:\.\d+)?(?!\.\d)|(?:[A-Za-z_][\w-]*|\*)(?:\$\w+)?)")
_TYPE_OF = {"in": "NUM", "contains": "STR", "has_terms": "TXT", "any_terms": "TXT", "no_terms": "TXT", "jaccard": "TXT"}


@dataclass
class Pred:
    """op: in (args low, high; None is open), contains, has_terms, any_terms, no_terms, jaccard (terms and the threshold)."""

    op: str
    args: list

    @property
    def vtype(self) -> str:
        return _TYPE_OF[self.op]

    def column(self, value: Column) -> Column:
        if self.op == "in":
            low, high = self.args
            out = F.lit(True)
            out = out if low is None else out & (value >= low)
            return out if high is None else out & (value <= high)
        if self.op == "contains":
            return F.contains(value, F.lit(self.args[0]))
        own = terms(value)
        if self.op == "has_terms":
            return F.forall(F.array(*map(F.lit, self.args)), lambda t: F.array_contains(own, t))
        words = F.array(*map(F.lit, self.args if self.op != "jaccard" else self.args[:-1]))
        if self.op == "any_terms":
            return F.arrays_overlap(own, words)
        if self.op == "no_terms":
            return ~F.arrays_overlap(own, words)
        return F.size(F.array_intersect(own, words)) >= F.lit(self.args[-1]) * F.size(F.array_union(own, words))

    def holds(self, value) -> bool:
        """The same on a Python value."""
        if self.op == "in":
            return (self.args[0] is None or value >= self.args[0]) and (self.args[1] is None or value <= self.args[1])
        if self.op == "contains":
            return self.args[0] in value
        own = {t for t in re.split(r"[\W_]+", value.lower()) if t}
        words = set(self.args if self.op != "jaccard" else self.args[:-1])
        return {"has_terms": words <= own, "any_terms": bool(words & own), "no_terms": not words & own}.get(self.op) if self.op != "jaccard" else len(own & words) >= self.args[-1] * len(own | words)


@dataclass
class Node:
    """One step: axis '/' or '//', tag or '*', predicates on its own value, branches (filters) and children (variables)."""

    axis: str
    tag: str
    preds: list[Pred] = field(default_factory=list)
    branches: list[Node] = field(default_factory=list)
    children: list[Node] = field(default_factory=list)
    variable: bool = False

    def nodes(self) -> list[Node]:
        return [self, *[x for c in [*self.branches, *self.children] for x in c.nodes()]]

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_dict(d: dict) -> Node:
        return Node(d["axis"], d["tag"], [Pred(**p) for p in d["preds"]], [Node.from_dict(x) for x in d["branches"]], [Node.from_dict(x) for x in d["children"]], d["variable"])

    @staticmethod
    def from_json(s: str) -> Node:
        return Node.from_dict(json.loads(s))


def edge_path(step: Node) -> tuple[list[Node], Node]:
    """The unmarked steps from a step on, and the variable that they lead to."""
    way = []
    while not step.variable and step.children:
        way.append(step)
        step = step.children[0]
    return way, step


def many_ways(way: list[Node], last: Node) -> bool:
    """Whether the unmarked steps of an edge can fit in more than one way between the same two elements."""
    return bool(way) and sum(s.axis == "//" for s in [*way, last]) > 1


# An edge path is followed from one end to the other as an automaton over the elements on the way. Bit 2i of its state: step i
# fits the last element; bit 2i + 1: it fits an earlier one.


def climb(state, steps: list[Node], fits: list):
    """The state after the next element towards the root. fits[i]: whether step i fits it; ints, or columns of 0 and 1."""
    out = 0
    for i, s in enumerate(steps):
        here, before = _bit(state, 2 * i), _bit(state, 2 * i + 1)
        seen = here | before if isinstance(here, int) else here.bitwiseOR(before)
        out = out + seen * (2 << 2 * i)
        if i:
            out = out + fits[i - 1] * (here if s.axis == "/" else seen) * (1 << 2 * (i - 1))
    return out


def arrived(state, steps: list[Node]):
    """Whether the whole path fits up to the element behind the last one climbed."""
    here, before = _bit(state, 0), _bit(state, 1)
    if steps[0].axis == "/":
        return here
    return here | before if isinstance(here, int) else here.bitwiseOR(before)


def _bit(state, i: int):
    return state >> i & 1 if isinstance(state, int) else F.shiftright(state, i).bitwiseAND(F.lit(1))


class _Parser:
    def __init__(self, text: str):
        self.tokens, at = [], 0
        text = text.rstrip()
        while at < len(text):
            if not (m := _TOKEN.match(text, at)):
                raise ValueError(f"unreadable at {text[at:at + 20]!r}")
            self.tokens.append(m[1])
            at = m.end()
        self.i = 0

    def peek(self) -> str:
        return self.tokens[self.i] if self.i < len(self.tokens) else ""

    def take(self, want: str | None = None) -> str:
        t = self.peek()
        if not t or want is not None and t != want:
            raise ValueError(f"expected {want or 'more'}, got {t!r}")
        self.i += 1
        return t

    def twig(self) -> Node:
        node = self.step()
        if self.peek() in ("/", "//"):
            node.children.append(self.twig())
        elif self.peek() == "{":
            self.take()
            node.variable = True
            node.children.append(self.twig())
            while self.peek() == ",":
                self.take()
                node.children.append(self.twig())
            self.take("}")
        else:
            node.variable = True
        return node

    def step(self, axis: str | None = None) -> Node:
        axis = axis or self.take()
        if axis not in ("/", "//"):
            raise ValueError(f"expected an axis, got {axis!r}")
        name, _, mark = self.take().partition("$")
        node = Node(axis, name, variable=bool(mark))
        while self.peek() == "[":
            self.take()
            if p := self.pred():
                node.preds.append(p)
            else:
                node.branches.append(self.branch())
            self.take("]")
        return node

    def branch(self) -> Node:
        node = self.step(self.take() if self.peek() in ("/", "//") else "/")
        if self.peek() in ("/", "//"):
            node.children.append(self.branch())
        elif p := self.pred():
            node.preds.append(p)
        return node

    def pred(self) -> Pred | None:
        t = self.peek()
        if t == "in":
            self.take()
            low = int(self.take())
            self.take("..")
            return Pred("in", [low, int(self.take())])
        if t in (">", ">=", "<", "<=", "="):
            self.take()
            n = int(self.take())
            return Pred("in", {">": [n + 1, None], ">=": [n, None], "<": [None, n - 1], "<=": [None, n], "=": [n, n]}[t])
        if t == "contains":
            self.take()
            paren = self.peek() == "(" and self.take()
            s = self.take()[1:-1]
            if paren:
                self.take(")")
            return Pred("contains", [s])
        if t in ("has_terms", "any_terms", "no_terms", "jaccard"):
            self.take()
            self.take("(")
            args = [self.take()]
            while self.peek() == ",":
                self.take()
                args.append(self.take())
            self.take(")")
            return Pred(t, [float(a) if t == "jaccard" and i == len(args) - 1 else a.strip("'").lower() for i, a in enumerate(args)])
        return None


def parse(text: str) -> Node:
    """The first step of a twig below the document root."""
    p = _Parser(text)
    node = p.twig()
    if p.peek():
        raise ValueError(f"unread: {p.peek()!r}")
    return node
