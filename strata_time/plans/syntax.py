"""Queries as trees, built by hand, by chaining, or from text."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Node:
    def parts(self) -> tuple["Node", ...]:
        """Sub-expressions, for walks."""
        found: list[Node] = []
        for v in self.__dict__.values():
            found += [x for x in (v if isinstance(v, tuple) else (v,)) if isinstance(x, Node)]
        return tuple(found)

    def walk(self):
        yield self
        for p in self.parts():
            yield from p.walk()

    def size(self) -> int:
        return sum(1 for _ in self.walk())


@dataclass(frozen=True)
class Doc(Node):
    """A document by name; name None is the default input; computed: the name is an expression."""

    name: str | None = None
    computed: Node | None = None


@dataclass(frozen=True)
class Var(Node):
    name: str


@dataclass(frozen=True)
class Here(Node):
    """The context item of a predicate."""


@dataclass(frozen=True)
class Literal(Node):
    value: str | float | int


@dataclass(frozen=True)
class Step(Node):
    axis: str  # child descendant attribute parent ancestor self following-sibling preceding-sibling
    test: str  # a name or *
    predicates: tuple[Node, ...] = ()


@dataclass(frozen=True)
class Path(Node):
    source: Node
    steps: tuple[Step, ...]

    def _add(self, axis: str, test: str) -> "Path":
        return replace(self, steps=(*self.steps, Step(axis, test)))

    def child(self, test: str) -> "Path":
        return self._add("child", test)

    def descend(self, test: str) -> "Path":
        return self._add("descendant", test)

    def attr(self, name: str) -> "Path":
        return self._add("attribute", name)

    def parent(self, test: str = "*") -> "Path":
        return self._add("parent", test)

    def ancestor(self, test: str) -> "Path":
        return self._add("ancestor", test)

    def where(self, predicate: Node) -> "Path":
        last = self.steps[-1]
        return replace(self, steps=(*self.steps[:-1], replace(last, predicates=(*last.predicates, predicate))))

    def nth(self, k: int) -> "Path":
        return self.where(Literal(k))


@dataclass(frozen=True)
class Compare(Node):
    op: str  # = != < <= > >=
    left: Node
    right: Node


@dataclass(frozen=True)
class For(Node):
    var: str
    seq: Node
    result: Node
    where: Node | None = None


@dataclass(frozen=True)
class Let(Node):
    var: str
    seq: Node
    result: Node


@dataclass(frozen=True)
class Quantified(Node):
    kind: str  # some every
    var: str
    seq: Node
    test: Node


@dataclass(frozen=True)
class If(Node):
    test: Node
    then: Node
    other: Node


@dataclass(frozen=True)
class Case(Node):
    name: str
    result: Node


@dataclass(frozen=True)
class Typeswitch(Node):
    """Branches by the element name of a variable's item."""

    operand: Node
    cases: tuple[Case, ...]
    other: Node


@dataclass(frozen=True)
class SetOp(Node):
    """Sets of nodes, told apart by identity."""

    op: str  # union intersect except
    left: Node
    right: Node


@dataclass(frozen=True)
class Arith(Node):
    op: str  # + - * div mod
    left: Node
    right: Node


@dataclass(frozen=True)
class Logic(Node):
    op: str  # and or
    left: Node
    right: Node


@dataclass(frozen=True)
class Call(Node):
    name: str
    args: tuple[Node, ...]


@dataclass(frozen=True)
class Function:
    name: str
    params: tuple[str, ...]
    body: Node


@dataclass(frozen=True)
class ModalQuery:
    mode: str  # current sequenced representational
    window: tuple[str, str] | None
    functions: tuple[Function, ...]
    body: Node


def doc(name: str | None = None) -> Path:
    return Path(Doc(name), ())


def var(name: str) -> Path:
    return Path(Var(name), ())


def here() -> Path:
    return Path(Here(), ())


def substitute(tree: Node, bound: dict[str, Node]) -> Node:
    """The tree with variables replaced; a path from a variable bound to a path is joined to it."""
    if isinstance(tree, Var):
        return bound.get(tree.name, tree)
    if isinstance(tree, Path):
        source = substitute(tree.source, bound)
        steps = tuple(substitute(s, bound) for s in tree.steps)
        return Path(source.source, source.steps + steps) if isinstance(source, Path) else (source if not steps else Path(source, steps))
    if isinstance(tree, (For, Let, Quantified)):
        bound = {k: v for k, v in bound.items() if k != tree.var}
    changed = {}
    for k, v in tree.__dict__.items():
        if isinstance(v, Node):
            changed[k] = substitute(v, bound)
        elif isinstance(v, tuple) and any(isinstance(x, Node) for x in v):
            changed[k] = tuple(substitute(x, bound) if isinstance(x, Node) else x for x in v)
    return replace(tree, **changed) if changed else tree


def free_variables(tree: Node) -> set[str]:
    """Variables that an expression takes from around it."""
    if isinstance(tree, Var):
        return {tree.name}
    if isinstance(tree, (For, Let, Quantified)):
        inside = {v for p in tree.parts() if p is not tree.seq for v in free_variables(p)}
        return free_variables(tree.seq) | inside - {tree.var}
    return {v for p in tree.parts() for v in free_variables(p)}


def inline(tree: Node, functions: tuple[Function, ...], depth: int = 16) -> Node:
    """User-defined functions expanded at their calls; the time of the call site goes along."""
    named = {f.name: f for f in functions}

    def expand(t: Node, left: int) -> Node:
        if isinstance(t, Call) and t.name in named:
            if not left:
                raise RecursionError(f"function {t.name} calls itself")
            f = named[t.name]
            return expand(substitute(f.body, dict(zip(f.params, t.args, strict=True))), left - 1)
        changed = {}
        for k, v in t.__dict__.items():
            if isinstance(v, Node):
                changed[k] = expand(v, left)
            elif isinstance(v, tuple) and any(isinstance(x, Node) for x in v):
                changed[k] = tuple(expand(x, left) if isinstance(x, Node) else x for x in v)
        out = replace(t, **changed) if changed else t
        if isinstance(out, Path) and isinstance(out.source, Path):
            out = Path(out.source.source, out.source.steps + out.steps)
        return out

    return expand(tree, depth)
