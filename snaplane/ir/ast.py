"""Trees of a small imperative language over one graph. Every node is immutable data."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Prop:
    """Property ``name`` of a vertex."""

    name: str
    of: Expr


@dataclass(frozen=True)
class Op:
    """Operator or built-in function: + - * / < <= == and or not min max degree size in."""

    name: str
    args: tuple[Expr, ...]


@dataclass(frozen=True)
class Vertices:
    """All vertices."""


@dataclass(frozen=True)
class Neighbors:
    of: Expr
    direction: str = "out"


@dataclass(frozen=True)
class Property:
    """All vertices that have property ``name``."""

    name: str


@dataclass(frozen=True)
class Invoke:
    """Call of another function of the program."""

    name: str
    args: tuple[Expr, ...]


Expr = Const | Var | Prop | Op | Vertices | Neighbors | Property | Invoke


@dataclass(frozen=True)
class Skip:
    pass


@dataclass(frozen=True)
class Seq:
    steps: tuple[Stmt, ...]


@dataclass(frozen=True)
class Assign:
    target: Var | Prop
    value: Expr


@dataclass(frozen=True)
class If:
    test: Expr
    then: Stmt
    other: Stmt = field(default_factory=Skip)


@dataclass(frozen=True)
class While:
    label: str
    test: Expr
    body: Stmt


@dataclass(frozen=True)
class Break:
    label: str


@dataclass(frozen=True)
class ForEach:
    label: str
    var: str
    over: Expr
    body: Stmt


@dataclass(frozen=True)
class Return:
    value: Expr


@dataclass(frozen=True)
class Do:
    """A call for its effects alone."""

    call: Invoke


@dataclass(frozen=True)
class Func:
    name: str
    params: tuple[str, ...]
    body: Stmt


@dataclass(frozen=True)
class Lanes:
    """Marker: ``stmt`` is still written for one lane and waits to be rewritten. It means nothing at run time."""

    stmt: Stmt | Func


# Lane-wise forms. ``live`` names the live sets that a step is conjoined with.


@dataclass(frozen=True)
class LFunc:
    name: str
    params: tuple[str, ...]
    body: Stmt
    live: str | None


@dataclass(frozen=True)
class LAssign:
    target: Var | Prop
    value: Expr
    live: tuple[str, ...]
    mode: str = "vector"


@dataclass(frozen=True)
class LIf:
    test: Expr
    then: Stmt
    other: Stmt
    live: tuple[str, ...]


@dataclass(frozen=True)
class LWhile:
    label: str
    test: Expr
    body: Stmt
    live: tuple[str, ...]


@dataclass(frozen=True)
class LBreak:
    label: str
    live: tuple[str, ...]


@dataclass(frozen=True)
class LForEach:
    """``align``: position (each lane its own i-th element) or element (union, with owning lanes)."""

    label: str
    var: str
    over: Expr
    body: Stmt
    live: tuple[str, ...]
    align: str = "position"


@dataclass(frozen=True)
class LReturn:
    value: Expr
    function: str
    live: tuple[str, ...]


@dataclass(frozen=True)
class LDo:
    """All active lanes enter the function together."""

    call: Invoke
    live: tuple[str, ...]


Stmt = Skip | Seq | Do | LDo | Assign | If | While | Break | ForEach | Return | Lanes | LAssign | LIf | LWhile | LBreak | LForEach | LReturn


def children(node: object) -> list[object]:
    """Sub-nodes in order of their fields."""
    out: list[object] = []
    for value in getattr(node, "__dict__", {}).values():
        for item in value if isinstance(value, tuple) else (value,):
            if hasattr(item, "__dataclass_fields__"):
                out.append(item)
    return out


def walk(node: object):
    yield node
    for child in children(node):
        yield from walk(child)


def count(node: object, kind: type | tuple[type, ...]) -> int:
    return sum(isinstance(n, kind) for n in walk(node))


def show(node: object, depth: int = 0) -> str:
    """An indented printout, for golden tests."""
    pad = "  " * depth
    name = type(node).__name__
    plain = {k: v for k, v in getattr(node, "__dict__", {}).items() if not hasattr(v, "__dataclass_fields__") and not (isinstance(v, tuple) and v and hasattr(v[0], "__dataclass_fields__"))}
    head = pad + name + "".join(f" {k}={v}" for k, v in plain.items() if v not in ((), None))
    return "\n".join([head, *[show(c, depth + 1) for c in children(node)]])
