"""Single-snapshot programs, written without any notion of time."""

from __future__ import annotations

from snaplane.ir.ast import Assign, Break, Const, Expr, ForEach, Func, If, Neighbors, Op, Prop, Return, Seq, Skip, Var, Vertices, While


def op(name: str, *args: Expr) -> Op:
    return Op(name, args)


def neighbor_sum() -> tuple[Func, ...]:
    """r[v]: sum of p over out-neighbours."""
    v, u = Var("v"), Var("u")
    inner = ForEach("near", "u", Neighbors(v), Assign(Prop("r", v), op("+", Prop("r", v), Prop("p", u))))
    return (Func("main", (), Seq((ForEach("all", "v", Vertices(), Seq((Assign(Prop("r", v), Const(0.0)), inner))), Return(Const(0))))),)


def pagerank(iters: int = 20, damping: float = 0.85) -> tuple[Func, ...]:
    """x[v] by pulling from in-neighbours, two buffers."""
    v, u, k = Var("v"), Var("u"), Var("k")
    n = op("size")
    start = ForEach("start", "v", Vertices(), Assign(Prop("x", v), op("/", Const(1.0), n)))
    pull = ForEach("near", "u", Neighbors(v, "in"), Assign(Prop("y", v), op("+", Prop("y", v), op("/", Prop("x", u), op("degree", u)))))
    scale = Assign(Prop("y", v), op("+", op("/", Const(1 - damping), n), op("*", Const(damping), Prop("y", v))))
    sweep = ForEach("all", "v", Vertices(), Seq((Assign(Prop("y", v), Const(0.0)), pull, scale)))
    copy = ForEach("copy", "v", Vertices(), Assign(Prop("x", v), Prop("y", v)))
    loop = While("rounds", op("<", k, Const(iters)), Seq((sweep, copy, Assign(k, op("+", k, Const(1))))))
    return (Func("main", (), Seq((start, Assign(k, Const(0)), loop, Return(Const(0))))),)


def degree_class(limit: int = 2) -> tuple[Func, ...]:
    """c[v]: 1 where the out-degree exceeds a limit, else 0; a conditional without neighbour loop."""
    v = Var("v")
    return (Func("main", (), Seq((ForEach("all", "v", Vertices(), If(op("<", Const(limit), op("degree", v)), Assign(Prop("c", v), Const(1)), Assign(Prop("c", v), Const(0)))), Return(Const(0))))),)


def reach(start: int, hops: int) -> tuple[Func, ...]:
    """d[v]: least number of hops from start, up to a limit, else a large number; levels by in-neighbours."""
    v, u, k = Var("v"), Var("u"), Var("k")
    far = Const(1_000_000.0)
    init = ForEach("init", "v", Vertices(), If(op("==", v, Const(start)), Assign(Prop("d", v), Const(0.0)), Assign(Prop("d", v), far)))
    near = ForEach("near", "u", Neighbors(v, "in"), Assign(Prop("e", v), op("min", Prop("e", v), Prop("d", u))))
    sweep = ForEach("all", "v", Vertices(), Seq((Assign(Prop("e", v), far), near, Assign(Prop("e", v), op("min", Prop("d", v), op("+", Prop("e", v), Const(1.0)))))))
    copy = ForEach("copy", "v", Vertices(), Assign(Prop("d", v), Prop("e", v)))
    loop = While("rounds", op("<", k, Const(hops)), Seq((sweep, copy, Assign(k, op("+", k, Const(1))))))
    return (Func("main", (), Seq((init, Assign(k, Const(0)), loop, Return(Const(0))))),)


def first_hub(limit: int) -> tuple[Func, ...]:
    """The first vertex with more out-neighbours than a limit, or -1: return inside a loop."""
    v = Var("v")
    return (Func("main", (), Seq((ForEach("all", "v", Vertices(), If(op("<", Const(limit), op("degree", v)), Return(v), Skip())), Return(Const(-1))))),)


def search(limit: int) -> tuple[Func, ...]:
    """Nested loops with break: sums neighbours until a limit, over vertices, until two sums were cut short."""
    v, u, s, cut = Var("v"), Var("u"), Var("s"), Var("cut")
    inner = ForEach("near", "u", Neighbors(v), Seq((Assign(s, op("+", s, u)), If(op("<", Const(limit), s), Seq((Assign(cut, op("+", cut, Const(1))), Break("near"))), Skip()))))
    outer = ForEach("all", "v", Vertices(), Seq((Assign(s, Const(0)), inner, Assign(Prop("t", v), s), If(op("<", Const(1), cut), Break("all"), Skip()))))
    return (Func("main", (), Seq((Assign(cut, Const(0)), outer, Return(cut)))),)


def halving() -> tuple[Func, ...]:
    """Two nested whiles whose lengths differ from lane to lane."""
    k, j, t = Var("k"), Var("j"), Var("t")
    inner = While("inner", op("<", Const(0), j), Seq((Assign(t, op("+", t, Const(1))), Assign(j, op("-", j, Const(2))))))
    outer = While("outer", op("<", Const(0), k), Seq((Assign(j, k), inner, Assign(k, op("-", k, Const(1))))))
    return (Func("main", (), Seq((Assign(t, Const(0)), Assign(k, op("size")), outer, Return(t)))),)
