"""Lowering of lane-wise trees to DataFrames: lanes become columns, loops become joins and folds.

A tree's loops are sequential, a DataFrame pass is not. A loop is lowered only if no turn
reads what another turn of it writes; anything else raises NotLowerable.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.ir import ast as A
from snaplane.operators.pagerank import COLUMN_LANES, lane_counts
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import to_long
from snaplane.session import Scratch


class NotLowerable(Exception):
    def __init__(self, node: object, reason: str):
        super().__init__(f"{type(node).__name__}: {reason}")
        self.node = node


_FOLDS = {"+": (F.sum, 0.0), "min": (F.min, None), "max": (F.max, None)}


@dataclass
class State:
    """One row per vertex; ``props`` names lane-wise properties (columns name__lane), ``shared`` those kept once."""

    graph: LaneGraph
    frame: DataFrame
    work: Scratch
    props: set[str] = field(default_factory=set)
    shared: set[str] = field(default_factory=set)
    scalars: dict[str, object] = field(default_factory=dict)
    counts: list[int] = field(default_factory=list)
    writes: int = 0
    returned: bool = False

    def cell(self, name: str, lane: int) -> Column:
        return F.col(name) if name in self.shared else F.col(f"{name}__{lane}")


def run(program: tuple[A.LFunc, ...], lineup: Lineup, inputs: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """Run ``main`` for all snapshots. ``inputs``: (v, value) per property. Returns written properties as (snap, v, value)."""
    out: dict[str, list[DataFrame]] = {}
    for graph in lineup.each(COLUMN_LANES):
        state = _start(graph, inputs)
        _stmt(next(f for f in program if f.name == "main").body, state)
        for name in sorted(state.props):
            out.setdefault(name, []).append(to_long(state.frame, graph, f"{name}__", "value"))
    joined = {}
    for name, parts in out.items():
        joined[name] = parts[0]
        for p in parts[1:]:
            joined[name] = joined[name].unionByName(p)
    return joined


def _start(graph: LaneGraph, inputs: dict[str, DataFrame]) -> State:
    w = range(graph.width)
    frame = graph.vertices
    degrees = graph.edges.groupBy(F.col("src").alias("v")).agg(*[F.count_if(graph.on(i)).alias(f"degree__{i}") for i in w])
    frame = frame.join(degrees, "v", "left").fillna(0, [f"degree__{i}" for i in w])
    for name, values in inputs.items():
        frame = frame.join(values.select("v", F.col("value").alias(name)), "v", "left")
    work = Scratch(graph.edges.sparkSession, "lowered")
    return State(graph, work.save(frame, "start"), work, shared=set(inputs), counts=lane_counts(graph))


def _stmt(s: object, state: State) -> None:
    if state.returned and not isinstance(s, (A.Skip, A.Seq)):
        raise NotLowerable(s, "a step after a return: some lanes would go on")
    if isinstance(s, A.Seq):
        for x in s.steps:
            _stmt(x, state)
    elif isinstance(s, A.Skip):
        return
    elif isinstance(s, A.LReturn):
        state.scalars["return"], state.returned = _scalar(s.value, state), True
    elif isinstance(s, A.LAssign) and isinstance(s.target, A.Var):
        state.scalars[s.target.name] = _scalar(s.value, state)
    elif isinstance(s, A.LWhile):
        if any(isinstance(n, A.LReturn) for n in A.walk(s.body)):
            raise NotLowerable(s, "a return inside a loop")
        while _scalar(s.test, state):
            _stmt(s.body, state)
            state.writes += 1
            state.frame = state.work.save(state.frame, f"round-{state.writes}")  # a frame read twice would be computed twice
    elif isinstance(s, A.LForEach) and isinstance(s.over, A.Vertices) and s.align == "element":
        _vertex_loop(s, state)
    else:
        raise NotLowerable(s, "only scalar steps, counted loops and loops over vertices stand at the top")


def _scalar(e: object, state: State) -> object:
    """Lane-uniform scalars are computed on the driver."""
    if isinstance(e, A.Const):
        return e.value
    if isinstance(e, A.Var):
        return state.scalars[e.name]
    if isinstance(e, A.Op) and e.name in ("+", "-", "*", "<", "<=", "=="):
        a, b = (_scalar(x, state) for x in e.args)
        return {"+": a + b, "-": a - b, "*": a * b, "<": a < b, "<=": a <= b, "==": a == b}[e.name]
    raise NotLowerable(e, "a scalar that may differ between lanes")


def _reads(node: object, var: str) -> set[str]:
    """Properties read at an element other than ``var``."""
    return {n.name for n in A.walk(node) if isinstance(n, A.Prop) and n.of != A.Var(var)}


def _vertex_loop(loop: A.LForEach, state: State) -> None:
    steps = loop.body.steps if isinstance(loop.body, A.Seq) else (loop.body,)
    written = {n.target.name for n in A.walk(loop.body) if isinstance(n, A.LAssign) and isinstance(n.target, A.Prop)}
    if written & _reads(loop.body, loop.var):
        raise NotLowerable(loop, "a turn reads what another turn writes")
    for s in steps:
        if isinstance(s, A.LForEach):
            _neighbor_fold(s, loop.var, state)
        else:
            _map_step(s, loop.var, state, None)


def _map_step(s: object, var: str, state: State, guard) -> None:
    w = range(state.graph.width)
    if isinstance(s, A.Skip):
        return
    if isinstance(s, A.Seq):
        for x in s.steps:
            _map_step(x, var, state, guard)
    elif isinstance(s, A.LIf):
        def both(i, test=s.test):
            own = _expr(test, var, state, i)
            return own if guard is None else guard(i) & own

        def rest(i, test=s.test):
            own = ~_expr(test, var, state, i)
            return own if guard is None else guard(i) & own

        _map_step(s.then, var, state, both)
        _map_step(s.other, var, state, rest)
    elif isinstance(s, A.LAssign) and isinstance(s.target, A.Prop) and s.target.of == A.Var(var):
        name = s.target.name
        if name in state.shared:
            raise NotLowerable(s, "an input property is written")
        cells = {}
        for i in w:
            ok = state.graph.on(i) if guard is None else state.graph.on(i) & guard(i)
            old = F.col(f"{name}__{i}") if name in state.props else F.lit(None)
            cells[f"{name}__{i}"] = F.when(ok, _expr(s.value, var, state, i)).otherwise(old)
        state.frame = state.frame.withColumns(cells)
        state.props.add(name)
    else:
        raise NotLowerable(s, "a vertex step may only write properties of its own vertex")


def _neighbor_fold(s: A.LForEach, var: str, state: State) -> None:
    """acc[v] = acc[v] op f(u) over neighbours u: one join, one fold with the lane guard."""
    g, w, body = state.graph, range(state.graph.width), s.body
    if not (isinstance(s.over, A.Neighbors) and s.over.of == A.Var(var) and s.align == "element"):
        raise NotLowerable(s, "an inner loop must run over the vertex's neighbours")
    fits = isinstance(body, A.LAssign) and isinstance(body.target, A.Prop) and body.target.of == A.Var(var) and isinstance(body.value, A.Op) and body.value.name in _FOLDS and body.value.args[0] == body.target
    if not fits or any(n == A.Var(var) for n in A.walk(body.value.args[1])):
        raise NotLowerable(s, "the inner loop must fold neighbour values into one property")
    fold, _ = _FOLDS[body.value.name]
    name = body.target.name
    values = state.frame.select(F.col("v").alias("__u"), *[_expr(body.value.args[1], s.var, state, i).alias(f"__f{i}") for i in w])
    edges = g.edges if s.over.direction == "out" else g.flipped()
    folded = edges.join(values, F.col("dst") == F.col("__u")).groupBy(F.col("src").alias("v")).agg(*[fold(F.when(g.on(i), F.col(f"__f{i}"))).alias(f"__a{i}") for i in w])
    combine = {"+": lambda a, b: a + F.coalesce(b, F.lit(0.0)), "min": F.least, "max": F.greatest}[body.value.name]
    joined = state.frame.join(folded, "v", "left").withColumns({f"{name}__{i}": combine(F.col(f"{name}__{i}"), F.col(f"__a{i}")) for i in w})
    state.frame = joined.drop(*[f"__a{i}" for i in w])


def _expr(e: object, var: str, state: State, lane: int) -> Column:
    if isinstance(e, A.Const):
        return F.lit(e.value)
    if isinstance(e, A.Var):
        return F.col("v") if e.name == var else F.lit(state.scalars[e.name])
    if isinstance(e, A.Prop):
        if e.of != A.Var(var):
            raise NotLowerable(e, "a property of another vertex outside a fold")
        return state.cell(e.name, lane)
    if isinstance(e, A.Op):
        if e.name == "size":
            return F.lit(state.counts[lane])
        if e.name == "degree" and e.args[0] == A.Var(var):
            return F.col(f"degree__{lane}")
        args = [_expr(a, var, state, lane) for a in e.args]
        table = {"+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, "==": lambda a, b: a == b, "and": lambda a, b: a & b, "or": lambda a, b: a | b, "not": lambda a: ~a, "min": F.least, "max": F.greatest, "abs": F.abs, "/": lambda a, b: F.when(b != 0, a / b)}
        if e.name in table:
            return table[e.name](*args)
    raise NotLowerable(e, "no column form")
