"""DuckDB SQL for the queries: every snapshot by itself, never by masks."""

from __future__ import annotations


def succession(quantity: int | None = None) -> str:
    where = f" WHERE l_quantity >= {quantity}" if quantity else ""
    return f"""raw AS (SELECT o_custkey AS src, lead(o_custkey) OVER w AS dst, lead(l_shipdate) OVER w AS t
      FROM lineitem JOIN orders ON l_orderkey = o_orderkey{where}
      WINDOW w AS (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_quantity, l_extendedprice)),
    e AS (SELECT src, dst, epoch_us(min(t)) AS t FROM raw WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2)"""


def handoff(event_type: str | None = None) -> str:
    where = f" WHERE event_type = '{event_type}'" if event_type else ""
    return f"""raw AS (SELECT user_id AS src, lead(user_id) OVER w AS dst, lead(ts) OVER w AS t FROM events{where}
      WINDOW w AS (PARTITION BY event_type, CAST(ts AS DATE) ORDER BY ts, event_id)),
    e AS (SELECT src, dst, epoch_us(min(t)) AS t FROM raw WHERE dst IS NOT NULL AND src <> dst GROUP BY 1, 2)"""


def trade() -> str:
    return """li AS (SELECT o_custkey * 3 AS c, l_partkey * 3 + 1 AS p, l_suppkey * 3 + 2 AS s, l_shipdate AS t FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
    raw AS (SELECT c AS src, p AS dst, t FROM li UNION ALL SELECT c, s, t FROM li UNION ALL SELECT p, s, t FROM li),
    e AS (SELECT src, dst, epoch_us(min(t)) AS t FROM raw GROUP BY 1, 2)"""


def basket() -> str:
    return """raw AS (SELECT o_custkey * 3 AS src, l_partkey * 3 + 1 AS dst, l_shipdate AS t FROM lineitem JOIN orders ON l_orderkey = o_orderkey),
    e AS (SELECT src, dst, epoch_us(min(t)) AS t FROM raw GROUP BY 1, 2)"""


def timed(n: int, base: float = 0.8) -> str:
    """b: edges with their first snapshot; se, sv: edges and vertices of every snapshot."""
    return f"""m AS (SELECT count(*) AS m, max(t) AS t1 FROM e),
    ranked AS (SELECT t, row_number() OVER (ORDER BY t, src, dst) AS r FROM e),
    p AS (SELECT t AS t0, t1, t1 - t AS gap FROM ranked, m WHERE r = CAST(ceil({base} * m) AS BIGINT)),
    b AS (SELECT src, dst, CAST(CASE WHEN t <= t0 THEN 0 ELSE ((t - t0) * {n - 1} + gap - 1) // gap END AS INTEGER) AS born FROM e, p),
    {_per_snapshot(n)}"""


def counted(n: int, base: float = 0.8, seed: str = "order") -> str:
    return f"""ranked AS (SELECT src, dst, row_number() OVER (ORDER BY md5('{seed}|' || src || '|' || dst), src, dst) AS r, count(*) OVER () AS m FROM e),
    b AS (SELECT src, dst, CAST(CASE WHEN r <= ceil({base} * m) THEN 0 ELSE 1 + ((r - CAST(ceil({base} * m) AS BIGINT) - 1) * {n - 1}) // (m - CAST(ceil({base} * m) AS BIGINT)) END AS INTEGER) AS born FROM ranked),
    {_per_snapshot(n)}"""


def _per_snapshot(n: int) -> str:
    return f"""snaps AS (SELECT CAST(range AS INTEGER) AS snap FROM range({n})),
    se AS (SELECT snap, src, dst FROM b JOIN snaps ON born <= snap),
    sv AS (SELECT snap, src AS v FROM se UNION SELECT snap, dst FROM se)"""


def open_at(times: tuple[str, ...]) -> str:
    values = ", ".join(f"({i}, TIMESTAMP '{t}')" for i, t in enumerate(times))
    return f"""spans AS (SELECT o_custkey * 3 AS src, l_partkey * 3 + 1 AS dst, o_orderdate AS a, l_shipdate AS d FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate > o_orderdate),
    points(snap, ts) AS (VALUES {values}),
    snaps AS (SELECT CAST(snap AS INTEGER) AS snap FROM points),
    se AS (SELECT DISTINCT CAST(snap AS INTEGER) AS snap, src, dst FROM spans JOIN points ON a <= ts AND ts < d),
    sv AS (SELECT snap, src AS v FROM se UNION SELECT snap, dst FROM se)"""


def pagerank(iters: int = 20, damping: float = 0.85, spread: bool = False) -> str:
    """x{iters}: (snap, v, d, n, rank)."""
    steps = [
        "deg AS MATERIALIZED (SELECT snap, src AS v, count(*) AS d FROM se GROUP BY 1, 2)",
        "cnt AS MATERIALIZED (SELECT snap, count(*) AS n FROM sv GROUP BY 1)",
        "x0 AS MATERIALIZED (SELECT sv.snap, sv.v, d, n, 1.0::DOUBLE / n AS rank FROM sv JOIN cnt USING (snap) LEFT JOIN deg USING (snap, v))",
    ]
    for r in range(1, iters + 1):
        loose = f" + {damping}::DOUBLE * coalesce((SELECT sum(y.rank) FROM x{r - 1} y WHERE y.snap = x.snap AND y.d IS NULL), 0) / x.n" if spread else ""
        steps.append(
            f"x{r} AS MATERIALIZED (SELECT x.snap, x.v, x.d, x.n, (1 - {damping}::DOUBLE) / x.n + {damping}::DOUBLE * coalesce(g.s, 0){loose} AS rank FROM x{r - 1} x LEFT JOIN "
            f"(SELECT se.snap, se.dst, sum(y.rank / y.d) AS s FROM se JOIN x{r - 1} y ON se.snap = y.snap AND se.src = y.v GROUP BY 1, 2) g ON g.snap = x.snap AND g.dst = x.v)"
        )
    return ", ".join(steps)


def pagerank_tol(iters: int, tol: float, damping: float = 0.85) -> str:
    """final: each lane's ranks at the first round that changed them by less than tol."""
    changes = " UNION ALL ".join(f"SELECT {r} AS r, a.snap, sum(abs(a.rank - b.rank)) AS c FROM x{r} a JOIN x{r - 1} b USING (snap, v) GROUP BY a.snap" for r in range(1, iters + 1))
    every = " UNION ALL ".join(f"SELECT {r} AS r, snap, v, rank FROM x{r}" for r in range(1, iters + 1))
    return f"""{pagerank(iters, damping)}, changes AS ({changes}), stops AS (SELECT snap, coalesce(min(CASE WHEN c < {tol} THEN r END), {iters}) AS r FROM changes GROUP BY snap),
    final AS (SELECT a.snap, v, rank FROM ({every}) a JOIN stops USING (snap, r))"""


def undirected() -> str:
    """u: unordered pairs of every snapshot."""
    return "u AS (SELECT DISTINCT snap, least(src, dst) AS a, greatest(src, dst) AS b FROM se WHERE src <> dst)"


def closed() -> str:
    """tri: triangles of every snapshot."""
    return f"{undirected()}, tri AS (SELECT x.snap, x.a AS i, x.b AS j, y.b AS k FROM u x JOIN u y ON x.snap = y.snap AND x.b = y.a JOIN u z ON z.snap = x.snap AND z.a = x.a AND z.b = y.b)"


def closed_born() -> str:
    """tb: when each triangle comes into being."""
    return """ub AS (SELECT least(src, dst) AS a, greatest(src, dst) AS b, min(born) AS born FROM b WHERE src <> dst GROUP BY 1, 2),
    tb AS (SELECT x.a AS i, x.b AS j, y.b AS k, greatest(x.born, y.born, z.born) AS born FROM ub x JOIN ub y ON x.b = y.a JOIN ub z ON z.a = x.a AND z.b = y.b)"""


def sources(k: int, seed: str = "bfs", table: str = "e") -> str:
    return f"src AS (SELECT src AS source FROM {table} GROUP BY src ORDER BY md5('{seed}|' || src), src LIMIT {k})"


def bfs(hops: int) -> str:
    """walk, dist: least hop of every reached (snap, source, v). Needs WITH RECURSIVE and src."""
    return f"""walk(snap, source, v, hop) AS (SELECT sv.snap, source, source, 0 FROM src JOIN sv ON sv.v = source
      UNION SELECT w.snap, w.source, se.dst, w.hop + 1 FROM walk w JOIN se ON se.snap = w.snap AND se.src = w.v WHERE w.hop < {hops}),
    dist AS (SELECT snap, source, v, min(hop) AS dist FROM walk GROUP BY 1, 2, 3)"""


def dfs(depth: int) -> str:
    """One row per step of each search: stack, depths and parents as lists; one pop per step."""
    return f"""adj AS (SELECT snap, src, list(dst ORDER BY dst DESC) AS near FROM se GROUP BY 1, 2),
    run(snap, source, stack, depths, parents, seen, outv, outd, outp) AS (
      SELECT sv.snap, source, [source], [0], [CAST(NULL AS BIGINT)], CAST([] AS BIGINT[]), CAST([] AS BIGINT[]), CAST([] AS INTEGER[]), CAST([] AS BIGINT[]) FROM src JOIN sv ON sv.v = source
      UNION ALL
      SELECT r.snap, r.source,
        CASE WHEN list_contains(r.seen, r.stack[-1]) OR r.depths[-1] >= {depth} THEN r.stack[:-2] ELSE r.stack[:-2] || coalesce(a.near, []) END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) OR r.depths[-1] >= {depth} THEN r.depths[:-2] ELSE r.depths[:-2] || list_transform(coalesce(a.near, []), lambda x: r.depths[-1] + 1) END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) OR r.depths[-1] >= {depth} THEN r.parents[:-2] ELSE r.parents[:-2] || list_transform(coalesce(a.near, []), lambda x: r.stack[-1]) END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) THEN r.seen ELSE r.seen || [r.stack[-1]] END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) THEN r.outv ELSE r.outv || [r.stack[-1]] END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) THEN r.outd ELSE r.outd || [r.depths[-1]] END,
        CASE WHEN list_contains(r.seen, r.stack[-1]) THEN r.outp ELSE r.outp || [r.parents[-1]] END
      FROM run r LEFT JOIN adj a ON a.snap = r.snap AND a.src = r.stack[-1] WHERE len(r.stack) > 0),
    done AS (SELECT snap, source, unnest(outv) AS v, unnest(range(len(outv))) AS ord, unnest(outd) AS depth, unnest(outp) AS parent FROM run WHERE len(stack) = 0)"""


def closure() -> str:
    """reach: (snap, a, b) pairs with a path, itself included. Needs WITH RECURSIVE."""
    return """reach(snap, a, b) AS (SELECT snap, v, v FROM sv UNION SELECT r.snap, r.a, se.dst FROM reach r JOIN se ON se.snap = r.snap AND se.src = r.b)"""


def positional(n: int) -> str:
    return f"""pos AS (SELECT snap, src, dst, row_number() OVER (PARTITION BY snap, src ORDER BY dst) AS j FROM se),
    acc AS (SELECT (SELECT count(*) FROM se) AS independent, (SELECT count(*) FROM (SELECT DISTINCT src, j, dst FROM pos)) AS positional, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM se WHERE snap < {n})) AS aligned)"""
