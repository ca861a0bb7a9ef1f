"""SQL that computes the same results: iterations as a chain of materialised expressions, one each."""

from __future__ import annotations

from ..operators.partition import sql as ordering_sql
from ..sources.graphs import SQL as GRAPH


def chain(prefix: str, init: str, step, iters: int, out: str) -> str:
    """prefix CTEs, then i0 from init and i{t + 1} from step(i{t}, t)."""
    parts = [prefix, f"i0 AS MATERIALIZED ({init})"] + [f"i{t + 1} AS MATERIALIZED ({step(f'i{t}', t)})" for t in range(iters)]
    return "WITH " + ",\n".join(parts) + "\n" + out.format(last=f"i{iters}")


def additive(graph: str, init: str, message: str, update: str, out: str, iters: int = 10, more: str = "", fields=("x",), aggs=("s",), transposed=False) -> str:
    """message: list of aggregates over edges e joined with source state s; update: select list over v, o (old), a."""
    pre = ordering_sql(GRAPH[graph] if not transposed else f"SELECT dst AS src, src AS dst, w FROM ({GRAPH[graph]})") + more

    def step(last, t):
        return f"SELECT v.id, {update} FROM v JOIN {last} o USING (id) LEFT JOIN (SELECT dst AS id, {message.replace('{t}', str(t))} FROM e JOIN {last} o ON o.id = e.src JOIN v ON v.id = e.src GROUP BY dst) a USING (id)"

    return chain(pre, init, step, iters, out)


def rank(graph: str, iters: int = 10, weighted: bool = False, out: str = "SELECT id, round(x, 6) AS x FROM {last}", transposed: bool = False) -> str:
    share = "o.x * e.w / v.out_w" if weighted else "o.x / v.out_deg"
    return additive(graph, "SELECT id, 1.0::DOUBLE AS x FROM v", f"sum({share}) AS s", "0.15 + 0.85 * coalesce(a.s, 0) AS x", out, iters, transposed=transposed)


def fixpoint(graph: str, init: str, message: str, pick: str, agg: str, iters: int, symmetric: bool = False, out: str = "SELECT id, d FROM {last}") -> str:
    g = GRAPH[graph] if not symmetric else f"SELECT src, dst, sum(w) AS w FROM (SELECT src, dst, w FROM ({GRAPH[graph]}) UNION ALL SELECT dst, src, w FROM ({GRAPH[graph]})) GROUP BY 1, 2"

    def step(last, t):
        return f"SELECT v.id, {pick}(o.d, a.s) AS d FROM v JOIN {last} o USING (id) LEFT JOIN (SELECT dst AS id, {agg}({message}) AS s FROM e JOIN {last} o ON o.id = e.src GROUP BY dst) a USING (id)"

    return chain(ordering_sql(g), init, step, iters, out)
