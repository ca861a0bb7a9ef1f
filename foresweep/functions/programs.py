"""Vertex programs as Column functions: message along an edge, combine, apply at the vertex.

A program says only how one iteration follows from the one before; look-ahead, gating, distance and
the asynchronous mode come from the engine. combine is associative and commutative with null as identity."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Cols = dict[str, Column]


@dataclass(frozen=True)
class Program:
    name: str
    fields: tuple[str, ...]  # values of a vertex
    acc: tuple[str, ...]  # parts of the aggregate
    combine: str  # sum, min or max
    init: Callable[[DataFrame], DataFrame]  # vertices -> with fields and attrs
    message: Callable[[Cols, Cols, Cols, int], Cols]  # (source's values, source's attrs, edge columns, iteration of the values) -> aggregate's parts
    apply: Callable[[Cols, Cols, Cols], Cols]  # (old values, aggregate, attrs) -> new values
    attrs: tuple[str, ...] = ()
    edge_cols: tuple[str, ...] = ()
    frontier: bool = False  # an unchanged source has nothing to add
    eps: float = 0.0
    uniform: bool = False  # a source sends the same along all of its edges
    unsent: tuple[str, ...] = ()  # values of a sum program that add up as long as they aren't sent
    timed: bool = False  # what is sent depends on the iteration

    def merge(self, a: Column | None, b: Column | None) -> Column:
        if a is None or b is None:
            return b if a is None else a
        if self.combine == "sum":
            return F.coalesce(a, F.lit(0.0)) + F.coalesce(b, F.lit(0.0))
        return F.least(a, b) if self.combine == "min" else F.greatest(a, b)

    def agg(self, c: Column) -> Column:
        return {"sum": F.sum, "min": F.min, "max": F.max}[self.combine](c)

    def delta(self, new: Cols, old: Cols) -> Column:
        """Sum of absolute changes; 1 for a change from or to null."""
        out = F.lit(0.0)
        for f in self.fields:
            out = out + F.coalesce(F.abs(new[f] - old[f]), F.when(new[f].eqNullSafe(old[f]), 0.0).otherwise(1.0))
        return out

    def changed(self, new: Cols, old: Cols) -> Column:
        if self.name == "delta_rank":
            return F.abs(new["d"]) > self.eps
        out = F.lit(False)
        for f in self.fields:
            out = out | ~new[f].eqNullSafe(old[f])
        return out


def zero(c: Column) -> Column:
    return F.coalesce(c, F.lit(0.0))


def rank(weighted: bool = False, damping: float = 0.85) -> Program:
    share = (lambda v, a, e, t: {"s": v["x"] * e["w"] / a["out_w"]}) if weighted else (lambda v, a, e, t: {"s": v["x"] / a["out_deg"]})
    return Program("weighted_rank" if weighted else "rank", ("x",), ("s",), "sum", lambda v: v.withColumn("x", F.lit(1.0)), share, lambda o, s, a: {"x": (1 - damping) + damping * zero(s["s"])}, ("out_w" if weighted else "out_deg",), ("w",) if weighted else (), uniform=not weighted)


def delta_rank(damping: float = 0.85, eps: float = 0.0) -> Program:
    """Rank by changes: d is what the last iteration added, k whether the start value is behind."""
    return Program(
        "delta_rank", ("r", "d", "k"), ("s",), "sum", lambda v: v.withColumns({"r": F.lit(1.0), "d": F.lit(1.0), "k": F.lit(0.0)}), lambda v, a, e, t: {"s": v["d"] / a["out_deg"]},
        lambda o, s, a: {"r": o["r"] + damping * zero(s["s"]) + F.when(o["k"] == 0, -damping).otherwise(0.0), "d": damping * zero(s["s"]) + F.when(o["k"] == 0, -damping).otherwise(0.0), "k": F.lit(1.0)}, ("out_deg",), (), True, eps, True, ("d",),
    )


def coem(seeds: DataFrame) -> Program:
    """seeds(id, p): clamped; others start at 0.5 and take the weighted mean of their in-neighbours."""

    def init(v):
        return v.join(seeds.select("id", F.col("p").alias("seed")), "id", "left").withColumn("p", F.coalesce("seed", F.lit(0.5)))

    return Program("coem", ("p",), ("s",), "sum", init, lambda v, a, e, t: {"s": v["p"] * e["w"]}, lambda o, s, a: {"p": F.when(a["seed"].isNotNull(), a["seed"]).when(a["in_w"] > 0, zero(s["s"]) / a["in_w"]).otherwise(o["p"])}, ("seed", "in_w"), ("w",))


def belief(prior: Callable[[Column], Column]) -> Program:
    """Two states; edges carry s in 0 .. 1, agreement has potential 0.5 + 0.4 s. Logs keep products in range."""

    def message(v, a, e, t):
        same, other = 0.5 + 0.4 * e["w"], 0.5 - 0.4 * e["w"]
        return {"l1": F.log(v["b"] * same + (1 - v["b"]) * other), "l0": F.log((1 - v["b"]) * same + v["b"] * other)}

    def apply(o, s, a):
        return {"b": 1 / (1 + F.exp(F.log(1 - a["phi"]) + zero(s["l0"]) - F.log(a["phi"]) - zero(s["l1"])))}

    return Program("belief", ("b",), ("l1", "l0"), "sum", lambda v: v.withColumn("phi", prior(F.col("id"))).withColumn("b", F.col("phi")), message, apply, ("phi",), ("w",))


POTENTIAL = ("p00", "p01", "p10", "p11")


def belief_table(prior: Callable[[Column], Column]) -> Program:
    """Two states; every edge carries a potential of four floats, p{source's state}{target's state}."""

    def message(v, a, e, t):
        b = v["b"]
        return {"l1": F.log(b * e["p11"] + (1 - b) * e["p01"]), "l0": F.log(b * e["p10"] + (1 - b) * e["p00"])}

    plain = belief(prior)
    return Program("belief_table", plain.fields, plain.acc, "sum", plain.init, message, plain.apply, plain.attrs, POTENTIAL)


def labels(seeds: DataFrame, classes: int) -> Program:
    """seeds(id, cls) are clamped; a vertex without mass keeps its old distribution (at first nothing)."""
    fields = tuple(f"f{c}" for c in range(classes))

    def init(v):
        v = v.join(seeds.select("id", F.col("cls").alias("seed")), "id", "left")
        return v.withColumns({f: F.when(F.col("seed") == c, 1.0).otherwise(0.0) for c, f in enumerate(fields)})

    def apply(o, s, a):
        total = sum((zero(s[f]) for f in fields[1:]), zero(s[fields[0]]))
        return {f: F.when(a["seed"].isNotNull(), F.when(a["seed"] == c, 1.0).otherwise(0.0)).when(total > 0, zero(s[f]) / total).otherwise(o[f]) for c, f in enumerate(fields)}

    return Program("labels", fields, fields, "sum", init, lambda v, a, e, t: {f: v[f] * e["w"] for f in fields}, apply, ("seed",), ("w",))


def dispersion(keep: float = 0.5, start: Callable[[Column], Column] = lambda i: F.when(i % 10 == 0, 1.0).otherwise(0.0)) -> Program:
    """Each vertex keeps a share and splits the rest evenly; sinks keep all."""
    return Program("dispersion", ("x",), ("s",), "sum", lambda v: v.withColumn("x", start(F.col("id"))), lambda v, a, e, t: {"s": (1 - keep) * v["x"] / a["out_deg"]}, lambda o, s, a: {"x": F.when(a["out_deg"] > 0, keep * o["x"]).otherwise(o["x"]) + zero(s["s"])}, ("out_deg",), uniform=True)


def cascade(p: float = 0.3, start: Callable[[Column], Column] = lambda i: F.when(i % 10 == 0, 1.0).otherwise(0.0)) -> Program:
    """Informed vertices inform a target at iteration t if the edge's hash for t is below p."""

    def message(v, a, e, t):
        u = F.conv(F.substring(F.md5(F.concat_ws("|", e["src"].cast("string"), e["dst"].cast("string"), F.lit(str(t))).cast("binary")), 1, 8), 16, 10).cast("double") / 4294967296.0
        return {"s": F.when(u < p, v["x"]).otherwise(0.0)}

    return Program("cascade", ("x",), ("s",), "max", lambda v: v.withColumn("x", start(F.col("id"))), message, lambda o, s, a: {"x": F.greatest(o["x"], zero(s["s"]))}, timed=True)


def _select(name: str, combine: str, start, step, edge_cols=()) -> Program:
    pick = F.least if combine == "min" else F.greatest
    return Program(name, ("d",), ("s",), combine, start, lambda v, a, e, t: {"s": step(v["d"], e)}, lambda o, s, a: {"d": pick(o["d"], s["s"])}, (), edge_cols, True, uniform=not edge_cols)


def _from(source: int, value: float):
    return lambda v: v.withColumn("d", F.when(F.col("id") == source, F.lit(value)).cast("double"))


def hops(source: int) -> Program:
    return _select("hops", "min", _from(source, 0.0), lambda d, e: d + 1)


def shortest(source: int) -> Program:
    """Weights must not make a negative cycle."""
    return _select("shortest", "min", _from(source, 0.0), lambda d, e: d + e["w"], ("w",))


def components() -> Program:
    """On symmetrised edges: the smallest id of the component."""
    return _select("components", "min", lambda v: v.withColumn("d", F.col("id").cast("double")), lambda d, e: d)


def widest(source: int) -> Program:
    return _select("widest", "max", _from(source, 1e300), lambda d, e: F.when(d.isNotNull(), F.least(d, e["w"])), ("w",))
