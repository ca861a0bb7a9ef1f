"""Iterations over a grid: synchronous with look-ahead, and asynchronous for select programs.

A full sweep goes through the columns in order. A column is one scan of its blocks: every source meets
its old value and, if its chunk is done, the new ones, and one aggregation yields, in one shuffle of partial
sums by target, this iteration's aggregate and the parts of later iterations' aggregates. The diagonal block
is held while its column lasts and sends its chunk's new values from there. After a full sweep come distance - 1
residual sweeps, each one job over a smaller layout whose aggregates start from those parts.

States are written to the shared folder after every column or sweep, so a lost executor costs a task. They
lie in the order of chunks in the hash buckets of the edges' sources, so that a column reads the pages of the chunks it has
blocks of and no edge moves. What was read is taken from the scans' own counters.

A step's state goes into a slot, a table that is written over when the step comes again. What was built over slots
is kept and run again, as building and resolving such a plan takes about as long as running it on a small grid."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace
from functools import reduce
from uuid import uuid4

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.programs import Program
from ..sources.tables import append_buckets, drop_table, in_buckets, overwrite_buckets, refreshed, removed, scratch
from .layout import Grid
from .meter import RUN, Meter

TOGETHER = 1 << 22  # edges up to which two columns go in a job: below, a job's fixed cost is more than a column's work
TRACE = "iter int, layout string, col int, blocks long, edges_read long, vertices_read long"


class NotStable(RuntimeError):
    """A run was to end in a fixpoint but reached its largest number of sweeps before."""


@dataclass
class RunResult:
    state: DataFrame
    trace: list[tuple]
    residuals: list[tuple]
    history: list[tuple] = field(default_factory=list)
    cases: list[tuple] = field(default_factory=list)

    def trace_df(self) -> DataFrame:
        """What each column or sweep read and wrote: rows of edges and of states, as the scans counted them."""
        return self.state.sparkSession.createDataFrame(self.trace, TRACE)

    def residuals_df(self) -> DataFrame:
        return self.state.sparkSession.createDataFrame(self.residuals, "iter int, mean_abs_delta double, active long")

    def cases_df(self) -> DataFrame:
        """Blocks of each full sweep by whether they are needed now and in the residual sweep."""
        return self.state.sparkSession.createDataFrame(self.cases, "iter int, now boolean, next boolean, blocks long")


class Sweeper:
    def __init__(self, grid: Grid | None, prog: Program, vertices: DataFrame | None = None):
        self.grid, self.prog = grid, prog
        self.vertices = grid.vertices if grid else vertices.withColumns({"level": F.lit(0), "hub": F.lit(False)})
        self.D = grid.distance if grid and grid.mode != "bsp" else 1
        self.spark = self.vertices.sparkSession
        self.n = self.vertices.count()
        self.written: list[str] = []  # tables or paths of states, the latest last
        self.hubs = ("hub",) if grid and grid.count(0, hub=True) else ()
        self.chunks = False  # whether to observe which chunks changed
        self.sparse = prog.frontier and prog.combine != "sum" and not prog.timed  # whether only changed sources send: the others' last values are in their targets
        self.first = False  # whether all that have a value send
        self.gather = False  # whether sources that changed before stay live
        self.read: dict[tuple, DataFrame] = {}  # blocks that were read before
        self.slots: dict[tuple, tuple[str, DataFrame]] = {}  # tables that are written over, and what reads them
        self.plans: dict[tuple, tuple] = {}  # what was built over them, beside the frames in its key
        if prog.combine not in ("sum", "min", "max"):
            raise ValueError("combine must be sum, min or max")

    # --- names of columns: x_f value, y{d}_f value d iterations on, a{d}_k aggregate begun for d iterations on
    def x(self) -> dict:
        return {f: F.col(f"x_{f}") for f in self.prog.fields}

    def y(self, d: int) -> dict:
        return {f: F.col(f"y{d}_{f}") for f in self.prog.fields}

    def a(self, d: int) -> dict:
        return {k: F.col(f"a{d}_{k}") for k in self.prog.acc}

    def attrs(self) -> dict:
        return {c: F.col(c) for c in self.prog.attrs}

    def base(self) -> list[str]:
        return ["id", "chunk", "hub", "level", *self.prog.attrs, *(["live"] if self.sparse else [])]

    def moved(self) -> dict:
        """live of the next state, beside _changed and the live of this one."""
        return {"live": F.col("live") | F.col("_changed") if self.gather else F.col("_changed")} if self.sparse else {}

    def ahead(self) -> list[str]:
        return [f"a{d}_{k}" for d in range(1, self.D) for k in self.prog.acc]

    def again(self, key: tuple, over: list[DataFrame], t: int, make, slot: tuple | None):
        """make(), or what it gave before for this key and these very frames: slots read anew what they hold. Not kept without a slot."""
        if slot is None:
            return make()
        key = (*key, *map(id, over), t if self.prog.timed else None)
        if key not in self.plans:
            self.plans[key] = make(), over  # the frames stay, so that their ids do
        return self.plans[key][0]

    def start(self, slot: tuple | None = None) -> DataFrame:
        v = self.prog.init(self.vertices)
        v = v.withColumn("live", self.valued("")) if self.sparse else v  # what a vertex starts with has to be sent once
        v = v.select(*self.base(), *(F.col(f).cast("double").alias(f"x_{f}") for f in self.prog.fields))
        return self.put(v if slot else v.withColumns({c: F.lit(None).cast("double") for c in self.ahead()}), True, slot)[0]

    def sums(self) -> list[Column]:
        one = [F.sum("_delta").alias("delta"), F.count_if("_changed").alias("changed")]
        return one + ([F.collect_set(F.when(F.col("_changed"), F.col("chunk"))).alias("chunks")] if self.chunks else [])

    def put(self, df: DataFrame, chunked: bool = True, slot: tuple | None = None) -> tuple[DataFrame, dict]:
        """Write df, which may have _delta and _changed, to the shared folder: the state, and the sums that the write
        observed. chunked: its chunks will be read by themselves. slot: what it held is written over, and the state is the same frame."""
        o = None
        if "_delta" in df.columns:
            o = Observation()
            df = df.observe(o, *self.sums()).drop("_delta", "_changed")
        if slot in self.slots:
            table, back = self.slots[slot]
            overwrite_buckets(df, "id", self.grid.buckets, table)
            refreshed(back)
        elif self.grid:
            table = append_buckets(df, "id", self.grid.buckets, self.hubs, "state", order=("chunk",) if chunked else ())
            back = self.spark.table(table).select(*df.columns)
            if slot is None:
                self.written.append(table)
            else:
                self.slots[slot] = table, back
        else:
            self.written.append(scratch(self.spark, "state"))
            df.write.parquet(self.written[-1])
            back = self.spark.read.schema(df.schema).parquet(self.written[-1])
        return back, o.get if o else {}

    def leave(self, used: list[tuple]) -> None:
        """Drop the slots but those in use."""
        for slot in [x for x in self.slots if x not in used]:
            drop_table(self.spark, self.slots.pop(slot)[0])

    def forget(self, keep: int = 1) -> None:
        """Delete all states but the latest."""
        while len(self.written) > keep:
            old = self.written.pop(0)
            drop_table(self.spark, old) if self.grid else removed(self.spark, old)

    def source(self, state: DataFrame, ahead: int = 0) -> DataFrame:
        cols = [*self.prog.attrs, *(f"x_{f}" for f in self.prog.fields), *(f"y{d}_{f}" for d in range(1, ahead + 1) for f in self.prog.fields)]
        return state.select(F.col("id").alias("src"), *cols)

    def values_of(self, state: DataFrame) -> DataFrame:
        return state.select("id", *(F.col(f"x_{f}").alias(f) for f in self.prog.fields))

    def edge(self) -> dict:
        return {c: F.col(c) for c in ("src", "dst", *self.prog.edge_cols)}

    def parts(self, layout: int, dst: int | None, srcs: list[int] | None, state: DataFrame, ahead: int = 0, held: dict | None = None, ends: bool = False) -> list[DataFrame]:
        """Lists of edges beside their sources' values: bucket by bucket, hubs by a broadcast of their few rows. Sources that
        have nothing new are left out of a sparse run; their edges are read all the same."""
        out = []
        if self.sparse:
            state = state.where(self.valued() if self.first else F.col("live"))
        for hub in (False, True):
            if self.grid.count(layout, dst, srcs, hub):
                e = held[hub] if held else self.edges(layout, dst, srcs, hub, ends)
                s = self.source(state.where(F.col("hub") == hub), ahead)
                out.append(e.join(F.broadcast(s) if hub else s.hint("shuffle_hash"), "src"))
        return out

    def valued(self, prefix: str = "x_") -> Column:
        """Whether a vertex has a value: without one it sends nothing, as null is the identity."""
        return reduce(Column.__or__, [F.col(f"{prefix}{f}").isNotNull() for f in self.prog.fields])

    def renewed(self, d: int) -> Column:
        """Whether the value d iterations on differs from the one before it."""
        return ~reduce(Column.__and__, [self.y(d)[f].eqNullSafe((self.y(d - 1) if d > 1 else self.x())[f]) for f in self.prog.fields])

    def edges(self, layout: int, dst: int | None, srcs: list[int] | None, hub: bool, ends: bool = False) -> DataFrame:
        """ends: with the chunks of both ends."""
        key = (self.grid.table, self.grid.primary, layout, dst, srcs and tuple(srcs), hub, ends)
        if key not in self.read:
            depth = ("depth",) if self.deep() else ()
            self.read[key] = self.grid.part(layout, dst, srcs, hub, (*depth, *self.prog.edge_cols, *(("dst_chunk", "src_chunk") if ends else ())))
        return self.read[key]

    def deep(self) -> bool:
        """Whether a block's edges differ in how far ahead they reach; else a source's new value says it all."""
        return self.grid.mode == "strict" or self.D > 2

    def combined(self, pairs: list[tuple[DataFrame, dict[str, tuple]]]) -> DataFrame | None:
        """One aggregation by target: pairs of rows and, for each prefix, (values, iteration, condition or None).
        dst is one target, or an array of them beside arrays of the edges' columns."""
        prog, prefixes, rows = self.prog, [], None
        for _, sends in pairs:
            prefixes += [p for p in sends if p not in prefixes]
        for df, sends in pairs:
            lists = df.schema["dst"].dataType.typeName() == "array"
            if lists and not prog.uniform:  # what goes along an edge hangs on the edge
                df = df.select("*", F.posexplode("dst").alias("_i", "_dst")).drop("dst").withColumnRenamed("_dst", "dst").withColumns({c: F.col(c)[F.col("_i")] for c in prog.edge_cols})
            cols = []
            for p in prefixes:
                if p in sends:
                    values, t, when = sends[p]
                    m = prog.message(values, self.attrs(), self.edge(), t)
                    m = {k: F.when(when, m[k]) if when is not None else m[k] for k in prog.acc}
                    cols += [(F.coalesce(m[k], F.lit(0.0)) if prog.combine == "sum" else m[k]).cast("double").alias(f"{p}_{k}") for k in prog.acc]
                else:
                    cols += [F.lit(None).cast("double").alias(f"{p}_{k}") for k in prog.acc]
            one = df.select(F.explode("dst").alias("_dst") if lists and prog.uniform else F.col("dst").alias("_dst"), *cols)
            rows = one if rows is None else rows.union(one)
        if rows is None:
            return None
        return rows.groupBy("_dst").agg(*(prog.agg(F.col(f"{p}_{k}")).alias(f"{p}_{k}") for p in prefixes for k in prog.acc))

    def beside(self, s: DataFrame, m: DataFrame | None, names: list[str]) -> DataFrame:
        """s with the aggregates of its ids, null where there are none; all of `names` are there."""
        if m is not None:
            s = s.join(m.hint("shuffle_hash"), F.col("id") == F.col("_dst"), "left").drop("_dst")
        return s.withColumns({c: F.lit(None).cast("double") for c in names if m is None or c not in m.columns})

    def applied(self, old: dict, total: dict) -> dict:
        return self.prog.apply(old, total, self.attrs())

    def flagged(self, df: DataFrame, new: dict, old: dict) -> DataFrame:
        return df.withColumns({"_delta": self.prog.delta(new, old), "_changed": self.prog.changed(new, old)})

    def plain(self, state: DataFrame, parts: list[DataFrame], t: int, offset: int | None = None, chunked: bool = True) -> tuple[DataFrame, dict]:
        """One sweep in one job: with offset, aggregates start from what was made ahead for it."""
        return self.put(self.swept(state, parts, t, offset), chunked)

    def swept(self, state: DataFrame, parts: list[DataFrame], t: int, offset: int | None = None) -> DataFrame:
        m = self.combined([(p, {"m": (self.x(), t, None)}) for p in parts])
        return self.totalled(self.beside(state, m, [f"m_{k}" for k in self.prog.acc]), offset)

    def finished(self, s: DataFrame) -> tuple[DataFrame, dict]:
        """The state after an iteration whose aggregates m stand beside the old one."""
        return self.put(self.totalled(s))

    def totalled(self, s: DataFrame, offset: int | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
        total = {k: self.prog.merge(F.col(f"a{offset}_{k}") if offset else None, F.col(f"m_{k}")) for k in self.prog.acc}
        s = s.withColumns({f"n_{f}": c for f, c in self.applied(self.x(), total).items()})
        s = self.flagged(s, {f: F.col(f"n_{f}") for f in self.prog.fields}, self.x()).withColumns(self.moved())
        later = [f"a{d}_{k}" for d in range((offset or 0) + 1, self.D) for k in self.prog.acc] if offset else []
        return s.select(*self.base(), *(F.col(f"n_{f}").alias(f"x_{f}") for f in self.prog.fields), *later, *keep, "_delta", "_changed")

    def small(self) -> bool:
        """Whether the columns of a sweep may share jobs."""
        return self.grid.count(0) <= TOGETHER

    def held(self, kept: list[DataFrame], write) -> tuple[DataFrame, dict]:
        """write(), while frames that are made from each other in this order are held."""
        for h in kept:
            h.persist(StorageLevel.MEMORY_AND_DISK)
        try:
            return write()
        finally:
            for h in reversed(kept):
                h.unpersist()

    def pairwise(self, key: tuple, state: DataFrame, t: int, steps: list, chunked: bool, slot: tuple) -> tuple[DataFrame, dict]:
        """The state after steps (functions of a state), two in a job: the first one's state is held, the second one's written. More in a
        job would double its plan each, as a state stands in a step twice."""
        for k in range(0, len(steps), 2):
            def make():
                s = steps[k](state)  # noqa: B023
                return (steps[k + 1](s), [s]) if k + 1 < len(steps) else (s, [])  # noqa: B023

            into = slot if k + 2 >= len(steps) else ("part", k // 2 % 2)
            made, kept = self.again((*key, k), [state], t, make, into)
            state, seen = self.held(kept, lambda: self.put(made, chunked and into == slot, into))  # noqa: B023
        return state, seen

    def sweep(self, prev: DataFrame, t: int, srcs: list[int] | None, slot: tuple) -> tuple[DataFrame, dict]:
        """All columns of a full sweep at distance 2, two in a job: (the state of the next iteration, what was observed).

        Every column makes the whole state anew, with y and a of its own chunk filled in, and no column has its number in its code. So
        all columns run the same generated classes: the more there are, the more of them leave Spark's cache of 100 and are compiled
        again in each sweep. Diagonal blocks are held until all columns are done and then send what is new."""
        prog, grid = self.prog, self.grid
        columns = {j: [i for i in grid.sources(0, j) if srcs is None or i in srcs] for j in range(grid.P)}
        diagonal = {j: {hub: self.edges(0, j, [j], hub, True) for hub in (False, True) if grid.count(0, j, [j], hub)} for j in columns if grid.mode == "fdla" and j in columns[j]}
        earlier = F.col("src_chunk") < F.col("dst_chunk")
        sends = {"m": (self.x(), t, None), "b": (self.y(1), t + 1, earlier & (F.col("depth") >= 1) if self.deep() else earlier)}

        def first(s):
            nothing = {k: F.lit(None).cast("double") for k in prog.acc}
            return s.drop(*self.ahead()).withColumns({f"y1_{f}": c for f, c in self.applied(self.x(), nothing).items()} | {f"a1_{k}": c for k, c in nothing.items()})

        def column(j, s):
            held = diagonal.get(j, {})
            others = [i for i in columns[j] if not held or i != j]
            pairs = [(p, sends) for p in self.parts(0, j, others, s, 1, None, True)] if others else []
            pairs += [(p, {"m": sends["m"]}) for p in self.parts(0, j, [j], s, 1, held)] if held else []
            if (m := self.combined(pairs)) is None:
                return s
            s = self.beside(s, m.withColumn("_in", F.lit(True)), [f"b_{k}" for k in prog.acc])
            new = self.applied(self.x(), {k: F.col(f"m_{k}") for k in prog.acc})
            s = s.withColumns({f"y1_{f}": F.when(F.col("_in"), c).otherwise(F.col(f"y1_{f}")) for f, c in new.items()} | {f"a1_{k}": F.when(F.col("_in"), F.col(f"b_{k}")).otherwise(F.col(f"a1_{k}")) for k in prog.acc})
            return s.drop("_in", *(f"{p}_{k}" for p in "mb" for k in prog.acc))

        def last(s):
            send = {"c": (self.y(1), t + 1, F.col("depth") >= 1 if self.deep() else None)}
            if (m := self.combined([(p, send) for j, held in diagonal.items() for p in self.parts(0, j, [j], s, 1, held)])) is not None:
                s = self.beside(s, m, [])
                s = s.withColumns({f"a1_{k}": prog.merge(F.col(f"a1_{k}"), F.col(f"c_{k}")) for k in prog.acc})
            return self.flagged(s, self.y(1), self.x()).select(*self.base(), *(F.col(f"y1_{f}").alias(f"x_{f}") for f in prog.fields), *self.ahead(), "_delta", "_changed")

        steps = [lambda s, j=j: column(j, first(s) if j == 0 else s) for j in columns] + [last]
        return self.held([h for held in diagonal.values() for h in held.values()], lambda: self.pairwise(("sweep", None if srcs is None else tuple(srcs)), prev, t, steps, True, slot))

    def sweep_async(self, whole: DataFrame, t: int, local_rounds: int, order: list[int], slot: tuple) -> tuple[DataFrame, dict]:
        """All columns of an asynchronous sweep, each with its local rounds, two steps in a job, of few generated classes, as in `sweep`. Rounds
        after a column without a change change nothing; what is observed are the columns' changes, without those of local rounds."""
        grid = self.grid

        def step(s, j, srcs, counts):
            m = self.combined([(p, {"m": (self.x(), t, None)}) for p in self.parts(0, j, srcs, s)])
            s = self.totalled(self.beside(s, m, []), None, ("_sum", "_any"))
            return s.withColumns({"_sum": F.col("_sum") + F.col("_delta"), "_any": F.col("_any") | F.col("_changed")} if counts else {}).drop("_delta", "_changed")

        steps = [lambda s: s.withColumns({"_sum": F.lit(0.0), "_any": F.lit(False)})]
        for j in order:
            if srcs := grid.sources(0, j):
                steps.append(lambda s, j=j, srcs=srcs: step(s, j, srcs, True))
                steps += [lambda s, j=j: step(s, j, [j], False)] * (local_rounds if grid.count(0, j, [j]) else 0)
        if len(steps) > 1:
            steps[:2] = [lambda s, a=steps[0], b=steps[1]: b(a(s))]
        steps[-1:] = [lambda s, f=steps[-1]: f(s).withColumnsRenamed({"_sum": "_delta", "_any": "_changed"})]
        return self.pairwise(("sweep", local_rounds, tuple(order)), whole, t, steps, False, slot)

    def column(self, j: int, prev: DataFrame, done: dict[int, DataFrame], t: int, srcs: list[int] | None, slot: tuple | None = None) -> tuple[DataFrame, dict]:
        """Column j of a full sweep: (states of chunk j with y and a, what was observed)."""
        made, kept = self.again(("column", j, None if srcs is None else tuple(srcs)), [prev, *done.values()], t, lambda: self._column(j, prev, done, t, srcs), slot)
        return self.held(kept, lambda: self.put(made, False, slot))

    def _column(self, j: int, prev: DataFrame, done: dict[int, DataFrame], t: int, srcs: list[int] | None) -> tuple[DataFrame, list[DataFrame]]:
        """(what column j makes, what is to be held meanwhile, in the order in which one is made from the other)"""
        D, prog, grid = self.D, self.prog, self.grid
        ys = [f"y{d}_{f}" for d in range(1, D) for f in prog.fields]
        mine = [i for i in grid.sources(0, j) if srcs is None or i in srcs]
        held = {}
        if grid.mode == "fdla" and j in mine:  # the diagonal is read once and held until its chunk is final
            held = {hub: self.edges(0, j, [j], hub) for hub in (False, True) if grid.count(0, j, [j], hub)}
        ahead = [i for i in mine if i < j]
        sends = {"m": (self.x(), t, None)}
        if ahead:
            sends |= {f"b{d}": (self.y(d), t + d, F.col("depth") >= d if self.deep() else None) for d in range(1, D)}
        others = [i for i in mine if i not in (j,) or not held]
        own = prev.where(F.col("chunk") == j)
        pairs = []
        if others:
            cols = ["id", "hub", *prog.attrs, *(f"x_{f}" for f in prog.fields)]
            live = {"live": reduce(Column.__or__, [self.renewed(d) for d in range(1, D)], F.col("live"))} if self.sparse else {}
            views = [done[i].withColumns(live).select(*cols, *live, *ys) for i in ahead]
            if later := [i for i in others if i >= j]:
                views.append(prev.where(F.col("chunk").isin(later)).select(*cols, *live, *(F.lit(None).cast("double").alias(c) for c in ys if ahead)))
            view = reduce(DataFrame.union, views)
            pairs += [(p, sends) for p in self.parts(0, j, others, view, D - 1 if ahead else 0)]
        if held:
            pairs += [(p, {"m": sends["m"]}) for p in self.parts(0, j, [j], own, 0, held)]
        m = self.combined(pairs)
        acc = [f"{p}_{k}" for p in ("m", *(f"b{d}" for d in range(1, D))) for k in prog.acc]
        s = self.beside(own.drop(*self.ahead()), m, acc)
        new = self.applied(self.x(), {k: F.col(f"m_{k}") for k in prog.acc})
        s = s.withColumns({f"y1_{f}": c for f, c in new.items()} | {f"a{d}_{k}": F.col(f"b{d}_{k}") for d in range(1, D) for k in prog.acc}).drop(*acc)
        steps = []
        for d in range(1, D):
            if held:
                steps.append(s)
                send = {"c": (self.y(d), t + d, F.col("depth") >= d if self.deep() else None)}
                view = s.select("id", "hub", *prog.attrs, *(f"x_{f}" for f in prog.fields), *(f"y{i}_{f}" for i in range(1, d + 1) for f in prog.fields), *([self.renewed(d).alias("live")] if self.sparse else []))
                extra = self.combined([(p, send) for p in self.parts(0, j, [j], view, d, held)])
                s = self.beside(s, extra, [])
                s = s.withColumns({f"a{d}_{k}": prog.merge(F.col(f"a{d}_{k}"), F.col(f"c_{k}")) for k in prog.acc}).drop(*(f"c_{k}" for k in prog.acc))
            if d < D - 1:
                s = s.withColumns({f"y{d + 1}_{f}": F.when(F.col("level") >= d, c) for f, c in self.applied(self.y(d), self.a(d)).items()})
        s = self.flagged(s, self.y(1), self.x())
        return s.select(*self.base(), *(f"x_{f}" for f in prog.fields), *ys, *self.ahead(), "_delta", "_changed"), [*held.values(), *steps]

    def by_chunk(self, state: DataFrame) -> dict[int, DataFrame]:
        return {j: state.where(F.col("chunk") == j) for j in range(self.grid.P)}

    def rolled(self, done: dict[int, DataFrame]) -> DataFrame:
        """What a full sweep made, as the state of the next iteration."""
        out = None
        for s in done.values():
            s = s.withColumn("_changed", self.renewed(1)).withColumns(self.moved()).select(*self.base(), *(F.col(f"y1_{f}").alias(f"x_{f}") for f in self.prog.fields), *self.ahead())
            out = s if out is None else out.union(s)
        return out


def apart(grid: Grid) -> Grid:
    """The grid in a session of its own, so that its run's settings and counters are no other run's."""
    v = grid.vertices
    own = SparkSession(v.sparkSession.sparkContext, v.sparkSession._jsparkSession.cloneSession())
    own.conf.set(RUN, uuid4().hex)
    rows = own._jvm.org.apache.spark.sql.classic.Dataset.ofRows(own._jsparkSession, v._jdf.logicalPlan())
    return replace(grid, vertices=DataFrame(rows, own))


def side_by_side(runs: list) -> list:
    """The results of functions, each of which has grids apart: while one run waits for its plans, others use the cores.
    Runs that hold the same diagonal blocks belong into one function."""
    with ThreadPoolExecutor(max(1, len(runs))) as pool:
        return [f.result() for f in [pool.submit(r) for r in runs]]


def run(grid: Grid, prog: Program, iters: int = 10, tol: float | None = None, gate: bool = False, history: bool = False, until_stable: bool = False, measured: bool = False, together: bool = False) -> RunResult:
    """Synchronous iterations; every iteration's values equal those of plain bulk-synchronous execution.

    gate skips blocks without a changed source, for frontier programs. A block that was skipped in a full
    sweep but is needed in the residual sweep is read from the full layout. tol stops at a mean absolute
    change; until_stable when nothing changed, and raises NotStable if that takes more than iters. With
    `measured` the trace holds what the scans counted, else the counts of the manifest. together: at distance 2 the columns of a
    sweep over a small grid go two in a job, if no history is kept and nothing is measured; the values are the same."""
    if gate and not (prog.frontier and grid.distance <= 2):
        raise ValueError("gating takes a frontier program and distance 2")
    with in_buckets(grid.vertices.sparkSession, grid.buckets):
        return _run(grid, prog, iters, tol, gate, history, until_stable, measured, together)


def _run(grid: Grid, prog: Program, iters: int, tol: float | None, gate: bool, history: bool, until_stable: bool, measured: bool, together: bool) -> RunResult:
    w = Sweeper(grid, prog)
    w.chunks = gate
    together = together and w.D == 2 and not (history or measured) and w.small()  # what each column reads is counted by its own job
    w.sparse = w.sparse and not together  # where each step makes the whole state anew
    state = w.start(("state", 1) if together else None)  # where the sweep after it is planned over it once for all
    meter = Meter(w.spark, measured)
    trace, residuals, kept, cases = [], [], [], []
    full = list(range(grid.P))
    slot, r = None, 1
    active, before, stable = full, full, False  # chunks that changed in the last iteration, and in the one before
    for t in range(iters):
        r = t % w.D
        srcs = active if gate else None

        def note(layout, col, blocks, size):
            trace.append((t + 1, layout, col, blocks, *meter.step(*size)))

        slot = None if history else ("state", t % 2 if w.D == 1 else r)  # never the one that is read
        if w.D == 1:
            made = w.again(("full", None if srcs is None else tuple(srcs)), [state], t, lambda: w.swept(state, w.parts(0, None, srcs, state), t), slot)  # noqa: B023
            after, seen = w.put(made, False, slot)
            note("full", -1, grid.blocks(0, None, srcs), grid.size(0, None, srcs))
            sums = [seen]
        elif r == 0 and together:
            after, seen = w.sweep(state, t, srcs, slot)
            for j in full:
                note("full", j, grid.blocks(0, j, srcs), grid.size(0, j, srcs))
            sums = [seen]
        elif r == 0:
            done, sums = {}, []
            for j in full:
                done[j], seen = w.column(j, state, done, t, srcs, None if history else ("column", j))
                sums.append(seen)
                note("full", j, grid.blocks(0, j, srcs), grid.size(0, j, srcs))
            after = w.again(("rolled",), list(done.values()), t, lambda: w.rolled(done), slot)  # noqa: B023
        else:
            again = late = None
            if gate:
                again, late = [i for i in active if i in before], [i for i in active if i not in before]
                blocks, size = grid.blocks(r, None, again) + grid.blocks(0, None, late), [a + b for a, b in zip(grid.size(r, None, again), grid.size(0, None, late))]
            else:
                blocks, size = grid.blocks(r), grid.size(r)
            make = lambda: w.swept(state, w.parts(r, None, again, state) + (w.parts(0, None, late, state) if gate else []), t, r)  # noqa: B023, E731
            after, seen = w.put(w.again(("residual", r, *(None if x is None else tuple(x) for x in (again, late))), [state], t, make, slot), True, slot)
            note("residual", -1, blocks, size)
            sums = [seen]
        before, active = active, sorted({c for x in sums for c in x.get("chunks") or ()})
        if gate and r == 0 and w.D > 1:
            for now in (True, False):
                for then in (True, False):
                    cases.append((t + 1, now, then, grid.blocks(0, None, [i for i in full if (i in before) == now and (i in active) == then])))
        state = after
        change, count = sum(x.get("delta") or 0.0 for x in sums) / max(1, w.n), sum(x.get("changed") or 0 for x in sums)
        residuals.append((t + 1, float(change), int(count)))
        if history:
            kept.append((t + 1, w.values_of(state)))
        elif w.D == 1 or r > 0:
            w.forget(0)
        stable = not count
        if tol is not None and change <= tol or until_stable and stable:
            break
    w.leave([("column", j) for j in full] if w.D > 1 and r == 0 and not together else [slot])
    if until_stable and not stable:
        raise NotStable(f"values still change after {iters} iterations")
    return RunResult(w.values_of(state), trace, residuals, kept, cases)


def run_async(grid: Grid, prog: Program, local_rounds: int = 0, order: list[int] | None = None, max_sweeps: int = 10_000, start: DataFrame | None = None, measured: bool = False, together: bool = False) -> RunResult:
    """Select programs only: one value column, updates are seen at once by later columns; local_rounds
    repeats the diagonal block (-1: until it stands still). Ends after a sweep without a change, and raises
    NotStable if there is none. start(id, d) may hold bounds that are known beforehand. together: a sweep over a small grid, with
    a fixed number of local rounds, has two steps in a job, if nothing is measured; values and sweeps are the same."""
    if prog.combine not in ("min", "max"):
        raise ValueError("asynchronous runs take min or max programs")
    with in_buckets(grid.vertices.sparkSession, grid.buckets):
        return _run_async(grid, prog, local_rounds, order, max_sweeps, start, measured, together)


def _run_async(grid: Grid, prog: Program, local_rounds: int, order: list[int] | None, max_sweeps: int, start: DataFrame | None, measured: bool, together: bool) -> RunResult:
    w = Sweeper(grid, prog)
    w.D = 1
    columns = list(order or range(grid.P))
    together = together and not measured and start is None and local_rounds >= 0 and w.small()
    w.sparse = w.sparse and not together
    whole = w.start(("state", 1) if together else None)
    if start is not None:
        f, pick = prog.fields[0], F.least if prog.combine == "min" else F.greatest
        whole, _ = w.put(whole.join(start.select("id", F.col(f).alias("_b")), "id", "left").withColumn(f"x_{f}", pick(f"x_{f}", "_b")).select(*whole.columns))
    states, flip = w.by_chunk(whole), dict.fromkeys(range(grid.P), 0)
    meter = Meter(w.spark, measured)
    trace, residuals = [], []

    def step(j, srcs, t, local=False):
        w.first, w.gather = t == 0, local  # a chunk's first values are still to be sent to the columns after it

        def make():
            return w.swept(states[j], w.parts(0, j, srcs, reduce(DataFrame.union, [states[i] for i in srcs])) if srcs else [], t)

        flip[j] = 1 - flip[j]  # a chunk's next state goes where nothing is read
        states[j], seen = w.put(w.again(("step", j, tuple(srcs), w.first, local), [states[j], *(states[i] for i in srcs)], t, make, (j, flip[j])), False, (j, flip[j]))
        return seen

    for t in range(max_sweeps):
        changed = 0
        if together:
            whole, seen = w.sweep_async(whole, t, local_rounds, columns, ("state", t % 2))
            trace += [(t + 1, "full", j, grid.blocks(0, j), *meter.step(*grid.size(0, j))) for j in columns]
            changed = seen.get("changed") or 0
        for j in () if together else columns:
            seen = step(j, grid.sources(0, j), t)
            trace.append((t + 1, "full", j, grid.blocks(0, j), *meter.step(*grid.size(0, j))))
            changed += seen.get("changed") or 0
            rounds = 0
            while seen.get("changed") and (local_rounds < 0 or rounds < local_rounds) and grid.count(0, j, [j]):
                seen = step(j, [j], t, True)
                rounds += 1
            meter.step(0, 0)
        residuals.append((t + 1, float(changed), int(changed)))
        if not changed:
            break
    else:
        raise NotStable(f"values still change after {max_sweeps} sweeps")
    w.leave([("state", t % 2)] if together else list(flip.items()))
    if together:
        return RunResult(w.values_of(whole), trace, residuals)
    out = w.values_of(states[0])
    for i in range(1, grid.P):
        out = out.union(w.values_of(states[i]))
    return RunResult(out, trace, residuals)
