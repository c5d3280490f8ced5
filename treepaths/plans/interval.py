"""The set engine on Spark: axis joins in closed form, schedules lowered to filters, semi-joins, windows and aggregates."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treepaths.lang import INVERSE, Pred, Step, parse
from treepaths.plans.schedule import IllegalSchedule, Move, Schedule, Start, told
from treepaths.sources.store import COLUMNS, ID, Element, NodeStore, materialise

__all__ = ["Engine", "IllegalSchedule", "Nodes", "Schedule", "evaluate", "explain", "reach"]


@dataclass(frozen=True, eq=False)
class Nodes:
    """A set of nodes; ``df`` None stands for the document roots.

    ``spine`` and ``frags`` tell where members can lie. With ``at``, ``df`` has the rows of an element, and the members are the leaves at the end of
    the chain in them (the rows themselves, if the chain is empty). ``whole``: the members are all nodes of the name, or all of them
    for which ``cond`` holds.
    """

    df: DataFrame | None
    spine: bool = True
    frags: bool = True
    at: tuple[Element, tuple[str, ...]] | None = None
    whole: bool = False
    cond: Column | None = None
    name: str | None = None
    single: bool = False

    def plain(self) -> DataFrame:
        """With the columns of ``NODE``, one row for each member."""
        return self.at[0].named(self.df, self.at[1]) if self.at else self.df

    def some(self, df: DataFrame) -> "Nodes":
        """A part of this set."""
        return replace(self, df=df, whole=False, cond=None)

    def where(self, cond: Column) -> "Nodes":
        """Those for which a condition on the rows holds; the set stays as whole as it was."""
        return replace(self, df=self.df.where(cond), cond=cond if self.cond is None else self.cond & cond)

    def none(self) -> "Nodes":
        return self.some(self.df.where(F.lit(False)))


ROOT = Nodes(None)
DOWN, UP = ("child", "descendant", "descendant-or-self"), ("parent", "ancestor", "ancestor-or-self")
PRE = lambda p="": F.struct(F.col(p + "sp"), F.col(p + "frag"), F.col(p + "node_id"))
POST = lambda p="": F.when(F.col(p + "frag") < 0, F.struct(F.col(p + "sp_end").alias("sp"), F.lit((1 << 63) - 1).alias("frag"), F.lit((1 << 63) - 1).alias("node_id"))).otherwise(F.struct(F.col(p + "sp").alias("sp"), F.col(p + "frag").alias("frag"), F.col(p + "end_id").alias("node_id")))


def _semi(cands: DataFrame, keys: DataFrame, how: str = "left_semi") -> DataFrame:
    return cands.join(keys, keys.columns, how)


def _cover(cands: DataFrame, ctx: DataFrame, axis: str) -> DataFrame:
    """Descendants or ancestors within fragments, by one window over both sets ordered in a fragment; no range join."""
    both = cands.select(*COLUMNS, F.lit(True).alias("cand")).union(ctx.select(*COLUMNS, F.lit(False).alias("cand")))
    part = Window.partitionBy("doc_id", "sp", "frag").orderBy("node_id")
    if axis == "descendant":
        edge = F.max(F.when(~F.col("cand"), F.col("end_id"))).over(part.rangeBetween(Window.unboundedPreceding, -1))
        hit = edge >= F.col("node_id")
    else:
        edge = F.min(F.when(~F.col("cand"), F.col("node_id"))).over(part.rangeBetween(1, Window.unboundedFollowing))
        hit = edge <= F.col("end_id")
    return both.withColumn("hit", hit).where("cand and hit").select(*COLUMNS)


def _related(above: tuple[str, ...], below: tuple[str, ...], axis: str) -> bool:
    """Whether the chain ``below`` leads to what lies on the axis of the end of ``above``, in one row."""
    if axis in UP:
        above, below, axis = below, above, INVERSE[axis]
    steps = len(below) - len(above)
    return below[: len(above)] == above and (steps == 1 if axis == "child" else steps == 0 if axis == "self" else steps >= (axis == "descendant"))


def _in_row(ctx: Nodes, axis: str, cands: Nodes) -> Nodes:
    """Both are parts of the rows of one element: a filter if one of them is whole, else a semi-join of rows."""
    if not _related(ctx.at[1], cands.at[1], axis):
        return cands.none()
    if cands.whole:
        out = replace(ctx, at=cands.at, name=cands.name)
        return out if cands.cond is None else out.where(cands.cond)
    if ctx.whole:
        return cands if ctx.cond is None else replace(cands.where(ctx.cond), whole=False, cond=None)
    return cands.some(_semi(cands.df, ctx.df.select(*ID)))


def _between(ctx: Nodes, axis: str, cands: Nodes) -> Nodes:
    """Rows of two elements: what holds a row is known by name and by equal columns, at whatever distance."""
    (high, over), (low, under) = (ctx.at, cands.at) if axis in DOWN else (cands.at, ctx.at)
    near = axis in ("child", "parent")
    if high.name not in low.up or over or near and (low.above[0] != high.name or under):
        return cands.none()
    keys = low.up[high.name]
    if axis in DOWN:
        if ctx.whole and ctx.cond is None and low.whole:
            return cands
        return cands.some(_semi(cands.df, ctx.df.select(*[F.col(a).alias(b) for a, b in keys])))
    up = ctx.df.select(*[F.col(b).alias(a) for a, b in keys])
    return cands.some(_semi(cands.df, up))


def reach(ctx: Nodes, axis: str, cands: Nodes) -> Nodes:
    """Those of ``cands`` that are reached over ``axis`` from some member of ``ctx``, each once."""
    if ctx.df is None:
        if axis in ("descendant", "descendant-or-self"):
            return cands
        if axis != "child" or cands.at and cands.at[1]:
            return cands.none()
        return cands.some(cands.df.where(F.col("level") == 1))
    if ctx.at and cands.at:
        if ctx.at[0] is cands.at[0] and axis in (*DOWN, *UP, "self"):
            return _in_row(ctx, axis, cands)
        if axis in (*DOWN, *UP):
            return _between(ctx, axis, cands)
    if ctx.whole and ctx.cond is None and ctx.name and cands.at and cands.at[0].whole and axis in DOWN:  # all nodes of a spine name
        element, chain = cands.at
        if axis == "child" and (chain or element.above[0] != ctx.name) or ctx.name not in element.above:
            return cands.none()
        return cands
    x = ctx.plain()
    if axis == "child" and cands.at and len(cands.at[1]) == 1:  # leaves whose rows are their parents
        return cands.some(_semi(cands.df, x.select(*ID)))
    if axis == "descendant" and cands.at and not ctx.frags:  # all that matters is a row's place
        return cands.some(_below_spine(x, cands.df))
    if cands.at and cands.at[1]:
        cands = replace(cands, df=cands.plain(), at=None, whole=False, cond=None)
    c = cands.df
    if axis == "self":
        return cands.some(_semi(c, x.select(*ID)))
    if axis == "child":
        return cands.some(_semi(c, x.select(*[F.col(i).alias(p) for i, p in zip(ID, ("doc_id", "psp", "pfrag", "parent_id"))])))
    if axis == "parent":
        up = x.where("parent_id is not null").select("doc_id", F.col("psp").alias("sp"), F.col("pfrag").alias("frag"), F.col("parent_id").alias("node_id"))
        return cands.some(_semi(c, up))
    if axis.endswith("-or-self"):
        others = reach(ctx, axis.removesuffix("-or-self"), cands).plain().select(*COLUMNS)
        both = others.union(_semi(c, x.select(*ID)).select(*COLUMNS))
        return replace(cands.some(both.dropDuplicates(ID)), at=None)
    if axis in ("following-sibling", "preceding-sibling"):
        later = axis == "following-sibling"
        place = F.struct("sp", "frag", "node_id")
        own = ("doc_id", "psp", "pfrag", "parent_id")  # the last is null at the top
        edge = x.groupBy(*[F.col(k).alias(f"edge_{k}") for k in own]).agg((F.min if later else F.max)(place).alias("edge"))
        same = F.lit(True)
        for k in own:
            same = same & (F.col(k).eqNullSafe(F.col(f"edge_{k}")) if k == "parent_id" else F.col(k) == F.col(f"edge_{k}"))
        met = c.join(edge, same)
        return cands.some(met.where(PRE() > F.col("edge") if later else PRE() < F.col("edge")).select(*c.columns))
    if axis in ("following", "preceding"):
        later = axis == "following"
        bound = F.min(POST()).alias("edge") if later else F.max(PRE()).alias("edge")
        if ctx.single or cands.single:  # one document: one bound, which becomes part of the condition
            edge = x.agg(bound).first()[0]
            if edge is None:
                return cands.none()
            edge = F.struct(F.lit(edge["sp"]).cast("int").alias("sp"), F.lit(edge["frag"]).cast("long").alias("frag"), F.lit(edge["node_id"]).cast("long").alias("node_id"))
            return cands.some(c.where(PRE() > edge if later else POST() < edge))
        met = c.join(x.groupBy("doc_id").agg(bound), "doc_id")
        return cands.some(met.where(PRE() > F.col("edge") if later else POST() < F.col("edge")).select(*c.columns))
    parts = []
    if cands.frags and ctx.frags:
        parts.append(_cover(c.where("frag >= 0"), x.where("frag >= 0"), axis).select(*COLUMNS))
    if axis == "descendant" and ctx.spine:  # whole fragments and spine nodes below the few spine contexts
        parts.append(_below_spine(x, c))
    if axis == "ancestor" and cands.spine:
        places = x.select("doc_id", "sp", (F.col("frag") >= 0).alias("in")).distinct()  # as many as spine nodes, twice
        t, p = c.where("frag < 0").alias("t"), places.alias("p")
        inside = (F.col("p.sp") <= F.col("t.sp_end")) & ((F.col("p.sp") > F.col("t.sp")) | F.col("p.in") & (F.col("p.sp") >= F.col("t.sp")))
        parts.append(t.join(F.broadcast(p), (F.col("t.doc_id") == F.col("p.doc_id")) & inside, "left_semi"))  # a spine's size is checked when it is made
    if not parts:
        return cands.none()
    if len(parts) == 1:
        out = cands.some(parts[0])
        return out if not cands.at or parts[0].columns == c.columns else replace(out, at=None)
    out = parts[0].select(*COLUMNS)
    for p in parts[1:]:
        out = out.union(p.select(*COLUMNS))
    return replace(cands.some(out.dropDuplicates(ID)), at=None)


def _below_spine(x: DataFrame, c: DataFrame) -> DataFrame:
    """Rows below spine nodes, whose number is checked when a store is made."""
    lows = x.where("frag < 0").select("doc_id", F.col("sp").alias("lo"), F.col("sp_end").alias("hi"))
    below = (c["sp"] <= F.col("hi")) & ((c["sp"] > F.col("lo")) | (c["frag"] >= 0) & (c["sp"] >= F.col("lo")))
    return c.join(F.broadcast(lows), (c["doc_id"] == lows["doc_id"]) & below, "left_semi")


class Engine:
    """Evaluates schedules over a store; ``trace`` says what was done."""

    def __init__(self, store: NodeStore):
        self.store = store
        self.trace: list[str] = []

    def nodes(self, test: str, const=None) -> Nodes:
        self.trace.append(f"create {test}" + (f" = {const!r}" if const is not None else ""))
        at, where = self.store.rows(test), self.store.anywhere(test)
        if at:
            out = Nodes(at[0].rows, *where, at, True, None, test, self.store.single)
            return out if const is None else out.where(at[0].compared(test, const))
        df = self.store.by_name(test) if const is None else self.store.by_value(test, const)
        return Nodes(df, *where, None, const is None and test in self.store.spine, None, test, self.store.single)

    def move(self, ctx: Nodes, axis: str, cands: Nodes, how: str) -> Nodes:
        self.trace.append(f"move {how} over {axis}")
        return reach(ctx, axis, cands)

    def in_row(self, p: Pred, at: tuple[Element, tuple[str, ...]]) -> Column | None:
        """The filter as a condition on an element's rows, if it asks for nothing else; null is false."""
        if p.kind != "path":
            parts = [self.in_row(q, at) for q in p.parts]
            if any(c is None for c in parts):
                return None
            out = parts[0]
            for c in parts[1:]:
                out = out & c if p.kind == "and" else out | c
            return ~F.coalesce(out, F.lit(False)) if p.kind == "not" else out
        (element, chain), conds = at, []
        for s in p.path:
            there = self.store.rows(s.test)
            if s.axis not in (*DOWN, "self") or not there or there[0] is not element or not _related(chain, there[1], s.axis):
                return None
            chain = there[1]
            for f in s.filters:
                if (cond := self.in_row(f, (element, chain))) is None:
                    return None
                conds.append(cond)
        if p.const is not None:
            conds.append(element.compared(chain[-1] if chain else element.name, p.const))
        out = conds[0] if conds else F.lit(True)
        for c in conds[1:]:
            out = out & c
        return out

    def hosts(self, p: Pred, hosts: Nodes, mode: str, via: tuple[tuple[int, int], ...] = (), start: int | None = None) -> Nodes:
        """Those of ``hosts`` for which the filter holds.

        ``before``: backwards from its targets; ``after``: forwards from the hosts, then back. With ``start``, tokens are created at that
        step of the filter's path, which is then run both ways.
        """
        if hosts.at and (cond := self.in_row(p, hosts.at)) is not None:
            self.trace.append("test rows")
            return hosts.where(cond)
        if p.kind == "and":
            for q in p.parts:
                hosts = self.hosts(q, hosts, mode)
            return hosts
        if p.kind == "or":
            parts = [self.hosts(q, hosts, mode).df for q in p.parts]
            out = parts[0]
            for q in parts[1:]:
                out = out.unionByName(q)
            return hosts.some(out.dropDuplicates(ID))
        if p.kind == "not":
            good = self.hosts(p.parts[0], hosts, mode).df.select(*ID)
            return hosts.some(_semi(hosts.df, good, "left_anti"))
        last = len(p.path) - 1
        if start is None:
            start = last if mode == "before" or not last else -1  # a single step needs no way forth: its one semi-join is the way back
        make = lambda i: self.nodes(p.path[i].test, p.const if i == last else None)
        sets: dict[int, Nodes] = {-1: hosts}
        if start >= 0:
            own = make(start)
            if via:
                (k, j), *rest = via
                own = self.hosts(p.path[start].filters[k], own, "before", tuple(rest), j)
            sets[start] = self.gate(own, p.path[start], mode, via[0][0] if via else None)
        for i in range(start + 1, last + 1):
            sets[i] = self.gate(self.move(sets[i - 1], p.path[i].axis, make(i), "down"), p.path[i], mode)
        now = sets[last]
        for i in range(last, -1, -1):
            known = i - 1 in sets
            now = self.move(now, INVERSE[p.path[i].axis], sets[i - 1] if known else make(i - 1), "up")
            if not known:
                now = self.gate(now, p.path[i - 1], mode)
        return now

    def gate(self, nodes: Nodes, step: Step, mode: str, skip: int | None = None) -> Nodes:
        for k, f in enumerate(step.filters):
            if k != skip:
                nodes = self.hosts(f, nodes, mode)
        return nodes

    def started(self, steps: tuple[Step, ...], op: Start, mode: str) -> Nodes:
        if not op.state:
            return ROOT
        step, own, skip = steps[op.state - 1], self.nodes(steps[op.state - 1].test), None
        if op.via:
            (skip, j), *rest = op.via
            own = self.hosts(step.filters[skip], own, "before", tuple(rest), j)
        return self.gate(own, step, mode, skip)

    def fired(self, sets: dict[int, Nodes], steps: tuple[Step, ...], op: Move, mode: str) -> None:
        """The sets after a move; tokens that wait at its far end meet those that arrive."""
        here, there = (op.step, op.step - 1) if op.up else (op.step - 1, op.step)
        axis = steps[op.step - 1].axis
        if not there:
            sets[0] = ROOT
            return
        waiting = there in sets
        if waiting:
            self.trace.append(f"meet at {there}")
        aim = sets[there] if waiting else self.nodes(steps[there - 1].test)
        out = self.move(sets[here], INVERSE[axis] if op.up else axis, aim, "up" if op.up else "down")
        sets[there] = out if waiting else self.gate(out, steps[there - 1], mode)

    def sure(self, steps: tuple[Step, ...]) -> int:
        """The last state all of whose nodes are reached from the root, by the names that are known to hold a row; 0 if there is none.

        Steps up to it need no joins in either direction: there are no filters before it, and every row has the holders that the path asks for.
        """
        for i in range(len(steps), 0, -1):
            at = self.store.rows(steps[i - 1].test)
            if not at or not at[0].whole or any(s.filters for s in steps[: i - 1]):
                continue
            element, chain = at
            above, place = (*reversed((element.name, *chain[:-1])), *element.above) if chain else element.above, -1
            for step, holder in zip(steps[i - 1 : 0 : -1], steps[i - 2 :: -1] if i > 1 else ()):
                found = above.index(holder.test, place + 1) if step.axis in ("child", "descendant") and holder.test in above[place + 1 :] else None
                if found is None or step.axis == "child" and found != place + 1:
                    break
                place = found
            else:
                if steps[0].axis == "descendant" or steps[0].axis == "child" and place + 1 == len(above):
                    return i
        return 0

    def completed(self, sets: dict[int, Nodes], steps: tuple[Step, ...], exact: set[int], sure: int = 0) -> DataFrame:
        """What was found backwards is only necessary; forwards makes it sufficient. States in ``exact`` were reached from exact ones."""
        now = ROOT
        for i, step in enumerate(steps, 1):
            if i < sure:
                continue
            if i == sure or i in exact or i == 1 and step.axis in ("descendant", "descendant-or-self"):
                now = sets[i]
            else:
                now = self.move(now, step.axis, sets[i], "join")
        return now.plain()

    def run(self, steps: tuple[Step, ...], plan: Schedule) -> DataFrame:
        """The target nodes, each once."""
        plan.validate(steps)
        sets: dict[int, Nodes] = {}
        exact, sure = {0}, self.sure(steps)
        if sure:
            self.trace.append(f"all of {sure} are reached")
        for op in plan.ops:
            if isinstance(op, Start):
                if not 0 < op.state < sure:
                    sets[op.state] = self.started(steps, op, plan.filters)
                continue
            if op.step <= sure:  # nothing is lost or found on these steps
                if op.step == sure and not op.up and sure not in sets:
                    sets[sure] = self.started(steps, Start(sure), plan.filters)
                continue
            if not op.up and (op.step - 1 in exact and op.step - 1 in sets or op.step - 1 == sure > 0):
                exact.add(op.step)
            self.fired(sets, steps, op, plan.filters)
        return self.completed(sets, steps, exact, sure)

    def drive(self, steps: tuple[Step, ...], module) -> DataFrame:
        """A module that decides one operation at a time, told the number of nodes found at each state so far.

        Every result is written before the next decision, so that it is counted and read again, not computed again.
        """
        sets: dict[int, Nodes] = {}
        sizes: dict[int, int] = {}
        exact, ops = {0}, []
        while (op := module.next(steps, self.store, sizes, tuple(ops))) is not None:
            ops.append(op)
            if isinstance(op, Start):
                at = op.state
                sets[at] = self.started(steps, op, "after")
            else:
                at = op.step - 1 if op.up else op.step
                if not op.up and op.step - 1 in exact and op.step - 1 in sets:
                    exact.add(op.step)
                self.fired(sets, steps, op, "after")
            if at and not (sets[at].whole and sets[at].cond is None):
                sets[at] = sets[at].some(materialise(sets[at].df, "tokens"))
            sizes[at] = 1 if not at else self.store.count(steps[at - 1].test) if sets[at].whole else sets[at].df.count()
            self.trace.append(f"{sizes[at]} at {at}")
            if not sizes[at]:
                return self.nodes(steps[-1].test).none().plain()
        Schedule(tuple(ops)).validate(steps)
        return self.completed(sets, steps, exact)


def evaluate(store: NodeStore, query: str, strategy="minimum", order: bool = False) -> DataFrame:
    """Answers of a path query; ``strategy`` is a module's name, a module, or a Schedule."""
    from treepaths.plans.decide import MODULES

    steps = parse(query)
    module = MODULES[strategy]() if isinstance(strategy, str) else strategy
    engine = Engine(store)
    if hasattr(module, "next"):
        out = engine.drive(steps, module)
    else:
        out = engine.run(steps, module if isinstance(module, Schedule) else module.plan(steps, store))
    return out.orderBy(*ID) if order else out


def explain(store: NodeStore, query: str, strategy="minimum") -> str:
    """Steps, rarity counts, schedule, what the engine did, and the physical plan."""
    from treepaths.plans.decide import MODULES

    steps, engine = parse(query), Engine(store)
    module = MODULES[strategy]() if isinstance(strategy, str) else strategy
    lines = [f"{i}: {s.axis}::{s.test}, {store.count(s.test)} nodes, {len(s.filters)} filters" for i, s in enumerate(steps, 1)]
    if hasattr(module, "next"):
        df = engine.drive(steps, module)
    else:
        plan = module if isinstance(module, Schedule) else module.plan(steps, store)
        lines += told(plan, len(steps))
        df = engine.run(steps, plan)
    return "\n".join([*lines, *engine.trace, df._jdf.queryExecution().executedPlan().toString()])
