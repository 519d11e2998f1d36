"""DataFrame executor: physical plans as joins, windows and aggregations under Catalyst.

Frames hold (by..., i, j) and the segments of variables that conditions still
need (``X_i``, ``X_j``). All joins are equi-joins on the series key and a
position, so they share one partitioning; time windows and gaps are joined by
buckets of their length. Running sums are window columns of the series.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..functions.evaluate import aggregates_of
from ..lang.expr import TRUE, Bool, Call, Const, Expr, Field, Op, variables, walk
from ..lang.pattern import Query, Window
from ..plans.cost import Stats
from ..plans.logical import Node, needed_bindings, prepare
from ..plans.optimizer import plan_by_name
from ..plans.physical import Plan
from ..runtime import stage, unstage


class UnboundedWindow(ValueError):
    """A leaf without an upper bound would make all pairs of a series."""


@dataclass(frozen=True)
class Space:
    starts: DataFrame | None = None  # (by..., i)
    ends: DataFrame | None = None  # (by..., j)
    pairs: DataFrame | None = None  # (by..., i, j)


ALL = Space()
_HINTS = {"merge": "merge", "hash": "shuffle_hash"}


class Relational:
    def __init__(self, series: DataFrame, by: tuple[str, ...], keep: set[str], share: bool = True, join: str = "merge", allow_unbounded: bool = False):
        self.by, self.keep, self.share, self.join = list(by), keep, share, join
        self.allow_unbounded = allow_unbounded
        self.order = W.partitionBy(*self.by).orderBy("i")
        self.rows = series
        self.base = list(series.columns)
        self._sums: set[str] = set()

    # ---- series columns

    def _running(self, name: str, value: Column) -> str:
        if name not in self._sums:
            self._sums.add(name)
            self.rows = self.rows.withColumn(name, F.sum(value).over(self.order.rowsBetween(W.unboundedPreceding, 0)))
            self.rows = self.rows.withColumn(f"{name}_own", value)
        return name

    def _prepare(self, e: Expr) -> None:
        """Add the columns that a condition's lookups need."""
        for c in [x for x in walk(e) if isinstance(x, Call)]:
            if c.name in ("lin_r2", "lin_r2_signed", "corr") and len(variables(c)) <= 1:
                x, y = (F.col(a.col).cast("decimal(38,0)") for a in c.args)
                for n, v in zip(_names(c), (x, y, x * x, y * y, x * y), strict=True):
                    self._running(n, v)
            elif c.name in ("sum", "avg"):
                self._running(f"_s_{c.args[0].col}", F.col(c.args[0].col))
            elif c.name == "net_ticks":
                v = F.col(c.args[0].col)
                self._running(f"_t_{c.args[0].col}", F.coalesce(F.signum(v - F.lag(v).over(self.order)), F.lit(0)))
            elif c.name == "outlier_score":
                col, reach = c.args[0].col, int(c.args[1].value)
                name = f"_o_{col}_{reach}"
                if name not in self._sums:
                    self._sums.add(name)
                    near = self.order.rowsBetween(-reach, reach)
                    v = F.col(col) - F.first(col).over(self.order)
                    self.rows = self.rows.withColumn("_z", v)
                    n, s, q = F.count("_z").over(near), F.sum("_z").over(near), F.sum(F.col("_z") * F.col("_z")).over(near)
                    var = (n * q - s * s).cast("double")
                    self.rows = self.rows.withColumn(name, F.when(var > 0, F.abs(n * F.col("_z") - s) / F.sqrt(var))).drop("_z")

    # ---- conditions

    def _value(self, e: Expr, own: str | None) -> Column:
        if isinstance(e, Const):
            return F.lit(e.value)
        if isinstance(e, Field):
            return F.col(f"{self._side(e.var, own)}a.{e.col}")
        if isinstance(e, Bool):
            parts = [F.coalesce(self._value(p, own), F.lit(False)) for p in e.parts]
            if e.sign == "not":
                return ~parts[0]
            return reduce(lambda a, b: a & b if e.sign == "and" else a | b, parts)
        if isinstance(e, Op):
            a, b = self._value(e.left, own), self._value(e.right, own)
            if e.sign == "/":
                return F.try_divide(a.cast("double"), b.cast("double"))
            return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "=": a == b, "<>": a != b, "+": a + b, "-": a - b, "*": a * b}[e.sign]
        return self._aggregate(e, own)

    def _side(self, var: str | None, own: str | None) -> str:
        return "" if var is None or var == own else f"{var}_"

    def _aggregate(self, c: Call, own: str | None) -> Column:
        pre = self._side(next(iter(variables(c)), None), own)
        a, b = f"{pre}a", f"{pre}b"
        n = F.col(f"{b}.i") - F.col(f"{a}.i") + 1

        def total(name: str) -> Column:
            return F.col(f"{b}.{name}") - F.col(f"{a}.{name}") + F.col(f"{a}.{name}_own")

        if c.name in ("first", "last"):
            return F.col(f"{a if c.name == 'first' else b}.{c.args[0].col}")
        if c.name == "count":
            return n.cast("double")
        if c.name in ("sum", "avg"):
            s = total(f"_s_{c.args[0].col}").cast("double")
            return s if c.name == "sum" else s / n
        if c.name == "net_ticks":
            return F.col(f"{b}._t_{c.args[0].col}") - F.col(f"{a}._t_{c.args[0].col}")
        if c.name == "outlier_score":
            return F.col(f"{a}._o_{c.args[0].col}_{int(c.args[1].value)}")
        if c.name in ("lin_r2", "lin_r2_signed", "corr"):
            sx, sy, sxx, syy, sxy = (total(x) for x in _names(c))
            cov, vx, vy = ((n * p - q * r).cast("double") for p, q, r in ((sxy, sx, sy), (sxx, sx, sx), (syy, sy, sy)))
            if c.name == "corr":
                return F.when((vx > 0) & (vy > 0), cov / F.sqrt(vx * vy))
            r2 = F.when((vx > 0) & (vy > 0), cov * cov / (vx * vy))
            return r2 * F.signum(cov) if c.name == "lin_r2_signed" else r2
        if c.name == "trend_score":
            return F.col("_trend")
        raise NotImplementedError(f"{c.name} has no columns; use the array executor")

    def _ends(self, frame: DataFrame, i: str = "i", j: str = "j", pre: str = "") -> DataFrame:
        """Join the series' rows at both ends, as structs ``a`` and ``b``."""
        inner = [c for c in self.rows.columns if c not in self.by]
        row = self.rows.select(*self.by, F.col("i").alias("_p"), F.struct(*inner).alias("_r"))
        for end, name in ((i, f"{pre}a"), (j, f"{pre}b")):
            frame = frame.join(row.withColumnRenamed("_p", end).withColumnRenamed("_r", name), [*self.by, end])
        return frame

    def _direct(self, frame: DataFrame, node: Node) -> DataFrame:
        """Line fits evaluated from the rows of each segment, without running sums."""
        calls = [c for c in aggregates_of(node.cond) if c.name in ("lin_r2", "lin_r2_signed", "corr")]
        if not calls:
            return frame
        v = self.rows.select(*self.by, F.col("i").alias("_q"), *[F.col(c) for c in self.base if c not in (*self.by, "i")], F.col("i").alias("_pos"))
        spread = frame.select(*self.by, "i", "j").distinct().withColumn("_q", F.explode(F.sequence("i", "j"))).join(v, [*self.by, "_q"])
        aggs = []
        for c in calls:
            x, y = (F.col("_pos" if a.col == "i" else a.col).cast("decimal(38,0)") for a in c.args)
            aggs += [F.sum(e).alias(f"{n}_seg") for n, e in zip(_names(c), (x, y, x * x, y * y, x * y), strict=True)]
        sums = spread.groupBy(*self.by, "i", "j").agg(*aggs)
        return frame.join(sums, [*self.by, "i", "j"])

    # ---- windows and candidates

    def _inside(self, frame: DataFrame, windows: tuple[Window, ...]) -> DataFrame:
        for w in windows:
            if w.kind == "steps":
                d = F.col("j") - F.col("i")
                frame = frame.where(d >= w.lo) if w.hi is None else frame.where(d.between(w.lo, w.hi))
            else:
                frame = self._timed(frame, w)
        return frame

    def _timed(self, frame: DataFrame, w: Window) -> DataFrame:
        t = self.rows.select(*self.by, "i", _micros("t").alias("_t"))
        out = frame.join(t.withColumnRenamed("_t", "_ta"), [*self.by, "i"]).join(t.withColumnRenamed("i", "j").withColumnRenamed("_t", "_tb"), [*self.by, "j"])
        d = F.col("_tb") - F.col("_ta")
        out = out.where(d >= w.lo) if w.hi is None else out.where(d.between(w.lo, w.hi))
        return out.drop("_ta", "_tb")

    def _candidates(self, node: Node, space: Space) -> DataFrame:
        steps, time = node.bound(), node.bound("time")
        if space.pairs is not None:
            return self._inside(space.pairs.select(*self.by, "i", "j").distinct(), (*node.windows, *node.within))
        starts = self.rows.select(*self.by, "i", _micros("t").alias("_t") if "t" in self.rows.columns else F.lit(0).alias("_t"))
        if space.starts is not None:
            starts = starts.join(space.starts, [*self.by, "i"], "left_semi")
        if steps.hi is not None:
            pairs = starts.withColumn("j", F.explode(F.sequence(F.col("i") + steps.lo, F.col("i") + steps.hi))).drop("_t")
            ends = self.rows.select(*self.by, F.col("i").alias("j"))
            if space.ends is not None:
                ends = ends.join(space.ends, [*self.by, "j"], "left_semi")
            pairs = pairs.join(ends, [*self.by, "j"], "left_semi")
            timed = tuple(w for w in (*node.windows, *node.within) if w.kind == "time")
            return self._inside(pairs, timed).select(*self.by, "i", "j")
        if time.hi is not None:
            return self._by_time(starts, space, time, steps)
        if not self.allow_unbounded:
            raise UnboundedWindow(f"{node.name or node.kind} has no upper bound")
        ends = self.rows.select(*self.by, F.col("i").alias("j"))
        return starts.join(ends, self.by).where(F.col("j") - F.col("i") >= steps.lo).select(*self.by, "i", "j")

    def _by_time(self, starts: DataFrame, space: Space, time: Window, steps: Window) -> DataFrame:
        """Pairs within a time span: equal or neighbouring buckets of that length."""
        size = max(1, time.hi)
        ends = self.rows.select(*self.by, F.col("i").alias("j"), _micros("t").alias("_u"))
        if space.ends is not None:
            ends = ends.join(space.ends, [*self.by, "j"], "left_semi")
        bucket = F.floor(F.col("_t") / size)
        a = starts.withColumn("_b", F.explode(F.array(bucket, bucket + 1)))
        out = a.join(ends.withColumn("_b", F.floor(F.col("_u") / size)), [*self.by, "_b"])
        d = F.col("_u") - F.col("_t")
        return out.where(d.between(time.lo, time.hi) & (F.col("j") >= F.col("i") + steps.lo)).select(*self.by, "i", "j")

    # ---- operators

    def run(self, plan: Plan, space: Space = ALL) -> DataFrame:
        out = getattr(self, "_" + plan.op.split("_")[0])(plan, space)
        for name, cond in plan.node.post:
            out = self._post(out, name, cond)
        return out

    def _post(self, frame: DataFrame, name: str, cond: Expr) -> DataFrame:
        """A condition on matched segments of several variables."""
        cross = [c for c in walk(cond) if isinstance(c, Call) and c.name == "corr" and len(variables(c)) > 1]
        columns = frame.columns
        for c in cross:
            frame = self._cross_corr(frame, c)
        if not cross:
            for v in sorted(variables(cond) | {name}):
                i, j = (f"{v}_i", f"{v}_j") if f"{v}_i" in columns else ("i", "j")
                frame = self._ends(frame, i, j, "" if v == name else f"{v}_")
            keep = self._value(cond, name)
        else:
            e = cond
            value = F.col("_corr")
            keep = {"<": value < e.right.value, "<=": value <= e.right.value, ">": value > e.right.value, ">=": value >= e.right.value}[e.sign]
        return frame.where(keep).select(*columns)

    def _cross_corr(self, frame: DataFrame, c: Call) -> DataFrame:
        """Correlation of two matched segments of equal length, aligned by offset."""
        (u, x), (w, y) = ((f.var, f.col) for f in c.args)
        frame = frame.withColumn("_row", F.struct(*frame.columns))
        spread = frame.where(F.col(f"{u}_j") - F.col(f"{u}_i") == F.col(f"{w}_j") - F.col(f"{w}_i")).withColumn("_o", F.explode(F.sequence(F.lit(0), F.col(f"{u}_j") - F.col(f"{u}_i"))))
        for v, col, name in ((u, x, "_x"), (w, y, "_y")):
            row = self.rows.select(*self.by, F.col("i").alias("_at"), F.col(col).cast("decimal(38,0)").alias(name))
            spread = spread.withColumn("_at", F.col(f"{v}_i") + F.col("_o")).join(row, [*self.by, "_at"]).drop("_at")
        n, sx, sy, sxx, syy, sxy = F.count("*"), F.sum("_x"), F.sum("_y"), F.sum(F.col("_x") * F.col("_x")), F.sum(F.col("_y") * F.col("_y")), F.sum(F.col("_x") * F.col("_y"))
        cov, vx, vy = ((n * p - q * r).cast("double") for p, q, r in ((sxy, sx, sy), (sxx, sx, sx), (syy, sy, sy)))
        return spread.groupBy("_row").agg(F.when((vx > 0) & (vy > 0), cov / F.sqrt(vx * vy)).alias("_corr")).select("_row.*", "_corr")

    def _scan(self, plan: Plan, space: Space) -> DataFrame:
        node = plan.node
        frame = self._candidates(node, space)
        if node.cond != TRUE:
            if any(c.name == "trend_score" for c in aggregates_of(node.cond)):
                frame = self._trend(frame, node)
            self._prepare(node.cond)
            if plan.op == "scan_eval":
                frame = self._direct(frame, node)
            frame = self._ends(frame)
            value = self._value(node.cond, node.name)
            if plan.op == "scan_eval" and any(c.endswith("_seg") for c in frame.columns):
                value = self._from_segments(node)
            frame = frame.where(value)
        frame = frame.select(*self.by, "i", "j")
        if node.name in self.keep:
            frame = frame.withColumn(f"{node.name}_i", F.col("i")).withColumn(f"{node.name}_j", F.col("j"))
        return frame

    def _from_segments(self, node: Node) -> Column:
        """The condition over directly computed sums."""
        indexed = self._aggregate

        def direct(c: Call, own: str | None) -> Column:
            if c.name not in ("lin_r2", "lin_r2_signed", "corr"):
                return indexed(c, own)
            n = F.col("j") - F.col("i") + 1
            sx, sy, sxx, syy, sxy = (F.col(f"{x}_seg") for x in _names(c))
            cov, vx, vy = ((n * p - q * r).cast("double") for p, q, r in ((sxy, sx, sy), (sxx, sx, sx), (syy, sy, sy)))
            r2 = F.when((vx > 0) & (vy > 0), cov / F.sqrt(vx * vy) if c.name == "corr" else cov * cov / (vx * vy))
            return r2 * F.signum(cov) if c.name == "lin_r2_signed" else r2

        self._aggregate = direct
        try:
            return self._value(node.cond, node.name)
        finally:
            self._aggregate = indexed

    def _trend(self, frame: DataFrame, node: Node) -> DataFrame:
        """Trend scores by running sums over the pairs of rows: first of each end, then of each start."""
        call = next(c for c in aggregates_of(node.cond) if c.name == "trend_score")
        hi = node.bound().hi
        v = self.rows.select(*self.by, "i", F.col(call.args[0].col).alias("_v"))
        a = v.withColumn("j", F.explode(F.sequence(F.col("i") + 1, F.col("i") + hi)))
        pair = a.join(v.select(*self.by, F.col("i").alias("j"), F.col("_v").alias("_w")), [*self.by, "j"]).withColumn("_g", F.signum(F.col("_w") - F.col("_v")))
        back = W.partitionBy(*self.by, "j").orderBy(F.desc("i")).rowsBetween(W.unboundedPreceding, 0)
        on = W.partitionBy(*self.by, "i").orderBy("j").rowsBetween(W.unboundedPreceding, 0)
        s = pair.withColumn("_c", F.sum("_g").over(back)).withColumn("_s", F.sum("_c").over(on))
        n = (F.col("j") - F.col("i") + 1).cast("double")
        z = (F.col("_s") - F.signum("_s")) / F.sqrt(n * (n - 1) * (2 * n + 5) / 18)
        return frame.join(s.select(*self.by, "i", "j", z.alias("_trend")), [*self.by, "i", "j"])

    def _chain(self, plan: Plan, space: Space) -> DataFrame:
        if plan.op == "chain_gap":
            return self._gap(plan, space)
        left, right = plan.kids
        shift = 1 if left.node.points_only and right.node.points_only else 0
        if shift and (left.node.nullable or right.node.nullable):
            raise NotImplementedError("points that may match no row: use the array executor")
        ls, rs = self._sides(space)
        if plan.op == "chain_probe_right":
            a = self.run(left, ls)
            keys = a.select(*self.by, (F.col("j") + shift).alias("i")).distinct()
            b = self.run(right, Space(starts=keys, ends=rs.ends))
        elif plan.op == "chain_probe_left":
            b = self.run(right, rs)
            keys = b.select(*self.by, (F.col("i") - shift).alias("j")).distinct()
            a = self.run(left, Space(starts=ls.starts, ends=keys))
        else:
            a, b = self.run(left, ls), self.run(right, rs)
        a = a.withColumnRenamed("j", "_m")
        b = b.withColumn("_m", F.col("i") - shift).drop("i")
        how = self.join if plan.op in ("chain_merge", "chain_pad_left", "chain_pad_right") else None
        out = a.join(b.hint(_HINTS[how]) if how else b, [*self.by, "_m"]).drop("_m")
        return self._finish(out, plan.node, space)

    def _sides(self, space: Space) -> tuple[Space, Space]:
        if space.pairs is not None:
            return Space(starts=space.pairs.select(*self.by, "i").distinct()), Space(ends=space.pairs.select(*self.by, "j").distinct())
        return Space(starts=space.starts), Space(ends=space.ends)

    def _finish(self, frame: DataFrame, node: Node, space: Space) -> DataFrame:
        frame = self._inside(frame, (*node.windows, *node.within))
        if space.pairs is not None:
            frame = frame.join(space.pairs.select(*self.by, "i", "j").distinct(), [*self.by, "i", "j"], "left_semi")
        if space.starts is not None:
            frame = frame.join(space.starts, [*self.by, "i"], "left_semi")
        if space.ends is not None:
            frame = frame.join(space.ends, [*self.by, "j"], "left_semi")
        return frame.distinct()

    def _gap(self, plan: Plan, space: Space) -> DataFrame:
        """Left end at or before right start, by buckets of the largest gap; no stretch between is made."""
        left, middle, right = plan.kids
        ls, rs = self._sides(space)
        a, b = self.run(left, ls).withColumnRenamed("j", "_e"), self.run(right, rs).withColumnRenamed("i", "_f")
        w = middle.node.bound()
        if w.hi is not None:
            size = w.hi + 1
            bucket = F.floor(F.col("_e") / size)
            a = a.withColumn("_b", F.explode(F.array(bucket, bucket + 1)))
            out = a.join(b.withColumn("_b", F.floor(F.col("_f") / size)), [*self.by, "_b"]).drop("_b")
            out = out.where((F.col("_f") - F.col("_e")).between(w.lo, w.hi))
        else:
            t = plan.node.bound("time").meet(middle.node.bound("time"))
            if t.hi is None and not self.allow_unbounded:
                raise UnboundedWindow("a gap without bound")
            if t.hi is not None:
                at = self.rows.select(*self.by, F.col("i").alias("_p"), _micros("t").alias("_u"))
                a = a.join(at.withColumnRenamed("_p", "_e"), [*self.by, "_e"])
                b = b.join(at.withColumnRenamed("_p", "_f").withColumnRenamed("_u", "_w"), [*self.by, "_f"])
                bucket = F.floor(F.col("_u") / max(1, t.hi))
                a = a.withColumn("_b", F.explode(F.array(bucket, bucket + 1)))
                b = b.withColumn("_b", F.floor(F.col("_w") / max(1, t.hi)))
                out = a.join(b, [*self.by, "_b"]).drop("_b", "_u", "_w")
            else:
                out = a.join(b, self.by)
            out = out.where(F.col("_f") - F.col("_e") >= w.lo)
        return self._finish(out.drop("_e", "_f"), plan.node, space)

    def _both(self, plan: Plan, space: Space) -> DataFrame:
        left, right = plan.kids
        if plan.op == "both_merge":
            a, b = self.run(left, space), self.run(right, space)
            out = a.join(b.hint(_HINTS[self.join]), [*self.by, "i", "j"])
        else:
            first, second = (left, right) if plan.op == "both_probe_right" else (right, left)
            a = self.run(first, space)
            b = self.run(second, Space(pairs=a))
            out = a.join(b, [*self.by, "i", "j"])
        return self._inside(out, plan.node.windows).distinct()

    def _either(self, plan: Plan, space: Space) -> DataFrame:
        parts = [self.run(k, space) for k in plan.kids]
        common = [c for c in parts[0].columns if all(c in p.columns for p in parts)]
        out = reduce(lambda a, b: a.unionByName(b), [p.select(*common) for p in parts])
        return self._inside(out, plan.node.windows).distinct()

    def _not(self, plan: Plan, space: Space) -> DataFrame:
        every = self._candidates(plan.node, space)
        inner = space if plan.op == "not_materialized" else Space(pairs=every)
        found = self.run(plan.kids[0], inner).select(*self.by, "i", "j")
        return every.join(found, [*self.by, "i", "j"], "left_anti")

    def _repeat(self, plan: Plan, space: Space) -> DataFrame:
        """Parts end to start: a bounded number of times by as many joins, else by a closure that doubles in each round."""
        node, (child,) = plan.node, plan.kids
        shift = 1 if child.node.points_only else 0
        base = self.run(child).select(*self.by, "i", "j").distinct()
        caps = tuple(Window(0, w.hi, w.kind) for w in (*node.windows, *node.within) if w.hi is not None)

        def then(a: DataFrame, b: DataFrame) -> DataFrame:
            b = b.select(*self.by, F.col("i").alias("_m"), F.col("j").alias("_n"))
            out = a.withColumn("_m", F.col("j") + shift).drop("j").join(b, [*self.by, "_m"]).drop("_m").withColumnRenamed("_n", "j")
            return self._inside(out.select(*self.by, "i", "j"), caps).distinct()

        if node.hi is None:
            every = self._closure(base, then)
            for _ in range(node.lo - 1):  # at least so many: all but one of them one by one
                every = then(base, every)
            found = [every]
        else:
            layer, found = base, [base] if node.lo <= 1 <= node.hi else []
            for times in range(2, node.hi + 1):
                layer = then(layer, base)
                if times >= node.lo:
                    found.append(layer)
        if node.lo == 0 and not shift:
            found.append(self.rows.select(*self.by, "i", F.col("i").alias("j")))
        out = reduce(lambda a, b: a.unionByName(b), found) if found else base.limit(0)
        return self._finish(out, node, space)

    def _closure(self, base: DataFrame, then: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
        """One or more parts: runs of up to 1, 2, 4, ... of them, each round staged, until nothing is added."""
        seen = stage(base, "runs")
        size = seen.count()
        while True:
            more = stage(seen.unionByName(then(seen, seen)).distinct(), "runs")
            unstage(seen)
            seen, was, size = more, size, more.count()
            if size == was:
                return seen


def _names(c: Call) -> list[str]:
    x, y = (a.col for a in c.args)
    return [f"_{k}_{x}_{y}" for k in ("x", "y", "xx", "yy", "xy")]


def _micros(column: str) -> Column:
    return F.unix_micros(F.col(column).cast("timestamp"))


def find_relational(series: DataFrame, query: Query, by: tuple[str, ...] = ("key",), plan: str | Plan = "merge_left", share: bool = True, join: str = "merge", allow_unbounded: bool = False, stats: Stats | None = None) -> DataFrame:
    """All matches (by..., i, j) by DataFrame operators."""
    tree = prepare(query)
    if isinstance(plan, str):
        if plan in ("auto", "batch") and stats is None:
            from ..plans.optimizer import optimize
            from ..plans.stats import sample_stats

            stats = sample_stats(series, tree, list(by))
            plan = optimize(tree, stats, allow_probe=plan == "auto", pad=False)
        else:
            plan = plan_by_name(plan)(tree, stats or Stats())
    executor = Relational(series, by, needed_bindings(tree, set()), share, join, allow_unbounded)
    return executor.run(plan).select(*by, "i", "j").distinct()
