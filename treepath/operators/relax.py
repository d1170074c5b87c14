"""Relaxation of queries by the least cost, consulting a summary.

Moves are taken level by level: all expressions at cost d come from those at smaller costs, so one round for each cost
value does the work of one round for each selected expression. Expressions without a match stay in the frontier, as
cheaper ones may lead to a match. Rounds go on until every query has k answers in every owner, or no move is left; there
is no largest distance. The frontier is stored between rounds and a query leaves it when all owners are done. Moves
are taken in one order (tails first, then steps from left to right), so each expression comes up once and no round has to
look for duplicates. Ranking is by (cost, larger estimate, text); an expression is used while what stands before it sums
to less than k.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import steps as S
from ..sources.storage import stored
from .paths import match_paths, match_roots


def expand(frontier: DataFrame, per_match: bool = False) -> DataFrame:
    """(qid, kind, at, steps, expr): all one-move successors. frontier: qid, steps."""
    found = frontier.select("qid", F.explode(S.successors(F.col("steps"), per_match)).alias("m")).select("qid", "m.kind", "m.at", "m.steps")
    return found.withColumn("expr", S.to_text(F.col("steps")))


class Frontier:
    """The expressions of queries by rising cost. A loosened axis costs `gap`; with gap_mode 'per_match' each answer pays the tags that really lie in the axis, as axes give way by
    blank steps, of which there are no more than the deepest of the paths has room for; with 'observed' it costs what gaps (qid, at, gap) says, else 1."""

    def __init__(self, queries: DataFrame, gap: int = 1, gap_mode: str = "fixed", gaps: DataFrame | None = None, deepest: int | None = None):
        self.gap, self.gap_mode, self.gaps, self.deepest = gap, gap_mode, gaps, deepest
        start = queries.select("qid", "expr", S.parse(F.col("expr")).alias("steps"), F.lit(0).alias("dist"), F.lit(0).alias("last"))
        self.dist, self.waiting, self.seen = 0, [stored(start, "frontier")], []
        self.farthest = 0

    def level(self) -> DataFrame | None:
        """(qid, expr, dist, ...) at the present cost."""
        return reduce(DataFrame.unionByName, [w.filter(F.col("dist") == self.dist) for w in self.waiting])

    def _next(self, now: DataFrame) -> DataFrame:
        per_match = self.gap_mode == "per_match"
        move = F.explode(S.successors(F.col("steps"), per_match)).alias("m")
        found = now.select("qid", "dist", "last", move).select("qid", "last", "dist", "m.kind", "m.at", "m.steps")
        place = F.when(F.col("kind") == "drop_tail", 0).otherwise(2 * F.col("at") + F.when(F.col("kind") == "blank_tag", 1).otherwise(2))
        ordered = F.when(F.col("kind") == "drop_tail", F.col("last") == 0).otherwise(F.lit(True) if per_match else place > F.col("last"))
        found = found.filter(ordered).withColumn("last", place)
        cost = F.when(F.col("kind") == "loosen_axis", F.lit(self.gap)).otherwise(F.lit(1))
        if self.gap_mode == "observed":
            known = self.gaps.select("qid", "at", F.col("gap").cast("int").alias("gap"))
            found = found.join(known, ["qid", "at"], "left")
            cost = F.when(F.col("kind") == "loosen_axis", F.coalesce("gap", F.lit(1))).otherwise(F.lit(1))
        found = found.select("qid", S.to_text(F.col("steps")).alias("expr"), "steps", (F.col("dist") + cost).alias("dist"), "last")
        if per_match:
            # blank steps beside each other are the same from either side, so here expressions come up again
            found = found.filter(F.size("steps") <= self.deepest).groupBy("qid", "expr").agg(F.first("steps").alias("steps"), F.min("dist").alias("dist"), F.min("last").alias("last"))
            known = reduce(DataFrame.unionByName, [w.select("qid", "expr") for w in self.waiting])
            found = found.join(known, ["qid", "expr"], "left_anti").select("qid", "expr", "steps", "dist", "last")
        return found

    def advance(self, finished: DataFrame | None = None) -> bool:
        """Goes to the next cost, without the queries (qid) that are finished; False if nothing is left."""
        now = self.level()
        if finished is not None:
            now = now.join(finished, "qid", "left_anti")
        new = stored(self._next(now), "frontier")
        self.farthest = max(self.farthest, new.agg(F.max("dist")).first()[0] or 0)
        self.dist += 1
        self.waiting.append(new)
        return self.dist <= self.farthest


def lattice(queries: DataFrame, gap: int = 1, gap_mode: str = "fixed", deepest: int | None = None, gaps: DataFrame | None = None) -> DataFrame:
    """(qid, expr, steps, dist): every expression that moves lead to, with its least cost."""
    front = Frontier(queries, gap, gap_mode, gaps, deepest)
    while front.advance():
        pass
    return reduce(DataFrame.unionByName, front.waiting).select("qid", "expr", "steps", "dist")


def explore(queries: DataFrame, k: int, by: tuple[str, ...], owners: int, estimates: Callable[[DataFrame], DataFrame], accumulate: str = "sum", lists: bool = False, **costs) -> tuple[DataFrame, DataFrame]:
    """Rounds of relaxation until each of so many owners (column values of `by`) has k answers of each query, or no move is left. estimates(level) gives (qid, expr, dist, by..., est) of what matches, and
    `fresh` for the rule 'union'. Returns the expressions that came up (qid, expr, dist) and the estimates of those that match, for owners not yet done.
    lists: only the least cost at which each path is reached counts. A query that may start anywhere has reached every path at the cost of its number of steps, where one blank step is left, and ends there."""
    front, levels, found = Frontier(queries, **costs), [], []
    steps = F.size(S.parse(F.col("expr")))
    done = finished = None
    total = {"sum": F.sum("est"), "union": F.sum("fresh") if accumulate == "union" else None, "last": F.max("est")}[accumulate]
    while True:
        level = front.level()
        levels.append(level.select("qid", "expr", "dist"))
        est = estimates(level).filter("est > 0")
        found.append(stored(est if done is None else est.join(done, ["qid", *by], "left_anti"), "estimates"))
        done = reduce(DataFrame.unionByName, found).groupBy("qid", *by).agg(total.alias("total")).filter(F.col("total") >= k).select("qid", *by)
        finished = done.groupBy("qid").agg(F.count(F.lit(1)).alias("owners")).filter(F.col("owners") >= owners).select("qid")
        if lists:
            finished = finished.union(queries.filter(F.col("expr").startswith("//") & (steps <= front.dist)).select("qid")).distinct()
        if not front.advance(finished):
            return reduce(DataFrame.unionByName, levels), reduce(DataFrame.unionByName, found)


def with_estimates(candidates: DataFrame, roots: DataFrame, *by: str) -> DataFrame:
    """Adds by... and est from exact root-path counts; expressions without a match are left out."""
    # queries share many expressions: each is matched once
    est = match_roots(candidates, roots, *by).groupBy("expr", *by).agg(F.sum("freq").alias("est"))
    return candidates.select("qid", "expr", "dist").join(est, "expr").select("qid", "expr", "dist", *by, "est")


def select(estimated: DataFrame, k: int, *by: str, accumulate: str = "sum", tie: str = "estimate", covered: str = "est") -> DataFrame:
    """Ranked expressions up to the one with which k answers are expected. accumulate: 'sum' adds estimates up, 'last' waits for one that is large enough by itself, 'union' adds up column `covered`."""
    order = [F.col("dist"), F.col("est").desc(), F.col("expr")] if tie == "estimate" else [F.col("dist"), F.col("expr")]
    w = Window.partitionBy("qid", *by).orderBy(*order)
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    so_far = {"sum": F.sum("est"), "union": F.sum(covered), "last": F.max("est")}[accumulate]
    total = {"sum": F.sum("est"), "union": F.sum(covered), "last": F.max("est")}[accumulate].over(w.rowsBetween(Window.unboundedPreceding, 0))
    ranked = estimated.filter("est > 0").withColumns({"rank": F.row_number().over(w), "cum_est": total, "before": F.coalesce(so_far.over(before), F.lit(0))})
    return ranked.filter(F.col("before") < k).select("qid", *by, "rank", "expr", "dist", "est", "cum_est")


def relax_on_filter(queries: DataFrame, summary: tuple[DataFrame, DataFrame], k: int, by: str = "unit_id", kind: str = "lhf", m: int = 1024, accumulate: str = "sum", tie: str = "estimate", lists: bool = False) -> DataFrame:
    """As relax, with the estimates of a filter summary whose owners are the units."""
    from .summaries import estimate

    held = tuple(stored(t, "summary") for t in summary)

    def estimates(level: DataFrame) -> DataFrame:
        est = estimate(level.select(F.col("expr").alias("qid"), "expr").distinct(), held, kind, m=m).select(F.col("qid").alias("expr"), F.col("owner").alias(by), "est")
        return level.select("qid", "expr", "dist").join(est, "expr").select("qid", "expr", "dist", by, "est")

    _, found = explore(queries, k, (by,), held[1].select("owner").distinct().count(), estimates, accumulate, lists)
    return select(found, k, by, accumulate=accumulate, tie=tie)


def deepest_path(roots: DataFrame) -> int:
    return roots.agg(F.max(F.size(F.split("path", "/")))).first()[0] or 0


def explore_roots(queries: DataFrame, roots: DataFrame, k: int, *by: str, gap: int = 1, accumulate: str = "sum", gap_mode: str = "fixed", lists: bool = False) -> tuple[DataFrame, DataFrame]:
    """explore with exact root-path counts (by..., path, freq), a table of the size of the schema times the owners."""
    roots = stored(roots.select(*by, "path", "freq"), "roots")
    costs = {"gap": gap, "gap_mode": gap_mode}
    if gap_mode == "per_match":
        costs["deepest"] = deepest_path(roots)
    if gap_mode == "observed":
        costs["gaps"] = stored(observed_gaps(queries, roots), "gaps")
    covered: list[DataFrame] = []

    def estimates(level: DataFrame) -> DataFrame:
        if accumulate != "union":
            return with_estimates(level, roots, *by)
        est, seen = new_answers(level, roots, covered, *by)
        covered.append(stored(seen, "covered"))
        return est

    owners = roots.select(*by).distinct().count() if by else 1
    return explore(queries, k, by, owners, estimates, accumulate, lists and gap == 1 and gap_mode == "fixed", **costs)


def relax(queries: DataFrame, roots: DataFrame, k: int, *by: str, gap: int = 1, accumulate: str = "sum", tie: str = "estimate", gap_mode: str = "fixed", lists: bool = False) -> DataFrame:
    """(qid, by..., rank, expr, dist, est, cum_est). lists: as in explore."""
    _, found = explore_roots(queries, roots, k, *by, gap=gap, accumulate=accumulate, gap_mode=gap_mode, lists=lists)
    return select(found, k, *by, accumulate=accumulate, tie=tie, covered="fresh" if accumulate == "union" else "est")


def new_answers(level: DataFrame, roots: DataFrame, covered: list[DataFrame], *by: str) -> tuple[DataFrame, DataFrame]:
    """As with_estimates, with `fresh`: answers that no expression of an earlier rank has; and the paths (qid, by..., path) that the level reaches. covered: those of earlier levels."""
    hit = level.select("qid", "expr", "dist").join(match_roots(level, roots, *by), "expr").select("qid", "expr", "dist", *by, "path", "freq")
    est = hit.groupBy("qid", "expr", "dist", *by).agg(F.sum("freq").alias("est"))
    w = Window.partitionBy("qid", *by).orderBy("dist", F.col("est").desc(), "expr")
    ranked = est.withColumn("r", F.row_number().over(w))
    new = reduce(lambda t, c: t.join(c, ["qid", *by, "path"], "left_anti"), covered, hit)
    first = new.join(ranked.select("qid", "expr", *by, "r"), ["qid", "expr", *by]).groupBy("qid", *by, "path").agg(F.min("r").alias("r"), F.first("freq").alias("freq"))
    fresh = first.groupBy("qid", *by, "r").agg(F.sum("freq").alias("fresh"))
    return ranked.join(fresh, ["qid", *by, "r"], "left").select("qid", "expr", "dist", *by, "est", F.coalesce("fresh", F.lit(0)).alias("fresh")), hit.select("qid", *by, "path").distinct()


def observed_gaps(queries: DataFrame, roots: DataFrame) -> DataFrame:
    """(qid, at, gap): the least number of tags, above none, that really lie where an axis is loosened in the original query."""
    loose = expand(queries.select("qid", S.parse(F.col("expr")).alias("steps"))).filter("kind = 'loosen_axis'")
    body = F.replace(F.replace(F.substring("expr", 3, 1 << 30), F.lit("//"), F.lit("!")), F.lit("*"), F.lit("[^/]+"))
    rx = F.concat(F.lit("^(?:.*/)?"), F.replace(body, F.lit("!"), F.lit("/((?:[^/]+/)+?)")), F.lit("$"))
    # expressions meet paths as in any matching; the pattern with groups is read from the few that match
    loose = loose.select("qid", "at", "expr", rx.alias("rx"))
    hit = loose.join(match_paths(loose, roots.select("path").distinct()), "expr").filter("path rlike rx")
    inner = F.expr("regexp_extract(path, rx, 1)")
    return hit.select("qid", "at", (F.length(inner) - F.length(F.replace(inner, F.lit("/"), F.lit("")))).alias("gap")).groupBy("qid", "at").agg(F.min("gap").alias("gap"))


def relax_reference(text: str, estimate, k: int) -> list[tuple[str, int, int]]:
    """One query, one selection a turn, in plain Python; for tests."""
    import re

    def moves(e: str):
        s = re.findall(r"//?[^/]+", e)
        if len(s) > 1:
            yield "".join(s[:-1])
        for i, x in enumerate(s):
            a, t = re.fullmatch(r"(/+)(.+)", x).groups()
            if t != "*":
                yield "".join([*s[:i], a + "*", *s[i + 1 :]])
            if i and a == "/":
                yield "".join([*s[:i], "/" + x, *s[i + 1 :]])

    cost, done, out, total = {text: 0}, set(), [], 0
    while total < k:
        open_ = [(d, -estimate(e), e) for e, d in cost.items() if e not in done]
        if not open_:
            break
        d, minus, e = min(open_)
        done.add(e)
        for m in moves(e):
            if cost.get(m, 1 << 30) > d + 1:
                cost[m] = d + 1
        if minus:
            out.append((e, d, -minus))
            total -= minus
    return out
