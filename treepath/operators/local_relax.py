"""Relaxation in a task's memory, for root paths that fit there.

A query's relaxation hangs on the query and the owners' tables alone, and these tables have the size of the schema. So queries are dealt to tasks, and each is relaxed
there from its start to its end: one job in all, where joins over all queries are several jobs a round. Rules and results are those of relax.explore, relax.select and
topk.degrees_by_counts, which are there for schemas that no task could hold.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import IntegerType, LongType, StringType, StructField, StructType

from ..functions import steps as S
from ..functions.hashing import python_positions
from .paths import LEVELS
from .summaries import BITS, HASHES

#: What S.parse takes as a step, and texts whose steps say all (other tags are left to the pattern of S.pattern).
STEP, CLEAN = re.compile("//?[^/]+"), re.compile(r"(?://?(?:[A-Za-z0-9_]+|\*))+")
#: Subpaths whose estimates a task remembers.
KNOWN = 100_000
#: Above every distance.
FAR = 1 << 30


def successors(steps: tuple[str, ...], last: int) -> list[tuple[tuple[str, ...], int]]:
    """(steps, place) of the moves that Frontier makes after the place `last`."""
    out = [(steps[:-1], 0)] if last == 0 and len(steps) > 1 else []
    for i, s in enumerate(steps):
        bare = s.lstrip("/")
        if bare != S.WILD and 2 * i + 1 > last:
            out.append(((*steps[:i], s[: len(s) - len(bare)] + S.WILD, *steps[i + 1 :]), 2 * i + 1))
        if i and not s.startswith("//") and 2 * i + 2 > last:
            out.append(((*steps[:i], "/" + s, *steps[i + 1 :]), 2 * i + 2))
    return out


def query_subpaths(expr: str, levels: int = LEVELS) -> set[tuple[int, str]]:
    """(level, path), as summaries.query_subpaths."""
    out = set()
    for piece in re.split(r"//|/?[*]/?", re.sub("^/+", "", expr)):
        if piece := piece.strip("/"):
            t = piece.split("/")
            out |= {(k - 1, "/".join(t[i : i + k])) for i in range(len(t)) for k in range(1, min(levels, len(t) - i) + 1)}
    return out


class Tables:
    """The root paths of owners as a tree of tags with a column of counts for each owner, and the levelled filters of those owners that estimate by filters."""

    def __init__(self, held: list[tuple], cells: list[tuple] = (), values: list[tuple] = (), m: int = BITS):
        """held: (owner, path, freq); cells (owner, level, bucket, pos), set ones only; values (owner, level, bucket, value, n_paths). Owners that values name estimate by filters."""
        self.owners, self.m = sorted({r[0] for r in held}), m
        self.paths = sorted({r[1] for r in held})
        owner, path = ({x: i for i, x in enumerate(xs)} for xs in (self.owners, self.paths))
        self.freq = np.zeros((len(path), len(owner)), dtype=np.int64)
        for o, p, f in held:
            self.freq[path[p], owner[o]] += f
        # the tree: node 0 stands above the roots
        node, parent, tags = {(): 0}, [0], [None]
        for p in self.paths:
            t = tuple(p.split("/"))
            for k in range(1, len(t) + 1):
                if t[:k] not in node:
                    node[t[:k]] = len(tags)
                    parent.append(node[t[: k - 1]])
                    tags.append(t[k - 1])
        self.parent, self.depth = np.array(parent), max(map(len, node))
        self.at = np.array([node[tuple(p.split("/"))] for p in self.paths], dtype=int)
        # one number a node, not a mask for each tag, so that the tree stays of the size of the schema
        self.number = {t: i for i, t in enumerate(dict.fromkeys(filter(None, tags)))}
        self.tag = np.array([self.number.get(t, -1) for t in tags])
        # filters by level: the owner and the value of each, and its positions
        self.by_filter = np.zeros(len(owner), dtype=bool)
        self.by_filter[[owner[o] for o in {r[0] for r in values}]] = True
        self.total, self.filters = np.zeros(len(owner)), {}
        rows = {}
        for o, lv, b, v, n in sorted(values):
            at, val = self.filters.setdefault(lv, ([], []))
            rows[o, lv, b] = len(at)
            at.append(owner[o])
            val.append(v)
            self.total[owner[o]] += v * n if lv == 0 else 0.0
        self.filters = {lv: (np.array(at), np.array(val), np.zeros((len(at), m), dtype=bool)) for lv, (at, val) in self.filters.items()}
        for o, lv, b, pos in cells:
            self.filters[lv][2][rows[o, lv, b], pos] = True
        self.known: dict = {}

    def reached(self, steps: tuple[str, ...], seen: dict) -> np.ndarray:
        """Which nodes of the tree the steps reach. seen: what their beginnings reach."""
        if steps not in seen:
            before = self.reached(steps[:-1], seen)[self.parent]
            if steps[-1].startswith("//"):
                for _ in range(self.depth):
                    before |= before[self.parent]
            tag = steps[-1].lstrip("/")
            seen[steps] = before & (self.tag >= 0 if tag == S.WILD else self.tag == self.number.get(tag, -2))
        return seen[steps]

    def matches(self, expr: str, steps: tuple[str, ...], seen: dict) -> np.ndarray:
        """The numbers of the root paths that an expression reaches."""
        if CLEAN.fullmatch(expr):
            return np.flatnonzero(self.reached(steps, seen)[self.at])
        rx, last = re.compile(S.python_pattern(expr)), next((t for t in (s.lstrip("/") for s in reversed(steps)) if t != S.WILD), S.WILD)
        return np.array([i for i, p in enumerate(self.paths) if (last == S.WILD or last in p.split("/")) and rx.search(p)], dtype=int)

    def guess(self, level: int, path: str) -> np.ndarray:
        """By owner: the mean value of the filters that hold a subpath, 0 if none does."""
        if (level, path) not in self.known:
            if len(self.known) >= KNOWN:
                self.known.clear()
            at, value, bits = self.filters.get(level, (np.zeros(0, dtype=int), np.zeros(0), np.zeros((0, self.m), dtype=bool)))
            hit = bits[:, sorted(python_positions(path, self.m, HASHES))].all(axis=1)
            many = np.bincount(at[hit], minlength=len(self.owners))
            self.known[level, path] = np.bincount(at[hit], weights=value[hit], minlength=len(self.owners)) / np.maximum(many, 1)
        return self.known[level, path]

    def estimate(self, expr: str, matched: np.ndarray) -> np.ndarray:
        """By owner: how many answers an expression has, or is guessed to have."""
        est = self.freq[matched].sum(axis=0).astype(float)
        if self.by_filter.any():
            asked = [self.guess(*x) for x in query_subpaths(expr)]
            est = np.where(self.by_filter, np.minimum.reduce(asked) if asked else self.total, est)
        return est

    def distances(self, expr: str, ks: tuple[int, ...]) -> np.ndarray:
        """By k, root path and owner: the least distance at which the expressions chosen for k answers reach it."""
        start = tuple(STEP.findall(expr))
        most, dist, seen, level = max(ks), 0, {(): np.arange(len(self.parent)) == 0}, [(expr, start, 0)]
        total, cum, out = np.zeros(len(self.owners)), np.zeros(len(self.owners)), np.full((len(ks), *self.freq.shape), FAR)
        while level:
            matched = [self.matches(e, s, seen) for e, s, _ in level]
            est = np.array([self.estimate(e, x) for (e, _, _), x in zip(level, matched)])
            est[:, total >= most] = 0
            for o in np.flatnonzero(est.any(axis=0)):
                for i in sorted(np.flatnonzero(est[:, o]), key=lambda i: (-est[i, o], level[i][0])):  # noqa: B023
                    if cum[o] >= most:
                        break
                    cum[o] += est[i, o]
                    for j, k in enumerate(ks):
                        if cum[o] - est[i, o] < k:
                            out[j, matched[i], o] = np.minimum(out[j, matched[i], o], dist)
            total += est.sum(axis=0)
            if (total >= most).all() or expr.startswith("//") and len(start) <= dist:
                break
            level = [("".join(s), s, at) for _, now, last in level for s, at in successors(now, last)]
            dist += 1
        return out

    def near(self, expr: str, k: int) -> Iterator[tuple]:
        """(owner, path, dist): the root paths that an owner's k best answers may have, by the least distance; none lies beyond the distance at which its list is full."""
        dist = np.where(self.freq > 0, self.distances(expr, (k,))[0], FAR)
        for o, owner in enumerate(self.owners):
            before = 0
            for d in np.unique(dist[dist[:, o] < FAR, o]):
                if before >= k:
                    break
                at = np.flatnonzero(dist[:, o] == d)
                before += self.freq[at, o].sum()
                yield from ((owner, self.paths[p], int(d)) for p in at)

    def rounds(self, expr: str, k: int) -> int:
        """How many expressions are tried, in text order within a cost, until k answers came or none is left; as relax.explore without lists goes."""
        tried, got, seen, level = 0, 0, {(): np.arange(len(self.parent)) == 0}, [(expr, tuple(STEP.findall(expr)), 0)]
        while level:
            for e, s, _ in sorted(level):
                if got >= k:
                    return tried
                tried += 1
                got += int(self.freq[self.matches(e, s, seen)].sum())
            if got >= k:
                return tried
            level = [("".join(s), s, at) for _, now, last in level for s, at in successors(now, last)]
        return tried

    def dropped(self, expr: str, ks: tuple[int, ...], groups: dict) -> Iterator[tuple]:
        """(k, group, dropped): as topk.degrees_by_counts, for groups of the numbers of owners that are the units of one partition."""
        for k, near in zip(ks, self.distances(expr, ks)):
            far = near[near < FAR].max(initial=0)
            run = np.cumsum([np.where(near == d, self.freq, 0).sum(axis=0) for d in range(far + 1)], axis=0)
            for group, own in groups.items():
                cum = run[:, own]
                if cum[-1].any():
                    full = np.flatnonzero((cum >= k).any(axis=1))
                    kept = cum[full[0]] if len(full) else cum[-1]
                    yield k, group, int((np.minimum(cum[-1], k) - np.minimum(kept, k)).sum())


def _dealt(asked: DataFrame, found: Callable[[str], Iterable[tuple]], columns: list[StructField]) -> DataFrame:
    """(qid, columns...): what `found` gives for each query, one row or many. Queries are few and of uneven cost, so they are dealt one by one."""
    schema = StructType([StructField("qid", asked.schema["qid"].dataType), *columns])
    kinds = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for q, e in zip(batch["qid"].to_pylist(), batch["expr"].to_pylist()):
                if rows := [(q, *r) for r in found(e)]:
                    yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows), kinds)], kinds.names)

    return asked.select("qid", "expr").repartition(2 * asked.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, schema)


def near_paths(asked: DataFrame, roots: DataFrame, k: int, by: str, summary: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(qid, by, path, dist): as topk.path_distances, up to the distance at which a unit's list is full. roots: by, path, freq, of the size of the schema, which is what comes to the driver;
    summary: filters whose owners are the units, and which then give the estimates."""
    cells, values = ([tuple(r) for r in t.collect()] for t in (summary[0].filter("cnt > 0").select("owner", "level", "bucket", "pos"), summary[1].select("owner", "level", "bucket", "value", "n_paths"))) if summary else ((), ())
    tables = Tables([tuple(r) for r in roots.select(by, "path", "freq").collect()], cells, values)
    return _dealt(asked, lambda e: tables.near(e, k), [roots.schema[by], StructField("path", StringType()), StructField("dist", IntegerType())])


def rounds(asked: DataFrame, roots: DataFrame, k: int) -> DataFrame:
    """(qid, rounds): how many expressions are tried against all root paths (path, freq) until k answers came."""
    tables = Tables([(0, *r) for r in roots.select("path", "freq").collect()])
    return _dealt(asked, lambda e: [(tables.rounds(e, k),)], [StructField("rounds", LongType())])


def degrees(asked: DataFrame, tables: Tables, ks: tuple[int, ...]) -> DataFrame:
    """(qid, k, index, part, units, dropped) of asked (qid, expr); the tables' owners are (index, part, units, unit_id)."""
    groups: dict = {}
    for i, o in enumerate(tables.owners):
        groups.setdefault(o[:3], []).append(i)
    names, schema = ("qid", "k", "index", "part", "units", "dropped"), "qid bigint, k int, index string, part string, units int, dropped bigint"
    kinds = (pa.int64(), pa.int32(), pa.string(), pa.string(), pa.int32(), pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(q, k, *group, n) for q, e in zip(batch["qid"].to_pylist(), batch["expr"].to_pylist()) for k, group, n in tables.dropped(e, ks, groups)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], names)

    # queries are few and of uneven cost, so they are dealt one by one
    return asked.select("qid", "expr").repartition(2 * asked.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, schema)
