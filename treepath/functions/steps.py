"""Linear path queries as columns: parsing, patterns, relaxing moves and distances.

A query is an array of steps, each an axis ('/' or '//') followed by a tag or '*'. A leading '//' lets the path start
anywhere, a leading '/' ties it to the root.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WILD = "*"


def parse(text: Column) -> Column:
    """Steps of a query text."""
    return F.regexp_extract_all(text, F.lit("(//?[^/]+)"), F.lit(1))


def to_text(steps: Column) -> Column:
    return F.array_join(steps, "")


def tag(step: Column) -> Column:
    return F.regexp_replace(step, "^/+", "")


def axis(step: Column) -> Column:
    return F.regexp_extract(step, "^(/+)", 1)


def tags(steps: Column) -> Column:
    return F.transform(steps, tag)


def is_plain(text: Column) -> Column:
    """Child steps and tags only: such a query is an equality on the last tags of a root path."""
    return text.startswith("//") & ~text.contains(WILD) & ~F.substring(text, 3, 1 << 30).contains("//")


def pattern(text: Column) -> Column:
    """A regular expression that the root paths ('a/b/c') of the answers match."""
    open_, body = text.startswith("//"), F.when(text.startswith("//"), F.substring(text, 3, 1 << 30)).otherwise(F.substring(text, 2, 1 << 30))
    body = F.replace(F.replace(F.replace(body, F.lit("//"), F.lit("!")), F.lit(WILD), F.lit("[^/]+")), F.lit("!"), F.lit("/(.*/)?"))
    return F.concat(F.when(open_, F.lit("^(.*/)?")).otherwise(F.lit("^")), body, F.lit("$"))


def python_pattern(text: str) -> str:
    """As pattern, of one query in plain Python."""
    body = (text[2:] if text.startswith("//") else text[1:]).replace("//", "!").replace(WILD, "[^/]+").replace("!", "/(.*/)?")
    return ("^(.*/)?" if text.startswith("//") else "^") + body + "$"


def anchor(text: Column) -> Column:
    """The last tag of a query that is not the wildcard, which every answer's root path must hold; the wildcard if there is none."""
    return F.coalesce(F.get(F.reverse(F.filter(tags(parse(text)), lambda t: t != WILD)), F.lit(0)), F.lit(WILD))


# moves ---------------------------------------------------------------------------------------------------------------

#: Kind of move and its cost; a loosened axis costs the blank steps it stands for.
MOVES = {"drop_tail": 1, "blank_tag": 1, "loosen_axis": None}


def drop_tail(steps: Column) -> Column:
    """Without the last step; null for one step."""
    return F.when(F.size(steps) > 1, F.slice(steps, 1, F.size(steps) - 1))


def blank_tag(steps: Column, at: Column) -> Column:
    """The tag of step `at` (from 0) becomes the wildcard; null if it is one."""
    changed = F.transform(steps, lambda s, j: F.when(j == at, F.concat(axis(s), F.lit(WILD))).otherwise(s))
    return F.when(tag(F.get(steps, at)) != WILD, changed)


def loosen_axis(steps: Column, at: Column) -> Column:
    """The child axis before step `at` (from 0, not the first) becomes the descendant axis; null if it is one."""
    changed = F.transform(steps, lambda s, j: F.when(j == at, F.concat(F.lit("/"), s)).otherwise(s))
    return F.when((at > 0) & ~F.get(steps, at).startswith("//"), changed)


def insert_blank(steps: Column, at: Column) -> Column:
    """One blank step before step `at` (from 0, not the first), where a child axis is; null elsewhere. An axis loosened by x tags is x such moves, so that an answer pays the gap it has."""
    changed = F.concat(F.slice(steps, F.lit(1), at), F.array(F.lit("/" + WILD)), F.slice(steps, at + 1, F.size(steps)))
    return F.when((at > 0) & ~F.get(steps, at).startswith("//"), changed)


def reachable(a: Column, b: Column) -> Column:
    """Whether moves lead from steps a to steps b: no more steps, each with the same tag or the wildcard and the same or a loosened axis (the first step's axis stays)."""
    wider = lambda x, i: ((tag(x) == WILD) | (tag(x) == tag(F.get(a, i)))) & ((axis(x) == axis(F.get(a, i))) | ((i > 0) & (axis(x) == "//")))
    return (F.size(b) <= F.size(a)) & F.forall(F.transform(b, lambda x, i: F.coalesce(wider(x, i), F.lit(False))), lambda ok: ok)


def successors(steps: Column, per_match: bool = False) -> Column:
    """All one-move results: array<struct<kind, at, steps>>. per_match: axes give way by one blank step at a time."""
    places = F.sequence(F.lit(0), F.size(steps) - 1)
    one = lambda kind, at, s: F.struct(F.lit(kind).alias("kind"), at.alias("at"), s.alias("steps"))
    every = F.concat(
        F.array(one("drop_tail", F.size(steps) - 1, drop_tail(steps))),
        F.transform(places, lambda i: one("blank_tag", i, blank_tag(steps, i))),
        F.transform(places, (lambda i: one("insert_blank", i, insert_blank(steps, i))) if per_match else (lambda i: one("loosen_axis", i, loosen_axis(steps, i)))),
    )
    return F.filter(every, lambda m: m["steps"].isNotNull())


def move_cost(kind: Column, gap: Column) -> Column:
    return F.when(kind == "loosen_axis", gap).otherwise(F.lit(1))


def sequence_cost(costs: Column) -> Column:
    """Costs of a sequence of moves add up."""
    return F.aggregate(costs, F.lit(0), lambda a, c: a + c)


# distances -----------------------------------------------------------------------------------------------------------


def pad_steps(tags_: Column, n: Column) -> Column:
    return F.concat(tags_, F.array_repeat(F.lit(WILD), F.greatest(n - F.size(tags_), F.lit(0))))


def step_mismatches(a: Column, b: Column, strict_wild: bool = False) -> Column:
    """Positions where two tag arrays differ, the shorter padded by wildcards; strict_wild: two wildcards differ."""
    n = F.greatest(F.size(a), F.size(b))
    same = lambda x, y: (x == y) & (x != WILD) if strict_wild else x == y
    return F.aggregate(F.zip_with(pad_steps(a, n), pad_steps(b, n), lambda x, y: F.when(same(x, y), 0).otherwise(1)), F.lit(0), lambda t, d: t + d)


def step_distance(a: Column, b: Column, strict_wild: bool = False) -> Column:
    return step_mismatches(a, b, strict_wild) / F.greatest(F.size(a), F.size(b))


def alignment_distance(a: Column, b: Column) -> Column:
    """Edit distance of two tag arrays, a step inserted, dropped or changed costing one: rows of the table are folded."""
    first = F.sequence(F.lit(0), F.size(b))

    def next_row(row: Column, x: Column) -> Column:
        start = F.array(F.get(row, F.lit(0)) + 1)
        step = lambda new, j: F.concat(new, F.array(F.least(F.get(row, j) + 1, F.element_at(new, -1) + 1, F.get(row, j - 1) + F.when(F.get(b, j - 1) == x, 0).otherwise(1))))
        return F.aggregate(F.slice(F.sequence(F.lit(0), F.size(b)), 2, F.size(b)), start, step)

    return F.element_at(F.aggregate(a, first, next_row), -1)


def fragment_distance(query_tags: Column, root_path: Column) -> Column:
    """Least number of mismatches between the query and any run of tags that ends at the fragment's root."""
    ends = F.transform(F.sequence(F.lit(1), F.size(root_path)), lambda k: F.slice(root_path, F.size(root_path) - k + 1, k))
    return F.array_min(F.transform(ends, lambda s: step_mismatches(query_tags, s)))
