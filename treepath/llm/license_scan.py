"""Operator 6: license scans by ordered signature rules, DataFrame functions only.

A text is folded to lower-case words. The rules (license_rules) are regular expressions over the words joined by spaces:
identifiers, sentences of license texts, notices and titles, in this order of priority. A text is scanned if it has one
of the words that stand for the rules' keywords, and a rule is tried if its whole keyword is in the text; keywords are
marked in the rules, and no match lacks its own. Detections that lie within one another exclude each other: the one of
the higher priority stands, of equal ones the longer, then the earlier in the order of rules. Detections that merely
overlap both stand. A level of priority is settled at a time, by running maxima over the detections of a text, so the
time is in proportion to their number (times its logarithm).

Only detections are shuffled, by text; texts are not moved.

Edge cases: a null or empty text has no words, no labels and the score 0; repeated rows are scanned row by row; an empty
table gives an empty result.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .license_rules import FAMILIES
from .store import written

#: Base phrases and their labels; these always stand.
PHRASES = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
#: What a notice says before the name of a license.
VERBS = ("licensed", "relicensed", "sublicensed", "released", "distributed", "redistributed", "available", "published")
#: Priority of each kind of rule, and how sure a detection is.
KINDS = {"identifier": (4, 1.0), "body": (3, 0.95), "notice": (2, 0.9), "title": (1, 0.7)}

WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def _rule(kind: str, label: str, marked: str, words: tuple[str, ...] = ()) -> tuple:
    """(label, keyword with the spaces at its ends, words one of which every match has, pattern, priority, confidence)."""
    before, key, after = re.fullmatch(r"(.*?)\[(.+?)\](.*)", marked).groups()
    assert re.fullmatch("[a-z0-9 ]+", key), marked
    whole = not after or after.startswith(" ") and not after.startswith(" ?")
    if not words:
        words = ("license", "licence") if not whole and key.endswith("licen") else (max(key.split() if whole else key.split()[:-1], key=len),)
    return label, f" {key} " if whole else f" {key}", words, f" {before}{key}{after}(?= )", *KINDS[kind]


def rules() -> list[tuple]:
    """All rules by priority, label and pattern."""
    out = []
    for label, ident, titles, bodies in FAMILIES:
        out.append(_rule("identifier", label, rf"[spdx] licen(?:s|c)e identifier {ident}(?: \d{{1,2}}){{0,3}}(?: only| or later)?"))
        out.append(_rule("notice", label, rf"(?:{'|'.join(VERBS)}) under (?:(?:the|a|an|terms|conditions|and|of) ){{0,6}}[{ident}](?: (?:version |v ?)?\d{{1,2}}(?: \d{{1,2}}){{0,2}})?(?: licen(?:s|c)e)?", VERBS))
        out += [_rule("title", label, t) for t in titles] + [_rule("body", label, b) for b in bodies]
    return sorted(out, key=lambda r: (-r[4], r[0], r[3]))


def stems() -> list[str]:
    """Words of which a text has one if any rule or base phrase can match."""
    return sorted({w for r in rules() for w in r[2]} | {max(p.split(), key=len) for p, _ in PHRASES})


def _q(s: str) -> str:
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _strings(words) -> str:
    return f"array({', '.join(map(_q, words))})"


def _places() -> str:
    """SQL: the starts of the base phrases in the array of words `v`, with their labels."""

    def starts(phrase: str, label: str) -> str:
        test = " and ".join(f"get(v, i + {k}) = {_q(x)}" for k, x in enumerate(phrase.split()))
        return f"transform(filter(sequence(0, size(v) - 1), i -> {test}), i -> named_struct('i', i, 'label', {_q(label)}))"

    return f"concat({', '.join(starts(*p) for p in PHRASES)})"


def scan(docs: DataFrame, gated: bool = True) -> DataFrame:
    """(rid, doc_id, n_words, n, held, b): a row for each row of docs; of those that pass the gate, n is the words, each between spaces, held which of the rules' words it has and b the places of base phrases; else they are null."""
    first = docs.select(F.monotonically_increasing_id().alias("rid"), "doc_id", F.coalesce("text", F.lit("")).alias("t"))
    # lower() takes letters beyond ASCII too, which no rule names; two of them become ASCII letters, so texts that have these are folded letter by letter
    first = first.withColumn("w", F.expr(f"regexp_extract_all(lower(t), {_q(WORD)}, 0)")).withColumn("held", F.expr(f"array_intersect(w, {_strings(stems())})"))
    folded = f"case when t rlike '[\\u0130\\u212A]' then regexp_extract_all(translate(t, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), {_q(WORD)}, 0) else w end"
    passes = "size(held) > 0" if gated else "size(w) > 0"
    # the words are bound once as `v`
    read = f"case when {passes} then element_at(transform(array({folded}), v -> named_struct('n', concat(' ', array_join(v, ' '), ' '), 'held', held, 'b', {_places()})), 1) end"
    first = first.select("rid", "doc_id", F.size("w").cast("bigint").alias("n_words"), F.expr(read).alias("x"))
    return written(first.select("rid", "doc_id", "n_words", "x.n", "x.held", "x.b"), "license_words")


def detections(scanned: DataFrame, gated: bool = True) -> DataFrame:
    """(rid, start, stop, label, priority, sure, rank) of all matches, places in the folded text; rank: the rule's place in the order."""
    table = "array(" + ", ".join(f"named_struct('rank', {i}, 'words', {_strings(w)}, 'key', {_q(k)}, 'rx', {_q(p)}, 'label', {_q(a)}, 'priority', {r}, 'sure', {s}D)" for i, (a, k, w, p, r, s) in enumerate(rules())) + ")"
    tried = f"filter({table}, r -> arrays_overlap(held, r.words) and contains(n, r.key))" if gated else table
    rows = scanned.filter("n is not null").select("rid", "n", F.explode(F.expr(tried)).alias("r"))
    # pieces and matches alternate; the piece behind the last match has no match
    pairs = "filter(zip_with(split(n, r.rx, -1), regexp_extract_all(n, r.rx, 0), (p, m) -> named_struct('p', length(p), 'm', length(m))), x -> x.m is not null)"
    rows = rows.select("rid", "r", F.posexplode(F.expr(pairs)).alias("i", "x"))
    stop = F.sum(F.col("x.p") + F.col("x.m")).over(Window.partitionBy("rid", "r.rank").orderBy("i").rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumn("stop", stop)
    return rows.select("rid", (F.col("stop") - F.col("x.m")).alias("start"), "stop", "r.label", "r.priority", "r.sure", "r.rank")


def suppressed(found: DataFrame) -> DataFrame:
    """The detections that stand: found without those that lie within, or hold, one of higher precedence that stands."""
    text = Window.partitionBy("rid")
    # sorted like this, what may hold a detection comes before it and what it may hold comes after it; both frames grow from one end, which takes one pass
    ahead = text.orderBy("start", F.col("stop").desc(), F.col("priority").desc(), "rank").rowsBetween(Window.unboundedPreceding, -1)
    behind = text.orderBy(F.col("start").desc(), "stop", "priority", F.col("rank").desc()).rowsBetween(Window.unboundedPreceding, -1)
    rows = found.withColumn("stands", F.lit(False))
    for level in sorted({p for p, _ in KINDS.values()}, reverse=True):
        mine = F.col("priority") == level
        # against those of higher levels that stand: held by one, or holding one; a tie of places may stand on either side
        held = F.max(F.when(F.col("stands"), F.col("stop"))).over(ahead) >= F.col("stop")
        holds = F.min(F.when(F.col("stands"), F.col("stop"))).over(behind) <= F.col("stop")
        rows = rows.withColumn("open", mine & ~F.coalesce(held, F.lit(False)) & ~F.coalesce(holds, F.lit(False)))
        # among those of this level: held by a longer one, or by an earlier rule of the same places
        within = F.max(F.when(F.col("open"), F.col("stop"))).over(ahead) >= F.col("stop")
        rows = rows.withColumn("stands", F.col("stands") | (F.col("open") & ~F.coalesce(within, F.lit(False))))
    return rows.filter("stands").drop("stands", "open")


def detect(docs: DataFrame, gated: bool = True) -> DataFrame:
    """The columns of the query for each row of docs, and `detections`: what stands after suppression. gated: False tries every rule on every text, with the same result."""
    table = scan(docs, gated)
    found = suppressed(detections(table, gated)).groupBy("rid").agg(F.array_sort(F.collect_list(F.struct("start", "stop", "label", "sure"))).alias("detections"), F.max("sure").alias("sure"))
    rows = table.select("rid", "doc_id", "n_words", "b").join(found, "rid", "left")
    base = "array_sort(array_distinct(transform(b, x -> x.label)))"
    some = lambda x: f"coalesce({x}, cast(array() as array<string>))"
    none = rows.schema["detections"].dataType.simpleString()
    return rows.select(
        "doc_id", "n_words", F.expr("cast(coalesce(size(b), 0) as bigint)").alias("n_base"), F.expr("cast(array_min(transform(b, x -> x.i)) as bigint)").alias("first_word"), F.expr("cast(array_max(transform(b, x -> x.i)) as bigint)").alias("last_word"),
        F.expr(f"array_join({some(base)}, ',')").alias("base_labels"), F.expr(f"array_join(array_sort(array_union({some(base)}, {some('transform(detections, x -> x.label)')})), ',')").alias("labels"),
        F.expr("greatest(coalesce(sure, 0D), if(coalesce(size(b), 0) > 0, 0.5D, 0D))").alias("score"), F.expr(f"coalesce(detections, cast(array() as {none}))").alias("detections"),
    )
