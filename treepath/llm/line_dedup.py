"""Operator 1: winnowing over line hashes, DataFrame functions only.

A document is its sequence of non-blank lines. Of every `window` consecutive line hashes the least one (the first of
equal ones) is a fingerprint, so any run of `window` or more lines that occurs twice shares a fingerprint at the same
place in both occurrences. Fingerprints that occur once in the corpus are dropped. The places of each other one are
joined on it, and the match is extended from there: for every split of the `window - 1` further lines into lines before
and lines after, the place is keyed by a 128-bit digest of what it extends over, so places whose matches reach equally
far to both sides meet under one key, the earliest of them is found, and the later ones are deleted. Matches longer than
`window` are covered by the extensions of their several fingerprints. A line is deleted if it lies in a run of `window`
lines that occurs earlier, by (doc_id, line), or if it has `solo` words or more and the line itself occurs earlier.
Judged on the input; blank lines always stay.

A fingerprint or extension that many documents share is only aggregated (min, count) and joined back by a join whose
large side Spark may split; no pairs are made. Text is moved once, for the last join. Work within a text is in
proportion to its lines: arrays are shifted whole, and bound once where a function over them needs them.

Edge cases: a null or empty text has no lines and stays; a null doc_id counts as the least id; rows that repeat both id
and text are one document and get one verdict; empty tables give empty results; other columns pass through, whatever
their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import fresh_name, written

#: Lines in the shortest run that counts as repeated.
WINDOW = 2
#: Words in a line that counts as a run by itself.
SOLO = 50

_LEAST_ID = -(2**63)


def _keys() -> list:
    return [F.coalesce(F.col("doc_id").cast("bigint"), F.lit(_LEAST_ID)), F.xxhash64(F.coalesce("text", F.lit("")))]


def _long_lines(docs: DataFrame, solo: int) -> DataFrame:
    """(id, row, at): places of lines of `solo` words or more that occur earlier, each in an array."""
    lines = "transform(split(text, '\\n', -1), (x, i) -> named_struct('x', x, 'i', i))"
    # so many words have at least one byte each and one between them
    long = f"filter({lines}, s -> length(s.x) >= {2 * solo - 1} and regexp_count(s.x, '[^\\\\x20\\\\x09-\\\\x0D]+') >= {solo})"
    found = docs.select(*(k.alias(n) for k, n in zip(_keys(), ("id", "row"))), F.explode(F.expr(long)).alias("s"))
    found = found.select("id", "row", F.col("s.i").alias("p"), F.expr("unhex(md5(s.x))").alias("d"))
    place = F.struct("id", "row", "p")
    first = found.groupBy("d").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("d", "first")
    return found.join(first, "d").filter(place > F.col("first")).select("id", "row", F.array("p").alias("at"))


def _shifted(column: str, window: int) -> str:
    """SQL: for each run of `window` elements the struct of them, fields '0', '1' ...; whole arrays are sliced, never one for each place."""
    n = f"size({column}) - {window - 1}"
    return f"arrays_zip({', '.join(f'slice({column}, {k + 1}, {n})' for k in range(window))})"


def _fields(window: int, of: str = "z") -> str:
    return ", ".join(f"{of}.`{k}`" for k in range(window))


def line_runs(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(id, row, pick, d, at) of each document with `window` lines or more: for each run of that many lines its least hash and where that is, a digest of the run, and the places of its lines."""
    solid = "filter(transform(split(text, '\\n', -1), (x, i) -> named_struct('x', x, 'i', i)), s -> s.x rlike '[^\\\\x20\\\\x09-\\\\x0D]')"
    table = docs.select(*(k.alias(n) for k, n in zip(_keys(), ("id", "row"))), F.expr(solid).alias("s"))
    table = table.select("id", "row", F.expr("transform(s, a -> a.x)").alias("lines"), F.expr("transform(s, a -> a.i)").alias("at")).filter(F.size("lines") >= window)
    marked = table.withColumn("h", F.transform("lines", lambda x, i: F.struct(F.xxhash64(x).alias("x"), i.alias("p"))))
    least = f"transform({_shifted('h', window)}, z -> array_min(array({_fields(window)})))"
    digest = f"transform({_shifted('lines', window)}, z -> unhex(md5(concat_ws('\\n', {_fields(window)}))))"
    places = f"transform({_shifted('at', window)}, z -> array({_fields(window)}))"
    return marked.select("id", "row", F.expr(least).alias("pick"), F.expr(digest).alias("d"), F.expr(places).alias("at"))


def repeated_lines(docs: DataFrame, window: int = WINDOW, solo: int | None = SOLO) -> DataFrame:
    """(id, row, cut): sorted places, among all lines from 0, of the lines to delete. docs has doc_id, text. solo: None for no runs of one line."""
    table = written(line_runs(docs, window), "line_runs")
    # the place of the least hash never goes back from run to run, so a fingerprint is new where it differs from the last
    new = "zip_with(pick, concat(array(cast(null as struct<x:bigint,p:int>)), slice(pick, 1, size(pick) - 1)), (a, b) -> if(b.p <=> a.p, null, a.x))"
    marks = table.select(F.explode(F.expr(new)).alias("x")).filter("x is not null")
    often = marks.groupBy("x").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("x")
    # one row for each fingerprint and each extension from it: the run from p on, whose fingerprint is x
    runs = table.select("id", "row", F.posexplode(F.arrays_zip("pick", "d", "at")).alias("p", "w"))
    seeds = runs.select("id", "row", "p", F.col("w.pick.x").alias("x"), F.col("w.d").alias("d"), F.col("w.at").alias("at")).join(often, "x", "left_semi")
    place = F.struct("id", "row", "p")
    first = seeds.groupBy("d").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("n")).filter("n > 1").select("d", "first")
    later = seeds.join(first, "d").filter(place > F.col("first")).select("id", "row", "at")
    if solo is not None:
        later = later.unionByName(_long_lines(docs, solo))
    return later.groupBy("id", "row").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("at")))).alias("cut"))


def dedup_lines(docs: DataFrame, window: int = WINDOW, counts: tuple[str, str] | None = None, solo: int | None = SOLO) -> DataFrame:
    """docs with the later repeated runs of lines deleted from text (n_chars kept in step); counts: names of two more columns, the numbers of lines and of deleted lines."""
    found = repeated_lines(docs.select("doc_id", "text"), window, solo)
    names = {n: fresh_name(docs.columns, f"{n}_of_cut") for n in ("id", "row", "cut")}
    found = found.select(*(F.col(k).alias(v) for k, v in names.items()))
    ids, rows = _keys()
    cut = names["cut"]
    joined = docs.withColumns({(a := fresh_name(docs.columns, "left_id")): ids, (b := fresh_name(docs.columns, "left_row")): rows})
    # one short row a document on the right: hashed by partition, so that texts are moved but not sorted
    joined = joined.join(found.hint("shuffle_hash"), (F.col(a) == F.col(names["id"])) & (F.col(b) == F.col(names["row"])), "left")
    # the lines are bound once as `v`, then taken by the places that stay
    stay = f"array_except(sequence(0, size(v) - 1), {cut})"
    kept = f"case when {cut} is null then text else element_at(transform(array(split(text, '\\n', -1)), v -> array_join(transform({stay}, i -> get(v, i)), '\\n')), 1) end"
    if cut_lines := counts:
        n_lines = "length(text) - length(replace(text, '\\n', '')) + 1"
        joined = joined.withColumns({cut_lines[0]: F.expr(f"cast(if(text is null, 0, {n_lines}) as bigint)"), cut_lines[1]: F.expr(f"cast(if({cut} is null, 0, size({cut})) as bigint)")})
    out = joined.withColumns({"text": F.expr(kept)})
    if "n_chars" in docs.columns:
        out = out.withColumns({"n_chars": F.length("text").cast("bigint")})
    return out.select(*docs.columns, *(counts or ()))
