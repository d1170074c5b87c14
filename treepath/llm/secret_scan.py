"""Operator 5: secret scans with ownership frequency, DataFrame functions only.

Base kinds (assign, access, hex) are found by regular expressions; their spans always stand. Further kinds (key blocks,
service tokens, web tokens, credentials in addresses) are candidates. Over the corpus each candidate value is counted by
distinct repositories and owners: a value that several owners have is a copied example, a value of one owner that does
not look like a placeholder is live. Live candidates of the further kinds become spans too. Values are aggregated by
hash, twice (by repository, then over repositories), so a value that everybody has is never gathered in one place.

Edge cases: a null or empty text has no spans; a null repository is a repository of its own; repeated rows are scanned
row by row and count as one repository; empty tables give empty results; positions are code points.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import written

#: kind, pattern, group of the secret itself, least length of that group, test that a text must pass to be searched. Base kinds first, in the order of their listing.
ASSIGN = r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
BASE = (
    ("assign", ASSIGN, 2, 6, r"[:=]"),
    ("access", r"AKIA[A-Z0-9]+", 0, 20, r"AKIA"),
    ("hex", r"[0-9a-f]{24,}+", 0, 24, r"[0-9a-f]{24}"),
)
FURTHER = (
    ("keyblock", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----", 0, 1, r"-----BEGIN "),
    ("service", r"(?:gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|AIza[0-9A-Za-z_-]{35}|sk_live_[0-9A-Za-z]{16,})", 0, 10, r"gh[pousr]_|xox[abprs]-|AIza|sk_live_"),
    ("webtoken", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 20, r"eyJ"),
    ("address", r"[a-z][a-z0-9+.-]{1,20}://[^\s:/@]{1,80}:([^\s:/@]{3,80})@", 1, 3, r"://"),
)
KINDS = BASE + FURTHER
PLACEHOLDER = r"(?i)example|changeme|placeholder|dummy|sample|your|test|xxxx|\*\*\*\*|^(.)\1*$"
#: A value of so many owners or more is a copied example.
COPIED = 2

_MATCH = "array<struct<p:int,m:int,v:string>>"


def _q(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _matches(column: str, kind: int) -> str:
    """SQL: the matches of one kind in a text column, each with the length of the piece before it, its own length and its value. Pieces and matches alternate, so sums of lengths give the places."""
    name, pattern, group, _, gate = KINDS[kind]
    p = _q(pattern)
    gates = f"{column} rlike {_q(gate)}"
    gates += f" and {column} rlike {p}" if name in ("assign", "address") else ""
    whole = f"regexp_extract_all({column}, {p}, 0)"
    pairs = f"transform({whole}, w -> named_struct('w', w, 'v', w))" if group == 0 else f"zip_with({whole}, regexp_extract_all({column}, {p}, {group}), (w, v) -> named_struct('w', w, 'v', v))"
    # the piece behind the last match has no match
    zipped = f"filter(zip_with(split({column}, {p}, -1), {pairs}, (p, m) -> named_struct('p', length(p), 'm', length(m.w), 'v', m.v)), x -> x.m is not null)"
    return f"case when {gates} then {zipped} else cast(array() as {_MATCH}) end"


def scan(docs: DataFrame, repository: str | None = "source") -> DataFrame:
    """(rid, doc_id, repo, k0, k1 ...): a row for each row of docs, numbered by rid, with the matches of each kind; written, so that the numbers hold."""
    repo = F.col(repository).cast("string") if repository else F.lit(None).cast("string")
    found = docs.select("doc_id", repo.alias("repo"), F.coalesce("text", F.lit("")).alias("t"))
    found = found.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "repo", *(F.expr(_matches("t", k)).alias(f"k{k}") for k in range(len(KINDS))))
    return written(found, "secret_matches")


_ANY = " or ".join(f"size(k{k}) > 0" for k in range(len(KINDS)))


def spans(scanned: DataFrame) -> DataFrame:
    """(rid, repo, kind, start, stop, value): a row for each candidate. Places are running sums over the matches of a text and kind, so long texts take time in proportion."""
    each = "concat(" + ", ".join(f"transform(k{k}, (x, i) -> named_struct('kind', {k}, 'i', i, 'p', x.p, 'm', x.m, 'v', x.v))" for k in range(len(KINDS))) + ")"
    rows = scanned.filter(_ANY).select("rid", "repo", F.explode(F.expr(each)).alias("x")).select("rid", "repo", "x.*")
    stop = F.sum(F.col("p") + F.col("m")).over(Window.partitionBy("rid", "kind").orderBy("i").rowsBetween(Window.unboundedPreceding, 0))
    least = F.element_at(F.lit([k[3] for k in KINDS]), F.col("kind") + 1)
    placed = rows.withColumn("stop", stop).filter(F.length("v") >= least)
    return placed.select("rid", "repo", "kind", (F.col("stop") - F.col("m")).alias("start"), "stop", F.col("v").alias("value"))


def ownership(candidates: DataFrame) -> DataFrame:
    """(h, n_repos, n_owners) of each candidate value; candidates: h, repo. An owner is what stands before the first slash of a repository."""
    by_repo = candidates.groupBy("h", "repo").agg(F.count(F.lit(1)).alias("uses"))
    owner = F.coalesce(F.substring_index("repo", "/", 1), F.lit(""))
    by_owner = by_repo.groupBy("h", owner.alias("owner")).agg(F.count(F.lit(1)).alias("repos"))
    return by_owner.groupBy("h").agg(F.sum("repos").alias("n_repos"), F.count(F.lit(1)).alias("n_owners"))


def secrets(docs: DataFrame, repository: str | None = "source", copied: int = COPIED) -> DataFrame:
    """A row for each row of docs: doc_id, counts and digest of base spans, all spans, n_live, n_copied."""
    table, n = scan(docs, repository), len(BASE)
    marked = spans(table).select("rid", "repo", "kind", "start", "stop", F.unhex(F.md5("value")).alias("h"), F.col("value").rlike(PLACEHOLDER).alias("mock"))
    owned = ownership(marked.select("h", "repo"))
    live = (F.col("n_owners") < copied) & ~F.col("mock")
    span = F.struct("start", "kind", "stop")
    judged = marked.join(owned, "h").groupBy("rid").agg(
        *(F.count(F.when(F.col("kind") == k, 1)).alias(f"c{k}") for k in range(n)), F.collect_list(F.when(F.col("kind") < n, span)).alias("base"), F.collect_list(F.when((F.col("kind") < n) | live, span)).alias("kept"),
        F.count(F.when(live, 1)).alias("n_live"), F.count(F.when(F.col("n_owners") >= copied, 1)).alias("n_copied"),
    )
    line = lambda a: f"coalesce(array_join(transform(array_sort({a}), s -> concat_ws(':', element_at(array({', '.join(repr(k[0]) for k in KINDS)}), s.kind + 1), s.start, s.stop)), ','), '')"
    with_any = table.filter(_ANY).select("rid", "doc_id").join(judged, "rid", "left")
    counts = [F.coalesce(f"c{k}", F.lit(0).cast("bigint")).alias(f"n_{KINDS[k][0]}") for k in range(n)]
    found = with_any.select("doc_id", *counts, F.sha2(F.expr(line("base")), 256).alias("base_sha256"), F.expr(line("kept")).alias("spans"), *(F.coalesce(c, F.lit(0).cast("bigint")).alias(c) for c in ("n_live", "n_copied")))
    none = table.filter(f"not ({_ANY})").select("doc_id", *(F.lit(0).cast("bigint").alias(f"n_{k[0]}") for k in BASE), F.sha2(F.lit(""), 256).alias("base_sha256"), F.lit("").alias("spans"), *(F.lit(0).cast("bigint").alias(c) for c in ("n_live", "n_copied")))
    return found.unionByName(none)
