"""Operator 9: line-first cleaning.

Every line is judged first (symbol noise, shouting, navigation bars, boilerplate, loose fragments, word repetition);
failing lines are removed, and a document that loses too much of its text is rejected. Document-level base measures
(words, symbols, repeated lines, repeated eight-word windows) come from the same pass. No shuffle, no join.

Edge cases: a null or empty text has no words, so the base rule rejects it; repeated rows are judged row by row;
other columns are passed through untouched by `clean`.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import utf8

SYMBOLS = b"#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
#: Share of a text's bytes that must survive the line rules.
MIN_KEPT = 0.5
BOILERPLATE = (b"cookie policy", b"privacy policy", b"enable javascript", b"terms of use", b"terms of service", b"all rights reserved", b"lorem ipsum", b"click here", b"sign up for", b"subscribe to our", b"skip to content", b"share this")
SENTENCE_ENDS = (b".", b"!", b"?", b'"', b"'", b":", b";", b",", b")", b"\xe2\x80\xa6", b"\xe2\x80\x9d", b"\xe3\x80\x82")

_SCRAMBLE = np.random.default_rng(9).integers(1, 2**63, size=WINDOW, dtype=np.uint64) | np.uint64(1)


def repeated_words(words: list[bytes], width: int = WINDOW) -> int:
    """How many words lie in a window of `width` words that occurs twice or more."""
    n = len(words)
    if n <= width:
        return 0
    index: dict[bytes, int] = {}
    ids = np.array([index.setdefault(w, len(index)) for w in words], dtype=np.uint64)
    if len(index) == n:
        return 0
    ids = (ids + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    ids ^= ids >> np.uint64(29)
    spans = n - width + 1
    keys = np.zeros(spans, dtype=np.uint64)
    for j in range(width):
        keys += ids[j : j + spans] * _SCRAMBLE[j]
    order = np.sort(keys)
    twice = order[1:][order[1:] == order[:-1]]
    if not len(twice):
        return 0
    at = np.flatnonzero(np.isin(keys, twice)).tolist()
    windows = [tuple(words[i : i + width]) for i in at]
    seen = Counter(windows)
    edge = np.zeros(n + 1, dtype=np.int64)
    for i, w in zip(at, windows):
        if seen[w] > 1:
            edge[i] += 1
            edge[i + width] -= 1
    return int(np.count_nonzero(np.cumsum(edge[:n])))


def line_fails(line: bytes) -> bool:
    """The rules on one line; blank lines never fail."""
    words = line.split()
    n = len(words)
    if not n:
        return False
    symbols = len(line) - len(line.translate(None, SYMBOLS))
    if n >= 3 and symbols >= 0.5 * n:
        return True
    if line.count(b"|") >= 3 and line.count(b"|") >= 0.3 * n:
        return True
    if n >= 3 and line.count(b"!!") >= 0.5 * n:
        return True
    if n >= 10 and len(set(words)) < 0.3 * n:
        return True
    if n <= 3 and not line.rstrip().endswith(SENTENCE_ENDS):
        return True
    if n <= 40:
        low = line.lower()
        return any(p in low for p in BOILERPLATE)
    return False


def measure(text: str | None, raw: bytes) -> tuple:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, cleaned bytes)."""
    words = raw.split()
    n = len(words)
    word_chars = len(text or "") - (len(raw) - sum(map(len, words)))
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    lines = raw.split(b"\n")
    seen, dup, good, total, left = set(), 0, [], 0, 0
    for line in lines:
        if line.strip():
            if line in seen:
                dup += 1
            else:
                seen.add(line)
        total += len(line)
        if not line_fails(line):
            good.append(line)
            left += len(line)
    repeat = repeated_words(words)
    failed = n < MIN_WORDS or 100 * repeat > MAX_REPEAT_PERCENT * n
    kept = not failed and left >= MIN_KEPT * total
    return n, word_chars, symbols, dup, repeat, failed, kept, (raw if len(good) == len(lines) else b"\n".join(good))


def judge(docs: DataFrame) -> DataFrame:
    """One verdict row for each row of docs (doc_id, text)."""
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    types = [pa.int64()] * 5 + [pa.bool_()] * 2

    def run(batches):
        for b in batches:
            texts = b.column("text")
            rows = [measure(t, r)[:7] for t, r in zip(texts.to_pylist(), utf8(texts))]
            columns = [pa.array([r[i] for r in rows], t) for i, t in enumerate(types)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *columns], ["doc_id", *names])

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, " + ", ".join(f"{n} {'bigint' if i < 5 else 'boolean'}" for i, n in enumerate(names))
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def clean(docs: DataFrame) -> DataFrame:
    """Documents that pass, failing lines removed; the columns of docs, n_chars kept in step with text."""
    at = docs.columns.index("text")

    def run(batches):
        for b in batches:
            texts = b.column(at)
            found = [measure(t, r)[6:] for t, r in zip(texts.to_pylist(), utf8(texts))]
            cleaned = pa.array([raw for _, raw in found], pa.binary()).cast(texts.type)
            columns = [cleaned if i == at else c for i, c in enumerate(b.columns)]
            yield pa.RecordBatch.from_arrays(columns, schema=b.schema).filter(pa.array([kept for kept, _ in found], pa.bool_()))

    out = docs.mapInArrow(run, docs.schema)
    return out.withColumns({"n_chars": F.length("text").cast("bigint")}) if "n_chars" in docs.columns else out
