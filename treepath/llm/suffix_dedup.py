"""Operator 8: repeated byte strings by a depth-limited most-significant-digit sort of suffixes.

Only the first LIMIT bytes of a suffix are ordered, and only equality of that depth matters: equal groups are exactly
the repeated windows. No suffix becomes a row; they meet and are sorted in packed blocks:
  1. The first deal: windows go by their least GRAM-byte hash, so equal windows always come together. Consecutive windows
     with one least hash form a run, and only hashes of runs are moved. Groups of one document end here.
  2. The bytes of the runs that are left move to their group, and there the suffixes of all their windows are sorted by
     eight bytes a pass, from the first to the LIMIT-th. After each pass, groups of one document are dropped.
Every verdict comes from compared bytes; hashes only bring windows together. A group with very many different runs is
dealt anew, window by window, so that it is not one task's work. Each map batch settles its own repeats first, by
bytes too, and sends a run once, so a passage that very many documents share reaches a bucket once per batch. Verdicts
go back in packed blocks to the text, which is moved once.

Edge cases: a null or empty text has no bytes; texts shorter than LIMIT keep all; rows without an id neither remove nor
are removed from; rows that share an id are no smaller than one another and keep what they share; an empty table gives
an empty result.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import utf8, written

LIMIT = 50
GRAM = 24
#: Bytes of text handled at once by a map batch, and in one stretch of array arithmetic.
BATCH, STRETCH = 8_000_000, 1_000_000
#: Windows that are sorted at once, as long as no group is larger.
SLICE = 500_000
#: Bytes of text that a bucket stands for: least and most.
BUCKET = (12_000_000, 192_000_000)
#: Different runs of one group that a batch sends on; the rest go straight to the deal by windows.
RUNS = 8
#: Different runs of one group beyond which their windows are dealt by hash.
CROWD = 1000

NO_ID = -(2**63)
_U = np.uint64
_ROLL = np.random.default_rng(50)
_BYTE = [_ROLL.integers(1, 2**63, 256, dtype=np.uint64) for _ in range(2)]
_BASE = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


def _powers(base: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(base, -1, 2**64)
    out = []
    for b in (base, inverse):
        p = np.full(STRETCH + LIMIT + 1, b, dtype=np.uint64)
        p[0] = 1
        out.append(np.multiply.accumulate(p))
    return tuple(out)


_POWERS: dict[int, tuple] = {}


def _prefix(raw: np.ndarray, kind: int) -> tuple[np.ndarray, np.ndarray]:
    """Sums c and inverse powers r so that (c[b] - c[a]) * r[a] depends on the bytes from a to b only."""
    if kind not in _POWERS:
        _POWERS[kind] = _powers(_BASE[kind])
    up, down = _POWERS[kind]
    c = np.zeros(len(raw) + 1, dtype=np.uint64)
    np.cumsum(_BYTE[kind][raw] * up[: len(raw)], out=c[1:])
    return c, down


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> _U(32))
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(29)
    x *= _U(0xA0761D6478BD642F)
    return x ^ (x >> _U(32))


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    step = 1
    while step * 2 <= width:
        x = np.minimum(x[:-step], x[step:])
        step *= 2
    return np.minimum(x[: len(x) - (width - step)], x[width - step :]) if width > step else x


def runs_of(texts: list[bytes], limit: int = LIMIT, gram: int = GRAM):
    """(g, e, d, lo, n): of each run its least hash and a hash of its bytes, text number, first window, number of windows (255 at most)."""
    out = []
    pending, size = [], 0

    def flush():
        raw = np.frombuffer(b"".join(p[2] for p in pending), dtype=np.uint8)
        c, r = _prefix(raw, 0)
        starts = np.cumsum([0] + [len(p[2]) for p in pending])
        ok = np.zeros(len(raw), dtype=bool)
        for a, b in zip(starts[:-1].tolist(), starts[1:].tolist()):
            ok[a : b - limit + 1] = True
        at = len(raw) - gram + 1
        least = _sliding_min(_mix((c[gram:] - c[:at]) * r[:at]), limit - gram + 1)
        ok = ok[: len(least)]
        turn = np.append(True, (least[1:] != least[:-1]) | ~ok[:-1])
        lo = np.flatnonzero(turn & ok)
        ends = np.append(turn[1:], True)
        ends[:-1] |= ~ok[1:]
        hi = np.flatnonzero(ends & ok)
        n = hi - lo + 1
        if n.max(initial=0) > 255:  # periodic text
            parts = -(-n // 255)
            k = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
            lo, hi = np.repeat(lo, parts) + 255 * k, np.repeat(hi, parts)
            n = np.minimum(255, hi - lo + 1)
            hi = lo + n - 1
        which = np.searchsorted(starts, lo, side="right") - 1
        owner = np.array([p[0] for p in pending], dtype=np.int64)[which]
        shift = np.array([p[1] for p in pending], dtype=np.int64)[which] - starts[which]
        out.append((least[lo], _mix((c[hi + limit] - c[lo]) * r[lo]), owner, lo + shift, n))
        pending.clear()

    for d, t in enumerate(texts):
        for at in range(0, len(t) - limit + 1, STRETCH // 2):
            part = t[at : at + STRETCH // 2 + limit - 1]
            if size + len(part) > STRETCH and pending:
                flush()
                size = 0
            pending.append((d, at, part))
            size += len(part)
    if pending:
        flush()
    if not out:
        return tuple(np.zeros(0, dtype=t) for t in (np.uint64, np.uint64, np.int64, np.int64, np.int64))
    return tuple(np.concatenate(x) for x in zip(*out))


def _long_hash(x: np.ndarray, seed) -> np.ndarray:
    """XXH64 of 8-byte numbers."""
    p1, p2, p3, p4, p5 = (_U(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda v, k: (v << _U(k)) | (v >> _U(64 - k))
    h = np.asarray(seed, dtype=np.uint64) + p5 + _U(8)
    h = h ^ (turn(x.astype(np.int64).view(np.uint64) * p2, 31) * p1)
    h = turn(h, 27) * p1 + p4
    h ^= h >> _U(33)
    h *= p2
    h ^= h >> _U(29)
    h *= p3
    return h ^ (h >> _U(32))


def _home(ids: np.ndarray, tags: np.ndarray, buckets: int) -> np.ndarray:
    """As pmod(xxhash64(id, tag), buckets) in SQL."""
    return np.mod(_long_hash(tags, _long_hash(ids, np.full(len(ids), 42, dtype=np.uint64))).view(np.int64), buckets)


def _low(x: np.ndarray, size: int) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :size]).tobytes()


def _wide(raw: bytes, n: int, size: int) -> np.ndarray:
    out = np.zeros((n, 8), dtype=np.uint8)
    out[:, :size] = np.frombuffer(raw, np.uint8).reshape(n, size)
    return out.reshape(-1).view("<u8")


def _block(keys: list[tuple[np.ndarray, int]], d: np.ndarray, ids: np.ndarray, tags: np.ndarray, lo: np.ndarray, n: np.ndarray, flag: np.ndarray) -> bytes:
    """keys: numbers and the bytes kept of them. Rows go by document, so that all but the keys is small when deflated."""
    own, at = np.unique(d, return_inverse=True)
    meta = b"".join((np.diff(ids[own], prepend=0).astype("<i8").tobytes(), tags[own].astype("<u4").tobytes(), np.diff(at, prepend=0).astype("<u4").tobytes(), lo.astype("<u4").tobytes(), n.astype("u1").tobytes(), flag.astype("u1").tobytes()))
    return len(d).to_bytes(4, "little") + len(own).to_bytes(4, "little") + b"".join(_low(k, s) for k, s in keys) + zlib.compress(meta, 1)


def _unblock(raw: bytes, sizes: tuple[int, ...]):
    """(keys..., id, tag, lo, n, flag) of the rows."""
    rows, docs = int.from_bytes(raw[:4], "little"), int.from_bytes(raw[4:8], "little")
    at, keys = 8, []
    for s in sizes:
        keys.append(_wide(raw[at : at + rows * s], rows, s))
        at += rows * s
    meta, at, got = zlib.decompress(raw[at:]), 0, []
    for count, kind in ((docs, "<i8"), (docs, "<u4"), (rows, "<u4"), (rows, "<u4"), (rows, "u1"), (rows, "u1")):
        size = count * np.dtype(kind).itemsize
        got.append(np.frombuffer(meta[at : at + size], kind))
        at += size
    ids, tags, own = np.cumsum(got[0]), got[1].astype(np.int64), np.cumsum(got[2].astype(np.int64))
    return (*keys, ids[own], tags[own], got[3].astype(np.int64), got[4].astype(np.int64), got[5].astype(np.int64))


def _deal(bucket: np.ndarray, make):
    """(bucket, make(rows of that bucket)) for each bucket."""
    order = np.argsort(bucket, kind="stable")
    edges = np.flatnonzero(np.append(True, bucket[order][1:] != bucket[order][:-1])) if len(order) else []
    for a, b in zip(edges, [*edges[1:], len(order)]):
        rows = order[a:b]
        yield int(bucket[rows[0]]), make(rows)


COVERED, OPEN, CROWDED = 1, 2, 3
#: What a packed row holds: keys of runs, bytes of runs, or verdicts that are settled.
KEYS, BYTES, SETTLED = 0, 1, 2


def _verdicts(ids, tags, lo, n, kind, buckets: int):
    """Packed verdicts by the documents' home buckets."""
    home = _home(ids, tags, buckets)

    def make(rows):
        rows = rows[np.lexsort((lo[rows], tags[rows], ids[rows]))]
        both = np.stack([ids[rows], tags[rows]], axis=1)
        new = np.append(True, (both[1:] != both[:-1]).any(axis=1))
        d = np.cumsum(new) - 1
        first = np.flatnonzero(new)
        return _block([], d, ids[rows][first], tags[rows][first], lo[rows], n[rows], kind[rows])

    yield from _deal(home, make)


def _frame(pairs) -> pd.DataFrame:
    pairs = list(pairs)
    return pd.DataFrame({"bucket": np.array([p[0] for p in pairs], dtype=np.int64), "block": pd.Series([p[1] for p in pairs], dtype=object)})


def _sent(rows: list[tuple[int, int, bytes]]) -> pd.DataFrame:
    return pd.DataFrame({"bucket": np.array([r[0] for r in rows], dtype=np.int64), "form": np.array([r[1] for r in rows], dtype=np.int32), "block": pd.Series([r[2] for r in rows], dtype=object)})


def _apart(frame: pd.DataFrame) -> tuple[pd.DataFrame, pd.DataFrame]:
    """Rows to reduce, and verdicts that a map batch has already given: these pass through."""
    return frame[frame["form"] != SETTLED], frame.loc[frame["form"] == SETTLED, ["bucket", "block"]]


def _spread(lo: np.ndarray, n: np.ndarray) -> np.ndarray:
    """lo, lo + 1 ... lo + n - 1 for each pair."""
    return np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)


def _equal_bytes(raw: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether `size` bytes from a and from b are the same, for each pair."""
    out = np.zeros(len(a), dtype=bool)
    part = np.cumsum(size) // STRETCH
    edges = np.flatnonzero(np.append(True, part[1:] != part[:-1])).tolist() if len(a) else []
    for x, y in zip(edges, [*edges[1:], len(a)]):
        same = raw[_spread(a[x:y], size[x:y])] == raw[_spread(b[x:y], size[x:y])]
        out[x:y] = np.logical_and.reduceat(same, np.cumsum(size[x:y]) - size[x:y])
    return out


def _settle_batch(key: np.ndarray, d: np.ndarray, raw: np.ndarray, at: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Which runs have an equal run in an earlier document of the batch, by key and then by bytes; d is in ascending order of documents."""
    order = np.argsort(key, kind="stable")
    k = key[order]
    start = np.maximum.accumulate(np.where(np.append(True, k[1:] != k[:-1]), np.arange(len(k)), 0)) if len(k) else np.zeros(0, int)
    least = order[start]
    met = (d[order] > d[least]) & (size[order] == size[least])
    rows, least = order[met], least[met]
    out = np.zeros(len(key), dtype=bool)
    out[rows] = _equal_bytes(raw, at[rows], at[least], size[rows])
    return out


def _digits(raw: np.ndarray, width: int = 8) -> np.ndarray:
    """At each byte, it and those that follow as one big-endian number."""
    padded = np.concatenate((raw, np.zeros(2 * width, dtype=np.uint8)))
    out = np.zeros(len(raw) + width, dtype=np.uint64)
    for k in range(width):
        part = padded[k : k + (len(padded) - k) // width * width].view(">u8")
        out[k::width] = part[: len(out[k::width])]
    return out


def repeated(raw: np.ndarray, p: np.ndarray, ids: np.ndarray, limit: int = LIMIT, width: int = 8) -> np.ndarray:
    """Which of the windows raw[p : p + limit] a document with a smaller id has too: passes over digits of `width` bytes, the first bytes first."""
    digit = _digits(raw, width)
    live, group = np.arange(len(p)), np.zeros(len(p), dtype=np.int64)
    for k in range(0, limit, width):
        if not len(live):
            break
        w = digit[p[live] + k] >> _U(8 * max(0, k + width - limit))
        first = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        mixed = np.minimum.reduceat(w, first) != np.maximum.reduceat(w, first)
        if len(first) == 1:
            order = np.argsort(w)
            live, w = live[order], w[order]
        elif mixed.any():
            rows = np.flatnonzero(mixed[group])
            order = rows[np.lexsort((w[rows], group[rows]))]
            live[rows], w[rows] = live[order], w[order]
        new = np.append(True, (w[1:] != w[:-1]) | (group[1:] != group[:-1]))
        first = np.flatnonzero(new)
        own = ids[live]
        several = np.minimum.reduceat(own, first) != np.maximum.reduceat(own, first)
        stay = several[np.cumsum(new) - 1]
        live = live[stay]
        group = np.cumsum(new[stay]) - 1
    out = np.zeros(len(p), dtype=bool)
    if len(live):
        own = ids[live]
        least = np.minimum.reduceat(own, np.flatnonzero(np.append(True, group[1:] != group[:-1])))
        out[live] = own > least[group]
    return out


def _units(batches):
    """(ids, tags, texts) in stretches of about BATCH bytes, by id."""
    for b in batches:
        ids, tags, texts = b.column("id").to_numpy(), b.column("tag").to_numpy(), utf8(b.column("text"))
        order = np.lexsort((tags, ids)).tolist()
        at = 0
        while at < len(order):
            take, size = at, 0
            while take < len(order) and (size < BATCH or take == at):
                size += len(texts[order[take]])
                take += 1
            rows = order[at:take]
            yield ids[rows], tags[rows], [texts[i] for i in rows]
            at = take


def _ranks(ids: np.ndarray) -> np.ndarray:
    """Equal ids are one rank."""
    return np.unique(ids, return_inverse=True)[1]


def _map_runs(buckets: int):
    def run(batches):
        for ids, tags, texts in _units(batches):
            rank = _ranks(ids)
            g, e, d, lo, n = runs_of(texts)
            raw = np.frombuffer(b"".join(texts), np.uint8)
            begin = np.cumsum([0, *map(len, texts)])
            covered = _settle_batch(_mix(g ^ (e * _U(0x9E3779B97F4A7C15))), rank[d], raw, begin[d] + lo, n + LIMIT - 1)
            left = np.flatnonzero(~covered)
            order = left[np.argsort(g[left], kind="stable")]
            gs, ds = g[order], rank[d[order]]
            new = np.append(True, gs[1:] != gs[:-1]) if len(gs) else np.zeros(0, bool)
            start = np.maximum.accumulate(np.where(new, np.arange(len(gs)), 0)) if len(gs) else np.zeros(0, int)
            group = np.cumsum(new) - 1
            many = np.bincount(group, weights=ds != ds[start])[group] > 0 if len(gs) else np.zeros(0, bool)
            crowd = np.bincount(group)[group] > RUNS if len(gs) else np.zeros(0, bool)
            known = np.zeros(len(g), dtype=bool)
            known[order[many & crowd]] = True
            straight = np.zeros(len(g), dtype=bool)
            straight[order[many & crowd & (np.arange(len(gs)) - start >= RUNS)]] = True
            sent = ~covered & ~straight
            out = []
            rows = np.flatnonzero(sent)
            to = (g[rows] % _U(buckets)).astype(np.int64)
            high = g // _U(buckets)

            def make(r):
                r = rows[r]
                return _block([(high[r], 5), (e[r], 5)], d[r], ids, tags, lo[r], n[r], known[r])

            out += [(b, KEYS, x) for b, x in _deal(to, make)]
            rest = np.flatnonzero(~sent)
            kind = np.where(covered[rest], COVERED, CROWDED)
            out += [(b, SETTLED, x) for b, x in _verdicts(ids[d[rest]], tags[d[rest]], lo[rest], n[rest], kind, buckets)]
            yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out], pa.int64()), pa.array([o[1] for o in out], pa.int32()), pa.array([o[2] for o in out], pa.binary())], ["bucket", "form", "block"])

    return run


def _joined(blocks, sizes):
    got = [_unblock(x, sizes) for x in blocks]
    return [np.concatenate(c) for c in zip(*got)]


def _reduce_runs(buckets: int):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame, done = _apart(frame)
        if not len(frame):
            return done
        g, e, ids, tags, lo, n, known = _joined(frame["block"], (5, 5))
        order = np.lexsort((ids, e, g))
        g, e, ids, tags, lo, n, known = (x[order] for x in (g, e, ids, tags, lo, n, known))
        new_g = np.append(True, g[1:] != g[:-1])
        new_e = new_g | np.append(True, e[1:] != e[:-1])
        group = np.cumsum(new_g) - 1
        starts = np.flatnonzero(new_g)
        several = np.minimum.reduceat(ids, starts) != np.maximum.reduceat(ids, starts)
        crowded = (np.maximum.reduceat(known, starts) > 0) | (np.add.reduceat(new_e.astype(int), starts) > CROWD)
        rows = np.flatnonzero((several | crowded)[group])
        kind = np.where(crowded[group], CROWDED, OPEN)[rows]
        return pd.concat([done, _frame(_verdicts(ids[rows], tags[rows], lo[rows], n[rows], kind, buckets))])

    return run


def _by_doc(verdicts: pd.DataFrame) -> dict:
    """(id, tag) to its verdict rows (lo, n, kind)."""
    if not len(verdicts):
        return {}
    ids, tags, lo, n, kind = _joined(verdicts["block"], ())
    order = np.lexsort((lo, tags, ids))
    ids, tags, lo, n, kind = (x[order] for x in (ids, tags, lo, n, kind))
    edges = np.flatnonzero(np.append(True, (ids[1:] != ids[:-1]) | (tags[1:] != tags[:-1])))
    return {(int(ids[a]), int(tags[a])): (lo[a:b], n[a:b], kind[a:b]) for a, b in zip(edges, [*edges[1:], len(ids)])}


def _stretches(raw: np.ndarray, starts: np.ndarray, reach: int):
    """(part of raw, where it begins, which starts lie in it); starts ascend, a part holds `reach` bytes from each."""
    for a in range(0, len(raw), STRETCH // 2):
        i, j = np.searchsorted(starts, (a, a + STRETCH // 2))
        if j > i:
            yield raw[a : a + STRETCH // 2 + reach], a, slice(i, j)


def _window_hashes(raw: np.ndarray, p: np.ndarray, limit: int) -> np.ndarray:
    """A hash of each of the windows that start at p (ascending)."""
    out = np.zeros(len(p), dtype=np.uint64)
    for part, a, rows in _stretches(raw, p, limit):
        c, r = _prefix(part, 1)
        q = p[rows] - a
        out[rows] = _mix((c[q + limit] - c[q]) * r[q])
    return out


def _least_hash(raw: np.ndarray, lo: np.ndarray, limit: int, gram: int) -> np.ndarray:
    """The least gram hash of the windows that start at lo (ascending)."""
    out = np.zeros(len(lo), dtype=np.uint64)
    for part, a, rows in _stretches(raw, lo, limit):
        c, r = _prefix(part, 0)
        q = (lo[rows] - a)[:, None] + np.arange(limit - gram + 1)
        out[rows] = _mix((c[q + gram] - c[q]) * r[q]).min(axis=1)
    return out


def _windows(buckets: int, limit: int = LIMIT, gram: int = GRAM):
    def run(texts: pd.DataFrame, verdicts: pd.DataFrame) -> pd.DataFrame:
        of, crowds, opens, held, size = _by_doc(verdicts), [], [], [], 0
        texts = texts.drop_duplicates(["id", "tag"]).sort_values(["id", "tag"], kind="stable")
        ids, tags = texts["id"].to_numpy(dtype=np.int64), texts["tag"].to_numpy(dtype=np.int64)
        for d, (i, t, text) in enumerate(zip(ids.tolist(), tags.tolist(), texts["text"])):
            lo, n, kind = of.get((i, t), (None, None, None))
            if lo is None or (kind == COVERED).all():
                continue
            raw = np.frombuffer(text, np.uint8)
            if len(at := lo[kind == OPEN]):
                opens.append((_least_hash(raw, at, limit, gram), np.full(len(at), d), at, n[kind == OPEN], at + size))
            if len(at := lo[kind == CROWDED]):
                p = np.unique(_spread(at, n[kind == CROWDED]))
                crowds.append((_window_hashes(raw, p, limit), np.full(len(p), d), p, np.ones(len(p), dtype=np.int64), p + size))
            held.append(text)
            size += len(text)
        raw, out = np.frombuffer(b"".join(held), np.uint8), []

        def sent(g, d, lo, n, at):
            def runs(r):
                head = _block([], d[r], ids, tags, lo[r], n[r], (g[r] // _U(buckets)) & _U(255))
                return len(head).to_bytes(4, "little") + head + zlib.compress(raw[_spread(at[r], n[r] + limit - 1)].tobytes(), 1)

            return [(b, BYTES, x) for b, x in _deal((g % _U(buckets)).astype(np.int64), runs)]

        if opens:
            out += sent(*(np.concatenate(x) for x in zip(*opens)))
        if crowds:
            h, d, p, one, at = (np.concatenate(x) for x in zip(*crowds))
            covered = _settle_batch(h, _ranks(ids)[d], raw, at, one * limit)
            out += sent(*(x[~covered] for x in (h, d, p, one, at)))
            rest = np.flatnonzero(covered)
            out += [(b, SETTLED, x) for b, x in _verdicts(ids[d[rest]], tags[d[rest]], p[rest], one[rest], one[rest] * COVERED, buckets)]
        return _sent(out)

    return run


def _covered_runs(lo: np.ndarray, n: np.ndarray, covered: np.ndarray):
    """(run, first window, number of windows) of the maximal stretches of covered windows within the runs."""
    which = np.repeat(np.arange(len(n)), n)
    inner = which[1:] == which[:-1]
    first = np.flatnonzero(covered & np.append(True, ~(inner & covered[:-1])))
    last = np.flatnonzero(covered & np.append(~(inner & covered[1:]), True))
    return which[first], _spread(lo, n)[first], last - first + 1


def _reduce_windows(buckets: int, limit: int = LIMIT):
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame, done = _apart(frame)
        if not len(frame):
            return done
        blocks = frame["block"].tolist()
        sizes = [int.from_bytes(x[:4], "little") for x in blocks]
        ids, tags, lo, n, part = _joined([x[4 : 4 + s] for x, s in zip(blocks, sizes)], ())
        raw = np.frombuffer(b"".join([zlib.decompress(x[4 + s :]) for x, s in zip(blocks, sizes)]), np.uint8)
        at = np.cumsum(n + limit - 1) - (n + limit - 1)
        # equal windows have one part; parts are sorted some at a time
        turn = np.cumsum(np.bincount(part, weights=n, minlength=256)).astype(np.int64)[part] // SLICE
        found = []
        for k in np.unique(turn).tolist():
            rows = np.flatnonzero(turn == k)
            few, wide = n[rows], n[rows] + limit - 1
            here = repeated(raw[_spread(at[rows], wide)], _spread(np.cumsum(wide) - wide, few), np.repeat(ids[rows], few), limit)
            which, first, count = _covered_runs(lo[rows], few, here)
            found.append((rows[which], first, count))
        rows, first, count = (np.concatenate(x) for x in zip(*found))
        return pd.concat([done, _frame(_verdicts(ids[rows], tags[rows], first, count, np.full(len(rows), COVERED), buckets))])

    return run


def covered_spans(lo: np.ndarray, n: np.ndarray, size: int, limit: int = LIMIT) -> list[tuple[int, int]]:
    """Maximal runs of bytes under windows that start at lo .. lo + n - 1."""
    edge = np.zeros(size + 1, dtype=np.int32)
    np.add.at(edge, lo, 1)
    np.add.at(edge, lo + n - 1 + limit, -1)
    on = np.concatenate(([0], (np.cumsum(edge[:size]) > 0).astype(np.int8), [0]))
    turn = np.flatnonzero(np.diff(on))
    return list(zip(turn[::2].tolist(), turn[1::2].tolist()))


def _remove(with_text: bool):
    def run(texts: pd.DataFrame, verdicts: pd.DataFrame) -> pd.DataFrame:
        of, rows = _by_doc(verdicts), []
        for i, t, text in zip(texts["id"].tolist(), texts["tag"].tolist(), texts["text"]):
            got, spans = of.get((i, t)), []
            if got is not None and i != NO_ID:
                lo, n, kind = got
                spans = covered_spans(lo[kind == COVERED], n[kind == COVERED], len(text))
            kept, at = [], 0
            for a, b in spans:
                kept.append(text[at:a])
                at = b
            kept = b"".join([*kept, text[at:]])
            rows.append((i, len(text), len(text) - len(kept), len(spans), hashlib.sha256(kept).hexdigest(), *([kept] if with_text else [])))
        return pd.DataFrame(rows, columns=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_text else [])])

    return run


def remove_repeats(docs: DataFrame, with_text: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) for each row of docs (and kept: the remaining bytes)."""
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    share = min(BUCKET[1], max(BUCKET[0], total // 2000))
    buckets = max(1, -(-total // share))
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    texts = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("id"), F.crc32(raw).alias("tag"), raw.alias("text"))
    block = "bucket bigint, block binary"
    flagged = "bucket bigint, form int, block binary"
    runs = texts.filter((F.col("id") != NO_ID) & (F.octet_length("text") >= LIMIT)).mapInArrow(_map_runs(buckets), flagged)
    first = written(runs.groupBy("bucket").applyInPandas(_reduce_runs(buckets), block), "verdicts")

    # both uses of `dealt` are one exchange: text moves once
    dealt = texts.withColumn("bucket", F.pmod(F.xxhash64("id", "tag"), F.lit(buckets))).groupBy("bucket")
    windows = dealt.cogroup(first.groupBy("bucket")).applyInPandas(_windows(buckets), flagged)
    second = windows.groupBy("bucket").applyInPandas(_reduce_windows(buckets), block)
    every = first.unionByName(second)
    schema = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept binary" * with_text
    out = dealt.cogroup(every.groupBy("bucket")).applyInPandas(_remove(with_text), schema)
    return out.withColumn("doc_id", F.nullif("doc_id", F.lit(NO_ID)))
