"""Each operator against a brute-force version on a whole small table, and on awkward rows."""

import hashlib

import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from conftest import SF, duck, same_rows

from treepath.llm import classifier, decontam, license_scan, line_dedup, packing, quality_rules, queries, secret_scan, simhash, store, suffix_dedup, wordpiece

D = SF["0.001"]
ODD = [
    (1, None, "s", 1), (None, "no id at all here", None, None), (3, "", "s", 0), (4, "same text\nsecond line\nthird", "s", 3), (4, "same text\nsecond line\nthird", "s", 3), (5, "same text\nsecond line\nthird", "t", 3),
    (6, "x" * 200_000, "s", 1), (7, "Größe " * 3000, None, 1), (8, "\n\n \n", "s", 1), (9, "password = hunter22 \U0001f600 password=abc token=abcdef1", "s", 1), (10, "MIT License, Apache License cc-by GNU General Public Licenseİ", "s", 1), (11, "a " * 5000 + "\r\n\t\x0b\x0c", "s", 1),
]


@pytest.fixture(scope="module")
def texts(spark):
    return [(r["doc_id"], r["text"], r["source"]) for r in spark.read.parquet(f"{D}/documents.parquet").collect()]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id bigint, text string, source string, n_hit int")


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_sql(spark, name):
    for d in (SF["0.001"], SF["0.01"]):
        same_rows(queries.queries()[name](spark, d), duck(d), queries.oracle_sql()[name])


def test_simhash(spark, texts):
    got = rows(queries.op4_simhash(spark, D))
    fp = {}
    for i, t, _ in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t))
        sh = [" ".join(w[j : j + 3]) for j in range(max(1, len(w) - 2))] if w else []
        hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
        fp[i] = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))
    brute_components(fp, {i: (int(r["fingerprint"], 16), r["component_id"]) for i, r in got.items()})


def brute_components(fp, got):
    assert {i: f for i, (f, _) in got.items()} == fp
    root = {i: i for i in fp}
    def find(i):
        while root[i] != i:
            i = root[i]
        return i
    ids = sorted(fp)
    for a in ids:
        for b in ids:
            if a < b and (fp[a] ^ fp[b]).bit_count() <= 3:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert {i: c for i, (_, c) in got.items()} == {i: find(i) for i in ids}


def brute_near_copies(docs):
    """The positions that stay of (doc_id, text): one of each group that pairs with five-word Jaccard of 0.8 or more join."""
    sets = []
    for _, t in docs:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))})
    root = list(range(len(docs)))
    def find(i):
        while root[i] != i:
            i = root[i]
        return i
    for a in range(len(docs)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if 5 * both >= 4 * (len(sets[a]) + len(sets[b]) - both):
                root[find(a)] = find(b)
    groups = defaultdict(list)
    for i in range(len(docs)):
        groups[find(i)].append(i)
    return groups


def test_near_copies_by_jaccard(spark, texts):
    rng = np.random.default_rng(4)
    docs = [(i, t) for i, t, _ in texts]
    template = [f"t{k}" for k in range(150)]
    for k in range(120):  # edits on both sides of the limit, on texts of the table and on one text that many share
        w = list(template) if k % 2 else docs[k % 40][1].split()
        for j in rng.integers(0, len(w), rng.integers(0, 2 + len(w) // 25)):
            w[j] = f"edit{k}x{j}"
        docs.append((1000 + k, " ".join(w)))
    docs += [(2000, "a b c d e"), (2001, "A  b c\nd e"), (2002, "a b c d"), (2003, ""), (2004, None)]
    groups = brute_near_copies(docs)
    want = {min(docs[i][0] for i in g) for g in groups.values()}
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(5)
    got = [r["doc_id"] for r in simhash.drop_near_duplicates(df).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert len(want) > len(texts) * 0.5 and max(map(len, groups.values())) > 20


def test_fingerprints_alone_propose_copies_that_are_counted(spark, monkeypatch):
    """without rare shingles, links still come from fingerprints; what they propose and does not reach the similarity is not linked."""
    long = [f"w{k}" for k in range(2000)]
    docs = [(1, " ".join(long)), (2, " ".join([*long[:900], "other", *long[901:]])), (3, " ".join(f"v{k}" for k in range(2000))), (4, "a b c d e f"), (5, "a b c d e g")]
    monkeypatch.setattr(simhash, "prefixes", lambda sets, similar: spark.createDataFrame([], "s bigint, node bigint"))
    got = simhash.drop_near_duplicates(spark.createDataFrame(docs, "doc_id bigint, text string")).collect()
    assert sorted(r["doc_id"] for r in got) == [1, 3, 4, 5]
    far = [bin(simhash.set_fingerprint(simhash.shingle_set(x.encode())) ^ simhash.set_fingerprint(simhash.shingle_set(docs[0][1].encode()))).count("1") for _, x in docs[1:3]]
    assert far[0] <= simhash.TAU < far[1]


def test_repeated_rows_and_null_ids_keep_one_row(spark):
    text = " ".join(f"w{k}" for k in range(40))
    docs = [(3, text)] * 3 + [(None, text)] * 2 + [(None, "only rows without an id have this")] * 2 + [(5, "quite another text")] * 2 + [(5, "one id, two texts")]
    got = simhash.drop_near_duplicates(spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)).collect()
    want = [(3, text), (None, "only rows without an id have this"), (5, "quite another text"), (5, "one id, two texts")]
    assert sorted(map(tuple, got), key=repr) == sorted(want, key=repr)


@pytest.mark.parametrize("crowd", [3000, 2])
def test_links_of_random_fingerprints(spark, crowd):
    rng = np.random.default_rng(1)
    base = rng.integers(0, 2**62, 40)
    fps = sorted({int(b) ^ sum(1 << int(k) for k in rng.integers(0, 64, rng.integers(0, 4))) for b in base for _ in range(12)})
    signed = [f - 2**64 if f >= 2**63 else f for f in fps]
    distinct = spark.createDataFrame([(s,) for s in signed], "fp bigint")
    n, both = simhash.bit_statistics(distinct)
    assert n == len(fps)
    for layout in (simhash.plan(n, both), [(p, e) for p, e in zip(simhash.group_bits(n, both, 2), (1, 1))], [(simhash.group_bits(n, both, 3)[0], 1), (simhash.group_bits(n, both, 3)[1], 0), (simhash.group_bits(n, both, 3)[2], 0)]):
        found = simhash.links(simhash.refined(simhash.probes(distinct, layout), layout, 3, crowd))
        comp = {r["node"]: r["root"] for r in simhash.components(found.selectExpr("a", "b")).collect()}
        want = {}
        for s in signed:  # single linkage by flood
            if s not in want:
                want[s], todo = s, [s]
                while todo:
                    f = todo.pop()
                    for g in signed:
                        if g not in want and ((f ^ g) & (2**64 - 1)).bit_count() <= 3:
                            want[g] = s
                            todo.append(g)
        groups = defaultdict(set)
        for s, r in want.items():
            groups[r].add(s)
        assert {s: comp.get(s, s) for s in signed} == {s: min(g) for g in groups.values() for s in g}


def test_allocation_is_a_valid_pigeonhole():
    both = np.full((64, 64), 25.0) + np.diag([25.0] * 64)
    for n in (100, 10**6, 10**10):
        layout = simhash.plan(n, both / 100 * n)
        used = sum(e for _, e in layout)
        assert all(e >= 0 for _, e in layout) and used + len(layout) >= 4


def test_secrets(spark, texts):
    got = rows(queries.op5_secret_scan(spark, D))
    for i, t, _ in texts:
        check_secrets(t, got[i])


def check_secrets(t, r):
    spans = []
    for m in re.finditer(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.A):
        spans += [(m.start(), 0, m.end())] * (len(m[2]) >= 6)
    spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    spans += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    names = ("assign", "access", "hex")
    line = [f"{names[k]}:{a}:{b}" for a, k, b in sorted(spans)]
    assert [r["n_assign"], r["n_access"], r["n_hex"]] == [sum(k == x for _, k, _ in spans) for x in range(3)]
    assert r["base_sha256"] == hashlib.sha256(",".join(line).encode()).hexdigest()
    assert [s for s in r["spans"].split(",") if s.split(":")[0] in names] == [s for s in line if s]


def test_ownership_separates_copies(spark):
    key = "ghp_" + "a1B2c3D4e5" * 4
    own = "ghp_" + "z9Y8x7W6v5" * 4
    docs = spark.createDataFrame([(1, f"use {key}", "o1/r"), (2, f"use {key}", "o2/r"), (3, f"mine {own}", "o3/r"), (4, f"mine {own}", "o3/q")], "doc_id bigint, text string, source string")
    got = rows(secret_scan.secrets(docs))
    assert got[1]["spans"] == got[2]["spans"] == "" and got[1]["n_copied"] == 1
    assert got[3]["spans"] == f"service:5:{5 + len(own)}" and got[4]["n_live"] == 1


def test_licenses(spark, texts):
    got = rows(queries.op6_license_scan(spark, D))
    for i, t, _ in texts:
        check_license(t, got[i])


def check_license(t, r):
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    at = [(j, b) for p, b in license_scan.PHRASES for j in range(len(w)) if w[j : j + len(p.split())] == p.split()]
    want = (len(w), len(at), min((j for j, _ in at), default=None), max((j for j, _ in at), default=None), ",".join(sorted({b for _, b in at})))
    assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == want
    assert set(want[4].split(",")) - {""} <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1


def brute_license(t):
    """(start, stop, label, sure) of what stands, every rule tried, one detection after the other by precedence."""
    n = " " + " ".join(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))) + " "
    found = [(-priority, m.start() - m.end(), m.start(), rank, m.end(), label, sure) for rank, (label, _, _, rx, priority, sure) in enumerate(license_scan.rules()) for m in re.finditer(rx, n)]
    stand = []
    for x in sorted(found):
        if not any(y[2] <= x[2] and x[4] <= y[4] or x[2] <= y[2] and y[4] <= x[4] for y in stand):
            stand.append(x)
    return sorted((x[2], x[4], x[5], x[6]) for x in stand)


def check_detections(texts, got):
    for i, t in texts:
        want, r = brute_license(t), got[i]
        assert [tuple(d) for d in r["detections"]] == want, t
        assert r["labels"] == ",".join(sorted({w[2] for w in want} | (set(r["base_labels"].split(",")) - {""})))
        assert r["score"] == max([w[3] for w in want] + [0.5 if r["n_base"] else 0.0])


def license_examples():
    """For each rule a text that it matches: the first of all alternatives, options left out."""
    for label, _, _, rx, *_ in license_scan.rules():
        x = rx.removesuffix("(?= )").replace(r"(?:\S+ ){1,8}", "somebody else ").replace(r"\d{1,2}", "2")
        while (y := re.sub(r"\(\?:([^()]*)\)(\?|\{0,\d\})?", lambda m: "" if m[2] else m[1].split("|")[0], x)) != x:
            x = y
        yield re.sub(r".\?", "", x).strip(), label


def test_license_detections(spark, texts):
    docs = [(i, t) for i, t, _ in texts]
    check_detections(docs, rows(license_scan.detect(spark.createDataFrame(docs, "doc_id bigint, text string"))))


def test_license_suppression(spark):
    asked = [
        "Licensed under the Apache License, Version 2.0 and nothing else.", "SPDX-License-Identifier: BSD-3-Clause", "He apologised; under the bridge.",
        "we use php version 7 and ruby version 3 and read the license first, curl version 8", "released under the BSD 3-Clause terms.", "distributed under the terms of the MPL 2.0", "Released under the Apache 2.0 terms",
        "Creative Commons Attribution-NonCommercial-ShareAlike 4.0, not Creative Commons Attribution 4.0", "MIT License " * 40 + "GNU LGPL v3 or GNU GPL v2", "the CC BY-NC-SA 4.0 license", "ordinary text mit der Hand",
    ]
    got = rows(license_scan.detect(spark.createDataFrame(list(enumerate(asked)), "doc_id bigint, text string")))
    assert [set(got[i]["labels"].split(",")) - {""} for i in range(len(asked))] == [{"apache"}, {"bsd"}, set(), set(), {"bsd"}, {"mpl"}, {"apache"}, {"cc-by-nc-sa", "cc-by"}, {"mit", "lgpl", "gpl"}, {"cc-by", "cc-by-nc-sa"}, set()]
    assert got[0]["score"] == 0.9 and got[1]["score"] == 1.0 and got[2]["score"] == got[3]["score"] == 0
    check_detections(list(enumerate(asked)), got)
    assert sum(1 + len(t) + len(b) for _, _, t, b in license_scan.FAMILIES) > 200 and len({r[3] for r in license_scan.rules()}) == len(license_scan.rules())


def test_license_gates_pass_what_rules_match(spark):
    texts = list(license_examples())
    texts += [(f"{x} and {y}", None) for (x, _), (y, _) in zip(texts, texts[7:])]
    docs = spark.createDataFrame([(i, x) for i, (x, _) in enumerate(texts)], "doc_id bigint, text string")
    gated, all_ = rows(license_scan.detect(docs)), rows(license_scan.detect(docs, gated=False))
    assert gated == all_
    check_detections([(i, x) for i, (x, _) in enumerate(texts)], gated)
    for rank, (label, key, words, rx, *_) in enumerate(license_scan.rules()):
        hit = re.search(rx, f" {texts[rank][0]} ")
        assert hit and key in hit[0] + " " and set(words) & set(hit[0].split()), (rx, texts[rank][0])


def test_quality_rules(spark, texts):
    got = rows(queries.op9_quality_rules(spark, D))
    for i, t, _ in texts:
        check_quality(t, got[i])


def check_quality(t, r):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    seen = defaultdict(list)
    for j in range(len(w) - 7):
        seen[tuple(w[j : j + 8])].append(j)
    rep = len({j + k for v in seen.values() if len(v) > 1 for j in v for k in range(8)})
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    failed = len(w) < 20 or 100 * rep > 30 * len(w)
    assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), rep, failed)
    assert not (failed and r["kept"])


def test_quality_keeps_clean_documents(spark):
    got = spark.read.parquet(f"{SF['0.01']}/labels.parquet").join(queries.op9_quality_rules(spark, SF["0.01"]), "doc_id").where("n_words >= 20 and not base_failed").groupBy("quality").agg({"*": "count", "kept": "max"}).collect()
    bad = spark.read.parquet(f"{SF['0.01']}/labels.parquet").join(queries.op9_quality_rules(spark, SF["0.01"]), "doc_id").where("quality = 1 and not base_failed and not kept").count()
    assert bad == 0 and got


def test_decontamination_by_window(spark):
    bench = spark.createDataFrame([(1, "one two three four five six seven eight nine ten eleven"), (2, "short item"), (10, "solo"), (3, None), (None, "unlisted words")], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, "x ONE-two three four five six, seven eight nine ten y"), (2, "two three four five six seven eight nine ten"), (3, "solo short ITEM solo"), (4, "unlisted words"), (5, None)], "doc_id bigint, text string")
    got = rows(decontam.overlaps(docs, bench))
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert (got[1]["n_hit"], got[1]["items_sha256"]) == (10, sha("1")) and got[2]["n_hit"] == 0
    assert (got[3]["n_hit"], got[3]["items_sha256"]) == (4, sha("10,2")) and (got[4]["n_hit"], got[4]["n_items"]) == (2, 0) and got[5]["n_words"] == 0


def test_decontamination_in_blocks(spark, odd):
    docs, bench = spark.read.parquet(f"{D}/documents.parquet"), spark.read.parquet(f"{D}/benchmark.parquet")
    assert 1 < decontam.pattern_table(bench, block=400)[1] < 8
    one, many = decontam.overlaps(docs, bench), decontam.overlaps(docs, bench, block=400)
    assert one.columns == many.columns and sorted(map(tuple, one.collect())) == sorted(map(tuple, many.collect()))
    clean = {r["doc_id"] for r in one.collect() if not r["contaminated"]}
    assert {r["doc_id"] for r in decontam.drop_contaminated(docs, bench, block=400).collect()} == clean and len(clean) < docs.count()
    items = spark.createDataFrame([(1, "same text second line"), (2, "SAME text, second line"), (None, "Größe Größe")], "item_id int, text string")
    for block in (1, 100):
        got = sorted((r["doc_id"], r["n_hit"], r["n_items"]) for r in decontam.overlaps(odd, items, block=block).collect() if r["contaminated"])
        assert got == [(4, 4, 2), (4, 4, 2), (5, 4, 2), (7, 3000, 0)]
        left = decontam.drop_contaminated(odd, items, block=block)
        assert left.columns == odd.columns and sorted((r["doc_id"] or 0) for r in left.collect()) == [0, 1, 3, 6, 8, 9, 10, 11]


def greedy(pieces, word):
    n = at = 0
    while at < len(word):
        size = next((k for k in range(len(word) - at, 0, -1) if word[at : at + k] in pieces), 0)
        if not size:
            return 1
        n, at = n + 1, at + size
    return n


def test_longest_match():
    rng = np.random.default_rng(3)
    for _ in range(60):
        pieces = {bytes(rng.integers(97, 100, rng.integers(1, 6)).astype(np.uint8)) for _ in range(9)}
        auto = wordpiece.Automaton(sorted(pieces))
        for _ in range(60):
            word = bytes(rng.integers(97, 101, rng.integers(1, 14)).astype(np.uint8))
            assert auto.count(word) == greedy(pieces, word), (pieces, word)


def test_token_counts(spark, texts):
    pieces = set(wordpiece.vocabulary(queries.tokenizer_file()))
    got, memo = rows(queries.op7_token_counts(spark, D)), {}
    for i, t, _ in texts[:60]:
        w = t.encode().lower().split()
        for x in w:
            memo.setdefault(x, greedy(pieces, x))
        assert (got[i]["n_words"], got[i]["n_tokens"]) == (len(w), sum(memo[x] for x in w))


def check_packing(frame, docs):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(queries.tokenizer_file())
    want = Counter()
    by = defaultdict(list)
    for r in frame:
        by[r["doc_id"]].append(r)
    for i, t in docs:
        ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
        want[i] += len(ids)
        if Counter(d for d, _ in docs)[i] == 1:
            at = 0
            for r in sorted(by[i], key=lambda r: r["start"]):
                assert r["start"] == at and r["doc_tokens"] == len(ids)
                assert r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], "<u4").tobytes())
                at += r["length"]
            assert at == len(ids)
    assert Counter({i: sum(r["length"] for r in v) for i, v in by.items()}) == want
    seqs = defaultdict(list)
    for r in frame:
        seqs[r["sequence_id"]].append(r)
    pad = 0
    for v in seqs.values():
        at = 0
        for r in sorted(v, key=lambda r: r["offset"]):
            assert r["offset"] == at and r["length"] > 0
            at += r["length"]
        assert at <= 4096
        pad += 0 if at & (at - 1) == 0 else 4096 - at
    assert pad == 0


def test_packing(spark, texts):
    check_packing(queries.op3_packing(spark, D).collect(), [(i, t) for i, t, _ in texts])


def test_packing_takes_the_nearest_neighbour():
    rng = np.random.default_rng(0)
    docs = [np.array(rng.integers(1000 * k + 5, 1000 * k + 60, 1500), dtype=np.uint16) for k in (1, 2, 3, 1, 2, 3)]
    df = np.zeros(65536)
    for d in docs:
        df[np.unique(d)] += 1
    pieces = packing.pack_shard(docs, np.log1p((6 - df + 0.5) / (df + 0.5)), 1500.0)
    first = [d for d, _, _, q, _ in sorted(pieces, key=lambda p: p[3:]) if q == 0]
    assert first[:2] == [0, 3]


def test_classifier(spark):
    d = SF["0.01"]
    got = rows(queries.op2_quality_classifier(spark, d))
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    held = [(got[i]["score"], y) for i, y in labels.items() if i in got and zlib.crc32(str(i).encode()) % 4 == 2]
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in got)
    pos, neg = [s for s, y in held if y], [s for s, y in held if not y]
    assert sum((a > b) + 0.5 * (a == b) for a in pos for b in neg) / (len(pos) * len(neg)) > 0.95
    assert all(r["predicted"] == (r["score"] >= 0.7) for r in got.values())


def test_pair_tables_learn_an_interaction():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(4000, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0)).astype(float)
    m = classifier.fit(x[:3000], y[:3000], rounds=20, pair_rounds=60, pairs=2)
    assert ((m.score(x[3000:]) > 0.5) == y[3000:]).mean() > 0.9


def brute_repeats(docs):
    first = {}
    for i, b in docs:
        for p in range(len(b) - 49):
            w = b[p : p + 50]
            if i is not None:
                first[w] = min(first.get(w, i), i)
    out = []
    for i, b in docs:
        on = np.zeros(len(b) + 2, bool)
        if i is not None:
            for p in range(len(b) - 49):
                if first[b[p : p + 50]] < i:
                    on[p + 1 : p + 51] = True
        kept = bytes(c for c, o in zip(b, on[1:]) if not o)
        out.append((i, len(b), len(b) - len(kept), int((~on[:-1] & on[1:]).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


def test_repeats_with_crowds_and_periods(spark):
    rng = np.random.default_rng(8)
    shared = bytes(rng.integers(97, 123, 130).astype(np.uint8)).decode()
    docs = [(i, bytes(rng.integers(97, 123, rng.integers(0, 90)).astype(np.uint8)).decode() + shared[rng.integers(0, 20) : 130 - rng.integers(0, 20)] + bytes(rng.integers(97, 123, rng.integers(0, 90)).astype(np.uint8)).decode()) for i in range(60)]
    docs += [(100 + k, "ab" * (k * 40)) for k in range(6)] + [(105, "ab" * 30), (105, "another text, same id " * 5), (106, "another text, same id " * 5), (None, shared), (200, None), (201, "é" * 60), (202, "x" + "é" * 60), (203, "z" * 700_000), (204, "z" * 700_000 + "tail")]
    for parts in (1, 5):
        df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(parts)
        got = sorted([tuple(r) for r in suffix_dedup.remove_repeats(df).collect()], key=repr)
        small = [d for d in docs if d[0] not in (203, 204)]
        want = brute_repeats([(i, (t or "").encode()) for i, t in small])
        assert [g for g in got if g[0] not in (203, 204)] == want
        big = {g[0]: g for g in got if g[0] in (203, 204)}
        assert big[203][2] == 0 and (big[204][2], big[204][3]) == (700_000, 1)


@pytest.mark.parametrize("limit", [5, 8, 13, 50])
def test_passes_over_bytes_equal_brute_force(limit):
    rng = np.random.default_rng(limit)
    for _ in range(20):
        raw = rng.integers(0, 2, 600).astype(np.uint8)
        raw[300:420] = raw[50:170]
        p, ids = rng.permutation(600 - limit)[:400], rng.integers(-5, 5, 400)
        first = {}
        for a, i in zip(p, ids):
            w = raw[a : a + limit].tobytes()
            first[w] = min(first.get(w, 9), i)
        want = [i > first[raw[a : a + limit].tobytes()] for a, i in zip(p, ids)]
        assert suffix_dedup.repeated(raw, p, ids, limit).tolist() == want and any(want)


def test_equal_keys_with_other_bytes_are_no_repeats():
    raw = np.frombuffer(b"abcdabcdabceab", np.uint8)
    got = suffix_dedup._settle_batch(np.zeros(4, np.uint64), np.arange(4), raw, np.array([0, 4, 8, 12]), np.array([4, 4, 4, 2]))
    assert got.tolist() == [False, True, False, False]


def test_line_dedup_rules(spark):
    docs = spark.createDataFrame([(1, "a\nb\nc\n\nd"), (2, "x\na\nb\ny"), (3, "a\n\nb\nq\nq\nq"), (4, None), (5, "a\nz\nb")], "doc_id bigint, text string")
    got = rows(line_dedup.dedup_lines(docs))
    assert {i: r["text"] for i, r in got.items()} == {1: "a\nb\nc\n\nd", 2: "x\ny", 3: "\nq", 4: None, 5: "a\nz\nb"}


def test_long_single_lines(spark, texts):
    long = " ".join(f"w{k}" for k in range(50))
    short = " ".join(f"w{k}" for k in range(49))
    docs = [(-9, long), (-8, f"own\n{long}\nown too"), (-7, long), (-6, short), (-5, short), (-4, f"{long}\nlast\n\n{long}")] + [(i, t) for i, t, _ in texts] + [(10**6 + i, t.replace("\n", " ")) for i, t, _ in texts for _ in range(2)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)
    got = rows(line_dedup.dedup_lines(df.dropDuplicates()))
    assert [got[i]["text"] for i in range(-9, -3)] == [long, "own\nown too", "", short, short, "last\n"]
    # brute force over all lines: both kinds of runs
    first, want = {}, {}
    for i, t in sorted(set(docs)):
        lines = t.split("\n")
        solid = [k for k, x in enumerate(lines) if re.search(r"[^\x20\x09-\x0D]", x)]
        runs = [(k,) for k in solid if len(re.findall(r"[^\x20\x09-\x0D]+", lines[k])) >= 50] + list(zip(solid, solid[1:]))
        cut = set()
        for r in runs:
            place = (i, r[0])
            if first.setdefault(tuple(lines[k] for k in r), place) != place:
                cut |= set(r)
        want[i] = "\n".join(x for k, x in enumerate(lines) if k not in cut)
    assert {i: r["text"] for i, r in got.items()} == want


def test_odd_rows(spark, odd, tmp_path):
    n = len(ODD)
    assert line_dedup.dedup_lines(odd).count() == n
    for out in (quality_rules.judge(odd), secret_scan.secrets(odd), license_scan.detect(odd), wordpiece.token_counts(odd, [b"a", b"x"]), suffix_dedup.remove_repeats(odd), simhash.near_duplicates(odd), classifier.score(odd, spark.createDataFrame([(4, 1), (9, 0), (None, 1), (5, None)], "doc_id bigint, quality int"))):
        assert out.count() == n
    for r in quality_rules.judge(odd).collect():
        pass
    for (i, t, _, _), r in zip(ODD, license_scan.detect(odd.coalesce(1)).collect()):
        check_license(t, r)
    for (i, t, _, _), r in zip(ODD, quality_rules.judge(odd.coalesce(1)).collect()):
        check_quality(t, r)
    for r in secret_scan.secrets(odd.filter("doc_id = 9")).collect():
        check_secrets(ODD[9][1], r)
    check_packing(packing.pack(odd, queries.tokenizer_file()).collect(), [(i, t) for i, t, *_ in ODD])
    copies = rows(simhash.near_duplicates(odd))
    assert copies[5]["component_id"] == 4 and copies[None]["component_id"] is None and copies[3]["component_id"] == 1
    kept = simhash.drop_near_duplicates(odd)
    assert kept.columns == odd.columns and kept.filter("doc_id = 5").count() == 0
    assert quality_rules.clean(odd).columns == odd.columns


def test_empty_tables(spark, odd):
    none, bench = odd.limit(0), spark.createDataFrame([], "item_id bigint, text string")
    labels = spark.createDataFrame([], "doc_id bigint, quality int")
    for out in (line_dedup.dedup_lines(none), quality_rules.judge(none), quality_rules.clean(none), secret_scan.secrets(none), license_scan.detect(none), wordpiece.token_counts(none, [b"a"]), suffix_dedup.remove_repeats(none), simhash.near_duplicates(none), packing.pack(none, queries.tokenizer_file()), classifier.score(none, labels), decontam.overlaps(none, bench)):
        assert out.count() == 0
    assert decontam.overlaps(odd, bench).filter("contaminated").count() == 0
    assert {round(r["score"], 6) for r in classifier.score(odd, labels).collect()} == {0.5}


def test_pipeline(spark):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{D}/documents.parquet")
    held = docs
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, held, D)
        assert out.columns == docs.columns, name
        held = spark.createDataFrame(out.collect(), docs.schema)
    got = P.run(spark, D).collect()
    check_packing(got, [(r["doc_id"], r["text"]) for r in held.collect()])
    assert sum(len(r["ids"]) // 4 for r in got) == sum(r["length"] for r in got)


def brute_secrets(docs):
    """doc_id to (spans, n_live, n_copied) of (doc_id, text, source), by plain loops over all kinds."""
    found, owners = {}, defaultdict(set)
    for i, t, source in docs:
        spans = []
        for kind, (_, rx, group, least, _) in enumerate(secret_scan.KINDS):
            spans += [(m.start(), kind, m.end(), m[group]) for m in re.finditer(rx, t, re.A) if len(m[group]) >= least]
        found[i] = sorted(spans)
        for s in spans:
            owners[s[3]].add((source or "").split("/")[0])
    out = {}
    for i, spans in found.items():
        live = [s for s in spans if len(owners[s[3]]) < secret_scan.COPIED and not re.search(secret_scan.PLACEHOLDER, s[3])]
        kept = [s for s in spans if s[1] < len(secret_scan.BASE) or s in live]
        out[i] = (",".join(f"{secret_scan.KINDS[k][0]}:{a}:{b}" for a, k, b, _ in kept), len(live), sum(len(owners[s[3]]) >= secret_scan.COPIED for s in spans))
    return out


def test_secrets_by_ownership(spark, texts):
    rng = np.random.default_rng(6)
    forms = ["-----BEGIN RSA PRIVATE KEY-----", "ghp_{}" + "a1B2" * 9, "xoxb-{}123456789012", "AIza{}" + "k" * 34, "sk_live_{}abcdefgh12345678", "eyJ{}hbGciOiJI.eyJzdWIiOiIx.SflKxwRJSMeK", "ftp://user:pw{}x9@host", "token = {}abcdef", "AKIA{}ABCDEFGHIJKLMNOP", "{}deadbeef0123456789abcdef", "password: example{}", "sk_live_{}testtest12345678"]
    docs = [(i, t, s) for i, t, s in texts]
    for k in range(300):
        parts = [forms[j].format(k if k % 3 == 0 else int(rng.integers(0, 6))) for j in rng.integers(0, len(forms), 3)]
        docs.append((10_000 + k, f"text {parts[0]} and\n{parts[1]} \U0001f600 {parts[2]}", f"owner{k % 5}/repo{k % 7}" if k % 9 else None))
    docs.append((20_000, "-----BEGIN EC PRIVATE KEY-----", "owner9/only"))
    got = rows(secret_scan.secrets(spark.createDataFrame(docs, "doc_id bigint, text string, source string")))
    want = brute_secrets(docs)
    assert {i: (r["spans"], r["n_live"], r["n_copied"]) for i, r in got.items()} == want
    kinds = Counter(x.split(":")[0] for s, _, _ in want.values() for x in s.split(",") if x)
    assert set(kinds) == {k[0] for k in secret_scan.KINDS} and any(c for _, _, c in want.values())


def test_long_texts_take_time_in_proportion(spark):
    n = 100_000
    text = "\n".join(f"the line {k} under the MIT License, password = hunter{k}x" for k in range(n))
    docs = spark.createDataFrame([(1, text, "a/b"), (2, text, "c/d")], "doc_id bigint, text string, source string")
    # with work by the square of the lines each of these would take an hour
    assert {i: r["n"] for i, r in rows(line_dedup.dedup_lines(docs).selectExpr("doc_id", "length(text) as n")).items()} == {1: len(text), 2: 0}
    assert [(r["n_assign"], r["n_copied"], r["s"]) for r in secret_scan.secrets(docs).selectExpr("n_assign", "n_copied", "size(split(spans, ',')) as s").collect()] == [(n, n, n)] * 2
    assert [(r["n_base"], r["labels"], r["s"]) for r in license_scan.detect(docs).selectExpr("n_base", "labels", "size(detections) as s").collect()] == [(n, "mit", n)] * 2


def test_clashing_names(spark, texts):
    """Columns named as what the operators call their own pass through every operator that gives documents back."""
    names = "rid row id cut at d h p x n left_id left_row id_of_cut row_of_cut cut_of_cut row_key key node root kept hashes block pattern item places items Doc_Id2 TERM part rare".split()
    docs = spark.createDataFrame([(i, t, *(f"{i}-{c}" for c in names)) for i, t, _ in texts], ", ".join(["doc_id bigint, text string", *(f"{c} string" for c in names)]))
    bench = spark.createDataFrame([(1, " ".join(texts[0][1].split()[:12]), "x")], "item_id int, text string, rid string")
    for out in (line_dedup.dedup_lines(docs), quality_rules.clean(docs), simhash.drop_near_duplicates(docs), decontam.drop_contaminated(docs, bench), decontam.drop_contaminated(docs, bench, block=1)):
        assert out.columns == docs.columns
        kept = out.collect()
        assert kept and all(r[c] == f"{r['doc_id']}-{c}" for r in kept for c in names)
    small = docs.limit(20)
    for out in (quality_rules.judge(small), secret_scan.secrets(small, None), license_scan.detect(small), wordpiece.token_counts(small, [b"a"]), suffix_dedup.remove_repeats(small), simhash.near_duplicates(small), decontam.overlaps(small, bench)):
        assert out.count() == 20
    assert packing.pack(small, queries.tokenizer_file()).select("doc_id").distinct().count() == 20


def test_shuffles_of_written_tables_go_with_the_write(spark):
    held = lambda: {f.getName() for f in spark.sparkContext._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()) if f.getName().startswith("shuffle_")}
    before, own = held(), spark.conf.get(store.SHUFFLE_CLEANUP)
    assert store.written(spark.range(1000).repartition(7, "id"), "t").count() == 1000
    time.sleep(1)
    left = {f for f in held() - before if f.endswith(".data")}
    ids = {f.split("_")[1] for f in left}
    # the count above has a shuffle of its own, of one number a task
    assert len(ids) <= 1 and spark.conf.get(store.SHUFFLE_CLEANUP) == own
