"""SimHash links, near copies and line dedup against brute force."""

import random
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tierfold.llm.graph import components
from tierfold.llm.lines import LINE_EDGE, dedup_lines
from tierfold.llm import simhash
from tierfold.llm.simhash import MISMATCHES, SMALL_GROUP, cluster_fingerprints, drop_near_copies, linked, mismatches, parity_maps, signatures, similar_components, unequal_parities

SCHEMA = "doc_id bigint, text string"


def classes(pairs, nodes):
    parent = {n: n for n in nodes}

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs:
        ra, rb = sorted((root(a), root(b)))
        parent[rb] = ra
    return {n: root(n) for n in nodes}


def fingerprint(text):
    lowered = (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))
    w = re.findall(r"[^\x20\x09-\x0D]+", lowered)
    runs = [" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(r.encode(), 42) for r in runs]
    return sum((2 * sum(x >> b & 1 for x in h) > len(h)) << b for b in range(64))


def test_components(spark):
    rng = random.Random(1)
    chain = [(i, i + 1) for i in range(40)]
    star = [(100, 100 + i) for i in range(1, 60)]
    loose = [(rng.randint(200, 400), rng.randint(200, 400)) for _ in range(90)]
    edges = chain + star + loose + [(7, 7), (100, 101), (None, 3)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    real = [(a, b) for a, b in edges if a is not None and a != b]
    want = classes(real, {x for e in real for x in e})
    assert got.keys() == want.keys()
    group = lambda d: {frozenset(k for k in d if d[k] == r) for r in d.values()}
    assert group(got) == group(want)
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


@pytest.mark.parametrize("hot", [4, 1000])
def test_links_are_complete(spark, hot):
    rng = random.Random(3)
    fps = set()
    for base in [rng.getrandbits(64) for _ in range(60)]:
        for _ in range(8):
            x = base
            for _ in range(rng.randint(0, 4)):
                x ^= 1 << rng.randrange(64)
            fps.add(x - (1 << 64) if x >> 63 else x)
    fps = sorted(fps)
    pairs = [(a, b) for i, a in enumerate(fps) for b in fps[:i] if ((a ^ b) & (1 << 64) - 1).bit_count() <= 2]
    want = classes(pairs, {x for p in pairs for x in p})
    got = {r.node: r.root for r in components(linked(spark.createDataFrame([(f,) for f in fps], "fp bigint"), hot)).collect()}
    assert got.keys() == want.keys() and len(set(got.values())) == len(set(want.values()))


def test_clusters(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rows += [(9001, None), (9000, ""), (9002, " \n"), (9003, "One two"), (9004, "one  TWO"), (9004, "one  TWO"), (None, "one two")]
    fps = [fingerprint(t) for _, t in rows]
    group = classes([(i, j) for i in range(len(rows)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 2], range(len(rows)))
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[group[i]] = min(d, least.get(group[i], d))
    want = sorted((str(d), f"{fps[i]:016x}", least.get(group[i])) for i, (d, _) in enumerate(rows))
    got = cluster_fingerprints(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", fp string"))
    assert sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in got.collect()) == want
    assert cluster_fingerprints(spark.createDataFrame([], SCHEMA)).count() == 0


def shingles(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def test_near_copies(spark, sf):
    rng = random.Random(5)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    for k, (_, t) in enumerate(rows[:25]):
        w = t.split(" ")
        for _ in range(max(1, len(w) // 60)):
            w[rng.randrange(len(w))] = "changed"
        rows.append((5000 + k, " ".join(w)))
    rows += [(7000, None), (7001, ""), (7002, "same words"), (7003, "SAME  words"), (None, "same words"), (7004, "other words")]
    sets = [shingles(t) for _, t in rows]
    alike = lambda a, b: a == b if not a or not b else len(a & b) >= 0.8 * len(a | b)
    group = classes([(i, j) for i in range(len(rows)) for j in range(i) if alike(sets[i], sets[j])], range(len(rows)))
    best = {}
    for i, (d, _) in enumerate(rows):
        key = (d is None, d or 0)
        if group[i] not in best or key < best[group[i]]:
            best[group[i]] = key
    want = sorted(str(k[1]) for k in best.values() if not k[0])
    got = drop_near_copies(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", node string"))
    assert got.columns == ["doc_id", "text", "node"]
    assert sorted(str(r.doc_id) for r in got.collect()) == want
    assert drop_near_copies(spark.createDataFrame([], SCHEMA)).count() == 0


def test_large_groups_lose_no_link(spark):
    """All texts share a band. Sliding windows link only with their neighbours, so most links miss the group's center."""
    rng = random.Random(8)
    words = [f"w{rng.randrange(10**6)}" for _ in range(400)]
    texts = [" ".join(words[3 * i : 3 * i + 120]) for i in range(60)]  # one chain
    texts += [" ".join(f"x{rng.randrange(10**6)}" for _ in range(100)) for _ in range(40)]  # alone
    other = [f"z{rng.randrange(10**6)}" for _ in range(120)]
    texts += [" ".join([*other[:-k], *(f"y{k}_{j}" for j in range(k))]) for k in range(1, 12)]  # a second class
    sets = [shingles(t) for t in texts]
    pairs = [(i, j) for i in range(len(texts)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    want = classes(pairs, {x for p in pairs for x in p})
    docs = spark.createDataFrame(list(enumerate(texts)), "node bigint, text string")
    sketches = {r.node: r.sketch for r in signatures(docs, 5).collect()}
    uniq = spark.createDataFrame([(i, rng.getrandbits(63), [7, i], sketches[i]) for i in range(len(texts))], "node bigint, fp bigint, bands array<bigint>, sketch array<bigint>")
    got = {r.node: r.root for r in similar_components([(docs, None)], uniq, 5, 0.8).collect()}
    assert len(texts) > SMALL_GROUP
    group = lambda d: {frozenset(k for k in d if d[k] == r) for r in d.values()}
    assert group(got) == group(want) and len(group(want)) == 2


def test_sketches_tell_unlike_texts_apart(spark):
    """Pairs of similarity 0.8 differ far less than MISMATCHES, pairs of 0.3 more; the count is that of unequal fours of bits."""
    rng = random.Random(10)
    word = lambda: f"w{rng.randrange(10**6)}"
    rows, want = [], {}
    for k in range(150):
        base = [word() for _ in range(300)]
        keep = 268 if k % 2 else 140  # similarity some 0.8 or 0.3
        other = base[:keep] + [word() for _ in range(300 - keep)]
        rows += [(2 * k, " ".join(base)), (2 * k + 1, " ".join(other))]
        want[k] = len(shingles(rows[-1][1]) & shingles(rows[-2][1])) / len(shingles(rows[-1][1]) | shingles(rows[-2][1]))
    sigs = signatures(spark.createDataFrame(rows, "node bigint, text string"), 5)
    a, b = (sigs.where(F.col("node") % 2 == k).select(F.expr("node div 2").alias("k"), F.col("sketch").alias(f"s{k}")) for k in (0, 1))
    got = {r.k: (r.d, r.s0, r.s1) for r in a.join(b, "k").select("k", "s0", "s1", F.expr(mismatches("s0", "s1")).alias("d")).collect()}
    for k, (d, x, y) in got.items():
        assert d == sum((p >> 4 * i & 15) != (q >> 4 * i & 15) for p, q in zip(x, y, strict=True) for i in range(16))
        assert d < 34 if want[k] >= 0.8 else d > MISMATCHES
    assert {v >= 0.8 for v in want.values()} == {True, False}


def test_parities_never_exceed_what_sets_do_not_share(spark):
    """Whatever the sizes of two sets, maps of unlike lengths among them; for sets of similarity 0.65 they come near it."""
    rng = np.random.default_rng(13)
    rows, want = [], {}
    for k, (n, both) in enumerate([(1, 0), (1, 1), (2, 1), (8, 7), (9, 8), (15, 14), (16, 15), (17, 15), (33, 29), (128, 120), (129, 110), (146, 115), (1000, 788), (1030, 900), (9000, 7090)]):
        h = rng.integers(0, 1 << 63, 2 * n - both, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        for j, s in enumerate((h[:n], np.concatenate([h[:both], h[n : n + (n - both) * 3 // 4]]))):
            rows.append((2 * k + j, len(s), s.view(np.int64).tolist()))
        want[k] = n - both + (n - both) * 3 // 4
    maps = parity_maps(spark.createDataFrame(rows, "node bigint, n int, s array<bigint>"))
    a, b = (maps.where(F.col("node") % 2 == j).select(F.expr("node div 2").alias("k"), F.col("odd").alias(f"o{j}")) for j in (0, 1))
    got = {r.k: r for r in a.join(b, "k").select("k", F.size("o0").alias("w0"), F.size("o1").alias("w1"), F.expr(unequal_parities("o0", "o1")).alias("d"), F.expr(unequal_parities("o1", "o0")).alias("e")).collect()}
    assert all(r.d == r.e and r.d <= want[k] and r.d % 2 == want[k] % 2 for k, r in got.items() if rows[2 * k + 1][1])
    assert any(r.w0 != r.w1 for r in got.values()) and all(r.d > 0.85 * want[k] for k, r in got.items() if want[k] >= 40)


def test_pairs_under_the_threshold_leave_the_join(spark, monkeypatch):
    """Copies of one text, most of them too far from each other: hardly a pair is verified that is not similar, and all that are link."""
    rng = random.Random(14)
    base = [f"w{rng.randrange(10**6)}" for _ in range(150)]
    texts = []
    for k in range(120):
        w = list(base)
        for i in rng.sample(range(150), rng.choice([2, 3, 4, 5, 6])):
            w[i] = f"c{k}_{i}"
        texts.append(" ".join(w))
    sets = [shingles(t) for t in texts]
    pairs = [(i, j) for i in range(len(texts)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    want = classes(pairs, {x for p in pairs for x in p})
    docs = spark.createDataFrame(list(enumerate(texts)), "node bigint, text string")
    sketches = {r.node: r.sketch for r in signatures(docs, 5).collect()}
    uniq = spark.createDataFrame([(i, rng.getrandbits(63), [7, i], sketches[i]) for i in range(len(texts))], "node bigint, fp bigint, bands array<bigint>, sketch array<bigint>")
    counts, verify = [], simhash.compared
    monkeypatch.setattr(simhash, "compared", lambda pairs, *a: (counts.append(pairs.count()), verify(pairs, *a))[1])
    got = {r.node: r.root for r in similar_components([(docs, None)], uniq, 5, 0.8).collect()}
    group = lambda d: {frozenset(k for k in d if d[k] == r) for r in d.values()}
    assert group(got) == group(want)
    alone = len(texts) - max(map(len, group(want)))
    assert alone > 30 and sum(counts[1:]) < alone * len(texts) / 50


def test_texts_as_they_were_count(spark):
    """A near copy of which line dedup left a few words goes by what it was; other texts under the same ids do not count."""
    rng = random.Random(9)
    word = lambda: f"w{rng.randrange(10**6)}"
    lines = [" ".join(word() for _ in range(8)) + ".\n" for _ in range(30)]
    near = [*lines[:15], "one changed line of eight words is here.\n", *lines[16:]]
    other = [" ".join(word() for _ in range(8)) + ".\n" for _ in range(30)]
    whole = {1: "".join(lines), 2: "".join(near), 3: "".join(other), 4: "".join(lines), 5: "something else.\n", 6: "".join(other[:20])}
    left = whole | {2: near[15], 3: "".join(other[3:]), 4: "", 5: "text of its own.\n", 6: ""}
    df = lambda d: spark.createDataFrame(list(d.items()), SCHEMA)
    kept = lambda now, was: sorted(r.doc_id for r in drop_near_copies(df(now), before=df(was)).collect())
    assert kept(left, whole) == [1, 3, 5, 6]  # 2 and 4 were near copies; 6 is like nothing that stays
    assert kept(left, left) == [1, 2, 3, 4, 5]  # two empty texts are copies
    assert kept(left, {k: whole[6] for k in left}) == [1, 2, 3, 4, 5]  # unrelated texts, but that nothing speaks against one for an empty text


def test_repeated_ids_are_one_document(spark):
    got = drop_near_copies(spark.createDataFrame([(1, "a b c"), (1, "a b c"), (2, "d")], SCHEMA))
    assert sorted(r.doc_id for r in got.collect()) == [1, 2]


def chunks_of(text):
    """(lines, chunk) as the operator's docstring says."""
    lines = re.split(LINE_EDGE, text)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    h = [signed(xxhash.xxh64_intdigest(x.encode(), 42)) for x in lines]
    r = [signed(((h[i - 1] << 1 if i else 0) & (1 << 64) - 1) ^ (x & (1 << 64) - 1)) for i, x in enumerate(h)]
    out, start = [], 0
    for i in range(len(lines)):
        if i == len(lines) - 1 or i > 0 and r[i] < r[i - 1] and r[i] <= r[i + 1]:
            out.append((i + 1 - start, "".join(lines[start : i + 1])))
            start = i + 1
    return out


def test_line_dedup(spark, sf):
    passage = "First words of it, then more. A second line follows; it is long. Third, and fourth, and fifth! The end of all that comes here. And so on, and on, and on. Last."
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rows += [(9000 + i, f"own beginning {i} {passage} own ending {i}, with more of {i}.") for i in range(4)] + [(9100, None), (9101, ""), (None, passage), (9102, ". , " * 50), (9103, "no edge at all")]
    first = {}
    for d, t in rows:
        for n, c in chunks_of(t or ""):
            if t and len(t) >= 40 and n >= 2 and len(c) >= 40:
                first[c] = min(first.get(c, 1 << 63), (1 << 63) - 1 if d is None else d)
    want = []
    for d, t in rows:
        me = (1 << 63) - 1 if d is None else d
        kept = None if t is None else "".join(c for n, c in chunks_of(t) if not (len(t) >= 40 and n >= 2 and len(c) >= 40 and first[c] < me)) if t else ""
        want.append((str(d), kept))
    got = dedup_lines(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", _id string").drop("_id"))
    assert sorted(map(str, ((str(r.doc_id), r.text) for r in got.collect()))) == sorted(map(str, want))
    assert sum(passage in (t or "") for _, t in want) == 1
    assert dedup_lines(spark.createDataFrame([], SCHEMA)).count() == 0
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_no_join_of_clusters_goes_through_the_driver(spark, sf):
    """However small a table looks: links, roots and names are joined by merge."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    nodes = spark.range(200).select(F.xxhash64("id").alias("fp"))
    edges = spark.range(50).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    for df in (cluster_fingerprints(docs), linked(nodes), components(edges)):
        assert "BroadcastHashJoin" not in df._jdf.queryExecution().executedPlan().toString()
