"""Line dedup by runs of lines: short passages in unlike surroundings, and brute force over all runs."""

import random
import re

from pyspark.sql import functions as F

from tierfold.llm.lines import LINE_EDGE, dedup_runs, lines_of, windows_of

SCHEMA = "doc_id bigint, text string"


def sentences(rng, n_words, name):
    out = []
    while n_words > 0:
        k = min(n_words, rng.randint(4, 14))
        out.append(" ".join(f"{name}{rng.randrange(10**6)}" for _ in range(k)) + rng.choice([". ", ", ", "! ", "; "]))
        n_words -= k
    return "".join(out)


def test_short_passages_go(spark):
    """Each passage of 50 to 120 words stands in two documents, within lines of their own."""
    rng = random.Random(6)
    rows, passages = [], {}
    for k in range(60):
        passages[k] = sentences(rng, rng.randint(50, 120), f"p{k}x")
        for j in (0, 1):
            own = [sentences(rng, rng.randint(10, 60), f"o{k}y{j}z") for _ in range(2)]
            rows.append((1000 * j + k, own[0][:-2] + " joined " + passages[k] + own[1]))
    got = {r.doc_id: r.text for r in dedup_runs(spark.createDataFrame(rows, SCHEMA)).collect()}
    for k, passage in passages.items():
        own = re.compile(rf"p{k}x[0-9]+")
        assert got[k] == dict(rows)[k] and passage in got[k]
        # Only the line that the passage's beginning shares with other words is left.
        assert len(own.findall(got[1000 + k])) <= 14 and len(own.findall(passage)) >= 50


def brute(rows, least_lines, least_chars):
    """Every line in any run of enough lines and characters that an earlier document has."""
    last = (1 << 63) - 1
    lines = [(last if d is None else d, re.split(LINE_EDGE, t) if t is not None else None) for d, t in rows]
    first = {}
    runs = []
    for d, x in lines:
        mine = [(i, j) for i in range(len(x or [])) for j in range(i + least_lines, len(x) + 1) if sum(map(len, x[i:j])) >= least_chars]
        runs.append(mine)
        for i, j in mine:
            first[tuple(x[i:j])] = min(d, first.get(tuple(x[i:j]), last))
    out = []
    for (d, x), mine in zip(lines, runs, strict=True):
        gone = {p for i, j in mine if first[tuple(x[i:j])] < d for p in range(i, j)}
        out.append((None if x is None else "".join(s for p, s in enumerate(x) if p not in gone), sum(x[p] != "" for p in gone)))
    return out


def test_all_runs(spark):
    rng = random.Random(7)
    stock = [f"{'ab' * rng.choice([0, 1, 3, 8, 12, 25])}{i}{rng.choice(['. ', ', ', chr(10)])}" for i in range(12)] + [", ", "\n"]
    rows = [(i // 2 if i < 20 else i, "".join(rng.choice(stock) for _ in range(rng.randint(0, 18))) + rng.choice(["", "é end"])) for i in range(160)]
    rows += [(900, None), (901, ""), (902, ". , " * 40), (903, ". , " * 40), (None, rows[3][1]), (None, rows[90][1])]
    for least in ((2, 40), (3, 25)):
        got = dedup_runs(spark.createDataFrame([(*r, "x") for r in rows], SCHEMA + ", n_cut string"), "doc_id", "text", *least, counts=True)
        assert got.columns == ["doc_id", "text", "n_removed", "n_cut"]
        want = brute(rows, *least)
        assert sorted(str((r.doc_id, r.text, r.n_removed, r.n_cut)) for r in got.collect()) == sorted(str((d, t, n, len(old or "") - len(t or ""))) for (d, old), (t, n) in zip(rows, want, strict=True))
    assert any(n for _, n in want)
    assert dedup_runs(spark.createDataFrame([], SCHEMA)).count() == 0
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_lines_are_the_pieces_between_edges(spark):
    rng = random.Random(9)
    texts = ["", "\n", " ", ". ", "a", ".", "a.b", "a. ", "a.  b", "..! ?", "\r\n.\n ", "a" * 300_000, "a." * 300_000, ". " * 100_000, "\n" * 100_000 + "x", "é. 😀, \u2028. ", "\0.\0 "]
    texts += ["".join(rng.choice(["a", "é", "😀", ".", "!", ",", ":", " ", " ", "\n"]) for _ in range(rng.randint(1, 40))) for _ in range(3000)]
    got = dict(spark.createDataFrame(list(enumerate(texts)), SCHEMA).select("doc_id", lines_of(F.col("text"))).collect())
    assert all(got[i] == re.split(LINE_EDGE, t) for i, t in enumerate(texts))
    assert spark.sql("SELECT CAST(NULL AS string) AS t").select(lines_of(F.col("t"))).collect()[0][0] is None


def test_windows_are_made_once(spark):
    """Each window comes once, none is missing, and no filter makes the arrays before the rows do."""
    rng = random.Random(10)
    rows = [(i, [("x" * rng.choice([0, 1, 2, 5, 9, 18, 44])) + ", " for _ in range(rng.randint(1, 70))] + ["", "end"][: i % 3]) for i in range(200)]
    for least_lines, least_chars in ((2, 40), (3, 25), (12, 30)):
        want = []
        for i, x in rows:
            long = lambda a, b, s=x: b - a >= least_lines and sum(map(len, s[a:b])) >= least_chars  # noqa: B023, E731
            want += [(i, a, b - a) for a in range(len(x)) for b in range(a + 1, len(x) + 1) if long(a, b) and not (long(a + 1, b) and long(a, b - 1))]
        df = windows_of(spark.createDataFrame(rows, "i bigint, l array<string>"), "l", ["i"], least_lines, least_chars)
        got = df.collect()
        assert sorted((r.i, r.at, r.n) for r in got) == sorted(want)
        runs = {(r.d, r.e): tuple(rows[r.i][1][r.at : r.at + r.n]) for r in got}
        assert len(runs) == len(set(runs.values())) and all(runs[r.d, r.e] == tuple(rows[r.i][1][r.at : r.at + r.n]) for r in got)
    plan = spark.createDataFrame([(1, "a")], SCHEMA).select("doc_id", lines_of(F.col("text")).alias("l"))
    assert windows_of(plan, "l", ["doc_id"], 2, 40)._jdf.queryExecution().optimizedPlan().toString().count("regexp_extract_all") == 1


def repeats(x, least_lines, least_chars):
    """Places in any run of enough lines and characters that the same lines have before, without overlap."""
    long = [(i, j) for i in range(len(x)) for j in range(i + least_lines, len(x) + 1) if sum(map(len, x[i:j])) >= least_chars]
    return {p for i, j in long if any(x[a : a + j - i] == x[i:j] for a in range(2 * i - j + 1)) for p in range(i, j)}, long


def test_runs_repeated_within_a_text(spark):
    """The first place of a run stays, later ones go, also where runs overlap, and whatever other documents have."""
    rng = random.Random(11)
    stock = [f"{'ab' * rng.choice([1, 3, 8, 12, 25])}{i}{rng.choice(['. ', ', ', chr(10)])}" for i in range(9)] + [", ", "\n"]
    rows = [(i, "".join(rng.choice(stock[: rng.choice([3, 11])]) for _ in range(rng.randint(0, 16)))) for i in range(70)]
    rows += [(900, None), (901, ""), (902, ". , " * 40), (903, "own. " + ". , " * 40), (904, "a long enough line, and one more. " * 3), (None, rows[3][1])]
    last, lines = (1 << 63) - 1, [re.split(LINE_EDGE, t) if t is not None else [] for _, t in rows]
    ids = [last if d is None else d for d, _ in rows]
    for least in ((2, 40), (3, 25)):
        found, first = [repeats(x, *least) for x in lines], {}
        for d, x, (_, long) in zip(ids, lines, found, strict=True):
            for i, j in long:
                first[tuple(x[i:j])] = min(d, first.get(tuple(x[i:j]), last))
        want, alone = [], 0
        for (shown, t), d, x, (own, long) in zip(rows, ids, lines, found, strict=True):
            earlier = {p for i, j in long if first[tuple(x[i:j])] < d for p in range(i, j)}
            alone += bool(own - earlier)
            left = None if t is None else "".join(s for p, s in enumerate(x) if p not in own | earlier)
            want.append(str((shown, left, sum(x[p] != "" for p in own | earlier), len(t or "") - len(left or ""))))
        got = dedup_runs(spark.createDataFrame(rows, SCHEMA), "doc_id", "text", *least, counts=True, within=True)
        assert alone and sorted(str((r.doc_id, r.text, r.n_removed, r.n_cut)) for r in got.collect()) == sorted(want)


def test_the_query_removes_repeats_within_a_text(spark, tmp_path):
    from tierfold.llm.queries import QUERIES

    passage = "The same passage stands here, and it comes again. "
    spark.createDataFrame([(1, passage * 3 + "End."), (2, "Nothing here, that is repeated.")], SCHEMA).write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.doc_id: r for r in QUERIES["op10_lines"](spark, str(tmp_path)).collect()}
    assert (got[1].n_removed, got[1].n_cut) == (4, 2 * len(passage)) and (got[2].n_removed, got[2].n_cut) == (0, 0)
