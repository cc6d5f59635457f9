"""URL filters, quotation linking, and the pipeline as a whole."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tierfold.llm.quotes import build_conversations, levels, link_quotes, parse
from tierfold.llm.urls import filter_urls
from test_copies import classes, shingles

URLS = "page_id bigint, url string"


def test_rules(spark):
    cases = {
        "http://A.COM/x?y#z": ("a.com", "/x", "com/", "allow"),
        "https://example.com/en/1": ("example.com", "/en/1", "example.com/en/", "block"),
        "https://m.example.com/en/1": ("m.example.com", "/en/1", "example.com/en/", "block"),
        "https://www.example.com/en/1#t": ("www.example.com", "/en/1", "www.example.com/en/", "allow"),
        "https://notexample.com/en/1": ("notexample.com", "/en/1", "com/", "allow"),
        "x://b.net/es/": ("b.net", "/es/", "net/es/", "block"),
        "x://b.net/es": ("b.net", "/es", None, "allow"),
        "http://c.com": ("c.com", "", None, "allow"),
        "http://c.com?q=/": ("c.com", "", None, "allow"),
        "no scheme": ("", "", None, "allow"),
        "http://": ("", "", None, "allow"),
    }
    df = spark.createDataFrame([(i, u) for i, u in enumerate(cases)] + [(99, None), (None, "http://c.com"), (99, None)], URLS)
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in filter_urls(df).where("page_id < 90").collect()}
    assert [got[i] for i in range(len(cases))] == list(cases.values())
    assert filter_urls(df).count() == len(cases) + 3
    assert filter_urls(df.limit(0)).count() == 0


def test_templates_split_where_labels_differ(spark):
    rows = [(i, f"http://shop.org/{'spam' if i % 2 else 'news'}/{i}") for i in range(200)] + [(1000 + i, f"http://shop.org/{'a' if i % 2 else 'b'}/{i}") for i in range(100)]
    labels = spark.createDataFrame([(i, int(i < 200 and i % 2)) for i, _ in rows] + [(5, None)], "id bigint, bad int")
    got = {(r.path.split("/")[1], r.template, r.verdict) for r in filter_urls(spark.createDataFrame(rows, URLS), labels).collect()}
    assert ("spam", "/spam/*", "block") in got and {v for s, _, v in got if s != "spam"} == {"allow"}
    assert {t for s, t, _ in got if s in "ab"} <= {"/*/*", "/a/*", "/b/*"}


def test_quote_levels():
    assert levels("a\n> b\n>> c\n > > d") == [(0, "a"), (1, "b"), (2, "c"), (2, "d")]
    clean, said, quotes = parse("On Monday, Ann wrote:\n> how are you today\n\nFine, thanks a lot.")
    assert clean == "Fine, thanks a lot." and {q[0] for q in quotes} == {1} and said
    assert parse("no > quote\nhere") == ("no > quote\nhere", parse("no > quote\nhere")[1], [])


def test_replies(spark):
    rows = [
        (1, 0, "Shall we meet at noon tomorrow?\nI have the papers here."),
        (1, 1, "An aside about nothing at all."),
        (1, 2, "> Shall we MEET at noon,  tomorrow?\nYes, that suits me."),
        (1, 3, "Ann wrote:\n> Yes, that suits me.\n>> Shall we meet at noon tomorrow?\n\nGood, see you then."),
        (1, 4, "> nobody ever said this here\nOdd."),
        (2, 0, "> Yes, that suits me.\nIn another conversation."),
        (2, 1, None),
        (None, 0, "> Shall we meet at noon tomorrow?"),
        (1, 3, "Ann wrote:\n> Yes, that suits me.\n>> Shall we meet at noon tomorrow?\n\nGood, see you then."),
    ]
    got = link_quotes(spark.createDataFrame(rows, "conv_id bigint, turn bigint, text string").withColumn("c", F.lit(1))).collect()
    by = {(r.conv_id, r.turn): r for r in got}
    assert len(got) == len(rows)
    assert (by[1, 2].reply_to, by[1, 2].root_turn, by[1, 2].depth, by[1, 2].clean_text) == (0, 0, 1, "Yes, that suits me.")
    assert (by[1, 3].reply_to, by[1, 3].root_turn, by[1, 3].depth, by[1, 3].clean_text) == (2, 0, 2, "Good, see you then.")
    assert by[1, 4].reply_to is None and by[1, 4].n_quotes == 1 and by[1, 4].n_linked == 0
    assert by[2, 0].reply_to is None and by[2, 1].clean_text is None and by[1, 1].root_turn == 1


def test_planted_quotes(spark, sf):
    """The given conversations with quotes of earlier turns planted; links, roots, places and texts by brute force."""
    import random

    rng = random.Random(4)
    talks = {}
    for r in spark.read.parquet(f"{sf}/conversations.parquet").collect():
        talks.setdefault(r.conv_id, {}).setdefault(r.turn, []).append((r.role, r.text))
    talks[10**6] = {t: [("user", f"message number {t} of the long talk says w{rng.random()} here")] for t in range(3000)}  # a third of all rows and more
    rows, reply = [], {}
    for c, turns in talks.items():
        for t in sorted(turns):
            for k, (role, text) in enumerate(turns[t]):
                earlier = [u for u in turns if u < t]
                if k == 0 and earlier and rng.random() < 0.5:
                    to = rng.choice(earlier)
                    said = turns[to][0][1]
                    if len(said.split()) >= 3:
                        first = {u for u in turns if any(x[1] == said for x in turns[u])}
                        reply[c, t] = min(first)
                        text_in = "On Monday Ann wrote:\n" + "".join(f"> {x}\n" for x in said.split("\n")) + "\n" + text
                        rows.append((c, t, role, text_in, text))
                        continue
                rows.append((c, t, role, text, text))

    def root(c, t, n=0):
        return (t, n) if (c, t) not in reply else root(c, reply[c, t], n + 1)

    df = spark.createDataFrame([r[:4] for r in rows], "conv_id bigint, turn bigint, role string, text string")
    got = link_quotes(df, carry=("role",)).collect()
    assert len(reply) > 500 and len(got) == len(rows)
    by = {(r.conv_id, r.turn, r.role): r for r in got}
    place = {}
    for c, turns in talks.items():
        for n, t in enumerate(sorted(turns, key=lambda t: (root(c, t)[0], t))):
            place[c, t] = n
    for c, t, role, _, text in rows:
        r = by[c, t, role]
        assert (r.reply_to, r.root_turn, r.depth, r.position) == (reply.get((c, t)), *root(c, t), place[c, t])
        assert r.clean_text.strip() == text.strip()
    built = build_conversations(df, per_row=100)
    messages = {}
    for r in sorted(built.collect(), key=lambda r: (r.conv_id, r.part)):
        assert len({m.position for m in r.messages}) <= 100
        messages.setdefault(r.conv_id, []).extend(r.messages)
    for c, turns in talks.items():
        assert [m.turn for m in messages[c]] == [t for t in sorted(turns, key=place_of(c, place)) for _ in turns[t]]
        assert all(m.reply_to is None or place[c, m.reply_to] < m.position for m in messages[c])


def place_of(c, place):
    return lambda t: place[c, t]


def test_many_lines_are_parsed_in_one_pass():
    import time

    text = "".join(f"a line {i}\n" if i % 3 else f"> quoted {i}\n" for i in range(60_000)) + "\n" * 60_000
    began = time.time()
    clean, _, quotes = parse(text)
    assert time.time() - began < 10 and len(quotes) == 20_000 and ">" not in clean


def test_unquoted_conversations_stay(spark, sf):
    df = spark.read.parquet(f"{sf}/conversations.parquet")
    got = link_quotes(df)
    want = {(r.conv_id, r.turn): r.text for r in df.collect()}
    assert {(r.conv_id, r.turn): r.clean_text for r in got.collect()} == want
    assert link_quotes(df.limit(0)).count() == 0


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), []
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, sf).cache()
        out.append(docs)
    return out


def test_pipeline_stages(spark, sf, stages):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for s in stages[:-1]:
        assert s.columns == docs.columns
        assert s.where("NOT (n_chars <=> length(text))").count() == 0
    n = [s.count() for s in stages]
    assert docs.count() >= n[0] == n[1] >= n[2] >= n[3] == n[4] > 0.6 * docs.count()
    assert sorted(r.doc_id for r in corpus_pipeline.run(spark, sf).collect()) == sorted(r.doc_id for r in stages[-1].collect())


def test_near_copies_before_line_dedup_leave_the_pipeline(spark, sf, stages):
    """By brute force on the texts that line dedup was given: of similar documents that near-dedup gets, the first stays."""
    was = {r.doc_id: r.text for r in stages[0].collect()}
    given, kept = ({r.doc_id for r in s.collect()} for s in (stages[1], stages[2]))
    sets = {d: shingles(was[d]) for d in given}
    alike = lambda a, b: a == b if not a or not b else len(a & b) >= 0.8 * len(a | b)
    ids = sorted(given)
    group = classes([(a, b) for i, a in enumerate(ids) for b in ids[:i] if alike(sets[a], sets[b])], ids)
    assert any(d != r for d, r in group.items())
    assert all(d not in kept for d, r in group.items() if d != r)
    text = {r.doc_id: r.text for r in stages[1].collect()}
    assert {d for d, r in group.items() if d == r and text[d] == was[d]} <= kept


def test_pipeline_takes_nulls(spark, sf):
    docs = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (None, "a b c", "en", "s", 5)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, sf)
    assert docs.count() == 2  # one of the empty texts, and the other
