"""Context of personal data: CONTEXT characters of the text on either side, past other spans of the kind."""

import re

from tierfold.llm.pii import CONTEXT, KINDS, RAISE, SCORES, WORDS, scan_pii


def test_lists_of_numbers(spark):
    rows = [
        (1, "Phone: 212-555-0100, 212-555-0101, 212-555-0102"),
        (2, "212-555-0100, 212-555-0101, 212-555-0102: é fax"),
        (3, "phone 212-555-0100 " + "x" * 60 + " 212-555-0101"),
        (4, "ip 1.2.3.4, 1.2.3.5, 300.1.1.1, 1.2.3.6 and 1.2.3.7, 1.2.3.8"),
        (5, "mail " + "a@b.co " * 12),
    ]
    got = {r.doc_id: [(x.kind, x.start, x.end, x.score) for x in r.found] for r in scan_pii(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert [k for k, *_ in got[1]] == ["phone_local"] * 3 and [k for k, *_ in got[2]] == ["phone_local"] * 3 and len(got[3]) == 1
    assert len(got[4]) == 5 and len(got[5]) == 12
    for i, text in rows:
        for kind, start, end, score in got[i]:
            near = f"{text[max(0, start - CONTEXT) : start]} {text[end : end + CONTEXT]}".lower()
            assert score == min(1.0, SCORES[kind] + (RAISE if re.search(WORDS[kind], near) else 0.0)), (i, start)
    assert {k for v in got.values() for k, *_ in v} <= {k.name for k in KINDS}
