"""Spans of regular expressions in texts, with DataFrame functions only.

Spark's functions find matches but not their places. A text split at its matches gives the gaps between them, so that a
match starts after the gaps and matches before it. Offsets are code points, ends are exclusive.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK = 64


@dataclass(frozen=True)
class Kind:
    """A kind of span: where it may occur (guard, SQL over the text t), its Java pattern, and SQL over the match m (and group g) that a
    match must meet, else it is dropped."""

    name: str
    pattern: str
    valid: str = "true"
    group: int = 0
    guard: str = "true"


def quoted(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def prefix_sums(numbers: str) -> str:
    """SQL: of an array of ints, for each place the sum of those before it; in blocks, so that long arrays cost no square."""
    total = lambda part: f"aggregate({part}, 0, (s, x) -> s + x)"
    blocks = f"transform(sequence(0, (size(n) - 1) div {BLOCK}), b -> {total(f'slice(n, b * {BLOCK} + 1, {BLOCK})')})"
    sums = f"transform(array({blocks}), k -> transform(k, (x, b) -> {total('slice(k, 1, b)')}))[0]"
    return f"transform(array({numbers}), n -> transform(array({sums}), p -> transform(n, (x, i) -> p[i div {BLOCK}] + {total(f'slice(n, (i div {BLOCK}) * {BLOCK} + 1, i % {BLOCK})')}))[0])[0]"


def with_spans(df: DataFrame, kinds: list[Kind], text_col: str, context: int = 0) -> DataFrame:
    """df with _text (null: empty) and for each kind, in order, an array column _s0, _s1, ... of its spans:
    (start, end, kind, rank, text, before, after); before and after are at most `context` characters of the text beside it,
    put together from the gaps and matches near by, so that texts with many matches cost no square.
    """
    kept = df.columns
    cur = df.withColumn("_text", F.coalesce(F.col(text_col), F.lit("")))
    found = []
    for k, kind in enumerate(kinds):
        matches = F.expr(f"CASE WHEN {kind.guard.replace('$t', '_text')} THEN regexp_extract_all(_text, {quoted(kind.pattern)}, 0) ELSE array() END")
        found.append(matches.alias(f"_m{k}"))
    cur = cur.select(*kept, "_text", *found)
    gaps = [F.expr(f"CASE WHEN size(_m{k}) > 0 THEN split(_text, {quoted(x.pattern)}, -1) END").alias(f"_g{k}") for k, x in enumerate(kinds)]
    groups = [F.expr(f"CASE WHEN size(_m{k}) > 0 THEN regexp_extract_all(_text, {quoted(x.pattern)}, {x.group}) END" if x.group else f"_m{k}").alias(f"_v{k}") for k, x in enumerate(kinds)]
    cur = cur.select(*kept, "_text", *(f"_m{k}" for k in range(len(kinds))), *gaps, *groups)
    spans = []
    for k, kind in enumerate(kinds):
        starts = prefix_sums(f"transform(_m{k}, (x, i) -> length(_g{k}[i]) + length(x))")
        before = f"array_join(transform(sequence(greatest(i - {context}, 0), i), j -> concat(right(_g{k}[j], {context}), CASE WHEN j < i THEN right(_m{k}[j], {context}) ELSE '' END)), '')"
        after = f"array_join(transform(sequence(i + 1, least(i + 1 + {context}, size(_m{k}))), j -> concat(left(_g{k}[j], {context}), CASE WHEN j < size(_m{k}) THEN left(_m{k}[j], {context}) ELSE '' END)), '')"
        sides = f", 'before', right(CASE WHEN length(_g{k}[i]) >= {context} THEN _g{k}[i] ELSE {before} END, {context}), 'after', left(CASE WHEN length(_g{k}[i + 1]) >= {context} THEN _g{k}[i + 1] ELSE {after} END, {context})" if context else ""
        struct = f"named_struct('start', o[i] + length(_g{k}[i]), 'rank', {k}, 'kind', '{kind.name}', 'end', o[i] + length(_g{k}[i]) + length(m), 'text', m{sides}, 'g', _v{k}[i])"
        valid = f"filter(transform(array({starts}), o -> transform(_m{k}, (m, i) -> {struct}))[0], s -> {kind.valid.replace('$m', 's.text').replace('$g', 's.g')})"
        none = valid.replace(f"array({starts})", "array(array(0))").replace(f"transform(_m{k}, (m, i)", "transform(cast(array() as array<string>), (m, i)")
        spans.append(F.expr(f"CASE WHEN size(_m{k}) > 0 THEN {valid} ELSE {none} END").alias(f"_s{k}"))
    return cur.select(*kept, "_text", *spans)


def joined(spans: str) -> str:
    """SQL: kind:start:end of each span, comma-joined in the array's order."""
    return f"array_join(transform({spans}, s -> concat(s.kind, ':', s.start, ':', s.end)), ',')"
