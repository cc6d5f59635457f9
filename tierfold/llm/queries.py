"""The thin op queries: production parameters, whole tables, and DuckDB SQL where it can express the result."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm.common import table
from tierfold.llm.decontaminate import find_contamination
from tierfold.llm.lines import dedup_runs
from tierfold.llm.media import media_columns
from tierfold.llm.pieces import encode_documents
from tierfold.llm.pii import CONTEXT, NEEDED, PART, RAISE, SCORES, WORDS, scan_pii
from tierfold.llm.pii import KINDS as PII_KINDS
from tierfold.llm.quotes import link_quotes
from tierfold.llm.secrets import KINDS as SECRET_KINDS
from tierfold.llm.secrets import SCOPE, scan_secrets
from tierfold.llm.simhash import cluster_fingerprints
from tierfold.llm.toxicity import TARGETS, THRESHOLD, score, train
from tierfold.llm.urls import filter_urls


def piece_model() -> str:
    """The SentencePiece model's path: TIERFOLD_PIECE_MODEL, else the installed public one."""
    if found := os.environ.get("TIERFOLD_PIECE_MODEL"):
        return found
    try:
        from tierfold import _tokenizer_assets
    except ImportError:
        return "/opt/tokenizers/piece_bpe_32k.model"
    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(table(spark, sf_dir, "documents")).drop("found")


def _op1_sql() -> str:
    """The spans by kind from regular expressions, places from the gaps between matches, weak parts by a self join on distance."""
    valid = {"assign": "length(v) >= 6", "access": "length(m) >= 20", "key40": "length(m) = 40 AND regexp_matches(m, '[a-z]') AND regexp_matches(m, '[A-Z]') AND regexp_matches(m, '[0-9]')"}
    kinds = []
    for rank, k in enumerate(SECRET_KINDS):
        p = "'" + k.pattern.replace("'", "''") + "'"
        kinds.append(f"""SELECT doc_id, {rank} AS rank, '{k.name}' AS kind, s, s + length(m) AS e FROM (SELECT doc_id, ms[i] AS m, vs[i] AS v,
      CAST(list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS s
      FROM (SELECT *, unnest(range(1, len(ms) + 1)) AS i FROM (SELECT doc_id, string_split_regex(t, {p}) AS gaps, regexp_extract_all(t, {p}) AS ms, regexp_extract_all(t, {p}, {k.group}) AS vs FROM d))) WHERE {valid.get(k.name, 'true')}""")
    near = lambda names: f"EXISTS (SELECT 1 FROM parts q WHERE q.doc_id = p.doc_id AND q.kind IN ({names}) AND abs(q.s - p.s) <= {SCOPE})"
    secret, identifier = near("'assign', 'hex', 'key40'"), near("'access', 'login'")
    shown = "coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank)"
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), parts AS ({' UNION ALL '.join(kinds)}),
ok AS (SELECT * FROM parts p WHERE rank < 3 OR kind = 'login' AND {secret} OR kind = 'key40' AND {identifier} OR kind = 'endpoint' AND {secret} AND {identifier})
SELECT d.doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex, count(*) FILTER (rank >= 3) AS n_linked,
  sha256({shown} FILTER (rank < 3), '')) AS base_sha256, {shown}, '') AS spans FROM d LEFT JOIN ok USING (doc_id) GROUP BY d.doc_id"""


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_pii(table(spark, sf_dir, "documents")).drop("found")


def _op5_sql() -> str:
    """The spans by the plain patterns, without the operator's shortcuts; checksums by list functions."""
    digits = "list_transform(range(1, length(r) + 1), lambda j: CAST(r[j] AS INTEGER) * CASE WHEN j % 2 = 0 THEN 2 ELSE 1 END - CASE WHEN j % 2 = 0 AND CAST(r[j] AS INTEGER) > 4 THEN 9 ELSE 0 END)"
    turned = "list_transform(string_split(x[5:] || x[:4], ''), lambda c: CASE WHEN c BETWEEN '0' AND '9' THEN ascii(c) - 48 ELSE ascii(c) - 55 END)"
    patterns = {
        "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "true"),
        "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", f"regexp_full_match(m, '{PART}([.]{PART}){{3}}')"),
        "card": (r"[0-9]([\x20-]?[0-9])+", f"length(r) BETWEEN 13 AND 19 AND list_sum({digits}) % 10 = 0"),
        "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", "length(regexp_replace(m, '[^0-9]', '', 'g')) BETWEEN 9 AND 15"),
        "iban": (PII_KINDS[4].pattern, f"length(x) BETWEEN 15 AND 34 AND list_reduce({turned}, lambda s, v: CASE WHEN v > 9 THEN (s * 100 + v) % 97 ELSE (s * 10 + v) % 97 END) = 1"),
        "phone_local": (PII_KINDS[5].pattern, "true"),
    }
    near = f"lower(substring(t, greatest(s - {CONTEXT}, 0) + 1, least(s, {CONTEXT})) || ' ' || substring(t, e + 1, {CONTEXT}))"
    score = "CASE kind " + " ".join(f"WHEN '{k}' THEN least(CAST(1 AS DOUBLE), CAST({SCORES[k]} AS DOUBLE) + CASE WHEN regexp_matches({near}, '{w}') THEN {RAISE} ELSE 0 END)" for k, w in WORDS.items()) + " END"
    kinds = []
    for rank, (name, (pattern, valid)) in enumerate(patterns.items()):
        kinds.append(f"""SELECT doc_id, {rank} AS rank, '{name}' AS kind, s, s + length(m) AS e FROM (SELECT *, replace(m, ' ', '') AS x, reverse(regexp_replace(m, '[ -]', '', 'g')) AS r FROM (SELECT doc_id, gaps, i, ms[i] AS m,
      CAST(list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: length(x))), 0) AS BIGINT) AS s
      FROM (SELECT *, unnest(range(1, len(ms) + 1)) AS i FROM (SELECT doc_id, string_split_regex(t, '{pattern}') AS gaps, regexp_extract_all(t, '{pattern}') AS ms FROM d)))) WHERE {valid}""")
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in ("email", "ip", "card", "phone"))
    shown = "coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY rank, s)"
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), parts AS ({' UNION ALL '.join(kinds)}),
scored AS (SELECT * FROM (SELECT parts.*, {score} AS score FROM parts JOIN d USING (doc_id)) WHERE rank < 4 OR score >= {NEEDED})
SELECT d.doc_id, {counts}, count(*) FILTER (rank >= 4) AS n_added, sha256({shown} FILTER (rank < 4), '')) AS base_sha256, {shown}, '') AS spans,
  coalesce(string_agg(printf('%.1f', score), ',' ORDER BY rank, s), '') AS scores FROM d LEFT JOIN scored USING (doc_id) GROUP BY d.doc_id"""


def op2_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns(table(spark, sf_dir, "documents"))


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cluster_fingerprints(table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    chain = train(docs, table(spark, sf_dir, "labels"), TARGETS)
    scored = score(docs.select("doc_id", "text"), chain)
    return scored.select("doc_id", "p_low_quality", "p_toxic", (F.col("p_toxic") >= THRESHOLD).alias("toxic"))


def op6_quotes(spark: SparkSession, sf_dir: str) -> DataFrame:
    linked = link_quotes(table(spark, sf_dir, "conversations"))
    return linked.select("conv_id", "turn", "n_quotes", "n_linked", "reply_to", "root_turn", "depth", "position", F.sha2(F.coalesce("clean_text", F.lit("")), 256).alias("clean_sha256"))


def op7_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.expr("toxic = 1 OR quality = 0").cast("int").alias("bad"))
    return filter_urls(table(spark, sf_dir, "pages"), labels)


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("spans")


OP8_SQL = """
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(len(w), 10) AS size, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS win
        FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT size FROM win),
dw AS (SELECT doc_id, size, unnest(range(1, len(w) - size + 2)) AS i, w FROM d, sizes WHERE len(w) >= size),
dwin AS (SELECT doc_id, size, i, array_to_string(w[i:i + size - 1], ' ') AS win FROM dw),
hit AS (SELECT doc_id, dwin.size, i, item_id FROM dwin JOIN win USING (win)),
words AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + size)) AS p FROM hit) GROUP BY 1),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY 1)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (doc_id) LEFT JOIN items USING (doc_id)
"""


def op9_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents"), piece_model(), with_ids=False, digests=True)


def op10_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = dedup_runs(table(spark, sf_dir, "documents").select("doc_id", "text"), counts=True, within=True)
    return done.select("doc_id", "n_removed", "n_cut", F.length("text").cast("bigint").alias("n_chars_left"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


QUERIES = {"op1_secrets": op1_secrets, "op5_pii": op5_pii, "op2_media": op2_media, "op3_simhash": op3_simhash, "op4_toxicity": op4_toxicity, "op6_quotes": op6_quotes, "op7_urls": op7_urls, "op8_decontaminate": op8_decontaminate, "op9_pieces": op9_pieces, "op10_lines": op10_lines}
ORACLE_SQL = {"op1_secrets": _op1_sql(), "op5_pii": _op5_sql(), "op8_decontaminate": OP8_SQL}
