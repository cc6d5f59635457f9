"""Secret scans with multipart credential linking, in DataFrame functions only.

Single parts that are telling by themselves are always reported: assignments to a secret's name, access identifiers,
long hexadecimal strings. Weak candidates (a login or client name, a 40-character key-like string, an endpoint) are
reported only where the parts that make them a credential stand in the same scope: an interval join, within each text,
of identifiers, secrets and endpoints by the distance of their starts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.spans import Kind, joined, with_spans

# The patterns of the kinds, the first three always reported.
ASSIGN = r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
LOGIN = r"(?:[Uu]ser(?:_?(?:name|id))?|[Ll]ogin|[Cc]lient_?id|[Aa]ccount(?:_?id)?|[Kk]ey_?id)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9_.@-]{3,}"
KEY40 = r"[A-Za-z0-9+/]{40,}"
ENDPOINT = r"https?://[A-Za-z0-9.-]{4,}(?::[0-9]+)?(?:/[A-Za-z0-9_./-]*)?|(?:[Hh]ost|[Ee]ndpoint|[Ss]erver)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9.-]{4,}"
KINDS = [
    Kind("assign", ASSIGN, "length($g) >= 6", 2),
    Kind("access", ACCESS, "length($m) >= 20", guard="contains($t, 'AKIA')"),
    Kind("hex", HEX),
    Kind("login", LOGIN),
    Kind("key40", KEY40, "length($m) = 40 AND $m rlike '[a-z]' AND $m rlike '[A-Z]' AND $m rlike '[0-9]'"),
    Kind("endpoint", ENDPOINT),
]
#: Starts of complementary parts are so many code points apart at most.
SCOPE = 200
#: Parts that can start within a scope on one side: six kinds whose matches do not overlap and have 6 characters or more.
NEAR = 6 * (SCOPE // 6 + 1)


def scan_secrets(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_assign, n_access, n_hex, n_linked, found (array of kind, start, end, text), base_sha256, spans.

    A login is reported where a secret (assignment, hex string, key40) starts in its scope, a key40 where an identifier
    (access, login) does, an endpoint where both do. Spans are ordered by start, then by kind as listed in KINDS. Null and
    empty texts have no spans; repeated rows stay; other columns are not carried. All work is within a row, and a part is
    compared with the parts near it only, so that long texts with many parts cost no square.
    """
    cur = with_spans(df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_in")), KINDS, "_in")
    slim = "x -> named_struct('start', x.start, 'rank', x.rank, 'kind', x.kind, 'end', x.end, 'text', x.text)"
    parts = "sort_array(concat(" + ", ".join(f"transform(_s{k}, {slim})" for k in range(len(KINDS))) + "))"
    cur = cur.select("_id", *(F.size(f"_s{k}").cast("bigint").alias(f"_n{k}") for k in range(3)), F.expr(parts).alias("_parts"))
    near = f"slice(_parts, greatest(i - {NEAR}, 0) + 1, {2 * NEAR + 1})"
    has = lambda kinds: f"exists({near}, p -> p.kind IN ({kinds}) AND abs(p.start - x.start) <= {SCOPE})"
    secret, identifier = has("'assign', 'hex', 'key40'"), has("'access', 'login'")
    good = f"CASE x.kind WHEN 'login' THEN {secret} WHEN 'key40' THEN {identifier} WHEN 'endpoint' THEN {secret} AND {identifier} ELSE true END"
    cur = cur.withColumn("_ok", F.expr(f"CASE WHEN size(_parts) = 0 THEN _parts ELSE filter(_parts, (x, i) -> {good}) END"))
    base = "filter(_ok, x -> x.rank < 3)"
    return cur.select(
        F.col("_id").alias(id_col),
        F.col("_n0").alias("n_assign"),
        F.col("_n1").alias("n_access"),
        F.col("_n2").alias("n_hex"),
        F.expr(f"cast(size(_ok) - size({base}) as bigint)").alias("n_linked"),
        F.expr("transform(_ok, x -> named_struct('kind', x.kind, 'start', x.start, 'end', x.end, 'text', x.text))").alias("found"),
        F.sha2(F.expr(joined(base)), 256).alias("base_sha256"),
        F.expr(joined("_ok")).alias("spans"),
    )
