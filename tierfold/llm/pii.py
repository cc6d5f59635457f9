"""Personal data: patterns propose spans, checksums confirm them, words nearby adjust the score. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.spans import Kind, joined, with_spans

LOCAL = "A-Za-z0-9._%+-"
PART = "0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"
DIGIT = "cast(substr(d, j, 1) as int)"
LUHN = (
    "transform(array(reverse(regexp_replace($m, '[ -]', ''))), d -> length(d) <= 19 AND "
    f"aggregate(sequence(1, length(d)), 0, (s, j) -> s + CASE WHEN j % 2 = 1 THEN {DIGIT} WHEN {DIGIT} > 4 THEN 2 * {DIGIT} - 9 ELSE 2 * {DIGIT} END) % 10 = 0)[0]"
)
MOD97 = (
    "transform(array(replace($m, ' ', '')), d -> length(d) BETWEEN 15 AND 34 AND aggregate(sequence(1, length(d)), 0, (s, j) -> transform(array(substr(concat(substr(d, 5), left(d, 4)), j, 1)), "
    "c -> CASE WHEN c BETWEEN '0' AND '9' THEN (s * 10 + ascii(c) - 48) % 97 ELSE (s * 100 + ascii(c) - 55) % 97 END)[0]) = 1)[0]"
)
# Where a pattern could start anywhere in a run of its characters, only the run's start (or the end of the match before) is
# tried, and runs are taken whole: the same leftmost matches, without trying each place of a long run.
KINDS = [
    Kind("email", rf"(?:\G|(?<![{LOCAL}]))[{LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", guard="contains($t, '@')"),
    Kind("ip", r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}", rf"$m rlike '^{PART}(?:[.]{PART}){{3}}\\z'"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9]){12,}+", LUHN),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "length(regexp_replace($m, '[^0-9]', '')) BETWEEN 9 AND 15", guard="contains($t, '+')"),
    Kind("iban", r"[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?:\x20[A-Z0-9]{4}){2,7}(?:\x20[0-9]{1,3})?)", MOD97),
    Kind("phone_local", r"\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}"),
]
# Score of a confirmed span, and the words near it that raise the score by RAISE.
SCORES = {"email": 0.9, "ip": 0.6, "card": 0.8, "phone": 0.6, "iban": 0.9, "phone_local": 0.3}
WORDS = {
    "email": "mail|contact|write",
    "ip": "ip|address|host|server",
    "card": "card|visa|credit|debit|payment",
    "phone": "phone|tel|call|mobile|fax",
    "iban": "iban|account|bank|konto",
    "phone_local": "phone|tel|call|mobile|fax",
}
RAISE, NEEDED, CONTEXT = 0.3, 0.5, 40


def scan_pii(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_email, n_ip, n_card, n_phone, n_added, found (array of kind, start, end, text, score), base_sha256, spans, scores (one for each span).

    Spans of the kinds after phone are added where their score reaches NEEDED: an IBAN confirmed by mod 97, a local phone
    number only with a telling word within CONTEXT characters on either side, whatever stands between. Spans come by
    kind as listed, then by start. Null and empty texts have none; repeated rows stay; other columns are not carried.
    """
    cur = with_spans(df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_in")), KINDS, "_in", CONTEXT)
    scored = []
    for k, kind in enumerate(KINDS):
        near = f"lower(concat(x.before, ' ', x.after)) rlike '(?:{WORDS[kind.name]})'"
        score = f"least(1.0D, {SCORES[kind.name]}D + CASE WHEN {near} THEN {RAISE}D ELSE 0.0D END)"
        item = f"transform(_s{k}, x -> named_struct('kind', x.kind, 'start', x.start, 'end', x.end, 'text', x.text, 'score', {score}))"
        scored.append(item if k < 4 else f"filter({item}, x -> x.score >= {NEEDED}D)")
    cur = cur.select("_id", *(F.size(f"_s{k}").cast("bigint").alias(f"_n{k}") for k in range(4)), F.expr(f"concat({', '.join(scored[:4])})").alias("_base"), F.expr(f"concat({', '.join(scored[4:])})").alias("_more"))
    return cur.select(
        F.col("_id").alias(id_col),
        *(F.col(f"_n{k}").alias(f"n_{x.name}") for k, x in enumerate(KINDS[:4])),
        F.size("_more").cast("bigint").alias("n_added"),
        F.concat("_base", "_more").alias("found"),
        F.sha2(F.expr(joined("_base")), 256).alias("base_sha256"),
        F.expr(joined("concat(_base, _more)")).alias("spans"),
        F.expr("array_join(transform(concat(_base, _more), x -> format_number(x.score, '0.0')), ',')").alias("scores"),
    )
