"""URL filters: listed rules first, then a tree of path templates per host.

Paths become shapes (digits, hexadecimal names and long slugs give way to placeholders). Then the tree is built level by
level. Where the segments below a node vary (more than one value for every two pages) they become a wildcard, but for
those whose labels are clearly unlike their siblings'. Where they are few, siblings merge into a wildcard if their
labelled rates are similar, and stay by themselves if not, however small their share. A template is rejected if its
labelled purity, smoothed towards the overall rate, is high enough.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import cut, lower_az, uncut

# Fixed values: (verdict, host, path) of the listed rules.
RULES = [
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
]
#: Different segments for each page of a node from which they vary.
VARIABLE = 0.5
#: Difference of a branch's labelled rate from its siblings', in standard errors of the pooled rate, up to which it merges
#: with them: where segments are few, and where they vary.
SIMILAR, CLEAR = 1.0, 2.58
#: Weight of the overall rate in a template's purity (pages), and the purity from which it is rejected.
SMOOTHING, REJECT_AT = 5.0, 0.5


def parsed(url: Column) -> tuple[Column, Column]:
    """(host, path); both empty for null or where :// is missing."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    return F.coalesce(lower_az(host), F.lit("")), F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits, else nulls. A rule fits its host and subdomains, and paths that start with its own."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, what).otherwise(verdict)
    return rule, verdict


def shape(path: Column) -> Column:
    """Segments of a path with placeholders for what varies."""
    one = lambda s: F.when(F.rlike(s, F.lit(r"^(?=.*[0-9])[0-9a-fA-F-]{8,}(?:\.[a-z]{2,5})?$")), F.lit("{h}")).when((F.length(s) > 40) | F.rlike(s, F.lit("(?:-[^-]+){3}")), F.lit("{s}")).otherwise(F.regexp_replace(s, r"[0-9]+", "{n}"))
    parts = F.split(F.regexp_replace(path, "^/", ""), "/", -1)
    return F.when(path == "", F.array().cast("array<string>")).otherwise(F.transform(parts, one))


def template_tree(shaped: DataFrame) -> DataFrame:
    """(host, segs, template, purity) for shaped: host, segs, n, lab, bad (rows, labelled rows, bad ones of these)."""
    total = shaped.agg(F.sum("lab").alias("l"), F.sum("bad").alias("b"), F.max(F.size("segs")).alias("depth")).first()
    prior = (total["b"] or 0) / total["l"] if total["l"] else 0.0
    tree = cut(shaped.withColumn("template", F.lit("")), "tree")
    level = 0
    while level < (total["depth"] or 0):
        here = tree.where(F.size("segs") > level).withColumn("child", F.get("segs", F.lit(level)))
        # Deeper groups are parts of these: where no group has two labelled shapes and mixed labels, none splits any more.
        mixed = here.groupBy("host", "template").agg(F.count_if(F.col("lab") > 0).alias("k"), F.sum("lab").alias("lab"), F.sum("bad").alias("bad"))
        if mixed.where("k > 1 AND bad > 0 AND bad < lab").isEmpty():
            break
        branch = here.groupBy("host", "template", "child").agg(*(F.sum(c).alias(c) for c in ("n", "lab", "bad")))
        parent = branch.groupBy("host", "template").agg(F.count(F.lit(1)).alias("values"), *(F.sum(c).alias(f"all_{c}") for c in ("n", "lab", "bad")))
        both = branch.join(parent, ["host", "template"])
        rest_lab, rest_bad = F.col("all_lab") - F.col("lab"), F.col("all_bad") - F.col("bad")
        pooled = F.col("all_bad") / F.greatest("all_lab", F.lit(1))
        spread = F.sqrt(pooled * (1 - pooled) * (1 / F.greatest("lab", F.lit(1)) + 1 / F.greatest(rest_lab, F.lit(1))))
        gap = F.abs(F.col("bad") / F.greatest("lab", F.lit(1)) - rest_bad / F.greatest(rest_lab, F.lit(1)))
        apart = both.where((F.col("lab") > 0) & (rest_lab > 0) & (gap > F.when(F.col("values") > VARIABLE * F.col("all_n"), CLEAR).otherwise(SIMILAR) * spread))
        own = apart.select("host", "template", "child", F.lit(True).alias("own"))
        step = F.when(F.size("segs") <= level, F.lit("")).otherwise(F.concat(F.lit("/"), F.when(F.col("own"), F.col("child")).otherwise("*")))
        grown = tree.withColumn("child", F.get("segs", F.lit(level))).join(own, ["host", "template", "child"], "left")
        after = cut(grown.select("host", "segs", "n", "lab", "bad", F.concat("template", step).alias("template")), "tree")
        uncut(tree)
        tree = after
        level += 1
    tree = tree.withColumn("template", F.concat("template", F.expr(f"repeat('/*', greatest(size(segs) - {level}, 0))")))
    sums = tree.groupBy("host", "template").agg(F.sum("lab").alias("l"), F.sum("bad").alias("b"))
    pure = sums.select("host", "template", ((F.col("b") + SMOOTHING * prior) / (F.col("l") + SMOOTHING)).alias("purity"))
    return tree.select("host", "segs", "template").join(pure, ["host", "template"])


def filter_urls(pages: DataFrame, labels: DataFrame | None = None, id_col: str = "page_id", url_col: str = "url", rules: list | None = None, label_id: str = "id", bad: str = "bad") -> DataFrame:
    """One row per input row: id, host, path, rule (null if none), verdict (the rule's, else the template's), template, purity.

    labels: (label_id, bad: 0 or 1) for some ids; of several for one id the larger counts, nulls don't. purity is the rate
    of bad pages of a template, smoothed by SMOOTHING pages of the overall rate and rounded to 6 digits; from REJECT_AT
    on its verdict is block. Null and malformed urls have empty host and path and the empty template. Repeated rows stay;
    other columns are not carried. Pages are counted by host and shape before any tree is built, so that a hot host moves
    few rows; pages meet their template by a join that Spark can split.
    """
    host, path = parsed(F.col(url_col))
    rows = pages.select(F.col(id_col).alias("_id"), host.alias("host"), path.alias("path")).withColumn("segs", shape(F.col("path")))
    if labels is None:
        marked = rows.select("host", "segs", F.lit(0).alias("lab"), F.lit(0).alias("bad"))
    else:
        known = labels.where(F.col(bad).isNotNull()).groupBy(F.col(label_id).alias("_id")).agg(F.max(F.col(bad).cast("int")).alias("bad"))
        marked = rows.join(known, "_id", "left").select("host", "segs", F.col("bad").isNotNull().cast("int").alias("lab"), F.coalesce("bad", F.lit(0)).alias("bad"))
    shaped = marked.groupBy("host", "segs").agg(F.count(F.lit(1)).alias("n"), F.sum("lab").alias("lab"), F.sum("bad").alias("bad"))
    tree = cut(template_tree(cut(shaped, "shapes")), "templates")
    met = rows.join(tree, ["host", "segs"], "left")
    rule, verdict = rule_of(F.col("host"), F.col("path"), RULES if rules is None else rules)
    purity = F.round("purity", 6)
    return met.select(F.col("_id").alias(id_col), "host", "path", rule.alias("rule"), F.coalesce(verdict, F.when(purity >= REJECT_AT, "block").otherwise("allow")).alias("verdict"), "template", purity.alias("purity"))
