"""Placement by expected cost."""

from __future__ import annotations

from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.operators import placement as P
from tierfold.operators.baselines import age_policy, best_per_file, single_type
from tierfold.operators.containers import container_stats, pack_containers
from tierfold.operators.dedup import first_appearance
from tierfold.operators.restore import coalesce_requests
from tierfold.pricing import BOOKS
from tierfold.queries.chunks import resolved
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import DOC_CAPACITY, packed_sql, with_ctes

PRICES = {t: BOOKS["A"][t] for t in ("cold", "hot")}
TODAY = "2000-06-30"


def hinted_blocks(spark, sf):
    """fp, n_bytes, refs, days (to expiry from TODAY, a year where unknown), reads_day."""
    h = P.inherit_hints(X.doc_recipes(spark, sf))
    days = F.greatest(F.coalesce(F.date_diff("expires_on", F.lit(TODAY).cast("date")), F.lit(365)), F.lit(0)).cast("bigint")
    return h.select("fp", "n_bytes", "refs", days.alias("days"), (F.coalesce("reads_pico", F.lit(0)).cast("double") / F.lit(1e12)).alias("reads_day"))


def run_sql(p, days="days", reads="reads_day", requests="1.0", minimum=False):
    billed = f"greatest({days}, {p.min_days})" if minimum else days
    return f"CAST(round(n_bytes * {billed} * {p.byte_day} + {days} * {reads} * ({p.get} * {requests} + n_bytes * ({p.retrieval} + {p.egress}))) AS BIGINT)"


def insert_sql(p):
    return f"CAST(round(n_bytes * {p.put} / {DOC_CAPACITY}) AS BIGINT)"


def costs_sql(source="blocks", **how):
    return f"SELECT *, {', '.join(f'{insert_sql(p)} + {run_sql(p, **how)} AS {t}_units' for t, p in PRICES.items())} FROM {source}"


CHOICE = "CASE WHEN cold_units <= hot_units THEN 'cold' ELSE 'hot' END AS storage_type"


def costs(spark, sf, **how):
    return P.placement_costs(hinted_blocks(spark, sf), PRICES, DOC_CAPACITY, **how)


def choice(df):
    return P.choose_storage(df, ["cold", "hot"])


@query("placement_costs", with_ctes("blocks", f"SELECT fp, hot_units, cold_units FROM ({costs_sql()})"))
def _(spark, sf):
    return costs(spark, sf).select(hexed("fp").alias("fp"), "hot_units", "cold_units")


@query("placement_choice", with_ctes("blocks", f"SELECT fp, hot_units, cold_units, {CHOICE} FROM ({costs_sql()})"))
def _(spark, sf):
    return choice(costs(spark, sf)).select(hexed("fp").alias("fp"), "hot_units", "cold_units", "storage_type")


@query("placement_with_latency_cap", with_ctes("blocks", f"SELECT fp, CASE WHEN refs > 1 OR hot_units < cold_units THEN 'hot' ELSE 'cold' END AS storage_type FROM ({costs_sql()})"))
def _(spark, sf):
    """Shared blocks must be back within an hour; cold storage takes five."""
    limited = costs(spark, sf).withColumn("limit", F.when(F.col("refs") > 1, 1))
    return P.choose_storage(limited, ["cold", "hot"], F.col("limit"), {"cold": 5, "hot": 0}).select(hexed("fp").alias("fp"), "storage_type")


@query("placement_insert_share", with_ctes("blocks", f"SELECT fp, {insert_sql(PRICES['hot'])} AS hot_units, {insert_sql(PRICES['cold'])} AS cold_units FROM blocks"))
def _(spark, sf):
    share = lambda t: P.insert_share(PRICES[t], F.col("n_bytes"), DOC_CAPACITY).alias(f"{t}_units")
    return hinted_blocks(spark, sf).select(hexed("fp").alias("fp"), share("hot"), share("cold"))


@query("placement_restore_modes", with_ctes("blocks", "requests", f"SELECT fp, cold_units, {insert_sql(PRICES['cold'])} + {run_sql(PRICES['cold'], requests='per_block')} AS local_units FROM ({costs_sql()}) JOIN (SELECT fp, min(CAST(requests AS DOUBLE) / blocks) AS per_block FROM raw JOIN requests USING (file_id) GROUP BY 1) USING (fp)"))
def _(spark, sf):
    """One request a block, against what the best file that holds it needs per block."""
    rows = resolved(spark, sf)
    per_file = coalesce_requests(rows).select("file_id", (F.col("requests").cast("double") / F.col("blocks")).alias("per_block"))
    per_block = rows.select("file_id", "fp").join(per_file, "file_id").groupBy("fp").agg(F.min("per_block").alias("per_block"))
    near = P.placement_costs(hinted_blocks(spark, sf).join(per_block, "fp"), {"cold": PRICES["cold"]}, DOC_CAPACITY, requests=F.col("per_block")).withColumnRenamed("cold_units", "local_units")
    return P.placement_costs(near, {"cold": PRICES["cold"]}, DOC_CAPACITY).select(hexed("fp").alias("fp"), "cold_units", "local_units")


@query("placement_min_duration", with_ctes("blocks", f"SELECT storage_type, count(*) AS blocks FROM (SELECT {CHOICE} FROM ({costs_sql(minimum=True)})) GROUP BY 1"))
def _(spark, sf):
    return choice(costs(spark, sf, respect_minimum=True)).groupBy("storage_type").agg(F.count(F.lit(1)).alias("blocks"))


@query("hints_inherited", with_ctes("raw", "SELECT fp, count(*) AS refs, max(e) AS expires_on, CAST(sum(q) AS BIGINT) AS reads_pico FROM (SELECT fp, file_id, max(expires_on) AS e, max(reads_pico) AS q FROM raw GROUP BY 1, 2) GROUP BY 1"))
def _(spark, sf):
    return P.inherit_hints(X.doc_recipes(spark, sf)).select(hexed("fp").alias("fp"), "refs", "expires_on", "reads_pico")


def _hints(name, expected):
    factor = f"greatest({expected} - refs, 1)"

    @query(name, with_ctes("blocks", f"SELECT fp, days * {factor} AS days, round(reads_day * {factor}, 12) AS reads_day FROM blocks"))
    def _(spark, sf):
        return P.adjust_hints(hinted_blocks(spark, sf), expected).select(hexed("fp").alias("fp"), "days", F.round("reads_day", 12).alias("reads_day"))


_hints("hints_adjusted_R5", 5)
_hints("hints_adjusted_R1", 1)


@query("expected_refs_observed", with_ctes("trace", f"SELECT CAST(round(sum(refs) / count(*)) AS BIGINT) AS expected_refs FROM (SELECT fp, count(DISTINCT file_id) AS refs, min(snap) AS first FROM trace GROUP BY 1) WHERE first <= DATE '{X.AS_OF}'"))
def _(spark, sf):
    index = X.trace(spark, sf).groupBy("fp").agg(F.count_distinct("file_id").alias("refs"), F.min("snap").alias("first"))
    return P.expected_refs_observed(index, F.col("first") <= X.AS_OF)


@query("placement_promotions", with_ctes("blocks", f"SELECT fp, refs FROM (SELECT *, {insert_sql(PRICES['hot'])} + {run_sql(PRICES['hot'], reads='(reads_day * 40)')} AS h, {run_sql(PRICES['cold'], reads='(reads_day * 40)')} AS c FROM blocks WHERE days > 0) WHERE h < c"))
def _(spark, sf):
    """Cold blocks whose reads have grown fortyfold."""
    grown = hinted_blocks(spark, sf).where("days > 0").withColumn("reads_day", F.col("reads_day") * 40)
    return P.promotions(grown, PRICES["hot"], PRICES["cold"], DOC_CAPACITY).select(hexed("fp").alias("fp"), "refs")


@query("pack_by_storage", with_ctes("owners", "blocks", "SELECT system_id, storage_type, ordinal, count(*) AS n_blocks, CAST(sum(n_bytes) AS BIGINT) AS used_bytes FROM (" + packed_sql(f"(SELECT o.*, storage_type FROM owners o JOIN (SELECT fp, {CHOICE} FROM ({costs_sql()})) USING (fp))", DOC_CAPACITY, keys="system_id, storage_type") + ") GROUP BY 1, 2, 3"))
def _(spark, sf):
    typed = first_appearance(X.doc_recipes(spark, sf)).join(choice(costs(spark, sf)).select("fp", "storage_type"), "fp")
    placed = pack_containers(typed, DOC_CAPACITY, keys=("system_id", "storage_type"))
    return container_stats(placed, ("system_id", "storage_type", "ordinal")).drop("first_file", "last_file")


@query("restore_rate_history", "SELECT user_id, count(*) AS restores, round(count(*) / 30, 9) AS reads_day FROM events WHERE event_type = 'view' GROUP BY 1")
def _(spark, sf):
    return P.rate_from_history(X.table(spark, sf, "events").where("event_type = 'view'"), "user_id", 30)


@query("restore_rate_class", "SELECT doc_id, CASE WHEN toxic = 1 THEN round(0.001 / 365, 12) WHEN quality = 1 THEN round(1.0 / 30, 12) ELSE round(1.0 / 365, 12) END AS reads_day FROM labels".replace("0.001", "CAST(0.001 AS DOUBLE)").replace("1.0", "CAST(1.0 AS DOUBLE)"))
def _(spark, sf):
    label = F.when(F.col("toxic") == 1, "rare").when(F.col("quality") == 1, "frequent").otherwise("sporadic")
    return X.table(spark, sf, "labels").select("doc_id", F.round(P.rate_from_class(label), 12).alias("reads_day"))


@query("restore_rate_sla", "SELECT c_custkey, round(CAST(c_nationkey % 5 + 1 AS DOUBLE) / 365, 9) AS reads_day FROM customer")
def _(spark, sf):
    return X.table(spark, sf, "customer").select("c_custkey", F.round(P.rate_from_sla((F.col("c_nationkey") % 5 + 1).cast("double"), F.lit(365)), 9).alias("reads_day"))


def _bill(name, oracle_type, typed):
    units = f"CASE storage_type WHEN 'cold' THEN {insert_sql(PRICES['cold'])} + {run_sql(PRICES['cold'])} ELSE {insert_sql(PRICES['hot'])} + {run_sql(PRICES['hot'])} END"

    @query(name, with_ctes("blocks", "owners", f"SELECT storage_type, count(*) AS blocks, CAST(sum({units}) AS DOUBLE) / 1e6 AS mega_units FROM ({oracle_type}) GROUP BY 1"))
    def _(spark, sf):
        rows = typed(spark, sf)
        cost = {t: P.insert_share(p, F.col("n_bytes"), DOC_CAPACITY) + P.run_cost(p, F.col("n_bytes"), F.col("days"), F.col("reads_day")) for t, p in PRICES.items()}
        units = F.when(F.col("storage_type") == "cold", cost["cold"]).otherwise(cost["hot"])
        return rows.groupBy("storage_type").agg(F.count(F.lit(1)).alias("blocks"), (F.sum(units.cast("decimal(38,0)")).cast("double") / F.lit(1e6)).alias("mega_units"))


def owned(spark, sf):
    return hinted_blocks(spark, sf).join(first_appearance(X.doc_recipes(spark, sf)).select("fp", "file_id", "reg_seq"), "fp")


OWNED = "(SELECT b.*, file_id, reg_seq FROM blocks b JOIN owners USING (fp))"
_bill("bill_hot_only", "SELECT *, 'hot' AS storage_type FROM blocks", lambda s, d: single_type(hinted_blocks(s, d), "hot"))
_bill("bill_cold_only", "SELECT *, 'cold' AS storage_type FROM blocks", lambda s, d: single_type(hinted_blocks(s, d), "cold"))
_bill("bill_tiered", f"SELECT *, {CHOICE} FROM ({costs_sql()})", lambda s, d: choice(costs(s, d)))
_bill("bill_age_policy", f"SELECT *, CASE WHEN reg_seq % 365 <= 91 THEN 'cold' ELSE 'hot' END AS storage_type FROM {OWNED}", lambda s, d: age_policy(owned(s, d), F.lit(181) - F.col("reg_seq") % 365, 90))
_bill("bill_file_level", f"SELECT b.*, storage_type FROM {OWNED} b JOIN (SELECT file_id, CASE WHEN sum(cold_units) <= sum(hot_units) THEN 'cold' ELSE 'hot' END AS storage_type FROM ({costs_sql(OWNED)}) GROUP BY 1) USING (file_id)", lambda s, d: best_per_file(owned(s, d), PRICES, DOC_CAPACITY))


def _wrong(name, error):
    _bill(name, f"SELECT * EXCLUDE (hot_units, cold_units), {CHOICE} FROM ({costs_sql(reads=f'(reads_day * {error!r})')})", lambda s, d: choice(P.placement_costs(hinted_blocks(s, d).withColumn("true_rate", F.col("reads_day")).withColumn("reads_day", F.col("reads_day") * F.lit(error)), PRICES, DOC_CAPACITY)).drop("reads_day").withColumnRenamed("true_rate", "reads_day"))


_wrong("bill_rate_over", 10.0)
_wrong("bill_rate_under", 0.1)
