"""Garbage collection (M34-M47) over the traces."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.functions.chunking import hexed
from tierfold.operators import gc
from tierfold.operators.containers import pack_containers
from tierfold.operators.dedup import first_appearance
from tierfold.operators.measures import container_fates, space_amplification
from tierfold.pricing import BOOKS, sql_values
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import AS_OF, TRACE_CAPACITY, packed_sql, with_ctes
from tierfold.sources.scratch import once

COLD, HOT = BOOKS["A"]["cold"], BOOKS["A"]["hot"]
EVERY = 30


@dataclass
class Given:
    """What the queries here start from, each written once: recipes told by AS_OF, where their blocks are, what is live."""

    told: DataFrame
    stored: DataFrame
    files: DataFrame
    live: DataFrame
    state: DataFrame


def given(spark, sf):
    rows = once(told(spark, sf), "told")
    files = gc.expire_files(rows.select("system_id", "file_id", "expires_on").distinct(), AS_OF)
    live, placed = once(gc.mark_live(rows, files), "live"), once(packed(rows), "stored")
    return Given(rows, placed, files, live, once(gc.container_liveness(placed, live), "state"))


def told(spark, sf):
    return X.trace(spark, sf).where(F.col("snap") <= AS_OF)


def stored(spark, sf):
    return packed(told(spark, sf))


def packed(rows):
    owners = first_appearance(rows)
    made = owners.withColumn("created_on", F.last_day(F.add_months(F.lit("1996-01-01").cast("date"), (F.col("reg_seq") - 1).cast("int"))))
    return pack_containers(made, TRACE_CAPACITY)


def live_files(spark, sf):
    return gc.expire_files(told(spark, sf).select("system_id", "file_id", "expires_on").distinct(), AS_OF)


def live_blocks(spark, sf):
    return gc.mark_live(told(spark, sf), live_files(spark, sf))


def liveness(spark, sf):
    return gc.container_liveness(stored(spark, sf), live_blocks(spark, sf))


@query("gc_live_files", with_ctes("told", f"SELECT DISTINCT system_id, file_id FROM told WHERE expires_on > DATE '{AS_OF}'"))
def _(spark, sf):
    return live_files(spark, sf).select("system_id", "file_id")


@query("gc_live_blocks", with_ctes("live", "SELECT fp, refs, live_until AS expires_on FROM live"))
def _(spark, sf):
    return live_blocks(spark, sf).select(hexed("fp").alias("fp"), "refs", "expires_on")


LIVENESS = "system_id, ordinal, live_blocks, live_bytes, dead_bytes, max_expiry"


@query("gc_container_liveness", with_ctes("liveness", f"SELECT {LIVENESS} FROM liveness"))
def _(spark, sf):
    return liveness(spark, sf).select(*LIVENESS.split(", "))


def cost_sql(p, early=False):
    fee = f" + (live_bytes + dead_bytes) * greatest({p.min_days} - (DATE '{AS_OF}' - created_on), 0) * {p.byte_day}" if early and p.min_days else ""
    return f"CAST(round({p.get} + live_bytes * {p.retrieval} + live_bytes * {p.put} / {TRACE_CAPACITY}{fee}) AS BIGINT)"


def horizon_sql(strategy):
    if strategy == "expiry_aware":
        return f"coalesce(CAST(ceil(greatest(max_expiry - DATE '{AS_OF}', 0) / {EVERY}) * {EVERY} AS BIGINT), 0)"
    if strategy == "payback_next_run":
        return str(EVERY)
    return strategy.rpartition("_")[2] if strategy.startswith("payback_") else "NULL"


def decide_sql(strategy, p=COLD):
    rewrite = {"empty_only": "false"}.get(strategy) or (f"live_bytes * 100 < {strategy.rpartition('_')[2]} * {TRACE_CAPACITY} AND dead_bytes > 0" if strategy.startswith("live_below") else "coalesce(rewrite_units < hold_units, false)")
    return f"""SELECT *, round(CAST(rewrite_units AS DOUBLE) / nullif(CAST(hold_units AS DOUBLE), 0), 6) AS ratio, CASE WHEN live_bytes = 0 THEN 'delete' WHEN {rewrite} THEN 'rewrite' ELSE 'keep' END AS action
      FROM (SELECT *, dead_bytes * {p.byte_day} * horizon_days AS hold_units FROM (SELECT *, CAST({horizon_sql(strategy)} AS BIGINT) AS horizon_days, {cost_sql(p, True)} AS rewrite_units FROM liveness))"""


def decisions(spark, sf, strategy, price=COLD, state=None):
    return gc.decide(liveness(spark, sf) if state is None else state, strategy, price, TRACE_CAPACITY, AS_OF, EVERY)


def _actions(name, strategy):
    @query(name, with_ctes("liveness", f"SELECT system_id, ordinal, horizon_days, action FROM ({decide_sql(strategy)})"))
    def _(spark, sf):
        return decisions(spark, sf, strategy).select("system_id", "ordinal", "horizon_days", "action")


for _name, _strategy in (
    ("gc_empty_only", "empty_only"),
    ("gc_payback_T30", "payback_30"),
    ("gc_payback_next_run", "payback_next_run"),
    ("gc_live_below_25", "live_below_25"),
    ("gc_live_below_50", "live_below_50"),
    ("gc_live_below_75", "live_below_75"),
    ("gc_live_below_99", "live_below_99"),
    ("gc_expiry_actions", "expiry_aware"),
):
    _actions(_name, _strategy)


@query("gc_payback_ratio", with_ctes("liveness", f"SELECT system_id, ordinal, rewrite_units, hold_units, ratio FROM ({decide_sql('payback_30')})"))
def _(spark, sf):
    return decisions(spark, sf, "payback_30").select("system_id", "ordinal", "rewrite_units", "hold_units", "ratio")


@query("gc_expiry_horizon", with_ctes("liveness", f"SELECT system_id, ordinal, max_expiry, {horizon_sql('expiry_aware')} AS horizon_days FROM liveness"))
def _(spark, sf):
    return decisions(spark, sf, "expiry_aware").select("system_id", "ordinal", "max_expiry", "horizon_days")


@query("gc_rewrite_cost", with_ctes("liveness", f"SELECT system_id, ordinal, {cost_sql(COLD, True)} AS units FROM liveness"))
def _(spark, sf):
    return liveness(spark, sf).select("system_id", "ordinal", gc.rewrite_cost(COLD, TRACE_CAPACITY, AS_OF).alias("units"))


@query("gc_T_equivalence", with_ctes("liveness", f"SELECT storage_type, live_percent, round((get + l * 16000000 * retrieval + l * put) / ((1 - l) * 16000000 * byte_day), 6) AS days FROM (SELECT * FROM {sql_values(['A'], ('hot', 'cold'))}), (SELECT DISTINCT CAST(live_bytes * 100 // (live_bytes + dead_bytes) AS BIGINT) AS live_percent, CAST(live_bytes * 100 // (live_bytes + dead_bytes) AS DOUBLE) / 100 AS l FROM liveness) WHERE live_percent < 100"))
def _(spark, sf):
    """Days after which a rewrite pays, for the live shares that containers have."""
    shares = liveness(spark, sf).select(F.expr("live_bytes * 100 div (live_bytes + dead_bytes)").alias("live_percent")).distinct().where("live_percent < 100")
    share = F.col("live_percent").cast("double") / 100
    days = F.array(*(F.struct(F.lit(p.storage_type).alias("storage_type"), F.round(gc.days_for_live_fraction(share, p, 16_000_000), 6).alias("days")) for p in (HOT, COLD)))
    return shares.select("live_percent", F.inline(days)).select("storage_type", "live_percent", "days")


@query("gc_worm_guard", with_ctes("told", f"SELECT DISTINCT system_id, file_id FROM told WHERE expires_on > DATE '{AS_OF}' AND system_id = '3'"))
def _(spark, sf):
    files = told(spark, sf).select("system_id", "file_id", "expires_on").distinct()
    return gc.worm_violations(files, files.where("system_id = '3'"), AS_OF).select("system_id", "file_id")


RUN = "CAST(round(n_bytes * days * {p.byte_day} + days * reads_day * ({p.get} * 1.0 + n_bytes * ({p.retrieval} + {p.egress}))) AS BIGINT)"
INSERT = "CAST(round(n_bytes * {p.put} / " + str(TRACE_CAPACITY) + ") AS BIGINT)"
RATE = 0.05 / 30


def tiered(spark, sf):
    """Decisions and moves for the traces' containers, even ordinals cold and odd ones hot; every reference reads RATE times a day."""
    typed = lambda df: df.withColumn("storage_type", F.when(F.col("ordinal") % 2 == 0, "cold").otherwise("hot"))
    g = given(spark, sf)
    blocks = g.stored.drop("reg_seq").join(g.live, "fp").withColumn("days", F.date_diff("expires_on", F.lit(AS_OF).cast("date")).cast("bigint")).withColumn("reads_day", F.col("refs") * RATE)
    return gc.decide_tiered(typed(blocks), typed(g.state), {"cold": COLD, "hot": HOT}, TRACE_CAPACITY, AS_OF, EVERY)


TIERED_CTES = f"""tb AS (SELECT *, CASE WHEN ordinal % 2 = 0 THEN 'cold' ELSE 'hot' END AS storage_type, CAST(live_until - DATE '{AS_OF}' AS BIGINT) AS days, refs * CAST({RATE!r} AS DOUBLE) AS reads_day FROM stored JOIN live USING (fp)),
tc AS (SELECT *, {RUN.format(p=COLD)} AS run_cold, {RUN.format(p=HOT)} AS run_hot, {INSERT.format(p=COLD)} AS ins_cold, {INSERT.format(p=HOT)} AS ins_hot FROM tb),
td AS (SELECT *, CASE WHEN ins_cold + run_cold <= ins_hot + run_hot THEN 'cold' ELSE 'hot' END AS dest FROM tc),
ts AS (SELECT system_id, shard, ordinal, sum(CASE dest WHEN 'cold' THEN ins_cold ELSE ins_hot END) AS insert_units, sum(CASE storage_type WHEN 'cold' THEN run_cold ELSE run_hot END - CASE dest WHEN 'cold' THEN run_cold ELSE run_hot END) AS saved_units FROM td GROUP BY 1, 2, 3)"""


def tiered_sql(last):
    return with_ctes("stored", "live", "liveness", ", " + TIERED_CTES + "\n" + last).replace(")\n, tb", "),\ntb")


@query(
    "gc_tiered_decision",
    tiered_sql(f"""SELECT system_id, ordinal, cost_units, gain_units, CASE WHEN live_bytes = 0 THEN 'delete' WHEN cost_units < gain_units THEN 'rewrite' ELSE 'keep' END AS action FROM (
  SELECT *, CAST(CASE WHEN ordinal % 2 = 0 THEN {COLD.get} + live_bytes * {COLD.retrieval} ELSE {HOT.get} + live_bytes * {HOT.retrieval} END + CASE WHEN ordinal % 2 = 0 THEN (live_bytes + dead_bytes) * greatest({COLD.min_days} - (DATE '{AS_OF}' - created_on), 0) * {COLD.byte_day} ELSE 0 END + coalesce(insert_units, 0) AS BIGINT) AS cost_units,
    CAST(CASE WHEN ordinal % 2 = 0 THEN dead_bytes * {COLD.byte_day} ELSE dead_bytes * {HOT.byte_day} END * {horizon_sql("expiry_aware")} + coalesce(saved_units, 0) AS BIGINT) AS gain_units FROM liveness LEFT JOIN ts USING (system_id, shard, ordinal))"""),
)
def _(spark, sf):
    return tiered(spark, sf)[0].select("system_id", "ordinal", "cost_units", "gain_units", "action")


@query("gc_migrations", tiered_sql("SELECT fp, storage_type, dest FROM td WHERE dest <> storage_type"))
def _(spark, sf):
    return tiered(spark, sf)[1].where("dest <> storage_type").select(hexed("fp").alias("fp"), "storage_type", "dest")


@query("gc_extra_copies", with_ctes("blocks", f"SELECT fp, CASE WHEN c <= h THEN 'hot' ELSE 'cold' END AS storage_type FROM (SELECT fp, refs, {RUN.format(p=COLD)} AS c, {RUN.format(p=HOT)} AS h FROM blocks) WHERE refs > 1"))
def _(spark, sf):
    from tierfold.operators.placement import run_cost
    from tierfold.queries.places import hinted_blocks

    both = hinted_blocks(spark, sf).where("refs > 1")
    cost = lambda p: run_cost(p, F.col("n_bytes"), F.col("days"), F.col("reads_day"))
    copies = both.select("fp", F.lit("cold").alias("storage_type"), cost(COLD).alias("units")).union(both.select("fp", F.lit("hot").alias("storage_type"), cost(HOT).alias("units")))
    return gc.drop_extra_copies(copies).select(hexed("fp").alias("fp"), "storage_type")


RELOCATED = f"SELECT s.* FROM stored s JOIN live USING (fp) JOIN ({decide_sql('live_below_75')}) d USING (system_id, shard, ordinal) WHERE action = 'rewrite'"


def relocated(spark, sf, g=None):
    g = g or given(spark, sf)
    return gc.relocate(g.stored, g.live, decisions(spark, sf, "live_below_75", state=g.state), TRACE_CAPACITY)


RELOCATED_SQL = packed_sql(f"(SELECT * EXCLUDE (shard, ordinal, off), ordinal AS old_ordinal FROM ({RELOCATED}))", TRACE_CAPACITY)


@query("gc_relocated_addresses", with_ctes("liveness", f"SELECT fp, system_id, old_ordinal, ordinal AS new_ordinal, off AS new_offset FROM ({RELOCATED_SQL})"))
def _(spark, sf):
    return relocated(spark, sf).select(hexed("fp").alias("fp"), "system_id", "old_ordinal", "new_ordinal", "new_offset")


@query("gc_new_recipes", with_ctes("liveness", f"""SELECT t.file_id, t.block_no, generation, ordinal FROM told t JOIN (SELECT fp, 0 AS generation, ordinal FROM stored JOIN ({decide_sql('live_below_75')}) d USING (system_id, shard, ordinal) WHERE action = 'keep'
  UNION ALL SELECT fp, 1, ordinal FROM ({RELOCATED_SQL})) a USING (fp) WHERE t.expires_on > DATE '{AS_OF}'"""))
def _(spark, sf):
    g = given(spark, sf)
    index = gc.new_addresses(g.stored, decisions(spark, sf, "live_below_75", state=g.state), relocated(spark, sf, g), g.live)
    return g.told.join(g.files.select("file_id"), "file_id", "left_semi").select("file_id", "block_no", "fp").join(index.drop("system_id", "n_bytes"), "fp").select("file_id", "block_no", "generation", "ordinal")


FATES = "CAST(count(*) FILTER (action = 'keep') AS BIGINT) AS kept, CAST(count(*) FILTER (action = 'rewrite') AS BIGINT) AS rewritten, CAST(count(*) FILTER (action = 'delete') AS BIGINT) AS deleted"


@query("gc_run_summary", with_ctes("liveness", f"SELECT system_id, {FATES} FROM ({decide_sql('expiry_aware')}) GROUP BY 1"))
def _(spark, sf):
    return container_fates(decisions(spark, sf, "expiry_aware"), "system_id")


HELD = f"(live_bytes + dead_bytes) * {COLD.byte_day} * horizon_days"
AGAIN = f"(rewrite_units + live_bytes * {COLD.byte_day} * horizon_days)"


@query("gc_never_worse", with_ctes("liveness", f"SELECT system_id, CAST(sum(CASE WHEN live_bytes = 0 THEN 0 ELSE least({HELD}, {AGAIN}) END) AS BIGINT) AS chosen_units, CAST(sum({HELD}) AS BIGINT) AS kept_units, CAST(sum(CASE WHEN live_bytes = 0 THEN 0 ELSE {AGAIN} END) AS BIGINT) AS rewritten_units FROM ({decide_sql('expiry_aware')}) GROUP BY 1"))
def _(spark, sf):
    """What the expiry-aware decisions cost until the live blocks expire, beside keeping all and rewriting all: the least of both for each container."""
    rows = decisions(spark, sf, "expiry_aware")
    held = (F.col("live_bytes") + F.col("dead_bytes")) * COLD.byte_day * F.col("horizon_days")
    again = F.col("rewrite_units") + F.col("live_bytes") * COLD.byte_day * F.col("horizon_days")
    cost = F.when(F.col("action") == "delete", 0).when(F.col("action") == "rewrite", again).otherwise(held)
    return rows.groupBy("system_id").agg(F.sum(cost).alias("chosen_units"), F.sum(held).alias("kept_units"), F.sum(F.when(F.col("live_bytes") == 0, 0).otherwise(again)).alias("rewritten_units"))


@query("containers_fate", " UNION ALL ".join(f"SELECT * FROM ({with_ctes('liveness', f'SELECT {chr(39)}{s}{chr(39)} AS strategy, {FATES} FROM ({decide_sql(s)})')})" for s in ("empty_only", "live_below_50", "expiry_aware")))
def _(spark, sf):
    out, state = None, once(liveness(spark, sf), "state")
    for s in ("empty_only", "live_below_50", "expiry_aware"):
        one = container_fates(decisions(spark, sf, s, state=state).withColumn("strategy", F.lit(s)), "strategy")
        out = one if out is None else out.union(one)
    return out


@query("space_amplification", with_ctes("liveness", "SELECT CAST(sum(live_bytes + dead_bytes) AS BIGINT) AS stored_bytes, CAST(sum(live_bytes) AS BIGINT) AS live_bytes, round(sum(live_bytes + dead_bytes) / sum(live_bytes), 6) AS amplification FROM liveness"))
def _(spark, sf):
    return space_amplification(liveness(spark, sf))
