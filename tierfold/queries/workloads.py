"""The experiments (W1-W19) and the simulator's pieces (SIM1-SIM11)."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from tierfold.functions.chunking import chunk_fixed, fingerprint
from tierfold.operators.containers import pack_containers
from tierfold.operators.dedup import collapse, first_appearance, select_new_blocks
from tierfold.operators.measures import dedup_ratio, normalise, summarise, tco, tco_breakdown
from tierfold.plans import simulate as S
from tierfold.pricing import BOOKS, UNITS_PER_USD
from tierfold.queries.registry import query
from tierfold.sources import fixtures as X
from tierfold.sources.fixtures import INITIAL_SQL, churn_sql, increment_sql, packed_sql, with_ctes

CAPACITY = 16 << 20
#: Restores a month of the traces' users.
TRACE_RATES = (1e-4, 1e-3, 1e-2, 1e-1, 1.0)
MB = S.MB


def stats_sql(source):
    return f"SELECT count(*) AS entries, count(DISTINCT fp) AS unique_blocks FROM ({source})"


@query("w1_initial", f"SELECT entries, unique_blocks, containers FROM ({stats_sql(INITIAL_SQL)}), (SELECT count(*) AS containers FROM (SELECT DISTINCT system_id, ordinal FROM ({packed_sql(f'({INITIAL_SQL})', CAPACITY)})))")
def _(spark, sf):
    load = X.initial_load(spark, sf)
    packed = pack_containers(first_appearance(load), CAPACITY).select("system_id", "ordinal").distinct().agg(F.count(F.lit(1)).alias("containers"))
    return dedup_ratio(load).select(F.col("blocks").alias("entries"), "unique_blocks").crossJoin(packed)


STEPS = 7


def loads(spark, sf, steps):
    """The initial load (step 0) and increments 1 to `steps`, with their step."""
    out = X.initial_load(spark, sf).withColumn("step", F.lit(0))
    for k in range(1, steps + 1):
        out = out.union(X.increment(spark, sf, k).drop("fresh").withColumn("step", F.lit(k)))
    return out


def loads_sql(steps):
    return " UNION ALL ".join([f"SELECT *, 0 AS step FROM ({INITIAL_SQL})", *(f"SELECT * EXCLUDE (fresh), {k} AS step FROM ({increment_sql(str(k))})" for k in range(1, steps + 1))])


@query("w1_increment", f"SELECT count(*) AS entries, count(*) FILTER (fresh) AS new_blocks FROM ({increment_sql('1')})")
def _(spark, sf):
    new = select_new_blocks(collapse(X.increment(spark, sf, 1).drop("fresh")), X.initial_load(spark, sf).select("fp")).agg(F.count(F.lit(1)).alias("new_blocks"))
    return X.increment(spark, sf, 1).agg(F.count(F.lit(1)).alias("entries")).crossJoin(new)


@query("w2_growth", "SELECT step, new_blocks, CAST(sum(new_blocks) OVER (ORDER BY step) + (SELECT count(*) FROM orders) AS BIGINT) AS unique_blocks FROM (SELECT step, count(*) FILTER (fresh) AS new_blocks FROM (" + " UNION ALL ".join(f"SELECT {s} AS step, fresh FROM ({increment_sql(str(s))})" for s in range(1, 8)) + ") GROUP BY 1)")
def _(spark, sf):
    """New blocks of each increment over all loads before it, and the index after it: a block is new where it is first seen."""
    from pyspark.sql import Window

    first = loads(spark, sf, STEPS).groupBy("fp").agg(F.min("step").alias("step"))
    sums = first.groupBy("step").agg(F.count(F.lit(1)).alias("new_blocks"))  # eight rows
    return sums.withColumn("unique_blocks", F.sum("new_blocks").over(Window.partitionBy(F.lit(0)).orderBy("step"))).where("step > 0")


def gc_state(spark, sf, removed, at):
    """(increments, system_id, ordinal, live_bytes, dead_bytes): containers after each number of increments in `at`, where the
    files named `removed`-... are gone. Packing goes by the order of loads, so that later ones do not move what is there."""
    rows = loads(spark, sf, max(at))
    kept = rows.where(~F.col("file_id").startswith(f"{removed}-")).groupBy("fp").agg(F.min("step").alias("live_from"))
    born = rows.groupBy("fp").agg(F.min("step").alias("born"))
    placed = pack_containers(first_appearance(rows), CAPACITY).join(born, "fp").join(kept, "fp", "left")
    each = placed.withColumn("increments", F.explode(F.array(*map(F.lit, at)))).where("increments >= born")
    live = F.coalesce(F.col("live_from") <= F.col("increments"), F.lit(False))
    return each.groupBy("increments", "system_id", "ordinal").agg(F.sum(F.when(live, F.col("n_bytes")).otherwise(0)).alias("live_bytes"), F.sum(F.when(live, 0).otherwise(F.col("n_bytes"))).alias("dead_bytes"))


def gc_sql(removed, k):
    return f"""SELECT {k} AS increments, count(*) AS containers, CAST(count(*) FILTER (live_bytes = 0) AS BIGINT) AS empty, CAST(sum(live_bytes) AS BIGINT) AS live_bytes, CAST(sum(dead_bytes) AS BIGINT) AS dead_bytes FROM (
      SELECT system_id, ordinal, sum(CASE WHEN live.fp IS NOT NULL THEN n_bytes ELSE 0 END) AS live_bytes, sum(CASE WHEN live.fp IS NULL THEN n_bytes ELSE 0 END) AS dead_bytes
      FROM ({packed_sql(f"(SELECT * FROM (SELECT * FROM loads WHERE step <= {k}) QUALIFY {X.OWNER})", CAPACITY)}) LEFT JOIN (SELECT DISTINCT fp FROM loads WHERE step <= {k} AND NOT starts_with(file_id, '{removed}-')) live USING (fp) GROUP BY 1, 2)"""


def gc_summary(state):
    return state.groupBy("increments").agg(F.count(F.lit(1)).alias("containers"), F.sum(F.when(F.col("live_bytes") == 0, 1).otherwise(0)).alias("empty"), F.sum("live_bytes").alias("live_bytes"), F.sum("dead_bytes").alias("dead_bytes"))


@query("w3_gc_initial_removed", f"WITH loads AS ({loads_sql(1)}) {gc_sql('init', 1)}")
def _(spark, sf):
    return gc_summary(gc_state(spark, sf, "init", [1]))


@query("w4_gc_one_increment", f"WITH loads AS ({loads_sql(STEPS)}) " + " UNION ALL ".join(gc_sql("inc1", k) for k in range(1, STEPS + 1)))
def _(spark, sf):
    """After one to seven increments, of which the first is removed."""
    return gc_summary(gc_state(spark, sf, "inc1", list(range(1, STEPS + 1))))


@query("w5_churn_day", with_ctes("churn_blocks", f"SELECT day, context, count(*) FILTER (changed) AS changed, count(*) AS blocks FROM ({' UNION ALL '.join(f'SELECT *, {c} AS context FROM ({churn_sql(30, 2, c)})' for c in (1, 8, 64))}) GROUP BY 1, 2"))
def _(spark, sf):
    out = None
    for c in (1, 8, 64):
        one = X.churn(X.churn_blocks(spark, sf), 30, 2, c).withColumn("context", F.lit(c))
        out = one if out is None else out.union(one)
    return out.groupBy(F.col("day").cast("bigint").alias("day"), "context").agg(F.sum(F.col("changed").cast("bigint")).alias("changed"), F.count(F.lit(1)).alias("blocks"))


@query("sim_versions", with_ctes("churn_blocks", S.versions_sql(1, 64, 5, 5)))
def _(spark, sf):
    """Block versions of five years in contexts of 64 that change on 1 % of days and leave their file on half a per cent."""
    return S.versions(spark, sf, 1, 64, 5, 5).drop("workload")


DELETES = "SELECT {c} AS context, count(*) AS versions, CAST(sum(last - first) AS BIGINT) AS block_days, CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM ({rows})"


@query("w5_deletes_by_context", with_ctes("churn_blocks", " UNION ALL ".join(DELETES.format(c=c, rows=S.versions_sql(1, c, 5, 5)) for c in (1, 64, 1024))))
def _(spark, sf):
    """How much there is, and how long, where contexts also leave their files."""
    out = None
    for c in (1, 64, 1024):
        one = S.versions(spark, sf, 1, c, 5, 5).agg(F.count(F.lit(1)).alias("versions"), F.sum(F.col("last") - F.col("first")).alias("block_days"), F.sum("n_bytes").alias("n_bytes")).select(F.lit(c).alias("context"), "versions", "block_days", "n_bytes")
        out = one if out is None else out.union(one)
    return out


FRAGMENTS = "SELECT {c} AS context, count(*) FILTER (v IS DISTINCT FROM p) AS islands, count(*) AS blocks FROM (SELECT v, lag(v) OVER (PARTITION BY file_id ORDER BY block_no) AS p FROM (SELECT file_id, block_no, coalesce(max(day) FILTER (changed), -1) AS v FROM ({rows}) GROUP BY 1, 2))"


@query("w5_fragmentation_by_context", with_ctes("churn_blocks", " UNION ALL ".join(FRAGMENTS.format(c=c, rows=churn_sql(30, 2, c)) for c in (1, 8, 64))))
def _(spark, sf):
    """Runs of blocks of one age in files after 30 days: what a restore of the newest backup has to fetch apart."""
    from pyspark.sql import Window

    out = None
    for c in (1, 8, 64):
        age = X.churn(X.churn_blocks(spark, sf), 30, 2, c).groupBy("file_id", "block_no").agg(F.coalesce(F.max(F.when(F.col("changed"), F.col("day"))), F.lit(-1)).alias("v"))
        before = F.lag("v").over(Window.partitionBy("file_id").orderBy("block_no"))
        one = age.withColumn("new", ~F.col("v").eqNullSafe(before)).agg(F.sum(F.col("new").cast("bigint")).alias("islands"), F.count(F.lit(1)).alias("blocks")).select(F.lit(c).alias("context"), "islands", "blocks")
        out = one if out is None else out.union(one)
    return out


CLASS_SQL = "SELECT CAST(d AS DATE) AS day, CASE WHEN month(d) = 1 AND day(d) = 1 THEN 'yearly' WHEN day(d) = 1 THEN 'monthly' WHEN dayofweek(d) = 0 THEN 'weekly' ELSE 'daily' END AS class FROM range(DATE '1996-01-01', DATE '2001-01-01', INTERVAL 1 DAY) t(d)"


def calendar(spark):
    days = spark.sql("SELECT explode(sequence(date'1996-01-01', date'2000-12-31', interval 1 day)) AS day")
    kind = F.when((F.month("day") == 1) & (F.dayofmonth("day") == 1), "yearly").when(F.dayofmonth("day") == 1, "monthly").when(F.dayofweek("day") == 1, "weekly").otherwise("daily")
    return days.withColumn("class", kind)


@query("w6_calendar", f"SELECT class, count(*) AS days FROM ({CLASS_SQL}) GROUP BY 1")
def _(spark, sf):
    return calendar(spark).groupBy("class").agg(F.count(F.lit(1)).alias("days"))


KEEP_SQL = "CASE class WHEN 'yearly' THEN 1825 WHEN 'monthly' THEN 365 WHEN 'weekly' THEN 30 ELSE 7 END"


@query("w6_kept_backups", f"SELECT policy, CAST(count(*) FILTER (day + keep > DATE '1999-12-31' AND day <= DATE '1999-12-31') AS BIGINT) AS kept FROM (SELECT day, 'policy_full' AS policy, {KEEP_SQL} AS keep FROM ({CLASS_SQL}) UNION ALL SELECT day, 'policy_long', {KEEP_SQL} FROM ({CLASS_SQL}) WHERE class <> 'daily' UNION ALL SELECT day, 'policy_short', 7 FROM ({CLASS_SQL})) GROUP BY 1")
def _(spark, sf):
    keep = F.coalesce(*(F.when(F.col("class") == c, d) for c, d in S.KEEP.items()))
    days = calendar(spark)
    rows = days.select("day", F.lit("policy_full").alias("policy"), keep.alias("keep")).union(days.where("class <> 'daily'").select("day", F.lit("policy_long"), keep)).union(days.select("day", F.lit("policy_short"), F.lit(7)))
    held = (F.date_add("day", F.col("keep")) > F.lit("1999-12-31").cast("date")) & (F.col("day") <= F.lit("1999-12-31").cast("date"))
    return rows.groupBy("policy").agg(F.sum(held.cast("bigint")).alias("kept"))


@query("w7_gc_calendar", f"SELECT every_days, count(*) FILTER (date_diff('day', DATE '1996-01-01', day) % every_days = every_days - 1) AS runs FROM ({CLASS_SQL}), (VALUES (7), (30), (90)) t(every_days) GROUP BY 1")
def _(spark, sf):
    rows = spark.createDataFrame([(7,), (30,), (90,)], "every_days int")
    dates = F.expr("sequence(date_add(date'1996-01-01', every_days - 1), date'2000-12-31', make_interval(0, 0, 0, every_days))")
    return rows.select("every_days", F.size(dates).alias("runs"))


def usd_by(ledger, *axes):
    """(axes, usd, normalised within all axes but the last)."""
    usd = S.totals(ledger, *axes).withColumn("usd", F.round(F.col("units").cast("double") / F.lit(float(UNITS_PER_USD)), 6))
    return normalise(usd, list(axes[:-1]) or [F.lit(0)], "units").drop("units")


def sweep(spark, sf, configs, *axes):
    return usd_by(S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), configs), *axes)


# Fixed values: (modified %, deleted in a thousand, context) of the workloads.
CHURNS = [(1, 0, 1), (2, 5, 64), (1, 0, 1024)]


def all_workloads(spark, sf, configs):
    """The ledger of configurations over every churn and over the traces (those under their own policy)."""
    out = None
    for rate, deleted, context in CHURNS:
        one = S.packed_versions(spark, sf, rate, context, 5, deleted, squeeze=True)
        out = one if out is None else out.union(one)
    traces = [replace(c, policy=S.TRACE_POLICY) for c in dict.fromkeys(replace(c, policy="policy_full") for c in configs)]
    return S.simulate_grid(out, configs).union(S.simulate_grid(S.trace_versions(spark, sf), traces))


CLOSED_CAPACITIES = (4 * MB, 16 * MB)


def empty_only_sql():
    """Ledger of empty-only gc in hot storage without reads, in closed form: a container goes on the first gc date on which all its blocks have gone."""
    hot = BOOKS["A"]["hot"]
    keep = f"SELECT CAST(date_diff('day', DATE '{S.FIRST_DAY}', day) AS INTEGER) AS d, {KEEP_SQL} AS keep FROM ({CLASS_SQL})"
    boxes = f"""SELECT capacity, system_id, t, ordinal, used, CASE WHEN gone < {S.DAYS} THEN gone END AS gone FROM (SELECT *, greatest(CAST(ceil(dies / 30.0) * 30 AS INTEGER), t // 30 * 30 + 30) AS gone FROM (
      SELECT capacity, system_id, t, start // capacity AS ordinal, sum(n_bytes) AS used, max(dies) AS dies FROM (
        SELECT capacity, system_id, t, n_bytes, dies, sum(n_bytes) OVER (PARTITION BY capacity, system_id, t ORDER BY file_id, block_no, first ROWS UNBOUNDED PRECEDING) - n_bytes AS start
        FROM (SELECT v.*, (first + 6) // 7 * 7 AS t, greatest(last, until) AS dies FROM v JOIN until USING (first, last)), (VALUES {', '.join(f'({c})' for c in CLOSED_CAPACITIES)}) c(capacity) WHERE t < {S.DAYS})
      GROUP BY ALL))"""
    part = lambda name, units, kind="'hot'": f"SELECT capacity, system_id, {kind} AS storage_type, '{name}' AS component, CAST({units} AS HUGEINT) AS units FROM boxes GROUP BY 1, 2"
    return with_ctes("churn_blocks", "").rstrip() + f""",
v AS ({S.versions_sql()}), keep AS ({keep}), until AS (SELECT first, last, max(d + keep) AS until FROM (SELECT DISTINCT first, last FROM v) JOIN keep ON d >= first AND d < last GROUP BY 1, 2), boxes AS ({boxes})
""" + " UNION ALL ".join([
        part("storage", f"sum(CAST(used AS HUGEINT) * (coalesce(gone, {S.DAYS}) - t) * {hot.byte_day})"),
        part("put", f"sum(greatest(1, CAST(ceil(used / CAST(capacity AS DOUBLE)) AS BIGINT)) * {hot.put})"),
        part("created", "count(*)", "'all'"),
        part("deleted", "count(gone)", "'all'"),
        part("live_end", "count(*) - count(gone)", "'all'"),
    ])


CLOSED = empty_only_sql()


def closed_ledger(spark, sf):
    ledger = S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), S.grid(S.Config(strategy="empty_only", mode="hot"), capacity=list(CLOSED_CAPACITIES)))
    return ledger.where(F.col("component").isin("storage", "put", "created", "deleted", "live_end"))


@query("sim_empty_only_ledger", CLOSED)
def _(spark, sf):
    """The simulator's own ledger where a closed form exists: the strategy that only deletes empty containers."""
    return closed_ledger(spark, sf).select("capacity", "system_id", "storage_type", "component", "units")


MONEY = f"SELECT * FROM ({CLOSED}) WHERE component IN ('storage', 'put')"


def money(spark, sf):
    return closed_ledger(spark, sf).where(F.col("component").isin(*S.COMPONENTS))


@query("tco_total", f"SELECT capacity, CAST(sum(units) AS HUGEINT) AS units FROM ({MONEY}) GROUP BY 1")
def _(spark, sf):
    return tco(money(spark, sf), "capacity")


@query("tco_breakdown", f"SELECT capacity, storage_type, component, CAST(sum(units) AS HUGEINT) AS units FROM ({MONEY}) GROUP BY ROLLUP (capacity, storage_type, component)")
def _(spark, sf):
    return tco_breakdown(money(spark, sf), "capacity", "storage_type", "component")


@query("sweep_normalised", f"SELECT component, capacity, round(CAST(units AS DOUBLE) / min(CAST(units AS DOUBLE)) OVER (PARTITION BY component), 6) AS normalised FROM (SELECT component, capacity, sum(units) AS units FROM ({MONEY}) GROUP BY 1, 2)")
def _(spark, sf):
    return normalise(tco(money(spark, sf), "component", "capacity"), ["component"]).select("component", "capacity", "normalised")


@query("backup_restore_ratio", with_ctes("churn_blocks", f"""SELECT file_set, backups, round(backups / (held * CASE file_set WHEN 0 THEN CAST(1 AS DOUBLE) / 30 WHEN 1 THEN CAST(1 AS DOUBLE) / 365 WHEN 2 THEN CAST(0.01 AS DOUBLE) / 365 ELSE CAST(0.001 AS DOUBLE) / 365 END), 6) AS ratio
  FROM (SELECT CAST(regexp_extract(file_id, '[0-9]+') AS INTEGER) % 4 AS file_set, count(*) AS backups, CAST(sum(least({KEEP_SQL}, {S.DAYS} - date_diff('day', DATE '{S.FIRST_DAY}', day))) AS DOUBLE) AS held FROM (SELECT DISTINCT file_id FROM churn_blocks), ({CLASS_SQL}) GROUP BY 1)"""))
def _(spark, sf):
    """Backups over the reads that are expected of them while they are kept, by file set."""
    rate = F.element_at(F.array(*(F.lit(r) for r in S.SET_RATES)), F.col("file_set") + 1)
    keep = F.coalesce(*(F.when(F.col("class") == c, d) for c, d in S.KEEP.items()))
    held = F.least(keep, F.lit(S.DAYS) - F.date_diff("day", F.lit(S.FIRST_DAY).cast("date")))
    files = X.churn_blocks(spark, sf).select("file_id").distinct().withColumn("file_set", F.regexp_extract("file_id", "[0-9]+", 0).cast("int") % 4)
    sums = files.crossJoin(F.broadcast(calendar(spark))).groupBy("file_set").agg(F.count(F.lit(1)).alias("backups"), F.sum(held).cast("double").alias("held"))  # 1,827 days
    return sums.select("file_set", "backups", F.round(F.col("backups") / (F.col("held") * rate), 6).alias("ratio"))


@query("w8_gc_noread")
def _(spark, sf):
    return sweep(spark, sf, S.grid(S.Config(), policy=list(S.POLICIES), gc_every=[30, 90], mode=["hot", "cold", "tiered"], strategy=list(S.STRATEGIES)), "policy", "gc_every", "mode", "strategy")


@query("w8_gc_noread_summary")
def _(spark, sf):
    """Least, largest and mean normalised cost of a strategy over all workloads and gc intervals."""
    configs = S.grid(S.Config(), gc_every=[7, 30, 90], mode=["cold", "tiered"], strategy=["empty_only", "live_below_50", "live_below_99", "expiry_aware"])
    return summarise(usd_by(all_workloads(spark, sf, configs), "workload", "policy", "gc_every", "mode", "strategy"), "mode", "strategy")


@query("w9_gc_reads")
def _(spark, sf):
    return sweep(spark, sf, S.grid(S.Config(), gc_every=[7, 30, 90], read_scale=[0.01, 0.1, 1.0], strategy=list(S.STRATEGIES)), "gc_every", "read_scale", "strategy")


FATES = ["created", "created_by_gc", "rewritten", "deleted", "live_end", "promoted", "migrated"]


@query("w9_fates")
def _(spark, sf):
    ledger = S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), S.grid(S.Config(read_scale=0.1), strategy=list(S.STRATEGIES)))
    return ledger.where("storage_type = 'all'").groupBy("strategy").pivot("component", FATES).agg(F.sum("units"))


@query("w10_container_size")
def _(spark, sf):
    return sweep(spark, sf, S.grid(S.Config(), mode=["cold", "tiered"], read_scale=[0.0, 0.1], strategy=["empty_only", "expiry_aware"], capacity=[n * MB for n in (1, 4, 16, 64)]), "mode", "read_scale", "strategy", "capacity")


READ_SCALES = [0.001, 0.01, 0.1, 1.0, 10.0]


@query("w11_read_scale")
def _(spark, sf):
    return sweep(spark, sf, S.grid(S.Config(), policy=["policy_full", "policy_long"], gc_every=[30, 90], read_scale=READ_SCALES, mode=["hot", "cold", "tiered"]), "policy", "gc_every", "read_scale", "mode")


@query("w11_breakdown")
def _(spark, sf):
    ledger = S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), S.grid(S.Config(), read_scale=READ_SCALES))
    return ledger.where(F.col("component").isin(*S.COMPONENTS)).groupBy("read_scale", "storage_type", "component").agg(F.round(F.sum("units").cast("double") / F.lit(float(UNITS_PER_USD)), 6).alias("usd"))


@query("w11_sampled_reads")
def _(spark, sf):
    """Bills with reads drawn for each backup and day, beside those with expected reads."""
    rows = sweep(spark, sf, S.grid(S.Config(), read_scale=[0.1, 1.0], mode=["hot", "cold", "tiered"], reads=["expected", "sampled"]), "read_scale", "mode", "reads")
    return rows.groupBy("read_scale", "mode").pivot("reads", ["expected", "sampled"]).agg(F.first("usd"))


@query("containers_created")
def _(spark, sf):
    ledger = S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), S.grid(S.Config(), read_scale=READ_SCALES))
    return ledger.where(F.col("component").startswith("containers_gc")).groupBy("read_scale", "storage_type", "component").agg(F.sum("units").alias("containers"))


def between(rows, group, axis, value, base, name):
    """usd with axis = value over usd with axis = base, less 1, by group."""
    of = lambda v: F.max(F.when(F.col(axis) == v, F.col("usd")))
    return rows.groupBy(*group).agg(F.round(of(value) / of(base) - 1, 6).alias(name))


def mean_and_worst(rows, name, *group):
    return rows.groupBy(*group).agg(F.round(F.avg(name), 6).alias(f"{name}_mean"), F.max(name).alias(f"{name}_worst"))


@query("saving_sweep")
def _(spark, sf):
    """What tiering saves against hot-only and cold-only: mean and least over workloads and gc intervals, by read scale."""
    configs = S.grid(S.Config(), gc_every=[30, 90], read_scale=READ_SCALES, mode=["hot", "cold", "tiered"])
    rows = usd_by(all_workloads(spark, sf, configs), "workload", "policy", "gc_every", "read_scale", "mode")
    group = ["workload", "policy", "gc_every", "read_scale"]
    one = lambda m: between(rows, group, "mode", "tiered", m, "more").select(*group, F.lit(m).alias("against"), (-F.col("more")).alias("saving"))
    return one("hot").union(one("cold")).groupBy("read_scale", "against").agg(F.round(F.avg("saving"), 6).alias("saving_mean"), F.min("saving").alias("saving_least"))


EXPECTED_REFS = [1, 3, 5, 10]
POLICY_REFS = S.grid(S.Config(), policy=["policy_full", "policy_long"], gc_every=[30, 90], read_scale=[0.01, 0.1, 1.0], expected_refs=EXPECTED_REFS)


@query("w12_R_sweep")
def _(spark, sf):
    return sweep(spark, sf, POLICY_REFS, "policy", "gc_every", "read_scale", "expected_refs")


@query("penalty_R")
def _(spark, sf):
    """How much dearer no correction for expected references is than five: mean and worst over workloads and policies."""
    rows = usd_by(all_workloads(spark, sf, [c for c in POLICY_REFS if c.expected_refs in (1, 5) and c.gc_every == 30]), "workload", "policy", "gc_every", "read_scale", "expected_refs")
    return mean_and_worst(between(rows, ["workload", "policy", "gc_every", "read_scale"], "expected_refs", 1, 5, "penalty"), "penalty", "read_scale")


ERRORS = S.grid(S.Config(), policy=["policy_full", "policy_long"], gc_every=[30, 90], read_scale=[0.01, 0.1, 1.0], rate_error=[0.1, 1.0, 10.0])


@query("w13_rate_error")
def _(spark, sf):
    return sweep(spark, sf, ERRORS, "policy", "gc_every", "read_scale", "rate_error")


@query("penalty_rate")
def _(spark, sf):
    """How much dearer a rate that is off by ten is, either way: mean and worst over policies and gc intervals."""
    group = ["policy", "gc_every", "read_scale"]
    rows = sweep(spark, sf, ERRORS, *group, "rate_error")
    over = mean_and_worst(between(rows, group, "rate_error", 10.0, 1.0, "over"), "over", "read_scale")
    return over.join(mean_and_worst(between(rows, group, "rate_error", 0.1, 1.0, "under"), "under", "read_scale"), "read_scale")


@query("w14_providers")
def _(spark, sf):
    return sweep(spark, sf, S.grid(S.Config(), gc_every=[30, 90], read_scale=[0.01, 0.1, 1.0], provider=list(BOOKS), mode=["hot", "cold", "tiered"]), "gc_every", "read_scale", "provider", "mode")


@query("w15_trace_simulated")
def _(spark, sf):
    """Each user's snapshots through the simulator: hot-only, cold-only and tiered by restores a month."""
    ledger = S.simulate_grid(S.trace_versions(spark, sf), S.grid(S.Config(policy=S.TRACE_POLICY), read_scale=list(TRACE_RATES), mode=["hot", "cold", "tiered"]))
    return usd_by(ledger, "system_id", "read_scale", "mode")


@query("w15_trace_ratio", with_ctes("trace", "SELECT system_id, count(*) AS entries, count(DISTINCT fp) AS unique_blocks, round(count(*) / count(DISTINCT fp), 6) AS ratio FROM trace GROUP BY 1"))
def _(spark, sf):
    d = dedup_ratio(X.trace(spark, sf), "system_id")
    return d.select("system_id", F.col("blocks").alias("entries"), "unique_blocks", F.round(F.col("blocks") / F.col("unique_blocks"), 6).alias("ratio"))


def _trace_sql():
    hot, cold = BOOKS["A"]["hot"], BOOKS["A"]["cold"]
    run = lambda p: f"CAST(round(n_bytes * days * {p.byte_day} + days * rate * ({p.get} * 1.0 + n_bytes * ({p.retrieval} + {p.egress})) + n_bytes * {p.put} / 16000000) AS BIGINT)"
    rates = ", ".join(f"(CAST({r!r} AS DOUBLE))" for r in TRACE_RATES)
    return f"""SELECT user_id, monthly_rate, CAST(sum(h) AS BIGINT) AS hot_units, CAST(sum(c) AS BIGINT) AS cold_units, CAST(sum(least(h, c)) AS BIGINT) AS tiered_units FROM (
      SELECT system_id AS user_id, monthly_rate, {run(hot)} AS h, {run(cold)} AS c FROM (SELECT *, monthly_rate / 30 * refs AS rate FROM (SELECT system_id, fp, max(n_bytes) * 100 AS n_bytes, count(*) AS refs, CAST(max(expires_on) - min(snap) AS BIGINT) AS days FROM trace GROUP BY 1, 2), (VALUES {rates}) r(monthly_rate))) GROUP BY 1, 2"""


@query("w15_rate_sweep", with_ctes("trace", _trace_sql()))
def _(spark, sf):
    """Every block by its own expected cost, against one type for all, at each user's restore rate."""
    from tierfold.operators.placement import restore_price

    rates = spark.createDataFrame([(r,) for r in TRACE_RATES], "monthly_rate double")
    blocks = X.trace(spark, sf).groupBy(F.col("system_id").alias("user_id"), "fp").agg((F.max("n_bytes") * 100).alias("n_bytes"), F.count(F.lit(1)).alias("refs"), F.date_diff(F.max("expires_on"), F.min("snap")).cast("bigint").alias("days"))
    rows = blocks.crossJoin(F.broadcast(rates)).withColumn("rate", F.col("monthly_rate") / 30 * F.col("refs"))
    n, d = F.col("n_bytes"), F.col("days")
    cost = lambda p: F.round(n * d * p.byte_day + d * F.col("rate") * restore_price(p, n) + n * p.put / 16_000_000).cast("bigint")
    rows = rows.withColumn("h", cost(BOOKS["A"]["hot"])).withColumn("c", cost(BOOKS["A"]["cold"]))
    total = lambda c: F.sum(c.cast("decimal(38,0)"))  # noqa: E731  # a user's bill in units soon has more than 63 bits
    return rows.groupBy("user_id", "monthly_rate").agg(total(F.col("h")).alias("hot_units"), total(F.col("c")).alias("cold_units"), total(F.least("h", "c")).alias("tiered_units"))


HOST = "regexp_extract(url, '://([^/?#]*)', 1)"
SHARED = f"""SELECT system_id, sha256(payload) AS fp FROM pieces
  UNION ALL SELECT 'page ' || {HOST}, sha256(payload) FROM ({X.pieces_sql("url", "pages", "html")})
  UNION ALL SELECT 'benchmark', sha256(payload) FROM ({X.pieces_sql("item_id", "benchmark", "text")})"""


@query("w16_cross_system", with_ctes("pieces", f"SELECT system_id, count(*) AS own_blocks, CAST(count(*) FILTER (n > 1) AS BIGINT) AS shared_blocks FROM (SELECT DISTINCT system_id, fp FROM ({SHARED})) JOIN (SELECT fp, count(DISTINCT system_id) AS n FROM ({SHARED}) GROUP BY 1) USING (fp) GROUP BY 1"))
def _(spark, sf):
    """Sources of documents, hosts of pages and the benchmark as systems: how many of their blocks others have too."""
    piece = lambda name, system, text: chunk_fixed(X.table(spark, sf, name).select(system.alias("system_id"), text), ["system_id"], text, X.PIECE)
    host = F.concat(F.lit("page "), F.regexp_extract("url", "://([^/?#]*)", 1))
    rows = piece("documents", F.col("source"), "text").union(piece("pages", host, "html")).union(piece("benchmark", F.lit("benchmark"), "text"))
    own = rows.select("system_id", fingerprint("payload").alias("fp")).distinct()
    wide = own.groupBy("fp").agg(F.count(F.lit(1)).alias("n"))
    return own.join(wide, "fp").groupBy("system_id").agg(F.count(F.lit(1)).alias("own_blocks"), F.sum((F.col("n") > 1).cast("bigint")).alias("shared_blocks"))


@query("w17_conversation_snapshots", "SELECT count(*) AS entries, count(DISTINCT (c.conv_id, c.turn, c.text)) AS unique_blocks, count(DISTINCT (c.conv_id, k.turn)) AS snapshots FROM conversations c JOIN conversations k ON c.conv_id = k.conv_id AND c.turn <= k.turn")
def _(spark, sf):
    rows = X.conversation_snapshots(spark, sf)
    return dedup_ratio(rows).select(F.col("blocks").alias("entries"), "unique_blocks").crossJoin(rows.agg(F.count_distinct("file_id").alias("snapshots")))


END = "DATE '2000-12-31'"


CLOSED_SQL = with_ctes(
    "trace",
    f"""SELECT system_id, count(*) AS containers, CAST(sum(used * (least({END}, gone) - born)) AS BIGINT) AS byte_days, CAST(sum(CASE WHEN gone < {END} THEN used * greatest(90 - (gone - born), 0) ELSE 0 END) AS BIGINT) AS early_byte_days FROM (
  SELECT *, DATE '1996-01-01' + CAST(ceil((dies - DATE '1996-01-01') / 30.0) * 30 AS INTEGER) AS gone FROM (SELECT system_id, ordinal, max(created_on) AS born, sum(n_bytes) AS used, max(until) AS dies
    FROM ({packed_sql(f"(SELECT *, snap AS created_on FROM trace QUALIFY {X.OWNER})", X.TRACE_CAPACITY)}) JOIN (SELECT fp, max(expires_on) AS until FROM trace GROUP BY 1) USING (fp) GROUP BY 1, 2)) GROUP BY 1""",
)


def closed_form(spark, sf):
    """Containers of the traces that nothing rewrites: each goes at the first gc date on which all its blocks have expired."""
    rows = X.trace(spark, sf)
    made = first_appearance(rows).withColumn("created_on", F.last_day(F.add_months(F.lit("1996-01-01").cast("date"), (F.col("reg_seq") - 1).cast("int"))))
    until = rows.groupBy("fp").agg(F.max("expires_on").alias("until"))
    boxes = pack_containers(made, X.TRACE_CAPACITY).join(until, "fp").groupBy("system_id", "ordinal").agg(F.max("created_on").alias("born"), F.sum("n_bytes").alias("used"), F.max("until").alias("dies"))
    start = F.lit("1996-01-01").cast("date")
    return boxes.withColumn("gone", F.date_add(start, (F.ceil(F.date_diff("dies", start) / 30) * 30).cast("int")))


@query("sim_empty_only_closed_form", CLOSED_SQL)
def _(spark, sf):
    end = F.lit("2000-12-31").cast("date")
    rows = closed_form(spark, sf)
    early = F.when(F.col("gone") < end, F.col("used") * F.greatest(90 - F.date_diff("gone", "born"), F.lit(0))).otherwise(0)
    return rows.groupBy("system_id").agg(F.count(F.lit(1)).alias("containers"), F.sum(F.col("used") * F.date_diff(F.least(end, F.col("gone")), "born")).alias("byte_days"), F.sum(early).alias("early_byte_days"))


@query("sim_byte_days", f"SELECT system_id, byte_days FROM ({CLOSED_SQL})")
def _(spark, sf):
    end = F.lit("2000-12-31").cast("date")
    return closed_form(spark, sf).groupBy("system_id").agg(F.sum(F.col("used") * F.date_diff(F.least(end, F.col("gone")), "born")).alias("byte_days"))


@query("sim_early_delete_fee", f"SELECT system_id, CAST(early_byte_days * {BOOKS['A']['cold'].byte_day} AS BIGINT) AS units FROM ({CLOSED_SQL})")
def _(spark, sf):
    end = F.lit("2000-12-31").cast("date")
    early = F.when(F.col("gone") < end, F.col("used") * F.greatest(90 - F.date_diff("gone", "born"), F.lit(0))).otherwise(0)
    return closed_form(spark, sf).groupBy("system_id").agg((F.sum(early) * BOOKS["A"]["cold"].byte_day).alias("units"))


@query("sim_expected_reads", with_ctes("trace", "SELECT system_id, CAST(sum(CAST(round(365 * CAST(0.1 AS DOUBLE) / 30 * 1e6) AS BIGINT)) AS BIGINT) AS micro_reads FROM (SELECT DISTINCT system_id, file_id FROM trace) GROUP BY 1"))
def _(spark, sf):
    return X.trace(spark, sf).select("system_id", "file_id").distinct().groupBy("system_id").agg(F.sum(F.round(F.lit(365) * F.lit(0.1) / 30 * 1e6).cast("bigint")).alias("micro_reads"))


@query("sim_sampled_reads", with_ctes("trace", f"SELECT system_id, count(*) AS files, CAST(count(*) FILTER ({X.draw_sql(chr(39) + 'read|' + chr(39) + ' || file_id')} % 1000 < 100) AS BIGINT) AS restored FROM (SELECT DISTINCT system_id, file_id FROM trace) GROUP BY 1"))
def _(spark, sf):
    """Each snapshot is restored with probability 0.1, drawn by its name."""
    hit = X.draw(F.concat(F.lit("read|"), "file_id")) % 1000 < 100
    return X.trace(spark, sf).select("system_id", "file_id").distinct().groupBy("system_id").agg(F.count(F.lit(1)).alias("files"), F.sum(hit.cast("bigint")).alias("restored"))


@query("sim_epoch_ledger")
def _(spark, sf):
    return S.simulate_grid(S.packed_versions(spark, sf, squeeze=True), [S.Config(read_scale=0.1)]).select("system_id", "storage_type", "component", "units")
