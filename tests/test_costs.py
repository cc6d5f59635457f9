"""Prices, placement, gc decisions and the simulator."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tierfold.operators import gc
from tierfold.operators import placement as P
from tierfold.plans import simulate as S
from tierfold.pricing import BOOKS, UNITS_PER_USD

HOT, COLD = BOOKS["A"]["hot"], BOOKS["A"]["cold"]
PRICES = {"cold": COLD, "hot": HOT}


def test_price_book():
    assert HOT.byte_day / COLD.byte_day == 5.25 and COLD.put == 4 * HOT.put and COLD.get == 25 * HOT.get
    assert COLD.min_days == 90 and COLD.retrieval * 10**9 == 3000 * COLD.get
    month = lambda p: 10**15 * 30 * p.byte_day / UNITS_PER_USD
    assert [round(month(b["hot"])) for b in BOOKS.values()] == [21000, 16600, 20000]
    assert [round(month(b["cold"])) for b in BOOKS.values()] == [4000, 10000, 4000]


@pytest.mark.parametrize("price,days", [(HOT, {25: 0.196429, 50: 0.517857, 75: 1.482143, 99: 47.767857}), (COLD, {25: 84.375, 50: 243.75, 75: 721.875, 99: 23671.875})])
def test_break_even_days(price, days):
    for p, want in days.items():
        assert gc.days_for_live_fraction(p / 100, price, 16_000_000) == pytest.approx(want, rel=1e-5)


@given(p=st.floats(0.01, 0.99), live=st.floats(0.0, 1.0))
@settings(max_examples=200, deadline=None)
def test_live_below_is_payback_at_its_horizon(p, live):
    cap = 16_000_000
    for price in (HOT, COLD):
        days = gc.days_for_live_fraction(p, price, cap)
        cost = price.get + live * cap * price.retrieval + live * price.put
        if abs(live - p) > 1e-6:
            assert (cost < days * (1 - live) * cap * price.byte_day) == (live < p)


def blocks(spark):
    return spark.createDataFrame([(i, 65536, d, q / 365) for i, (d, q) in enumerate([(7, 0.9), (30, 1.2), (365, 1.16), (365, 1.17), (1825, 0.0), (1825, 100.0), (0, 5.0)])], "fp int, n_bytes bigint, days bigint, reads_day double")


def test_argmin_never_dearer(spark):
    rows = P.choose_storage(P.placement_costs(blocks(spark), PRICES, 16_000_000), ["cold", "hot"]).collect()
    assert all({"cold": r.cold_units, "hot": r.hot_units}[r.storage_type] == min(r.cold_units, r.hot_units) for r in rows)
    assert [r.storage_type for r in rows if r.fp in (4, 5)] == ["cold", "hot"]


def test_reference_correction(spark):
    one = blocks(spark).withColumn("refs", F.col("fp").cast("long"))
    assert all(a.days == b.days and a.reads_day == b.reads_day for a, b in zip(one.orderBy("fp").collect(), P.adjust_hints(one, 1).orderBy("fp").collect(), strict=True))
    factors = [r.factor for r in P.adjust_hints(one, 5).orderBy("fp").collect()]
    assert factors == sorted(factors, reverse=True) and factors[-1] == 1


def test_promotion_lowers_cost(spark):
    rows = P.promotions(blocks(spark), HOT, COLD, 16_000_000).collect()
    assert rows and all(r.hot_units < r.cold_units for r in rows)


def containers(spark):
    rows = [("s", "all", i, live, 65536 - live, e) for i, (live, e) in enumerate([(0, None), (1000, "2000-03-01"), (60000, "2004-12-31"), (65536, "2004-12-31"), (30000, "2000-01-02")])]
    return spark.createDataFrame(rows, "system_id string, shard string, ordinal int, live_bytes bigint, dead_bytes bigint, max_expiry string").withColumn("max_expiry", F.col("max_expiry").cast("date"))


@pytest.mark.parametrize("strategy", gc.STRATEGIES)
def test_strategies_delete_only_empty(spark, strategy):
    rows = {r.ordinal: r for r in gc.decide(containers(spark), strategy, HOT, 65536, "2000-01-01").collect()}
    assert rows[0].action == "delete" and all(r.action != "delete" for o, r in rows.items() if o)
    if strategy in ("expiry_aware", "payback_30"):
        assert rows[3].action == "keep" and all(r.action != "rewrite" or r.rewrite_units < r.hold_units for r in rows.values())


def test_payback_grows_with_horizon(spark):
    n = [gc.decide(containers(spark), f"payback_{t}", HOT, 65536, "2000-01-01").where("action = 'rewrite'").count() for t in (0, 30, 3000)]
    assert n[0] == 0 and n == sorted(n)


@pytest.fixture(scope="module")
def versions(spark, sf):
    return S.versions(spark, sf, systems=1).toPandas()


def usd(versions, **how):
    s = S.System(versions, S.Config(**how))
    s.run()
    return s.units.sum() / UNITS_PER_USD, s


def test_simulator_against_one_block_at_a_time(versions):
    """empty_only in one storage type, by containers that are followed one by one."""
    few = versions[versions["file_id"] == versions["file_id"].iloc[0]]
    total, s = usd(few, strategy="empty_only", mode="hot", policy="policy_long")
    keep, cap = S.keep_days("policy_long"), s.cfg.capacity
    rows = few.sort_values(["file_id", "block_no", "first"]).to_dict("records")
    want, seen = 0.0, set()
    for t in range(0, S.DAYS, 7):
        start, boxes = 0, {}
        for i, r in enumerate(rows):
            known = [d + keep[d] for d in range(r["first"], min(r["last"], t + 1)) if keep[d]]
            if i not in seen and r["first"] <= t and known and max(known) > t:
                seen.add(i)
                boxes.setdefault(start // cap, []).append(i)
                start += r["n_bytes"]
        for box in boxes.values():
            used = sum(rows[i]["n_bytes"] for i in box)
            end = S.DAYS
            for g in range(30, S.DAYS, 30):
                if g > t and not any(rows[i]["last"] > g or max((d + keep[d] for d in range(rows[i]["first"], min(rows[i]["last"], g + 1)) if keep[d]), default=-1) > g for i in box):
                    end = g
                    break
            want += used * (end - t) * HOT.byte_day + max(1, -(-used // cap)) * HOT.put
    assert total == pytest.approx(want / UNITS_PER_USD, rel=1e-9)


@pytest.mark.parametrize("strategy", ["live_below_50", "live_below_99", "payback_30", "expiry_aware"])
def test_strategies_against_objects(versions, strategy):
    """Cold storage without reads: containers as objects that hold blocks, decided one by one."""
    few = versions[versions["file_id"].isin(sorted(versions["file_id"].unique())[:3])]
    total, sim = usd(few, strategy=strategy, mode="cold", policy="policy_full", capacity=16 * S.MB)
    keep, cap = S.keep_days("policy_full"), 16 * S.MB
    rows = few.sort_values(["file_id", "block_no", "first"], kind="stable").to_dict("records")
    expiry = lambda r, t: max((d + keep[d] for d in range(r["first"], min(r["last"], t + 1)) if keep[d]), default=-1)
    boxes, seen, bill, fates = [], set(), 0.0, {"rewritten": 0, "deleted": 0}

    def pack(ids, t):
        start, made = 0, {}
        for i in ids:
            made.setdefault(start // cap, []).append(i)
            start += rows[i]["n_bytes"]
        for ids_in in made.values():
            boxes.append({"blocks": set(ids_in), "used": sum(rows[i]["n_bytes"] for i in ids_in), "t": t})
        return sum(max(1, -(-sum(rows[i]["n_bytes"] for i in x) // cap)) for x in made.values()) * COLD.put

    for t in range(S.DAYS):
        if t and t % 30 == 0:
            moving = []
            for b in list(boxes):
                stay = {i: max(expiry(rows[i], t), t + 1) for i in b["blocks"] if expiry(rows[i], t) > t or rows[i]["last"] > t}
                b["blocks"] = set(stay)
                live = sum(rows[i]["n_bytes"] for i in stay)
                dead, fee = b["used"] - live, b["used"] * max(COLD.min_days - (t - b["t"]), 0) * COLD.byte_day
                gets = max(1, -(-b["used"] // cap))
                cost = gets * COLD.get + live * COLD.retrieval + live * COLD.put / cap + fee
                days = -(-max(max(stay.values(), default=t) - t, 0) // 30) * 30 if strategy == "expiry_aware" else 30
                again = live * 100 < int(strategy[-2:]) * cap and dead > 0 if strategy.startswith("live_below") else cost < dead * COLD.byte_day * days
                if not stay or again:
                    boxes.remove(b)
                    bill += b["used"] * (t - b["t"]) * COLD.byte_day + fee
                    fates["deleted" if not stay else "rewritten"] += 1
                    if stay:
                        bill += gets * COLD.get + live * COLD.retrieval
                        moving += stay
            bill += pack(sorted(moving), t)
        if t % 7 == 0:
            due = [i for i, r in enumerate(rows) if i not in seen and r["first"] <= t and expiry(r, t) > t]
            seen.update(due)
            bill += pack(due, t)
    bill += sum(b["used"] * (S.DAYS - b["t"]) * COLD.byte_day for b in boxes)
    assert total == pytest.approx(bill / UNITS_PER_USD, rel=1e-9)
    assert {k: sim.fates[k] for k in fates} == fates and (strategy != "live_below_50" or fates["rewritten"] > 3)


def test_gc_strategies_without_reads(versions):
    for mode in ("hot", "cold", "tiered"):
        cost = {s: usd(versions, strategy=s, mode=mode)[0] for s in S.STRATEGIES}
        assert cost["expiry_aware"] <= min(cost.values()) * 1.01


def test_expiry_aware_is_never_dearer_than_empty_only(versions):
    for mode in ("hot", "cold", "tiered"):
        for every in (7, 90):
            for policy in ("policy_full", "policy_short"):
                cost = {s: usd(versions, strategy=s, mode=mode, gc_every=every, policy=policy)[0] for s in ("empty_only", "expiry_aware")}
                assert cost["expiry_aware"] <= cost["empty_only"] * 1.0001


def test_hot_and_live_below(versions):
    hot = {s: usd(versions, strategy=s, mode="hot")[0] for s in ("expiry_aware", "live_below_99")}
    assert hot["expiry_aware"] == pytest.approx(hot["live_below_99"], rel=0.01)


def test_empty_only_ends_with_most_containers(versions):
    ends = {s: next(u for t, c, u in usd(versions, strategy=s, read_scale=0.1)[1].ledger() if c == "live_end") for s in S.STRATEGIES}
    assert ends["empty_only"] == max(ends.values())


def test_small_containers_pay_for_puts(versions):
    cost = {n: usd(versions, mode="cold", capacity=n * S.MB) for n in (1, 4, 16)}
    puts = {n: s.units[:, 1].sum() / s.units.sum() for n, (_, s) in cost.items()}
    assert cost[1][0] > cost[4][0] and puts[1] > puts[4] > puts[16]


def test_tiering_follows_reads(versions):
    cost = {(m, x): usd(versions, mode=m, read_scale=x)[0] for m in ("hot", "cold", "tiered") for x in (0.001, 0.1, 10.0)}
    assert cost["tiered", 0.001] <= cost["cold", 0.001] * 1.02 < cost["hot", 0.001]
    assert cost["tiered", 10.0] <= cost["hot", 10.0] * 1.02 < cost["cold", 10.0]
    assert cost["tiered", 0.1] < min(cost["hot", 0.1], cost["cold", 0.1])


def test_tiering_is_never_dearer_than_both_single_types(versions):
    for scale in (0.001, 0.01, 0.1, 0.3, 1.0, 10.0):
        cost = {m: usd(versions, mode=m, read_scale=scale)[0] for m in ("hot", "cold", "tiered")}
        assert cost["tiered"] <= min(cost["hot"], cost["cold"]) * 1.001


def test_promotion_pays(versions):
    for scale in (0.3, 1.0):
        (with_copies, s), (without, _) = (usd(versions, read_scale=scale, promote=p) for p in (True, False))
        assert s.fates["promoted"] > 0 and with_copies < without and (s.second < 0).sum() > 0


def test_wrong_estimates_cost(versions):
    right = {x: usd(versions, read_scale=x)[0] for x in (0.01, 0.1, 1.0)}
    for x, cost in right.items():
        for error in (0.1, 10.0):
            assert usd(versions, read_scale=x, rate_error=error)[0] >= cost * 0.99
    assert usd(versions, read_scale=0.1, rate_error=0.1)[0] > right[0.1] * 1.2 and usd(versions, read_scale=0.01, rate_error=10.0)[0] > right[0.01] * 1.1
    # No correction for expected references is dearer, if little: weekly runs see most references at once.
    for policy in ("policy_full", "policy_long"):
        one, five = (usd(versions, read_scale=1.0, expected_refs=r, policy=policy)[0] for r in (1, 5))
        assert five < one


def test_sampled_reads(versions):
    for mode in ("hot", "tiered"):
        drawn, mean = (usd(versions, mode=mode, read_scale=1.0, reads=r)[0] for r in ("sampled", "expected"))
        assert drawn != mean and drawn == pytest.approx(mean, rel=0.1)
    assert usd(versions, read_scale=1.0, reads="sampled")[0] == usd(versions, read_scale=1.0, reads="sampled")[0]


def test_traces_in_the_simulator(spark, sf):
    traces = S.trace_versions(spark, sf).toPandas()
    user = traces[traces["system_id"] == traces["system_id"].value_counts().index[0]]
    for scale in (1e-4, 1e-2, 1.0):
        cost = {m: usd(user, mode=m, read_scale=scale, policy=S.TRACE_POLICY)[0] for m in ("hot", "cold", "tiered")}
        assert 0 < cost["tiered"] <= min(cost["hot"], cost["cold"]) * 1.02
    few, many = (usd(user, mode="cold", read_scale=x, policy=S.TRACE_POLICY)[0] / usd(user, mode="hot", read_scale=x, policy=S.TRACE_POLICY)[0] for x in (1e-4, 1.0))
    assert few < 1 < many


def test_grid_equals_single_runs(spark, sf, versions):
    configs = S.grid(S.Config(), mode=["hot", "tiered"])
    got = {r["mode"]: int(r["units"]) for r in S.totals(S.simulate_grid(S.versions(spark, sf, systems=1), configs, 1), "mode").collect()}
    for c in configs:
        one = sum(u for _, k, u in usd(versions, mode=c.mode)[1].ledger() if k in S.COMPONENTS)
        assert got[c.mode] == one


def test_a_run_touches_only_rows_that_an_event_may_change(versions, monkeypatch):
    """Rows whose end is looked up: far fewer than all rows at every event."""
    looked = []
    until = S.System.until
    monkeypatch.setattr(S.System, "until", lambda self, rows, t: (looked.append(len(rows)), until(self, rows, t))[1])
    _, s = usd(versions, strategy="empty_only", mode="hot")
    assert 0 < sum(looked) < len(versions) * (S.DAYS // s.cfg.run_every) / 4


def test_reads_follow_rows(versions):
    """Sums by first and last day, kept as rows come, move and go, are those of the rows that are there at the end."""
    few = versions[versions["file_id"].isin(sorted(versions["file_id"].unique())[:2])]
    _, s = usd(few, read_scale=1.0, gc_every=7)
    rows = [i for i in range(len(s.home)) if s.home[i] >= 0]
    assert rows and s.fates["migrated"]
    for k in range(len(s.types)):
        mine = [i for i in rows if s.kind[s.second[i] if s.second[i] >= 0 else s.home[i]] == k]
        assert (s.spans[1, k] @ range(S.DAYS + 1)).sum() == sum(int(s.size[i]) * (int(s.last[i]) - int(s.first[i])) for i in mine)


def test_systems_share_batches():
    """Systems, files and chunks that change within a batch and go on in the next."""
    import pyarrow as pa

    rows = [(c, "w", s, f, 10 * n, 1, n, n + 1) for c in (0, 1) for s in ("a", "b", "c") for f in ("x", "y") for n in range(3)]
    table = pa.table(dict(zip(("chunk", "workload", "system_id", "file_id", "n_bytes", "file_set", "first", "last"), map(list, zip(*rows, strict=True)), strict=True)))
    got = list(S.read_systems(iter(table.to_batches(max_chunksize=5))))
    assert [k for k, _ in got] == [(c, "w", s) for c in (0, 1) for s in ("a", "b", "c")]
    assert all(v.names == ["x", "y"] and v.file.tolist() == [0, 0, 0, 1, 1, 1] and v.size.tolist() == [0, 10, 20] * 2 for _, v in got)


def test_configurations_of_one_course_share_a_run(spark, sf, versions, monkeypatch):
    """In one storage type reads change the bill alone: every configuration has its own bill, few have a run."""
    configs = S.grid(S.Config(gc_every=90), mode=["cold", "tiered"], read_scale=[0.0, 0.1, 1.0], rate_error=[1.0, 10.0], reads=["expected", "sampled"])
    assert len({c.course for c in configs if c.mode == "cold"}) == 2 and len({c.course for c in configs if c.mode == "tiered"}) == 12
    got = S.simulate_grid(S.versions(spark, sf, systems=1), configs, 3).collect()
    fields = ["mode", "read_scale", "rate_error", "reads"]
    for c in configs:
        mine = sorted((r["storage_type"], r["component"], int(r["units"])) for r in got if all(r[f] == getattr(c, f) for f in fields))
        s = S.System(versions, c)
        s.run()
        assert mine == sorted(s.ledger())


def test_promotion_looks_at_few_rows(versions, monkeypatch):
    """Rows are costed for a second copy only where their span may pay for one, and the bill is that of looking at all."""
    few = versions[versions["file_id"].isin(sorted(versions["file_id"].unique())[:5])]
    how = {"read_scale": 1.0, "expected_refs": 1, "gc_every": 90}
    costed = []
    costs = S.System.costs
    monkeypatch.setattr(S.System, "costs", lambda self, rows, *a: (costed.append(len(rows)), costs(self, rows, *a))[1])
    _, s = usd(few, **how)
    looked, costed[:] = sum(costed), []
    v = S.Versions.of(few)
    v.least = v.most = float("nan")  # nothing is known of requests a byte: every span may pay
    every = S.System(v, s.cfg)
    every.run()
    assert s.fates["promoted"] and every.ledger() == s.ledger() and looked < sum(costed)


def test_files_come_unpacked_as_they_were(spark):
    """Packed files keep rows and order where files and systems change within a batch and go on in the next."""
    import pyarrow as pa

    rows = [("w", s, f, 10**10 + n, n % 4, n, n + 1) for s in ("a", "b") for f in ("x", "y") for n in range(7)]
    names = ("workload", "system_id", "file_id", "n_bytes", "file_set", "first", "last")
    table = pa.table(dict(zip(names, map(list, zip(*rows, strict=True)), strict=True)))
    packed = pa.Table.from_batches(S.pack_files(iter(table.to_batches(max_chunksize=5))))
    assert packed.num_rows < len(rows) / 2 and packed["part"].to_pylist() == list(range(packed.num_rows))
    back = pa.concat_tables([pa.Table.from_batches([b]).drop_columns("chunk") for b in S.unpack_files(iter(packed.append_column("chunk", pa.array([0] * packed.num_rows)).to_batches()))])
    assert [tuple(r[n] for n in names) for r in back.to_pylist()] == rows


def test_versions_do_not_go_through_the_driver(spark, sf):
    """Draws are spread over partitions, and neither side of the join is broadcast."""
    plan = S.versions(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and "REPARTITION_BY_NUM" in plan


def test_bills_of_more_than_63_bits(spark, monkeypatch):
    """A user's blocks whose costs fit one by one and whose sum does not."""
    from tierfold.queries import QUERIES
    from tierfold.queries import workloads as W

    rows = spark.range(100_000).selectExpr("'1' AS system_id", "cast(id AS string) AS fp", "100000L AS n_bytes", "date'2000-01-31' AS snap", "date'2001-01-30' AS expires_on")
    monkeypatch.setattr(W.X, "trace", lambda spark, sf: rows)
    got = {r.monthly_rate: r for r in QUERIES["w15_rate_sweep"](spark, "").collect()}
    assert got[1.0].cold_units > 1 << 63 and got[1.0].tiered_units == min(got[1.0].hot_units, got[1.0].cold_units)


def test_versions_are_packed_by_context(spark, sf):
    """The simulator's queries get each context's versions as one row: the same ones, in packing order, from few rows moved."""
    for rate, context, deleted in ((1, 8, 0), (2, 64, 5)):
        packed = S.packed_versions(spark, sf, rate, context, 5, deleted).orderBy("workload", "system_id", "file_id", "part")
        rows = packed.collect()
        got = [(r.workload, r.system_id, r.file_id, *map(int, v)) for r in rows for v in np.frombuffer(r.versions, S.PACKED)]
        want = S.versions(spark, sf, rate, context, 5, deleted).orderBy("workload", "system_id", "file_id", "block_no", "first")
        assert got == [tuple(r) for r in want.select("workload", "system_id", "file_id", "n_bytes", "file_set", "first", "last").collect()]
        assert len(rows) < len(got) / 8
        configs = [S.Config(read_scale=0.1)]
        both = [sorted(map(str, S.simulate_grid(x, configs).collect())) for x in (packed, want)]
        assert both[0] == both[1]
    # One exchange of blocks by file for their numbers, one by context; the draws need neither a window nor a join.
    plan = S.packed_versions(spark, sf, 2, 64, 5, 5)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Window [") == 1 and "Join" not in plan and "sha2" not in plan


@settings(max_examples=50, deadline=None)
@given(st.lists(st.tuples(st.integers(-(1 << 63), (1 << 63) - 1), st.integers(-128, 127), st.integers(-(1 << 15), (1 << 15) - 1), st.integers(-(1 << 15), (1 << 15) - 1)), max_size=40))
def test_squeezed_rows_come_back(rows):
    rows = np.array(rows, S.PACKED)
    assert (S.unsqueezed(S.squeezed(rows)) == rows).all() and len(S.unsqueezed(S.squeezed(rows))) == len(rows)


def test_what_is_copied_for_groups_is_squeezed(spark, sf):
    """Each group of courses has a copy of the versions: of a few bytes a version, though every block changes alone, and of the same rows."""
    n_bytes = {}
    for column, squeeze in (("versions", False), ("squeezed", True)):
        packed = S.packed_versions(spark, sf, 1, 1, 5, 0, squeeze)
        n_bytes[column] = packed.agg(F.sum(F.length(column))).first()[0]
        dealt = S.simulate_grid(packed, [S.Config()])._jdf.queryExecution().executedPlan().toString()
        assert "squeezed" in dealt[: dealt.index("Generate explode")] and "versions" not in dealt[: dealt.index("Generate explode")]
    assert n_bytes["squeezed"] * 4 < n_bytes["versions"]


def test_snapshots_of_traces_do_not_move(spark, sf):
    """An order gets a row for each month where it has met its lines, and none of these rows is shuffled or joined."""
    plan = S.trace_versions(spark, sf)._jdf.queryExecution().executedPlan().toString()
    above = plan[: plan.index("Generate explode")]
    assert "Exchange" not in above and "Join" not in above and plan.count("REPARTITION_BY_NUM") == 2
