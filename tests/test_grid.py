"""Joins on the grid against the engine's own, balance, migration, protocol, relaxations, edges."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping, best_mapping, competitive_bound, least_load, mappings
from gridjoin.functions.tickets import assign_sequence, ticket_of, with_ticket
from gridjoin.operators.counting import count_matches, count_opaque, digest_of_counts
from gridjoin.operators.epochs import classify_roles, settled_state, seven_part_join, tag_epoch
from gridjoin.operators.controller import estimate_bounds, shard_counts, shard_histogram
from gridjoin.operators.epochs import second_phase
from gridjoin.operators.grid_join import JoinConfig, grid_join, group_bounds, group_grid_join, join, outer_grid_join, padded_sides, route, route_groups
from gridjoin.operators.measures import compare_to_exact, final_load, imbalance, load_curve, load_slope, overflow_report
from gridjoin.operators.migration import apply_expansion, apply_migration, migration_plan, migration_rows
from gridjoin.operators.predicates import Band, Compare, Custom, Equi, Ordered
from gridjoin.operators.replay import Clock, DataOrder, adaptive_replay, copies_by_epoch, counts_at_points, routed_under, spans_of, timeline_of
from gridjoin.plans.grid_queries import ORACLES, QUERIES
from gridjoin.sources.arrivals import Schedule, fluctuating_arrivals, fluctuating_schedule, left_then_right, random_arrivals, random_schedule, scheduled
from gridjoin.sources.skew import with_zipf_key
from gridjoin.sources.tables import table
from gridjoin.sources.workloads import WORKLOADS

PREDICATES = [Equi("x", "y"), Band("x", "y", 2), Compare("x", "!=", "y"), Compare("x", "<", "y"), Custom(lambda a, b: (a["x"] + b["y"]) % 3 == 0)]


@pytest.fixture(scope="module")
def small(spark):
    left = spark.createDataFrame([(k, k % 7 if k % 5 else None) for k in range(40)], "lid long, x int")
    right = spark.createDataFrame([(k, k % 9 if k % 6 else None) for k in range(55)], "rid long, y int")
    return left.persist(), right.persist()


def exact(left, right, predicate):
    return left.join(right, predicate.condition(left, right)).select("lid", "rid")


def same(found, expected):
    row = compare_to_exact(found, expected).first()
    return row["missing"] == 0 and row["extra"] == 0


@pytest.mark.parametrize("predicate", PREDICATES, ids=lambda p: type(p).__name__)
@pytest.mark.parametrize("mapping", [GridMapping(1, 1), GridMapping(4, 2), GridMapping(1, 8)], ids=str)
def test_every_predicate_on_every_shape(small, predicate, mapping):
    left, right = small
    found = grid_join(with_ticket(left, ["lid"]), with_ticket(right, ["rid"]), predicate, mapping)
    assert same(found.select("lid", "rid"), exact(left, right, predicate))


@pytest.mark.parametrize("local", ["hash", "loop", "sorted", "auto"])
def test_local_flavours(small, local):
    left, right = small
    found = grid_join(with_ticket(left, ["lid"]), with_ticket(right, ["rid"]), Equi("x", "y"), GridMapping(2, 2), local)
    assert same(found.select("lid", "rid"), exact(left, right, Equi("x", "y")))


def test_routing_copies_and_balance(spark, sf):
    lines = WORKLOADS["w1"].right(spark, sf)
    for mapping in mappings(16):
        assert route(lines, "left", mapping).count() == lines.count() * mapping.m
    routed = route(lines, "right", GridMapping(1, 16))
    assert imbalance(routed, 16).first()[0] < 1.2
    assert final_load(routed, 16).first()["total_rows"] == lines.count()
    assert overflow_report(routed, 10**6).count() == 0
    # Equal rows may draw equal tickets, but the draw does not hang on the partitioning.
    again = with_ticket(lines.drop("ticket").repartition(7), [c for c in lines.columns if c != "ticket"])
    assert same(again.select("ticket"), lines.select("ticket"))


def test_sequence_is_dense(spark, sf):
    numbered = assign_sequence(table(spark, sf, "orders").select("o_orderkey"), ["o_orderkey"])
    assert numbered.where("seq <> o_orderkey").count() == 0


@pytest.mark.parametrize("old,new", [((8, 2), (4, 4)), ((2, 8), (4, 4)), ((4, 4), (1, 16)), ((1, 16), (16, 1))])
def test_migration_gives_the_new_routing(spark, old, new):
    old, new = GridMapping(*old), GridMapping(*new)
    rows = with_ticket(spark.range(300).withColumnRenamed("id", "k"), ["k"])
    for side in ("left", "right"):
        expected = route(rows, side, new)
        for how in ("local", "reshuffle"):
            found = apply_migration(route(rows, side, old), side, old, new, relocation=how)
            assert same(found, expected.select(*found.columns))
    if len({old.n, new.n}) == 2 and max(old.n, new.n) == 2 * min(old.n, new.n):
        moved = "left" if new.n < old.n else "right"
        sent = migration_rows(route(rows, moved, old), moved, old, new).agg(F.sum("sent"), F.sum("dropped")).first()
        assert sent[0] == 300 * old.copies(moved) and sent[1] is not None


def test_plan_pairs_neighbours(spark):
    plan = {r["cell_old"]: r for r in migration_plan(spark, GridMapping(8, 2), GridMapping(4, 4)).collect()}
    assert sorted(r["cell_new"] for r in plan.values()) == list(range(16))
    assert all(plan[r["partner"]]["partner"] == c for c, r in plan.items())
    assert (plan[0]["partner"], plan[1]["partner"]) == (2, 3)


def test_expansion(spark):
    rows = with_ticket(spark.range(200).withColumnRenamed("id", "k"), ["k"])
    for side in ("left", "right"):
        grown = apply_expansion(route(rows, side, GridMapping(2, 2)), side, GridMapping(2, 2))
        assert same(grown, route(rows, side, GridMapping(4, 4)).select(*grown.columns))


@pytest.fixture(scope="module")
def arrived(spark, small):
    left, right = small
    a, b = random_arrivals(with_ticket(left, ["lid"]), with_ticket(right, ["rid"]), ("lid", "rid"))
    return a.persist(), b.persist()


@pytest.mark.parametrize("lags", [(0,), (5, 0, 20), (60, 3)])
def test_seven_parts_make_the_join_once(small, arrived, lags):
    for predicate in PREDICATES[:2]:
        found = seven_part_join(*arrived, predicate, GridMapping(4, 2), GridMapping(2, 4), 40, lags)
        assert same(found.select("lid", "rid"), exact(*small, predicate))


@pytest.mark.parametrize("lags", [(0,), (5, 0, 20)])
def test_seven_parts_with_shared_places(small, arrived, lags):
    """A rough order gives several rows of a side the same ``seq``: none of them may pass for another."""
    left, right = (x.withColumn("seq", F.expr("seq div 8 * 8")) for x in arrived)
    for predicate in PREDICATES[:2]:
        found = seven_part_join(left, right, predicate, GridMapping(4, 2), GridMapping(2, 4), 40, lags)
        assert same(found.select("lid", "rid"), exact(*small, predicate))


def test_state_settles_at_the_new_mapping(arrived):
    old, new = GridMapping(4, 2), GridMapping(2, 4)
    for side, rows in zip(("left", "right"), arrived, strict=True):
        found = settled_state(rows, side, old, new, 40, (10, 0)).select("seq", "cell")
        assert same(found, route(rows, side, new).select("seq", "cell"))
    roles = {r[0] for r in classify_roles(arrived[0], 40, (30, 0)).select("role").distinct().collect()}
    assert roles == {"base", "late", "fresh"}
    assert tag_epoch(arrived[0], [10, 50], (0, 5)).agg(F.max("epoch")).first()[0] == 2


@pytest.mark.parametrize("options", [{}, {"signal_lag": (4, 0, 9)}, {"relocation": "reshuffle"}, {"policy": "never"}, {"capacity": 20, "joiners": 4}, {"eps": 0.25}, {"policy": "eager", "every": 9}, {"policy": "oracle", "every": 9}, {"protocol": "blocking"}, {"left_size": 6.0}, {"stats": "sampled", "joiners": 4}])
def test_replay_equals_the_join(spark, small, options):
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    a, b = left_then_right(left, right, ("lid", "rid"))
    config = JoinConfig(**({"joiners": 16, "warmup": 4} | options))
    result = adaptive_replay(a.persist(), b.persist(), Band("x", "y", 1), config)
    assert same(result.output.select("lid", "rid"), exact(*small, Band("x", "y", 1)))
    if "capacity" in options:
        assert result.expansions >= 1


def test_lagged_replay_of_a_rough_order(spark, small):
    """The order of the registered replays: numbers by hash, some of them shared."""
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    run = scheduled(left, right, ("lid", "rid"), Schedule(((40, 0), (0, 55))), exact=False)
    config = JoinConfig(joiners=16, warmup=4, signal_lag=(4, 0, 9))
    result = adaptive_replay(run.left, run.right, Band("x", "y", 1), config, run.schedule)
    assert len(result.spans) > 1
    assert same(result.output.select("lid", "rid"), exact(*small, Band("x", "y", 1)))


def test_native_band_has_a_key(spark, sf):
    plan = QUERIES["native_w3"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "_k0" in plan
    executed = QUERIES["native_w3"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in executed and "Cartesian" not in executed


def test_fluctuation_alternates(spark):
    sides = [with_ticket(spark.range(n).withColumnRenamed("id", k), [k]) for n, k in ((400, "lid"), (400, "rid"))]
    a, b = fluctuating_arrivals(*sides, ("lid", "rid"), 4, 8)
    counts = [(r["r"], r["s"]) for r in counts_at_points(a, b, 50).orderBy("point").collect()]
    assert counts[-1] == (400, 400) and max(r / max(s, 1) for r, s in counts) > 2 and min(r / max(s, 1) for r, s in counts) < 0.5


@pytest.mark.parametrize("joiners", [1, 3, 5, 20])
def test_groups_tell_each_pair_once(small, arrived, joiners):
    second = lambda df, k: df.withColumn("group_ticket", ticket_of([k], 99))
    found = group_grid_join(second(arrived[0], "lid"), second(arrived[1], "rid"), Band("x", "y", 1), joiners)
    assert same(found.select("lid", "rid"), exact(*small, Band("x", "y", 1)))


@pytest.mark.parametrize("how", ["left", "semi", "anti"])
def test_outer_forms(small, how):
    left, right = small
    found = outer_grid_join(with_ticket(left, ["lid"]), with_ticket(right, ["rid"]), Equi("x", "y"), GridMapping(2, 4), how, "lid")
    expected = left.join(right, Equi("x", "y").condition(left, right), {"left": "left", "semi": "left_semi", "anti": "left_anti"}[how])
    assert same(found.select(*expected.columns), expected)


def test_empty_side(spark, sf):
    w = WORKLOADS["w2"]  # no supplier of these nations at this scale
    left, right = w.sides(spark, sf)
    assert left.count() == 0 and grid_join(left, right, w.predicate, GridMapping(2, 2)).count() == 0


def test_skew_hits_the_hash_only(spark, sf):
    lines, suppliers = table(spark, sf, "lineitem"), table(spark, sf, "supplier")
    skewed = with_zipf_key(lines, suppliers, 1.0, ["l_orderkey", "l_partkey", "l_suppkey"])
    assert skewed.count() == lines.count()
    share = skewed.groupBy("l_suppkey_z").count().agg(F.max("count")).first()[0] / lines.count()
    assert share > 0.25  # ten suppliers: 1 / H(10) = 0.34
    routed = route(with_ticket(skewed, ["l_orderkey", "l_partkey", "l_extendedprice"]), "right", GridMapping(1, 8))
    assert imbalance(routed, 8).first()[0] < 1.2


def test_load_curve_grows(arrived):
    routed = routed_under(*arrived, GridMapping(2, 4))
    curve = load_curve(routed, 95, 10)
    assert curve.count() == 10 and load_slope(curve).first()[0] > 0


@pytest.mark.parametrize("schedule", [random_schedule(40, 55), fluctuating_schedule(40, 55, 2, 8)], ids=["random", "turns"])
def test_schedule_is_what_the_rows_have(spark, small, schedule):
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    run = scheduled(left, right, ("lid", "rid"), schedule)
    rows = sorted([(r[0], "R") for r in run.left.select("seq").collect()] + [(r[0], "S") for r in run.right.select("seq").collect()])
    assert [q for q, _ in rows] == list(range(95))
    counted, seen = DataOrder(run.left, run.right, ways=7), {"R": 0, "S": 0}
    for q, side in rows:
        seen[side] += 1
        if q % 6 == 0:
            assert schedule.seq_of(side, seen[side]) == q == counted.seq_of(side, seen[side])
            assert schedule.counts_at(q) == (seen["R"], seen["S"]) == counted.counts_at(q)
    assert counted.seq_of("R", 41) is None and schedule.seq_of("S", 56) is None


def test_copies_end_where_the_last_mapping_puts_them(arrived):
    config = JoinConfig(joiners=16, warmup=4, eps=0.25, capacity=9)
    spans, grown = spans_of(timeline_of(*arrived, config)[0], 95, config)
    assert grown >= 1 and len(spans) > 2
    for side, rows in zip(("left", "right"), arrived, strict=True):
        copies = copies_by_epoch(rows, side, spans)
        for e, span in enumerate(spans):
            there = copies.where(f"epoch = {e}").select("seq", "cell")
            assert same(there, route(rows.where(F.col("seq") < span.end), side, span.mapping).select("seq", "cell"))
        assert copies.where("fresh").select("seq").distinct().count() == rows.count()


def test_blocking_stalls_and_the_other_does_not(spark, small):
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    run = scheduled(left, right, ("lid", "rid"), fluctuating_schedule(40, 55, 4, 8))
    longest, held = {}, {}
    for protocol in ("blocking", "nonblocking"):
        config = JoinConfig(joiners=16, warmup=8, protocol=protocol)
        result = adaptive_replay(run.left, run.right, Band("x", "y", 1), config, run.schedule, stamps=True)
        assert same(result.output.select("lid", "rid"), exact(*small, Band("x", "y", 1)))
        longest[protocol] = result.output.agg(F.max(F.col("emitted_at") - F.col("arrived_at"))).first()[0]
        held[protocol] = sum(x[3] for x in Clock(result.timeline, result.spans, config).waiting(95))
    assert longest["blocking"] > longest["nonblocking"] >= 0.25 and held["blocking"] > 0 == held["nonblocking"]


def test_samples_and_bounds(arrived):
    rows = arrived[0].select("seq", F.lit("R").alias("side"), F.col("lid").cast("double").alias("v"))
    counts = shard_counts(rows, 4).collect()
    assert sum(r["n"] for r in counts) == 40 and all(estimate_bounds(r["n"], 4)[0] <= 40 <= estimate_bounds(r["n"], 4)[1] for r in counts)
    assert shard_histogram(rows, "v", 0, 40, 4, 4).agg(F.sum("n")).first()[0] == 40
    assert {r["role"] for r in second_phase(arrived[0], 40, (10, 0, 20)).collect()} == {"fresh"}


def test_groups_hold_in_proportion(spark):
    """Stored load of twenty joiners in two groups against the least of one grid with all of them: within the bound (M27e)."""
    rows = [with_ticket(spark.range(n).withColumnRenamed("id", k), [k]).withColumn("group_ticket", ticket_of([k], 99)) for n, k in ((3000, "lid"), (9000, "rid"))]
    chosen = [best_mapping(3000, 9000, size) for _, size, _, _ in group_bounds(20)]
    both = [route_groups(df, side, 20, chosen).where("stored").select("group", "cell") for df, side in zip(rows, ("left", "right"), strict=True)]
    most = both[0].unionByName(both[1]).groupBy("group", "cell").count().agg(F.max("count")).first()[0]
    assert most <= competitive_bound(1.0, groups=True) * least_load(3000, 9000, 16)


@pytest.mark.parametrize("options", [{"mapping": "square"}, {"mapping": "optimal"}, {}, {"joiners": 20, "groups": "binary"}, {"joiners": 20, "groups": "largest"}, {"joiners": 2, "pad": "stored", "mapping": "optimal"}, {"mapping": "optimal", "memory_budget": 1}])
def test_common_entry(small, options):
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    found = join(left, right, Equi("x", "y"), JoinConfig(**options), identity=("lid", "rid"))
    assert same(found.select("lid", "rid"), exact(*small, Equi("x", "y")))


def test_stored_padding_fills_up(spark, small):
    left, right = (with_ticket(x, [k]) for x, k in zip(small, ("lid", "rid"), strict=True))
    a, b = padded_sides(left.where("lid < 3"), right, 4)
    assert a.count() == 14 and a.where("_l_dummy").count() == 11 and b.count() == 55  # 55 / 4, rounded up


@pytest.mark.parametrize("ops", [(">=", ">"), ("<", "<="), (">", "<")])
def test_counted_joins_of_two_orders(spark, ops):
    """Ties, nulls, NaN, and state that is not fresh: the counts are those of the pairs."""
    value = "case when {0} % 11 = 0 then null when {0} % 13 = 0 then double('nan') else {0} * 7 % 5 end"
    left = with_ticket(spark.range(60).selectExpr("id as lid", "id % 3 as k", value.format("id") + " as x", "date_add(date'2020-01-01', int(id * 5 % 17)) as u"), ["lid"])
    right = with_ticket(spark.range(90).selectExpr("id as rid", "id % 4 as j", value.format("(id + 1)") + " as y", "date_add(date'2020-01-01', int(id * 3 % 19)) as v"), ["rid"])
    predicate = Ordered(("k % 2", "j % 2"), Compare("x", ops[0], "y"), Compare("u", ops[1], "v"))
    expected = left.join(right, predicate.condition(left, right)).agg(F.count("*"), F.sum("lid"), F.sum("rid")).first()
    grid = GridMapping(2, 4)
    routed = count_matches(route(left, "left", grid), route(right, "right", grid), predicate, ("lid", "rid"))
    assert digest_of_counts(routed).first() == expected and expected[0] > 100
    run = adaptive_replay(*left_then_right(left, right, ("lid", "rid")), predicate, JoinConfig(joiners=16, warmup=4))
    assert len(run.spans) > 1
    assert digest_of_counts(count_matches(*run.copies, predicate, ("lid", "rid"), ("epoch", "cell"), ("_lfresh", "_rfresh"))).first() == expected
    assert run.output.agg(F.count("*"), F.sum("lid"), F.sum("rid")).first() == expected


@pytest.mark.parametrize("name", ["grid_square_w13", "grid_adaptive_w13"])
def test_w13_is_counted_in_the_cells(spark, sf, name):
    """Its pairs grow with the square of the events; none is listed."""
    assert "Join" not in QUERIES[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()


def test_opaque_predicate_is_asked_by_blocks(spark):
    """Blocks that end anywhere, equal and shared ids, vectors of zeros and nulls; the cells ship rows and not pairs."""
    def near(x, y):
        return np.abs(x[:, None, :] - y[None, :, :]).sum(2) <= 3

    rows = spark.range(150).selectExpr("id - id % 30 div 29 as id", "case when id % 17 <> 0 then array(float(id * 7 % 11), float(id % 5)) end as v", "xxhash64(id) & 4294967295 as ticket")
    a, b = (rows.withColumnsRenamed({"id": f"{p}id", "v": f"{p}v"}) for p in ("a_", "b_"))
    expected = a.join(b, F.expr("a_id < b_id and abs(a_v[0] - b_v[0]) + abs(a_v[1] - b_v[1]) <= 3")).agg(F.count("*"), F.sum("a_id"), F.sum("b_id")).first()
    grid = GridMapping(2, 4)
    counts = count_opaque(route(a, "left", grid), route(b, "right", grid), ("a_v", "b_v"), ("a_id", "b_id"), near, 8, rows=7)
    assert digest_of_counts(counts).first() == expected and expected[0] > 100


def test_w14_ships_no_pairs(spark, sf):
    """At 1 GB its table has five billion of them."""
    assert "Join" not in QUERIES["grid_opaque_w14"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()


def test_w14_counts_vectors_of_zeros_as_sql_does(spark, tmp_path):
    import duckdb

    spark.sql("select id as vec_id, case id when 3 then null when 5 then array(0f, 0f) else array(float(id % 4 - 1), float(id % 3 - 1) + 2f) end as embedding from range(40)").write.parquet(str(tmp_path / "embeddings.parquet"))
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{tmp_path}/embeddings.parquet/*.parquet'")
    assert tuple(QUERIES["grid_opaque_w14"](spark, str(tmp_path)).first()) == con.execute(ORACLES["grid_opaque_w14"]).fetchone()
