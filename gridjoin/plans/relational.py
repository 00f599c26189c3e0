"""Relational operators, functions, sources and sinks around the joins, each with the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.functions.mapping import GridMapping
from gridjoin.functions.tickets import with_ticket
from gridjoin.operators.grid_join import grid_join
from gridjoin.operators.predicates import Compare
from gridjoin.sources.materialise import new_folder
from gridjoin.sources.tables import NAMES, table
from gridjoin.sources.workloads import LINE_ID

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def q(oracle: str | None = None):
    """Register a function of a table getter under its own name."""

    def add(run):
        def query(spark: SparkSession, sf_dir: str) -> DataFrame:
            return run(lambda name: table(spark, sf_dir, name))

        query.__doc__ = run.__doc__
        QUERIES[run.__name__] = query
        if oracle:
            ORACLES[run.__name__] = oracle
        return run

    return add


def money(c: str) -> Column:
    """A sum that no order of addition changes."""
    return F.sum(F.col(c).cast("decimal(15,2)")).cast("double")


def money_sql(c: str) -> str:
    return f"cast(sum(cast({c} as decimal(15,2))) as double)"


def count():
    return F.count(F.lit(1))


# ---- scans, sources, sinks --------------------------------------------------------------------------------------------


@q("select l_orderkey, l_linenumber, l_partkey from lineitem where l_quantity >= 49 and l_returnflag = 'A'")
def scan_pruned_filtered(t):
    return t("lineitem").where("l_quantity >= 49 and l_returnflag = 'A'").select("l_orderkey", "l_linenumber", "l_partkey")


@q(" union all ".join(f"select '{n}' name, count(*) n from {n}" for n in NAMES))
def scan_multi_table_counts(t):
    out = None
    for n in NAMES:
        one = t(n).agg(count().alias("n")).select(F.lit(n).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def _round_trip(kind: str):
    def run(spark, sf_dir):
        df = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
        root = new_folder(spark, kind)
        writer = df.write
        getattr(writer, kind)(root)
        return getattr(spark.read.schema(df.schema), kind)(root)

    return run


for _kind in ("csv", "json", "orc"):
    QUERIES[f"roundtrip_{_kind}"] = _round_trip(_kind)
    ORACLES[f"roundtrip_{_kind}"] = "select o_orderkey, o_custkey, o_orderstatus, o_orderpriority from orders"


def roundtrip_text(spark, sf_dir):
    root = new_folder(spark, "text")
    table(spark, sf_dir, "part").select(F.concat_ws("|", F.col("p_partkey").cast("string"), "p_brand").alias("value")).write.text(root)
    parts = F.split("value", r"\|")
    return spark.read.text(root).select(parts[0].cast("bigint").alias("p_partkey"), parts[1].alias("p_brand"))


QUERIES["roundtrip_text"], ORACLES["roundtrip_text"] = roundtrip_text, "select p_partkey, p_brand from part"


def sink_partitioned_pruned(spark, sf_dir):
    root = new_folder(spark, "partitioned")
    table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag").write.partitionBy("l_returnflag").parquet(root)
    return spark.read.parquet(root).where("l_returnflag = 'R'").select("l_orderkey", "l_partkey")


QUERIES["sink_partitioned_pruned"], ORACLES["sink_partitioned_pruned"] = sink_partitioned_pruned, "select l_orderkey, l_partkey from lineitem where l_returnflag = 'R'"


def sink_bucketed_join(spark, sf_dir):
    """Two tables bucketed by the key: the join has no exchange."""
    import uuid

    tag = uuid.uuid4().hex[:12]
    names = f"gj_orders_{tag}", f"gj_lines_{tag}"
    table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").write.bucketBy(8, "o_orderkey").sortBy("o_orderkey").saveAsTable(names[0])
    table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").write.bucketBy(8, "l_orderkey").sortBy("l_orderkey").saveAsTable(names[1])
    a, b = spark.table(names[0]), spark.table(names[1])
    return a.hint("merge").join(b, F.col("o_orderkey") == F.col("l_orderkey")).agg(count().alias("n"), F.sum("o_custkey").alias("cust_sum"), F.sum("l_partkey").alias("part_sum"))


QUERIES["sink_bucketed_join"], ORACLES["sink_bucketed_join"] = sink_bucketed_join, "select count(*) n, cast(sum(o_custkey) as bigint) cust_sum, cast(sum(l_partkey) as bigint) part_sum from orders join lineitem on o_orderkey = l_orderkey"

# ---- projections and filters ------------------------------------------------------------------------------------------


@q("select l_orderkey, l_linenumber, l_partkey, cast(l_quantity as bigint) * 2 + 1 as q2, case when l_quantity < 10 then 'small' when l_quantity < 30 then 'medium' else 'large' end as bin from lineitem")
def project_expressions(t):
    bin_ = F.when(F.col("l_quantity") < 10, "small").when(F.col("l_quantity") < 30, "medium").otherwise("large")
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", (F.col("l_quantity").cast("bigint") * 2 + 1).alias("q2"), bin_.alias("bin"))


@q("select o_orderkey, o_orderstatus from orders")
def project_struct_star(t):
    return t("orders").select(F.struct("*").alias("p")).select("p.o_orderkey", "p.o_orderstatus")


FILTERS = {
    "filter_conjunction": "l_quantity > 40 and l_discount < 0.03",
    "filter_disjunction": "l_returnflag = 'R' or l_linenumber = 1",
    "filter_in": "l_linenumber in (2, 4, 6)",
    "filter_between": "l_quantity between 10 and 12",
}
for _name, _where in FILTERS.items():
    QUERIES[_name] = lambda spark, sf_dir, w=_where: table(spark, sf_dir, "lineitem").where(w).select("l_orderkey", "l_linenumber", "l_partkey")
    ORACLES[_name] = f"select l_orderkey, l_linenumber, l_partkey from lineitem where {_where}"


@q("select p_partkey, p_type from part where p_brand like '%1%' and regexp_matches(p_name, '(ring|bolt)$')")
def filter_like_rlike(t):
    return t("part").where(F.col("p_brand").like("%1%") & F.col("p_name").rlike("(ring|bolt)$")).select("p_partkey", "p_type")


@q("select l_orderkey, l_partkey from (select *, case when l_linenumber <> 7 then l_linenumber end x from lineitem) where x is null")
def filter_is_null(t):
    return t("lineitem").withColumn("x", F.when(F.col("l_linenumber") != 7, F.col("l_linenumber"))).where("x is null").select("l_orderkey", "l_partkey")


@q("select count(*) n from (select case when n_nationkey % 3 <> 0 then n_nationkey end k from nation) a join region on a.k <> r_regionkey")
def filter_null_theta(t):
    """A null operand makes a theta predicate unknown, so the pair is dropped."""
    a = t("nation").select(F.when(F.col("n_nationkey") % 3 != 0, F.col("n_nationkey")).alias("k"))
    return a.join(F.broadcast(t("region")), F.col("k") != F.col("r_regionkey")).agg(count().alias("n"))


@q("select distinct l_returnflag, l_linestatus, l_linenumber from lineitem")
def distinct_rows(t):
    return t("lineitem").select("l_returnflag", "l_linestatus", "l_linenumber").distinct()


@q("select distinct l_suppkey, l_linenumber from lineitem")
def drop_duplicates_keys(t):
    return t("lineitem").select("l_suppkey", "l_linenumber").dropDuplicates(["l_suppkey", "l_linenumber"])


# ---- joins ------------------------------------------------------------------------------------------------------------

STAR = "region join nation on n_regionkey = r_regionkey join supplier on s_nationkey = n_nationkey join lineitem on l_suppkey = s_suppkey"


def _dims(t):
    return t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey"))


@q(f"select n_name, count(*) n from nation join supplier on s_nationkey = n_nationkey join lineitem on l_suppkey = s_suppkey group by n_name")
def join_broadcast_hash(t):
    return t("lineitem").join(F.broadcast(_dims(t)), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("n_name").agg(count().alias("n"))


ORDER_LINES = "select o_orderpriority, count(*) n, cast(sum(l_partkey) as bigint) parts from orders join lineitem on o_orderkey = l_orderkey group by o_orderpriority"


def _order_lines(t, hint):
    return t("orders").hint(hint).join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(count().alias("n"), F.sum("l_partkey").alias("parts"))


@q(ORDER_LINES)
def join_sort_merge(t):
    return _order_lines(t, "merge")


@q(ORDER_LINES)
def join_shuffle_hash(t):
    return _order_lines(t, "shuffle_hash")


@q("select count(*) n from supplier join nation on s_nationkey > n_nationkey")
def join_nested_loop(t):
    return t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") > F.col("n_nationkey")).agg(count().alias("n"))


@q("select r_name, n_name from region, nation")
def join_cartesian(t):
    """Five rows by twenty-five."""
    return t("region").crossJoin(t("nation")).select("r_name", "n_name")


def _on_grid(t, op: str, right_key: str):
    left, right = with_ticket(t("region"), ["r_regionkey"]), with_ticket(t("nation"), ["n_nationkey"])
    return grid_join(left, right, Compare("r_regionkey", op, right_key), GridMapping(2, 4)).select("r_regionkey", "n_nationkey")


@q("select r_regionkey, n_nationkey from region join nation on r_regionkey <> n_regionkey")
def join_theta_ne(t):
    return _on_grid(t, "!=", "n_regionkey")


@q("select r_regionkey, n_nationkey from region join nation on r_regionkey < n_nationkey")
def join_theta_lt(t):
    return _on_grid(t, "<", "n_nationkey")


@q("select a.user_id, a.event_id p, b.event_id c from events a join events b on a.user_id = b.user_id and b.ts between a.ts - interval 1 hour and a.ts where a.event_type = 'purchase' and b.event_type = 'click'")
def join_interval_events(t):
    p = t("events").where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("p"), F.col("ts").alias("p_ts"))
    c = t("events").where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("c"), F.col("ts").alias("c_ts"))
    return p.join(c, (F.col("user_id") == F.col("u")) & F.expr("c_ts between p_ts - interval 1 hour and p_ts")).select("user_id", "p", "c")


@q("select p.event_id p, c.event_id c from (select * from events where event_type = 'purchase') p asof left join (select * from events where event_type = 'click') c on p.user_id = c.user_id and p.ts >= c.ts")
def join_asof_events(t):
    """The last click of the user at or before each purchase: one exchange and one sort for both kinds together."""
    both = t("events").where("event_type in ('purchase', 'click')").withColumn("click", F.when(F.col("event_type") == "click", F.col("event_id")))
    upto = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("c", F.last("click", ignorenulls=True).over(upto)).where("event_type = 'purchase'").select(F.col("event_id").alias("p"), "c")


def _outer(how):
    def run(t):
        d, x = t("documents").select("doc_id", "lang"), t("labels").select(F.col("doc_id").alias("l_id"), "quality")
        return d.join(x, F.col("doc_id") == F.col("l_id"), how).select("doc_id", "lang", "l_id", "quality")

    return run


for _how in ("left", "right", "full"):
    QUERIES[f"join_{_how}"] = lambda spark, sf_dir, h=_how: _outer(h)(lambda name: table(spark, sf_dir, name))
    ORACLES[f"join_{_how}"] = f"select d.doc_id, d.lang, l.doc_id l_id, l.quality from documents d {_how} join labels l on d.doc_id = l.doc_id"


@q("select doc_id, lang from documents where doc_id in (select doc_id from labels)")
def join_semi(t):
    return t("documents").join(t("labels"), "doc_id", "left_semi").select("doc_id", "lang")


@q("select doc_id, lang from documents where doc_id not in (select doc_id from labels)")
def join_anti(t):
    return t("documents").join(t("labels"), "doc_id", "left_anti").select("doc_id", "lang")


NULLED = "(select n_nationkey, case when n_regionkey <> 2 then n_regionkey end k from nation)"


@q(f"select a.n_nationkey a, b.n_nationkey b from {NULLED} a join {NULLED} b on a.k is not distinct from b.k")
def join_null_safe(t):
    side = lambda n: t("nation").select(F.col("n_nationkey").alias(n), F.when(F.col("n_regionkey") != 2, F.col("n_regionkey")).alias(f"k{n}"))
    return side("a").join(side("b"), F.col("ka").eqNullSafe(F.col("kb"))).select("a", "b")


@q(f"select r_name, count(*) n, {money_sql('l_extendedprice')} revenue from {STAR} group by r_name")
def join_star_four_way(t):
    dims = F.broadcast(_dims(t).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return t("lineitem").join(dims, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("r_name").agg(count().alias("n"), money("l_extendedprice").alias("revenue"))


TOP2 = f"select l_orderkey, l_partkey, k from (select *, row_number() over (partition by l_orderkey order by l_extendedprice desc, {', '.join(LINE_ID)}) k from lineitem) where k <= 2"


def _top2(t):
    best = Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), *LINE_ID)
    return t("lineitem").withColumn("k", F.row_number().over(best).cast("bigint")).where("k <= 2").select("l_orderkey", "l_partkey", "k")


@q(TOP2)
def join_lateral_topk(t):
    return _top2(t)


@q(TOP2)
def topk_per_group(t):
    return _top2(t)


@q("with s as (select n_nationkey, sum(n_nationkey + 1) over (order by n_nationkey) hi from nation), r as (select n_nationkey, coalesce(lag(hi) over (order by n_nationkey), 0) lo, hi from s) select cast(n_nationkey as int) n_nationkey, count(*) n from (select p_partkey % 325 u from part) join r on u >= lo and u < hi group by n_nationkey")
def join_range_zipf(t):
    """Rows fall into ranges of cumulative shares; the ranges are a small dimension."""
    upto = Window.orderBy("n_nationkey")
    shares = t("nation").select("n_nationkey", F.sum(F.col("n_nationkey") + 1).over(upto).alias("hi")).withColumn("lo", F.coalesce(F.lag("hi").over(upto), F.lit(0)))
    u = t("part").select((F.col("p_partkey") % 325).alias("u"))
    return u.join(F.broadcast(shares), (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).groupBy("n_nationkey").agg(count().alias("n"))


# ---- aggregations -----------------------------------------------------------------------------------------------------


@q(f"select l_returnflag, l_linestatus, count(*) n, {money_sql('l_quantity')} qty, min(l_extendedprice) lo, max(l_extendedprice) hi, round(avg(l_quantity), 6) avg_qty from lineitem group by 1, 2")
def agg_hash_groups(t):
    return t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(count().alias("n"), money("l_quantity").alias("qty"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("avg_qty"))


@q("select n_regionkey, string_agg(n_name, ',' order by n_name) names from nation group by n_regionkey")
def agg_sorted_collect(t):
    """A region's nations: bounded by the dimension."""
    return t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"))


@q("select l_returnflag, count(distinct l_suppkey) suppliers from lineitem group by 1")
def agg_distinct_count(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"))


@q("select l_returnflag, count(distinct l_suppkey) suppliers, count(distinct l_partkey) parts, count(*) n from lineitem group by 1")
def agg_multi_distinct(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.count_distinct("l_partkey").alias("parts"), count().alias("n"))


@q("select l_returnflag, count(distinct l_partkey) parts, true close from lineitem group by 1")
def agg_approx_distinct(t):
    """The sketch beside the exact number: within three deviations of two per cent."""
    both = t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return both.select("l_returnflag", "parts", (F.abs(F.col("about") - F.col("parts")) <= 0.06 * F.col("parts")).alias("close"))


@q("select l_returnflag, quantile_cont(l_quantity, 0.5) median from lineitem group by 1")
def agg_percentile_exact(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.expr("percentile(l_quantity, 0.5)").alias("median"))


@q("select l_returnflag, count(*) n, true close from lineitem group by 1")
def agg_percentile_approx(t):
    """The share of rows up to the approximate median: a half, give or take the accuracy asked for."""
    median = t("lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", 0.5, 1000).alias("median"))
    up_to = F.avg((F.col("l_extendedprice") <= F.col("median")).cast("double"))
    joined = t("lineitem").join(F.broadcast(median), "l_returnflag").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), up_to.alias("share"))
    return joined.select("l_returnflag", "n", (F.abs(F.col("share") - 0.5) <= 0.005).alias("close"))


GROUPED = "select l_returnflag, l_linestatus, count(*) n, cast(grouping(l_returnflag) * 2 + grouping(l_linestatus) as bigint) gid from lineitem group by "


@q(GROUPED + "rollup (l_returnflag, l_linestatus)")
def agg_rollup(t):
    return t("lineitem").rollup("l_returnflag", "l_linestatus").agg(count().alias("n"), F.grouping_id().alias("gid"))


@q(GROUPED + "cube (l_returnflag, l_linestatus)")
def agg_cube(t):
    return t("lineitem").cube("l_returnflag", "l_linestatus").agg(count().alias("n"), F.grouping_id().alias("gid"))


@q(GROUPED + "grouping sets ((l_returnflag), (l_linestatus))")
def agg_grouping_sets(t):
    sets = [["l_returnflag"], ["l_linestatus"]]
    return t("lineitem").groupingSets(sets, "l_returnflag", "l_linestatus").agg(count().alias("n"), F.grouping_id().alias("gid"))


@q("select l_returnflag, count(*) filter (l_linestatus = 'F') as F, count(*) filter (l_linestatus = 'O') as O from lineitem group by 1")
def agg_pivot(t):
    return t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(count()).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("F"), F.coalesce("O", F.lit(0)).alias("O"))


@q("select l_linestatus, count(*) filter (l_quantity > 25) many, count(*) filter (l_discount = 0) full_price from lineitem group by 1")
def agg_filter_clause(t):
    return t("lineitem").groupBy("l_linestatus").agg(F.count(F.when(F.col("l_quantity") > 25, 1)).alias("many"), F.count(F.when(F.col("l_discount") == 0, 1)).alias("full_price"))


@q("select l_suppkey, count(*) n from lineitem group by 1 having count(*) > 600")
def agg_having(t):
    return t("lineitem").groupBy("l_suppkey").agg(count().alias("n")).where("n > 600")


@q("select count(*) n, max(l_partkey) top from lineitem where l_quantity < 0")
def agg_global_empty(t):
    return t("lineitem").where("l_quantity < 0").agg(count().alias("n"), F.max("l_partkey").alias("top"))


@q("select l_returnflag, round(stddev_samp(l_quantity), 4) sd, round(var_pop(l_quantity), 4) vp, round(corr(l_quantity, l_extendedprice), 4) co, round(regr_slope(l_extendedprice, l_quantity), 2) slope from lineitem group by 1")
def agg_moments(t):
    return t("lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("co"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 2).alias("slope"))


@q("select o_orderstatus, arg_min(o_orderkey, o_orderkey % 9973 * 1000000 + o_orderkey) first_key, arg_max(o_custkey, o_orderkey) last_cust from orders group by 1")
def agg_min_by_max_by(t):
    return t("orders").groupBy("o_orderstatus").agg(F.min_by("o_orderkey", F.col("o_orderkey") % 9973 * 1000000 + F.col("o_orderkey")).alias("first_key"), F.max_by("o_custkey", "o_orderkey").alias("last_cust"))


@q("select o_orderstatus, bool_and(o_totalprice > 0) every_paid, bool_or(o_totalprice > 400000) some_large from orders group by 1")
def agg_bool(t):
    return t("orders").groupBy("o_orderstatus").agg(F.bool_and(F.col("o_totalprice") > 0).alias("every_paid"), F.bool_or(F.col("o_totalprice") > 400000).alias("some_large"))


@q("select o_orderstatus, bit_xor(o_orderkey) x, bit_or(o_orderkey) o, bit_and(o_orderkey) a from orders group by 1")
def agg_bitwise(t):
    return t("orders").groupBy("o_orderstatus").agg(F.bit_xor("o_orderkey").alias("x"), F.bit_or("o_orderkey").alias("o"), F.bit_and("o_orderkey").alias("a"))


# ---- windows, sorts, sets ---------------------------------------------------------------------------------------------


@q("select o_orderkey, row_number() over w rn, rank() over v rk, dense_rank() over v dr, round(percent_rank() over v, 6) pr, ntile(4) over w nt from orders window w as (partition by o_custkey order by o_orderkey), v as (partition by o_orderstatus order by o_custkey)")
def win_ranking(t):
    w, v = Window.partitionBy("o_custkey").orderBy("o_orderkey"), Window.partitionBy("o_orderstatus").orderBy("o_custkey")
    big = lambda c: c.cast("bigint")
    return t("orders").select("o_orderkey", big(F.row_number().over(w)).alias("rn"), big(F.rank().over(v)).alias("rk"), big(F.dense_rank().over(v)).alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), big(F.ntile(4).over(w)).alias("nt"))


@q("select o_orderkey, lag(o_orderkey) over w a, lead(o_orderkey, 2) over w b, first_value(o_orderkey) over w c, last_value(o_orderkey) over x d, nth_value(o_orderkey, 2) over x e from orders window w as (partition by o_custkey order by o_orderkey), x as (partition by o_custkey order by o_orderkey rows between unbounded preceding and unbounded following)")
def win_offsets(t):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    x = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    key = "o_orderkey"
    return t("orders").select(key, F.lag(key).over(w).alias("a"), F.lead(key, 2).over(w).alias("b"), F.first(key).over(w).alias("c"), F.last(key).over(x).alias("d"), F.nth_value(key, 2).over(x).alias("e"))


@q("select event_id, event_type, count(*) over (partition by event_type order by event_id rows unbounded preceding) n from events")
def win_running_rows(t):
    """The controller's series: how many rows of each kind so far."""
    upto = Window.partitionBy("event_type").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t("events").select("event_id", "event_type", F.count(F.lit(1)).over(upto).alias("n"))


@q("select event_id, cast(sum(event_id) over (partition by user_id order by event_id rows between 2 preceding and current row) as bigint) s from events")
def win_sliding_rows(t):
    return t("events").select("event_id", F.sum("event_id").over(Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 0)).alias("s"))


@q("select o_orderkey, count(*) over (partition by o_custkey order by cast(date_diff('day', date '1970-01-01', o_orderdate) as int) range between 90 preceding and current row) n from orders")
def win_range_days(t):
    days = t("orders").withColumn("day", F.unix_date(F.to_date("o_orderdate")))
    return days.select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)).alias("n"))


@q("with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) <= interval 30 minute then 0 else 1 end fresh from events), s as (select *, sum(fresh) over (partition by user_id order by ts, event_id) session from g) select user_id, cast(session as bigint) session, count(*) n, min(event_id) first_event from s group by 1, 2")
def win_sessionize(t):
    by_time = Window.partitionBy("user_id").orderBy("ts", "event_id")
    fresh = F.when(F.col("ts") - F.expr("interval 30 minutes") <= F.lag("ts").over(by_time), 0).otherwise(1)
    return t("events").withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(by_time)).groupBy("user_id", "session").agg(count().alias("n"), F.min("event_id").alias("first_event"))


@q("select o_orderkey, o_custkey from orders order by o_custkey, o_orderkey")
def sort_total(t):
    return t("orders").select("o_orderkey", "o_custkey").orderBy("o_custkey", "o_orderkey")


@q("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def topk_global(t):
    return t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@q("select o_orderkey from orders order by o_orderkey limit 10 offset 25")
def limit_offset(t):
    return t("orders").select("o_orderkey").orderBy("o_orderkey").offset(25).limit(10)


SETS = {"set_union_all": ("union all", "unionAll"), "set_union": ("union", None), "set_intersect": ("intersect", "intersect"), "set_intersect_all": ("intersect all", "intersectAll"), "set_except": ("except", "subtract"), "set_except_all": ("except all", "exceptAll")}
for _name, (_sql, _method) in SETS.items():

    def _set(spark, sf_dir, m=_method):
        lines = table(spark, sf_dir, "lineitem")
        a, b = lines.where("l_linenumber <= 2").select("l_partkey"), lines.where("l_linenumber = 3").select("l_partkey")
        return a.union(b).distinct() if m is None else getattr(a, m)(b)

    QUERIES[_name] = _set
    ORACLES[_name] = f"select l_partkey from lineitem where l_linenumber <= 2 {_sql} select l_partkey from lineitem where l_linenumber = 3"

# ---- scalar functions -------------------------------------------------------------------------------------------------


@q("select p_partkey, lower(p_brand) lo, trim('  ' || p_type || ' ') tr, substring(p_name, 1, 4) su, split_part(p_type, ' ', 1) sp, regexp_extract(p_name, '([0-9]+)', 1) re, regexp_replace(p_brand, '[0-9]', '#', 'g') rr, concat_ws('-', p_brand, p_type) cw, length(p_name) le, instr(p_name, '1') ins, lpad(cast(p_size as varchar), 5, '0') lp, levenshtein(p_brand, 'Brand#12') ld from part")
def fn_string(t):
    big = lambda c: c.cast("bigint")
    return t("part").select("p_partkey", F.lower("p_brand").alias("lo"), F.trim(F.concat(F.lit("  "), "p_type", F.lit(" "))).alias("tr"), F.substring("p_name", 1, 4).alias("su"), F.split_part(F.col("p_type"), F.lit(" "), F.lit(1)).alias("sp"), F.regexp_extract("p_name", "([0-9]+)", 1).alias("re"), F.regexp_replace("p_brand", "[0-9]", "#").alias("rr"), F.concat_ws("-", "p_brand", "p_type").alias("cw"), big(F.length("p_name")).alias("le"), big(F.instr("p_name", "1")).alias("ins"), F.lpad(F.col("p_size").cast("string"), 5, "0").alias("lp"), big(F.levenshtein("p_brand", F.lit("Brand#12"))).alias("ld"))


@q("select o_orderkey, year(o_orderdate) y, month(o_orderdate) m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') mo, date_diff('day', timestamp '1992-01-01', o_orderdate) dd, strftime(o_orderdate + interval 10 day, '%Y-%m-%d') da, quarter(o_orderdate) qu, dayofyear(o_orderdate) doy from orders")
def fn_date(t):
    d = F.col("o_orderdate")
    big = lambda c: c.cast("bigint")
    return t("orders").select("o_orderkey", big(F.year(d)).alias("y"), big(F.month(d)).alias("m"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("mo"), big(F.datediff(d, F.lit("1992-01-01").cast("date"))).alias("dd"), F.date_format(d + F.expr("interval 10 days"), "yyyy-MM-dd").alias("da"), big(F.quarter(d)).alias("qu"), big(F.dayofyear(d)).alias("doy"))


@q("select l_orderkey, l_linenumber, l_partkey, cast(floor(l_extendedprice / 100) as bigint) fl, cast(ceil(l_extendedprice / 100) as bigint) ce, cast(l_quantity as bigint) % 7 mo, round(sqrt(l_quantity), 4) sq, round(ln(l_quantity), 4) lg, pow(l_quantity, 2) po, greatest(l_linenumber, 3) gr, least(l_linenumber, 3) le from lineitem")
def fn_math(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.floor(F.col("l_extendedprice") / 100).alias("fl"), F.ceil(F.col("l_extendedprice") / 100).alias("ce"), (F.col("l_quantity").cast("bigint") % 7).alias("mo"), F.round(F.sqrt("l_quantity"), 4).alias("sq"), F.round(F.ln("l_quantity"), 4).alias("lg"), F.pow("l_quantity", F.lit(2)).alias("po"), F.greatest("l_linenumber", F.lit(3)).alias("gr"), F.least("l_linenumber", F.lit(3)).alias("le"))


@q("select o_orderkey, (o_orderkey << 3) sl, (o_orderkey >> 2) sr, (o_orderkey & 255) an, xor(o_orderkey, 1023) xo from orders")
def fn_bits(t):
    k = F.col("o_orderkey")
    return t("orders").select("o_orderkey", F.shiftleft(k, 3).alias("sl"), F.shiftright(k, 2).alias("sr"), k.bitwiseAND(F.lit(255)).alias("an"), k.bitwiseXOR(F.lit(1023)).alias("xo"))


@q("select vec_id, cast(len(embedding) as int) n, embedding[3] third, cast(len(list_filter(embedding, lambda x: x > 0)) as int) positive, round(list_sum(list_transform(embedding[1:4], lambda x: x::double * 2)), 4) doubled from embeddings")
def fn_array(t):
    e = F.col("embedding")
    twice = F.aggregate(F.transform(F.slice(e, 1, 4), lambda x: x.cast("double") * 2), F.lit(0.0), lambda a, x: a + x)
    return t("embeddings").select("vec_id", F.size(e).alias("n"), F.element_at(e, 3).alias("third"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), F.round(twice, 4).alias("doubled"))


@q("select vec_id, cast(generate_subscripts(embedding, 1) - 1 as int) pos, unnest(embedding) v from embeddings")
def fn_explode(t):
    return t("embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v"))


@q("select o_orderkey, o_custkey as cust, case when o_custkey > 100 then 1 else 0 end as big_keys from orders")
def fn_map(t):
    m = F.create_map(F.lit("cust"), "o_custkey", F.lit("order"), F.col("o_orderkey") - F.col("o_orderkey"))
    return t("orders").select("o_orderkey", F.element_at(m, "cust").alias("cust"), F.size(F.map_keys(F.map_filter(m, lambda k, v: v > 100))).alias("big_keys"))


@q("select event_id, cast(json_extract(props, '$.k') as bigint) k, json_extract_string(props, '$.k') ks from events")
def fn_json(t):
    return t("events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.k").alias("ks"))


@q("select l_orderkey, l_linenumber, l_partkey, coalesce(nullif(l_linenumber, 7), -1) x, case when l_returnflag = 'R' then 'back' else 'kept' end y from lineitem")
def fn_conditional(t):
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.coalesce(F.nullif("l_linenumber", F.lit(7)), F.lit(-1)).alias("x"), F.when(F.col("l_returnflag") == "R", "back").otherwise("kept").alias("y"))


@q("select l_returnflag, cast(sum(cast(l_extendedprice as decimal(15,2)) * cast(1 - l_discount as decimal(15,2))) as double) net from lineitem group by 1")
def fn_decimal(t):
    net = F.col("l_extendedprice").cast("decimal(15,2)") * (1 - F.col("l_discount")).cast("decimal(15,2)")
    return t("lineitem").groupBy("l_returnflag").agg(F.sum(net).cast("double").alias("net"))


@q("select l_orderkey, l_linenumber, l_partkey from lineitem where l_linenumber > 3 or (l_linenumber = 3 and l_quantity > 40)")
def fn_struct(t):
    return t("lineitem").where(F.struct("l_linenumber", "l_quantity") > F.struct(F.lit(3), F.lit(40.0))).select("l_orderkey", "l_linenumber", "l_partkey")


@q("select count(*) n, true same from lineitem")
def fn_hash_stability(t):
    """The same sum of hashes however the rows are partitioned."""
    h = F.sum(F.xxhash64(*LINE_ID) % 1_000_003)
    once, again = t("lineitem").agg(h.alias("h"), F.count(F.lit(1)).alias("n")), t("lineitem").repartition(13, "l_partkey").agg(h.alias("g"))  # one row each
    return once.crossJoin(again).select("n", (F.col("h") == F.col("g")).alias("same"))


# ---- user-defined functions and SQL text ------------------------------------------------------------------------------

LENGTHS = "select p_partkey, length(p_name) + p_size n from part"


@q(LENGTHS)
def udf_python_scalar(t):
    f = F.udf(lambda s, k: None if s is None else len(s) + k, "bigint")
    return t("part").select("p_partkey", f("p_name", "p_size").alias("n"))


@q(LENGTHS)
def udf_pandas_scalar(t):
    @F.pandas_udf("bigint")
    def f(s: pd.Series, k: pd.Series) -> pd.Series:
        return s.str.len() + k

    return t("part").select("p_partkey", f("p_name", "p_size").alias("n"))


@q(LENGTHS)
def udf_arrow_scalar(t):
    f = F.udf(lambda s, k: None if s is None else len(s) + k, "bigint", useArrow=True)
    return t("part").select("p_partkey", f("p_name", "p_size").alias("n"))


@q("select p_brand, cast(max(p_size) - min(p_size) as bigint) spread from part group by 1")
def udaf_pandas(t):
    @F.pandas_udf("bigint")
    def spread(v: pd.Series) -> int:
        return int(v.max() - v.min())

    return t("part").groupBy("p_brand").agg(spread("p_size").alias("spread"))


@q("select o_orderkey, cast(((((o_orderkey % 2147483648) * 1103515245 + 42) % 4294967296) >> 30) * 2 + k as int) cell from orders, (select unnest(range(2)) k)")
def udtf_route_cells(t):
    """The router as a table function; the built-in way is ``operators.grid_join.route``."""
    from gridjoin.functions.tickets import with_ticket

    @F.udtf(returnType="cell int")
    class Cells:
        def eval(self, ticket: int, n: int, m: int):
            row = ticket >> (32 - (n.bit_length() - 1))
            for k in range(m):
                yield (row * m + k,)

    orders = with_ticket(t("orders").select("o_orderkey"), ["o_orderkey"], mix="weyl")
    return orders.lateralJoin(Cells(F.col("ticket").outer(), F.lit(4), F.lit(2))).select("o_orderkey", "cell")


@q("select p_partkey from part where p_size > 25")
def map_in_arrow_filter(t):
    import pyarrow.compute as pc

    def keep(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pc.greater(b.column("p_size"), 25)).select(["p_partkey"])

    return t("part").select("p_partkey", "p_size").mapInArrow(keep, "p_partkey bigint")


@q("select p_brand, count(*) n, max(p_partkey) top from part group by 1")
def apply_in_pandas_groups(t):
    def one(df: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"p_brand": [df["p_brand"].iloc[0]], "n": [len(df)], "top": [df["p_partkey"].max()]})

    return t("part").select("p_brand", "p_partkey").groupBy("p_brand").applyInPandas(one, "p_brand string, n bigint, top bigint")


@q("with a as (select p_size s, count(*) x from part where p_partkey % 2 = 0 group by 1), b as (select p_size s, count(*) y from part where p_partkey % 2 = 1 group by 1) select cast(a.s as int) s, x * y pairs from a join b on a.s = b.s")
def cogroup_local_join(t):
    """Pairs of a cell counted from both sides at once, as a joiner would."""

    def both(key, a: pa.Table, b: pa.Table) -> pa.Table:
        n = a.num_rows * b.num_rows
        return pa.table({"s": pa.array([key[0].as_py()] if n else [], pa.int32()), "pairs": pa.array([n] if n else [], pa.int64())})

    even, odd = t("part").where("p_partkey % 2 = 0").select("p_size", "p_partkey"), t("part").where("p_partkey % 2 = 1").select("p_size", "p_partkey")
    return even.groupBy("p_size").cogroup(odd.groupBy("p_size")).applyInArrow(both, "s int, pairs bigint")


def _sql(name: str, text: str, oracle: str | None = None, **args):
    def run(spark, sf_dir):
        for n in ("orders", "lineitem", "customer"):
            table(spark, sf_dir, n).createOrReplaceTempView(f"gj_{n}")
        return spark.sql(text, args=args) if args else spark.sql(text)

    QUERIES[name] = run
    ORACLES[name] = oracle or text.replace("gj_", "")


_sql("sql_cte_view", "with big as (select o_custkey, count(*) n from gj_orders group by o_custkey) select n, count(*) customers from big group by n")
_sql("sql_correlated_exists", "select c_custkey from gj_customer c where exists (select 1 from gj_orders o where o.o_custkey = c.c_custkey and o.o_orderstatus = 'F')")
_sql("sql_scalar_subquery", "select o_orderkey from gj_orders where o_orderkey > (select avg(o_orderkey) from gj_orders)")
_sql("sql_parameterised", "select o_orderkey from gj_orders where o_orderstatus = :status and o_custkey < :top", "select o_orderkey from orders where o_orderstatus = 'O' and o_custkey < 100", status="O", top=100)
