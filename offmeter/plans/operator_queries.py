"""A query for each surrounding operator, with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from offmeter.functions import geo, udf
from offmeter.operators import metering
from offmeter.operators import relational as R
from offmeter.plans.method_queries import ORACLES, QUERIES, _c1, _standin, query
from offmeter.plans.oracle import build, out
from offmeter.operators import construct
from offmeter.sources import carriers
from offmeter.sources.tables import cut, read_table, round_trip, scratch, write_trace
from offmeter.streaming import online

events = lambda s, d: read_table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
tab = lambda n: (lambda s, d: read_table(s, d, n))
customer, orders, lineitem, nation, region = (tab(n) for n in ("customer", "orders", "lineitem", "nation", "region"))
EV = "event_id i, ts t, user_id i, event_type s, value d"
ev_cols = ("event_id", "ts", "user_id", "event_type", "value")

# Sources and sinks.
query("scan_parquet", out(EV, "events", "where value > 50"))(lambda s, d: events(s, d).where("value > 50").select(*ev_cols))
for _fmt in ("parquet", "orc", "csv", "json", "text"):
    query(f"scan_{_fmt}_round_trip", out(EV, "events"))(lambda s, d, f=_fmt: round_trip(events(s, d).select(*ev_cols), f))
query("sink_partitioned", "select strftime(t, '%Y-%m-%d') as day, cast(taxi_id % 16 as bigint) as bucket, count(*) as n from c1_trace group by 1, 2")(lambda s, d: write_trace(carriers.interval_trace(s, d), scratch(s, "trace")).groupBy("day", "bucket").agg(F.count("*").alias("n")))

# Selection.
query("select_prune", "select event_id, user_id from events")(lambda s, d: R.project(events(s, d), "event_id", "user_id"))
query("filter_conj", out(EV, "events", "where (value between 10 and 40 or event_type in ('click', 'view')) and not user_id = 3"))(lambda s, d: events(s, d).where((F.col("value").between(10, 40) | F.col("event_type").isin("click", "view")) & ~(F.col("user_id") == 3)).select(*ev_cols))
query("filter_in_like_null", "select o_orderkey, o_orderpriority from orders where o_orderpriority like '%-H%' or regexp_matches(o_orderpriority, '^[12]') and o_orderstatus is not null and o_orderstatus is not distinct from 'F'")(lambda s, d: orders(s, d).where(F.col("o_orderpriority").like("%-H%") | (F.col("o_orderpriority").rlike("^[12]") & F.col("o_orderstatus").isNotNull() & F.col("o_orderstatus").eqNullSafe("F"))).select("o_orderkey", "o_orderpriority"))
query("case_when_class", "select cls, count(*) as n from c2_drives group by cls")(lambda s, d: carriers.drives(s, d).groupBy("cls").agg(F.count("*").alias("n")))

# Joins.
_EC = "select cast(c_nationkey as bigint) as c_nationkey, count(*) as n, round(sum(value), 4) as total from events join customer on user_id = c_custkey group by c_nationkey"
for _s in ("hash", "merge", "broadcast"):
    query(f"join_inner_{_s}", _EC)(lambda s, d, k=_s: R.join(events(s, d), customer(s, d), F.col("user_id") == F.col("c_custkey"), "inner", k).groupBy("c_nationkey").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")))
_some = lambda s, d: events(s, d).where("event_type = 'signup' and value > 60")
for _h in ("left", "right", "full"):
    query(f"join_{_h}", f"select c_custkey, event_id from customer c {_h} join (select * from events where event_type = 'signup' and value > 60) e on user_id = c_custkey")(lambda s, d, h=_h: customer(s, d).join(_some(s, d), F.col("user_id") == F.col("c_custkey"), h).select("c_custkey", "event_id"))
query("join_cross", "select n_name, r_name from nation cross join region")(lambda s, d: nation(s, d).crossJoin(F.broadcast(region(s, d))).select("n_name", "r_name"))
for _n in ("semi_metered", "anti_unmetered"):
    query(f"join_{_n}", f"select taxi_id, rec_id from c1_trace r where {'not ' * _n.startswith('anti')}exists (select 1 from c1_meter m where m.taxi_id = r.taxi_id and r.t between m.st and m.et)")(lambda s, d, n=_n: (metering.metered_exists if n.startswith("semi") else metering.unmetered_exists)(*_c1(s, d)).select("taxi_id", "rec_id"))
query("join_range_period", "select r.taxi_id, rec_id, period from c1_trace r join c1_merged m on r.taxi_id = m.taxi_id and r.t between m.st and m.et")(lambda s, d: metering.locate_period_range(*_c1(s, d)).where("metered").select("taxi_id", "rec_id", "period"))
_near = lambda s, d: carriers.grid_nodes(s).where("node_id in (0, 99, 45)").select(F.col("node_id").alias("terminal"), F.col("lat").alias("t_lat"), F.col("lon").alias("t_lon"))
query("join_theta_nl", "select terminal, count(*) as n from c1_trace join (select node_id as terminal, lat as t_lat, lon as t_lon from nodes where node_id in (0, 99, 45)) on abs(lat - t_lat) + abs(lon - t_lon) < 0.0075 group by terminal")(lambda s, d: carriers.interval_trace(s, d).join(F.broadcast(_near(s, d)), F.abs(F.col("lat") - F.col("t_lat")) + F.abs(F.col("lon") - F.col("t_lon")) < 0.0075).groupBy("terminal").agg(F.count("*").alias("n")))
query("join_asof_meter", "select r.taxi_id, rec_id, meter_id from c1_trace r asof left join c1_meter m on r.taxi_id = m.taxi_id and r.t >= m.st")(lambda s, d: (lambda t, m: R.join_asof(t, m, "taxi_id", "t", "st", "meter_id", "rec_id").select("taxi_id", "rec_id", "meter_id"))(*_c1(s, d)))
query("join_interval_overlap", "select a.taxi_id, a.period, meter_id from c1_merged a join c1_meter b on a.taxi_id = b.taxi_id and a.st <= b.et and b.st <= a.et")(lambda s, d: (lambda m: R.join_overlap(metering.merge_meter_intervals(m).withColumnsRenamed({"st": "a_st", "et": "a_et"}), m, ["taxi_id"], ("a_st", "a_et"), ("st", "et")).select("taxi_id", "period", "meter_id"))(carriers.interval_meter(s, d)))


def _lateral(spark, sf_dir):
    t, m = read_table(spark, sf_dir, "customer").select("c_custkey"), carriers.interval_meter(spark, sf_dir)
    last = m.where(F.col("taxi_id") == F.col("c_custkey").outer()).orderBy(F.desc("st"), F.desc("meter_id")).limit(3).select("meter_id")
    return t.lateralJoin(last)


query("join_lateral_topk", "select c_custkey, meter_id from (select taxi_id as c_custkey, meter_id, row_number() over (partition by taxi_id order by st desc, meter_id desc) as r from c1_meter) where r <= 3")(_lateral)

# Aggregates.
query("agg_basic", "select event_type, count(*) as n, round(sum(value), 4) as total, round(avg(value), 6) as mean, round(min(value), 6) as low, round(max(value), 6) as high from events group by event_type")(lambda s, d: events(s, d).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.avg("value").alias("mean"), F.min("value").alias("low"), F.max("value").alias("high")))
query("agg_stats", "select l_returnflag, round(stddev_samp(l_quantity), 6) as sd, round(var_pop(l_extendedprice), 1) as var, round(corr(l_quantity, l_extendedprice), 6) as corr, round(quantile_cont(l_quantity, 0.5), 6) as median from lineitem group by l_returnflag")(lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(F.stddev_samp("l_quantity").alias("sd"), F.round(F.var_pop("l_extendedprice"), 1).alias("var"), F.corr("l_quantity", "l_extendedprice").alias("corr"), F.percentile("l_quantity", 0.5).alias("median")))
query("agg_distinct", "select event_type, count(distinct user_id) as users from events group by event_type")(lambda s, d: events(s, d).groupBy("event_type").agg(F.countDistinct("user_id").alias("users")))
query("agg_approx")(lambda s, d: events(s, d).agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D)").alias("kll_median")))
query("agg_conditional", "select user_id, count_if(event_type = 'click') as clicks, round(coalesce(sum(value) filter (where value > 50), 0), 4) as high, cast(bool_and(value >= 0) as bigint) as every_ok, cast(bool_or(event_type = 'error') as bigint) as any_error from events group by user_id")(lambda s, d: events(s, d).groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.round(F.coalesce(F.sum(F.when(F.col("value") > 50, F.col("value"))), F.lit(0.0)), 4).alias("high"), F.bool_and(F.col("value") >= 0).alias("every_ok"), F.bool_or(F.col("event_type") == "error").alias("any_error")))
query("agg_argminmax", "select user_id, arg_max(event_id, ts) as last_event, arg_min(event_id, ts) as first_event from events group by user_id")(lambda s, d: events(s, d).groupBy("user_id").agg(F.max_by("event_id", "ts").alias("last_event"), F.min_by("event_id", "ts").alias("first_event")))
query("agg_collect", "select user_id, array_to_string(list_sort(list(distinct event_type)), ',') as kinds, count(*) as n from events group by user_id")(lambda s, d: events(s, d).groupBy("user_id").agg(F.concat_ws(",", F.array_sort(F.collect_set("event_type"))).alias("kinds"), F.size(F.collect_list("event_id")).alias("n")))
query("agg_sort_based", "select l_returnflag, min(l_linestatus) as low, max(cast(l_shipdate as date)::varchar) as latest from lineitem group by l_returnflag")(lambda s, d: lineitem(s, d).groupBy("l_returnflag").agg(F.min("l_linestatus").alias("low"), F.max(F.date_format("l_shipdate", "yyyy-MM-dd")).alias("latest")))


def _ride_places(spark, sf_dir):
    r = construct.construct_rides(_standin(spark, sf_dir))
    return r.join(customer(spark, sf_dir), F.col("taxi_id") == F.col("c_custkey")).join(F.broadcast(nation(spark, sf_dir)), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region(spark, sf_dir)), F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name", F.hour("t_from").alias("hour"), "n_units")


_PLACES = "(select r_name, n_name, hour(t_from) as hour, n_units from rides join customer on taxi_id = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey)"
_GSUM = lambda: (F.count("*").alias("n"), F.sum("n_units").alias("units"), F.grouping_id().alias("gid"))
for _g, _sql in {"rollup": "rollup (r_name, n_name, hour)", "cube": "cube (r_name, n_name, hour)", "sets": "grouping sets ((r_name, n_name), (hour), ())"}.items():
    query(f"agg_{'grouping_sets' if _g == 'sets' else _g}", f"select r_name, n_name, cast(hour as bigint) as hour, count(*) as n, cast(sum(n_units) as bigint) as units, cast(grouping(r_name, n_name, hour) as bigint) as gid from {_PLACES} group by {_sql}")(lambda s, d, g=_g: R.grouped(_ride_places(s, d), g, ["r_name", "n_name", "hour"], *_GSUM(), sets=[["r_name", "n_name"], ["hour"], []]))
query("pivot_ppv", "select slot // 12 as quarter, count(*) filter (where label = 1) as occupied, count(*) filter (where label = 0) as vacant from labelled group by 1")(lambda s, d: _standin(s, d).groupBy(F.floor(F.col("slot") / 12).alias("quarter")).pivot("label", [1, 0]).agg(F.count("unit_seq")).withColumnsRenamed({"1": "occupied", "0": "vacant"}).na.fill(0))
query("unpivot_features", "select taxi_id, traj_no, unit_seq, name, round(value, 6) as value from (unpivot (select taxi_id, traj_no, unit_seq, speed, arc_chord, curvature from feats) on speed, arc_chord, curvature into name name value value)")(lambda s, d: _standin(s, d).unpivot(["taxi_id", "traj_no", "unit_seq"], ["speed", "arc_chord", "curvature"], "name", "value").where("value is not null"))
query("having_busy", "select user_id, count(*) as n from events group by user_id having count(*) > 66")(lambda s, d: events(s, d).groupBy("user_id").agg(F.count("*").alias("n")).where("n > 66"))

# Windows.
_w = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_v = lambda: Window.partitionBy("user_id").orderBy("value", "event_id")
query("win_rank", "select event_id, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd, ntile(4) over w as nt from events window w as (partition by user_id order by value, event_id)")(lambda s, d: events(s, d).select("event_id", F.row_number().over(_v()).alias("rn"), F.rank().over(_v()).alias("rk"), F.dense_rank().over(_v()).alias("dr"), F.percent_rank().over(_v()).alias("pr"), F.cume_dist().over(_v()).alias("cd"), F.ntile(4).over(_v()).alias("nt")))
query("win_lag_lead", "select event_id, lag(event_type) over w as before, lead(event_type, 2) over w as after2 from events window w as (partition by user_id order by ts, event_id)")(lambda s, d: events(s, d).select("event_id", F.lag("event_type").over(_w()).alias("before"), F.lead("event_type", 2).over(_w()).alias("after2")))
query("win_first_last_nulls", "select event_id, last_value(case when event_type = 'purchase' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows unbounded preceding) as last_purchase from events")(lambda s, d: events(s, d).select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(_w().rowsBetween(Window.unboundedPreceding, 0)).alias("last_purchase")))
query("win_rows_frame", "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 4 preceding and current row), 6) as mean5 from events")(lambda s, d: events(s, d).select("event_id", F.avg("value").over(_w().rowsBetween(-4, 0)).alias("mean5")))
_r = lambda: Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
query("win_range_frame", "select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 86400000000 preceding and current row) as last_day from events")(lambda s, d: events(s, d).withColumn("us", F.unix_micros("ts")).select("event_id", F.count("*").over(_r()).alias("last_day")))
query("win_running_islands", "select user_id, count(*) as runs, cast(max(n) as bigint) as longest from (select user_id, island, count(*) as n from (select *, sum((event_type not in ('purchase', 'signup'))::int) over (partition by user_id order by ts, event_id rows unbounded preceding) as island from events) where event_type in ('purchase', 'signup') group by all) group by user_id")(lambda s, d: events(s, d).withColumn("hot", F.col("event_type").isin("purchase", "signup")).withColumn("island", F.sum((~F.col("hot")).cast("long")).over(_w().rowsBetween(Window.unboundedPreceding, 0))).where("hot").groupBy("user_id", "island").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("runs"), F.max("n").alias("longest")))

# Order, limits, sets.
query("sort_total", "select event_id, row_number() over (order by value desc, event_id) as pos from events")(lambda s, d: _positions(events(s, d)))
query("topk_global", "select user_id, count(*) as n from events group by user_id order by n desc, user_id limit 10")(lambda s, d: R.topk(events(s, d).groupBy("user_id").agg(F.count("*").alias("n")), [F.desc("n"), F.col("user_id")], 10))
query("limit_offset", "select user_id, count(*) as n from events group by user_id order by n desc, user_id limit 5 offset 5")(lambda s, d: events(s, d).groupBy("user_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "user_id").offset(5).limit(5))
query("topk_per_group", "select user_id, event_id, r as rank from (select *, row_number() over (partition by user_id order by value desc, event_id) as r from events) where r <= 3")(lambda s, d: R.topk_per_group(events(s, d), ["user_id"], [F.desc("value"), F.col("event_id")], 3).select("user_id", "event_id", "rank"))


def _positions(df):
    """Global positions without one big task: range partitions, counts of partitions, offsets."""
    ordered = df.select("event_id", "value").repartitionByRange(F.desc("value"), F.col("event_id")).sortWithinPartitions(F.desc("value"), "event_id").withColumn("part", F.spark_partition_id())
    held = cut(ordered.withColumn("own", F.row_number().over(Window.partitionBy("part").orderBy(F.desc("value"), "event_id"))))
    before = Window.partitionBy(F.lit(0)).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    ahead = held.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    return held.join(F.broadcast(ahead), "part").select("event_id", (F.col("ahead") + F.col("own")).alias("pos"))


_a = lambda s, d: events(s, d).where("event_type = 'signup'").select("user_id")
_b = lambda s, d: events(s, d).where("event_type = 'error'").select("user_id")
for _n, _sql, _f in (("union", "union all", lambda a, b: a.union(b)), ("union_distinct", "union", lambda a, b: a.union(b).distinct()), ("intersect", "intersect", lambda a, b: a.intersect(b)), ("except", "except", lambda a, b: a.subtract(b)), ("intersect_all", "intersect all", lambda a, b: a.intersectAll(b)), ("except_all", "except all", lambda a, b: a.exceptAll(b))):
    query(f"set_{_n}", f"select user_id from events where event_type = 'signup' {_sql} select user_id from events where event_type = 'error'")(lambda s, d, f=_f: f(_a(s, d), _b(s, d)))

# Subqueries, recursion, samples.


def _sql(text, *names):
    def run(spark, sf_dir):
        return spark.sql(text, **{n: read_table(spark, sf_dir, n) for n in names})

    return run


query("subquery_scalar", "select user_id, round(avg(value), 6) as mean from events group by user_id having avg(value) > (select avg(value) from events)")(_sql("select user_id, avg(value) as mean from {events} group by user_id having avg(value) > (select avg(value) from {events})", "events"))
query("subquery_in", "select c_custkey from customer where c_custkey in (select user_id from events where value > 150)")(_sql("select c_custkey from {customer} where c_custkey in (select user_id from {events} where value > 150)", "customer", "events"))
query("subquery_exists", "select c_custkey from customer c where not exists (select 1 from events e where e.user_id = c.c_custkey)")(_sql("select c_custkey from {customer} c where not exists (select 1 from {events} e where e.user_id = c.c_custkey)", "customer", "events"))
query("subquery_correlated", "select event_id from events e where value > (select 3 * avg(value) from events x where x.user_id = e.user_id)")(_sql("select event_id from {events} e where value > (select 3 * avg(value) from {events} x where x.user_id = e.user_id)", "events"))


def _reach(spark, sf_dir):
    return spark.sql("with recursive r(node, hops) as (select 0L, 0 union all select e.dst, hops + 1 from r join {edges} e on r.node = e.src where hops < 4) select node, min(hops) as hops from r group by node", edges=carriers.grid_network(spark).select("src", "dst"))


QUERIES["cte_recursive_reach"] = lambda s, d: _reach(s, d).select("node", F.col("hops").cast("long").alias("hops"))
_edges = build("select * from edges").rsplit("\n", 1)[0].replace("with ", "with recursive ", 1)
ORACLES["cte_recursive_reach"] = _edges + ", r(node, hops) as (select 0::bigint, 0 union all select e.dst, hops + 1 from r join edges e on r.node = e.src where hops < 4) select node, cast(min(hops) as bigint) as hops from r group by node"
query("sample_hash", "select doc_id from documents where (doc_id * 7919 + 104729) % 100 < 20")(lambda s, d: R.sample_by_arithmetic(read_table(s, d, "documents", ["doc_id"]), "doc_id", 20))
query("sample_by_label")(lambda s, d: R.sample_by_label(read_table(s, d, "labels"), "toxic", {0: 0.1, 1: 1.0}).groupBy("toxic").agg(F.count("*").alias("n")))

# Functions.
query("fn_time", "select event_id, cast(hour(ts) as bigint) as h, epoch_us(ts) // 1000000 % 86400 // 1800 as slot, epoch_us(date_trunc('hour', ts)) as hour_start, date_diff('day', timestamp '2024-01-01', ts::date) as day from events")(lambda s, d: events(s, d).select("event_id", F.hour("ts").alias("h"), F.floor(F.floor(F.unix_micros("ts") / 1000000) % 86400 / 1800).alias("slot"), F.date_trunc("hour", "ts").alias("hour_start"), F.datediff("ts", F.lit("2024-01-01").cast("date")).alias("day")))
query("fn_interval", "select o_orderkey, epoch_us(o_orderdate::timestamp + interval 45 days) as due, epoch_us(o_orderdate::timestamp - interval 3 hours) as before from orders")(lambda s, d: orders(s, d).select("o_orderkey", (F.col("o_orderdate").cast("timestamp") + F.expr("interval 45 days")).alias("due"), (F.col("o_orderdate").cast("timestamp") - F.expr("interval 3 hours")).alias("before")))
query("fn_math", "select event_id, round(exp(-value / 100), 6) as e, round(ln(1 + value), 6) as l, cast(floor(value) as bigint) as f, event_id % 7 as m, round(greatest(value, 10), 6) as g, round(least(value, 10), 6) as x from events")(lambda s, d: events(s, d).select("event_id", F.exp(-F.col("value") / 100).alias("e"), F.log(1 + F.col("value")).alias("l"), F.floor("value").alias("f"), F.pmod("event_id", F.lit(7)).alias("m"), F.greatest("value", F.lit(10.0)).alias("g"), F.least("value", F.lit(10.0)).alias("x")))
_KM = "12742.0176 * asin(least(1.0, sqrt(pow(sin(radians(b_lat - a_lat) / 2), 2) + cos(radians(a_lat)) * cos(radians(b_lat)) * pow(sin(radians(b_lon - a_lon) / 2), 2))))"
query("fn_geo", f"select edge_id, round({_KM}, 6) as km, round(case when b < 0 then b + 360 else b end, 6) as bearing from (select *, degrees(atan2((b_lon - a_lon) * cos(radians((a_lat + b_lat) / 2)), b_lat - a_lat)) as b from edges)")(lambda s, d: carriers.grid_network(s).select("edge_id", geo.great_circle_km("a_lat", "a_lon", "b_lat", "b_lon").alias("km"), geo.bearing_deg("a_lat", "a_lon", "b_lat", "b_lon").alias("bearing")))


def _sql_functions(spark, sf_dir):
    geo.register_sql_functions(spark)
    return carriers.grid_network(spark).select("edge_id", F.expr("great_circle_km(a_lat, a_lon, b_lat, b_lon)").alias("km"), F.expr("time_slot(edge_id * 1000000, 0L, 1800)").alias("slot"), F.expr("confidence(0.3D, 0.1D, 0.5D)").alias("c"))


query("fn_sql_registered", f"select edge_id, round({_KM}, 6) as km, edge_id % 86400 // 1800 as slot, 0.6::double as c from edges")(_sql_functions)
query("fn_string", "select c_custkey, substr(c_name, 1, 5) as head, string_split(c_name, '#')[1] as word, regexp_extract(c_name, '(\\d+)', 1) as digits, regexp_replace(c_name, '0+', '0') as short, concat_ws('-', c_mktsegment, c_custkey) as both, lpad(cast(c_custkey as varchar), 8, '0') as padded, trim(lower(c_mktsegment)) as low, levenshtein(c_mktsegment, 'BUILDING') as dist, length(c_name) as n from customer")(
    lambda s, d: customer(s, d).select("c_custkey", F.substring("c_name", 1, 5).alias("head"), F.split("c_name", "#")[0].alias("word"), F.regexp_extract("c_name", r"(\d+)", 1).alias("digits"), F.expr("regexp_replace(c_name, '0+', '0')").alias("short"), F.concat_ws("-", "c_mktsegment", F.col("c_custkey").cast("string")).alias("both"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("padded"), F.trim(F.lower("c_mktsegment")).alias("low"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).alias("dist"), F.length("c_name").alias("n"))
)
ORACLES["fn_string"] = ORACLES["fn_string"].replace("regexp_replace(c_name, '0+', '0')", "regexp_replace(c_name, '0+', '0', 'g')")
query("fn_string_documents", "select doc_id, length(text) as n, len(string_split(text, ' ')) as blanks, upper(substr(lang, 1, 1)) as initial from documents")(lambda s, d: read_table(s, d, "documents").select("doc_id", F.length("text").alias("n"), F.size(F.split("text", " ")).alias("blanks"), F.upper(F.substring("lang", 1, 1)).alias("initial")))
query("fn_string_pages", "select page_id, position('<article' in html) > 0 as found, string_split(url, '/')[3] as host from pages".replace("position('<article' in html) > 0", "cast(position('<article' in html) > 0 as bigint)"))(lambda s, d: read_table(s, d, "pages").select("page_id", (F.instr("html", "<article") > 0).alias("found"), F.split("url", "/")[2].alias("host")))
query("fn_string_benchmark", "select item_id, len(string_split(text, ' ')) as words from benchmark")(lambda s, d: read_table(s, d, "benchmark").select("item_id", F.size(F.split("text", " ")).alias("words")))
query("fn_conversations", "select conv_id, count(*) as turns, arg_max(role, turn) as last_role, cast(sum(length(text)) as bigint) as chars from conversations group by conv_id")(lambda s, d: read_table(s, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.max_by("role", "turn").alias("last_role"), F.sum(F.length("text")).alias("chars")))
query("fn_array", "select vec_id, round(embedding[1]::double, 6) as first, len(embedding) as n, round(list_max(embedding)::double, 6) as high, round(embedding[3]::double + embedding[4]::double, 6) as two from embeddings")(lambda s, d: read_table(s, d, "embeddings").select("vec_id", F.col("embedding")[0].cast("double").alias("first"), F.size("embedding").alias("n"), F.array_max("embedding").cast("double").alias("high"), F.aggregate(F.slice("embedding", 3, 2), F.lit(0.0), lambda a, x: a + x.cast("double")).alias("two")))
query("fn_higher_order", "select vec_id, len(list_filter(embedding, lambda x: x > 0)) as positive, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm2, cast(len(list_filter(embedding, lambda x: x > 0.3)) > 0 as bigint) as large from embeddings")(lambda s, d: read_table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("norm2"), F.exists("embedding", lambda x: x > 0.3).alias("large")))
query("fn_map", "select user_id, kind, n from (select user_id, event_type as kind, count(*) as n from events group by all) where n > 8")(lambda s, d: events(s, d).groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.explode(F.map_filter("m", lambda k, v: v > 8)).alias("kind", "n")))
query("fn_explode", "select edge_id, cast(pos - 1 as bigint) as pos, part from (select edge_id, unnest([src, dst]) as part, unnest([1, 2]) as pos from edges)")(lambda s, d: carriers.grid_network(s).select("edge_id", F.posexplode(F.array("src", "dst")).alias("pos", "part")))
query("fn_json_struct", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k, cast(json_extract_string(props, '$.k') as bigint) as k2, 'event ' || event_id as label from events")(lambda s, d: events(s, d).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2"), F.concat(F.lit("event "), F.get_json_object(F.to_json(F.struct("event_id")), "$.event_id")).alias("label")))
query("fn_null", "select event_id, nullif(event_type, 'view') as kind, coalesce(nullif(event_type, 'view'), 'none') as kind2, round(value / nullif(user_id % 3, 0), 6) as ratio from events")(lambda s, d: events(s, d).select("event_id", F.nullif("event_type", F.lit("view")).alias("kind"), F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("none")).alias("kind2"), F.try_divide("value", F.col("user_id") % 3).alias("ratio")))
query("fn_decimal", "select o_orderstatus, cast(sum(cast(o_totalprice as decimal(12, 2))) as varchar) as total from orders group by o_orderstatus")(lambda s, d: orders(s, d).groupBy("o_orderstatus").agg(F.sum(F.col("o_totalprice").cast("decimal(12,2)")).cast("string").alias("total")))
query("udf_pandas", f"select edge_id, round({_KM}, 6) as km from edges")(lambda s, d: carriers.grid_network(s).select("edge_id", udf.great_circle_arrow("a_lat", "a_lon", "b_lat", "b_lon").alias("km")))
query("udf_weighted_ccdf", "select event_type, round(sum(value) filter (where value >= 50.0) / sum(value), 6) as share from events group by event_type")(lambda s, d: events(s, d).groupBy("event_type").agg(udf.weighted_ccdf("value", "value", F.lit(50.0)).alias("share")))


def _udtf(spark, sf_dir):
    udf.register(spark)
    d = carriers.drives(spark, sf_dir).select("event_id", F.unix_micros("ts").alias("us"), "sec", "steps")
    return spark.sql("select event_id, s, at_us from {d}, lateral expand_drive(us, sec, steps)", d=d)


query("udtf_drive", "select event_id, s, epoch_us(ts) + s * sec * 1000000 as at_us from (select *, unnest(range(0, steps + 1)) as s from c2_drives)")(_udtf)


def _path_udtf(spark, sf_dir):
    udf.register(spark)
    nodes = carriers.drives(spark, sf_dir).select("event_id", F.concat_ws(">", F.col("k").cast("string"), F.col("via").cast("string"), F.col("dst").cast("string")).alias("path"))
    return spark.sql("select event_id, pos, edge from {d}, lateral explode_path(path)", d=nodes)


query("udtf_explode_path", "select event_id, cast(pos - 1 as bigint) as pos, edge from (select event_id, unnest([k, via, dst]) as edge, unnest([1, 2, 3]) as pos from c2_drives)")(_path_udtf)
query("dq_duplicates", "select l_orderkey, cast(l_linenumber as bigint) as l_linenumber, count(*) as n from lineitem group by all having count(*) > 1")(lambda s, d: R.duplicate_keys(lineitem(s, d), "l_orderkey", "l_linenumber"))
query("dq_profile", " union all ".join(f"select (select count(*) from events) as rows, '{c}' as \"column\", count(*) - count({c}) as nulls, round(min({c})::double, 6) as low, round(max({c})::double, 6) as high from events" for c in ("event_id", "user_id", "value")))(lambda s, d: R.profile(events(s, d), ["event_id", "user_id", "value"]))

# Streams replayed, held against the batch form.
_on = lambda s, d: online.event_stream(s, d)
query("stream_dedup", "select event_id, user_id as taxi_id from events")(lambda s, d: online.replay(online.deduplicated(_on(s, d)).select("event_id", "taxi_id")))
query("stream_windows", "select epoch_us(time_bucket(interval 6 hours, ts)) as t_from, epoch_us(time_bucket(interval 6 hours, ts)) + 21600000000 as t_to, count(*) as n, count_if(event_type in ('purchase', 'signup')) as occupied from events group by 1, 2")(lambda s, d: online.replay(online.slot_counts(_on(s, d)), "complete"))
query("stream_sliding", "select epoch_us(b) - k * 7200000000 as t_from, epoch_us(b) - k * 7200000000 + 21600000000 as t_to, count(*) as n, count_if(event_type in ('purchase', 'signup')) as occupied from (select *, time_bucket(interval 2 hours, ts) as b from events), range(3) r(k) group by 1, 2")(lambda s, d: online.replay(online.slot_counts(_on(s, d), "6 hours", "2 hours"), "complete"))
_SESS = "select user_id as taxi_id, epoch_us(min(ts)) as t_from, epoch_us(max(ts)) + 14400000000 as t_to, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding) as sid from (select *, case when epoch_us(ts) - epoch_us(lag(ts) over (partition by user_id order by ts, event_id)) < 14400000000 then 0 else 1 end as fresh from events)) group by user_id, sid"
query("stream_sessions", _SESS)(lambda s, d: online.replay(online.sessions(_on(s, d)), "complete"))
query("batch_sessions", _SESS)(lambda s, d: online.sessions(events(s, d).select(F.col("user_id").alias("taxi_id"), F.col("ts").alias("t"))))
query("stream_meter", "select r.taxi_id, r.rec_id as event_id, cast(exists (select 1 from (select user_id as taxi_id, ts as st, ts + to_microseconds(cast(round(value * 600000000.0) as bigint)) as et from events where event_type = 'purchase') m where m.taxi_id = r.taxi_id and r.t between m.st and m.et) as bigint) as metered from (select user_id as taxi_id, event_id as rec_id, ts as t from events) r")(lambda s, d: (lambda e: online.replay(online.metered_online(e, online.meter_stream(e))))(online.closed(_on(s, d), d)))
query("stream_score", "select event_id, user_id as taxi_id, round(1 / (1 + exp(-((0.01 * (epoch_us(ts) // 1000000 % 86400 // 1800)) * value - 1.0))), 6) as likelihood from events")(lambda s, d: online.replay(online.scored_online(_on(s, d), s.range(48).select(F.col("id").alias("slot"), (F.col("id") * 0.01).alias("weight"), F.lit(1.0).alias("one"), F.lit(-1.0).alias("bias")))))
query("stream_fragments", "select user_id as taxi_id, (rn - 1) // 4 as piece, epoch_us(min(ts)) as t_from, epoch_us(max(ts)) as t_to, count(*) as n from (select *, row_number() over (partition by user_id order by ts, event_id) as rn from events) group by 1, 2 having count(*) = 4")(lambda s, d: online.replay(online.fragments_online(_on(s, d))))

