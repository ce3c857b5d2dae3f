"""A query for each method, variant, measure and experiment, with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from offmeter.functions.geo import emission, great_circle_km
from offmeter.model import Config
from offmeter.operators import balance, construct, costs, features, fragment, integrate, labels, mapmatch, metering, metrics, sgd
from offmeter.operators.fragment import UNIT
from offmeter.plans import experiments
from offmeter.plans.oracle import CHORD, VITERBI, build, extended, hidden_steps, out, recalls, rides
from offmeter.sources import carriers, network
from offmeter.sources.tables import cut, scratch
from offmeter.streaming import online

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def rounded(c: Column) -> Column:
    """Six places, halves away from zero, by binary arithmetic: what SQL engines on doubles do."""
    y = c * 1e6
    return F.signum(y) * F.floor(F.abs(y) + 0.5) / 1e6 + F.lit(0.0)


def plain(df: DataFrame) -> DataFrame:
    """Comparable columns: micros for times, 0 or 1 for booleans, long for integers, six places for doubles."""
    kinds = {T.TimestampType: lambda c: F.unix_micros(c), T.BooleanType: lambda c: c.cast("long"), T.IntegerType: lambda c: c.cast("long"), T.ShortType: lambda c: c.cast("long"), T.DoubleType: rounded, T.FloatType: lambda c: rounded(c.cast("double"))}
    return df.select(*[kinds.get(type(f.dataType), lambda c: c)(F.col(f.name)).alias(f.name) for f in df.schema.fields])


def query(name: str, oracle: str | None = None):
    def put(make):
        QUERIES[name] = lambda spark, sf_dir: plain(make(spark, sf_dir))
        if oracle:
            ORACLES[name] = build(oracle)
        return make

    return put


# Sources: carriers and the road network.
TRACE = "taxi_id i, rec_id i, t t, lat d, lon d, occupied b"
METER = "taxi_id i, meter_id i, st t, et t"
query("c1_trace", out(TRACE, "c1_trace"))(carriers.interval_trace)
query("c1_meter", out(METER, "c1_meter"))(carriers.interval_meter)
query("c2_drives", out("event_id i, user_id i, ts t, nts t, k i, via i, dst i, cls s, sec i, steps i", "c2_drives"))(lambda s, d: carriers.drives(s, d).select("event_id", "user_id", "ts", "nts", "k", "via", "dst", "cls", "sec", "steps"))
query("c2_trace", out(TRACE + ", node i, cls s, truth b, drive i", "c2_records"))(carriers.drive_records)
query("c2_meter", out(METER, "c2_meter"))(carriers.drive_meter)
query("c3_trace", out("taxi_id i, t t, lat d, lon d, occupied b", "c3_trace"))(lambda s, d: carriers.order_trace(s, d).drop("rec_id"))
query("c3_meter", out(METER, "c3_meter"))(carriers.order_meter)
query("c4_labels", "select doc_id, cast(toxic as bigint) as y, cast(n_chars as double) as chars, cast(len(string_split(text, ' ')) as double) as words, cast(len(string_split(text, chr(10))) as double) as lines, doc_id % 48 as slot from documents join labels using (doc_id)")(carriers.labelled_documents)
query("grid_edges", out("edge_id i, src i, dst i, len_km d, road_class s", "edges"))(lambda s, d: carriers.grid_network(s).select("edge_id", "src", "dst", "len_km", "road_class"))

# Metering.
_c1 = lambda s, d: (carriers.interval_trace(s, d), carriers.interval_meter(s, d))
_c2 = lambda s, d: (carriers.drive_records(s, d), carriers.drive_meter(s, d))
_c3 = lambda s, d: (carriers.order_trace(s, d), carriers.order_meter(s, d))

query("meter_order", out(METER + ", n i", "(select *, row_number() over (partition by taxi_id order by st, et, meter_id) as n from c1_meter)"))(lambda s, d: metering.order_meter(carriers.interval_meter(s, d)))
query("meter_merged", out("taxi_id i, period i, st t, et t, n_meter i", "c1_merged"))(lambda s, d: metering.merge_meter_intervals(carriers.interval_meter(s, d)))
_INSIDE = "select taxi_id, period, 1 as metered, st as t_from, et as t_to from c1_merged union all select taxi_id, period, 0, et, next_st from (select *, lead(st) over (partition by taxi_id order by st) as next_st from c1_merged)"
query("meter_periods_drop", out("taxi_id i, period i, metered i, t_from t, t_to t", f"({_INSIDE}) where t_to is not null"))(lambda s, d: metering.periods(carriers.interval_meter(s, d), "drop"))
query("meter_periods_keep", out("taxi_id i, period i, metered i, t_from t, t_to t", f"({_INSIDE} union all select taxi_id, 0, 0, null, min(st) from c1_merged group by taxi_id)"))(lambda s, d: metering.periods(carriers.interval_meter(s, d), "keep"))

_FLAG = "select r.taxi_id, r.rec_id, cast(exists (select 1 from c1_meter m where m.taxi_id = r.taxi_id and r.t between m.st and m.et) as bigint) as metered from c1_trace r"
for _name, _f in {"exists": metering.flag_metered_exists, "range": metering.locate_period_range, "asof": metering.locate_period_asof, "days": metering.locate_period_days, "bucket": metering.locate_period_bucket, "array": metering.locate_period_array}.items():
    query(f"metered_{_name}", _FLAG)(lambda s, d, f=_f: f(*_c1(s, d)).select("taxi_id", "rec_id", "metered"))
    query(f"metered_{_name}_c2", out("taxi_id i, rec_id i, metered b", "c2_loc"))(lambda s, d, f=_f: f(*_c2(s, d)).select("taxi_id", "rec_id", "metered"))
query("metered_planned", _FLAG)(lambda s, d: (lambda t, m: metering.plan_locate(metering.gather_stats(t, m))(t, m))(*_c1(s, d)).select("taxi_id", "rec_id", "metered"))
_C3 = "select taxi_id, count(*) as records, cast(sum(metered::int) as bigint) as metered from c3_loc group by taxi_id"
for _name, _f in {"asof": metering.locate_period_asof, "range": metering.locate_period_range, "bucket": lambda t, m: metering.locate_period_bucket(t, m, 7 * 86400)}.items():
    query(f"interval_volume_{_name}", _C3)(lambda s, d, f=_f: f(*_c3(s, d)).groupBy("taxi_id").agg(F.count("*").alias("records"), F.count_if("metered").alias("metered")))

_TRAJ = "taxi_id i, traj_no i, seq i, rec_id i, t t, occupied b"
_pick = ("taxi_id", "traj_no", "seq", "rec_id", "t", "occupied")
_traj = lambda s, d: metering.unmetered_trajectories(*_c2(s, d), "keep", 1800)
query("unmetered_traj", out(_TRAJ, "traj_drop"))(lambda s, d: metering.unmetered_trajectories(*_c2(s, d)).select(*_pick))
query("unmetered_traj_gap", out(_TRAJ, "traj"))(lambda s, d: _traj(s, d).select(*_pick))
query("unmetered_traj_days", out(_TRAJ, "traj"))(lambda s, d: metering.unmetered_trajectories(*_c2(s, d), "keep", 1800, metering.locate_period_days).select(*_pick))
query("metered_traj", out(_TRAJ, "traj_met"))(lambda s, d: metering.metered_trajectories(*_c2(s, d)).select(*_pick))
query("fraud_traj_flag", "select taxi_id, traj_no, count(*) as n, cast(bool_and(occupied) as bigint) as fraud from traj group by taxi_id, traj_no")(lambda s, d: metering.is_fraud_trajectory(_traj(s, d)))
_RUNS = "(select taxi_id, traj_no, min(seq) as seq_from, max(seq) as seq_to, count(*) as n, min(t) as t_from, max(t) as t_to from (select *, sum((not occupied)::int) over (partition by taxi_id, traj_no order by seq rows unbounded preceding) as island from {}) where occupied group by taxi_id, traj_no, island having count(*) >= 2)"
_RUN = "taxi_id i, traj_no i, seq_from i, seq_to i, n i, t_from t, t_to t"
query("fraud_runs", out(_RUN, _RUNS.format("traj")))(lambda s, d: metering.offmeter_runs(_traj(s, d)))
query("fraud_longest", out(_RUN, f"(select *, row_number() over (partition by taxi_id, traj_no order by n desc, seq_from) as rank from {_RUNS.format('traj')})", "where rank = 1"))(lambda s, d: metering.longest_offmeter_run(_traj(s, d)))
query("flagship_longest_run", out(_RUN, f"(select *, row_number() over (partition by taxi_id, traj_no order by n desc, seq_from) as rank from {_RUNS.format('c1_traj')})", "where rank = 1"))(lambda s, d: metering.longest_offmeter_run(metering.unmetered_trajectories(*_c1(s, d), "keep")))
query("sub_traj", out(_TRAJ, "traj", "where seq between 2 and 5"))(lambda s, d: metering.slice_trajectory(_traj(s, d), 2, 5).select(*_pick))

# Map matching.
_CAND = """(select * from (select *, row_number() over (partition by taxi_id, traj_no, seq order by round(dist_km, 9), edge_id) as rank from (select *, {dist} as dist_km from (
  select p.*, edge_id, a_lat + share * (b_lat - a_lat) as plat, a_lon + share * (b_lon - a_lon) as plon from (select p.*, e.*, greatest(0.0, least(1.0, (((p.lon - a_lon) * cos(radians(a_lat))) * ((b_lon - a_lon) * cos(radians(a_lat))) + (p.lat - a_lat) * (b_lat - a_lat))
  / (pow((b_lon - a_lon) * cos(radians(a_lat)), 2) + pow(b_lat - a_lat, 2)))) as share from pts p join edges e on abs(p.lat - (a_lat + b_lat) / 2) < 0.006 and abs(p.lon - (a_lon + b_lon) / 2) < 0.006) p)) where dist_km <= 0.15) where rank <= 8)"""
_DIST = "(12742.0176 * asin(least(1.0, sqrt(pow(sin(radians(plat - lat) / 2), 2) + cos(radians(lat)) * cos(radians(plat)) * pow(sin(radians(plon - lon) / 2), 2)))))"
_CANDS = _CAND.format(dist=_DIST).replace("pts", "(select taxi_id, traj_no, seq, lat, lon from traj)")
_MATCH = "taxi_id i, traj_no i, seq i, edge_id i, dist_km d, rank i"
query("match_candidates", out(_MATCH, _CANDS))(lambda s, d: mapmatch.candidates(_traj(s, d), carriers.grid_network(s)).select("taxi_id", "traj_no", "seq", "edge_id", "dist_km", "rank"))
query("match_nearest", out(_MATCH.removesuffix(", rank i"), _CANDS, "where rank = 1"))(lambda s, d: mapmatch.match(_traj(s, d), network.grid(s), "nearest").select("taxi_id", "traj_no", "seq", "edge_id", "dist_km"))
query("match_snap", "select taxi_id, traj_no, seq, cast(round((lat - 30) / 0.003) as bigint) * 10 + cast(round((lon - 10) / 0.003) as bigint) as node from traj")(lambda s, d: mapmatch.match(_traj(s, d), None, "snap").select("taxi_id", "traj_no", "seq", "node"))
query("match_emission", f"select taxi_id, traj_no, seq, edge_id, round(-0.5 * pow(dist_km / 0.02, 2) - ln(0.02 * sqrt(2 * pi())), 6) as emit from {_CANDS}")(lambda s, d: mapmatch.candidates(_traj(s, d), carriers.grid_network(s)).select("taxi_id", "traj_no", "seq", "edge_id", emission(F.col("dist_km"), 0.02).alias("emit")))
query("bounded_paths", build("select * from edges").rsplit("\n", 1)[0].replace("with ", "with recursive ", 1) + ", w(src, dst, km) as (select node_id, node_id, 0.0::double from nodes union all select w.src, e.dst, w.km + e.len_km from w join edges e on w.dst = e.src where w.km + e.len_km <= 1.0) select src, dst, round(min(km), 6) as km from w group by src, dst")(lambda s, d: mapmatch.bounded_paths(carriers.grid_network(s), 1.0).select("src", "dst", "km"))
_hidden = lambda name: "with " + build(f"select * from {name}_moves").rsplit("\n", 1)[0].replace("with ", "recursive ", 1) + ", " + VITERBI.replace("bent_", f"{name}_")
query("match_hmm", _hidden("grid"))(lambda s, d: mapmatch.match(_traj(s, d), network.grid(s)))
_hidden_steps = lambda name: "with " + build(f"select * from {name}_moves").rsplit("\n", 1)[0].replace("with ", "recursive ", 1) + ", " + hidden_steps().replace("bent_", f"{name}_") + " select taxi_id, traj_no, seq, epoch_us(t0) as t0, epoch_us(t1) as t1, mm, array_to_string(own, ',') as roads from hm_legs"
_driven = lambda steps: steps.select("taxi_id", "traj_no", "seq", "t0", "t1", "mm", F.concat_ws(",", F.transform("route", lambda x: x["edge_id"].cast("string"))).alias("roads"))
query("match_path", _hidden_steps("grid"))(lambda s, d: _driven(mapmatch.steps_on(_traj(s, d), network.grid(s))))
_bent = lambda s, d: metering.unmetered_trajectories(network.bent_records(s, d), carriers.drive_meter(s, d), "keep", 1800)
query("net_edges", out("edge_id i, src i, dst i, len_km d", "bent_edges"))(lambda s, d: network.bent(s).edges.select("edge_id", "src", "dst", "len_km"))
query("net_match_hmm", _hidden("bent"))(lambda s, d: mapmatch.match(_bent(s, d), network.bent(s)))
query("net_steps_hmm", _hidden_steps("bent"))(lambda s, d: mapmatch.paths_on(_bent(s, d), network.bent(s)).withColumn("roads", F.concat_ws(",", F.col("roads").cast("array<string>"))))
query("net_steps", "select taxi_id, traj_no, seq, epoch_us(t0) as t0, epoch_us(t1) as t1, mm, array_to_string(own, ',') as roads from bent_legs")(lambda s, d: _driven(mapmatch.steps_on(_bent(s, d), network.bent(s), "nearest")))
_bent_steps = lambda s, d, how="nearest": fragment.fragment(mapmatch.steps_on(_bent(s, d), network.bent(s), how))
query("net_unit_paths", "select taxi_id, traj_no, unit_seq, pos, edge_id from bent_roads")(lambda s, d: fragment.unit_paths(_bent_steps(s, d)).drop("seq"))
query("net_units", f"""select taxi_id, traj_no, unit_seq, epoch_us(t_from) as t_from, epoch_us(t_to) as t_to, n_rec, mm, coalesce(n, 0) as n_edges, round(case when t_to > t_from then mm / 1e6 / ((epoch_us(t_to) - epoch_us(t_from)) / 1e6 / 3600) end, 6) as speed, round(case when {CHORD} > 1e-9 then greatest(1.0, mm / 1e6 / {CHORD}) end, 6) as arc_chord
  from bent_units left join (select taxi_id, traj_no, unit_seq, count(*) as n from bent_roads group by all) using (taxi_id, traj_no, unit_seq)""")(lambda s, d: (lambda x: features.spatial_temporal(x, fragment.units(x)))(_bent_steps(s, d)).select(*UNIT, "t_from", "t_to", "n_rec", "mm", "n_edges", "speed", "arc_chord"))
query("net_transition_freq", "select edge, follower, n, round(n / sum(n) over (partition by edge), 6) as fr from (select edge, follower, count(*) as n from (select edge_id as edge, lead(edge_id) over (partition by taxi_id, traj_no, unit_seq order by pos) as follower from bent_roads) where follower is not null group by all)")(lambda s, d: features.transition_frequency(features.follower_pairs(fragment.unit_paths(_bent_steps(s, d)))))
query("net_rides")(experiments.network_rides)

# Fragments and features.
_legs = lambda s, d: fragment.legs(mapmatch.match_snap(_traj(s, d)))
_steps = lambda s, d: fragment.fragment(_legs(s, d))
_STEP = ("taxi_id", "traj_no", "unit_seq", "seq", "t0", "t1", "lat0", "lon0", "lat1", "lon1", "node0", "node1", "o0", "o1", "truth0", "truth1", "mm", "edge_id")
_kept = lambda s, d: cut(_steps(s, d).select(*_STEP))  # noqa: E731  (what several passes read is materialised once)
_UNIT = "taxi_id i, traj_no i, unit_seq i, t_from t, t_to t, n_rec i, mm i, n_edges i, occupied_share d"
_unit = ("taxi_id", "traj_no", "unit_seq", "t_from", "t_to", "n_rec", "mm", "n_edges", "occupied_share")
query("units_distance", out(_UNIT, "units"))(lambda s, d: fragment.units(_steps(s, d)).select(*_unit))
query("units_time", out(_UNIT, "units_time"))(lambda s, d: fragment.units(fragment.fragment(_legs(s, d), 300, "time")).select(*_unit))
query("units_records", out(_UNIT, "units_records"))(lambda s, d: fragment.units(fragment.fragment(_legs(s, d), 4, "records")).select(*_unit))
query("units_tail_dropped", out(_UNIT, "u2", "").replace("from u2", "from units join (select taxi_id, traj_no, sum(mm)::bigint as total from legs group by all) using (taxi_id, traj_no) where (unit_seq + 1) * 1000000 <= total"))(lambda s, d: fragment.units(fragment.fragment(_legs(s, d), tail="drop")).select(*_unit))
query("unit_paths", "select taxi_id, traj_no, unit_seq, row_number() over (partition by taxi_id, traj_no, unit_seq order by seq) as pos, edge_id from steps where edge_id is not null")(lambda s, d: fragment.unit_paths(_steps(s, d)).drop("seq"))


def _units(spark, sf_dir, angle="turn", steps=None):
    steps = _steps(spark, sf_dir) if steps is None else steps
    return features.spatial_temporal(steps, fragment.units(steps), angle=angle)


def _labelled(spark, sf_dir, steps=None):
    return labels.label_units(_units(spark, sf_dir, steps=steps)).withColumn("truth", F.col("truth_share") >= 0.5)


def _pairs(spark, sf_dir, steps=None):
    return features.follower_pairs(fragment.unit_paths(_steps(spark, sf_dir) if steps is None else steps))


_KEY = "taxi_id i, traj_no i, unit_seq i"
for _f in ("speed", "arc_chord", "curvature"):
    query(f"feat_{_f}", out(f"{_KEY}, {_f} d", "feats"))(lambda s, d, f=_f: _units(s, d).select(*UNIT, f))
query("feat_slot", out(f"{_KEY}, slot i", "feats"))(lambda s, d: _units(s, d).select(*UNIT, "slot"))
query("feat_flat", "select h as slot, count(*) as n, round(sum(case when h = slot then speed else 0.0 end), 4) as total, count_if(h = slot and speed is not null) as filled from feats, range(48) r(h) group by h")(
    lambda s, d: _units(s, d).withColumn("v", features.flatten_by_slot(F.col("speed"), F.col("slot"), 48)).select("slot", F.posexplode("v").alias("h", "x")).groupBy(F.col("h").alias("slot")).agg(F.count("*").alias("n"), F.round(F.sum("x"), 4).alias("total"), F.count_if((F.col("h") == F.col("slot")) & F.col("x").isNotNull()).alias("filled"))
)
query("followers", "select distinct edge, follower from pairs")(lambda s, d: features.followers(fragment.unit_paths(_steps(s, d))))
query("transition_freq", out("edge i, follower i, n i, fr d", "freq"))(lambda s, d: features.transition_frequency(_pairs(s, d)))
query("transition_freq_by_label", out("label i, edge i, follower i, n i, fr d", "freq_label"))(lambda s, d: (lambda x: features.transition_frequency_by_label(_pairs(s, d, x), _labelled(s, d, x)))(_kept(s, d)))


def _scored(spark, sf_dir, denominator="edges", steps=None):
    steps = _kept(spark, sf_dir) if steps is None else steps
    pairs, units = _pairs(spark, sf_dir, steps), cut(_labelled(spark, sf_dir, steps))
    return features.segment_transition(units, pairs, features.transition_frequency_by_label(pairs, units), denominator)


def _feature_table(spark, sf_dir):
    scored = _scored(spark, sf_dir)
    return scored.join(features.cheating_frequency(scored).select("taxi_id", "frequency"), "taxi_id", "left").select(*UNIT, "slot", "speed", "arc_chord", "curvature", "frequency", "fr_o", "fr_v", "label")


query("unit_transition", out(f"{_KEY}, fr_o d, fr_v d", "scores"))(lambda s, d: _scored(s, d).select(*UNIT, "fr_o", "fr_v"))
query("unit_transition_by_pairs", f"select {_KEY.replace(' i', '')}, round(fr_o_pairs, 6) as fr_o from scores")(lambda s, d: _scored(s, d, "transitions").select(*UNIT, "fr_o"))
query("cheating_freq", out("taxi_id i, n_occupied i, n_vacant i, frequency d", "cheat"))(lambda s, d: features.cheating_frequency(_labelled(s, d)))
query("cheating_share", "select taxi_id, n_occupied, n_vacant, round((n_occupied + 1.0) / (n_occupied + n_vacant + 1.0), 6)::double as frequency from cheat")(lambda s, d: features.cheating_frequency(_labelled(s, d), 1.0, "share"))
_TRANSFORMED = ", ".join(f"round({f} * coalesce(frequency, 0.0), 6) as {f}" for f in ("speed", "arc_chord", "curvature"))
query("feat_transformed", f"select taxi_id, traj_no, unit_seq, {_TRANSFORMED} from feats left join cheat using (taxi_id)")(lambda s, d: (lambda u: features.transform_features(u, features.cheating_frequency(u)))(cut(_labelled(s, d))).select(*UNIT, "speed", "arc_chord", "curvature"))
query("feat_scaled", "select taxi_id, traj_no, unit_seq, round((speed - (select avg(speed) from feats)) / (select stddev_pop(speed) from feats), 6) as speed from feats")(lambda s, d: features.scale(_units(s, d)).select(*UNIT, "speed"))
query("feature_table", out(f"{_KEY}, slot i, speed d, arc_chord d, curvature d, frequency d, fr_o d, fr_v d, label i", "scores left join cheat using (taxi_id)"))(_feature_table)

# Labels, days, piles.
query("reliability", out("taxi_id i, n_metered i, reliability d", "rel"))(lambda s, d: labels.reliability(*_c2(s, d)))
query("reliable_taxis", "select taxi_id from rel where reliability > 0.9")(lambda s, d: labels.reliable_taxis(*_c2(s, d)))
query("unit_labels", out(f"{_KEY}, label i, truth b", "labelled"))(lambda s, d: _labelled(s, d).select(*UNIT, "label", "truth"))
_PART = "case when (epoch_us({c}) - epoch_us(timestamp '2024-01-01')) // 86400000000 < 13 then 'train' when (epoch_us({c}) - epoch_us(timestamp '2024-01-01')) // 86400000000 < 26 then 'test' else 'unused' end"
query("split_days", f"select {_PART.format(c='t')} as part, count(*) as records, count(distinct taxi_id) as taxis from c2_records group by 1")(lambda s, d: labels.split_days(carriers.drive_records(s, d), test_days=13, column="t").groupBy("part").agg(F.count("*").alias("records"), F.countDistinct("taxi_id").alias("taxis")))
query("split_days_rest", f"select {_PART.format(c='t').replace(chr(39) + 'unused' + chr(39), chr(39) + 'test' + chr(39))} as part, count(*) as records, count(distinct taxi_id) as taxis from c2_records group by 1")(lambda s, d: labels.split_days(carriers.drive_records(s, d), column="t").groupBy("part").agg(F.count("*").alias("records"), F.countDistinct("taxi_id").alias("taxis")))
query("split_by_label", "select case when label = 1 then 'occupied' else 'vacant' end as side, count(*) as n, count(distinct taxi_id) as taxis from labelled group by 1")(lambda s, d: (lambda o, v: o.withColumn("side", F.lit("occupied")).unionByName(v.withColumn("side", F.lit("vacant"))))(*balance.split_by_label(_labelled(s, d).select("taxi_id", "label"))).groupBy("side").agg(F.count("*").alias("n"), F.countDistinct("taxi_id").alias("taxis")))
_MIX = "((({0} * 7919 + 104729) % 1000003 * 1009 + {1} * 7919 + 104729) % 1000003 * 1009 + {2} * 7919 + 104729) % 1000003"
query("piles_hash", f"select taxi_id, traj_no, unit_seq, label, {_MIX.format('taxi_id', 'traj_no', 'unit_seq')} % case when label = 1 then 10 else 190 end as pile from (select taxi_id, traj_no, unit_seq, cast(label as bigint) as label from labelled)")(lambda s, d: balance.assign_piles(_labelled(s, d).select(*UNIT, "label"), UNIT, exact=False))
_EXACT = "select {k}, label, (row_number() over (partition by label order by ({first} * 31 + {last}) % 64, {k}) - 1) % case when label = 1 then 10 else 190 end as pile"
query("piles_exact", _EXACT.format(k="taxi_id, traj_no, unit_seq", first="taxi_id", last="unit_seq") + " from (select taxi_id, traj_no, unit_seq, cast(label as bigint) as label from labelled)")(lambda s, d: balance.assign_piles(_labelled(s, d).select(*UNIT, "label"), UNIT))
query("piles_exact_c4", _EXACT.format(k="doc_id", first="doc_id", last="doc_id") + " from (select doc_id, cast(toxic as bigint) as label from labels join documents using (doc_id))")(lambda s, d: balance.assign_piles(carriers.labelled_documents(s, d).select("doc_id", F.col("y").alias("label")), ("doc_id",)))
query("pile_sizes", "select label, pile, count(*) as n from (" + _EXACT.format(k="taxi_id, traj_no, unit_seq", first="taxi_id", last="unit_seq") + " from (select taxi_id, traj_no, unit_seq, cast(label as bigint) as label from labelled)) group by label, pile")(lambda s, d: balance.assign_piles(_labelled(s, d).select(*UNIT, "label"), UNIT).groupBy("label", "pile").agg(F.count("*").alias("n")))

_GROUPS = "select label, case when label = 1 then pile else pile // 19 end as grp, count(*) as n, count(distinct pile) as piles from (" + _EXACT.format(k="taxi_id, traj_no, unit_seq", first="taxi_id", last="unit_seq") + " from (select taxi_id, traj_no, unit_seq, cast(label as bigint) as label from labelled)) group by 1, 2"
query("pile_groups", _GROUPS)(lambda s, d: balance.assign_piles(_labelled(s, d).select(*UNIT, "label"), UNIT).groupBy("label", F.when(F.col("label") == 1, F.col("pile")).otherwise(balance.group_of(F.col("pile"), 19)).alias("grp")).agg(F.count("*").alias("n"), F.countDistinct("pile").alias("piles")))

# Learning.
query("rounds")(lambda s, d: balance.draw_rounds(s))
query("rounds_all")(lambda s, d: balance.draw_rounds(s, 3, 2, stop="all"))


def _long(spark, sf_dir):
    return sgd.to_long(_labelled(spark, sf_dir), ("speed", "arc_chord", "curvature"), ("label",))


_LONG = "(select label, slot, unnest(['speed', 'arc_chord', 'curvature']) as feature, unnest([speed, arc_chord, curvature]) as f from labelled)"
query("sgd_one_step", f"select l.feature, l.slot, round(-1.0 * sum((0.5 - label) * f) / max(n), 6) as weight from (select * from {_LONG} where f is not null) l join (select feature, count(*) as n from {_LONG} where f is not null group by feature) c on l.feature = c.feature group by l.feature, l.slot")(lambda s, d: sgd.one_step(_long(s, d)))
_L2 = Config().sgd.l2
_SUMS = "select feature, slot, count(*) as n, sum(e * f) as gw, sum(e) as gb, sum(f * f / (1 + f * f)) as hw, sum(1 / (1 + f * f)) as hb from (select *, ({p} - label) / (1 + f * f) as e from {rows}) group by feature, slot"
_STEP_W = "{w} - (gw + %r * n * {w}) / (0.5 * hw + %r * n + 1e-9)" % (_L2, _L2)


def _descent(steps: int) -> str:
    """The aggregate engine's steps from zero weights: rows, sums, weights and biases of each step."""
    parts = {
        "sgd_rows": "select * from (select label, slot, unnest(['speed', 'arc_chord', 'curvature']) as feature, unnest([speed, arc_chord, curvature]) as f from labelled) where f is not null",
        "sgd_s1": _SUMS.format(p="0.5", rows="sgd_rows"), "sgd_w1": f"select feature, slot, {_STEP_W.format(w='0.0')} as w from sgd_s1", "sgd_b1": "select feature, -sum(gb) / (0.5 * sum(hb) + 1e-9) as b from sgd_s1 group by feature",
    }
    for k in range(2, steps + 1):
        parts |= {
            f"sgd_r{k}": f"select r.*, w, b from sgd_rows r join sgd_w{k - 1} using (feature, slot) join sgd_b{k - 1} using (feature)", f"sgd_s{k}": _SUMS.format(p="1 / (1 + exp(-(w * f + b)))", rows=f"sgd_r{k}"),
            f"sgd_w{k}": f"select feature, slot, {_STEP_W.format(w='w')} as w from sgd_s{k} join sgd_w{k - 1} using (feature, slot)", f"sgd_b{k}": f"select feature, max(b) - sum(gb) / (0.5 * sum(hb) + 1e-9) as b from sgd_s{k} join sgd_b{k - 1} using (feature) group by feature",
        }
    return build(f"select cast(0 as bigint) as round, g.feature, g.slot, round(coalesce(w, 0.0), 6) as weight, round(b, 6) as bias from (select feature, b, unnest(range(48)) as slot from sgd_b{steps}) g left join sgd_w{steps} x on g.feature = x.feature and g.slot = x.slot", parts)


query("sgd_two_steps")(lambda s, d: sgd.fit_aggregate(_long(s, d), Config().sgd, 48, steps=2))
ORACLES["sgd_two_steps"], ORACLES["sgd_fit"] = _descent(2), _descent(5)
query("sgd_fit")(lambda s, d: sgd.fit_aggregate(_long(s, d), Config().sgd, 48, steps=5))
query("sgd_fit_minibatch")(lambda s, d: sgd.fit_aggregate(_long(s, d), Config().sgd, 48, steps=5, fraction=0.3))
_FIXED = {"speed": ([0.2 + 0.001 * h for h in range(48)], -5.0), "arc_chord": ([-0.5] * 48, 0.4), "curvature": ([-0.001 * h for h in range(48)], 0.1)}
_LIKES = "1 / (1 + exp(-((0.2 + 0.001 * slot) * speed - 5.0))) as l_speed, 1 / (1 + exp(-(-0.5 * arc_chord + 0.4))) as l_arc, 1 / (1 + exp(-(-0.001 * slot * curvature + 0.1))) as l_curve"
_fixed = lambda s, d: _units(s, d).select("*", *[v.alias(n) for n, v in zip(("l_speed", "l_arc", "l_curve"), integrate.Weights(_FIXED).likelihoods().values())])
query("likelihood_fixed", f"select taxi_id, traj_no, unit_seq, round(l_speed, 6) as l_speed, round(l_arc, 6) as l_arc, round(l_curve, 6) as l_curve from (select *, {_LIKES} from feats)")(lambda s, d: _fixed(s, d).select(*UNIT, "l_speed", "l_arc", "l_curve"))
for _lam in (0.3, 0.5, 0.7):
    query(f"integrate_lambda_{int(_lam * 10)}", f"select count(*) as n, count_if((l_speed + l_arc + l_curve) / 3 >= {_lam}) as detected from (select *, {_LIKES} from feats)")(lambda s, d, lam=_lam: integrate.integrate(_fixed(s, d), ["l_speed", "l_arc", "l_curve"], lam).agg(F.count("*").alias("n"), F.count_if("detected").alias("detected")))
_ROUNDS = [(0, 0, 0), (1, 3, 40), (2, 9, 189)]
_PILED = "select *, (row_number() over (partition by label order by (taxi_id * 31 + unit_seq) % 64, taxi_id, traj_no, unit_seq) - 1) % case when label = 1 then 10 else 190 end as pile from labelled"
_MEAN = "(coalesce(l_speed, 0) + coalesce(l_arc, 0) + coalesce(l_curve, 0)) / nullif((l_speed is not null)::int + (l_arc is not null)::int + (l_curve is not null)::int, 0)::double"
query("cross_validate_fixed", f"""select cast(round as bigint) as round, count_if(hit and label = 1) as tp, count_if(hit) as detected_n, round(count_if(hit and label = 1) / nullif(count_if(hit), 0)::double, 6) as precision from (
  select r.round, label, coalesce({_MEAN}, 0.0) >= 0.5 and (case when label = 1 then pile <> occ else pile // 19 <> vac // 19 end) as hit from (select *, {_LIKES} from ({_PILED})) cross join (select unnest([0, 1, 2]) as round, unnest([0, 3, 9]) as occ, unnest([0, 40, 189]) as vac) r) group by round""")(lambda s, d: integrate.cross_validate(balance.assign_piles(_labelled(s, d), UNIT), s.createDataFrame(_ROUNDS, "round int, occ_pile int, vac_pile int"), {k: integrate.Weights(_FIXED) for k, _, _ in _ROUNDS}, Config(match="snap"), 19))
query("rides_fixed")(lambda s, d: construct.construct_rides(integrate.predict(_scored(s, d), [integrate.Weights(_FIXED)], Config(match="snap")).withColumn("confidence", construct.confidence())).select("taxi_id", "traj_no", "ride_id", "unit_from", "unit_to", "n_units", "mm"))
ORACLES["rides_fixed"] = build(out("taxi_id i, traj_no i, ride_id i, unit_from i, unit_to i, n_units i, mm i", "fixed_rides"), {"fixed_scored": f"select *, likelihood >= 0.5 as detected, (1 + fr_o - fr_v) * likelihood as confidence from (select *, coalesce({_MEAN}, 0.0) as likelihood from (select *, {_LIKES} from scores))", "fixed_ext": extended(0.5).replace("from standin", "from fixed_scored"), "fixed_rides": rides("fixed_ext", 1)})
query("cross_validate")(lambda s, d: experiments.fitted(s, d).validation)
query("cross_validate_c4")(experiments.balanced_documents)
query("predict")(lambda s, d: experiments.scored_test(s, d).select(*UNIT, "likelihood", "detected", "truth"))
for _k in ("best", "average", "last", "vote"):
    query(f"final_{_k}")(lambda s, d, k=_k: experiments.measured(s, d, Config(match="snap", final=k)))
query("fit_unbalanced")(experiments.unbalanced)
for _k in ("lr", "sgd", "dt", "mlp"):
    query(f"baseline_{_k}")(lambda s, d, k=_k: experiments.baseline_measures(s, d, k))
    query(f"baseline_{_k}_unbalanced")(lambda s, d, k=_k: experiments.baseline_measures(s, d, k, balance=False))
_CONF = "select tp, fp, fn, tn, round(tp / nullif(tp + fp, 0)::double, 6) as precision, round(tp / nullif(tp + fn, 0)::double, 6) as recall, round(2 * tp / nullif(2 * tp + fp + fn, 0)::double, 6) as f1 from (select count_if(d and truth) as tp, count_if(d and not truth) as fp, count_if(not d and truth) as fn, count_if(not d and not truth) as tn from {})"
query("baseline_sensor", _CONF.format("(select label = 1 as d, truth from labelled)"))(lambda s, d: metrics.confusion(_labelled(s, d).withColumn("detected", F.col("label") == 1)))
query("baseline_majority", _CONF.format("(select (select avg(label) >= 0.5 from labelled) as d, truth from labelled)"))(lambda s, d: experiments.majority(_labelled(s, d)))

# Construction with a stand-in likelihood.


def _standin(spark, sf_dir, steps=None):
    like = F.round(F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.coalesce("speed", F.lit(0.0)) - 26) / 4)), 6)
    return _scored(spark, sf_dir, steps=steps).withColumn("likelihood", like).withColumn("detected", F.col("likelihood") >= 0.5).withColumn("confidence", construct.confidence())


query("confidence", out(f"{_KEY}, confidence d", "standin"))(lambda s, d: _standin(s, d).select(*UNIT, "confidence"))
query("extend", out(f"{_KEY}, detected b, occupied b", "ext"))(lambda s, d: construct.extend_detected(_standin(s, d), 0.5).select(*UNIT, "detected", "occupied"))
_RIDE = "taxi_id i, traj_no i, ride_id i, unit_from i, unit_to i, n_units i, mm i"
_ride = ("taxi_id", "traj_no", "ride_id", "unit_from", "unit_to", "n_units", "mm")
query("rides", out(_RIDE, "rides"))(lambda s, d: construct.construct_rides(_standin(s, d)).select(*_ride))
query("rides_gamma3", out(_RIDE, "rides3"))(lambda s, d: construct.construct_rides(_standin(s, d), gamma=3).select(*_ride))
query("rides_km", out(_RIDE, "rides_km"))(lambda s, d: construct.construct_rides(_standin(s, d), gamma=2.0, length="km").select(*_ride))
query("rides_no_extension", out(_RIDE, "rides_none"))(lambda s, d: construct.construct_rides(_standin(s, d), eps=None).select(*_ride))
query("rides_longest", out(_RIDE, "(select *, row_number() over (partition by taxi_id, traj_no order by n_units desc, unit_from) as rank from rides)", "where rank = 1"))(lambda s, d: construct.construct_rides(_standin(s, d), longest_only=True).select(*_ride))
query("rides_loop", out(_RIDE, "rides"))(lambda s, d: construct.construct_rides_loop(_standin(s, d), 0.5).select(*_ride))

# Measures.
query("confusion", _CONF.format("(select detected as d, truth from standin)"))(lambda s, d: metrics.confusion(_standin(s, d)))
query("precision", "select round(count_if(detected and truth) / count_if(detected)::double, 6) as precision from standin")(lambda s, d: metrics.precision(_standin(s, d)))
_recall = lambda s, d, eps=0.5, gamma=1: (lambda x: metrics.ride_recall(construct.construct_rides(x, eps, gamma), metrics.truth_runs(x)))(cut(_standin(s, d)))
query("ride_recall", out("taxi_id i, traj_no i, ride_id i, overlap i, recall_constructed d", "recalls"))(lambda s, d: _recall(s, d).select("taxi_id", "traj_no", "ride_id", "overlap", "recall_constructed"))
query("ride_recall_truth", out("taxi_id i, traj_no i, ride_id i, recall_truth d", "recalls"))(lambda s, d: _recall(s, d).select("taxi_id", "traj_no", "ride_id", "recall_truth"))
_CCDF = "select k / 20::double as x, round(avg((floor(recall_constructed * 20 + 1e-9) >= k)::int), 6) as share from {}, range(21) r(k) group by k"
query("recall_ccdf", _CCDF.format("recalls"))(lambda s, d: metrics.recall_ccdf(_recall(s, d)))
query("share_over_75", "select count(*) as rides, round(avg((recall_constructed > 0.75)::int), 6) as share from recalls")(lambda s, d: metrics.share_over(_recall(s, d)))
_STATS = "select count(*) as records, count(distinct taxi_id) as taxis, count(distinct t::date) as days, round(avg((not metered)::int), 6) as unmetered_share, round(avg(case when not metered then occupied::int end), 6) as occupied_share, (select count(*) from {m}) as meter_rows from {l}"
query("dataset_stats_c1", _STATS.format(m="c1_meter", l="c1_loc"))(lambda s, d: (lambda t, m: metrics.dataset_stats(metering.locate_period_asof(t, m), m))(*_c1(s, d)))
query("dataset_stats", _STATS.format(m="c2_meter", l="c2_loc"))(lambda s, d: (lambda t, m: metrics.dataset_stats(metering.locate_period_asof(t, m), m))(*_c2(s, d)))
query("sensor_disbelief", "select count(*) as taxis, count_if(vacant) as taxis_vacant, round(avg(vacant::int), 6) as share from (select taxi_id, bool_or(not occupied) as vacant from c2_loc where metered group by taxi_id)")(lambda s, d: metrics.sensor_disbelief(metering.locate_period_asof(*_c2(s, d))))
query("network_size", "select (select count(*) from bent_nodes) as intersections, count(*) as segments, round(sum(len_km), 6) as km from bent_edges")(lambda s, d: metrics.network_size(network.bent_nodes(s), network.bent(s).edges))
query("stage_costs")(lambda s, d: costs.stage_costs(s, lambda: metering.longest_offmeter_run(_traj(s, d)).write.format("noop").mode("overwrite").save()))
query("area_under_pr", "select round(sum(p / everything * tp / det), 6) as auc_pr from (select *, sum(p) over (order by bin desc) as tp, sum(n) over (order by bin desc) as det, sum(p) over ()::double as everything from (select least(floor(likelihood * 1000), 999) as bin, count_if(truth) as p, count(*) as n from standin group by 1))")(lambda s, d: metrics.area_under_pr(_standin(s, d)))

# Experiments.
query("exp_delta")(experiments.ppv_by_delta)
query("exp_features")(experiments.ppv_by_features)
query("exp_parameters")(experiments.parameter_sweep)
query("exp_ccdf_fitted")(experiments.ccdf_fitted)
query("exp_share_over_75")(experiments.share_over_fitted)
query("case_terminals_fitted")(experiments.terminals_fitted)
query("exp_losses")(experiments.losses)
query("cross_validate_all")(experiments.every_pair)
EPS = (0.005, 0.01, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5)
GAMMAS = (1, 2, 3, 5, 8, 12, 16, 20)


def _sweep(spark, sf_dir, values, which):
    scored = cut(_standin(spark, sf_dir))
    runs = metrics.truth_runs(scored)
    parts = [metrics.recall_ccdf(metrics.ride_recall(construct.construct_rides(scored, **{"eps": 0.5} | {which: v}), runs)).select(F.lit(float(v)).alias(which), "x", "share") for v in values]
    out_ = parts[0]
    for p in parts[1:]:
        out_ = out_.unionByName(p)
    return out_


def _sweep_sql(values, which):
    steps, parts = {}, []
    for k, v in enumerate(values):
        steps[f"xe{k}"] = extended(v if which == "eps" else 0.5)
        steps[f"xr{k}"] = rides(f"xe{k}", 1 if which == "eps" else v)
        steps[f"xq{k}"] = recalls(f"xr{k}")
        parts.append(f"select {v}::double as {which}, x, share from (" + _CCDF.format(f"xq{k}") + ")")
    return build(" union all ".join(parts), steps)


QUERIES["exp_ccdf_eps"] = lambda s, d: plain(_sweep(s, d, EPS, "eps"))
ORACLES["exp_ccdf_eps"] = _sweep_sql(EPS, "eps")
QUERIES["exp_ccdf_gamma"] = lambda s, d: plain(_sweep(s, d, GAMMAS, "gamma"))
ORACLES["exp_ccdf_gamma"] = _sweep_sql(GAMMAS, "gamma")


def _terminals(spark, sf_dir):
    """Rides leaving two terminal areas, by where they end, with their share of main roads."""
    steps = _kept(spark, sf_dir)
    scored = _standin(spark, sf_dir, steps)
    return experiments.terminal_rides(spark, construct.construct_rides(scored, gamma=2), steps)


_AREA = "case when {c} in (0, 1, 10, 11) then 'station' when {c} in (88, 89, 98, 99) then 'port' when {c} // 10 >= 5 and {c} % 10 >= 5 then 'office' else 'suburb' end"
query("case_terminals", f"""select origin, "end", count(*) as rides, round(avg(main_share), 6) as main_share, max(n_units) as longest from (select {_AREA.format(c='o')} as origin, {_AREA.format(c='e')} as "end", n_units, main_share from (
  select taxi_id, traj_no, ride_id, arg_min(node0, seq) as o, arg_max(node1, seq) as e, max(n_units) as n_units, avg(main) as main_share from (select s.*, r.ride_id, r.n_units, (road_class = 'main')::int as main from steps s join (select * from rides2) r on s.taxi_id = r.taxi_id and s.traj_no = r.traj_no and s.unit_seq between unit_from and unit_to
  left join edges on s.edge_id = edges.edge_id) group by taxi_id, traj_no, ride_id)) where origin in ('station', 'port') group by origin, "end" """.replace("(select * from rides2)", "(" + rides("ext", 2) + ")"))(_terminals)


def _stream_rides(spark, sf_dir):
    """The stand-in's rides from a stream of pieces, each trajectory followed by the row that ends it."""
    scored = _standin(spark, sf_dir).select("taxi_id", "traj_no", "unit_seq", "detected", "confidence", F.col("t_to").alias("t"))
    over = scored.groupBy("taxi_id", "traj_no").agg(F.max("t").alias("t")).select("taxi_id", "traj_no", F.lit(None).cast("long").alias("unit_seq"), F.lit(False).alias("detected"), F.lit(None).cast("double").alias("confidence"), "t")
    path = scratch(spark, "pieces")
    scored.unionByName(over).write.parquet(path)
    return online.replay(online.rides_online(spark.readStream.schema(scored.schema).parquet(path)))


query("stream_rides", "select taxi_id, traj_no, unit_from, unit_to, n_units from rides")(_stream_rides)


def _stream_late(spark, sf_dir):
    """Events by whether they came in time: all of one replay are."""
    good, late = online.with_late_table(online.event_stream(spark, sf_dir), scratch(spark, "late"))
    return good.agg(F.count("*").alias("in_time")).join(late.agg(F.count("*").alias("late")), how="cross")  # one row each


query("stream_late", "select count(*) as in_time, cast(0 as bigint) as late from events")(_stream_late)
