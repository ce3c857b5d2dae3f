"""The same results in DuckDB SQL: named steps that refer to one another, and a builder that gathers what a query needs."""

from __future__ import annotations

import re

from offmeter.model import EARTH_KM

US = "epoch_us"


def km(a: str, b: str, c: str, d: str) -> str:
    return f"({2 * EARTH_KM} * asin(least(1.0, sqrt(pow(sin(radians({c} - {a}) / 2), 2) + cos(radians({a})) * cos(radians({c})) * pow(sin(radians({d} - {b}) / 2), 2)))))"


def lat(node: str) -> str:
    return f"(30.0::double + 0.003::double * (({node}) // 10))"


def lon(node: str) -> str:
    return f"(10.0::double + 0.003::double * (({node}) % 10))"


STEPS: dict[str, str] = {
    "ev": "select event_id, ts, user_id, event_type, value, cast(json_extract_string(props, '$.k') as bigint) as k from events",
    "c1_trace": f"select user_id as taxi_id, event_id as rec_id, ts as t, {lat('k')} as lat, {lon('k')} as lon, event_type in ('purchase', 'signup') as occupied from ev",
    "c1_meter": "select user_id as taxi_id, event_id as meter_id, ts as st, ts + to_microseconds(cast(round(value * 600000000.0) as bigint)) as et from ev where event_type = 'purchase'",
    "c2_drives": """select *, c1 + r1 + c2 + r2 as steps from (select *, abs(via % 10 - k % 10) as c1, abs(via // 10 - k // 10) as r1, abs(dst % 10 - via % 10) as c2, abs(dst // 10 - via // 10) as r2 from (
        select *, case when cls = 'V' then (37 * k + 11 * dst + 53) % 100 else dst end as via, case when cls = 'V' then 53 + (13 * event_id) % 34 else 25 + (13 * event_id) % 11 end as sec from (
        select *, case when event_type in ('purchase', 'click') or (event_type = 'view' and event_id % 4 = 0) then 'M' when event_type = 'signup' and user_id % 4 = 0 then 'F' else 'V' end as cls from (
        select *, lead(k) over w as dst, lead(ts) over w as nts from ev window w as (partition by user_id order by ts, event_id)) where dst is not null)))""",
    "c2_walk": """select *, case when s <= c1 + r1 then s else s - c1 - r1 end as own, case when s <= c1 + r1 then k else via end as a, case when s <= c1 + r1 then via else dst end as b,
        case when s <= c1 + r1 then c1 else c2 end as across from (select *, unnest(range(0, least(steps, (epoch_us(nts) - epoch_us(ts) - 1) // (sec * 1000000)) + 1)) as s from c2_drives)""",
    "c2_records": """select user_id as taxi_id, event_id * 1000 + s as rec_id, ts + to_microseconds(s * sec * 1000000) as t, 30.0::double + 0.003::double * (node // 10) + ((31 * event_id + 17 * s) % 21 - 10) * 3e-5::double as lat,
        10.0::double + 0.003::double * (node % 10) + ((29 * event_id + 23 * s) % 21 - 10) * 3e-5::double as lon, (cls in ('M', 'F')) <> ((7919 * event_id + 104729 * s) % 100 < case when user_id % 5 = 0 then 25 else 3 end) as occupied,
        node, cls, cls in ('M', 'F') as truth, event_id as drive from (select *, (a // 10 + sign(b // 10 - a // 10)::bigint * greatest(0, own - across)) * 10 + a % 10 + sign(b % 10 - a % 10)::bigint * least(own, across) as node from c2_walk)""",
    "c2_meter": "select taxi_id, drive as meter_id, min(t) as st, max(t) as et from c2_records where cls = 'M' group by taxi_id, drive",
    "c3_trace": f"select o_custkey as taxi_id, l_shipdate as t, {lat('l_partkey % 100')} as lat, {lon('l_partkey % 100')} as lon, l_returnflag = 'A' as occupied from lineitem join orders on l_orderkey = o_orderkey",
    "c3_meter": "select o_custkey as taxi_id, o_orderkey as meter_id, o_orderdate::timestamp as st, o_orderdate::timestamp + interval 45 days as et from orders",
    "nodes": f"select i as node_id, {lat('i')} as lat, {lon('i')} as lon from range(100) r(i)",
    "edges": f"select a.node_id * 100 + b.node_id as edge_id, a.node_id as src, b.node_id as dst, {km('a.lat', 'a.lon', 'b.lat', 'b.lon')} as len_km, case when (case when abs(a.node_id % 10 - b.node_id % 10) = 1 then a.node_id // 10 else a.node_id % 10 end) in (0, 4, 9) then 'main' else 'side' end as road_class, a.lat as a_lat, a.lon as a_lon, b.lat as b_lat, b.lon as b_lon from nodes a join nodes b on abs(a.node_id // 10 - b.node_id // 10) + abs(a.node_id % 10 - b.node_id % 10) = 1",
}


def merged(meter: str) -> str:
    return f"""select taxi_id, period, min(st) as st, max(et) as et, count(*) as n_meter from (select *, sum(fresh) over (partition by taxi_id order by st, et, meter_id rows unbounded preceding)::bigint as period from (
        select *, case when ahead is null or st > ahead then 1 else 0 end as fresh from (select *, max(et) over (partition by taxi_id order by st, et, meter_id rows between unbounded preceding and 1 preceding) as ahead from {meter}))) group by taxi_id, period"""


def located(trace: str, merged_name: str) -> str:
    return f"""select r.*, coalesce(r.t <= m.et, false) as metered, coalesce(m.period, 0) as period, coalesce(c.n, 0) as periods from {trace} r asof left join {merged_name} m on r.taxi_id = m.taxi_id and r.t >= m.st
        left join (select taxi_id, count(*) as n from {merged_name} group by taxi_id) c on r.taxi_id = c.taxi_id"""


def trajectories(loc: str, edges: str, gap: int | None, metered: bool = False) -> str:
    kept = f"select * from {loc} where {'metered' if metered else 'not metered'}" + (" and period > 0 and period < periods" if edges == "drop" else "")
    jump = "false" if gap is None else f"epoch_us(t) - epoch_us(lag(t) over w) > {gap * 1_000_000}"
    return f"""select * exclude (jump, g), dense_rank() over (partition by taxi_id order by period, g) as traj_no, row_number() over (partition by taxi_id, period, g order by t, rec_id) as seq from (
        select *, count_if(jump) over (partition by taxi_id, period order by t, rec_id rows unbounded preceding) as g from (select *, coalesce({jump}, false) as jump from ({kept}) window w as (partition by taxi_id, period order by t, rec_id)))"""


def legs(traj: str) -> str:
    lead = lambda c: f"lead({c}) over w"
    return f"""select *, cast(round({km('lat0', 'lon0', 'lat1', 'lon1')} * 1e6) as bigint) as mm, case when abs(node0 // 10 - node1 // 10) + abs(node0 % 10 - node1 % 10) = 1 then node0 * 100 + node1 end as edge_id from (
        select taxi_id, traj_no, seq, t as t0, {lead('t')} as t1, {lat('node')} as lat0, {lon('node')} as lon0, {lead(lat('node'))} as lat1, {lead(lon('node'))} as lon1, node as node0, {lead('node')} as node1, occupied as o0, {lead('occupied')} as o1, truth as truth0, {lead('truth')} as truth1
        from {traj} window w as (partition by taxi_id, traj_no order by seq)) where t1 is not null"""


PARTS = "partition by taxi_id, traj_no"
#: Matching to the nearest road, joined by shortest routes, on the network that is no grid.
STEPS |= {
    "bent_nodes": f"select node_id, lat + ((37 * node_id) % 11 - 5) * 1e-4::double as lat, lon + ((53 * node_id) % 13 - 6) * 1e-4::double as lon from nodes",
    "bent_pairs": "select a, a + step as b, step from (select i as a, unnest([1, 10, 11]) as step from range(100) r(i)) where a + step < 100 and (step = 10 or a % 10 < 9) and case when step = 11 then a % 3 = 0 else (a + a + step) % 7 <> 3 end",
    "bent_edges": f"""select src * 100 + dst as edge_id, src, dst, {km('a.lat', 'a.lon', 'b.lat', 'b.lon')} as len_km, a.lat as a_lat, a.lon as a_lon, b.lat as b_lat, b.lon as b_lon
        from (select a as src, b as dst from bent_pairs union all select b, a from bent_pairs) join bent_nodes a on src = a.node_id join bent_nodes b on dst = b.node_id""",
    "bent_records": f"select taxi_id, rec_id, t, n.lat + (r.lat - {lat('node')}) as lat, n.lon + (r.lon - {lon('node')}) as lon, occupied, truth from c2_records r join bent_nodes n on node = node_id where rec_id % 1000 % 3 = 0",
    "bent_loc": located("bent_records", "c2_merged"),
    "bent_traj": trajectories("bent_loc", "keep", 1800),
    "bent_near": f"""select * from (select *, row_number() over (partition by taxi_id, traj_no, seq order by round(dist_km, 9), edge_id) as rank from (select *, {km('lat', 'lon', 'plat', 'plon')} as dist_km from (
        select p.*, a_lat + share * (b_lat - a_lat) as plat, a_lon + share * (b_lon - a_lon) as plon from (select p.*, e.*, greatest(0.0, least(1.0, (((p.lon - a_lon) * cos(radians(a_lat))) * ((b_lon - a_lon) * cos(radians(a_lat))) + (p.lat - a_lat) * (b_lat - a_lat))
        / (pow((b_lon - a_lon) * cos(radians(a_lat)), 2) + pow(b_lat - a_lat, 2)))) as share from bent_traj p join bent_edges e on abs(p.lat - (a_lat + b_lat) / 2) < 0.008 and abs(p.lon - (a_lon + b_lon) / 2) < 0.008) p)) where dist_km <= 0.15) where rank = 1""",
    "bent_walks": """select src, dst, km, mm, path from (select *, row_number() over (partition by src, dst order by round(km, 9), path) as rank from (
        select node_id as src, node_id as dst, 0.0::double as km, 0::bigint as mm, []::bigint[] as path from bent_nodes union all select src, dst, len_km, cast(round(len_km * 1e6) as bigint), [edge_id] from bent_edges where len_km <= 1.0
        union all select a.src, b.dst, a.len_km + b.len_km, cast(round(a.len_km * 1e6) + round(b.len_km * 1e6) as bigint), [a.edge_id, b.edge_id] from bent_edges a join bent_edges b on a.dst = b.src where a.len_km + b.len_km <= 1.0
        union all select a.src, c.dst, a.len_km + b.len_km + c.len_km, cast(round(a.len_km * 1e6) + round(b.len_km * 1e6) + round(c.len_km * 1e6) as bigint), [a.edge_id, b.edge_id, c.edge_id] from bent_edges a join bent_edges b on a.dst = b.src join bent_edges c on b.dst = c.src where a.len_km + b.len_km + c.len_km <= 1.0
        union all select a.src, d.dst, a.len_km + b.len_km + c.len_km + d.len_km, cast(round(a.len_km * 1e6) + round(b.len_km * 1e6) + round(c.len_km * 1e6) + round(d.len_km * 1e6) as bigint), [a.edge_id, b.edge_id, c.edge_id, d.edge_id]
          from bent_edges a join bent_edges b on a.dst = b.src join bent_edges c on b.dst = c.src join bent_edges d on c.dst = d.src where a.len_km + b.len_km + c.len_km + d.len_km <= 1.0)) where rank = 1""",
    "bent_cands": "",
    "bent_moves": f"""select p.taxi_id, p.traj_no, p.n, p.rank as i, q.rank as j, -abs(case when p.edge_id = q.edge_id and (q.share - p.share) * p.len_km >= -0.02 then greatest(0.0, (q.share - p.share) * p.len_km) else (1 - p.share) * p.len_km + k.km + q.share * q.len_km end
        - {km('p.lat', 'p.lon', 'q.lat', 'q.lon')}) / 0.05 - ln(0.05) as move from bent_cands p join bent_cands q on p.taxi_id = q.taxi_id and p.traj_no = q.traj_no and q.n = p.n + 1 left join bent_walks k on p.dst = k.src and q.src = k.dst""",
    "bent_pairs_of_records": "select taxi_id, traj_no, seq, t as t0, plat as lat0, plon as lon0, edge_id as e0, share as s0, len_km as l0, dst as d0, occupied as o0, truth as truth0, "
        + ", ".join(f"lead({c}) over w as {n}" for c, n in (("seq", "next_seq"), ("t", "t1"), ("plat", "lat1"), ("plon", "lon1"), ("edge_id", "e1"), ("share", "s1"), ("len_km", "l1"), ("src", "f1"), ("occupied", "o1"), ("truth", "truth1")))
        + " from bent_near window w as (partition by taxi_id, traj_no order by seq)",
    "bent_joined": """select p.*, e0 = e1 and (s1 - s0) * l0 >= -0.02 as stays, path, k.mm as between_mm, cast(round(greatest(0.0, (s1 - s0) * l0) * 1e6) as bigint) as stay_mm, cast(round(greatest(0.0, (1 - s0) * l0) * 1e6) as bigint) as out_mm,
        cast(round(greatest(0.0, s1 * l1) * 1e6) as bigint) as in_mm from bent_pairs_of_records p left join bent_walks k on d0 = k.src and f1 = k.dst where t1 is not null""",
    "bent_driven": """select *, case when stays then stay_mm else out_mm + between_mm + in_mm end as mm, case when stays then (case when stay_mm > 0 then [e0] else [] end)
        else (case when out_mm > 0 then [e0] else [] end) || path || (case when in_mm > 0 then [e1] else [] end) end as own from bent_joined where stays or path is not null""",
    "bent_legs": """select * exclude (traj_no, fresh), sum(fresh) over (partition by taxi_id order by traj_no, seq rows unbounded preceding)::bigint as traj_no from (
        select *, case when lag(traj_no) over w = traj_no and lag(next_seq) over w = seq then 0 else 1 end as fresh from bent_driven window w as (partition by taxi_id order by traj_no, seq))""",
    "bent_steps": "select *, null::bigint as edge_id, coalesce(sum(mm) over (partition by taxi_id, traj_no order by seq rows between unbounded preceding and 1 preceding), 0)::bigint // 1000000 as unit_seq from bent_legs",
    "bent_roads": """select taxi_id, traj_no, unit_seq, seq, edge_id, row_number() over (partition by taxi_id, traj_no, unit_seq order by seq, k) as pos from (select *, lag(edge_id) over (partition by taxi_id, traj_no, unit_seq order by seq, k) as before from (
        select taxi_id, traj_no, unit_seq, seq, unnest(own) as edge_id, generate_subscripts(own, 1) as k from bent_steps)) where before is null or before <> edge_id or k > 1""",
}
STEPS |= {f"c{k}_merged": merged(f"c{k}_meter") for k in (1, 2, 3)}
STEPS |= {"c1_loc": located("c1_trace", "c1_merged"), "c2_loc": located("c2_records", "c2_merged"), "c3_loc": located("c3_trace", "c3_merged")}
STEPS |= {
    "traj_drop": trajectories("c2_loc", "drop", None),
    "traj": trajectories("c2_loc", "keep", 1800),
    "traj_met": trajectories("c2_loc", "keep", None, True),
    "c1_traj": trajectories("c1_loc", "keep", None),
    "legs": legs("traj"),
    "steps": f"select *, coalesce(sum(mm) over ({PARTS} order by seq rows between unbounded preceding and 1 preceding), 0)::bigint // 1000000 as unit_seq from legs",
    "steps_time": f"select *, (epoch_us(t0) - min(epoch_us(t0)) over ({PARTS})) // 300000000 as unit_seq from legs",
    "steps_records": "select *, (seq - 1) // 4 as unit_seq from legs",
    "bends": """select taxi_id, traj_no, unit_seq, sum(coalesce(pow(radians(least(abs(nb - bearing), 360 - abs(nb - bearing))) / (mm / 1e6), 2), 0.0)) as bend from (select *, lead(bearing) over (partition by taxi_id, traj_no, unit_seq order by seq) as nb from (
        select *, case when b < 0 then b + 360 else b end as bearing from (select *, degrees(atan2((lon1 - lon0) * cos(radians((lat0 + lat1) / 2)), lat1 - lat0)) as b from steps where mm > 0))) group by all""",
    "pairs": "select * from (select taxi_id, traj_no, unit_seq, edge_id as edge, lead(edge_id) over (partition by taxi_id, traj_no, unit_seq order by seq) as follower from steps where edge_id is not null) where follower is not null",
}


def units(steps: str) -> str:
    share = lambda p: f"(sum({p}0::int) + arg_max({p}1::int, seq)) / (count(*) + 1)::double"
    return f"""select taxi_id, traj_no, unit_seq, min(t0) as t_from, max(t1) as t_to, count(*) + 1 as n_rec, sum(mm)::bigint as mm, arg_min(lat0, seq) as lat0, arg_min(lon0, seq) as lon0, arg_max(lat1, seq) as lat1, arg_max(lon1, seq) as lon1,
        count(edge_id) as n_edges, {share('o')} as occupied_share, {share('truth')} as truth_share from {steps} group by taxi_id, traj_no, unit_seq"""


STEPS["bent_cands"] = "select *, dense_rank() over (partition by taxi_id, traj_no order by seq) as n, -0.5 * pow(dist_km / 0.02, 2) - ln(0.02 * sqrt(2 * pi())) as emit from (" + STEPS["bent_near"].removesuffix("rank = 1") + "rank <= 8)"
#: The best hidden path: every step keeps, for each candidate, the best way to it; where none can be reached a part ends at its best candidate.
VITERBI = """v(taxi_id, traj_no, n, rank, score, part, path) as (select taxi_id, traj_no, n, rank, emit, 0::bigint, [{'seq': seq, 'rank': rank, 'part': 0::bigint}] from bent_cands where n = 1
  union all select taxi_id, traj_no, n, rank, case when reached then best + emit else emit end, part, path || [{'seq': seq, 'rank': rank, 'part': part}] from (
    select c.taxi_id, c.traj_no, c.n, c.rank, c.seq, c.emit, v.path, v.part + case when max((move is not null)::int) over t = 1 then 0 else 1 end as part, max((move is not null)::int) over t = 1 as reached, round(v.score + move, 9) as best, move,
      row_number() over (partition by c.taxi_id, c.traj_no, c.rank order by round(v.score + move, 9) desc nulls last, v.rank) as nth, row_number() over (partition by c.taxi_id, c.traj_no, c.rank order by round(v.score, 9) desc, v.rank) as last_nth
    from v join bent_cands c on c.taxi_id = v.taxi_id and c.traj_no = v.traj_no and c.n = v.n + 1 left join bent_moves m on m.taxi_id = v.taxi_id and m.traj_no = v.traj_no and m.n = v.n and m.i = v.rank and m.j = c.rank
    window t as (partition by c.taxi_id, c.traj_no)) where case when reached then nth = 1 and move is not null else last_nth = 1 end),
ends as (select taxi_id, traj_no, unnest(path) as p from (select *, row_number() over (partition by taxi_id, traj_no order by n desc, round(score, 9) desc, rank) as nth from v) where nth = 1)
select c.taxi_id, c.traj_no, c.seq, p.part as part, edge_id, round(share, 6) as share, round(plat, 6) as plat, round(plon, 6) as plon from ends e join bent_cands c on c.taxi_id = e.taxi_id and c.traj_no = e.traj_no and c.seq = p.seq and c.rank = p.rank"""
def hidden_steps() -> str:
    """VITERBI without its last select, then the steps between the chosen candidates, part by part, up to hm_legs."""
    chosen = "select c.*, p.part as part from ends e join bent_cands c on c.taxi_id = e.taxi_id and c.traj_no = e.traj_no and c.seq = p.seq and c.rank = p.rank"
    pairs = STEPS["bent_pairs_of_records"].replace("select taxi_id, traj_no, seq,", "select taxi_id, traj_no, part, seq,").replace("from bent_near window w as (partition by taxi_id, traj_no order", "from hm window w as (partition by taxi_id, traj_no, part order")
    legs_ = STEPS["bent_legs"].replace("bent_driven", "hm_driven").replace("order by traj_no, seq", "order by traj_no, part, seq").replace("lag(traj_no) over w = traj_no and", "lag(traj_no) over w = traj_no and lag(part) over w = part and")
    named = {"hm": chosen, "hm_pairs": pairs, "hm_joined": STEPS["bent_joined"].replace("bent_pairs_of_records", "hm_pairs"), "hm_driven": STEPS["bent_driven"].replace("bent_joined", "hm_joined"), "hm_legs": legs_}
    return VITERBI[: VITERBI.index("\nselect c.taxi_id")] + ",\n" + ",\n".join(f"{k} as ({v})" for k, v in named.items())


#: The same on the grid.
STEPS |= {name.replace("bent_", "grid_"): STEPS[name].replace("bent_traj", "traj").replace("bent_edges", "edges").replace("bent_nodes", "nodes").replace("bent_", "grid_") for name in ("bent_cands", "bent_moves", "bent_walks")}
STEPS["bent_units"] = units("bent_steps").replace("count(edge_id) as n_edges,", "0 as no_edges,")
CHORD = km("lat0", "lon0", "lat1", "lon1")
STEPS |= {
    "units": units("steps"),
    "units_time": units("steps_time"),
    "units_records": units("steps_records"),
    "feats": f"""select u.*, mm / 1e6 as km, case when epoch_us(t_to) > epoch_us(t_from) then mm / 1e6 / ((epoch_us(t_to) - epoch_us(t_from)) / 1e6 / 3600) end as speed, case when {CHORD} > 1e-9 then greatest(1.0, mm / 1e6 / {CHORD}) end as arc_chord,
        case when {CHORD} > 1e-9 then coalesce(bend, 0.0) / {CHORD} end as curvature, (epoch_us(t_to) // 1000000) % 86400 // 1800 as slot from units u left join bends using (taxi_id, traj_no, unit_seq)""",
    "labelled": "select *, (occupied_share >= 0.5)::int as label, truth_share >= 0.5 as truth from feats",
    "freq": "select edge, follower, n, n / sum(n) over (partition by edge) as fr from (select edge, follower, count(*) as n from pairs group by all)",
    "freq_label": "select label, edge, follower, n, n / sum(n) over (partition by label, edge) as fr from (select label, edge, follower, count(*) as n from pairs join labelled using (taxi_id, traj_no, unit_seq) group by all)",
    "scores": """select u.*, coalesce(so / nullif(n_edges, 0), 0.0) as fr_o, coalesce(sv / nullif(n_edges, 0), 0.0) as fr_v, coalesce(so / nullif(np, 0), 0.0) as fr_o_pairs from labelled u left join (
        select taxi_id, traj_no, unit_seq, count(*) as np, sum(coalesce(o.fr, 0.0)) as so, sum(coalesce(v.fr, 0.0)) as sv from pairs p left join (select * from freq_label where label = 1) o on p.edge = o.edge and p.follower = o.follower
        left join (select * from freq_label where label = 0) v on p.edge = v.edge and p.follower = v.follower group by all) using (taxi_id, traj_no, unit_seq)""",
    "cheat": "select taxi_id, count_if(label = 1) as n_occupied, count_if(label = 0) as n_vacant, count_if(label = 1) / nullif(count_if(label = 0), 0)::double as frequency from labelled group by taxi_id",
    "standin": "select *, likelihood >= 0.5 as detected, (1 + fr_o - fr_v) * likelihood as confidence from (select *, round(1 / (1 + exp(-(coalesce(speed, 0) - 26) / 4)), 6) as likelihood from scores)",
    "rel": "select taxi_id, count(*) as n_metered, avg(occupied::int) as reliability from c2_loc where metered group by taxi_id",
    "truth_runs": f"select taxi_id, traj_no, min(unit_seq) as true_from, max(unit_seq) as true_to from (select *, sum((not truth)::int) over ({PARTS} order by unit_seq) as island from standin) where truth group by taxi_id, traj_no, island",
}


def extended(eps: float | None) -> str:
    if eps is None:
        return "select *, detected as occupied from standin"
    return f"""select *, detected or (gap > 0 and lf = 0) or (gap < everything and rf = 0) as occupied from (select *, sum(fail) over ({PARTS}, gap order by unit_seq rows unbounded preceding) as lf, sum(fail) over ({PARTS}, gap order by unit_seq desc rows unbounded preceding) as rf from (
        select *, sum(detected::int) over ({PARTS} order by unit_seq rows unbounded preceding) as gap, sum(detected::int) over ({PARTS}) as everything, (not detected and not (confidence >= {eps}))::int as fail from standin))"""


def rides(source: str, gamma: float, size: str = "n_units") -> str:
    return f"""select *, row_number() over ({PARTS} order by unit_from) as ride_id from (select taxi_id, traj_no, min(unit_seq) as unit_from, max(unit_seq) as unit_to, count(*) as n_units, sum(mm)::bigint as mm, min(t_from) as t_from, max(t_to) as t_to from (
        select *, sum((not occupied)::int) over ({PARTS} order by unit_seq rows unbounded preceding) as island from {source}) where occupied group by taxi_id, traj_no, island) where {size} >= {gamma}"""


def recalls(rides_name: str) -> str:
    return f"""select * exclude (rank), overlap / n_units::double as recall_constructed, coalesce(overlap / (true_to - true_from + 1)::double, 0.0) as recall_truth from (select *, row_number() over ({PARTS}, ride_id order by overlap desc, true_from nulls first) as rank from (
        select r.*, true_from, true_to, coalesce(least(unit_to, true_to) - greatest(unit_from, true_from) + 1, 0) as overlap from {rides_name} r left join truth_runs t on r.taxi_id = t.taxi_id and r.traj_no = t.traj_no and true_from <= unit_to and unit_from <= true_to)) where rank = 1"""


STEPS |= {"ext": extended(0.5), "ext_none": extended(None), "rides": rides("ext", 1), "rides3": rides("ext", 3), "rides_km": rides("ext", 2.0, "mm / 1e6"), "rides_none": rides("ext_none", 1), "recalls": recalls("rides")}


def counted(sql: str) -> str:
    """count_if(x) as count(nullif(x, false)), whose type is bigint."""
    out, at = "", 0
    for m in re.finditer(r"\bcount_if\(", sql):
        if m.start() < at:
            continue
        depth, end = 1, m.end()
        while depth:
            depth += {"(": 1, ")": -1}.get(sql[end], 0)
            end += 1
        out += sql[at : m.start()] + "count(nullif(" + sql[m.end() : end - 1] + ", false))"
        at = end
    return out + sql[at:]


def build(query: str, more: dict[str, str] | None = None) -> str:
    """The query with the steps that it needs, in order, as common table expressions."""
    steps = STEPS | (more or {})
    order: list[str] = []

    def visit(text: str, above: tuple[str, ...] = ()) -> None:
        for name in dict.fromkeys(re.findall(r"\b(?:from|join)\s+(\w+)", text)):
            if name in steps and name not in order and name not in above:
                visit(steps[name], (*above, name))
                order.append(name)

    if query.startswith("with "):
        return counted(query)
    visit(query)
    return counted(("with " + ",\n".join(f"{n} as materialized ({steps[n]})" for n in order) + "\n" if order else "") + query)


def out(spec: str, source: str, tail: str = "") -> str:
    """A select of 'name kind' items: i whole, d rounded to six places, t micros, b 0 or 1, s as it is."""
    forms = {"i": "cast({} as bigint)", "d": "round(cast({} as double), 6)", "t": "epoch_us({})", "b": "cast({} as bigint)", "s": "{}"}
    return "select " + ", ".join(f"{forms[k].format(n)} as {n}" for n, k in (x.split() for x in spec.split(", "))) + f" from {source} {tail}"
