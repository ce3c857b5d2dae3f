"""Aligning records to roads: candidates, nearest road, grid snap, hidden-path matching and route joining."""

from __future__ import annotations

from functools import cached_property

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from offmeter.functions.geo import emission, great_circle_km, project_point, transition
from offmeter.model import BROADCAST_ROWS, MatchConfig
from offmeter.operators import hidden
from offmeter.sources.carriers import LAT0, LON0, STEP
from offmeter.sources.tables import cut

KEYS = ("taxi_id", "traj_no", "seq")
STEP_COLUMNS = ("t0", "t1", "lat0", "lon0", "lat1", "lon1", "o0", "o1", "truth0", "truth1", "mm", "route")


def _cell(lat: str, lon: str):
    return F.floor(F.col(lat) / STEP), F.floor(F.col(lon) / STEP)


def _cells_of(edges: DataFrame, radius_km: float) -> DataFrame:
    """edge_id, cx, cy of every cell that a road's bounding box, widened by the radius, touches."""
    north, east = radius_km / 111.0, F.lit(radius_km / 111.0) / F.cos(F.radians(F.greatest(F.abs("a_lat"), F.abs("b_lat"))))
    span = lambda a, b, more: F.explode(F.sequence(F.floor((F.least(a, b) - more) / STEP), F.floor((F.greatest(a, b) + more) / STEP)))
    return edges.select("*", span("a_lat", "b_lat", F.lit(north)).alias("cx")).select("*", span("a_lon", "b_lon", east).alias("cy")).select("edge_id", "cx", "cy")


def candidates(points: DataFrame, edges: DataFrame, config: MatchConfig = MatchConfig()) -> DataFrame:
    """The nearest roads within the radius of each point, at most max_candidates, ranked by distance and edge_id.

    Roads (with end points a_lat.. b_lon) go to all cells near them, points to one cell: an equi join.
    """
    roads = _cells_of(edges, config.radius).join(edges.select("edge_id", "src", "dst", "len_km", "a_lat", "a_lon", "b_lat", "b_lon"), "edge_id")
    if edges.count() <= BROADCAST_ROWS // 10:
        roads = F.broadcast(roads)
    cx, cy = _cell("lat", "lon")
    both = points.withColumns({"cx": cx, "cy": cy}).join(roads, ["cx", "cy"])
    share, plat, plon = project_point("lat", "lon", "a_lat", "a_lon", "b_lat", "b_lon")
    both = both.withColumns({"share": share, "plat": plat, "plon": plon}).withColumn("dist_km", great_circle_km("lat", "lon", "plat", "plon")).where(F.col("dist_km") <= config.radius)
    w = Window.partitionBy(*KEYS).orderBy(F.round("dist_km", 9), "edge_id")
    return both.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= config.max_candidates).drop("cx", "cy")


def match_nearest(points: DataFrame, edges: DataFrame, config: MatchConfig = MatchConfig()) -> DataFrame:
    """The nearest road alone, no hidden path."""
    return candidates(points, edges, config).where("rank = 1").drop("rank")


def match_snap(points: DataFrame) -> DataFrame:
    """Exact snap to the grid's nodes: adds node, mlat, mlon."""
    node = F.round((F.col("lat") - LAT0) / STEP).cast("long") * 10 + F.round((F.col("lon") - LON0) / STEP).cast("long")
    return points.withColumn("node", node).withColumns({"mlat": F.lit(LAT0) + F.lit(STEP) * F.floor(F.col("node") / 10), "mlon": F.lit(LON0) + F.lit(STEP) * (F.col("node") % 10)})


def bounded_paths(edges: DataFrame, max_km: float) -> DataFrame:
    """src, dst, km, path (edge ids) of the shortest route of every pair within max_km; a node reaches itself by no edge.

    Rounds go on until no route gets shorter; equal routes are told apart by their edge ids.
    """
    e = edges.select(F.col("src").alias("mid"), F.col("dst").alias("to"), "edge_id", "len_km")
    nodes = edges.select(F.col("src").alias("src")).union(edges.select("dst")).distinct()
    none = F.array().cast("array<long>")
    best = nodes.select("src", F.col("src").alias("dst"), F.lit(0.0).alias("km"), none.alias("path"))
    frontier = known = cut(best)
    while not frontier.isEmpty():
        step = frontier.join(e, F.col("dst") == F.col("mid")).select("src", F.col("to").alias("dst"), (F.col("km") + F.col("len_km")).alias("km"), F.concat("path", F.array("edge_id")).alias("path")).where(F.col("km") <= max_km)
        order = F.struct(F.round("km", 9), "path")
        step = step.groupBy("src", "dst").agg(F.min_by(F.struct("km", "path"), order).alias("p")).select("src", "dst", "p.*")
        old = known.select("src", "dst", F.col("km").alias("old_km"))
        frontier = cut(step.join(old, ["src", "dst"], "left").where("old_km is null or km < old_km - 1e-9").drop("old_km"))
        known = cut(known.unionByName(frontier).groupBy("src", "dst").agg(F.min_by(F.struct("km", "path"), order).alias("p")).select("src", "dst", "p.*"))
    return known


class Network:
    """Directed roads (edge_id, src, dst, len_km, road_class and end points) and the routes between their nodes, made once."""

    def __init__(self, edges: DataFrame, max_route_km: float = 1.0):
        self.edges, self.max_route_km = edges, max_route_km

    @cached_property
    def small(self) -> bool:
        """Whether tables with a row for each road may be broadcast."""
        return self.edges.count() <= BROADCAST_ROWS // 10

    def roads(self, prefix: str) -> DataFrame:
        """The roads with prefixed columns, marked for broadcast if they are few."""
        found = self.edges.select(*[F.col(c).alias(f"{prefix}_{c}") for c in ("edge_id", "src", "dst", "len_km", "a_lat", "a_lon", "b_lat", "b_lon")])
        return F.broadcast(found) if self.small else found

    @cached_property
    def few_routes(self) -> bool:
        """Whether the routes with their roads may be broadcast."""
        return self.paths.count() <= BROADCAST_ROWS // 10

    @cached_property
    def paths(self) -> DataFrame:
        return bounded_paths(self.edges, self.max_route_km)

    def tables(self, radius: float) -> hidden.Roads | None:
        """Roads, their cells and the routes' lengths for every worker; None if any of them has too many rows for that."""
        if not self.small or self.paths.count() > BROADCAST_ROWS:
            return None
        cells = _cells_of(self.edges, radius)
        if cells.count() > BROADCAST_ROWS:
            return None
        edges = self.edges.select("edge_id", "src", "dst", "len_km", "a_lat", "a_lon", "b_lat", "b_lon")
        return hidden.Roads.of(edges.collect(), cells.collect(), self.paths.select("src", "dst", "km").collect())

    def driven(self, radius: float) -> tuple[hidden.Roads, hidden.Routes] | None:
        """Those tables and the routes' roads; None if there are too many for that."""
        roads = self.tables(radius) if self.few_routes else None
        return roads and (roads, hidden.Routes.of(roads, self.edges.select("edge_id", "src", "dst").collect(), self.paths.select("src", "dst", "path").collect()))

    @cached_property
    def routes(self) -> DataFrame:
        """p_src, p_dst, p_km, p_roads: the routes with the geometry of their roads, to be joined (never collected)."""
        rows = self.paths.select("src", "dst", "km", F.posexplode_outer("path").alias("pos", "edge_id")).join(self.edges.select("edge_id", "len_km", "a_lat", "a_lon", "b_lat", "b_lon"), "edge_id", "left")
        road = F.struct("edge_id", F.round(F.col("len_km") * 1e6).cast("long").alias("mm"), F.col("a_lat").alias("lat0"), F.col("a_lon").alias("lon0"), F.col("b_lat").alias("lat1"), F.col("b_lon").alias("lon1"))
        listed = F.array_sort(F.collect_list(F.when(F.col("edge_id").isNotNull(), F.struct("pos", road.alias("road")))))
        grouped = rows.groupBy("src", "dst").agg(F.first("km").alias("p_km"), F.transform(listed, lambda x: x["road"]).alias("p_roads"))
        return cut(grouped.select(F.col("src").alias("p_src"), F.col("dst").alias("p_dst"), "p_km", "p_roads"))


def viterbi(emissions: list[np.ndarray], transitions: list[np.ndarray]) -> tuple[list[int], int]:
    """(the best state of every step, steps covered); -inf marks what cannot be.  It ends where no state can be reached.

    Scores are compared to nine places, and the first of equals is taken.
    """
    score, back = emissions[0], []
    for e, t in zip(emissions[1:], transitions):
        total = np.round(score[:, None] + t, 9)
        if not np.isfinite(total).any():
            break
        back.append(total.argmax(axis=0))
        score = total.max(axis=0) + e
    state = int(np.round(score, 9).argmax())
    out = [state]
    for b in reversed(back):
        state = int(b[state])
        out.append(state)
    return out[::-1], len(out)


def transitions(found: DataFrame, network: Network, config: MatchConfig) -> DataFrame:
    """m_taxi, m_traj, m_seq, i, j, move: log density of going from candidate i of a record to candidate j of the next; no row where no route is."""
    one = F.struct("rank", "edge_id", "src", "dst", "len_km", "share")
    records = found.groupBy(*KEYS).agg(F.first("lat").alias("lat"), F.first("lon").alias("lon"), F.array_sort(F.collect_list(one)).alias("c"))
    w = Window.partitionBy("taxi_id", "traj_no").orderBy("seq")
    both = records.withColumns({"lat1": F.lead("lat").over(w), "lon1": F.lead("lon").over(w), "d": F.lead("c").over(w)}).where("d is not null")
    both = both.withColumn("straight", great_circle_km("lat", "lon", "lat1", "lon1")).select(*KEYS, "straight", F.explode("c").alias("a"), "d").select(*KEYS, "straight", "a", F.explode("d").alias("b"))
    pairs = both.withColumns({"from__": F.col("a.dst"), "to__": F.col("b.src")})
    p = network.routes.select("p_src", "p_dst", "p_km")
    joined = pairs.join(p, (F.col("from__") == F.col("p_src")) & (F.col("to__") == F.col("p_dst")), "left")
    route = route_km(F.col("a.edge_id") == F.col("b.edge_id"), F.col("a.share"), F.col("b.share"), F.col("a.len_km"), F.col("b.len_km"), F.col("p_km"), config.backward_km)
    return joined.select(*[F.col(k).alias(n) for k, n in zip(KEYS, ("m_taxi", "m_traj", "m_seq"))], F.col("a.rank").alias("i"), F.col("b.rank").alias("j"), transition(route, F.col("straight"), config.beta).alias("move")).where("move is not null")


def route_km(same: Column, s0: Column, s1: Column, len0: Column, len1: Column, between: Column, backward_km: float) -> Column:
    """Driven length from a place on one road to a place on another; on one road a step back within backward_km counts as standing."""
    stays = same & ((s1 - s0) * len0 >= F.lit(-backward_km))
    return F.when(stays, F.greatest(F.lit(0.0), (s1 - s0) * len0)).otherwise((F.lit(1.0) - s0) * len0 + between + s1 * len1)


def match_hmm(points: DataFrame, network: Network, config: MatchConfig = MatchConfig()) -> DataFrame:
    """taxi_id, traj_no, seq, part, edge_id, share, plat, plon: the most likely road of every record that has a candidate.

    A trajectory breaks into parts where no candidate of the next record can be reached within the network's longest route.
    With a network that fits every worker, many trajectories are matched at once where they are.  With a larger one, routes are
    joined to candidate pairs, and only the best-path search runs in Python, by trajectory.
    """
    roads = network.tables(config.radius)
    if roads is not None:
        matched = "taxi_id long, traj_no long, seq long, part long, edge_id long, share double, plat double, plon double"
        return hidden.in_order(points.select(*_long_keys(), "lat", "lon"), ("taxi_id", "traj_no"), ("seq",)).mapInArrow(lambda batches: hidden.match(batches, roads, config), matched)
    return match_hmm_joined(points, network, config)


def _long_keys() -> list[Column]:
    return [F.col(c).cast("long").alias(c) for c in KEYS]


def match_hmm_joined(points: DataFrame, network: Network, config: MatchConfig = MatchConfig()) -> DataFrame:
    """match_hmm by joins, for networks of any size."""
    found = candidates(points, network.edges, config).select(*KEYS, "lat", "lon", "edge_id", "src", "dst", "len_km", "share", "plat", "plon", "dist_km", "rank")
    states = found.select(*KEYS, "rank", "edge_id", "share", "plat", "plon", emission(F.col("dist_km"), config.sigma).alias("emit"))
    schema = "taxi_id long, traj_no long, seq long, part long, edge_id long, share double, plat double, plon double"

    def solve(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left):
            return pd.DataFrame(columns=[x.split()[0] for x in schema.split(", ")])
        left = left.sort_values(["seq", "rank"])
        seq, emit = left["seq"].to_numpy(), left["emit"].to_numpy()
        first = np.flatnonzero(np.diff(seq, prepend=seq[0] - 1))
        stops = np.append(first[1:], len(seq))
        step = {s: k for k, s in enumerate(seq[first].tolist())}
        emissions = [emit[a:b] for a, b in zip(first, stops)]
        moves = [np.full((len(a), len(b)), -np.inf) for a, b in zip(emissions, emissions[1:])]
        for s, i, j, m in zip(right["m_seq"].tolist(), right["i"].tolist(), right["j"].tolist(), right["move"].tolist()):
            moves[step[s]][i - 1, j - 1] = m
        chosen, part, at = [], [], 0
        while at < len(emissions):
            path, n = viterbi(emissions[at:], moves[at:])
            chosen += [first[at + k] + state for k, state in enumerate(path)]
            part += [(len(part) and part[-1] + 1)] * n
            at += n
        out = left.iloc[chosen][["taxi_id", "traj_no", "seq", "edge_id", "share", "plat", "plon"]]
        out.insert(3, "part", part)
        return out

    return states.groupBy("taxi_id", "traj_no").cogroup(transitions(found, network, config).groupBy("m_taxi", "m_traj")).applyInPandas(solve, schema)


def connect(matched: DataFrame, network: Network, config: MatchConfig = MatchConfig()) -> DataFrame:
    """One row for each step between consecutive match points that a route joins, as fragment.legs gives them, with the driven roads.

    matched has the records' columns, traj_no, seq, part, edge_id, share, plat, plon.  route lists the road pieces driven
    (edge_id, mm, ends), so that lengths and shapes follow the roads; pieces of no length are left out.  Where no route joins two
    records the trajectory breaks: traj_no counts what is left, by taxi.
    """
    w = Window.partitionBy("taxi_id", "traj_no", "part").orderBy("seq")
    carried = {"t1": "t", "next_seq": "seq", "lat1": "plat", "lon1": "plon", "e1": "edge_id", "s1": "share", "o1": "occupied"} | ({"truth1": "truth"} if "truth" in matched.columns else {})
    m = matched.withColumns({k: F.lead(v).over(w) for k, v in carried.items()}).where("t1 is not null")
    m = m.withColumnsRenamed({"t": "t0", "plat": "lat0", "plon": "lon0", "edge_id": "e0", "share": "s0", "occupied": "o0"} | ({"truth": "truth0"} if "truth" in matched.columns else {}))
    joined = _along(m, network, config)
    kept = [c for c in (*KEYS, "part", "next_seq", *STEP_COLUMNS) if c in joined.columns]
    by_taxi = Window.partitionBy("taxi_id").orderBy("traj_no", "part", "seq")
    here, before = F.struct("traj_no", "part", "seq"), F.lag(F.struct("traj_no", "part", "next_seq")).over(by_taxi)
    return joined.select(*kept).withColumn("fresh", F.coalesce(here != before, F.lit(True)).cast("long")).withColumn("traj_no", F.sum("fresh").over(by_taxi.rowsBetween(Window.unboundedPreceding, 0))).drop("part", "next_seq", "fresh")


def _along(m: DataFrame, network: Network, config: MatchConfig) -> DataFrame:
    """Adds mm and route to steps from (e0, s0, lat0, lon0) to (e1, s1, lat1, lon1); those that no route joins are left out."""
    m = m.join(network.roads("a"), F.col("e0") == F.col("a_edge_id")).join(network.roads("b"), F.col("e1") == F.col("b_edge_id"))
    routes = F.broadcast(network.routes) if network.few_routes else network.routes
    m = m.join(routes, (F.col("a_dst") == F.col("p_src")) & (F.col("b_src") == F.col("p_dst")), "left")
    same, ahead = F.col("e0") == F.col("e1"), (F.col("s1") - F.col("s0")) * F.col("a_len_km")
    stays = same & (ahead >= F.lit(-config.backward_km))
    whole = lambda km: F.round(F.greatest(F.lit(0.0), km) * 1e6).cast("long")
    piece = lambda e, mm, *ends: F.struct(F.col(e).alias("edge_id"), mm.alias("mm"), *[F.col(c).alias(n) for c, n in zip(ends, ("lat0", "lon0", "lat1", "lon1"))])
    along = F.array(piece("e0", whole(ahead), "lat0", "lon0", "lat1", "lon1"))
    out = piece("e0", whole((F.lit(1.0) - F.col("s0")) * F.col("a_len_km")), "lat0", "lon0", "a_b_lat", "a_b_lon")
    into = piece("e1", whole(F.col("s1") * F.col("b_len_km")), "b_a_lat", "b_a_lon", "lat1", "lon1")
    route = F.filter(F.when(stays, along).otherwise(F.concat(F.array(out), F.col("p_roads"), F.array(into))), lambda x: x["mm"] > 0)
    return m.withColumn("route", route).withColumn("mm", F.aggregate("route", F.lit(0).cast("long"), lambda n, x: n + x["mm"])).where("route is not null")


def match_nearest_points(points: DataFrame, network: Network, config: MatchConfig = MatchConfig()) -> DataFrame:
    """The nearest road of each record in the shape that connect takes: every trajectory is one part."""
    return match_nearest(points, network.edges, config).select(*KEYS, F.lit(0).cast("long").alias("part"), "edge_id", "share", "plat", "plon")


def steps_on(trajectories: DataFrame, network: Network, method: str = "hmm", config: MatchConfig = MatchConfig()) -> DataFrame:
    """Records matched by 'hmm' (best hidden path) or 'nearest' and joined along the roads."""
    if method not in ("hmm", "nearest"):
        raise ValueError("method must be hmm or nearest")
    own = trajectories.select(*KEYS, "t", "occupied", *[c for c in ("truth",) if c in trajectories.columns])
    roads = network.tables(config.radius) if method == "hmm" else None
    if roads is not None:
        return _steps_in_order(trajectories, network, roads, config)
    matched = (match_hmm_joined if method == "hmm" else match_nearest_points)(trajectories, network, config)
    return connect(matched.join(own, list(KEYS)), network, config)


def _carried(trajectories: DataFrame, occupied: str) -> tuple[DataFrame, tuple[str, ...]]:
    """Records in order by taxi, and the columns besides key and place that their steps carry, with the name that occupied has there."""
    named = {"t": "t", "occupied": occupied} | ({"truth": "truth"} if "truth" in trajectories.columns else {})
    points = trajectories.select(*_long_keys(), "lat", "lon", *[F.col(c).alias(n) for c, n in named.items()])
    return hidden.in_order(points, ("taxi_id",), ("traj_no", "seq")), tuple(named.values())


def pieces_on(trajectories: DataFrame, network: Network, w: float = 1.0, config: MatchConfig = MatchConfig()) -> DataFrame | None:
    """The unit segments (of w km) of steps_on by hidden paths, with bend and path (the roads in order), made where a taxi's records are.

    None if the network's tables are too large for every worker.
    """
    tables = network.driven(config.radius)
    if tables is None:
        return None
    points, carried = _carried(trajectories, "occupied")
    shares = [f"{n}_share double" for n in carried if n != "t"]
    time = points.schema["t"].dataType.simpleString()
    schema = ", ".join(["taxi_id long, traj_no long, unit_seq long", f"t_from {time}, t_to {time}", "n_rec long, mm long, lat0 double, lon0 double, lat1 double, lon1 double, n_edges long", *shares, "bend double, path array<long>"])
    return points.mapInArrow(lambda batches: hidden.pieces(batches, *tables, config, round(w * 1_000_000), carried), schema)


def paths_on(trajectories: DataFrame, network: Network, config: MatchConfig = MatchConfig()) -> DataFrame:
    """taxi_id, traj_no, seq, t0, t1, mm, roads (edge_ids in order) of steps_on by hidden paths, without the ends of their road pieces.

    With a network that fits every worker all of it is made where a taxi's records are.
    """
    tables = network.driven(config.radius)
    if tables is None:
        return steps_on(trajectories, network, "hmm", config).select(*KEYS, "t0", "t1", "mm", F.transform("route", lambda x: x["edge_id"]).alias("roads"))
    points = hidden.in_order(trajectories.select(*_long_keys(), "lat", "lon", "t"), ("taxi_id",), ("traj_no", "seq"))
    time = points.schema["t"].dataType.simpleString()
    return points.mapInArrow(lambda batches: hidden.paths(batches, *tables, config, ("t",)), f"taxi_id long, traj_no long, seq long, t0 {time}, t1 {time}, mm long, roads array<long>")


def _steps_in_order(trajectories: DataFrame, network: Network, roads: hidden.Roads, config: MatchConfig) -> DataFrame:
    """steps_on by hidden paths, matched, joined and numbered where a taxi's records are."""
    points, carried = _carried(trajectories, "o")
    kinds = {"lat": "double", "lon": "double", "e": "long", "s": "double"} | {n: points.schema[n].dataType.simpleString() for n in carried}
    schema = ", ".join(["taxi_id long", "traj_no long", "seq long", *[f"{n}{k} {kind}" for n, kind in kinds.items() for k in (0, 1)]])
    m = points.mapInArrow(lambda batches: hidden.steps(batches, roads, config, carried), schema)
    joined = _along(m, network, config)
    return joined.select(*KEYS, *[c for c in STEP_COLUMNS if c in joined.columns])


def match(points: DataFrame, network: Network | None, method: str = "hmm", config: MatchConfig = MatchConfig()) -> DataFrame:
    """'hmm' (best hidden path), 'nearest' (one candidate), or 'snap' (nodes of the grid carrier, no network needed)."""
    if method == "snap":
        return match_snap(points)
    if method not in ("nearest", "hmm"):
        raise ValueError("method must be snap, nearest or hmm")
    return match_nearest(points, network.edges, config) if method == "nearest" else match_hmm(points, network, config)
