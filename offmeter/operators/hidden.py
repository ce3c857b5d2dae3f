"""Best hidden paths of many trajectories at once, where the tables of roads and routes are small enough for every worker."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offmeter.model import EARTH_KM, MatchConfig
from offmeter.sources.carriers import STEP

#: Records that are matched together; a trajectory stays whole whatever its length.
ROWS = 32_768
#: Distances from records to roads that are held at once.
HELD = 400_000
#: Up to so many nodes the lengths between them are a full table, beyond it a sorted list.
DENSE = 1_000
#: Degrees that roads' boxes are widened by besides, for what rounding moves.
BESIDES = 1e-9
NONE = -(2**63)


def great_circle_km(lat1, lon1, lat2, lon2) -> np.ndarray:
    a = np.sin(np.radians(lat2 - lat1) / 2) ** 2 + np.cos(np.radians(lat1)) * np.cos(np.radians(lat2)) * np.sin(np.radians(lon2 - lon1) / 2) ** 2
    return 2 * EARTH_KM * np.arcsin(np.minimum(1.0, np.sqrt(a)))


@dataclass(frozen=True)
class Roads:
    """Roads in the order of edge_id with numbered nodes, the roads near each cell, and the lengths between nodes."""

    edge_id: np.ndarray
    src: np.ndarray
    dst: np.ndarray
    len_km: np.ndarray
    a_lat: np.ndarray
    a_lon: np.ndarray
    b_lat: np.ndarray
    b_lon: np.ndarray
    cells: np.ndarray
    starts: np.ndarray
    members: np.ndarray
    nodes: int
    ends: np.ndarray
    km: np.ndarray

    @classmethod
    def of(cls, edges: list, cells: list, paths: list) -> Roads:
        """From rows (edge_id, src, dst, len_km, a_lat, a_lon, b_lat, b_lon), (edge_id, cx, cy) and (src, dst, km)."""
        whole = lambda rows, k: np.array([r[k] for r in rows], np.int64)
        real = lambda rows, k: np.array([r[k] for r in rows], float)
        edges = sorted(edges, key=lambda r: r[0])
        edge_id = whole(edges, 0)
        nodes = np.unique(np.concatenate([whole(edges, 1), whole(edges, 2)]))
        number = lambda x: np.searchsorted(nodes, x)
        member, key = np.searchsorted(edge_id, whole(cells, 0)), (whole(cells, 1) << 32) + whole(cells, 2)
        order = np.lexsort((member, key))
        found, starts = np.unique(key[order], return_index=True)
        ends, km = number(whole(paths, 0)) * len(nodes) + number(whole(paths, 1)), real(paths, 2)
        if len(nodes) <= DENSE:
            table = np.full(len(nodes) ** 2, np.nan)
            table[ends] = km
            ends, km = ends[:0], table
        else:
            by = np.argsort(ends)
            ends, km = ends[by], km[by]
        return cls(edge_id, number(whole(edges, 1)), number(whole(edges, 2)), *[real(edges, k) for k in range(3, 8)], found, np.append(starts, len(order)), member[order], len(nodes), ends, km)

    def between(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the route from node a to node b, NaN where there is none."""
        key = a * self.nodes + b
        if not len(self.ends):
            return self.km[key] if len(self.km) else np.full(key.shape, np.nan)
        at = np.minimum(np.searchsorted(self.ends, key), len(self.ends) - 1)
        return np.where(self.ends[at] == key, self.km[at], np.nan)


def candidates(lat: np.ndarray, lon: np.ndarray, roads: Roads, config: MatchConfig) -> tuple[np.ndarray, ...]:
    """road (-1 for none), share, plat, plon, dist_km (inf for none) of each record's candidates in order, one row a record."""
    n, most = len(lat), config.max_candidates
    road, out = np.full((n, most), -1, np.int64), [np.full((n, most), fill) for fill in (0.0, 0.0, 0.0, np.inf)]
    if not len(roads.cells) or not n:
        return road, *out
    key = (np.floor(lat / STEP).astype(np.int64) << 32) + np.floor(lon / STEP).astype(np.int64)
    cell = np.minimum(np.searchsorted(roads.cells, key), len(roads.cells) - 1)
    first = roads.starts[cell]
    count = np.where(roads.cells[cell] == key, roads.starts[cell + 1] - first, 0)
    size = max(1, HELD // max(1, int(count.max())))
    # No place within the radius is further off than up and across; near the poles nothing is ruled out.
    up = math.degrees(config.radius / EARTH_KM) + BESIDES
    polar = (far := np.abs(lat) + up) >= 90
    narrow = np.sqrt(np.where(polar, 1.0, np.cos(np.radians(lat)) * np.cos(np.radians(far))))
    across = np.where(polar, np.inf, np.degrees(2 * np.arcsin(np.minimum(1.0, math.sin(config.radius / EARTH_KM / 2) / narrow))) + BESIDES)
    low, high = np.where(polar, -np.inf, lat - up), np.where(polar, np.inf, lat + up)
    left, right = lon - across, lon + across
    south, north = np.minimum(roads.a_lat, roads.b_lat), np.maximum(roads.a_lat, roads.b_lat)
    west, east = np.minimum(roads.a_lon, roads.b_lon), np.maximum(roads.a_lon, roads.b_lon)
    d_lat, d_lon, scale = roads.b_lat - roads.a_lat, roads.b_lon - roads.a_lon, np.cos(np.radians(roads.a_lat))
    dx = d_lon * scale
    length = dx * dx + d_lat * d_lat
    for at in range(0, n, size):
        own = count[at : at + size]
        r = at + np.repeat(np.arange(len(own)), own)
        e = roads.members[np.repeat(first[at : at + size] - (np.cumsum(own) - own), own) + np.arange(len(r))]
        close = (north[e] >= low[r]) & (south[e] <= high[r]) & (east[e] >= left[r]) & (west[e] <= right[r])
        r, e = r[close], e[close]
        y, x, long = lat[r], lon[r], length[e]
        px = (x - roads.a_lon[e]) * scale[e]
        share = np.where(long > 0, np.clip((px * dx[e] + (y - roads.a_lat[e]) * d_lat[e]) / np.where(long > 0, long, 1.0), 0.0, 1.0), 0.0)
        plat, plon = roads.a_lat[e] + share * d_lat[e], roads.a_lon[e] + share * d_lon[e]
        dist = great_circle_km(y, x, plat, plon)
        near = dist <= config.radius
        r, e, share, plat, plon, dist = (v[near] for v in (r, e, share, plat, plon, dist))
        if not len(r):
            continue
        starts = np.searchsorted(r, np.arange(at, at + len(own)))
        pos = np.arange(len(r)) - starts[r - at]
        table = np.full((len(own), int(pos.max()) + 1), np.inf)
        table[r - at, pos] = np.round(dist, 9)
        best = np.argsort(table, axis=1, kind="stable")[:, :most]  # members are in the order of edge_id
        there = np.isfinite(np.take_along_axis(table, best, 1))
        row, rank = np.nonzero(there)
        found = starts[row] + best[there]
        row += at
        for full, v in zip((road, *out), (e, share, plat, plon, dist)):
            full[row, rank] = v[found]
    return road, *out


def best_paths(first: np.ndarray, lengths: np.ndarray, found: tuple[np.ndarray, ...], lat: np.ndarray, lon: np.ndarray, roads: Roads, config: MatchConfig) -> tuple[np.ndarray, np.ndarray]:
    """(the candidate of every record, whether a part begins there) for trajectories that start at `first`.

    The trajectories take each step together.  Scores are compared to nine places, and the first of equals is taken; where no
    candidate of the next record can be reached a part ends at its best candidate.
    """
    road, share, _, _, dist = found
    emit = np.where(road >= 0, -0.5 * (dist / config.sigma) ** 2 - math.log(config.sigma * math.sqrt(2 * math.pi)), -np.inf)
    straight = np.append(great_circle_km(lat[:-1], lon[:-1], lat[1:], lon[1:]), 0.0)
    length, src, dst = roads.len_km[road], roads.src[road], roads.dst[road]
    share = np.where(road >= 0, share, np.nan)  # no move to or from what is no candidate
    out_km, in_km = (1.0 - share) * length, share * length
    order = np.argsort(-lengths, kind="stable")
    begin, size = first[order], lengths[order]
    back, fresh = np.zeros(road.shape, np.int16), np.zeros(len(road), bool)
    state, score = np.zeros(len(begin), np.int64), emit[begin]
    for k in range(1, int(size[0]) if len(size) else 0):
        n = int(np.searchsorted(-size, -k))  # trajectories longer than k
        state[n : len(score)] = np.round(score[n:], 9).argmax(axis=1)
        score, here = score[:n], begin[:n] + k
        p = here - 1
        ahead = share[here][:, None, :] - share[p][:, :, None]
        ahead *= length[p][:, :, None]
        stays = road[p][:, :, None] == road[here][:, None, :]
        stays &= ahead >= -config.backward_km
        total = roads.between(dst[p][:, :, None], src[here][:, None, :])
        np.add(out_km[p][:, :, None], total, out=total)
        total += in_km[here][:, None, :]
        np.copyto(total, np.maximum(0.0, ahead, out=ahead), where=stays)
        total -= straight[p][:, None, None]
        np.negative(np.abs(total, out=total), out=total)
        total /= config.beta
        total -= math.log(config.beta)
        total[np.isnan(total)] = -np.inf
        total += score[:, :, None]
        np.round(total, 9, out=total)
        top = total.max(axis=1)
        reached = np.isfinite(top).any(axis=1)
        back[here] = np.where(reached[:, None], total.argmax(axis=1), np.round(score, 9).argmax(axis=1)[:, None])
        fresh[here] = ~reached
        score = np.where(reached[:, None], top, 0.0) + emit[here]
    state[: len(score)] = np.round(score, 9).argmax(axis=1)
    chosen = np.zeros(len(road), np.int64)
    for k in range(int(size[0]) - 1 if len(size) else -1, -1, -1):
        n = int(np.searchsorted(-size, -k))
        here = begin[:n] + k
        chosen[here] = state[:n]
        state[:n] = back[here, state[:n]]
    return chosen, fresh


def in_order(points: DataFrame, by: tuple[str, ...], order: tuple[str, ...]) -> DataFrame:
    """Rows of a group together and in order, as a window leaves them; dealt out already by taxi they do not travel."""
    return points.withColumn("n__", F.row_number().over(Window.partitionBy(*by).orderBy(*order)))


def key_of(table: pa.Table | dict, name: str) -> np.ndarray:
    return table[name].fill_null(NONE).to_numpy()


def changes(*columns: np.ndarray) -> np.ndarray:
    """Where a row differs from the one before; the first does."""
    if not len(columns[0]):
        return np.zeros(0, bool)
    return np.append(True, np.logical_or.reduce([c[1:] != c[:-1] for c in columns]))


def whole_trajectories(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.Table]:
    """Tables of about so many rows that end where a trajectory ends."""
    held, n, most = [], 0, rows
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n < most:
            continue
        table = pa.Table.from_batches(held)
        cut = int(np.flatnonzero(changes(key_of(table, "taxi_id"), key_of(table, "traj_no")))[-1])
        if not cut:
            held, most = table.combine_chunks().to_batches(), 2 * n
            continue
        yield table.slice(0, cut)
        held, n, most = table.slice(cut).combine_chunks().to_batches(), table.num_rows - cut, rows
    if n:
        yield pa.Table.from_batches(held)


def _matched(table: pa.Table, roads: Roads, config: MatchConfig):
    """The rows that have a candidate, their trajectories' starts, whether a part begins, and what was chosen."""
    lat, lon = (table[c].to_numpy().astype(float) for c in ("lat", "lon"))
    usable = np.flatnonzero(np.isfinite(lat) & np.isfinite(lon))
    found = candidates(lat[usable], lon[usable], roads, config)
    near = found[0][:, 0] >= 0
    found, usable = tuple(x[near] for x in found), usable[near]
    table, lat, lon = table.take(usable), lat[usable], lon[usable]
    starts = changes(key_of(table, "taxi_id"), key_of(table, "traj_no"))
    first = np.flatnonzero(starts)
    chosen, fresh = best_paths(first, np.diff(np.append(first, len(starts))), found, lat, lon, roads, config)
    at = np.arange(len(chosen))
    return table, starts, fresh, roads.edge_id[found[0][at, chosen]], *[x[at, chosen] for x in found[1:4]]


def match(batches: Iterator[pa.RecordBatch], roads: Roads, config: MatchConfig, rows: int = ROWS) -> Iterator[pa.RecordBatch]:
    """taxi_id, traj_no, seq, part, edge_id, share, plat, plon of records that come by trajectory in order of seq."""
    for whole in whole_trajectories(batches, rows):
        table, starts, fresh, edge, share, plat, plon = _matched(whole, roads, config)
        parts = np.cumsum(fresh)
        part = parts - parts[np.flatnonzero(starts)][np.cumsum(starts) - 1] if len(starts) else parts
        yield from pa.table([table["taxi_id"], table["traj_no"], table["seq"], part.astype(np.int64), edge, share, plat, plon], ["taxi_id", "traj_no", "seq", "part", "edge_id", "share", "plat", "plon"]).to_batches()


def _steps(whole: pa.Table, roads: Roads, config: MatchConfig, carried: tuple[str, ...], taxi: int | None, before: int) -> tuple[dict, int | None, int]:
    """The columns of `steps` for whole trajectories, and the last taxi with the number of its last part; taxi and before are those of the rows before."""
    table, starts, fresh, edge, share, plat, plon = _matched(whole, roads, config)
    joined = np.append(~(starts | fresh)[1:], False) if len(starts) else starts
    begun = np.cumsum(joined & ~np.append(False, joined[:-1])) if len(starts) else np.zeros(0, np.int64)
    own = key_of(table, "taxi_id")
    heads = np.flatnonzero(changes(own))
    less = np.where(heads > 0, begun[heads - 1], 0) if len(heads) else begun
    if len(own) and own[0] == taxi:
        less[0] -= before
    number = begun - less[np.searchsorted(heads, np.arange(len(own)), side="right") - 1] if len(own) else begun
    a = np.flatnonzero(joined)
    b = a + 1
    columns = {"taxi_id": table["taxi_id"].take(a), "traj_no": number[a].astype(np.int64), "seq": table["seq"].take(a)}
    for name, values in (("lat", plat), ("lon", plon), ("e", edge), ("s", share)):
        columns |= {f"{name}0": values[a], f"{name}1": values[b]}
    for name in carried:
        columns |= {f"{name}0": table[name].take(a), f"{name}1": table[name].take(b)}
    return columns, *((own[-1], int(number[-1])) if len(own) else (taxi, before))


def steps(batches: Iterator[pa.RecordBatch], roads: Roads, config: MatchConfig, carried: tuple[str, ...], rows: int = ROWS) -> Iterator[pa.RecordBatch]:
    """A row for each two consecutive match points of a part, of records that come by taxi in order of traj_no and seq.

    traj_no counts a taxi's parts of two records or more; of the carried columns c the row has c0 and c1.
    """
    taxi, before = None, 0
    for whole in whole_trajectories(batches, rows):
        columns, taxi, before = _steps(whole, roads, config, carried, taxi, before)
        yield from pa.table(columns).to_batches()


@dataclass(frozen=True)
class Routes:
    """The roads of the routes between nodes, as places in the arrays of Roads."""

    ends: np.ndarray
    starts: np.ndarray
    members: np.ndarray

    @classmethod
    def of(cls, roads: Roads, edges: list, paths: list) -> Routes:
        """From rows (edge_id, src, dst, ...) and (src, dst, path)."""
        nodes = np.unique(np.array([r[k] for r in edges for k in (1, 2)], np.int64))
        number = lambda k: np.searchsorted(nodes, np.array([r[k] for r in paths], np.int64))
        ends = number(0) * roads.nodes + number(1)
        order = np.argsort(ends)
        listed = [paths[k][2] for k in order]
        members = np.searchsorted(roads.edge_id, np.array([e for path in listed for e in path], np.int64))
        return cls(ends[order], np.append(0, np.cumsum([len(path) for path in listed])).astype(np.int64), members)


def _bearing_deg(lat0, lon0, lat1, lon1) -> np.ndarray:
    turn = np.degrees(np.arctan2((lon1 - lon0) * np.cos(np.radians((lat0 + lat1) / 2)), lat1 - lat0))
    return np.where(turn < 0, turn + 360, turn)


def _driven(c: dict, roads: Roads, routes: Routes, config: MatchConfig) -> tuple[np.ndarray, ...]:
    """step, road, mm of the stretches driven, in order, and whether each is its step's first and last; those of no length are left out."""
    e0, e1 = np.searchsorted(roads.edge_id, c["e0"]), np.searchsorted(roads.edge_id, c["e1"])
    ahead = (c["s1"] - c["s0"]) * roads.len_km[e0]
    stays = (e0 == e1) & (ahead >= -config.backward_km)
    at = np.searchsorted(routes.ends, roads.dst[e0] * roads.nodes + roads.src[e1])
    at = np.where(stays, 0, at)  # a step whose match has a route
    count = np.where(stays, 1, routes.starts[at + 1] - routes.starts[at] + 2)
    step = np.repeat(np.arange(len(e0)), count)
    pos = np.arange(len(step)) - (np.cumsum(count) - count)[step]
    alone = stays[step]
    first, last = pos == 0, pos == count[step] - 1
    road = np.where(first, e0[step], e1[step])
    inner = ~first & ~last
    road[inner] = routes.members[routes.starts[at[step[inner]]] + pos[inner] - 1]
    km = roads.len_km[road] * np.where(first, 1.0 - c["s0"][step], np.where(last, c["s1"][step], 1.0))
    mm = np.floor(np.maximum(0.0, np.where(alone, ahead[step], km)) * 1e6 + 0.5).astype(np.int64)
    kept = mm > 0
    return step[kept], road[kept], mm[kept], first[kept], last[kept]


def _bearings(c: dict, roads: Roads, step: np.ndarray, road: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """The bearing of each of these stretches."""
    ends = [np.where(first, c[f"{x}0"][step], getattr(roads, f"a_{x}")[road]) for x in ("lat", "lon")] + [np.where(last, c[f"{x}1"][step], getattr(roads, f"b_{x}")[road]) for x in ("lat", "lon")]
    return _bearing_deg(*ends)


def paths(batches: Iterator[pa.RecordBatch], roads: Roads, routes: Routes, config: MatchConfig, carried: tuple[str, ...], rows: int = ROWS) -> Iterator[pa.RecordBatch]:
    """Key, carried columns, length and roads in order of each of the steps that `steps` gives."""
    taxi, before = None, 0
    for whole in whole_trajectories(batches, rows):
        c, taxi, before = _steps(whole, roads, config, carried, taxi, before)
        if not (n := len(c["seq"])):
            continue
        step, road, mm, _, _ = _driven(c, roads, routes, config)
        listed = pa.array(np.append(0, np.cumsum(np.bincount(step, minlength=n))), pa.int32())
        out = {x: c[x] for x in ("taxi_id", "traj_no", "seq", *[f"{name}{k}" for name in carried for k in (0, 1)])}
        out |= {"mm": np.bincount(step, mm, n).astype(np.int64), "roads": pa.ListArray.from_arrays(listed, pa.array(roads.edge_id[road]))}
        yield from pa.table(out).to_batches()


def _shares(flags: list[pa.ChunkedArray], heads: np.ndarray, n: np.ndarray) -> pa.Array:
    """Of a piece's records (the first of each step, and the last one's second) those that are true; null where that last is null or all others are."""
    first, second = (x.fill_null(False).to_numpy().astype(np.int64) for x in flags)
    held, ended = (~x.is_null().to_numpy() for x in flags)
    ends = np.append(heads[1:], len(first)) - 1
    share = (np.add.reduceat(first, heads) + second[ends]) / (n + 1)
    return pa.array(share, mask=~ended[ends] | (np.add.reduceat(held.astype(np.int64), heads) == 0))


def pieces(batches: Iterator[pa.RecordBatch], roads: Roads, routes: Routes, config: MatchConfig, size_mm: int, carried: tuple[str, ...], rows: int = ROWS) -> Iterator[pa.RecordBatch]:
    """The unit segments of such steps, each with its bend (see features.curvature) and its roads in order.

    carried: t, and the flags whose shares a piece has.
    """
    taxi, before = None, 0
    for whole in whole_trajectories(batches, rows):
        c, taxi, before = _steps(whole, roads, config, carried, taxi, before)
        if not len(c["seq"]):
            continue
        step, road, mm, first, last = _driven(c, roads, routes, config)
        bearing = _bearings(c, roads, step, road, first, last)
        length = np.bincount(step, mm, len(c["seq"])).astype(np.int64)  # exact below 2 ** 53 mm
        own = np.flatnonzero(starts := changes(key := key_of(c, "taxi_id"), c["traj_no"]))
        ahead = np.cumsum(length) - length
        unit_seq = (ahead - ahead[own][np.cumsum(starts) - 1]) // size_mm
        heads = np.flatnonzero(fresh := changes(key, c["traj_no"], unit_seq))
        unit, n = np.cumsum(fresh) - 1, np.diff(np.append(heads, len(fresh)))
        ends = heads + n - 1
        of = unit[step]  # the piece of each stretch
        follows = np.append(of[1:] == of[:-1], False) if len(of) else np.zeros(0, bool)
        change = np.abs(np.append(bearing[1:], 0.0) - bearing) if len(of) else bearing
        part = np.where(follows, (np.radians(np.minimum(change, 360.0 - change)) / (mm / 1e6)) ** 2, 0.0)
        again = np.append(False, follows[:-1] & (road[1:] == road[:-1]) & (step[1:] != step[:-1])) if len(of) else follows
        listed = np.bincount(of[~again], minlength=len(heads))
        path = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(listed)), pa.int32()), pa.array(roads.edge_id[road[~again]]))
        t0, t1 = (c[f"t{k}"].cast(pa.int64()) for k in (0, 1))
        kind, top, low = c["t0"].type, np.iinfo(np.int64).max, np.iinfo(np.int64).min
        t_from, t_to = np.minimum.reduceat(t0.fill_null(top).to_numpy(), heads), np.maximum.reduceat(t1.fill_null(low).to_numpy(), heads)
        out = {"taxi_id": c["taxi_id"].take(heads), "traj_no": c["traj_no"][heads], "unit_seq": unit_seq[heads]}
        out |= {"t_from": pa.array(t_from, mask=t_from == top).cast(kind), "t_to": pa.array(t_to, mask=t_to == low).cast(kind), "n_rec": n + 1, "mm": np.add.reduceat(length, heads)}
        out |= {"lat0": c["lat0"][heads], "lon0": c["lon0"][heads], "lat1": c["lat1"][ends], "lon1": c["lon1"][ends], "n_edges": listed}
        out |= {f"{name}_share": _shares([c[f"{name}0"], c[f"{name}1"]], heads, n) for name in carried if name != "t"}
        yield from pa.table(out | {"bend": np.bincount(of, part, len(heads)), "path": path}).to_batches()
