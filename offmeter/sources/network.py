"""Road networks: from files, and one that is no grid, for tests and examples."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offmeter.functions.geo import great_circle_km
from offmeter.model import EDGE, NODE
from offmeter.operators.mapmatch import Network
from offmeter.sources import carriers


def network_of(nodes: DataFrame, roads: DataFrame, max_route_km: float = 1.0) -> Network:
    """nodes: node_id, lat, lon; roads: edge_id, src, dst, and if they have them len_km and road_class.

    A road is a straight line from src to dst in that direction; a missing length is the great-circle distance.  Roads that
    name an unknown node are refused.
    """
    a, b = nodes.select(F.col("node_id").alias("src"), F.col("lat").alias("a_lat"), F.col("lon").alias("a_lon")), nodes.select(F.col("node_id").alias("dst"), F.col("lat").alias("b_lat"), F.col("lon").alias("b_lon"))
    found = roads.join(a, "src", "left").join(b, "dst", "left")
    straight = great_circle_km("a_lat", "a_lon", "b_lat", "b_lon")
    length = F.coalesce("len_km", straight) if "len_km" in roads.columns else straight
    kind = F.col("road_class") if "road_class" in roads.columns else F.lit(None).cast("string")
    edges = found.select("edge_id", "src", "dst", length.alias("len_km"), kind.alias("road_class"), "a_lat", "a_lon", "b_lat", "b_lon")
    if not edges.where("a_lat is null or b_lat is null").isEmpty():
        raise ValueError("a road names a node that the network does not have")
    return Network(edges, max_route_km)


def load_network(spark: SparkSession, path: str, fmt: str = "parquet", max_route_km: float = 1.0) -> Network:
    """A network from `path`/nodes and `path`/edges (schemas NODE and EDGE of offmeter.model; csv has a header)."""
    read = lambda name, schema: spark.read.schema(schema).format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).load(f"{path}/{name}")
    return network_of(read("nodes", NODE), read("edges", EDGE), max_route_km)


def save_network(nodes: DataFrame, edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Files that load_network reads."""
    options = {"header": "true"} if fmt == "csv" else {}
    nodes.select("node_id", "lat", "lon").write.format(fmt).options(**options).save(f"{path}/nodes")
    edges.select("edge_id", "src", "dst", "len_km", "road_class").write.format(fmt).options(**options).save(f"{path}/edges")


def grid(spark: SparkSession, max_route_km: float = 1.0) -> Network:
    """The grid of the drive carrier."""
    return Network(carriers.grid_network(spark), max_route_km)


def bent_nodes(spark: SparkSession) -> DataFrame:
    """The grid's nodes, each moved by up to 67 m."""
    n = F.col("node_id")
    return carriers.grid_nodes(spark).select("node_id", (F.col("lat") + ((37 * n) % 11 - 5) * 1e-4).alias("lat"), (F.col("lon") + ((53 * n) % 13 - 6) * 1e-4).alias("lon"))


def bent(spark: SparkSession, max_route_km: float = 1.0) -> Network:
    """A network that is no grid: moved nodes, some neighbours without a road, some diagonal roads."""
    pairs = spark.range(100).select(F.col("id").alias("a")).select("a", F.explode(F.array(*[F.lit(k).cast("long") for k in (1, 10, 11)])).alias("step")).withColumn("b", F.col("a") + F.col("step"))
    inside = (F.col("b") < 100) & ((F.col("step") == 10) | (F.col("a") % 10 < 9))
    kept = F.when(F.col("step") == 11, F.col("a") % 3 == 0).otherwise((F.col("a") + F.col("b")) % 7 != 3)
    both = pairs.where(inside & kept).select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("p"))
    return network_of(bent_nodes(spark), both.select((F.col("p.src") * 100 + F.col("p.dst")).alias("edge_id"), "p.src", "p.dst"), max_route_km)


def bent_records(spark: SparkSession, sf_dir: str, every: int = 3) -> DataFrame:
    """Drive records on the bent network, every third of a drive kept, so that matched records skip roads."""
    r = carriers.drive_records(spark, sf_dir).where(F.col("rec_id") % 1000 % every == 0)
    moved = bent_nodes(spark).withColumnsRenamed({"lat": "n_lat", "lon": "n_lon", "node_id": "node"})
    off = lambda c, base: F.col(f"n_{c}") + (F.col(c) - base)
    lat = F.lit(carriers.LAT0) + F.lit(carriers.STEP) * F.floor(F.col("node") / 10)
    lon = F.lit(carriers.LON0) + F.lit(carriers.STEP) * (F.col("node") % 10)
    return r.join(F.broadcast(moved), "node").select("taxi_id", "rec_id", "t", off("lat", lat).alias("lat"), off("lon", lon).alias("lon"), "occupied", "truth")
