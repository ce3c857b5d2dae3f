"""How the given tables become traces, meters and a road network."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from offmeter.functions.geo import great_circle_km
from offmeter.sources.tables import read_table

LAT0, LON0, STEP = 30.0, 10.0, 0.003
#: Events of one task: a drive has some ten records, and all that follows by taxi stays in these tasks.
TASK_EVENTS = 20_000


def node_of(props: Column) -> Column:
    return F.get_json_object(props, "$.k").cast("long")


def _lat(node: Column) -> Column:
    return F.lit(LAT0) + F.lit(STEP) * F.floor(node / 10)


def _lon(node: Column) -> Column:
    return F.lit(LON0) + F.lit(STEP) * (node % 10)


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type", "value", "props"])
    return e.withColumn("ts", F.col("ts").cast("timestamp"))


def shifted(t, micros: Column) -> Column:
    """A time moved by micros."""
    return F.timestamp_micros(F.unix_micros(F.col(t) if isinstance(t, str) else t) + micros)


def interval_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C1 records."""
    k = node_of(F.col("props"))
    return _events(spark, sf_dir).select(F.col("user_id").alias("taxi_id"), F.col("event_id").alias("rec_id"), F.col("ts").alias("t"), _lat(k).alias("lat"), _lon(k).alias("lon"), F.col("event_type").isin("purchase", "signup").alias("occupied"))


def interval_meter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C1 meters."""
    p = _events(spark, sf_dir).where("event_type = 'purchase'")
    return p.select(F.col("user_id").alias("taxi_id"), F.col("event_id").alias("meter_id"), F.col("ts").alias("st"), shifted("ts", F.round(F.col("value") * 600_000_000.0).cast("long")).alias("et"))


def _by_taxi(e: DataFrame) -> DataFrame:
    """Events dealt by user to as many tasks as their counted rows ask for, not as the size of their files does."""
    return e.repartition(max(e.sparkSession.sparkContext.defaultParallelism, -(-e.count() // TASK_EVENTS)), "user_id")


def drives(spark: SparkSession, sf_dir: str, rush: bool = False, confusers: bool = False) -> DataFrame:
    """C2: one row a drive, with class, way point and pace.

    rush: half as slow again from 7 to 10 and from 17 to 20; confusers: every tenth vacant drive is direct and fast.
    """
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = _by_taxi(_events(spark, sf_dir)).withColumn("k", node_of(F.col("props"))).withColumns({"dst": F.lead("k").over(w), "nts": F.lead("ts").over(w)}).where("dst is not null")
    kind, i = F.col("event_type"), F.col("event_id")
    cls = F.when(kind.isin("purchase", "click") | ((kind == "view") & (i % 4 == 0)), "M").when((kind == "signup") & (F.col("user_id") % 4 == 0), "F").otherwise("V")
    e = e.withColumn("cls", cls)
    idle = (F.col("cls") == "V") & (i % 10 != 3) if confusers else F.col("cls") == "V"
    via = F.when(idle, (37 * F.col("k") + 11 * F.col("dst") + 53) % 100).otherwise(F.col("dst"))
    sec = F.when(idle, 53 + (13 * i) % 34).otherwise(25 + (13 * i) % 11)
    if rush:
        sec = F.when(F.hour("ts").isin(7, 8, 9, 17, 18, 19), F.floor(sec * 3 / 2)).otherwise(sec)
    row, col = (lambda c: F.floor(F.col(c) / 10)), (lambda c: F.col(c) % 10)
    e = e.withColumns({"via": via, "sec": sec})
    leg = lambda a, b: (F.abs(col(b) - col(a)), F.abs(row(b) - row(a)))
    (c1, r1), (c2, r2) = leg("k", "via"), leg("via", "dst")
    return e.withColumns({"c1": c1, "r1": r1, "c2": c2, "r2": r2}).select("event_id", "user_id", "ts", "nts", "k", "via", "dst", "cls", "sec", "c1", "r1", "c2", "r2", (F.col("c1") + F.col("r1") + F.col("c2") + F.col("r2")).alias("steps"))


def _last_step() -> Column:
    """The last record of a drive: its last step, or the last before the next event; the first record always counts."""
    before_next = F.floor((F.unix_micros("nts") - F.unix_micros("ts") - 1) / (F.col("sec") * 1_000_000))
    return F.least(F.col("steps"), F.greatest(F.lit(0), before_next))


def drive_records(spark: SparkSession, sf_dir: str, rush: bool = False, confusers: bool = False) -> DataFrame:
    """C2 records with node, class and latent truth."""
    d = drives(spark, sf_dir, rush, confusers).withColumn("s", F.explode(F.sequence(F.lit(0).cast("long"), _last_step())))
    s, i = F.col("s"), F.col("event_id")
    first = F.col("c1") + F.col("r1")
    on_first = s <= first
    own = F.when(on_first, s).otherwise(s - first)
    a, b = F.when(on_first, F.col("k")).otherwise(F.col("via")), F.when(on_first, F.col("via")).otherwise(F.col("dst"))
    across = F.when(on_first, F.col("c1")).otherwise(F.col("c2"))
    col = a % 10 + F.signum((b % 10 - a % 10).cast("double")).cast("long") * F.least(own, across)
    row = F.floor(a / 10) + F.signum((F.floor(b / 10) - F.floor(a / 10)).cast("double")).cast("long") * F.greatest(F.lit(0), own - across)
    node = row * 10 + col
    truth = F.col("cls").isin("M", "F")
    flip = (7919 * i + 104729 * s) % 100 < F.when(F.col("user_id") % 5 == 0, 25).otherwise(3)
    return d.select(
        F.col("user_id").alias("taxi_id"), (i * 1000 + s).alias("rec_id"), shifted("ts", s * F.col("sec") * 1_000_000).alias("t"),
        (_lat(node) + ((31 * i + 17 * s) % 21 - 10) * 3e-5).alias("lat"), (_lon(node) + ((29 * i + 23 * s) % 21 - 10) * 3e-5).alias("lon"),
        (truth != flip).alias("occupied"), node.alias("node"), F.col("cls"), truth.alias("truth"), i.alias("drive"),
    )


def drive_meter(spark: SparkSession, sf_dir: str, rush: bool = False, confusers: bool = False) -> DataFrame:
    """C2 meters: from a metered drive's first record to its last."""
    m = drives(spark, sf_dir, rush, confusers).where("cls = 'M'")
    return m.select(F.col("user_id").alias("taxi_id"), F.col("event_id").alias("meter_id"), F.col("ts").alias("st"), shifted("ts", _last_step() * F.col("sec") * 1_000_000).alias("et"))


def order_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C3 records; lineitem has no key, so rec_id is made."""
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    item = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_shipdate", "l_returnflag"])
    node = F.col("l_partkey") % 100
    return item.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("taxi_id"), F.monotonically_increasing_id().alias("rec_id"), F.col("l_shipdate").cast("timestamp").alias("t"), _lat(node).alias("lat"), _lon(node).alias("lon"), (F.col("l_returnflag") == "A").alias("occupied"))


def order_meter(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    st = F.col("o_orderdate").cast("timestamp")
    return o.select(F.col("o_custkey").alias("taxi_id"), F.col("o_orderkey").alias("meter_id"), st.alias("st"), shifted(st, F.lit(45 * 86_400_000_000)).alias("et"))


def labelled_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C4: a skewed label with three numbers of a text."""
    d, y = read_table(spark, sf_dir, "documents", ["doc_id", "text", "n_chars"]), read_table(spark, sf_dir, "labels", ["doc_id", "toxic"])
    return d.join(y, "doc_id").select("doc_id", F.col("toxic").alias("y"), F.col("n_chars").cast("double").alias("chars"), F.size(F.split("text", " ")).cast("double").alias("words"), F.size(F.split("text", "\n")).cast("double").alias("lines"), (F.col("doc_id") % 48).alias("slot"))


def grid_nodes(spark: SparkSession) -> DataFrame:
    node = F.col("id")
    return spark.range(100).select(node.alias("node_id"), _lat(node).alias("lat"), _lon(node).alias("lon"))


def grid_network(spark: SparkSession) -> DataFrame:
    """Directed roads between 4-neighbours; those along rows or columns 0, 4 and 9 are main."""
    n = grid_nodes(spark)
    a, b = n.toDF("src", "a_lat", "a_lon"), n.toDF("dst", "b_lat", "b_lon")
    rows, cols = F.floor(F.col("src") / 10) - F.floor(F.col("dst") / 10), F.col("src") % 10 - F.col("dst") % 10
    line = F.when(F.abs(cols) == 1, F.floor(F.col("src") / 10)).otherwise(F.col("src") % 10)
    return a.join(F.broadcast(b), F.abs(rows) + F.abs(cols) == 1).select((F.col("src") * 100 + F.col("dst")).alias("edge_id"), "src", "dst", great_circle_km("a_lat", "a_lon", "b_lat", "b_lon").alias("len_km"), F.when(line.isin(0, 4, 9), "main").otherwise("side").alias("road_class"), "a_lat", "a_lon", "b_lat", "b_lon")
