"""The given tables, and the views that the location methods read: check-ins, targets, policies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import hexgrid

CHECKIN_SCHEMA = T.StructType([T.StructField("user_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("lat", T.DoubleType()), T.StructField("lon", T.DoubleType()), T.StructField("location_id", T.StringType()), T.StructField("_bad", T.StringType())])


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    missing = set(columns or ()) - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return df.select(*columns) if columns else df


def placed(events: DataFrame) -> DataFrame:
    """Give events a place: at night mostly the user's home, at working hours mostly the office, else somewhere in a popular centre. Works on streams too."""
    k = F.get_json_object("props", "$.k").cast("int")
    h = F.hour("ts")
    base = events.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), h.alias("h"), k.alias("k"), "value")
    night, work = ((F.col("h") >= 22) | (F.col("h") < 6)) & (F.col("k") < 60), F.col("h").between(9, 16) & (F.col("k") < 60)
    wander = F.least(F.lit(48), F.floor(F.col("value") / 4)) * 7 + F.col("k") % 7
    leaf = F.when(night, (F.col("user_id") * 37 + 11) % 343).when(work, (F.col("user_id") * 53 + 29) % 343).otherwise(wander).cast("long")
    region = F.when(F.col("user_id") % 4 != 3, "D1").otherwise("D2")
    return base.select("event_id", "user_id", "ts", "h", "k", leaf.alias("leaf"), region.alias("region"))


def checkins(spark: SparkSession, sf_dir: str, coordinates: bool = False) -> DataFrame:
    df = placed(load(spark, sf_dir, "events", ["event_id", "ts", "user_id", "value", "props"]))
    return with_coordinates(df) if coordinates else df


def with_coordinates(df: DataFrame) -> DataFrame:
    q, r = hexgrid.axial(F.col("leaf"))
    x, y = hexgrid.plane(q, r)
    lat = lon = None
    for name, origin in hexgrid.ORIGINS.items():
        a, b = hexgrid.geographic(x, y, origin)
        lat, lon = (F.when(F.col("region") == name, a), F.when(F.col("region") == name, b)) if lat is None else (lat.when(F.col("region") == name, a), lon.when(F.col("region") == name, b))
    return df.withColumns({"lat": lat, "lon": lon})


def import_checkins(spark: SparkSession, path: str, kind: str = "csv") -> tuple[DataFrame, DataFrame]:
    """Check-ins of a CSV or JSON file, and the lines that do not fit the schema."""
    reader = spark.read.schema(CHECKIN_SCHEMA).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad")
    df = (reader.csv(path, header=True) if kind == "csv" else reader.json(path)).cache()
    return df.where("_bad is null").drop("_bad"), df.where("_bad is not null").select("_bad")


def supplier_targets(spark: SparkSession, sf_dir: str, since: str | None = None) -> DataFrame:
    """Suppliers' cells as targets, weighted by the share of quantity ordered from them (since a date, where one is given)."""
    lines = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"])
    if since is not None:
        orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"]).where(F.col("o_orderdate") >= F.lit(since).cast("timestamp"))
        lines = lines.join(orders, lines.l_orderkey == orders.o_orderkey, "left_semi")
    # Quantities by supplier first: the join then carries one row for each of them.
    by = lines.groupBy("l_suppkey").agg(F.sum("l_quantity").alias("quantity"))
    cells = load(spark, sf_dir, "supplier", ["s_suppkey"]).join(by, F.col("s_suppkey") == F.col("l_suppkey")).groupBy(((F.col("s_suppkey") * 19 + 5) % 343).cast("long").alias("node_id")).agg(F.sum("quantity").alias("quantity"))
    total = cells.agg(F.sum("quantity").alias("total"))
    return cells.crossJoin(F.broadcast(total)).select("node_id", (F.col("quantity") / F.col("total")).alias("w"))


def sampled_targets(spark: SparkSession, n: int = 49, leaves: int = 343, seed: int = 0) -> DataFrame:
    """n leaves by hash order, alike in weight; each seed (of 49) multiplies to another order."""
    order = (F.col("id") * (97 * (7 * seed + 1)) + 13) % 343
    return spark.range(leaves).orderBy(order, "id").limit(n).select(F.col("id").alias("node_id"), F.lit(1.0 / n).alias("w"))


#: The policies by market segment (privacy level, precision level, preferences).
SEGMENT_POLICIES = {
    "AUTOMOBILE": (2, 0, [("home", "=", "false")]),
    "BUILDING": (2, 1, [("office", "=", "false"), ("home", "=", "false")]),
    "FURNITURE": (3, 1, [("popular", "=", "true")]),
    "HOUSEHOLD": (2, 0, [("outlier", "=", "false"), ("distance", "<=", "1.0 km")]),
    "MACHINERY": (3, 0, [("popular", "=", "true"), ("distance", "<=", "5 miles")]),
}
ANY_POLICY = (2, 0, [])


def policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, privacy_l, precision_l, prefs of every customer."""
    segment = F.col("c_mktsegment")
    pref = lambda p: F.struct(*[F.lit(x).alias(n) for n, x in zip(("var", "op", "val"), p, strict=True)])
    kind = "array<struct<var:string,op:string,val:string>>"
    prefs, privacy, precision = F.array().cast(kind), F.lit(ANY_POLICY[0]), F.lit(ANY_POLICY[1])
    for name, (a, b, ps) in SEGMENT_POLICIES.items():
        prefs = F.when(segment == name, F.array(*map(pref, ps)).cast(kind)).otherwise(prefs)
        privacy = F.when(segment == name, a).otherwise(privacy)
        precision = F.when(segment == name, b).otherwise(precision)
    return load(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]).select(F.col("c_custkey").alias("user_id"), privacy.alias("privacy_l"), precision.alias("precision_l"), prefs.alias("prefs"))
