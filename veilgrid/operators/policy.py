"""User policies: levels, preferences as typed predicates, cell attributes from check-ins, and what to prune."""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans import choose

#: Variables and their kind; anything else is an error rather than silently true.
VARIABLES = {"home": "boolean", "office": "boolean", "outlier": "boolean", "popular": "boolean", "reachable": "boolean", "distance": "distance", "traffic": "number", "weather": "text"}
OPERATORS = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b, "<=": lambda a, b: a <= b}
KM_PER_MILE = 1.609344
SCHEMA = "struct<privacy_l:int,precision_l:int,prefs:array<struct<var:string,op:string,val:string>>>"


@dataclass(frozen=True)
class Policy:
    privacy_l: int
    precision_l: int
    prefs: list[tuple[str, str, str]] = field(default_factory=list)

    def __post_init__(self):
        if not self.privacy_l > self.precision_l >= 0:
            raise ValueError("the precision level must lie below the privacy level")
        for var, op, _ in self.prefs:
            if var not in VARIABLES or op not in OPERATORS:
                raise ValueError(f"unknown preference: {var} {op}")


def parse(text: str) -> Policy:
    d = json.loads(text)
    return Policy(d["privacy_l"], d["precision_l"], [(p["var"], p["op"], p["val"]) for p in d.get("prefs", [])])


def parse_column(text: Column) -> Column:
    """The policies in a column of JSON, checked as Policy is: a level or a preference that cannot be stops the query."""
    p = F.from_json(text, SCHEMA)
    known = lambda x: x["var"].isin(*VARIABLES) & x["op"].isin(*OPERATORS)
    right = (p["privacy_l"] > p["precision_l"]) & (p["precision_l"] >= 0) & F.forall(F.coalesce(p["prefs"], F.array().cast("array<struct<var:string,op:string,val:string>>")), known)
    return F.when(F.coalesce(right, F.lit(False)), p).otherwise(F.raise_error(F.concat(F.lit("no policy: "), F.coalesce(text, F.lit("null")))))


#: Kilometres of a unit; a number without one is in kilometres.
UNITS = {"km": 1.0, "m": 0.001, "mile": KM_PER_MILE, "miles": KM_PER_MILE}
DISTANCE = r"^\s*([0-9]+\.?[0-9]*|\.[0-9]+)\s*(km|miles|mile|m)?\s*$"


def distance_km(val: str) -> float:
    m = re.fullmatch(DISTANCE, val)
    if not m:
        raise ValueError(f"no distance: {val}")
    return float(m[1]) * UNITS[m[2] or "km"]


def distance_column(val: Column) -> Column:
    """distance_km() of a column."""
    unit = F.regexp_extract(val, DISTANCE, 2)
    scale = F.lit(UNITS["km"])
    for name, km in UNITS.items():
        scale = F.when(unit == name, km).otherwise(scale)
    return F.when(F.rlike(val, F.lit(DISTANCE)), F.regexp_extract(val, DISTANCE, 1).cast("double") * scale).otherwise(F.raise_error(F.concat(F.lit("no distance: "), val)).cast("double"))


def compile_preference(pref: tuple[str, str, str], prefix: str = "") -> Column:
    """A preference as a column over attribute columns of the variable's name; unknown attributes give null, which keeps a cell."""
    var, op, val = pref
    kind = VARIABLES[var]
    c = F.col(prefix + var)
    if kind == "boolean":
        return OPERATORS[op](c, F.lit(val.lower() == "true"))
    if kind == "distance":
        return OPERATORS[op](c, F.lit(distance_km(val)))
    return OPERATORS[op](c.cast("double") if kind == "number" else c, F.lit(float(val) if kind == "number" else val))


def satisfied(policy_prefs: Column, attrs: dict[str, Column]) -> Column:
    """Whether all preferences of an array hold for typed attributes; per-row policies, without a join for each. Null where an attribute is null, that is unknown;
    a preference of no known variable or operator, or of one that attrs has not, stops the query."""

    def one(p: Column) -> Column:
        out = F.raise_error(F.concat(F.lit("unknown preference: "), p["var"], F.lit(" "), p["op"])).cast("boolean")
        for var, a in attrs.items():
            kind = VARIABLES[var]
            if kind == "boolean":
                v = F.lower(p["val"]) == "true"
            elif kind == "distance":
                v = distance_column(p["val"])
            elif kind == "number":
                v = p["val"].cast("double")
            else:
                v = p["val"]
            test = F.raise_error(F.concat(F.lit("unknown operator: "), p["op"])).cast("boolean")
            for op, f in OPERATORS.items():
                test = F.when(p["op"] == op, f(a, v)).otherwise(test)
            out = F.when(p["var"] == var, test).otherwise(out)
        return out

    return F.forall(policy_prefs, one)


def derive_attributes(checkins: DataFrame) -> DataFrame:
    """user_id, leaf, n, home, office, outlier of the cells that a user has been to. Home: most visits at night; office: most on working days from 9 to 16;
    outlier: one visit, before 6 in the morning. Ties go to the lowest leaf. One aggregate by user and cell, and windows over its result."""
    night = (F.col("h") >= 22) | (F.col("h") < 6)
    work = F.col("h").between(9, 16) & F.dayofweek("ts").between(2, 6)
    cells = checkins.groupBy("user_id", "leaf").agg(F.count(F.lit(1)).alias("n"), F.count_if(night).alias("nights"), F.count_if(work).alias("works"), F.max(F.col("h") < 6).alias("early"))
    first = lambda c: (F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc(c), "leaf")) == 1) & (F.col(c) > 0)
    return cells.select("user_id", "leaf", "n", first("nights").alias("home"), first("works").alias("office"), ((F.col("n") == 1) & F.col("early")).alias("outlier"))


def popular_cells(checkins: DataFrame) -> DataFrame:
    """leaf, popular: visited as often as the middle one of all visited cells, or more."""
    counts = checkins.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))
    middle = counts.agg(F.percentile("n", 0.5).alias("middle"))
    return counts.crossJoin(F.broadcast(middle)).select("leaf", "n", (F.col("n") >= F.col("middle")).alias("popular"))


def popular_hours(checkins: DataFrame) -> DataFrame:
    """leaf, h, n, popular_hour: hours of the day at which a cell is visited as often as in the middle one of its hours with visits, or more."""
    counts = checkins.groupBy("leaf", "h").agg(F.count(F.lit(1)).alias("n"))
    middle = counts.groupBy("leaf").agg(F.percentile("n", 0.5).alias("middle"))
    return counts.join(middle, "leaf").select("leaf", "h", "n", (F.col("n") >= F.col("middle")).alias("popular_hour"))


def evaluate(policies: DataFrame, attributes: DataFrame, popular: DataFrame, leaves: DataFrame, at: DataFrame, conditions: DataFrame | None = None) -> DataFrame:
    """user_id, root_id, leaf: the cells of a user's range (the subtree of privacy_l around `at`: user_id, leaf, q, r) that fail a preference.

    A cell where the user has never been is no home, office or outlier; a cell without visits is not popular. conditions (leaf, and any of traffic, weather and
    reachable) are what is known of cells at the moment: a cell that it does not have is unknown and stays; without conditions a preference of them stops the
    query. Only users with preferences are expanded."""
    users = policies.where(F.size("prefs") > 0).join(at.select("user_id", F.col("leaf").alias("here"), F.col("q").alias("hq"), F.col("r").alias("hr")), "user_id")
    width = F.pow(F.lit(7), F.col("privacy_l")).cast("long")
    users = users.withColumn("root_id", F.floor(F.col("here") / width).cast("long"))
    cells = users.select("user_id", "root_id", "prefs", "hq", "hr", F.explode(F.sequence(F.col("root_id") * width, (F.col("root_id") + 1) * width - 1)).alias("leaf"))
    known = cells.join(choose.maybe_broadcast(leaves.select("leaf", "q", "r")), "leaf").join(choose.maybe_broadcast(popular.select("leaf", "popular")), "leaf", "left").join(attributes.select("user_id", "leaf", "home", "office", "outlier"), ["user_id", "leaf"], "left")
    now = [] if conditions is None else [c for c in ("traffic", "weather", "reachable") if c in conditions.columns]
    if now:
        known = known.join(choose.maybe_broadcast(conditions.select("leaf", *now)), "leaf", "left")
    from ..functions import hexgrid

    no = F.lit(False)
    attrs = {"home": F.coalesce("home", no), "office": F.coalesce("office", no), "outlier": F.coalesce("outlier", no), "popular": F.coalesce("popular", no), "distance": hexgrid.euclid(F.col("q"), F.col("r"), F.col("hq"), F.col("hr"))}
    attrs |= {c: F.col(c) for c in now}
    return known.where(~satisfied(F.col("prefs"), attrs)).select("user_id", "root_id", "leaf")


def resolve(pruned: DataFrame, delta: int, mode: str = "satisfy_all") -> DataFrame:
    """More cells to prune than delta: 'satisfy_all' keeps all of them (the matrix may lose its guarantee), 'cap' keeps delta in priority order (some
    preferences stay broken). The priority is the leaf's order, or a column `priority` where there is one."""
    if mode == "satisfy_all":
        return pruned
    if mode != "cap":
        raise ValueError(mode)
    order = ["priority", "leaf"] if "priority" in pruned.columns else ["leaf"]
    return pruned.withColumn("_rank", F.row_number().over(Window.partitionBy("user_id", "root_id").orderBy(*order))).where(F.col("_rank") <= delta).drop("_rank")
