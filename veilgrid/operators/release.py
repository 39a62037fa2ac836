"""Release: a reported cell for each request, drawn from the row of the user's cell after pruning and coarsening.

The fused form never makes a pruned matrix: it filters and scales the few rows that a request needs. The literal form (prune, reduce, pick) is there to
check it against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hexgrid
from ..plans import choose
from . import matrices


def uniform_number(*columns: Column, seed: int = 0) -> Column:
    """A reproducible number in [0, 1) from integers: for tests and bulk runs. Who knows its inputs can repeat it, so production uses rand()."""
    h = F.lit(seed % 1000003).cast("long")
    for c in columns:
        h = (h * 7919 + c * 104729 + 12345) % 1000003
        h = (h * h + h * 31 + 17) % 1000003
    return h / F.lit(1000003.0)


def pick(cols: Column, cdf: Column, u: Column) -> Column:
    """The first column whose running sum exceeds u; the last one where rounding leaves u above all. u is computed a single time, not for every element."""
    at = once(u, lambda v: F.size(F.filter(cdf, lambda x: x <= v)))
    return F.element_at(cols, F.least(at + 1, F.size(cols)))


def release_level0(checkins: DataFrame, packed: DataFrame, level: int, u: Column) -> DataFrame:
    """checkins (leaf, ...) with reported: no preferences, precision 0. The packed matrix joins on (root, row); small ones are broadcast by their size."""
    rows = packed.select(F.col("root_id").alias("_root"), F.col("i").alias("_i"), "cols", "cdf")
    c = checkins.withColumn("_root", hexgrid.ancestor(F.col("leaf"), level)).withColumn("_i", F.col("leaf"))
    return c.join(rows, ["_root", "_i"]).withColumn("_u", u).withColumn("reported", pick(F.col("cols"), F.col("cdf"), F.col("_u"))).drop("_root", "_i", "_u", "cols", "cdf")


def reduced(matrix: DataFrame, level: int) -> DataFrame:
    return matrices.pack(matrix).withColumn("level", F.lit(level))


def secret_number(secret: str, *columns: Column) -> Column:
    """A number in [0, 1) that only who knows the secret can repeat: equal columns give equal numbers, so reports of one place in one epoch never add up."""
    digest = F.sha2(F.concat_ws("|", F.lit(secret), *[c.cast("string") for c in columns]), 256)
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") / F.lit(float(16**13))


def obfuscate(requests: DataFrame, packed: DataFrame, prior: DataFrame, pruned: DataFrame, u: Column, on_pruned_origin: str = "nearest") -> DataFrame:
    """requests (user_id, leaf, privacy_l, precision_l, and what u needs) -> the same, row for row, with reported and level.

    packed has the rows of all roots (root_id, i, cols, z) of one or several privacy levels: a column privacy_l says which, else the number of cells does. prior is
    (leaf, p); pruned (user_id, leaf). The origin itself may be pruned: 'nearest' takes the nearest cell that is left, 'keep_row' its own row without the pruned
    columns, 'error' stops. A request whose whole range is pruned has reported null. Chances are made once for each cell, levels and set of cells that are gone
    from the range, whoever asks, and drawn from for each request, so equal requests are all answered."""
    asked = requests.withColumn("_root", F.floor(F.col("leaf") / F.pow(F.lit(7), F.col("privacy_l")).cast("long")).cast("long"))
    # The cells that are gone from a user's range, by a digest: users with the same ones share it, and requests carry no sets.
    users = asked.select("user_id", "privacy_l").distinct()
    gone = pruned.join(users, "user_id").withColumn("_root", F.floor(F.col("leaf") / F.pow(F.lit(7), F.col("privacy_l")).cast("long")).cast("long"))
    # The join below needs no nulls; left out here, both uses have one plan, which Spark then runs once.
    gone = gone.where("user_id is not null and privacy_l is not null and _root is not null").groupBy("user_id", "privacy_l", "_root").agg(F.array_sort(F.collect_set("leaf")).alias("gone"))
    gone = gone.withColumn("_set", F.sha2(F.concat_ws(",", F.transform("gone", lambda c: c.cast("string"))), 256))
    sets = gone.groupBy("_set").agg(F.any_value("gone").alias("gone"))
    asked = asked.join(gone.drop("gone"), ["user_id", "privacy_l", "_root"], "left").withColumn("_set", F.coalesce("_set", F.lit(""))).drop("_root")
    names = ["leaf", "privacy_l", "precision_l", "_set"]
    # Few and small rows with much work each: dealt by number, as a deal by size would leave them to one task.
    kinds = asked.select(*names).distinct().join(sets, "_set", "left").withColumn("gone", F.coalesce("gone", F.array().cast("array<bigint>")))
    kinds = kinds.repartition(int(requests.sparkSession.conf.get("spark.sql.shuffle.partitions")), "leaf", "_set")
    rows = _chances(kinds, names, packed, prior, on_pruned_origin)
    rows = rows.select(*[F.col(c).alias(f"_of_{c}") for c in names], "_cells", "_cdf")
    same = None
    for c in names:
        equal = F.col(c).eqNullSafe(F.col(f"_of_{c}"))
        same = equal if same is None else same & equal
    out = asked.join(rows, same, "left").withColumn("_u", u)
    reported = F.when(F.size("_cells") > 0, pick(F.col("_cells"), F.col("_cdf"), F.col("_u")))
    return out.select(*requests.columns, reported.alias("reported"), F.col("precision_l").alias("level"))


def once(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value) with value computed a single time, also where use has it inside a function of array elements."""
    return F.transform(F.array(value), use)[0]


def summed(cells: Column) -> Column:
    """An array of (c, z) sorted by c, with one sum of z for each c, in one fold."""
    kind = "array<struct<c:bigint,z:double>>"
    last = lambda acc: F.array(F.struct(acc["c"].alias("c"), acc["z"].alias("z"))).cast(kind)
    start = F.struct(F.lit(None).cast("long").alias("c"), F.lit(0.0).alias("z"), F.array().cast(kind).alias("out"))

    def step(acc: Column, e: Column) -> Column:
        same = acc["c"].eqNullSafe(e["c"])
        out = F.when(same | acc["c"].isNull(), acc["out"]).otherwise(F.concat(acc["out"], last(acc)))
        return F.struct(e["c"].alias("c"), (F.when(same, acc["z"]).otherwise(0.0) + e["z"]).alias("z"), out.alias("out"))

    return F.aggregate(cells, start, step, lambda acc: F.when(acc["c"].isNull(), acc["out"]).otherwise(F.concat(acc["out"], last(acc))))


def _chances(requests: DataFrame, names: list[str], packed: DataFrame, prior: DataFrame, on_pruned_origin: str) -> DataFrame:
    """The columns named of requests (leaf, privacy_l, precision_l, gone) with the cells that may be reported (_cells) and the running sum of their chances (_cdf). At
    precision 0 that is one row of the matrix, filtered and scaled in place; at a coarser level the rows under the origin's ancestor, each summed to coarse cells
    before they are weighed by their priors."""
    if on_pruned_origin not in ("nearest", "keep_row", "error"):
        raise ValueError(on_pruned_origin)
    seven = lambda level: F.pow(F.lit(7), level).cast("long")
    width = seven(F.col("privacy_l"))
    r = requests.withColumn("root_id", F.floor(F.col("leaf") / width).cast("long"))
    origin = F.col("leaf")
    if on_pruned_origin == "error":
        origin = F.when(F.array_contains("gone", F.col("leaf")), F.raise_error(F.lit("the origin is pruned")).cast("long")).otherwise(origin)
    elif on_pruned_origin == "nearest":
        q, rr = hexgrid.axial(F.col("leaf"))
        cells = F.array_except(F.sequence(F.col("root_id") * width, (F.col("root_id") + 1) * width - 1), F.col("gone"))

        def far(c: Column) -> Column:
            cq, cr = hexgrid.axial(c)
            dq, dr = cq - q, cr - rr
            return F.struct((dq * dq + dq * dr + dr * dr).alias("d"), c.alias("leaf"))

        nearest = F.array_min(F.transform(cells, far))
        origin = F.when(F.array_contains("gone", F.col("leaf")), nearest["leaf"]).otherwise(origin)
    # Whether each cell of the range is gone, once for a request: rows of the matrix then look it up by place.
    first = F.col("root_id") * width
    r = r.withColumn("origin", origin).withColumn("_gone", F.transform(F.sequence(first, first + width - 1), lambda c: F.array_contains("gone", c)))
    if "privacy_l" not in packed.columns:
        packed = packed.withColumn("privacy_l", F.ceil(F.log(F.size("cols").cast("double")) / F.log(F.lit(7.0)) - 1e-9))
    matrix = packed.select(F.col("privacy_l").cast("int").alias("_l"), F.col("root_id").alias("_root"), "i", "cols", "z")
    kept = F.filter(F.arrays_zip(F.col("cols").alias("c"), F.col("z").alias("z")), lambda e: ~F.get("_gone", (e["c"] - first).cast("int")))
    mass = lambda k: F.aggregate(k, F.lit(0.0), lambda acc, e: acc + e["z"])

    def with_rows(x: DataFrame) -> DataFrame:
        return x.join(matrix, (F.col("privacy_l") == F.col("_l")) & (F.col("root_id") == F.col("_root")) & (F.col("_row") == F.col("i")), "left")

    fine = with_rows(r.where("precision_l = 0").withColumn("_row", F.col("origin")))
    scaled = once(kept, lambda k: once(mass(k), lambda m: F.transform(F.sort_array(k), lambda e: F.struct(e["c"].alias("c"), (e["z"] / m).alias("z")))))
    fine = fine.select(*names, scaled.alias("_kept")).select(*names, F.col("_kept.c").alias("_cells"), F.col("_kept.z").alias("_z"))
    step = seven(F.col("precision_l"))
    r = r.where("precision_l > 0").withColumn("_up", F.floor(F.col("origin") / step).cast("long"))
    coarse = r.withColumn("_row", F.explode_outer(F.array_except(F.sequence(F.col("_up") * step, (F.col("_up") + 1) * step - 1), F.col("gone"))))
    coarse = with_rows(coarse).join(choose.maybe_broadcast(prior.select(F.col("leaf").alias("_leaf"), F.col("p").alias("_p"))), F.col("_row") == F.col("_leaf"), "left")
    up = F.transform(F.sort_array(kept), lambda e: F.struct(F.floor(e["c"] / step).cast("long").alias("c"), e["z"].alias("z")))
    part = once(up, lambda k: once(mass(k), lambda m: F.when(m > 0, F.transform(summed(k), lambda e: F.struct(e["c"].alias("c"), (e["z"] / m).alias("z"))))))
    coarse = coarse.select(*names, F.coalesce("_p", F.lit(0.0)).alias("_p"), part.alias("_z"))
    rows = coarse.groupBy(*names).agg(F.max("_p").alias("_most"), F.sort_array(F.collect_list(F.when(F.col("_z").isNotNull(), F.struct("_p", "_z")))).alias("_rows"))
    # Priors weigh the rows under one ancestor; all alike where they have none.
    weight = lambda e: F.when(F.col("_most") > 0, e["_p"]).otherwise(F.lit(1.0))
    weighed = F.flatten(F.transform("_rows", lambda e: F.transform(e["_z"], lambda x: F.struct(x["c"].alias("c"), (x["z"] * weight(e)).alias("z")))))
    sums = F.filter(summed(F.sort_array(weighed)), lambda e: e["z"] > 0)
    rows = rows.select(*names, sums.alias("_sums")).select(*names, F.col("_sums.c").alias("_cells"), F.col("_sums.z").alias("_z"))
    both = fine.unionByName(rows)
    chances = once(F.aggregate("_z", F.lit(0.0), lambda acc, x: acc + x), lambda t: F.transform("_z", lambda x: x / t))
    return both.withColumn("_cdf", matrices.cumulative(chances))
