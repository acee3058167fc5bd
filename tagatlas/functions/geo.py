"""Places: quad-tree codes, administrative codes, and coordinates inferred from place names.

A code is the path from the globe down: '1', then a digit a level, 1 to 4 for north-west, north-east,
south-west and south-east.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ROOT = "1"
_MERCATOR_LAT = 85.05112878


def _index(share: Column, level: int) -> Column:
    cells = 1 << level
    return F.greatest(F.lit(0), F.least(F.lit(cells - 1), F.floor(share * cells))).cast("long")


def quad_code(lon: Column, lat: Column, level: int, projection: str = "degrees") -> Column:
    """The cell of a point, null if a coordinate is null or not a number.

    Borders belong to the east and the south; points on the outer edge fall into the last cell. Cells
    halve degrees, or the map's height with ``projection="mercator"``.
    """
    if projection == "mercator":
        rad = F.radians(F.greatest(F.lit(-_MERCATOR_LAT), F.least(F.lit(_MERCATOR_LAT), lat)))
        down = (1 - F.log(F.tan(rad) + 1 / F.cos(rad)) / 3.141592653589793) / 2
    elif projection == "degrees":
        down = (90 - lat) / 180
    else:
        raise ValueError("projection must be degrees or mercator")
    x, y = _index((lon + 180) / 360, level), _index(down, level)
    bit = lambda v, k: F.shiftright(v, k).bitwiseAND(F.lit(1))
    digits = [(bit(x, k) + 2 * bit(y, k) + 1).cast("string") for k in range(level - 1, -1, -1)]
    there = lon.isNotNull() & lat.isNotNull() & ~F.isnan(lon) & ~F.isnan(lat)
    return F.when(there, F.concat(F.lit(ROOT), *digits))


def admin_code(*parts: Column) -> Column:
    """A path of names, as an alternative to cells: region, nation, and so on."""
    return F.concat_ws("/", *parts)


def parent(code: Column) -> Column:
    """The cell above; null for the globe."""
    return F.when(F.char_length(code) > 1, F.substring(code, F.lit(1), F.char_length(code) - 1))


def ancestors(code: Column) -> Column:
    """The cell and all above it, from the globe down."""
    return F.transform(F.sequence(F.lit(1), F.char_length(code)), lambda i: F.substring(code, F.lit(1), i))


def children(code: Column) -> Column:
    return F.transform(F.array(*(F.lit(str(d)) for d in range(1, 5))), lambda d: F.concat(code, d))


def adaptive_leaves(msgs: DataFrame, code: str, most: int) -> DataFrame:
    """``msgs`` with ``leaf``: the shortest prefix of ``code`` that holds at most ``most`` messages, else the whole code.

    Counts of all prefixes come from one aggregation; the prefixes that hold too many are few, one for
    each ``most`` messages and level at the most.
    """
    counts = msgs.where(F.col(code).isNotNull()).select(F.explode(ancestors(F.col(code))).alias("prefix")).groupBy("prefix").agg(F.count("*").alias("n"))
    fits = counts.where(F.col("n") <= most).select("prefix")
    chosen = msgs.where(F.col(code).isNotNull()).select(code).distinct().withColumn("prefix", F.explode(ancestors(F.col(code)))).join(fits, "prefix").groupBy(code).agg(F.min_by("prefix", F.char_length("prefix")).alias("leaf"))
    return msgs.join(chosen, code, "left").withColumn("leaf", F.coalesce("leaf", code))


def fit_place_density(msgs: DataFrame, level: int) -> DataFrame:
    """``place, cell, n, prob, cum_lo, cum_hi``: where the located messages of a place name lie, as shares in order of cells."""
    counts = msgs.where(F.col("lon").isNotNull() & F.col("lat").isNotNull() & F.col("place").isNotNull()).withColumn("cell", quad_code(F.col("lon"), F.col("lat"), level)).groupBy("place", "cell").agg(F.count("*").alias("n"))
    w = Window.partitionBy("place")
    upto = F.sum("n").over(w.orderBy("cell").rowsBetween(Window.unboundedPreceding, 0))
    total = F.sum("n").over(w)
    return counts.select("place", "cell", "n", (F.col("n") / total).alias("prob"), ((upto - F.col("n")) / total).alias("cum_lo"), (upto / total).alias("cum_hi"))


def draw(msg: Column, seed: int) -> Column:
    """A number in [0, 1) from the id alone, by multiplication modulo 2^32."""
    return F.pmod(msg * 2654435761 + seed, F.lit(1 << 32)) / float(1 << 32)


def cell_centre(code: Column) -> tuple[Column, Column]:
    """Longitude and latitude of the middle of a cell of degrees."""
    def along(bit: int) -> Column:
        digits = F.transform(F.sequence(F.lit(2), F.char_length(code)), lambda i: F.substring(code, i, F.lit(1)).cast("int") - 1)
        step = F.aggregate(digits, F.struct(F.lit(0.0).alias("at"), F.lit(1.0).alias("size")), lambda a, d: F.struct((a["at"] + a["size"] / 2 * F.shiftright(d, bit).bitwiseAND(F.lit(1))).alias("at"), (a["size"] / 2).alias("size")))
        return F.when(F.char_length(code) > 1, step["at"] + step["size"] / 2).otherwise(F.lit(0.5))

    return along(0) * 360 - 180, 90 - along(1) * 180


def impute_coordinates(msgs: DataFrame, density: DataFrame, seed: int = 0) -> DataFrame:
    """``msgs`` with ``cell`` and ``imputed``, and coordinates for messages that had only a place name.

    A draw from the message's id picks the cell whose interval of cumulated shares holds it; the point is
    the cell's middle. Messages whose place is unknown keep null coordinates.
    """
    level = F.col("lon").isNull() | F.col("lat").isNull()
    d = density.select(F.col("place").alias("_place"), F.col("cell").alias("_cell"), "cum_lo", "cum_hi")
    u = F.when(level, draw(F.col("msg_id"), seed))
    met = msgs.withColumn("_u", u).join(d, (F.col("place") == F.col("_place")) & (F.col("_u") >= F.col("cum_lo")) & (F.col("_u") < F.col("cum_hi")), "left")
    lon, lat = cell_centre(F.col("_cell"))
    got = met.withColumn("imputed", F.col("_cell").isNotNull()).withColumn("lon", F.when(F.col("imputed"), lon).otherwise(F.col("lon"))).withColumn("lat", F.when(F.col("imputed"), lat).otherwise(F.col("lat")))
    return got.withColumnRenamed("_cell", "cell").drop("_u", "_place", "cum_lo", "cum_hi")
