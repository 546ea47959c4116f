"""Keyword index without pointers: a pyramid of grid cells per keyword, and its best-first descent."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.geometry import distance, loose, morton
from ..model import Layout, validate_objects, validate_queries
from ..plans.shared import everywhere, settle
from .nearest import terms

#: Levels 0 (leaves) to LEVELS - 1 (one cell); leaf cells a side; width of the plane.
LEVELS = 6
SIDE = 1 << (LEVELS - 1)
EXTENT = 2000.0


#: Areas a side of a stored layout, as a power of two: a partition each, and what a batch reads is listed by area.
AREA_BITS = 4
#: Keywords of a batch up to which they are also listed for the scan of a stored pyramid.
MOST_LISTED = 1_000


def _place(v: Column, low: float, side: int, width: float) -> Column:
    """The row or column of a grid; what lies outside belongs to the edge."""
    return F.least(F.greatest(F.floor((v - low) * side / width), F.lit(0)), F.lit(side - 1)).cast("long")


def _cells(objects: DataFrame, side: int, extent: float, low: tuple[float, float] = (0.0, 0.0)) -> DataFrame:
    cx, cy = (_place(F.col(c), a, side, extent) for c, a in zip("xy", low, strict=True))
    return objects.select("object_id", "x", "y", F.explode("kw").alias("keyword"), cx.alias("cx"), cy.alias("cy"))


def build_pyramid(objects: DataFrame, levels: int = LEVELS, extent: float = EXTENT, low: tuple[float, float] = (0.0, 0.0)) -> DataFrame:
    """(level, keyword, cx, cy, n, min_x, max_x, min_y, max_y): how many holders of a word a cell has, and their box.

    A level is summed from the one below it, so postings are shuffled once."""
    leaf = _cells(validate_objects(objects), 1 << (levels - 1), extent, low)
    level = leaf.groupBy("keyword", "cx", "cy").agg(F.count("*").alias("n"), F.min("x").alias("min_x"), F.max("x").alias("max_x"), F.min("y").alias("min_y"), F.max("y").alias("max_y"))
    out = None
    for i in range(levels):
        if i:
            level = level.groupBy("keyword", F.shiftright("cx", 1).alias("cx"), F.shiftright("cy", 1).alias("cy")).agg(F.sum("n").alias("n"), F.min("min_x").alias("min_x"), F.max("max_x").alias("max_x"), F.min("min_y").alias("min_y"), F.max("max_y").alias("max_y"))
        own = level.select(F.lit(i).alias("level"), "keyword", "cx", "cy", "n", "min_x", "max_x", "min_y", "max_y")
        out = own if out is None else out.union(own)
    return out


def descend(pyramid: DataFrame, queries: DataFrame, levels: int) -> DataFrame:
    """The leaves that can hold the nearest holder of a query keyword: (query_id, qx, qy, bit, keyword, cx, cy).

    At each level a frontier cell stays if its nearest edge is not beyond the least farthest corner of the frontier."""
    t = terms(queries)
    out = lambda low, high, q: F.greatest(F.col(low) - F.col(q), F.col(q) - F.col(high), F.lit(0.0))
    far = lambda low, high, q: F.greatest(F.abs(F.col(q) - F.col(low)), F.abs(F.col(q) - F.col(high)))
    size = lambda a, b: F.sqrt(a * a + b * b)
    near_d = size(out("min_x", "max_x", "qx"), out("min_y", "max_y", "qy"))
    far_d = size(far("min_x", "max_x", "qx"), far("min_y", "max_y", "qy"))
    best = F.min("far").over(W.partitionBy("query_id", "bit"))  # a few cells a query keyword
    frontier = everywhere(t)
    for level in range(levels - 1, -1, -1):
        cells = pyramid.where(F.col("level") == level).drop("level", "n")
        on = ["keyword"] if level == levels - 1 else ["keyword", "cx", "cy"]
        # the frontier is a written table: its size decides whether it is sent everywhere
        seen = cells.join(frontier, on).withColumn("near", near_d).withColumn("far", far_d).withColumn("reach", best)
        kept = settle(seen.where(F.col("near") <= loose(F.col("reach"))).select("query_id", "qx", "qy", "bit", "keyword", "cx", "cy"))
        if level:
            inner = F.explode(F.array(*(F.struct((F.col("cx") * 2 + i).alias("cx"), (F.col("cy") * 2 + j).alias("cy")) for i in (0, 1) for j in (0, 1))))
            frontier = kept.select("query_id", "qx", "qy", "bit", "keyword", inner.alias("c")).select("query_id", "qx", "qy", "bit", "keyword", "c.cx", "c.cy")
    return kept


def _nearest_of(leaf: DataFrame, frontier: DataFrame) -> DataFrame:
    hits = leaf.join(frontier, ["keyword", "cx", "cy"])
    best = hits.groupBy("query_id", "bit").agg(F.min(F.struct(distance("x", "y", "qx", "qy").alias("d"), "object_id", "x", "y")).alias("n"))
    return best.select("query_id", "bit", "n.*")


def pyramid_nn(objects: DataFrame, pyramid: DataFrame, queries: DataFrame, levels: int = LEVELS, extent: float = EXTENT) -> DataFrame:
    """Nearest holder of each query keyword by descent: (query_id, bit, d, object_id, x, y).

    The leaves that the descent leaves are joined with their objects only."""
    objects, queries = validate_objects(objects), validate_queries(queries)
    pyramid = settle(pyramid.join(everywhere(terms(queries).select("keyword").distinct()), "keyword", "left_semi"))
    return _nearest_of(_cells(objects, 1 << (levels - 1), extent), descend(pyramid, queries, levels))


@dataclass(frozen=True)
class Stored(Layout):
    """A folder of ``write_layout``; every method takes it in place of an object table.

    Nearest holders come by descent of the stored pyramid, a level a partition and words sorted in it.  Objects are
    partitioned by area, and only the areas are read that leaves of the descent or disks of the queries touch."""

    spark: SparkSession
    path: str
    low: tuple[float, float]
    width: float
    levels: int

    def _in_areas(self, areas: DataFrame) -> DataFrame:
        """Objects of the areas (column area) listed: their number is bounded by the grid of areas."""
        found = sorted(r[0] for r in areas.distinct().collect())
        return self._stored().where(F.col("area").isin(found)).drop("area")

    def _stored(self) -> DataFrame:
        return self.spark.read.schema("object_id bigint, x double, y double, kw array<string>, area int").parquet(f"{self.path}/objects")

    def every(self) -> DataFrame:
        return self._stored().drop("area")

    def pyramid(self, words: DataFrame) -> DataFrame:
        """The stored pyramid's rows of the words (column keyword)."""
        df = self.spark.read.schema("keyword string, cx bigint, cy bigint, n bigint, min_x double, max_x double, min_y double, max_y double, level int").parquet(f"{self.path}/pyramid")
        words = words.distinct()
        listed = [r[0] for r in words.limit(MOST_LISTED + 1).collect()]
        if len(listed) <= MOST_LISTED:
            return df.where(F.col("keyword").isin(listed))
        return df.join(everywhere(words), "keyword", "left_semi")

    def nearest(self, queries: DataFrame) -> DataFrame:
        frontier = descend(self.pyramid(terms(queries).select("keyword")), queries, self.levels)
        up = self.levels - 1 - AREA_BITS
        areas = frontier.select((F.shiftright("cy", up) * (1 << AREA_BITS) + F.shiftright("cx", up)).cast("int").alias("area"))
        return _nearest_of(_cells(self._in_areas(areas), 1 << (self.levels - 1), self.width, self.low), frontier)

    def around(self, disks: DataFrame) -> DataFrame:
        side = 1 << AREA_BITS
        span = lambda q, low: F.sequence(*(_place(F.col(q) + s * F.col("radius"), low, side, self.width) for s in (-1, 1)))
        at = disks.where("radius is not null").select(F.explode(span("qx", self.low[0])).alias("ax"), span("qy", self.low[1]).alias("rows"))
        at = at.select("ax", F.explode("rows").alias("ay"))
        return self._in_areas(at.select((F.col("ay") * side + F.col("ax")).cast("int").alias("area")))


def write_layout(objects: DataFrame, path: str, levels: int = LEVELS) -> None:
    """An object table as a folder for ``open_layout``: objects by area and in Z-order, their pyramid, and its extent.

    The extent is the objects' own, so none of them needs to lie in a fixed plane.  ``levels`` is over AREA_BITS; more of
    them make smaller leaves."""
    if levels <= AREA_BITS:
        raise ValueError(f"a layout needs over {AREA_BITS} levels")
    objects, spark = validate_objects(objects), objects.sparkSession
    box = objects.where("abs(x) < 1e300 and abs(y) < 1e300").agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    x0, x1, y0, y1 = (0.0, 1.0, 0.0, 1.0) if box[0] is None else box
    width = max(x1 - x0, y1 - y0) or 1.0
    side, bits = 1 << AREA_BITS, 16
    area = _place(F.col("y"), y0, side, width) * side + _place(F.col("x"), x0, side, width)
    df = objects.withColumn("area", area.cast("int")).withColumn("z", morton(F.col("x") - x0, F.col("y") - y0, bits, 0.0, width))
    df.repartitionByRange("z").sortWithinPartitions("area", "z").drop("z").write.partitionBy("area").mode("overwrite").parquet(f"{path}/objects")
    pyramid = build_pyramid(Stored(spark, path, (x0, y0), width, levels).every(), levels, width, (x0, y0))
    pyramid.repartitionByRange("level", "keyword").sortWithinPartitions("level", "keyword").write.partitionBy("level").mode("overwrite").parquet(f"{path}/pyramid")
    spark.createDataFrame([(x0, y0, width, levels)], _META).write.mode("overwrite").parquet(f"{path}/meta")


_META = "x0 double, y0 double, width double, levels int"


def open_layout(spark: SparkSession, path: str) -> Stored:
    """The layout that ``write_layout`` left in a folder."""
    x0, y0, width, levels = spark.read.schema(_META).parquet(f"{path}/meta").first()
    return Stored(spark, path, (x0, y0), width, levels)


def write_clustered(objects: DataFrame, path: str, files: int, bits: int = 10, extent: float = EXTENT) -> None:
    """Objects as Parquet, ranged over files and sorted in them by Z-order, partitioned by coarse cell: a disk then
    touches few partitions, and row groups have narrow x and y ranges."""
    df = objects.withColumn("z", morton("x", "y", bits, 0.0, extent)).withColumn("area", F.shiftright("z", 2 * bits - 4))
    df.repartitionByRange(files, "z").sortWithinPartitions("area", "z").write.partitionBy("area").mode("overwrite").parquet(path)


def read_clustered(spark, path: str, x0: float, x1: float, y0: float, y1: float) -> DataFrame:
    """Objects of a box; the filters reach the Parquet scan."""
    df = spark.read.parquet(path)
    return df.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1)).drop("z", "area")
