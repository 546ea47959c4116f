"""Object sets from the given tables, and their enlargements."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.portable import h, u

SLOTS = 4


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _part_words(part: DataFrame) -> DataFrame:
    return part.select("p_partkey", F.array_distinct(F.concat(F.split("p_name", " "), F.array("p_brand", "p_type"))).alias("words"))


def catalog_like(spark: SparkSession, sf_dir: str, jitter: bool = True) -> DataFrame:
    """Few words, four a place: the parts by price and size.  Without jitter, many ties."""
    part = read(spark, sf_dir, "part")
    words = F.array_distinct(F.concat(F.split("p_name", " "), F.array("p_brand", "p_type")))
    y = F.lit(20.0) * F.col("p_size")
    return part.select(F.col("p_partkey").alias("object_id"), ((F.col("p_retailprice") - 900.0) * 10.0).alias("x"), (y - 20.0 * u("y", F.col("p_partkey")) if jitter else y).alias("y"), words.alias("kw"))


def orders_like(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Many places with short word sets: orders by price and day, with customer and part words."""
    orders, customer, line = (read(spark, sf_dir, t) for t in ("orders", "customer", "lineitem"))
    words = line.select("l_orderkey", "l_partkey").join(_part_words(read(spark, sf_dir, "part")), F.col("l_partkey") == F.col("p_partkey"))
    words = words.select("l_orderkey", F.explode("words").alias("w")).groupBy("l_orderkey").agg(F.collect_set("w").alias("words"))
    own = F.array(F.concat(F.lit("st_"), "o_orderstatus"), F.col("o_orderpriority"), F.col("c_mktsegment"), F.concat(F.lit("nation_"), F.col("c_nationkey").cast("string")))
    df = orders.join(customer, F.col("o_custkey") == F.col("c_custkey"), "left").join(words, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    kw = F.array_distinct(F.filter(F.concat(own, F.coalesce("words", F.array().cast("array<string>"))), lambda t: t.isNotNull()))
    return df.select(F.col("o_orderkey").alias("object_id"), (F.col("o_totalprice") / 500.0).alias("x"), (F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")) / F.lit(2.404)).alias("y"), kw.alias("kw"))


def tokens(text: str) -> Column:
    """Distinct lower-case words of three letters or more."""
    return F.array_distinct(F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), "[^a-z]+"), lambda w: F.length(w) >= 3))


def docs_like(spark: SparkSession, sf_dir: str, slots: int = SLOTS) -> DataFrame:
    """Places of the embeddings' first coordinates, each with a random document's words."""
    vectors = read(spark, sf_dir, "embeddings")
    places = vectors.select("vec_id", F.explode(F.array(*(F.struct(F.lit(s).alias("s"), F.element_at("embedding", 2 * s + 1).cast("double").alias("a"), F.element_at("embedding", 2 * s + 2).cast("double").alias("b")) for s in range(slots)))).alias("p"))
    docs = read(spark, sf_dir, "documents").select("doc_id", tokens("text").alias("kw"))
    n = docs.count()
    object_id = F.col("vec_id") * slots + F.col("p.s")
    places = places.select(object_id.alias("object_id"), (500 + 1000 * F.col("p.a")).alias("x"), (500 + 1000 * F.col("p.b")).alias("y")).withColumn("doc", h("doc", F.col("object_id")) % n)
    return places.join(docs, F.col("doc") == F.col("doc_id")).select("object_id", "x", "y", "kw")


def docs_good(spark: SparkSession, sf_dir: str, slots: int = SLOTS) -> DataFrame:
    """As docs_like, only places whose document is labelled good and not toxic."""
    n = read(spark, sf_dir, "documents").count()
    good = read(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select(F.col("doc_id").alias("doc"))
    df = docs_like(spark, sf_dir, slots).withColumn("doc", h("doc", F.col("object_id")) % n)
    return df.join(good, "doc", "left_semi").select("object_id", "x", "y", "kw")


def supplier_like(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partners of a project: suppliers with region, and brands and types they supply."""
    region = read(spark, sf_dir, "nation").join(F.broadcast(read(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")  # 25 and 5 rows
    supplied = read(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").join(read(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    supplied = supplied.select("l_suppkey", F.explode(F.array("p_brand", "p_type")).alias("w")).groupBy("l_suppkey").agg(F.collect_set("w").alias("words"))
    df = read(spark, sf_dir, "supplier").join(F.broadcast(region), F.col("s_nationkey") == F.col("n_nationkey"), "left").join(supplied, F.col("s_suppkey") == F.col("l_suppkey"), "left")
    kw = F.array_distinct(F.filter(F.concat(F.array("r_name"), F.coalesce("words", F.array().cast("array<string>"))), lambda t: t.isNotNull()))
    return df.select(F.col("s_suppkey").alias("object_id"), ((F.col("s_acctbal") + 1000.0) / 11.0).alias("x"), (1000.0 * u("sy", F.col("s_suppkey"))).alias("y"), kw.alias("kw"))


def events_like(events: DataFrame) -> DataFrame:
    """Events as objects (works on a stream too); keeps ``ts`` as a timestamp beside the object columns."""
    ts = F.col("ts").cast("timestamp")
    kw = F.array(F.col("event_type"), F.concat(F.lit("k"), F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")), F.concat(F.lit("u"), (F.col("user_id") % 20).cast("string")))
    x = (F.hour(ts) * 60 + F.minute(ts)) * 1000.0 / 1440.0
    return events.select(F.col("event_id").alias("object_id"), x.alias("x"), (F.least("value", F.lit(500.0)) * 2.0).alias("y"), F.filter(kw, lambda t: t.isNotNull()).alias("kw"), ts.alias("ts"))


def read_objects(spark: SparkSession, path: str, kind: str = "json", separator: str = " ") -> DataFrame:
    """Objects from JSON lines (object_id, x, y, kw as an array), or from CSV with a header, whose kw is one text
    of words parted by ``separator``.  Rows without an id or a place are left out; words count once."""
    place = "object_id BIGINT, x DOUBLE, y DOUBLE"
    if kind == "json":
        df = spark.read.schema(f"{place}, kw ARRAY<STRING>").json(path)
    elif kind == "csv":
        df = spark.read.schema(f"{place}, kw STRING").option("header", True).csv(path).withColumn("kw", F.filter(F.split("kw", separator), lambda w: w != ""))
    else:
        raise ValueError("kind must be json or csv")
    df = df.where("object_id is not null and x is not null and y is not null and not isnan(x) and not isnan(y)")
    return df.withColumn("kw", F.array_distinct(F.filter(F.coalesce("kw", F.array().cast("array<string>")), lambda w: w.isNotNull())))


def densify(objects: DataFrame, i: int) -> DataFrame:
    """Word sets united with those of i-1 hash-picked partners (their original words): about i times as many words.

    Object ids must be 0 .. n-1, as those of the catalog are; a partner that is missing adds nothing.  Both joins are
    merges: files say little of how many rows a few columns of them are, and a side of i-1 rows an object would be
    gathered in the driver to be broadcast."""
    n = objects.count()
    if i <= 1 or not n:
        return objects
    rounds = F.explode(F.array(*(F.lit(r) for r in range(1, i))))
    wanted = objects.select("object_id", rounds.alias("round")).withColumn("partner", h("den", F.col("round"), F.col("object_id")) % n)
    added = wanted.hint("merge").join(objects.select(F.col("object_id").alias("partner"), F.col("kw").alias("theirs")), "partner").groupBy("object_id").agg(F.array_distinct(F.flatten(F.collect_list("theirs"))).alias("added"))
    return objects.join(added.hint("merge"), "object_id", "left").select("object_id", "x", "y", F.array_union("kw", F.coalesce("added", F.array().cast("array<string>"))).alias("kw"))


def _new_places(objects: DataFrame, docs: DataFrame, times: int, seed: int, jitter: float) -> DataFrame:
    """The objects that ``grow`` adds: (object_id, copy, doc, x, y)."""
    n, m = objects.count(), docs.count()
    new = objects.select(F.col("object_id").alias("base"), F.explode(F.sequence(F.lit(1), F.lit(times - 1))).alias("copy")).withColumn("object_id", F.col("base") + F.col("copy").cast("long") * n)
    new = new.withColumn("place", h("gs", seed, F.col("object_id")) % n).withColumn("doc", h("gd", seed, F.col("object_id")) % m)
    at = objects.select(F.col("object_id").alias("place"), F.col("x").alias("sx"), F.col("y").alias("sy"))
    x = F.col("sx") + jitter * (u("gx", seed, F.col("object_id")) - 0.5)
    y = F.col("sy") + jitter * (u("gy", seed, F.col("object_id")) - 0.5)
    return new.join(at, "place").select("object_id", "copy", "doc", x.alias("x"), y.alias("y"))


def only_words(kw: str, only: list[str] | None) -> Column:
    """The words of ``kw`` that are listed; all of them without a list."""
    if only is None:
        return F.col(kw)
    return F.filter(kw, lambda w: w.isin(only)) if only else F.array().cast("array<string>")


def grow(objects: DataFrame, docs: DataFrame, times: int, seed: int = 0, jitter: float = 1.0, only: list[str] | None = None) -> DataFrame:
    """``times`` as many objects with like locations: each new one stands beside a hash-picked seed object
    and has the words of a hash-picked document.  Object and document ids must be 0 .. n-1.

    ``only``: of all word sets, just these words; documents lose the others before they meet objects."""
    own = objects.withColumn("kw", only_words("kw", only))
    if times <= 1 or not docs.count() or not objects.count():
        return own
    words = docs.select(F.col("doc_id").alias("doc"), tokens("text").alias("kw")).withColumn("kw", only_words("kw", only))
    return own.unionByName(_new_places(objects, docs, times, seed, jitter).join(words, "doc").select("object_id", "x", "y", "kw"))


def grown_counts(objects: DataFrame, docs: DataFrame, times: int, seed: int = 0, jitter: float = 1.0) -> tuple[DataFrame, DataFrame]:
    """Of the set that ``grow`` makes, by copy (0: the objects themselves): (copy, keyword, df) and (copy, x0, x1, y0, y1).

    A document's words are counted once, each with the numbers of objects of all copies that have the document."""
    box = [F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")]
    counts = objects.select(F.lit(0).alias("copy"), F.explode("kw").alias("keyword")).groupBy("copy", "keyword").agg(F.count("*").alias("df"))
    boxes = objects.groupBy(F.lit(0).alias("copy")).agg(*box)
    if times <= 1 or not docs.count() or not objects.count():
        return counts, boxes
    new = _new_places(objects, docs, times, seed, jitter).join(docs.select(F.col("doc_id").alias("doc")), "doc")
    copies = range(1, times)
    held = new.groupBy("doc").agg(*(F.count_if(F.col("copy") == c).alias(f"n{c}") for c in copies))
    words = docs.select(F.col("doc_id").alias("doc"), tokens("text").alias("kw")).join(held, "doc").select(F.explode("kw").alias("keyword"), *(f"n{c}" for c in copies))
    sums = words.groupBy("keyword").agg(*(F.sum(f"n{c}").alias(f"n{c}") for c in copies))
    each = F.explode(F.array(*(F.struct(F.lit(c).alias("copy"), F.col(f"n{c}").alias("df")) for c in copies))).alias("s")
    return counts.unionByName(sums.select("keyword", each).select("s.copy", "keyword", "s.df").where("df > 0")), boxes.unionByName(new.groupBy("copy").agg(*box))
