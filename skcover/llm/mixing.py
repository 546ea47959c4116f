"""Mixing sources to target weights by Pfair scheduling.

A source with weight w of a total W owns, of every W slots, w.  Its j-th block is released at slot
floor(j*W/w) and due by slot ceil((j+1)*W/w); earliest deadline first fills the slots, so at any
slot a source has had its share of slots to within less than one block.  With whole-number weights
the schedule repeats every W slots: the driver makes one such period (W entries), and the slot of
a block follows from its number by arithmetic.  Ranks inside a source come from hashed buckets
whose counts are summed first: as many buckets as the largest source needs to have ``BUCKET_ROWS``
rows in each.  A bucket that is far larger holds a repeated key (or rows without one); it is dealt
again by the rows' own hashes, so only rows that are equal in every column stay together.

No row is dropped or repeated.  Where a source is used up its later slots stay empty; the others
go on in their own windows.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut, parts

#: Rows of one block.
BLOCK_ROWS = 16
#: Share units; sources that are not named count 1.
WEIGHTS = {"src0": 4, "src1": 3, "src2": 2}
#: The longest period that the driver lays out.
MOST_SLOTS = 1_000_000
#: Rows of a source that one bucket holds about; buckets are prefixes of the row key's md5.
BUCKET_ROWS = 50_000
#: Buckets with repeated keys up to which their table is sent to every task.
MOST_SENT = 100_000


def period(weights: dict[str, int]) -> dict[str, list[int]]:
    """For each source, the slots of its blocks within one period of sum(weights) slots."""
    slots = sum(weights.values())
    release = [(0, name, 0) for name in sorted(weights) if weights[name] > 0]
    ready: list[tuple[int, str, int]] = []
    out: dict[str, list[int]] = {name: [] for name in weights}
    heapq.heapify(release)
    for t in range(slots):
        while release and release[0][0] <= t:
            _, name, j = heapq.heappop(release)
            heapq.heappush(ready, (-(-(j + 1) * slots // weights[name]), name, j))
        _, name, j = heapq.heappop(ready)
        out[name].append(t)
        if j + 1 < weights[name]:
            heapq.heappush(release, ((j + 1) * slots // weights[name], name, j + 1))
    return out


def _mark(rows: DataFrame, columns: list[str]) -> Column:
    """A hash of the whole row; columns with maps, which have no hash, by their JSON."""
    types = dict(rows.dtypes)
    return F.xxhash64(*(F.to_json(F.struct(F.col(f"`{c}`"))) if "map<" in types[c] else F.col(f"`{c}`") for c in columns))


def interleave(rows: DataFrame, weights: dict[str, int] | None = None, block_rows: int = BLOCK_ROWS, source_col: str = "source", key_col: str = "doc_id", bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """``rows`` with ``mix_block``, ``mix_slot`` and ``mix_row`` added; their order by (mix_slot, mix_row) is the mix.

    Weights are whole numbers; a source that is not named has 1, one with 0 or less is refused.  A
    null source is a source of its own.  Inside a source rows are taken in the order of md5(key),
    then key; repeated keys follow each other, null keys come before empty ones.  Columns of these names
    are replaced.  Texts are not looked at.  An empty table gives an empty one.
    """
    weights = WEIGHTS if weights is None else weights
    if any(not isinstance(w, int) or w < 1 for w in weights.values()):
        raise ValueError("weights must be whole numbers of 1 or more")
    made = ("mix_block", "mix_slot", "mix_row")
    kept = [c for c in rows.columns if c not in made]
    key = F.col(f"`{key_col}`").cast("string")
    source = F.col(f"`{source_col}`").cast("string")

    totals = rows.groupBy(source.alias("source")).count().limit(MOST_SLOTS + 1).collect()
    share = {("" if r["source"] is None else f"={r['source']}"): weights.get(r["source"], 1) for r in totals}
    if sum(share.values()) > MOST_SLOTS:
        raise ValueError(f"a period of over {MOST_SLOTS} slots is refused")
    laid = period(share) if share else {}
    plan = rows.sparkSession.createDataFrame([(n[1:], n == "", sum(share.values()), s) for n, s in laid.items()], "s string, none boolean, slots long, offsets array<long>")
    digits = 3
    while max((r["count"] for r in totals), default=0) > bucket_rows * 16**digits:
        digits += 1

    df = rows.select(F.struct(*(F.col(f"`{c}`") for c in kept)).alias("row"), F.coalesce(source, F.lit("")).alias("s"), source.isNull().alias("none"), key.alias("key"), F.md5(F.coalesce(key, F.lit("")).cast("binary")).alias("hash"), _mark(rows, kept).alias("mark"))
    df = df.withColumn("bucket", F.substring("hash", 1, digits))
    of = ["s", "none", "bucket"]
    counts = df.groupBy(*of).count()
    hot = cut(counts.where(F.col("count") > 4 * bucket_rows).select(*of, F.ceil(F.col("count") / bucket_rows).alias("parts")), "mix-repeated")
    if n := hot.count():
        df = df.join(F.broadcast(hot) if n <= MOST_SENT else hot, of, "left")
        again = F.concat("hash", F.when(F.col("key").isNull(), "0").otherwise("1"), F.lpad(F.pmod("mark", "parts").cast("string"), 12, "0"))
        df = df.withColumn("bucket", F.when(F.col("parts").isNull(), F.col("bucket")).otherwise(again)).drop("parts")
        counts = df.groupBy(*of).count()
    before = F.sum("count").over(W.partitionBy("s", "none").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1))
    counts = counts.select(*of, F.coalesce(before, F.lit(0)).alias("start"))

    # ties end in the rows' hashes, so a task that runs again ranks them alike
    rank = F.row_number().over(W.partitionBy(*of).orderBy("hash", "key", "mark")) - 1
    df = df.withColumn("rank", rank).join(counts, of).join(F.broadcast(plan), ["s", "none"])
    at = F.col("start") + F.col("rank")
    block = F.floor(at / block_rows)
    per = F.size("offsets")
    slot = F.floor(block / per) * F.col("slots") + F.get("offsets", (block % per).cast("int"))
    return df.select("row.*", block.alias("mix_block"), slot.cast("long").alias("mix_slot"), (at % block_rows).cast("int").alias("mix_row"))


def mixed(rows: DataFrame, **settings) -> DataFrame:
    """``rows`` in the order of the mix, with their own columns only: range-partitioned by slot and sorted."""
    df = interleave(rows, **settings)
    return df.repartitionByRange(parts(rows.sparkSession), "mix_slot", "mix_row").sortWithinPartitions("mix_slot", "mix_row").select(*(F.col(f"`{c}`") for c in rows.columns))
