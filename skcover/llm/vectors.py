"""Near copies of vectors by sorted projection passes.

Every pass orders the vectors of a label lexicographically by the signs of 63 random projections
and compares each with its next ``WINDOW`` neighbours in that order, on 256-bit sign sketches whose
cut is far outside the spread of pairs at the wanted cosine.  A window reaches over the edges of the
range partitions: their first and last rows are compared in a small step of its own.  Window pairs
are then verified by their cosine, so at most passes x window pairs a vector are computed, and only
true links are united over the passes.  Inside a group of linked vectors every pair is compared in
double precision, in blocks of bounded size, so the window bounds the search for groups and not the
links counted in them.  Identical vectors are one node until the end, whatever their ids.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, parts
from .components import components

#: Passes at least; labels with more rows get as many as ``RECALL`` of a pair at the wanted cosine takes.
PASSES = 12
WINDOW = 12
RECALL = 0.999
SKETCH = 256
#: Vectors of a candidate group that are compared in one block.
LIMIT = 1024
#: Groups over this size are cut into up to eight chunks before they reach ``LIMIT``.
SPREAD = 128
#: Labels of many rows up to which their table is sent to every task.
BROADCAST_ROWS = 100_000
SEED = 20


def _planes(dim: int, n: int, salt: int) -> np.ndarray:
    return np.random.default_rng([SEED, dim, salt]).standard_normal((dim, n)).astype(np.float32)


def _matrix(column: pa.Array) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64)


def _keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, grp, vec, passes) to one row a pass: (pass, grp, key long, node, sketch)."""
    for batch in batches:
        sizes = np.asarray(pa.compute.list_value_length(batch.column("vec")))
        for dim in np.unique(sizes).tolist():
            own = batch.filter(pa.array(sizes == dim))
            x = _unit(_matrix(own.column("vec")).reshape(-1, dim)).astype(np.float32)
            sketch = np.packbits(x @ _planes(dim, SKETCH, 0) > 0, axis=1)
            passes = own.column("passes").to_numpy()
            for p in range(int(passes.max())):
                held = passes > p
                of, y = own.filter(pa.array(held)), x[held]
                signs = np.zeros((len(y), 64), np.uint8)
                signs[:, 1:] = y @ _planes(dim, 63, p + 1) > 0
                key = np.packbits(signs, axis=1).view(">u8").astype(np.int64).ravel()
                yield pa.record_batch(
                    [pa.array(np.full(len(y), p, np.int32)), of.column("grp"), pa.array(key), of.column("node"), pa.array([r.tobytes() for r in sketch[held]], pa.binary())],
                    names=["pass", "grp", "key", "node", "sketch"],
                )


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


#: What the neighbour step leaves: pairs (a, b), and with b null the rows at the edges of a partition.
NEAR = "a long, b long, pass int, grp long, key long, sketch binary"


def _neighbours(batches: Iterator[pa.RecordBatch], window: int, most: int) -> Iterator[pa.RecordBatch]:
    """Sorted rows to pairs (a, b) of window neighbours whose sketches differ in ``most`` bits or less, and the
    partition's first and last ``window`` rows with b null."""
    names = ["pass", "grp", "key", "sketch"]
    kinds = dict(zip(names, (pa.int32(), pa.int64(), pa.int64(), pa.binary()), strict=True))

    def edge(rows: pa.RecordBatch) -> pa.RecordBatch:
        return pa.record_batch([rows.column("node"), pa.nulls(rows.num_rows, pa.int64()), *(rows.column(c) for c in names)], names=["a", "b", *names])

    held, last, seen = None, None, 0
    for batch in batches:
        if not batch.num_rows:
            continue
        if seen < window:
            yield edge(batch.slice(0, window - seen))
        # the partition's last rows, but none that was a first one
        rest = batch.slice(max(0, window - seen))
        seen += batch.num_rows
        last = pa.Table.from_batches([rest]) if last is None else pa.concat_tables([last, pa.Table.from_batches([rest])])
        last = last.slice(max(0, last.num_rows - window))
        group = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("pass", "grp")], axis=1)
        nodes = batch.column("node").to_numpy(zero_copy_only=False)
        sketch = np.frombuffer(b"".join(batch.column("sketch").to_pylist()), np.uint64).reshape(len(nodes), -1)
        if held is not None:
            group, nodes, sketch = (np.concatenate(x) for x in zip(held, (group, nodes, sketch), strict=True))
        a, b = [], []
        for s in range(1, min(window, len(nodes) - 1) + 1):
            near = np.all(group[s:] == group[:-s], axis=1) & (np.bitwise_count(sketch[s:] ^ sketch[:-s]).sum(axis=1, dtype=np.int64) <= most)
            a.append(nodes[:-s][near])
            b.append(nodes[s:][near])
        if a:
            a, b = np.concatenate(a), np.concatenate(b)
            yield pa.record_batch([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b)), *(pa.nulls(len(a), kinds[c]) for c in names)], names=["a", "b", *names])
        held = (group[-window:], nodes[-window:], sketch[-window:])
    if last is not None and last.num_rows:
        yield edge(last.combine_chunks().to_batches()[0])


def _true_pairs(batches: Iterator[pa.RecordBatch], cosine: float) -> Iterator[pa.RecordBatch]:
    """(a, b, va, vb) to the pairs (a, b) with that cosine or, to a hair, less: blocks decide those."""
    for batch in batches:
        sizes, others = (np.asarray(pa.compute.list_value_length(batch.column(c))) for c in ("va", "vb"))
        for dim in np.unique(sizes).tolist():
            own = batch.filter(pa.array((sizes == dim) & (others == dim)))
            x, y = (_unit(_matrix(own.column(c)).reshape(-1, dim)) for c in ("va", "vb"))
            near = pa.array(np.einsum("ij,ij->i", x, y) >= cosine - 1e-9)
            yield own.select(["a", "b"]).filter(near)


def _verify(batches: Iterator[pa.RecordBatch], cosine: float) -> Iterator[pa.RecordBatch]:
    """Blocks (run, side, id, n, vec), sorted by run, to rows (a, b, links): b null counts links of a
    (copies of a linked vector each count), b not null is a link of a spanning forest."""

    def one(x: np.ndarray, y: np.ndarray, ids, n, other, m, alone: bool):
        near = x @ y.T >= cosine
        if alone:
            np.fill_diagonal(near, False)
        out = [(ids, None, near @ m)]
        if not alone:
            out.append((other, None, near.T @ n))
        every = ids if alone else np.concatenate([ids, other])
        root, links = np.arange(len(every)), []
        shift = 0 if alone else len(ids)
        for i in range(len(ids)):
            js = np.flatnonzero(near[i]) + shift
            js = js[root[js] != root[i]]
            while len(js):
                links.append((i, js[0]))
                root[root == root[js[0]]] = root[i]
                js = js[root[js] != root[i]]
        at = np.array(links, np.int64).reshape(-1, 2)
        return [*out, (every[at[:, 0]], every[at[:, 1]], np.zeros(len(at), np.int64))]

    def flush(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        run = rows.column("run").to_numpy()
        edge = np.concatenate([[0], np.flatnonzero(np.diff(run)) + 1, [len(run)]])
        for s, e in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
            piece = rows.slice(s, e - s).combine_chunks()
            x = _unit(_matrix(piece.column("vec").combine_chunks()).reshape(e - s, -1))
            side, ids, n = (piece.column(c).to_numpy() for c in ("side", "id", "n"))
            if side[0] == 2:
                found = one(x, x, ids, n, ids, n, True)
            else:
                l, r = side == 0, side == 1
                found = one(x[l], x[r], ids[l], n[l], ids[r], n[r], False)
            for a, b, k in found:
                yield pa.record_batch([pa.array(a), pa.nulls(len(a), pa.int64()) if b is None else pa.array(b), pa.array(k.astype(np.int64))], names=["a", "b", "links"])

    held = None
    for batch in batches:
        if not batch.num_rows:
            continue
        now = pa.Table.from_batches([batch])
        now = now if held is None else pa.concat_tables([held, now])
        run = now.column("run").to_numpy()
        other = np.flatnonzero(run != run[-1])
        last = int(other[-1]) + 1 if len(other) else 0
        if last:
            yield from flush(now.slice(0, last))
        held = now.slice(last)
    if held is not None:
        yield from flush(held)


def near_duplicates(
    vectors: DataFrame, cosine: float = 0.93, passes: int = PASSES, window: int = WINDOW, limit: int = LIMIT, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label"
) -> DataFrame:
    """Rows (id, n_links, component) for every row of ``vectors``.

    Only rows of equal, non-null label (of any type, compared as text) and equal length are compared.
    Vectors that are null, empty, zero or hold null or non-finite components link with nothing.  A link is a
    pair with a cosine of ``cosine`` or more, computed in double precision; none below is linked.  Identical
    vectors are always linked.  ``passes`` is a minimum: larger labels get more.  A row counts by its vector
    and not by its id: rows that repeat an id are linked each for itself, rows without an id are linked and
    counted like others, and only name no component (null if no row there has an id).  An empty table gives
    an empty one; further columns are ignored.
    """
    spark = vectors.sparkSession
    vec = F.col(f"`{vec_col}`").cast("array<double>")
    label = F.col(f"`{label_col}`").cast("string")
    usable = (
        label.isNotNull() & F.coalesce(F.size(vec) > 0, F.lit(False))
        & F.coalesce(F.forall(vec, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))), F.lit(False)) & F.coalesce(F.exists(vec, lambda v: v != 0), F.lit(False))
    )
    rows = vectors.select(F.col(f"`{id_col}`").cast("long").alias("id"), label.alias("label"), vec.alias("vec"), usable.alias("usable"))
    same = F.when(F.col("usable"), F.sha2(F.concat_ws(",", F.transform("vec", lambda v: (v + 0.0).cast("string")), "label"), 256))
    rows = rows.withColumn("same", same)
    slim = cut(rows.select("id", "same"), "vector-ids")
    reps = rows.where("usable").groupBy("same").agg(F.min("id").alias("id"), F.count("*").alias("n"), F.first("label").alias("label"), F.first("vec").alias("vec"))
    # numbered as they are written: a node is a vector, and stays what it is when the table is read again
    reps = cut(reps.select(F.monotonically_increasing_id().alias("node"), "*", F.xxhash64("label", F.size("vec")).alias("grp")), "vectors")

    # the share of differing signs is angle/pi.  Of n rows about ``window`` agree in their first log2(n/window)
    # signs, so one pass brings a pair together with about (1 - share)^log2(n/window)
    share = float(np.arccos(min(1.0, max(-1.0, cosine))) / np.pi)
    met = F.pow(F.lit(1 - share), F.log2(F.col("rows") / window))
    needed = F.when(met < 1, F.ceil(F.lit(float(np.log(1 - RECALL))) / F.log(1 - met))).cast("int")
    large = cut(reps.groupBy("grp").agg(F.count("*").alias("rows")).select("grp", needed.alias("needed")).where(F.col("needed") > passes), "large-labels")
    large = F.broadcast(large) if large.count() <= BROADCAST_ROWS else large
    keyed = reps.join(large, "grp", "left").select("node", "grp", "vec", F.coalesce("needed", F.lit(passes)).alias("passes")).mapInArrow(_keys, "pass int, grp long, key long, node long, sketch binary")
    order = ("pass", "grp", "key", "node")
    keyed = keyed.repartitionByRange(parts(spark), *order).sortWithinPartitions(*order)
    # the cut lies six standard deviations above the share of differing signs
    most = int(np.ceil(SKETCH * share + 6 * np.sqrt(SKETCH * share * (1 - share)) + 1))
    found = cut(keyed.mapInArrow(lambda it: _neighbours(it, window, most), NEAR), "neighbours")
    # two windows of rows a partition: the last rows of one meet the first ones of the next
    edges = found.where("b is null").select("pass", "grp", "key", F.col("a").alias("node"), "sketch").repartition(1).sortWithinPartitions(*order)
    near = found.select("a", "b").where("b is not null").union(edges.mapInArrow(lambda it: _neighbours(it, window, most), NEAR).where("b is not null").select("a", "b")).distinct()
    side = lambda c: reps.select(F.col("node").alias(c), F.col("vec").alias(f"v{c}"), F.col("label").alias(f"l{c}"))
    pairs = near.join(side("a"), "a").join(side("b"), "b").where("la = lb").select("a", "b", "va", "vb")
    true = cut(pairs.mapInArrow(lambda it: _true_pairs(it, cosine), "a long, b long"), "vector-links")
    groups = components(true)
    groups = cut(groups.union(groups.select(F.col("root").alias("id"), "root").distinct()).withColumnRenamed("id", "node"), "groups")
    # blocks of ``limit`` vectors; groups of a block or more of SPREAD are dealt over several tasks too
    chunks = F.greatest(F.ceil(F.count("*") / limit), F.least(F.ceil(F.count("*") / SPREAD), F.lit(8)))
    sizes = groups.groupBy("root").agg(chunks.cast("int").alias("chunks"))
    member = reps.select("node", "n", "vec").join(groups, "node").join(cut(sizes, "group-sizes"), "root").withColumn("chunk", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int"))
    far = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    blocks = far.select(
        F.xxhash64("root", F.least("chunk", "other"), F.greatest("chunk", "other")).alias("run"),
        F.when(F.col("chunk") == F.col("other"), 2).when(F.col("chunk") < F.col("other"), 0).otherwise(1).alias("side"), F.col("node").alias("id"), "n", "vec",
    )
    dealt = blocks.repartition(parts(spark), "run").sortWithinPartitions("run")
    checked = cut(dealt.mapInArrow(lambda it: _verify(it, cosine), "a long, b long, links long"), "verified")
    roots = components(checked.where("b is not null").select("a", "b")).withColumnRenamed("id", "node")
    counts = checked.where("b is null").groupBy(F.col("a").alias("node")).agg(F.sum("links").alias("links"))
    solved = reps.select("node", "same", "id", "n").join(counts, "node", "left").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    # a component is named by the least id of its rows
    solved = cut(solved.select("same", "root", "id", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links")), "linked")
    names = solved.groupBy("root").agg(F.min("id").alias("component"))
    solved = solved.join(names, "root").select("same", "n_links", "component")
    out = slim.join(solved, "same", "left")
    return out.select("id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), F.when(F.col("n_links").isNull(), F.col("id")).otherwise(F.col("component")).alias("component"))


import pyarrow.compute  # noqa: E402,F401
