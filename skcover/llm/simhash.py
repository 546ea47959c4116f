"""Near copies by SimHash: fingerprints, pigeonhole blocks, verified Hamming links, components.

A 64-bit fingerprint is cut into k + ``distance`` blocks.  Fingerprints that differ in at most
``distance`` bits leave at least k blocks untouched, so they meet in one of the C(k + distance, k)
tables keyed by k blocks.  More fingerprints take a larger k: longer keys in more tables, so that a
key has few fingerprints at every size; every k finds the same links.  Rows that meet are compared bit by bit.  A
key with more than ``LIMIT`` fingerprints is cut into chunks that are compared two by two in tasks
of their own, so no task holds more than two chunks of a key and nothing is left out.  What leaves
a comparison is a spanning forest of the links found, never all pairs.

Equal fingerprints are one row from the start, however many documents share them.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, parts, slices, words_of
from .components import components

#: Fingerprints that a key may have on average; and the most blocks a key may have (at 4 bits 210 tables).
A_KEY = 16
MOST_KEPT = 6
#: Fingerprints of one key that are compared in one piece.
LIMIT = 1024
SEED = 42


def fingerprint(words: list[bytes], shingle: int = 4) -> int:
    """SimHash of a word list: bit b is set if it is set in over half the shingles' XXH64."""
    if not words:
        return 0
    text = b" ".join(words)
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(text, SEED)
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = (ends - sizes).tolist()
    ends = ends.tolist()
    one = xxhash.xxh64_intdigest
    n = len(words) - shingle + 1
    return majority(np.fromiter((one(text[a:b], SEED) for a, b in zip(starts, ends[shingle - 1 :], strict=False)), np.uint64, n))


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half the hashes."""
    n = len(hashes)
    set_in = np.zeros(64, np.int64)
    for i in range(0, n, 1 << 15):
        set_in += np.unpackbits(hashes[i : i + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * set_in > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, shingle: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp long) for each row; null and empty texts have fingerprint 0.  Other columns are not read."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = [fingerprint(words_of(t), shingle) for t in batch.column("text").to_pylist()]
            yield pa.record_batch([batch.column("id"), pa.array(np.array(found, np.uint64).view(np.int64))], names=["id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, fp long")


def _kept(n: int, distance: int) -> int:
    """The fewest blocks a key must have for ``A_KEY`` of n fingerprints or fewer on average, two at least."""
    k = 2
    while k < MOST_KEPT and n > A_KEY << (64 * k // (k + distance)):
        k += 1
    return k


def _masks(distance: int, kept: int) -> list[int]:
    """One mask for each choice of the ``kept`` blocks that stay equal, as signed longs."""
    blocks = kept + distance
    edge = [round(64 * i / blocks) for i in range(blocks + 1)]
    block = [sum(1 << b for b in range(edge[i], edge[i + 1])) for i in range(blocks)]
    masks = [sum(block[i] for i in held) for held in combinations(range(blocks), kept)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def _forest(fp: np.ndarray, other: np.ndarray | None, distance: int) -> list[tuple[int, int]]:
    """Links (positions in fp followed by other) that span the components of pairs within ``distance``."""
    every = fp if other is None else np.concatenate([fp, other])
    root = np.arange(len(every))
    links = []
    for i in range(len(fp)):
        rest, shift = (every[i + 1 :], i + 1) if other is None else (other, len(fp))
        near = np.flatnonzero(np.bitwise_count(rest ^ fp[i]) <= distance) + shift
        near = near[root[near] != root[i]]
        while len(near):
            j = int(near[0])
            links.append((i, j))
            root[root == root[j]] = root[i]
            near = near[root[near] != root[i]]
    return links


def _meet(batches: Iterator[pa.RecordBatch], distance: int) -> Iterator[pa.RecordBatch]:
    """Rows (run, side, fp), sorted by run, to links (a, b).

    Side 0 or 1 are the two chunks that a run compares, 2 marks a run of one chunk that is compared
    with itself.  A run holds two chunks at most, so it is small enough to wait for its end.
    """

    def linked(run: np.ndarray, side: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        start = np.concatenate([[0], np.flatnonzero(np.diff(run)) + 1]) if len(run) else np.empty(0, np.int64)
        size = np.diff(np.concatenate([start, [len(run)]]))
        bits = fp.view(np.uint64)
        two = start[(size == 2) & (side[start] == 2)]
        two = two[np.bitwise_count(bits[two] ^ bits[two + 1]) <= distance]
        a, b = [fp[two]], [fp[two + 1]]
        rest = (size > 2) | ((size == 2) & (side[start] != 2))
        for s, n in zip(start[rest].tolist(), size[rest].tolist(), strict=True):
            x, at = fp[s : s + n], side[s : s + n]
            left, right = (x, None) if at[0] == 2 else (x[at == 0], x[at == 1])
            links = np.array(_forest(left.view(np.uint64), None if right is None else right.view(np.uint64), distance), np.int64).reshape(-1, 2)
            every = left if right is None else np.concatenate([left, right])
            a.append(every[links[:, 0]])
            b.append(every[links[:, 1]])
        return pa.record_batch([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], names=["a", "b"])

    held = [np.empty(0, np.int64)] * 3
    for batch in batches:
        now = [np.concatenate([h, batch.column(c).to_numpy(zero_copy_only=False)]) for h, c in zip(held, ("run", "side", "fp"), strict=True)]
        if not len(now[0]):
            continue
        other = np.flatnonzero(now[0] != now[0][-1])
        last = int(other[-1]) + 1 if len(other) else 0
        if last:
            yield linked(*(x[:last] for x in now))
        held = [x[last:] for x in now]
    if len(held[0]):
        yield linked(*held)


def hamming_links(fps: DataFrame, distance: int = 4, limit: int = LIMIT, kept: int | None = None) -> DataFrame:
    """Distinct fingerprints (fp long) to links (a, b) that join the same components as all pairs
    within ``distance`` bits do; every link returned is such a pair.  ``kept`` is the number of blocks of
    a key, by default from the number of fingerprints."""
    masks = _masks(distance, kept or _kept(fps.count(), distance))
    keys = F.array(*(F.struct(F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(m).cast("long"))).alias("key")) for i, m in enumerate(masks)))
    rows = fps.select("fp", F.explode(keys).alias("k")).select("fp", "k.key")
    shared = cut(rows.groupBy("key").count().where("count > 1").select("key", F.ceil(F.col("count") / limit).cast("int").alias("chunks")), "blocks")
    met = rows.join(shared, "key").withColumn("chunk", F.pmod(F.xxhash64("fp", F.lit("chunk")), F.col("chunks")).cast("int"))
    alone = met.where("chunks = 1").select(F.xxhash64("key", F.lit(0), F.lit(0)).alias("run"), F.lit(2).alias("side"), "fp")
    # chunk pairs (i, j): a chunk stands left of the later ones, right of the earlier ones, and alone
    far = met.where("chunks > 1").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    far = far.select(
        F.xxhash64("key", F.least("chunk", "other"), F.greatest("chunk", "other")).alias("run"),
        F.when(F.col("chunk") == F.col("other"), 2).when(F.col("chunk") < F.col("other"), 0).otherwise(1).alias("side"),
        "fp",
    )
    dealt = alone.union(far).repartition(parts(fps.sparkSession), "run").sortWithinPartitions("run")
    return dealt.mapInArrow(lambda it: _meet(it, distance), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, shingle: int = 4, distance: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, fp, component): the least id reachable over fingerprints within ``distance`` bits.

    Texts are lower-cased (A-Z), cut into words and shingles of ``shingle`` words, repeats included;
    shorter texts are one shingle, null and empty ones have fingerprint 0 and link like any other.
    Repeated rows stay repeated.  A row without an id keeps its fingerprint and gets the component
    its fingerprint reaches (null if no row there has an id).  An empty table gives an empty one;
    further columns are ignored.
    """
    marked = cut(fingerprints(docs, shingle, id_col, text_col), "fingerprints")
    # a fingerprint's node is its least id; without one, a number above all ids that stands for it
    node = F.coalesce(F.min("id"), F.lit(1 << 62) + F.shiftrightunsigned("fp", 2))
    nodes = cut(marked.groupBy("fp").agg(node.alias("node")), "nodes")
    links = cut(hamming_links(nodes.select("fp"), distance), "hamming")
    named = links.join(nodes.withColumnsRenamed({"fp": "a", "node": "na"}), "a").join(nodes.withColumnsRenamed({"fp": "b", "node": "nb"}), "b")
    roots = components(named.select(F.col("na").alias("a"), F.col("nb").alias("b"))).withColumnRenamed("id", "node")
    final = cut(nodes.join(roots, "node", "left").select("fp", F.coalesce("root", "node").alias("component")), "components")
    known = F.when(F.col("component") < F.lit(1 << 62), F.col("component"))
    return marked.join(final, "fp").select("id", "fp", known.alias("component"))
