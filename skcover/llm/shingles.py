"""Near copies by SimHash, verified by the similarity of word shingles.

A text's shingles are the different runs of ``shingle`` words; its SimHash is the majority of their
hashes' bits.  Fingerprints within ``distance`` bits, found by pigeonhole blocks (``simhash``), are
candidates.  Few bits stand for a high similarity: two texts of similarity 0.8 differ in about ten
of 64, which no number of pigeonhole blocks finds at a bearable cost.  So keys of minima complete
the candidates: ``BANDS`` keys of ``ROWS`` minima each, and texts that share a key are joined by a
star to the key's least id, so a common key costs as many links as it has texts.  A pair of
similarity s shares a key with probability 1 - (1 - s^5)^24: 0.99992 at 0.8, 0.999999 at 0.85.
Inside a group of candidates every pair that is not yet connected is compared by its shingles
themselves, in blocks of bounded size, so no link rests on a hash.  Texts of the same words are one
row from the start.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, parts, slices, trim, words_of
from .components import components
from .simhash import hamming_links, majority

BANDS = 24
ROWS = 5
SEED = 42
#: Texts, and shingles in all, of a candidate group that are compared in one block.
LIMIT = 1024
LIMIT_SHINGLES = 1_000_000
#: Groups over this size are cut into up to four chunks before they reach ``LIMIT``.
SPREAD = 256

_draw = np.random.default_rng(SEED)
_FACTOR = _draw.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SHIFT = _draw.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64)
_MIX = np.uint64(0x9E3779B97F4A7C15)


def shingles(words: list[bytes], shingle: int = 5) -> np.ndarray:
    """Sorted XXH64 of the different shingles; shorter texts are one shingle, empty ones have none."""
    if not words:
        return np.empty(0, np.uint64)
    text = b" ".join(words)
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = (ends - sizes).tolist()
    ends = ends.tolist()[min(shingle, len(words)) - 1 :]
    one = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((one(text[a:b], SEED) for a, b in zip(starts, ends, strict=False)), np.uint64, len(ends)))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One key a band: the band's number and its minima, mixed."""
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(hashes), 256):
        least = np.minimum(least, ((hashes[i : i + 256, None] * _FACTOR + _SHIFT) >> np.uint64(32)).min(axis=0))
    keys = np.arange(1, BANDS + 1, dtype=np.uint64) * _MIX
    for row in least.reshape(BANDS, ROWS).T:
        keys = (keys ^ row) * _MIX
        keys ^= keys >> np.uint64(29)
    return keys.view(np.int64)


def _marked(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    """(id, text) to (id, digest of the words, number of shingles, band keys, SimHash)."""
    for batch in slices(batches):
        digests, n, keys, fps = [], [], [], []
        for text in batch.column("text").to_pylist():
            words = words_of(text)
            found = shingles(words, shingle)
            digests.append(xxhash.xxh3_128_digest(b" ".join(words)))
            n.append(len(found))
            keys.append(band_keys(found) if len(found) else None)
            fps.append(majority(found))
        yield pa.record_batch(
            [batch.column("id"), pa.array(digests, pa.binary()), pa.array(n, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(np.array(fps, np.uint64).view(np.int64))],
            names=["id", "digest", "n", "keys", "fp"],
        )


def _links(left: list[np.ndarray], right: list[np.ndarray] | None, least: float) -> list[tuple[int, int]]:
    """Pairs (positions in left followed by right) that span the components of pairs of similarity ``least``
    or more: pairs inside left, or between left and right."""
    every = left if right is None else left + right
    numbers = np.unique(np.concatenate(every), return_inverse=True)[1]
    size = np.fromiter(map(len, every), np.int64, len(every))
    own = np.split(numbers, np.cumsum(size)[:-1])
    marked = np.zeros(len(numbers), bool)
    root = np.arange(len(every))
    links = []
    for i in range(len(left)):
        first = i + 1 if right is None else len(left)
        js = np.arange(first, len(every))
        js = js[(root[js] != root[i]) & (np.minimum(size[js], size[i]) >= least * np.maximum(size[js], size[i]) - 1e-6)]
        if not len(js):
            continue
        marked[own[i]] = True
        both = np.add.reduceat(marked[np.concatenate([own[j] for j in js])].astype(np.int64), np.cumsum(size[js]) - size[js])
        marked[own[i]] = False
        for j in js[both >= least * (size[js] + size[i] - both) - 1e-9].tolist():
            if root[j] != root[i]:
                links.append((i, j))
                root[root == root[j]] = root[i]
    return links


def _verify(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """Blocks (run, side, id, hashes), sorted by run, to links (a, b).  Side 2 is compared with itself, 0 with 1."""

    def flush(rows: list[tuple]) -> pa.RecordBatch:
        left = [(i, h) for s, i, h in rows if s != 1]
        right = [(i, h) for s, i, h in rows if s == 1]
        alone = rows[0][0] == 2
        links = [] if not left or not (alone or right) else _links([h for _, h in left], None if alone else [h for _, h in right], least)
        ids = [i for i, _ in left + right]
        return pa.record_batch([pa.array([ids[i] for i, _ in links], pa.int64()), pa.array([ids[j] for _, j in links], pa.int64())], names=["a", "b"])

    trim()
    now, held = None, []
    for batch in batches:
        hashes = batch.column("hashes")
        for i, (run, side, own) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("run", "side", "id")), strict=True)):
            if run != now and held:
                yield flush(held)
                held = []
            now = run
            held.append((side, own, hashes[i].values.to_numpy(zero_copy_only=False).view(np.uint64)))
    if held:
        yield flush(held)


def near_copies(docs: DataFrame, shingle: int = 5, least: float = 0.8, distance: int = 4, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, component) for each row with an id: the least id reachable over pairs of texts whose sets of
    word shingles have a Jaccard similarity of ``least`` or more.

    Texts are lower-cased (A-Z) and cut into words; whole texts are read.  Null and empty texts are copies of
    each other.  A repeated id joins its texts; rows without an id are not looked at.  An empty table gives an
    empty one; further columns are ignored.
    """
    spark = docs.sparkSession
    slim = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).where("id is not null")
    marked = cut(slim.mapInArrow(lambda it: _marked(it, shingle), "id long, digest binary, n long, keys array<long>, fp long"), "shingle-keys")
    reps = cut(marked.groupBy("digest").agg(F.min("id").alias("node"), *(F.first(c).alias(c) for c in ("n", "keys", "fp"))), "shingle-nodes")
    rows = reps.select("node", F.explode("keys").alias("key"))
    stars = rows.join(rows.groupBy("key").agg(F.min("node").alias("least"), F.count("*").alias("texts")).where("texts > 1").select("key", "least"), "key")
    # texts of one fingerprint are a star too, and linked fingerprints link their least texts
    marks = cut(reps.where("n > 0").groupBy("fp").agg(F.min("node").alias("least")), "shingle-marks")
    alike = reps.where("n > 0").select("node", "fp").join(marks, "fp").select("node", "least")
    linked = hamming_links(marks.select("fp"), distance).join(marks.withColumnsRenamed({"fp": "a", "least": "node"}), "a").join(marks.withColumnsRenamed({"fp": "b"}), "b").select("node", "least")
    stars = stars.select("node", "least").union(alike).union(linked)
    groups = components(cut(stars.where("node <> least").select(F.col("node").alias("a"), F.col("least").alias("b")).distinct(), "shingle-stars"))
    groups = cut(groups.union(groups.select(F.col("root").alias("id"), "root").distinct()), "shingle-groups")
    sized = groups.join(reps.select(F.col("node").alias("id"), "n"), "id").groupBy("root")
    chunks = F.greatest(F.ceil(F.count("*") / limit), F.ceil(F.sum("n") / LIMIT_SHINGLES), F.least(F.ceil(F.count("*") / SPREAD), F.lit(4)))
    sizes = cut(sized.agg(chunks.cast("int").alias("chunks")), "shingle-sizes")

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trim()
        for batch in slices(batches):
            found = [shingles(words_of(t), shingle).view(np.int64) for t in batch.column("text").to_pylist()]
            yield pa.record_batch([batch.column("id"), batch.column("root"), batch.column("chunks"), pa.array(found, pa.list_(pa.int64()))], names=["id", "root", "chunks", "hashes"])

    member = slim.join(groups.join(sizes, "root"), "id").select("id", "root", "chunks", "text").mapInArrow(hashed, "id long, root long, chunks int, hashes array<long>").where("size(hashes) > 0")
    member = member.withColumn("chunk", F.pmod(F.xxhash64("id"), F.col("chunks")).cast("int"))
    far = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    blocks = far.select(
        F.xxhash64("root", F.least("chunk", "other"), F.greatest("chunk", "other")).alias("run"),
        F.when(F.col("chunk") == F.col("other"), 2).when(F.col("chunk") < F.col("other"), 0).otherwise(1).alias("side"), "id", "hashes",
    )
    dealt = blocks.repartition(parts(spark), "run").sortWithinPartitions("run")
    links = cut(dealt.mapInArrow(lambda it: _verify(it, least), "a long, b long"), "shingle-links")
    # an id that has several texts joins them
    again = marked.select("id", "digest").join(reps.select("digest", "node"), "digest").where("id <> node").select(F.col("id").alias("a"), F.col("node").alias("b"))
    roots = components(links.union(again))
    return marked.select("id").join(roots, "id", "left").select("id", F.coalesce("root", "id").alias("component"))
