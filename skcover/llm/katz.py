"""Katz backoff model of whole corpora: count tables, exact backoff weights, recursive scores.

Texts are read in blocks.  A block numbers its words once and then asks the shards of the count
tables, which own disjoint words and n-grams, what they know about its different words (first
exchange), its different pairs (second exchange), and so on, an exchange an order; a question and
its answer are packed arrays, one row for each block and shard, so what moves is different n-grams
a block and not tokens.

Shards write the model's tables, partitioned by shard: words with counts, and for every order
n-grams with numbers and counts and histories with what they free.  Counts up to ``K`` get
Good-Turing discounts.  What a history h frees, divided by one minus the lower-order mass of the
words seen after h, is its backoff weight, so the probabilities after every history sum to one
exactly; a history whose counts are all over ``K`` frees one imaginary token.  At the bottom, the
mass of unseen words belongs to one unknown word.  A token is scored by its longest n-gram if that
was seen, else by the weight of its history times the score under the history without its first
word.  Before a text stands one end: a token near the start has only the history that is there.

An n-gram's history is the number that its shard gave the shorter n-gram, so keys are exact.
N-grams live in the shard of their history.  A history with more than a shard's share of all tokens
is dealt over all shards by n-gram; there are fewer such than shards, their sums meet at the driver.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, numbering, parts, slices, trim, words_of

#: Counts above are not discounted.
K = 5
#: Length of the longest n-gram.
ORDER = 3
#: Bytes of text in a block.
BLOCK = 24_000_000
END = b""  # no word is empty
EXCHANGE = "kind string, block long, shard int, payload binary, a long, n array<long>, p double"
RESULT = "id long, n_tokens long, n_known long, base_score double, score double"


# ---- packed arrays


def _pack(*arrays: np.ndarray) -> bytes:
    out = []
    for a in arrays:
        a = np.ascontiguousarray(a)
        planes = a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.tobytes() if len(a) else b""
        out.append((a.dtype.str, len(a), pa.compress(planes, codec="zstd", asbytes=True) if planes else b"", len(planes)))
    return pickle.dumps(out)


def _unpack(data: bytes) -> list[np.ndarray]:
    out = []
    for kind, n, packed, size in pickle.loads(data):
        kind = np.dtype(kind)
        if not n:
            out.append(np.zeros(0, kind))
            continue
        planes = np.frombuffer(pa.decompress(packed, decompressed_size=size, codec="zstd", asbytes=True), np.uint8)
        out.append(np.ascontiguousarray(planes.reshape(kind.itemsize, n).T).view(kind).ravel())
    return out


def _pack_words(words: list[bytes]) -> bytes:
    text = b" ".join(words)  # words have no blanks
    return pickle.dumps((len(words), pa.compress(text, codec="zstd", asbytes=True) if text else b"", len(text)))


def _unpack_words(data: bytes) -> list[bytes]:
    n, packed, size = pickle.loads(data)
    text = pa.decompress(packed, decompressed_size=size, codec="zstd", asbytes=True) if size else b""
    return text.split(b" ") if n else []


def _small(a: np.ndarray) -> np.ndarray:
    return a.astype(np.uint32) if not len(a) or a.max() < 1 << 32 else a.astype(np.uint64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


# ---- discounts


def discounts(kinds: list[int]) -> np.ndarray:
    """d[r] for r = 0 .. K from kinds[r-1], the number of types seen r times (r = 1 .. K+1).

    Katz's form of Good-Turing; where small samples give no number between 0 and 1, (r - 1/2) / r.
    """
    n = [0, *kinds]
    d = np.ones(K + 1)
    for r in range(1, K + 1):
        d[r] = (r - 0.5) / r
        if n[1] and n[r]:
            common = (K + 1) * n[K + 1] / n[1]
            if common < 1:
                value = ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common)
                if 0 < value < 1:
                    d[r] = value
    return d


def _kept(d: np.ndarray, count: np.ndarray) -> np.ndarray:
    """Discounted counts."""
    count = count.astype(np.int64)
    return d[np.where(count <= K, count, 0)] * count


@dataclass
class Bottom:
    """The model of single words: N tokens, V types, discounts, and the unknown word's probability."""

    tokens: int
    types: int
    d: np.ndarray
    freed: bool
    unknown: float

    @staticmethod
    def of(tokens: int, types: int, kinds: list[int]) -> Bottom:
        d = discounts(kinds)
        freed = any(kinds[:K])
        loose = sum((1 - d[r]) * r * kinds[r - 1] for r in range(1, K + 1))
        return Bottom(tokens, types, d, freed, loose / tokens if freed else 1 / (tokens + 1))

    @property
    def total(self) -> int:
        return self.tokens + (not self.freed)

    def p(self, count: np.ndarray) -> np.ndarray:
        return np.where(count > 0, _kept(self.d, count) / self.total, self.unknown)

    def base(self, count: np.ndarray) -> np.ndarray:
        return np.log10((count + 0.1) / (self.tokens + 0.1 * (self.types + 1)))


# ---- blocks


def _read(batches: Iterator[pa.RecordBatch], shards: int) -> Iterator[pa.RecordBatch]:
    """(id, text, train) to the rows of blocks: one "text" row, and one question "q" to each shard."""
    part, seq = TaskContext.get().partitionId() if TaskContext.get() else 0, 0
    index, ids, texts, train, held = numbering(), [], [], [], 0

    def flush() -> pa.RecordBatch:
        tokens = np.concatenate(texts)
        size = np.array(list(map(len, texts)), np.int64)
        # frequent words get the small numbers
        order = np.argsort(-np.bincount(tokens, minlength=len(index)), kind="stable")
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        tokens = place[tokens]
        every = list(index)
        words = [every[i] for i in order]
        shard = np.fromiter((xxhash.xxh64_intdigest(w) % shards for w in words), np.int64, len(words))
        own = np.bincount(tokens[np.repeat(np.array(train, bool), size)], minlength=len(words))
        known = np.array([i is not None for i in ids])
        block = part << 24 | seq
        text = _pack(np.array([i or 0 for i in ids], np.int64), known, _small(size), np.array(train, bool), tokens.astype(np.uint32), shard.astype(np.uint32), np.array([place[index[END]]]))
        rows = [("text", block, -1, text)]
        by = np.argsort(shard, kind="stable")
        edge = np.searchsorted(shard[by], np.arange(shards + 1))
        for s in range(shards):
            at = by[edge[s] : edge[s + 1]]
            if len(at):
                rows.append(("q", block, s, pickle.dumps((_pack_words([words[i] for i in at]), _pack(_small(own[at]))))))
        return _rows(rows)

    for batch in slices(batches):
        for i, t, use in zip(*(batch.column(c).to_pylist() for c in ("id", "text", "train")), strict=True):
            w = words_of(t)
            w.append(END)
            ids.append(i)
            train.append(bool(use))
            texts.append(np.fromiter(map(index.__getitem__, w), np.int64, len(w)))
            held += len(t or "") + 64
            if held >= BLOCK:
                yield flush()
                index, ids, texts, train, held, seq = numbering(), [], [], [], 0, seq + 1
    if ids:
        yield flush()


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    """Rows (kind, block, shard, payload[, a, n, p]) as a batch of the exchange schema."""
    full = [(*r, *(None,) * (7 - len(r))) for r in rows]
    kinds = (pa.string(), pa.int64(), pa.int32(), pa.binary(), pa.int64(), pa.list_(pa.int64()), pa.float64())
    names = ("kind", "block", "shard", "payload", "a", "n", "p")
    return pa.record_batch([pa.array([r[i] for r in full], k) for i, k in enumerate(kinds)], names=list(names))


def _frame(rows: list[tuple]) -> pd.DataFrame:
    full = [(*r, *(None,) * (7 - len(r))) for r in rows]
    return pd.DataFrame(full, columns=["kind", "block", "shard", "payload", "a", "n", "p"]).astype(object)


# ---- first exchange: words


def _count_words(rows: pd.DataFrame, shards: int) -> pd.DataFrame:
    """One shard's questions to its answers "r1", its table "words" and its figures "kinds"."""
    trim()
    shard = int(rows["shard"].iloc[0])
    total: dict[bytes, int] = {}
    asked = []
    for block, payload in zip(rows["block"], rows["payload"], strict=True):
        packed, counts = pickle.loads(payload)
        words = _unpack_words(packed)
        asked.append((block, words))
        for w, n in zip(words, _unpack(counts)[0].tolist(), strict=True):
            total[w] = total.get(w, 0) + n
    seen = sorted((w for w, n in total.items() if n), key=lambda w: (-total[w], w))
    # numbers are unique over all shards, small for frequent words; 0 is the unknown word
    number = {w: (i + 1) * shards + shard for i, w in enumerate(seen)}
    out = [("r1", block, shard, _pack(_small(np.array([total[w] for w in words], np.int64)), _small(np.array([number.get(w, 0) for w in words], np.int64)))) for block, words in asked]
    counts = np.array([total[w] for w in seen], np.int64)
    out.append(("words", None, shard, pickle.dumps((_pack_words(seen), _pack(_small(counts)))), int(counts.sum()), [len(seen), *(int((counts == r).sum()) for r in range(1, K + 2))]))
    return _frame(out)


# ---- further exchanges: n-grams


def _wire(history: np.ndarray, word: np.ndarray) -> list[np.ndarray]:
    """N-grams sorted by history and word as small steps: different histories, then (rank of the history, word)."""
    first = np.diff(history, prepend=-1) != 0
    return [_small(np.diff(history[first], prepend=0)), np.diff((np.cumsum(first) - 1) << 32 | word, prepend=0)]


def _unwire(names: np.ndarray, steps: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(history, word, rank of the history)"""
    key = np.cumsum(steps)
    return np.cumsum(names.astype(np.int64))[key >> 32], key & 0xFFFFFFFF, key >> 32


def _unique(history: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Histories and words of the different n-grams, sorted; a place of each; each one's place among them."""
    if len(history) and history.max() >= 1 << 31:
        names, rank = np.unique(history, return_inverse=True)
    else:
        names, rank = None, history
    keys = rank << 32
    keys |= word
    order = np.argsort(keys)
    keys = keys[order]
    new = np.diff(keys, prepend=-1) != 0
    place = np.empty(len(keys), np.int32)
    place[order] = np.cumsum(new, dtype=np.int32) - 1
    first, keys = order[new], keys[new]
    top = keys >> 32
    return (top if names is None else names[top]), keys & 0xFFFFFFFF, first, place


@dataclass
class Level:
    """What all shards of one order share: discounts, and kinds (1 .. K), mass and count of the divided histories."""

    d: np.ndarray
    divided: dict[int, tuple[list[int], float, int]]

    def weight(self, kinds: np.ndarray, mass: np.ndarray, freed: np.ndarray, count: np.ndarray) -> np.ndarray:
        """Backoff weights of histories."""
        loose = np.array([(1 - self.d[r]) * r for r in range(1, K + 1)])
        left = np.where(freed, kinds @ loose / count, 1 / (count + 1))
        return left / np.maximum(1 - mass, 1e-300)


@dataclass
class Grams:
    """The different n-grams of one order in a block whose history was seen, sorted by history and word."""

    history: np.ndarray
    word: np.ndarray
    after: np.ndarray  # the history's count
    n: np.ndarray  # counts in the block's training texts
    lower: np.ndarray | None  # the word's probability after the shorter history
    shorter: np.ndarray  # count of the n-gram without its first word
    of: np.ndarray  # what discounted counts after the shorter history are divided by
    at: np.ndarray  # tokens that end one ...
    place: np.ndarray  # ... and which

    def deal(self, tokens: int, shards: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(shard, places of its n-grams with a history of its own, places of those of divided histories)."""
        hot = self.after * shards > tokens
        mixed = _mix(self.history)
        shard = np.where(hot, _mix(mixed + self.word.astype(np.uint64)), mixed) % np.uint64(shards)
        by = np.argsort(shard, kind="stable")
        edge = np.searchsorted(shard[by], np.arange(shards + 1, dtype=np.uint64))
        for s in range(shards):
            at = by[edge[s] : edge[s + 1]]
            if len(at):
                yield s, at[~hot[at]], at[hot[at]]


class Block:
    """A block's tokens with what the shards told it: of the n-gram that ends at each token, number, count,
    divisor of its history and probability, for rising orders (``climb``).  Number 0 is one never seen in training."""

    def __init__(self, rows: pd.DataFrame, bottom: Bottom, scored: bool):
        ids, known, size, train, tokens, shard, end = _unpack(rows.loc[rows["kind"] == "text", "payload"].iloc[0])
        self.ids, self.known, self.size, self.train, self.tokens = ids, known, size.astype(np.int64), train, tokens
        count, number = np.zeros(len(shard), np.int64), np.zeros(len(shard), np.int64)
        by = np.argsort(shard, kind="stable")
        place = shard[by]
        for r in rows[rows["kind"] == "r1"].itertuples():
            at = by[np.searchsorted(place, r.shard) : np.searchsorted(place, r.shard, side="right")]
            count[at], number[at] = _unpack(r.payload)
        if len(number) and number.max() >= 1 << 32:
            raise ValueError("over 2^32 different words")
        self.word_count, self.word_number, self.end = count, number, int(end[0])
        self.number, self.count = number[tokens], count[tokens]
        self.p = bottom.p(count)[tokens] if scored else None
        self.of = np.broadcast_to(np.int64(bottom.total), len(tokens))
        self.bottom = bottom

    def grams(self, m: int) -> Grams:
        """The n-grams of order m, after ``climb`` to the order below."""
        start = np.cumsum(self.size) - self.size
        history = np.roll(self.number, 1)
        history[start] = self.word_number[self.end] if m == 2 else 0
        for i in range(1, m - 2):  # too near the start for a history of m - 1
            history[start[self.size > i] + i] = 0
        at = np.flatnonzero(history > 0).astype(np.int32)
        history = history[at]
        history, word, first, place = _unique(history, self.word_number[self.tokens[at]])
        n = np.bincount(place, np.repeat(self.train, self.size)[at], len(first)).astype(np.int64)
        first = at[first]
        # the first token of a text comes after the end
        after = np.where(np.isin(first, start), self.word_count[self.end], self.count[first - 1])
        lower = None if self.p is None else self.p[first]
        return Grams(history, word, after, n, lower, self.count[first], self.of[first], at, place)

    def climb(self, m: int, told: dict[int, bytes], rest: dict[int, bytes], level: Level, shards: int) -> None:
        """Numbers and counts of order m from the shards' answers, and probabilities if the block is scored."""
        g = self.grams(m)
        self.number = self.count = self.of = None  # replaced below
        total, number, of = (np.zeros(len(g.n), np.int64) for _ in range(3))
        value = np.zeros(len(g.n))
        for s, cold, hot in g.deal(self.bottom.tokens, shards):
            own, steps, freed = _unpack(told[s])
            own = own.astype(np.int64)
            at = np.concatenate([cold, hot])
            total[at] = own
            if len(steps):
                number[at[own > 0]] = np.cumsum(steps.astype(np.int64))
            names = g.history[hot].tolist()
            known = np.array([level.divided[x][0] for x in names], np.int64).reshape(-1, K)
            free = np.concatenate([freed, known.any(axis=1)])
            count = g.after[at]
            of[at] = count + ~free
            if self.p is None:
                continue
            *stat, mass = _unpack(rest[s])
            unseen = np.flatnonzero(own == 0)
            in_hot = unseen[unseen >= len(cold)] - len(cold)
            kinds = np.concatenate([np.stack(stat, axis=1).astype(np.int64), known[in_hot]])
            mass = np.concatenate([mass, np.array([level.divided[names[i]][1] for i in in_hot])])
            found = _kept(level.d, own) / of[at]
            found[unseen] = level.weight(kinds, mass, free[unseen], count[unseen]) * g.lower[at[unseen]]
            value[at] = found
        self.number, self.count, self.of = (np.zeros(len(self.tokens), np.int64) for _ in range(3))
        for own, known in ((self.number, number), (self.count, total), (self.of, of), (self.p, value)):
            if own is not None:
                own[g.at] = known[g.place]


def _climbed(rows: pd.DataFrame, bottom: Bottom, levels: dict[int, Level], shards: int, scored: bool) -> Block:
    trim()
    block = Block(rows, bottom, scored)
    for m, level in levels.items():
        told, rest = ({int(r.shard): r.payload for r in rows[rows["kind"] == f"{kind}{m}"].itertuples()} for kind in "rs")
        block.climb(m, told, rest, level, shards)
    return block


def _ask(rows: pd.DataFrame, m: int, bottom: Bottom, levels: dict[int, Level], shards: int) -> pd.DataFrame:
    """A block's questions "q" about its n-grams of order m."""
    block = int(rows["block"].iloc[0])
    g = _climbed(rows, bottom, levels, shards, False).grams(m)
    out = []
    for s, cold, hot in g.deal(bottom.tokens, shards):
        at = np.concatenate([cold, hot])
        # the mass of a history needs the lower probabilities of what training saw: the counts of the
        # shorter n-grams, and one divisor a history
        of = [g.of[x][np.diff(g.history[x], prepend=-1) != 0] for x in (cold, hot)]
        out.append(("q", block, s, _pack(*_wire(g.history[cold], g.word[cold]), *_wire(g.history[hot], g.word[hot]), _small(g.n[at]), _small(g.shorter[at][g.n[at] > 0]), *map(_small, of))))
    return _frame(out)


def _figures(history: np.ndarray, total: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For n-grams sorted by history: the place of each one's history, and the histories with their kinds by count
    (1 .. K), seen mass and count."""
    edge = np.flatnonzero(np.diff(history, prepend=-1))
    place = np.repeat(np.arange(len(edge)), np.diff(np.append(edge, len(history))))
    n = len(edge)
    kinds = np.stack([np.bincount(place[total == r], minlength=n) for r in range(1, K + 1)], axis=1)
    return place, history[edge], kinds, np.bincount(place, np.where(total > 0, p, 0.0), minlength=n), np.bincount(place, total, minlength=n).astype(np.int64)


def _count_grams(rows: pd.DataFrame, m: int, below: np.ndarray, last: bool, shards: int) -> pd.DataFrame:
    """One shard's questions to its answers "r<m>" and "s<m>" (what unseen n-grams back off by), its table "grams", and sums "h" of the divided histories."""
    trim()
    shard = int(rows["shard"].iloc[0])
    asked = []
    for block, payload in zip(rows["block"], rows["payload"], strict=True):
        a, b, c, d, n, shorter, *of = _unpack(payload)
        sides = (_unwire(a, b), _unwire(c, d))
        cold = len(sides[0][0])
        lower = np.zeros(len(n))
        lower[n > 0] = _kept(below, shorter) / np.concatenate([x[side[2]] for x, side in zip(of, sides, strict=True)])[n > 0]
        asked.append((block, [(*side[:2], x, y) for side, x, y in zip(sides, np.split(n.astype(np.int64), [cold]), np.split(lower, [cold]), strict=True)]))
    tables, seen = [], 0
    for side in (0, 1):
        history, word, n, lower = (np.concatenate([a[1][side][i] for a in asked]) for i in range(4))
        history, word, _, place = _unique(history, word)
        total = np.bincount(place, n, minlength=len(history)).astype(np.int64)
        p = np.zeros(len(history))
        p[place[n > 0]] = lower[n > 0]
        found = total > 0
        number = np.where(found, (np.cumsum(found) + seen) * shards + shard, 0)
        seen += int(found.sum())
        tables.append((history, word, total, number, place, _figures(history, total, p)))
    (_, _, cold_n, cold_no, cold_at, (place, names, kinds, mass, count)), (_, _, hot_n, hot_no, hot_at, divided) = tables
    freed = kinds.any(axis=1)
    out = []
    c = h = 0
    for block, (cold, hot) in asked:
        i, j = cold_at[c : c + len(cold[0])], hot_at[h : h + len(hot[0])]
        c, h = c + len(i), h + len(j)
        where = place[i[cold_n[i] == 0]]
        stat = kinds[where]
        total, number = np.concatenate([cold_n[i], hot_n[j]]), np.concatenate([cold_no[i], hot_no[j]])
        # an n-gram of the highest order is nobody's history
        steps = np.zeros(0, np.int64) if last else np.diff(number[total > 0], prepend=0)
        out.append((f"r{m}", block, shard, _pack(_small(total), _small(steps), freed[place[i]])))
        out.append((f"s{m}", block, shard, _pack(*(_small(stat[:, r]) for r in range(K)), mass[where])))
    every = np.concatenate([cold_n, hot_n])
    rows_of = [(x[t > 0], w[t > 0], t[t > 0]) for x, w, t, *_ in tables]
    kept = count > 0
    table = _pack(*_wire(*rows_of[0][:2]), *_wire(*rows_of[1][:2]), _small(np.concatenate([r[2] for r in rows_of])), np.diff(names[kept], prepend=0), *(_small(kinds[kept, r]) for r in range(K)), mass[kept], _small(count[kept]))
    out.append(("grams", None, shard, table, int(every.sum()), [int((every > 0).sum()), *(int((every == r).sum()) for r in range(1, K + 2))]))
    _, names, kinds, mass, count = divided
    for name, k, x, n in zip(names.tolist(), kinds.tolist(), mass.tolist(), count.tolist(), strict=True):
        out.append(("h", None, shard, None, name, [*k, n], x))
    return _frame(out)


# ---- scores


def _score(rows: pd.DataFrame, bottom: Bottom, levels: dict[int, Level], shards: int) -> pd.DataFrame:
    own = _climbed(rows, bottom, levels, shards, True)
    text = np.repeat(np.arange(len(own.size)), own.size)
    count = own.word_count[own.tokens]
    n = len(own.size)
    frame = pd.DataFrame({"id": pd.array(own.ids, dtype="Int64"), "n_tokens": own.size, "n_known": np.bincount(text[count > 0], minlength=n), "base_score": np.bincount(text, bottom.base(own.word_count)[own.tokens], minlength=n), "score": np.bincount(text, np.log10(own.p), minlength=n)})
    frame.loc[~own.known, "id"] = pd.NA
    return frame


@dataclass
class Katz:
    """What ``fit`` leaves: the tables of the shared folder and the figures that all of them share.

    ``words`` and ``grams`` (by order) are tables (kind, shard, payload ...) with one packed row a shard;
    ``unigrams()``, ``ngrams(m)`` and ``weights(m)`` spell them out, ``save`` stores them as rows.
    """

    blocks: DataFrame
    words: DataFrame
    grams: dict[int, DataFrame]
    bottom: Bottom
    levels: dict[int, Level]
    shards: int

    def unigrams(self) -> DataFrame:
        """(shard, word binary, number long, count long) of every training word; the end of a text is the empty word."""
        shards = self.shards

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for shard, payload in _payloads(batches):
                words, counts = pickle.loads(payload)
                words = _unpack_words(words)
                yield _table(shard, word=pa.array(words, pa.binary()), number=np.arange(1, len(words) + 1) * shards + shard, count=_unpack(counts)[0].astype(np.int64))

        return self.words.where("kind = 'words'").select("shard", "payload").mapInArrow(run, "shard int, word binary, number long, count long")

    def ngrams(self, m: int) -> DataFrame:
        """(shard, history long, word long, number long, count long) of every training n-gram of order m >= 2:
        its word's number, and the number of the shorter n-gram before it."""
        shards = self.shards

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for shard, payload in _payloads(batches):
                a, b, c, d, n, *_ = _unpack(payload)
                history, word, _ = (np.concatenate(x) for x in zip(_unwire(a, b), _unwire(c, d), strict=True))
                yield _table(shard, history=history, word=word, number=np.arange(1, len(n) + 1) * shards + shard, count=n.astype(np.int64))

        return self.grams[m].where("kind = 'grams'").select("shard", "payload").mapInArrow(run, "shard int, history long, word long, number long, count long")

    def weights(self, m: int) -> DataFrame:
        """(shard, history long, count long, weight double): the backoff weight of every history of order m.
        Divided histories are in shard -1."""
        level = self.levels[m]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for shard, payload in _payloads(batches):
                names, *kinds, mass, count = _unpack(payload)[5:]
                kinds, count = np.stack(kinds, axis=1).astype(np.int64), count.astype(np.int64)
                yield _table(shard, history=np.cumsum(names), count=count, weight=level.weight(kinds, mass, kinds.any(axis=1), count))

        schema = "shard int, history long, count long, weight double"
        own = self.grams[m].where("kind = 'grams'").select("shard", "payload").mapInArrow(run, schema)
        rows = []
        for name, (kinds, mass, count) in level.divided.items():
            k = np.array([kinds])
            rows.append((-1, name, count, float(level.weight(k, np.array([mass]), k.any(axis=1), np.array([count]))[0])))
        return own.union(own.sparkSession.createDataFrame(rows, schema))

    def save(self, path: str) -> None:
        """Tables of rows, partitioned by shard: ``words``, and ``ngrams`` and ``weights`` by order."""
        self.unigrams().write.partitionBy("shard").parquet(f"{path}/words")
        for m in self.grams:
            self.ngrams(m).write.partitionBy("shard").parquet(f"{path}/ngrams/order={m}")
            self.weights(m).write.partitionBy("shard").parquet(f"{path}/weights/order={m}")

    def scores(self) -> DataFrame:
        """(id, n_tokens, n_known, base_score, score) of every text that ``fit`` read, log10."""
        bottom, levels, shards = self.bottom, self.levels, self.shards
        return _told(self.blocks, self.words, self.grams, "rs").groupBy("block").applyInPandas(lambda x: _score(x, bottom, levels, shards), RESULT)


def _payloads(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, bytes]]:
    for batch in batches:
        yield from zip(batch.column("shard").to_pylist(), batch.column("payload").to_pylist(), strict=True)


def _table(shard: int, **columns) -> pa.RecordBatch:
    n = len(next(iter(columns.values())))
    return pa.record_batch([pa.array(np.full(n, shard, np.int32)), *(c if isinstance(c, pa.Array) else pa.array(c) for c in columns.values())], names=["shard", *columns])


def _told(blocks: DataFrame, words: DataFrame, grams: dict[int, DataFrame], kinds: str) -> DataFrame:
    """Every block's text and its answers of these kinds."""
    out = blocks.where("kind = 'text'").union(words.where("kind = 'r1'"))
    for m, table in grams.items():
        out = out.union(table.where(F.col("kind").isin([f"{k}{m}" for k in kinds])))
    return out.select("kind", "block", "shard", "payload")


def _sum(rows: list, n: int) -> tuple[int, list[int]]:
    """Token count and summed figures of the shards' table rows."""
    return sum(r["a"] for r in rows), [sum(r["n"][i] for r in rows) for i in range(n)]


def fit(docs: DataFrame, train: Column | None = None, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER) -> Katz:
    """The model of the texts that ``train`` selects (null: not; default all); all texts can then be scored.

    Texts are lower-cased (A-Z); tokens are their words and one end.  Null and empty texts are one
    end.  Ids may be null or repeat.  An empty table gives an empty model.  ``order`` is the length of
    the longest n-gram, 1 or more.
    """
    if order < 1:
        raise ValueError("order must be 1 or more")
    spark = docs.sparkSession
    shards = parts(spark)
    use = F.coalesce(train, F.lit(False)) if train is not None else F.lit(True)
    slim = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"), use.alias("train"))
    blocks = cut(slim.mapInArrow(lambda it: _read(it, shards), EXCHANGE), "katz-blocks")
    words = cut(blocks.where("kind = 'q'").groupBy("shard").applyInPandas(lambda x: _count_words(x, shards), EXCHANGE), "katz-words")
    tokens, (types, *kinds) = _sum(words.where("kind = 'words'").select("a", "n").collect(), K + 2)  # a row a shard
    model = Katz(blocks, words, {}, Bottom.of(tokens, types, kinds), {}, shards)
    for m in range(2, order + 1):
        model.grams[m], model.levels[m] = _level(model, m, m == order)
    return model


def _level(model: Katz, m: int, last: bool) -> tuple[DataFrame, Level]:
    """The exchange of order m, once the orders below are there."""
    bottom, levels, shards = model.bottom, dict(model.levels), model.shards
    below = levels[m - 1].d if m > 2 else bottom.d
    told = _told(model.blocks, model.words, model.grams, "r")
    asked = told.groupBy("block").applyInPandas(lambda x: _ask(x, m, bottom, levels, shards), EXCHANGE)
    grams = cut(asked.groupBy("shard").applyInPandas(lambda x: _count_grams(x, m, below, last, shards), EXCHANGE), f"katz-{m}-grams")
    _, (_, *kinds) = _sum(grams.where("kind = 'grams'").select("a", "n").collect(), K + 2)
    sums = grams.where("kind = 'h'").groupBy("a").agg(*(F.sum(F.get("n", F.lit(r))).alias(f"n{r}") for r in range(K + 1)), F.sum("p").alias("p"))
    divided = {r["a"]: ([r[f"n{i}"] for i in range(K)], r["p"], r[f"n{K}"]) for r in sums.collect()}  # fewer than shards
    return grams, Level(discounts(kinds), divided)
