"""SentencePiece segmentations: distinct samples by Gumbel top-k over the lattice of pieces.

No piece of the vocabulary has a blank after another character and none has a line end, so the
lattice of a text is a chain of the lattices of its units (blanks and the run after them).  The
lattices of a batch's distinct units are built together in numpy; walking one from left to right
with probabilities from the backward sums draws a segmentation of the whole text exactly.

Drawing k without replacement is a perturbed A-star search.  The best perturbed path is an ordinary
draw with a Gumbel value; beside each of its steps lies the region of the paths that part from it
there, whose best perturbed value is a Gumbel at the log of the region's mass, truncated at the
value of the path.  The search takes the region with the largest value, draws its best path (one
step among the edges not taken before, then an ordinary walk), and splits what is left.  The k-th
largest values are thus those of k draws without replacement, and with the (k+1)-th value kappa a
path of log-probability p is included with probability 1 - exp(-exp(p - kappa)).  Random numbers
are hashes of the row's key, the draw and the place, so a row's samples depend on nothing else.

A piece's weight is Zipfian in the vocabulary's merge rank (its own scores are ranks and no
log-probabilities); characters outside the vocabulary are spelled in byte pieces.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, trim

#: Where ``load`` looks unless it is told.
MODEL_PATH = "/opt/tokenizers/piece_bpe_32k.model"
SAMPLES = 2
#: Bytes of text whose lattices are built together.
SLICE = 1_200_000
#: Nats a byte that keep the sums over a unit's segmentations near 1.
GAIN = 2.0
BLANK = "▁"
#: Edges of lattices that are kept from slice to slice.
KEPT = 1_500_000


@dataclass
class Vocabulary:
    """Pieces by id (byte pieces as None), id of byte piece 0, and each id's log weight."""

    pieces: list[str | None]
    first_byte: int
    weight: np.ndarray


def load(path: str = MODEL_PATH) -> Vocabulary:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = sp.vocab_size()
    special = [sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) or sp.is_byte(i) for i in range(n)]
    pieces = [None if special[i] else sp.id_to_piece(i) for i in range(n)]
    rank = np.array([min(-sp.get_score(i), float(n)) if not special[i] else float(n) for i in range(n)])
    weight = -np.log(rank + 2.7)
    weight -= np.log(np.exp(weight).sum())
    return Vocabulary(pieces, next(i for i in range(n) if sp.is_byte(i)), weight)


def _mix(x: np.ndarray) -> np.ndarray:
    """splitmix64's finish."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_GOLD = np.uint64(0x9E3779B97F4A7C15)


def _uniform(seed: np.ndarray, place: np.ndarray | int) -> np.ndarray:
    """Numbers in (0, 1), one for each seed and place."""
    x = _mix(seed + np.atleast_1d(np.asarray(place)).astype(np.uint64) * _GOLD + _GOLD)
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


class Trie:
    """Transitions over the bytes of all pieces, the id of the piece that ends in a state (-1: none), and the
    factor of each piece in the sums over segmentations."""

    def __init__(self, vocabulary: Vocabulary):
        step: dict[int, int] = {}
        ends: dict[int, int] = {}
        states = 1
        longest = 0
        size = np.ones(len(vocabulary.pieces))
        for i, piece in enumerate(vocabulary.pieces):
            if not piece:
                continue
            state = 0
            data = piece.encode()
            longest = max(longest, len(data))
            size[i] = len(data)
            for b in data:
                key = state << 8 | b
                state = step.get(key, 0)
                if not state:
                    state = step[key] = states
                    states += 1
            ends[state] = i
        kind = np.uint16 if states < 1 << 16 else np.int32
        self.next = np.zeros(states << 8, kind)
        self.next[np.fromiter(step, np.int64, len(step))] = np.fromiter(step.values(), kind, len(step))
        self.piece = np.full(states, -1, np.int32)
        self.piece[np.fromiter(ends, np.int64, len(ends))] = np.fromiter(ends.values(), np.int32, len(ends))
        self.longest = longest
        self.factor = np.exp(vocabulary.weight + GAIN * size)


def _encoded(text: str) -> bytes:
    return text.encode("utf-8", "surrogatepass")


def _put(array: np.ndarray, used: int, more: np.ndarray) -> np.ndarray:
    """``array`` with ``more`` behind its first ``used`` items; a longer copy where it has no room."""
    if used + len(more) > len(array):
        longer = np.empty(used + len(more) + used // 2, array.dtype)
        longer[:used] = array[:used]
        array = longer
    array[used : used + len(more)] = more
    return array


def _ranges(start: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The numbers from each start on, one after the other."""
    ends = np.cumsum(sizes, dtype=np.int64)
    return np.repeat(start - (ends - sizes), sizes) + np.arange(int(ends[-1]) if len(ends) else 0)


class Lattices:
    """The lattices of many units side by side.  Nodes are byte positions; node by node its edges'
    end, piece and probability given the node.  Behind the ``nodes`` and ``edges`` in use the arrays may have room."""

    def __init__(self, units: list[str] | bytes, trie: Trie, vocabulary: Vocabulary):
        # a line end is a unit of its own and in no other, so it can stand behind each of the others
        line = units == ["\n"]
        text = units if isinstance(units, bytes) else b"\n\n" if line else _encoded("\n".join([*units, ""]))
        data = np.frombuffer(text.replace(b" ", BLANK.encode()), np.uint8)
        self.end = np.array([1]) if line else np.flatnonzero(data == 10)
        self.start = np.array([0]) if line else np.concatenate([[0], self.end + 1])[:-1]
        lead = (data & 0xC0) != 0x80
        lead[self.end] = False
        at = np.flatnonzero(lead).astype(np.int32)
        own = data[at]
        width = (1 + (own >= 0xC0) + (own >= 0xE0) + (own >= 0xF0)).astype(np.int8)
        alive, state, base = at, np.zeros(len(at), np.int32), np.arange(len(at), dtype=np.int32)
        covered = np.zeros(len(at), bool)
        found: list[tuple[np.ndarray, np.ndarray, int]] = []
        for k in range(trie.longest):
            if not len(alive):
                break
            state = trie.next[(state.astype(np.int32) << 8) + data[alive + k]]
            go = np.flatnonzero(state)
            alive, state, base = alive[go], state[go], base[go]
            piece = trie.piece[state]
            full = np.flatnonzero(piece >= 0)
            if len(full):
                found.append((alive[full], piece[full], k + 1))
                if k < 4:
                    whole = base[full]
                    covered[whole[width[whole] == k + 1]] = True
        spelled = np.flatnonzero(~covered)  # characters that are no piece
        for k in range(4):
            place = at[spelled[width[spelled] > k]] + k
            if len(place):
                found.append((place, data[place].astype(np.int32) + vocabulary.first_byte, 1))
        n = len(data)
        degree = np.zeros(n + 1, np.int32)
        for place, _, _ in found:
            degree[place + 1] += 1
        self.first = np.cumsum(degree, dtype=np.int32)
        edges = int(self.first[-1])
        self.to, self.piece = np.empty(edges, np.int32), np.empty(edges, np.int32)
        filled = self.first[:-1].copy()
        for place, piece, length in found:
            slot = filled[place]
            self.to[slot] = place + length
            self.piece[slot] = piece
            filled[place] += 1
        self.nodes, self.edges = n, edges
        del found, filled, data
        self._sums(n, trie.factor, vocabulary.weight)

    def append(self, other: Lattices) -> None:
        """Add the units of ``other``, numbered after those here."""
        nodes, edges = self.nodes, self.edges
        self.start, self.end = np.concatenate([self.start, other.start + nodes]), np.concatenate([self.end, other.end + nodes])
        self.first = _put(self.first, nodes + 1, other.first[1 : other.nodes + 1] + np.int32(edges))
        self.is_end = _put(self.is_end, nodes, other.is_end[: other.nodes])
        self.to = _put(self.to, edges, other.to[: other.edges] + np.int32(nodes))
        self.piece = _put(self.piece, edges, other.piece[: other.edges])
        self.p = _put(self.p, edges, other.p[: other.edges])
        self.nodes, self.edges = nodes + other.nodes, edges + other.edges

    def sizes(self) -> np.ndarray:
        """Edges of each unit."""
        return self.first[self.end] - self.first[self.start]

    def only(self, units: np.ndarray) -> Lattices:
        """The lattices of these units, numbered in their order."""
        out = object.__new__(Lattices)
        start, sizes = self.start[units], self.sizes()[units]
        lengths = self.end[units] - start + 1
        node, edge = _ranges(start, lengths), _ranges(self.first[start], sizes)
        out.start = np.cumsum(lengths) - lengths
        out.end = out.start + lengths - 1
        out.first = np.concatenate([[0], np.cumsum(self.first[node + 1] - self.first[node])]).astype(np.int32)
        out.is_end = self.is_end[node]
        out.to = self.to[edge] - np.repeat(start - out.start, sizes).astype(np.int32)
        out.piece, out.p = self.piece[edge], self.p[edge]
        out.nodes, out.edges = len(node), len(edge)
        return out

    def _sums(self, n: int, factor: np.ndarray, weight: np.ndarray) -> None:
        degree = np.diff(self.first)
        nodes = np.flatnonzero(degree).astype(np.int32)
        left = (np.repeat(self.end, self.end - self.start + 1) - np.arange(n))[nodes].astype(np.int32)
        order = np.argsort(left.astype(np.uint16) if len(left) and left.max() < 65536 else left, kind="stable")
        nodes, left = nodes[order], left[order]
        level = np.concatenate([[0], np.flatnonzero(np.diff(left)) + 1, [len(left)]]) if len(left) else np.zeros(1, np.int64)
        # sums of products, kept near 1 by a gain for every byte; logarithms where that does not do
        edge = factor[self.piece]
        back = np.zeros(n)
        back[self.end] = 1.0
        with np.errstate(over="ignore", under="ignore", invalid="ignore", divide="ignore"):
            for a, b in zip(level[:-1].tolist(), level[1:].tolist(), strict=True):
                own = nodes[a:b]
                first, d = self.first[own], degree[own]
                total = edge[first] * back[self.to[first]]
                more = np.flatnonzero(d > 1)
                k = 1
                while len(more):
                    e = first[more] + k
                    total[more] += edge[e] * back[self.to[e]]
                    k += 1
                    more = more[d[more] > k]
                back[own] = total
            reached = back[nodes]
            if len(nodes) and not (reached.min() > 1e-280 and reached.max() < 1e280):
                self._log_sums(weight, nodes, level, degree, np.repeat(np.arange(n, dtype=np.int32), degree), n)
            else:
                edge *= back[self.to]
                edge /= np.repeat(back, degree)
                self.p = edge
        self.is_end = np.zeros(n, bool)
        self.is_end[self.end] = True

    def _log_sums(self, weight: np.ndarray, nodes: np.ndarray, level: np.ndarray, degree: np.ndarray, origin: np.ndarray, n: int) -> None:
        edge = weight[self.piece]
        back = np.full(n, -np.inf)
        back[self.end] = 0.0
        for a, b in zip(level[:-1].tolist(), level[1:].tolist(), strict=True):
            own = nodes[a:b]
            first, d = self.first[own], degree[own]
            total = edge[first] + back[self.to[first]]
            for k in range(1, int(d.max())):
                more = np.flatnonzero(d > k)
                e = first[more] + k
                total[more] = np.logaddexp(total[more], edge[e] + back[self.to[e]])
            back[own] = total
        self.p = np.exp(edge + back[self.to] - back[origin])

    def walk(self, node: np.ndarray, end: np.ndarray, seed: np.ndarray, skip: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """Draws from each node to its end: (edges in a row, number of edges of each)."""
        count = np.zeros(len(node), np.int64)
        active = np.flatnonzero(node != end).astype(np.int32)
        node, end, seed = node[active].astype(np.int32), end[active].astype(np.int32), seed[active]
        taken: list[tuple[np.ndarray, np.ndarray]] = []
        step = skip
        while len(active):
            first = self.first[node]
            e = self.first[node + 1] - 1
            choice = np.flatnonzero(first < e)
            if len(choice):
                # the edges fill (0, 1) in their order; from the last one, for long pieces are the likely ones
                u = _uniform(seed[choice], step)
                at = e[choice]
                under = 1.0 - self.p[at]
                todo = np.flatnonzero(u < under)
                choice, at, u, under = choice[todo], at[todo], u[todo], under[todo]
                low = first[choice]
                while len(choice):
                    at -= 1
                    e[choice] = at
                    under -= self.p[at]
                    todo = np.flatnonzero((at > low) & (u < under))
                    choice, at, u, under, low = choice[todo], at[todo], u[todo], under[todo], low[todo]
            taken.append((active, e))
            count[active] += 1
            node = self.to[e]
            go = np.flatnonzero(node != end)
            active, node, end, seed = active[go], node[go], end[go], seed[go]
            step += 1
        offset = np.concatenate([[0], np.cumsum(count)])
        out = np.empty(int(offset[-1]), np.int32)
        for k, (who, e) in enumerate(taken):
            out[offset[who] + k] = e
        return out, count


def _truncated(g: float, bound: float) -> float:
    """A Gumbel value moved under ``bound``: the value of a maximum given that another one was ``bound``."""
    return float(-np.logaddexp(-bound, -g))


#: No Gumbel value drawn from ``_uniform`` is larger: its numbers stay under 1 - 2^-54.
LARGEST = 37.5


class _Path:
    """A path found, and the values of the regions beside its steps, as far as they can matter.

    Log-masses only fall along a path, so behind a step where even the largest Gumbel value would not
    reach the best one known, nothing has to be drawn until that one is taken."""

    __slots__ = ("before", "edges", "p", "parted", "region", "seed", "shut", "upto", "value")

    def __init__(self, lat: Lattices, edges: np.ndarray, value: float, parted: int, shut: list[int], seed: int):
        self.edges, self.value, self.parted, self.shut, self.seed = edges, value, parted, shut, seed
        self.p = lat.p[edges]
        self.before = np.concatenate([[0.0], np.cumsum(np.log(self.p))])
        self.region = np.empty(0)
        self.upto = 0

    @staticmethod
    def extend(lat: Lattices, paths: list[_Path]) -> None:
        """Draw the values beside some more steps of each path."""
        spans = [(p.upto, min(len(p.edges), max(768, 4 * p.upto))) for p in paths]
        sizes = np.array([b - a for a, b in spans], np.int64)
        ends = np.cumsum(sizes)
        if not len(ends) or not ends[-1]:
            return
        used = np.concatenate([p.p[a:b] for p, (a, b) in zip(paths, spans, strict=True)])
        before = np.concatenate([p.before[a:b] for p, (a, b) in zip(paths, spans, strict=True)])
        for p, (a, b), end in zip(paths, spans, ends.tolist(), strict=True):
            if p.shut and a <= p.parted < b:
                used[end - b + p.parted] += lat.p[p.shut].sum()
        with np.errstate(divide="ignore"):
            # where a node has one edge, its probability is 1
            mass = before + np.where(used >= 1 - 1e-15, -np.inf, np.log1p(-np.minimum(used, 1.0)))
        # untruncated; the truncation keeps their order and is done for the largest only
        seeds = np.repeat(np.array([p.seed for p in paths], np.uint64), sizes)
        own = mass - np.log(-np.log(_uniform(seeds, _ranges(np.array([a for a, _ in spans]), sizes) + (1 << 40))))
        for p, (a, b), end in zip(paths, spans, ends.tolist(), strict=True):
            more = own[end - (b - a) : end]
            more[: max(p.parted - a, 0)] = -np.inf  # those lie beside the path it parted from
            p.region = np.concatenate([p.region, more])
            p.upto = b

    def best(self, lat: Lattices) -> tuple[float, int]:
        """The largest region's value and step; -inf if there is none."""
        while True:
            step = int(self.region.argmax()) if self.upto else -1
            g = float(self.region[step]) if self.upto else -np.inf
            if self.upto == len(self.edges) or (self.upto > self.parted and self.before[self.upto] + LARGEST < g):
                return (_truncated(g, self.value) if g > -np.inf else -np.inf), step
            self.extend(lat, [self])


class _Search:
    """The search over one text."""

    __slots__ = ("done", "paths", "seed")

    def __init__(self, seed: int):
        self.seed, self.done = seed, False
        self.paths: list[_Path] = []

    def add(self, lat: Lattices, edges: np.ndarray, value: float, parted: int, shut: list[int]) -> None:
        """A path of value ``value`` that parted at step ``parted``, where the edges ``shut`` are used already."""
        self.paths.append(_Path(lat, edges, value, parted, shut, (self.seed + 0xA5A5 * (len(self.paths) + 1)) & 0xFFFFFFFFFFFFFFFF))

    def best(self, lat: Lattices) -> tuple[float, int, int]:
        found = [(*p.best(lat), i) for i, p in enumerate(self.paths)]
        value, step, path = max(found, default=(-np.inf, -1, -1))
        return value, path, step


def units_of(texts: list[str | None]) -> tuple[pa.DictionaryArray, np.ndarray]:
    """The units of all texts (a blank before each), and where those of each text begin and end."""
    own = [b" " + _encoded(t) if t else b"" for t in texts]
    cut = np.concatenate([[0], np.cumsum([len(t) for t in own], dtype=np.int64)])
    raw = b"".join(own)
    data = np.frombuffer(raw, np.uint8)
    blank, line = data == 32, data == 10
    begins = np.ones(len(data), bool)
    begins[1:] = line[1:] | line[:-1] | (blank[1:] & ~blank[:-1])
    begins[cut[cut < len(data)]] = True
    offsets = np.append(np.flatnonzero(begins), len(data)).astype(np.int32)
    units = pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(raw)])
    return units.dictionary_encode(), np.searchsorted(offsets, cut)


class Frequent:
    """Lattices of units of the slices before, so that a slice builds only the others.  Where they have over
    ``most`` edges, those that came twice stay, the most frequent ones in half of that."""

    def __init__(self, trie: Trie, vocabulary: Vocabulary, most: int = KEPT):
        self.trie, self.vocabulary, self.most = trie, vocabulary, most
        self.units = pa.array([b"\n"], pa.binary())
        self.times = np.ones(1, np.int64)
        self.lattices = Lattices(["\n"], trie, vocabulary)

    def of(self, texts: list[str | None]) -> tuple[Lattices, list[np.ndarray]]:
        """The lattices of all units of the texts, and each text's units by number."""
        if self.lattices.edges > self.most:
            self._shrink()
        found, cut = units_of(texts)
        number = pc.index_in(found.dictionary, value_set=self.units)
        new = found.dictionary.filter(number.is_null())
        number = number.fill_null(-1).to_numpy(zero_copy_only=False).copy()
        if len(new):
            number[number < 0] = np.arange(len(self.units), len(self.units) + len(new))
            ended = pc.binary_join_element_wise(new, b"\n", b"")
            self.lattices.append(Lattices(ended.buffers()[2].to_pybytes()[: pc.sum(pc.binary_length(ended)).as_py()], self.trie, self.vocabulary))
            self.units = pa.concat_arrays([self.units, new])
        every = number[found.indices.to_numpy()]
        times = np.bincount(every, minlength=len(self.units))
        times[: len(self.times)] += self.times
        self.times = times
        return self.lattices, [every[a:b] for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]

    def _shrink(self) -> None:
        often = np.flatnonzero(self.times[1:] > 1) + 1
        often = often[np.argsort(-self.times[often], kind="stable")]
        often = often[np.cumsum(self.lattices.sizes()[often]) <= self.most // 2]
        kept = np.concatenate([[0], np.sort(often)])  # the line end is always there
        self.lattices, self.units, self.times = self.lattices.only(kept), self.units.take(pa.array(kept)), self.times[kept]


def sample(texts: list[str | None], keys: list[str], trie: Trie, vocabulary: Vocabulary, k: int = SAMPLES, frequent: Frequent | None = None) -> Iterator[tuple[int, int, np.ndarray, float, float, float]]:
    """(row, number, ids, log-probability, perturbed value, log inclusion score) of up to k samples a text, best first."""
    lat, rows = (frequent or Frequent(trie, vocabulary)).of(texts)
    seeds = np.array([xxhash.xxh64_intdigest(key) for key in keys], np.uint64)
    searches = [_Search(int(s)) for s in seeds]

    def fresh(jobs: list[tuple[int, int, int]], draw: int) -> list[np.ndarray]:
        """For each (row, unit, node): a walk from that node through the rest of the text."""
        parts_, nodes, lengths = [], [], []
        for row, unit, node in jobs:
            rest = rows[row][unit:]
            parts_.append(rest)
            start = lat.start[rest]
            if len(start) and node >= 0:
                start[0] = node
            nodes.append(start)
            lengths.append(len(rest))
        every = np.concatenate(parts_) if parts_ else np.zeros(0, np.int64)
        place = np.concatenate([np.arange(u, u + n) for (_, u, _), n in zip(jobs, lengths, strict=True)]) if jobs else np.zeros(0, np.int64)
        base = np.repeat(seeds[[j[0] for j in jobs]], lengths) if jobs else np.zeros(0, np.uint64)
        seed = _mix(base ^ (np.uint64(draw) << np.uint64(56)) ^ (place.astype(np.uint64) * _GOLD))
        edges, count = lat.walk(np.concatenate(nodes) if nodes else every, lat.end[every], seed)
        cut_ = np.concatenate([[0], np.cumsum(count)])[np.concatenate([[0], np.cumsum(lengths, dtype=np.int64)])]
        return [edges[a:b] for a, b in zip(cut_[:-1].tolist(), cut_[1:].tolist(), strict=True)]

    first = fresh([(i, 0, -1) for i in range(len(rows))], 0)
    for s, edges in zip(searches, first, strict=True):
        u = _uniform(np.array([s.seed], np.uint64), 1 << 41)[0]
        s.add(lat, edges, float(-np.log(-np.log(u))), 0, [])
    _Path.extend(lat, [s.paths[-1] for s in searches])
    for draw in range(1, k):
        jobs, plans = [], []
        for row, s in enumerate(searches):
            value, path, step = s.best(lat) if not s.done else (-np.inf, -1, -1)
            if value == -np.inf:
                s.done = True
                continue
            p = s.paths[path]
            edge = int(p.edges[step])
            shut = [*(p.shut if step == p.parted else []), edge]
            node = int(np.searchsorted(lat.first[: lat.nodes + 1], np.int32(edge), side="right")) - 1
            open_ = [e for e in range(int(lat.first[node]), int(lat.first[node + 1])) if e not in shut]
            chance = lat.p[open_]
            u = _uniform(np.array([s.seed], np.uint64), (1 << 42) + draw)[0] * chance.sum()
            pick = open_[min(int(np.searchsorted(np.cumsum(chance), u, side="right")), len(open_) - 1)]
            p.region[step] = -np.inf  # what is left of it goes with the new path
            # the unit in which it parts: as many units end before this step
            unit = int(np.count_nonzero(lat.is_end[lat.to[p.edges[:step]]]))
            to = int(lat.to[pick])
            jobs.append((row, unit, to))
            plans.append((s, p.edges[:step], pick, value, step, shut))
        for (s, prefix, pick, value, step, shut), rest in zip(plans, fresh(jobs, draw), strict=True):
            s.add(lat, np.concatenate([prefix, np.array([pick], np.int32), rest]), value, step, shut)
        _Path.extend(lat, [s.paths[-1] for s, *_ in plans])
    for row, s in enumerate(searches):
        kappa = s.best(lat)[0]
        for number, p in enumerate(s.paths):
            log_p = float(p.before[-1])
            gap = log_p - kappa
            score = 0.0 if kappa == -np.inf else float(np.log(-np.expm1(-np.exp(gap)))) if gap > -30 else gap
            yield row, number, lat.piece[p.edges], log_p, p.value, score


def decode(ids: list[int] | np.ndarray, vocabulary: Vocabulary) -> str:
    """The text of a segmentation: the inverse of every sample (a U+2581 of the text comes back as a blank)."""
    out = bytearray()
    for i in np.asarray(ids).tolist():
        piece = vocabulary.pieces[i]
        out += piece.encode() if piece is not None else bytes([i - vocabulary.first_byte])
    return bytes(out).decode("utf-8", "surrogatepass").replace(BLANK, " ")[1:]


def encode(docs: DataFrame, k: int = SAMPLES, vocabulary: Vocabulary | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, sample, ids, n_ids, log_prob, perturbed, log_inclusion): up to ``k`` distinct segmentations a row.

    A text with fewer segmentations than k gives all it has, with inclusion 1.  Null and empty texts
    give one empty segmentation.  A repeated row repeats its samples; the id (null: empty) is the seed.  Long
    texts are segmented whole; an empty table gives an empty one; further columns are ignored.
    """
    vocabulary = vocabulary or load()
    pieces, first_byte, weight = vocabulary.pieces, vocabulary.first_byte, vocabulary.weight

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trim()
        own = Vocabulary(pieces, first_byte, weight)
        trie = Trie(own)
        frequent = Frequent(trie, own)
        for batch in slices(batches, limit=SLICE):
            ids = batch.column("id").to_pylist()
            found = list(sample(batch.column("text").to_pylist(), ["" if i is None else str(i) for i in ids], trie, own, k, frequent))
            sizes = np.array([len(f[2]) for f in found], np.int32)
            values = np.concatenate([f[2] for f in found]) if found else np.zeros(0, np.int32)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(values.astype(np.int32)))
            yield pa.record_batch(
                [pa.array([ids[f[0]] for f in found], pa.int64()), pa.array([f[1] for f in found], pa.int32()), lists, pa.array(sizes.astype(np.int64)), *(pa.array([f[j] for f in found], pa.float64()) for j in (3, 4, 5))],
                names=["id", "sample", "ids", "n_ids", "log_prob", "perturbed", "log_inclusion"],
            )

    slim = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    return slim.mapInArrow(run, "id long, sample int, ids array<int>, n_ids long, log_prob double, perturbed double, log_inclusion double")
