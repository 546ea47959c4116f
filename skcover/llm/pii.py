"""Personal data: four fixed patterns, and a linear-chain conditional random field for the rest.

The field labels the white-space tokens of a line with B/I tags of five kinds, from features of a
token's word shape.  It is trained by maximum conditional likelihood on a small labelled table
(``labelled_rows``, made from templates; any table of tokens and tags will do) and decoded by
Viterbi in numpy batches.  Its one constraint is that a token without a digit or ``@`` is outside;
such tokens fix the state on both sides, so only the runs between them have to be decoded, which
gives the same best path.

Spans of the fixed patterns always stay; a span of the field is added where it overlaps none.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

KINDS = ("email", "ip", "card", "phone", "secret")
#: Tokens that are decoded in one numpy batch.
CELLS = 65_536
TAGS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
# a match never starts inside a run of digits: the run's first digit would have matched the same
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_TOUCHED = re.compile(r"[0-9@]")
_BLANKS = re.compile(r"[ \t]*")
_WHITE = frozenset("\x20\t\n\x0b\x0c\r")

Span = tuple[int, int, int]  # start, kind, end


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        total += n if i % 2 == 0 else n * 2 - 9 * (n > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """The spans of the fixed patterns, sorted."""
    out: list[Span] = []
    at, done = text.find("@"), 0
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            out.append((start, 0, found.end()))
            done = found.end()
        at = text.find("@", max(at + 1, done))
    if not _TOUCHED.search(text):
        return out
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) < 4 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            out.append((m.start(), 1, m.end()))
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and luhn(digits):
            out.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= sum(map(str.isdigit, m[0])) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


# ---- word shapes and the field


def _shape(token: str) -> str:
    return "".join("9" if "0" <= c <= "9" else "A" if c.isupper() else "a" if c.isalpha() else c for c in token)


def features(token: str) -> list[str]:
    shape = _shape(token)
    short = re.sub(r"(.)\1+", r"\1", shape)
    runs = re.sub(r"(.)\1*", lambda m: m[1] + ("" if len(m[0]) == 1 else "2" if len(m[0]) < 4 else "4" if len(m[0]) < 6 else "6"), shape)
    core = shape.strip("\"'.,;:!?%$&#*()[]<>")
    out = ["1", f"short={short}", f"core={re.sub(r'(.)\1+', r'\1', core)}", f"runs={runs}", f"digits={min(shape.count('9'), 20)}", f"length={min(len(token), 48) // 4}", f"dots={min(token.count('.'), 4)}", f"first={shape[:1]}", f"last={shape[-1:]}", f"colons={min(token.count(':'), 3)}"]
    if "@" in token:
        out.append("at")
    if re.fullmatch(r"[\"']?[0-9a-fA-F]{12,}[\"']?\W*", token) and "a" in shape.lower():
        out.append("hex")
    if m := re.match(r"([A-Za-z]{2,12})[=:]", token):
        out.append(f"key={m[1].lower()}")
    if re.match(r"A[A-Z]{3}[0-9A-Z]{12,}", token):
        out.append("capitals")
    return out


class Field:
    """Weights of a linear-chain field: emissions by feature and tag, transitions by tag pair."""

    def __init__(self, names: dict[str, int], emit: np.ndarray, step: np.ndarray):
        self.names, self.emit, self.step = names, emit, step
        self.cache: dict[str | bytes, np.ndarray] = {}

    def scores(self, token: str) -> np.ndarray:
        key = token if len(token) <= 64 else xxhash.xxh3_128_digest(token.encode("utf-8", "surrogatepass"))
        found = self.cache.get(key)
        if found is None:
            ids = [self.names[f] for f in features(token) if f in self.names]
            found = self.emit[ids].sum(axis=0)
            if len(self.cache) < 100_000:
                self.cache[key] = found
        return found

    def decode(self, sequences: list[list[str]]) -> list[list[int]]:
        """The best tags of each sequence; outside tags stand before its first and after its last token."""
        out: list[list[int]] = [[] for _ in sequences]
        order = sorted(range(len(sequences)), key=lambda i: len(sequences[i]))
        s = 0
        while s < len(order):
            # as many as fill CELLS with the longest of them, or one longer sequence
            e = s + 1
            while e < len(order) and (e + 1 - s) * len(sequences[order[e]]) <= CELLS:
                e += 1
            own, s = order[s:e], e
            for i, tags in zip(own, self._batch([sequences[i] for i in own]), strict=True):
                out[i] = tags
        return out

    def _batch(self, sequences: list[list[str]]) -> list[list[int]]:
        longest, n, k = max(map(len, sequences)), len(sequences), len(TAGS)
        emit = np.zeros((n, longest, k))
        for i, seq in enumerate(sequences):
            for t, token in enumerate(seq):
                emit[i, t] = self.scores(token)
        size = np.array([len(x) for x in sequences])
        back = np.zeros((n, longest, k), np.int8)
        best = self.step[0] + emit[:, 0]
        for t in range(1, longest):
            paths = best[:, :, None] + self.step
            back[:, t] = paths.argmax(axis=1)
            best = np.where((t < size)[:, None], paths.max(axis=1) + emit[:, t], best)
        last = (best + self.step[:, 0]).argmax(axis=1)
        out = []
        for i in range(n):
            tags = [int(last[i])]
            for t in range(int(size[i]) - 1, 0, -1):
                tags.append(int(back[i, t, tags[-1]]))
            out.append(tags[::-1])
        return out


def train(rows: list[tuple[list[str], list[str]]], rounds: int = 120, rate: float = 0.15, ridge: float = 1e-3) -> Field:
    """A field that maximises the conditional likelihood of ``rows`` (tokens, tags), by Adam on the whole table."""
    names: dict[str, int] = {}
    place: list[list[int]] = []
    for tokens, _ in rows:
        place += [[names.setdefault(f, len(names)) for f in features(t)] for t in tokens]
    tag = {t: i for i, t in enumerate(TAGS)}
    n, longest, k = len(rows), max(len(t) for t, _ in rows), len(TAGS)
    size = np.array([len(t) for t, _ in rows])
    row = np.repeat(np.arange(n), size)
    col = np.concatenate([np.arange(s) for s in size])
    truth = np.array([tag[t] for _, tags in rows for t in tags])
    flat = np.concatenate([np.array(p) for p in place])
    owner = np.repeat(np.arange(len(place)), [len(p) for p in place])
    x = np.zeros((len(place), len(names)), np.float32)
    x[owner, flat] = 1
    gold = np.zeros((len(place), k))
    gold[np.arange(len(place)), truth] = 1
    steps = np.zeros((k, k))
    for (_, tags) in rows:
        path = [0, *(tag[t] for t in tags), 0]
        np.add.at(steps, (path[:-1], path[1:]), 1)
    emit, step = np.zeros((len(names), k)), np.zeros((k, k))
    state = [np.zeros_like(w) for w in (emit, emit, step, step)]
    live = np.arange(longest)[None, :] < size[:, None]
    for it in range(1, rounds + 1):
        e = np.zeros((n, longest, k))
        e[row, col] = x @ emit
        a, b = np.zeros_like(e), np.zeros_like(e)
        lse = lambda v, ax: (m := v.max(axis=ax, keepdims=True)).squeeze(ax) + np.log(np.exp(v - m).sum(axis=ax))
        a[:, 0] = step[0] + e[:, 0]
        for t in range(1, longest):
            a[:, t] = np.where(live[:, t, None], lse(a[:, t - 1, :, None] + step, 1) + e[:, t], a[:, t - 1])
        b[:, -1] = step[:, 0]
        for t in range(longest - 2, -1, -1):
            b[:, t] = np.where(live[:, t + 1, None], lse(step + (e[:, t + 1] + b[:, t + 1])[:, None, :], 2), step[:, 0])
        z = lse(a[:, -1] + step[:, 0], 1)
        marginal = np.exp(a + b - z[:, None, None])
        found = np.zeros((k, k))
        found[0] += marginal[:, 0].sum(axis=0)
        for t in range(1, longest):
            pair = np.exp(a[:, t - 1, :, None] + step + (e[:, t] + b[:, t])[:, None, :] - z[:, None, None])
            found += pair[live[:, t]].sum(axis=0)
        end = marginal[np.arange(n), size - 1]
        found[:, 0] += end.sum(axis=0)
        grads = ((x.T @ (marginal[row, col] - gold)) / n + ridge * emit, (found - steps) / n + ridge * step)
        for w, g, m, v in ((emit, grads[0], state[0], state[1]), (step, grads[1], state[2], state[3])):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            w -= rate * (m / (1 - 0.9**it)) / (np.sqrt(v / (1 - 0.99**it)) + 1e-8)
    return Field(names, emit, step)


# ---- the labelled table


def labelled_rows(n: int = 900, seed: int = 7) -> list[tuple[list[str], list[str]]]:
    """Runs of tokens with digits or ``@``, as they stand between plain words, with their tags."""
    r = random.Random(seed)
    digit = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(r.choice("abcdefghijklmnoprstuvw") for _ in range(r.randint(2, 8)))
    hexa = lambda k: "".join(r.choice("0123456789abcdef") for _ in range(k))
    tail = lambda s: s + r.choice(["", "", "", "", ".", ",", "!!", "%%%", "***", ";", ")"])

    def email():
        return [tail(r.choice(["", "", "(", "<"]) + r.choice([word() + "." + word(), word() + digit(2), word(), word() + "_" + digit(3)]) + "@" + word() + r.choice(["", digit(1)]) + "." + word() + r.choice(["", ".com", ".org"]))]

    def ip():
        if r.random() < 0.15:
            return [tail(":".join(hexa(4) for _ in range(8)))]
        return [tail(".".join(str(r.randint(0, 255)) for _ in range(4)) + r.choice(["", "", ":" + digit(4)]))]

    def card():
        return r.choice([[digit(16)], [digit(16)], [digit(4), digit(4), digit(4), digit(4)], ["-".join(digit(4) for _ in range(4))], [digit(4), digit(6), digit(5)]])

    def phone():
        return r.choice([["+" + digit(1), f"({digit(3)})", f"{digit(3)}-{digit(4)}"], [f"({digit(3)})", f"{digit(3)}-{digit(4)}"], [f"+{digit(2)}", digit(3), digit(7)], [f"{digit(3)}-{digit(3)}-{digit(4)}"], [f"+{digit(11)}"], [f"+{digit(1)}-{digit(3)}-{digit(3)}-{digit(4)}"], [f"+{digit(2)}.{digit(2)}.{digit(3)}.{digit(4)}"]])

    def secret():
        return [r.choice([f"password={hexa(18)}", f"pwd={hexa(12)}", f'"{hexa(40)}"', hexa(40), hexa(32), f"token={hexa(32)}", f"secret:{hexa(24)}", "AKIA" + "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789") for _ in range(15)) + digit(1), f"apikey={hexa(20)}"])]

    def other():
        return [r.choice([str(r.randint(1900, 2030)), digit(1) + ".", digit(1) + "." + digit(1), f"{digit(1)}.{digit(1)}.", f"{digit(2)},{digit(3)}", digit(r.randint(1, 6)), digit(2) + ":" + digit(2), f"{digit(4)}-{digit(2)}-{digit(2)}", digit(2) + "%", f"v{digit(1)}.{digit(1)}.{digit(1)}", word() + digit(1), "@" + word(), word() + "@", "@", "#" + digit(3), f"page={digit(1)}", "A" + digit(1), digit(1) + "." + digit(2) + "." + digit(1), f"{digit(2)}/{digit(2)}/{digit(4)}", f"({digit(1)})", f"[{digit(2)}]", f"${digit(3)}", digit(2) + word()[:2], digit(8), f"{word()}={digit(2)}", f"{digit(3)}-{digit(2)}"])]

    rows = []
    for i in range(n):
        tokens: list[str] = []
        tags: list[str] = []
        for _ in range(r.choice([1, 1, 1, 2, 3])):
            if i % 2 and r.random() < 0.6:
                got = other()
                tokens.append(tail(got[0]))
                tags.append("O")
            else:
                k = r.randrange(5)
                got = (email, ip, card, phone, secret)[k]()
                got[-1] = tail(got[-1])
                tokens += got
                tags += [f"{'B' if j == 0 else 'I'}-{KINDS[k]}" for j in range(len(got))]
        rows.append((tokens, tags))
    return rows


# ---- whole texts


def _runs(text: str) -> Iterator[list[tuple[int, int]]]:
    """(start, end) of the tokens with a digit or ``@``, in runs of tokens that follow each other in a line."""
    run: list[tuple[int, int]] = []
    end = 0
    m = _TOUCHED.search(text)
    while m:
        start, stop = m.start(), m.end()
        while start > end and text[start - 1] not in _WHITE:
            start -= 1
        while stop < len(text) and text[stop] not in _WHITE:
            stop += 1
        if run and not _BLANKS.fullmatch(text, end, start):
            yield run
            run = []
        run.append((start, stop))
        end = stop
        m = _TOUCHED.search(text, stop)
    if run:
        yield run


_EDGE = re.compile(r"[A-Za-z0-9+(]")
_TAIL = re.compile(r"[^A-Za-z0-9]+$")


def _trim(text: str, kind: int, start: int, end: int) -> tuple[int, int] | None:
    """The span without quotes, brackets and marks around it, and without a secret's key."""
    if kind == 4 and (m := re.compile(r"[A-Za-z_]{2,16}[=:]").match(text, start, end)):
        start = m.end()
    m = _EDGE.search(text, start, end)
    if not m:
        return None
    start = m.start()
    tail = _TAIL.search(text[start:end])
    end = start + tail.start() if tail else end
    return (start, end) if end > start else None


def plausible(text: str, kind: int) -> bool:
    """The least that a span of the field must be: digits of a card with their check sum, of a phone number, ..."""
    digits = re.sub("[^0-9]", "", text)
    if kind == 0:
        return "@" in text[1:] and "." in text
    if kind == 1:
        return text.count(".") == 3 or text.count(":") >= 4
    if kind == 2:
        return 13 <= len(digits) <= 19 and luhn(digits)
    if kind == 3:
        return 7 <= len(digits) <= 15
    return len(text) >= 8 and bool(digits) and len(digits) < len(text)


def _merged(spans: list[Span]) -> tuple[list[int], list[int]]:
    """Starts and ends of what the sorted spans cover, overlapping ones as one."""
    starts: list[int] = []
    ends: list[int] = []
    for s, _, e in spans:
        if ends and s < ends[-1]:
            ends[-1] = max(ends[-1], e)
        else:
            starts.append(s)
            ends.append(e)
    return starts, ends


def _meets(taken: tuple[list[int], list[int]], a: int, b: int) -> bool:
    starts, ends = taken
    last = bisect_left(starts, b) - 1  # the last one that starts before b
    return last >= 0 and ends[last] > a


def find(texts: list[str], field: Field) -> list[tuple[list[Span], list[Span]]]:
    """For each text: (spans of the fixed patterns, all spans), sorted by start, then kind."""
    base = [base_spans(t) if t else [] for t in texts]
    runs = [(i, run) for i, t in enumerate(texts) if t for run in _runs(t)]
    tags = field.decode([[texts[i][a:b] for a, b in run] for i, run in runs]) if runs else []
    added: list[list[Span]] = [[] for _ in texts]
    taken = [_merged(b) for b in base]
    for (i, run), path in zip(runs, tags, strict=True):
        open_: list[int] | None = None
        found = []
        for (a, b), t in zip(run, path, strict=True):
            kind = (t - 1) // 2
            if t == 0:
                open_ = None
            elif open_ is not None and t % 2 == 0 and open_[0] == kind:
                open_[2] = b
            else:
                open_ = [kind, a, b]
                found.append(open_)
        for kind, a, b in found:
            if cut := _trim(texts[i], kind, a, b):
                a, b = cut
                if plausible(texts[i][a:b], kind) and not _meets(taken[i], a, b):
                    added[i].append((a, kind, b))
    return [(b, sorted(b + x)) for b, x in zip(base, added, strict=True)]


def written(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def redacted(text: str, spans: list[Span]) -> str:
    """The text with each span (overlapping ones as one, named by the first) replaced by its kind in angle brackets."""
    out, done = [], 0
    for s, k, e in spans:
        if s < done:
            if e > done:
                done = e
            continue
        out += [text[done:s], f"<{KINDS[k].upper()}>"]
        done = e
    return "".join([*out, text[done:]])


_trained: list[Field] = []


def default_field() -> Field:
    """The field of ``labelled_rows``, trained once a process."""
    if not _trained:
        _trained.append(train(labelled_rows()))
    return _trained[0]


def _weights(field: Field | None) -> tuple:
    field = field or default_field()
    return field.names, field.emit, field.step


def spans_of(docs: DataFrame, field: Field | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added) for every row of ``docs``.

    Counts and digest are of the fixed patterns.  Offsets are code points.  Null and empty texts have no spans,
    long ones are read whole.  Repeated rows and ids stay, an id may be null; an empty table gives an empty one.
    Further columns, those named like a result included, are ignored.
    """
    weights = _weights(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Field(*weights)
        for batch in slices(batches):
            found = find(batch.column("text").to_pylist(), own)
            count = [pa.array([sum(k == i for _, k, _ in b) for b, _ in found], pa.int64()) for i in range(4)]
            digest = pa.array([hashlib.sha256(written(b).encode()).hexdigest() for b, _ in found], pa.string())
            yield pa.record_batch(
                [batch.column("id"), *count, digest, pa.array([written(x) for _, x in found], pa.string()), pa.array([len(x) - len(b) for b, x in found], pa.int64())],
                names=["id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added"],
            )

    slim = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    return slim.mapInArrow(run, "id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long")


def redact(docs: DataFrame, field: Field | None = None, text_col: str = "text") -> DataFrame:
    """``docs`` with every span in ``text_col`` replaced by its kind; other columns, null texts and repeated rows stay.

    An empty table gives an empty one."""
    weights = _weights(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Field(*weights)
        for batch in slices(batches, text_col):
            texts = batch.column(text_col).to_pylist()
            out = [t if t is None else redacted(t, x) for t, (_, x) in zip(texts, find(texts, own), strict=True)]
            yield batch.set_column(batch.schema.get_field_index(text_col), text_col, pa.array(out, pa.string()))

    return docs.mapInArrow(run, docs.schema)
