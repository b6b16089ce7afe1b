"""Near-duplicate passages through compact windows.

The tokens of a text are its five-word shingles. Under a hash function every run of tokens has one smallest token; the
runs that share it form a compact window (from ``l`` to ``r`` around its place ``c``), which a Cartesian tree over the
hash values gives, one for each node whose span is long enough. The windows hold runs of ``SPAN`` tokens and meet by the
``CONTEXT`` tokens on either side of ``c``. That needs one hash function and is no matter of chance: two passages of 46
shingles or more at similarity 0.8 lose at most a quarter of what they share, every place where they part costs eight
shingles at least (four on either side; fewer only where a phrase of four words is repeated there), so that one run of
``SPAN + 2 * CONTEXT`` = 21 shingles is always equal, and the smallest token in its middle is a window of both.

Windows of a key with equal surroundings (``AROUND`` shingles to either side) share a passage as they stand and are
linked one after another. One of each is then compared with the others of its key by the intervals around them: equal
intervals of 46 shingles link, other pairs that agree over 21 shingles around the window are verified by the similarity
of their shingles. In a large group the shingles that no other row has are masked first. Rows that have too few others
go, equal masked rows are one, and only what is left is compared in pairs, so a line or passage that a third of all
documents hold costs in proportion to them. Within a key, links that would join what already hangs together are left out.

Windows are dealt by ranges of (key, surroundings, document), so the rows of a value are spread over as many tasks as
they need; groups of more than ``BLOCK`` surroundings are masked by counting over all tasks.

Words are runs of letters and digits in lower case (A-Z only). Nulls, empty texts and texts of fewer than ``MIN_WORDS``
words have no passages. Copies are documents like others. Of several equally good partners any may be linked; classes
don't depend on it. Very long texts are held one at a time, with some ten times their size. Rows without an id are left
out; rows that share an id count as one document, of which the rows' passages add up. An empty table gives an empty
result. Other columns are ignored.
"""

from __future__ import annotations

import bisect
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import slices, stash, texts
from .decontam import merge, words_of
from .simhash import components

SHINGLE = 5
MIN_WORDS = 50
SIMILARITY = 0.8
#: Tokens of the shortest run that has a window, tokens to either side of its smallest that make the key, and tokens to
#: either side that make its surroundings.
SPAN, CONTEXT, AROUND = 15, 3, 45
WIDTH = 2 * AROUND + 1
#: Rows of a group that are compared pair by pair as they are, and rows that a task compares at once.
GROUP, BLOCK = 48, 16_384
#: Shingles that two windows' surroundings share at least if a passage of 50 words around both is similar: 46 less a
#: ninth of the 90 that the passage has at most where it isn't wholly within.
COMMON = 36
#: Bits of a window's reach to either side and of what the text has behind it; a longer reach is shortened, which leaves
#: a window valid.
REACH_BITS = 6

_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3], np.uint64)

_BASE, _INVERSE = np.uint64(0x9FB21C651E98DF25), np.uint64(pow(0x9FB21C651E98DF25, -1, 1 << 64))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


_BYTES = mix(np.arange(256, dtype=np.uint64) + np.uint64(1))


def word_hashes(text: str | None) -> np.ndarray:
    """A 64-bit hash of each word, from a polynomial over its bytes."""
    return hashes_of(words_of(text))


def hashes_of(words: list[bytes]) -> np.ndarray:
    line = b" ".join(words)
    if not line:
        return np.empty(0, np.uint64)
    raw = np.frombuffer(line, np.uint8)
    gaps = np.flatnonzero(raw == 32)
    starts, ends = np.concatenate([[0], gaps + 1]), np.concatenate([gaps, [len(raw)]])
    # sum of byte * B^place, brought to place zero by the inverse of B to the start
    power, inverse = powers(len(raw))
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTES[raw] * power, dtype=np.uint64)])
    return mix((total[ends] - total[starts]) * inverse[starts] ^ (ends - starts).astype(np.uint64))


def shingle_hashes(text: str | None) -> np.ndarray:
    return tokens_of([text])[0]


def tokens_of(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The shingles of some texts one after another, and the number of each text's."""
    words: list[bytes] = []
    ends = np.array([0, *(words.extend(words_of(t)) or len(words) for t in texts)])
    w, n = hashes_of(words), np.diff(ends)
    if len(w) < SHINGLE:
        return np.empty(0, np.uint64), np.zeros(len(n), np.int64)
    out = np.zeros(len(w) - SHINGLE + 1, np.uint64)
    for k in range(SHINGLE):
        out = (out ^ w[k : len(w) - SHINGLE + 1 + k]) * _ODD[k]
        out ^= out >> np.uint64(29)
    return out[np.arange(len(out)) + SHINGLE <= np.repeat(ends[1:], n)[: len(out)]], np.maximum(0, n - SHINGLE + 1)


def spaced(tokens: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The tokens of some texts with ``AROUND`` zeros around each text's, and where each text's begin."""
    begin = np.cumsum(size) - size + AROUND * np.arange(1, len(size) + 1)
    out = np.zeros(len(tokens) + AROUND * (len(size) + 1), tokens.dtype)
    out[np.arange(len(tokens)) + AROUND * (1 + np.repeat(np.arange(len(size)), size))] = tokens
    return out, begin


def short_windows(values: np.ndarray, size: np.ndarray, shortest: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """compact_windows() of many texts' values one after another: their text, their place in it, and rows (l, c, r) with
    the reach to either side as far as it is kept."""
    most = (1 << REACH_BITS) - 1
    if len(values) < shortest:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros((0, 3), np.int64)
    end = np.cumsum(size)
    text = np.repeat(np.arange(len(size)), size)
    at = smallest_of_runs(values, shortest)
    at = at[np.arange(len(at)) + shortest <= end[text[: len(at)]]]
    at = at[np.concatenate([[True], at[1:] != at[:-1]])] if len(at) else at
    own, mine = text[at], values[at]
    low, high = end[own] - size[own], end[own]
    left, right = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    on_l = on_r = np.arange(len(at))
    for d in range(1, most + 1):
        on_l = on_l[at[on_l] - d >= low[on_l]]
        on_l = on_l[values[at[on_l] - d] > mine[on_l]]
        on_r = on_r[at[on_r] + d < high[on_r]]
        on_r = on_r[values[at[on_r] + d] >= mine[on_r]]
        left[on_l] = d
        right[on_r] = d
    c = at - low
    return own, c, np.stack([c - left, c, c + right], axis=1)


def compact_windows(values: np.ndarray, shortest: int) -> np.ndarray:
    """Rows (l, c, r), ends included, of all windows that hold a run of ``shortest`` tokens: the upper part of the
    Cartesian tree, equal values with the leftmost on top.

    The nodes are the places of the smallest values of all runs of ``shortest``, which doubling finds. Only they are
    compared with their near neighbours. The next smaller value beyond them is a node itself, so a stack over the nodes
    gives the rest of their spans; all takes time in proportion to the values.
    """
    n, reach = len(values), shortest - 1
    if n < shortest:
        return np.zeros((0, 3), np.int64)
    at = smallest_of_runs(values, shortest)
    at = at[np.concatenate([[True], at[1:] != at[:-1]])]
    left, right = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    mine, alive_l, alive_r = values[at], np.ones(len(at), bool), np.ones(len(at), bool)
    for d in range(1, reach + 1):
        alive_l &= (at >= d) & (values[np.maximum(at - d, 0)] > mine)
        alive_r &= (at + d < n) & (values[np.minimum(at + d, n - 1)] >= mine)
        left += alive_l
        right += alive_r
    own, places = values[at].tolist(), at.tolist()
    lo, hi = [0] * len(at), [n - 1] * len(at)
    stack: list[int] = []
    for k, v in enumerate(own):
        while stack and own[stack[-1]] > v:
            hi[stack.pop()] = places[k] - 1
        if stack:
            lo[k] = places[stack[-1]] + 1
        stack.append(k)
    lo_, hi_ = np.array(lo), np.array(hi)
    return np.stack([np.where(left < reach, at - left, np.minimum(lo_, at - left)), at, np.where(right < reach, at + right, np.maximum(hi_, at + right))], axis=1)


def smallest_of_runs(values: np.ndarray, length: int) -> np.ndarray:
    """The place of the smallest value of every run of ``length``, the leftmost of equal ones."""
    at, covered = np.arange(len(values)), 1
    while covered < length:
        step = min(covered, length - covered)
        one, two = at[:-step], at[step:]
        at = np.where(values[two] < values[one], two, one)
        covered += step
    return at


def pack(found: np.ndarray, size: int | np.ndarray) -> np.ndarray:
    """A window's place, its reach to either side and the number of tokens behind it, in one integer."""
    most = (1 << REACH_BITS) - 1
    l, c, r = (found[:, i].astype(np.int64) for i in range(3))
    short = lambda x: np.minimum(x, most)
    return (c << 3 * REACH_BITS) | (short(c - l) << 2 * REACH_BITS) | (short(r - c) << REACH_BITS) | short(size - 1 - c)


def unpack(at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(l, c, r) and the number of tokens behind c, all as far as they were kept."""
    most = (1 << REACH_BITS) - 1
    c = at >> 3 * REACH_BITS
    return c - ((at >> 2 * REACH_BITS) & most), c, c + ((at >> REACH_BITS) & most), at & most


def extent(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The part of a row of surroundings that lies within the text."""
    _, c, _, behind = unpack(at)
    return np.maximum(0, AROUND - c), AROUND + 1 + np.minimum(behind, AROUND)


def powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    """The first powers of the hash's base and of its inverse; kept up to a million."""
    global _POWERS
    if len(_POWERS[0]) < size:
        made = tuple(np.cumprod(np.full(max(size, 1 << 12), b)) for b in (_BASE, _INVERSE))
        if size > 1 << 20:
            return made[0][:size], made[1][:size]
        _POWERS = made
    return _POWERS[0][:size], _POWERS[1][:size]


_POWERS = (np.empty(0, np.uint64), np.empty(0, np.uint64))


def rolled(tokens: np.ndarray, c: np.ndarray, *reaches: int) -> list[np.ndarray]:
    """For each reach a hash of the tokens within it of the places ``c``, in order; places beyond the ends count as zero."""
    most = max(reaches)
    wide = mix(np.concatenate([np.zeros(most, np.uint64), tokens, np.zeros(most, np.uint64)]))
    power, inverse = powers(len(wide))
    # sum of token * B^place, brought to place zero by the inverse of B to the start
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(wide * power, dtype=np.uint64)])
    return [mix((total[c + most + r + 1] - total[c + most - r]) * inverse[c + most - r]) for r in reaches]


def key_of(tokens: np.ndarray, c: np.ndarray) -> np.ndarray:
    """The keys that the windows at the places ``c`` have."""
    return rolled(tokens, c, CONTEXT, AROUND)[0]


def windows_of(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """key, sign, doc_id and packed window of the compact windows of every (doc_id, text); places count shingles. The
    sign stands for the surroundings of the window, so that equal windows of a key are told from others."""
    shortest = min_words - SHINGLE + 1
    schema = pa.schema([("key", pa.int64()), ("sign", pa.int64()), ("doc_id", pa.int64()), ("at", pa.int64())])

    def run(batches):
        for batch in batches:
            for part in slices(batch, 1 << 19):
                tokens, size = tokens_of(part.column(1).to_pylist())
                long = size >= shortest
                tokens, size, ids = tokens[np.repeat(long, size)], size[long], part.column(0).to_numpy()[long]
                own, c, found = short_windows(tokens, size, SPAN)
                some = (c >= CONTEXT) & (c + CONTEXT < size[own])
                own, c, found = own[some], c[some], found[some]
                if len(own):
                    wide, begin = spaced(tokens, size)
                    key, sign = rolled(wide, begin[own] + c, CONTEXT, AROUND)
                    arrays = [pa.array(key.view(np.int64)), pa.array(sign.view(np.int64)), pa.array(ids[own]), pa.array(pack(found, size[own]))]
                    yield pa.RecordBatch.from_arrays(arrays, schema=schema)

    return docs.mapInArrow(run, "key long, sign long, doc_id long, at long")


# --- equal surroundings -----------------------------------------------------------------------------------------

SCANNED = pa.schema([("kind", pa.int32()), ("key", pa.int64()), ("sign", pa.int64()), ("a", pa.int64()), ("b", pa.int64()), ("at", pa.int64())])
LINK, SPANNED, EDGE, ONE = range(4)


def chained(group: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs among rows sorted by group and document: each row and the next document's first row of its group, and
    each further row of a document and the last row of the document before."""
    n = len(group)
    new = np.concatenate([[True], (group[1:] != group[:-1]) | (doc[1:] != doc[:-1])])
    first = np.append(np.flatnonzero(new), n)
    run = np.cumsum(new) - 1
    following, own = first[run + 1], first[run]
    i = np.flatnonzero(following < n)
    i = i[group[following[i]] == group[i]]
    m = np.flatnonzero(~new & (own > 0))
    m = m[group[own[m] - 1] == group[m]]
    return np.concatenate([i, own[m] - 1]), np.concatenate([following[i], m])


def _rows(kind: int, a, key=None, sign=None, b=None, at=None) -> pa.RecordBatch:
    columns = [pa.nulls(len(a), pa.int64()) if c is None else pa.array(c) for c in (key, sign, a, b, at)]
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, np.int32)), *columns], schema=SCANNED)


def scanned(windows: DataFrame, tasks: int) -> DataFrame:
    """The windows sorted by ranges and read once: links and places of equal surroundings, the ends of each task's range,
    and one row of each surroundings of a key that has several."""

    def scan(batches):
        held, begun = None, False
        for batch in batches:
            if not batch.num_rows:
                continue
            k, g, d, t = (batch.column(i).to_numpy() for i in range(4))
            fresh_from = 0 if held is None else len(held[0])
            if held is not None:
                k, g, d, t = (np.concatenate(x) for x in zip(held, (k, g, d, t), strict=True))
            group = np.concatenate([[0], np.cumsum((k[1:] != k[:-1]) | (g[1:] != g[:-1]))])
            change = np.flatnonzero((group[1:] != group[:-1]) | (d[1:] != d[:-1])) + 1
            i, j = chained(group, d)
            fresh = j >= fresh_from
            i, j = i[fresh], j[fresh]
            pairs = np.unique(np.stack([d[i], d[j]], axis=1), axis=0) if len(i) else np.zeros((0, 2), np.int64)
            yield _rows(LINK, pairs[:, 0].copy(), b=pairs[:, 1].copy())
            both = np.union1d(i, j)
            yield _rows(SPANNED, d[both], at=t[both])
            if not begun:
                yield _rows(EDGE, d[:1], k[:1], g[:1], at=t[:1])
                begun = True
            # one row of each surroundings whose key has others, or may have others beyond this batch
            first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
            beside = k[first][1:] == k[first][:-1]
            several = np.concatenate([beside, [False]]) | np.concatenate([[False], beside]) | (k[first] == k[0]) | (k[first] == k[-1])
            first = first[several & (first >= fresh_from)] if held is not None else first[several]
            yield _rows(ONE, d[first], k[first], g[first], at=t[first])
            # the rows of the last two documents of a group wait for what follows
            last = int(change[-2]) if len(change) > 1 and group[change[-2]] == group[-1] else int(change[-1]) if len(change) else 0
            held = (k[last:], g[last:], d[last:], t[last:])
        if held is not None:
            k, g, d, t = held
            yield _rows(EDGE, d[-1:], k[-1:], g[-1:], at=t[-1:])

    order = ["key", "sign", "doc_id", "at"]
    dealt = windows.repartitionByRange(tasks, *order).sortWithinPartitions(*order).select(*order)
    return stash(dealt.mapInArrow(scan, "kind int, key long, sign long, a long, b long, at long"), "scanned")


# --- other surroundings of a key --------------------------------------------------------------------------------

#: What is found: a link of two documents, or a place of one (words, end excluded).
FOUND = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("start", pa.int64()), ("end", pa.int64())])
FOUND_DDL = "a long, b long, start long, end long"


class Links:
    """Links and places among some rows; a link that joins nothing new is left out, its places are kept."""

    def __init__(self, doc: np.ndarray, at: np.ndarray):
        self.doc, self.zero = doc, unpack(at)[1] - AROUND
        self.root = list(range(len(doc)))
        self.pairs: list[tuple[int, int]] = []
        self.rows: list[np.ndarray] = []

    def find(self, i: int) -> int:
        root = self.root
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    def labels(self) -> np.ndarray:
        """The root of every row."""
        root = np.array(self.root, np.int64)
        while not np.array_equal(up := root[root], root):
            root = up
        return root

    def join(self, i: int, j: int) -> bool:
        a, b = self.find(i), self.find(j)
        if a != b:
            self.root[max(a, b)] = min(a, b)
            self.pairs.append((i, j))
        return a != b

    def place(self, i, lo, hi) -> None:
        """Tokens from ``lo`` to ``hi`` (excluded) of the surroundings of the rows ``i``."""
        self.rows.append(np.stack([self.doc[i], self.zero[i] + lo, self.zero[i] + hi + SHINGLE - 1], axis=1))

    def table(self) -> pa.RecordBatch:
        at = np.array(self.pairs, np.int64).reshape(-1, 2)
        a, b = self.doc[at[:, 0]], self.doc[at[:, 1]]
        other = a != b
        links = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)[other], axis=0)
        rows = np.unique(np.concatenate([np.zeros((0, 3), np.int64), *self.rows]), axis=0)
        n, m = len(links), len(rows)
        columns = [pa.array(np.concatenate([links[:, 0], rows[:, 0]])), pa.concat_arrays([pa.array(links[:, 1].copy()), pa.nulls(m, pa.int64())]), *(pa.concat_arrays([pa.nulls(n, pa.int64()), pa.array(rows[:, i].copy())]) for i in (1, 2))]
        return pa.RecordBatch.from_arrays(columns, schema=FOUND)


def agreeing(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Tokens that agree without a gap to the left of the middle and from it to the right."""
    same = (x == y) & (x != 0)
    count = lambda part: np.where(part.all(axis=1), part.shape[1], part.argmin(axis=1))
    return count(same[:, AROUND - 1 :: -1]), count(same[:, AROUND:])


def possible(x: np.ndarray, y: np.ndarray, similarity: float, shortest: int) -> np.ndarray:
    """Pairs of rows that may hold similar passages: on either side some run of tokens must have enough that the other
    side has too. Rows with repeated tokens are let through."""
    out = np.zeros(len(x), bool)
    sizes = np.arange(shortest, x.shape[1] + 1)
    need = np.ceil(np.maximum(similarity * sizes, similarity / (1 + similarity) * (sizes + shortest)) - 1e-9).astype(np.int64)
    for at in range(0, len(x), 512):
        a, b = x[at : at + 512], y[at : at + 512]
        same = a[:, :, None] == b[:, None, :]
        enough = np.ones(len(a), bool)
        for hits in (same.any(axis=2) & (a != 0), same.any(axis=1) & (b != 0)):
            behind = np.concatenate([np.zeros((len(a), 1), np.int16), np.cumsum(hits, axis=1, dtype=np.int16)], axis=1)
            some = np.zeros(len(a), bool)
            for size, n in zip(sizes.tolist(), need.tolist(), strict=True):
                some |= (behind[:, size:] - behind[:, :-size]).max(axis=1) >= n
            enough &= some
        out[at : at + 512] = enough | repeating(a) | repeating(b)
    return out


def repeating(x: np.ndarray) -> np.ndarray:
    """Rows in which a token occurs twice."""
    x = np.sort(x, axis=1)
    return ((x[:, 1:] == x[:, :-1]) & (x[:, 1:] != 0)).any(axis=1)


def aligned(x: np.ndarray, y: np.ndarray, similarity: float, shortest: int) -> np.ndarray:
    """Where ``shortest`` tokens begin that are similar place by place (only words replaced), row by row."""
    same = (x == y) & (x != 0)
    behind = np.concatenate([np.zeros((len(x), 1), np.int16), np.cumsum(same, axis=1, dtype=np.int16)], axis=1)
    inside = np.concatenate([np.zeros((len(x), 1), np.int16), np.cumsum((x != 0) & (y != 0), axis=1, dtype=np.int16)], axis=1)
    both = behind[:, shortest:] - behind[:, :-shortest]
    good = (both >= similarity * (2 * shortest - both)) & (inside[:, shortest:] - inside[:, :-shortest] == shortest)
    return good & ~repeating(x)[:, None] & ~repeating(y)[:, None]


def compare(links: Links, at: np.ndarray, x: np.ndarray, i: np.ndarray, j: np.ndarray, similarity: float, shortest: int) -> list[tuple[int, int]]:
    """Join the rows ``i`` and ``j`` of surroundings whose passages around the window are equal or similar; the pairs
    that are. Pairs that hang together anyway are tested only where they are equal."""
    left, right = agreeing(x[i], x[j])
    run = left + right
    equal = np.flatnonzero(run >= shortest)
    for rows in (i[equal], j[equal]):
        links.place(rows, AROUND - left[equal], AROUND + right[equal])
    joined = list(zip(i[equal].tolist(), j[equal].tolist(), strict=True))
    for a, b in joined:
        links.join(a, b)
    some = np.flatnonzero((run >= SPAN + 2 * CONTEXT) & (run < shortest))
    find = links.find
    some = some[[find(a) != find(b) for a, b in zip(i[some].tolist(), j[some].tolist(), strict=True)]] if len(some) else some
    some = some[possible(x[i[some]], x[j[some]], similarity, shortest)]
    good = aligned(x[i[some]], x[j[some]], similarity, shortest)
    edge = np.diff(np.concatenate([np.zeros((len(some), 1), np.int8), good.view(np.int8), np.zeros((len(some), 1), np.int8)], axis=1), axis=1)
    (row, lo), (_, hi) = np.nonzero(edge == 1), np.nonzero(edge == -1)
    for rows in (i[some[row]], j[some[row]]):
        links.place(rows, lo, hi + shortest - 1)
    replaced = some[good.any(axis=1)]
    for a, b in zip(i[replaced].tolist(), j[replaced].tolist(), strict=True):
        if links.join(a, b):
            joined.append((a, b))
    some = some[~good.any(axis=1)]
    low, high = extent(at)
    for a, b in zip(i[some].tolist(), j[some].tolist(), strict=True):
        if find(a) != find(b):
            passages = verify(x[a, low[a] : high[a]], x[b, low[b] : high[b]], similarity, shortest)
            if passages:
                p, q, r, s = np.array(passages).T
                links.place(np.full(len(p), a), low[a] + p, low[a] + q)
                links.place(np.full(len(p), b), low[b] + r, low[b] + s)
                links.join(a, b)
                joined.append((a, b))
    return joined


def compare_small(key: np.ndarray, doc: np.ndarray, at: np.ndarray, x: np.ndarray, similarity: float, shortest: int) -> pa.RecordBatch:
    """All pairs within each of many small groups, which follow one another."""
    links = Links(doc, at)
    for step in range(1, GROUP):
        i = np.flatnonzero(key[:-step] == key[step:]) if len(key) > step else key[:0]
        if not len(i):
            break
        i = i[doc[i] != doc[i + step]]
        compare(links, at, x, i, i + step, similarity, shortest)
    return links.table()


def masked(x: np.ndarray) -> np.ndarray:
    """The surroundings with zero for the tokens that occur once only."""
    values, where, times = np.unique(x, return_inverse=True, return_counts=True)
    return np.where(((times > 1) & (values != 0))[where.reshape(x.shape)], x, 0)


def row_hashes(x: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x), np.uint64)
    for k in range(x.shape[1]):
        out = out * _BASE + mix(x[:, k].astype(np.uint64) + np.uint64(1))
    return out


def compare_large(doc: np.ndarray, at: np.ndarray, x: np.ndarray, similarity: float, shortest: int, z: np.ndarray | None = None) -> pa.RecordBatch:
    """The same for one group of many rows; ``z`` are the masked rows, if they were counted elsewhere.

    Tokens of one row only can't agree, so rows with equal masks are alike: one stands for all of them.
    """
    z = masked(x) if z is None else z
    kept = np.flatnonzero((z != 0).sum(axis=1) >= COMMON)
    doc, at, x, z = doc[kept], at[kept], x[kept], z[kept]
    links, alike, heads = Links(doc, at), set(), []
    low, high = extent(at)
    order, edge = grouped(row_hashes(np.concatenate([z, low[:, None], high[:, None]], axis=1)))
    groups = {}
    for rows in np.split(order, edge):
        if not len(rows):
            continue
        head = int(rows[0])
        heads.append(head)
        groups[head] = rows
        others = rows[doc[rows] != doc[head]]
        span = similar_span(x[head], x[others[0]], int(low[head]), int(high[head]), similarity, shortest) if len(others) else None
        if span is not None:
            alike.add(head)
            links.place(rows, *span)
            for i in rows.tolist():
                links.join(head, i)
    heads = np.array(heads, np.int64)
    # equal intervals: rows with the same tokens at the same places
    r = z[heads]
    gap = np.concatenate([np.zeros((len(r), 1), np.int64), np.cumsum(r == 0, axis=1)], axis=1)
    cover = np.zeros((len(r), WIDTH + 1), np.int64)
    # hashes of all intervals: a sum of token * B^place, brought to place zero
    total = np.concatenate([np.zeros((len(r), 1), np.uint64), np.cumsum(mix(r.astype(np.uint64) + np.uint64(1)) * np.cumprod(np.full(WIDTH, _BASE)), axis=1, dtype=np.uint64)], axis=1)
    inverse = np.cumprod(np.full(WIDTH, _INVERSE))
    met = [np.zeros(0, np.int64)]
    for o in range(WIDTH - shortest + 1):
        whole = np.flatnonzero(gap[:, o + shortest] == gap[:, o])
        if len(whole) < 2:
            continue
        piece = (total[whole, o + shortest] - total[whole, o]) * inverse[o]
        turn = np.argsort(piece, kind="stable")
        equal = np.flatnonzero(piece[turn[1:]] == piece[turn[:-1]])
        a, b = whole[turn[equal]], whole[turn[equal + 1]]
        hit = np.union1d(a, b)
        cover[hit, o] += 1
        cover[hit, o + shortest] -= 1
        met.append(a * len(r) + b)
    pairs, first = np.unique(np.concatenate(met), return_index=True)
    pairs = pairs[np.argsort(first)]  # in the order they were met
    for i, j in zip(heads[pairs // max(1, len(r))].tolist(), heads[pairs % max(1, len(r))].tolist(), strict=True):
        links.join(i, j)
    inside = np.cumsum(cover, axis=1)[:, :-1] > 0
    edge = np.diff(np.pad(inside.view(np.int8), ((0, 0), (1, 1))), axis=1)
    (k, lo), (_, hi) = np.nonzero(edge == 1), np.nonzero(edge == -1)
    if len(k):
        rows = [groups[h] for h in heads[k].tolist()]
        times = [len(x) for x in rows]
        links.place(np.concatenate(rows), np.repeat(lo, times), np.repeat(hi, times))
    for a, b in near_pairs(r, lambda: links.labels()[heads]):
        for i, j in compare(links, at, x, heads[a], heads[b], similarity, shortest):
            # rows with a mask that aren't similar among themselves are all similar to what their head is similar to
            for head, other in ((i, j), (j, i)):
                if head not in alike:
                    for k in groups[head].tolist():
                        links.join(k, other)
    return links.table()


def grouped(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order in which equal values follow each other, and where the second and further groups begin."""
    order = np.argsort(values, kind="stable")
    return order, np.flatnonzero(values[order[1:]] != values[order[:-1]]) + 1


def similar_span(one: np.ndarray, two: np.ndarray, low: int, high: int, similarity: float, shortest: int) -> tuple[int, int] | None:
    """From where to where two rows with equal masks are similar."""
    found = verify(one[low:high], two[low:high], similarity, shortest)
    return (low + min(f[0] for f in found), low + max(f[1] for f in found)) if found else None


def near_pairs(x: np.ndarray, label: Callable[[], np.ndarray], most: int = 1 << 20, piece: int = 1 << 11):
    """Pairs (two index arrays at a time) of masked rows with different labels that share ``COMMON`` tokens.

    With the tokens in one order, the rarest first, two rows that share so many share one of the first of each: all but
    the last ``COMMON - 1``. Only rows that meet by such a token are compared. Pairs are met once, row after row, those that
    share most first; ``label`` is asked again for each piece, so that pairs which hang together by then are left out.
    """
    n = len(x)
    if len(np.unique(label())) < 2:
        return
    values, number, times = np.unique(x, return_inverse=True, return_counts=True)
    rank = np.empty(len(values), np.int64)
    rank[np.lexsort((values, times))] = np.arange(len(values))
    far = len(values)
    ranks = np.sort(np.where(x != 0, rank[number.reshape(x.shape)], far), axis=1)
    ranks[:, 1:][ranks[:, 1:] == ranks[:, :-1]] = far  # repeated in a row
    ranks = np.sort(ranks, axis=1)
    size = (ranks < far).sum(axis=1)
    row, place = np.nonzero(np.arange(x.shape[1])[None, :] < (size - COMMON + 1)[:, None])
    token = ranks[row, place]
    order = np.argsort(token, kind="stable")
    token, row = token[order], row[order]
    bits = np.zeros((n, 1024), bool)
    rows, some = np.nonzero(ranks < far)
    bits[rows, ((ranks[rows, some].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(54)).astype(np.int64)] = True
    lost = size - bits.sum(axis=1)  # tokens that fall on one bit are counted as shared
    words = np.packbits(bits, axis=1).view(np.uint64)
    # each entry of a token meets the rows before it in the token's run
    begin = np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1]])) if len(token) else token
    first = np.repeat(begin, np.diff(np.append(begin, len(token))))
    turn = np.argsort(row, kind="stable")
    met = np.cumsum((np.arange(len(row)) - first)[turn])
    ends = np.append(np.flatnonzero(np.diff(row[turn])), len(turn) - 1) if len(turn) else turn  # the last entry of each row
    at = 0
    while at < len(turn):
        least = met[at - 1] if at else 0
        k = int(np.searchsorted(met[ends], least + most, "right")) - 1
        to = int(ends[max(k, np.searchsorted(ends, at))]) + 1
        i, j, shared = _sharing(row, first, turn[at:to], words, lost, label(), n)
        for lo in range(0, len(i), piece):
            now = label()
            a, b = i[lo : lo + piece], j[lo : lo + piece]
            other = now[a] != now[b]
            if other.any():
                yield a[other], b[other]
        at = to


def _sharing(row: np.ndarray, first: np.ndarray, entries: np.ndarray, words: np.ndarray, lost: np.ndarray, label: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The pairs of some entries and the rows before them that share ``COMMON`` tokens, and how many, most first."""
    times = entries - first[entries]
    i = row[np.repeat(first[entries], times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)]
    j = np.repeat(row[entries], times)
    other = label[i] != label[j]
    pairs = np.unique(i[other] * n + j[other])
    i, j = pairs // n, pairs % n
    shared = np.concatenate([np.zeros(0, np.int64), *(lost[i[at : at + 65_536]] + np.bitwise_count(words[i[at : at + 65_536]] & words[j[at : at + 65_536]]).sum(axis=1) for at in range(0, len(i), 65_536))])
    best = np.argsort(-shared, kind="stable")
    best = best[shared[best] >= COMMON]
    return i[best], j[best], shared[best]


TOKENS = "key long, blocks int, own int, a long, at long, tokens binary"


def surroundings(docs: DataFrame, ones: DataFrame) -> DataFrame:
    """The tokens around the windows of ``ones`` (key, a, at, count), each document read once."""
    blocks = F.ceil(F.col("count") / BLOCK).cast("int")
    asked = ones.select("a", F.struct("key", "at", blocks.alias("blocks"), F.pmod(F.xxhash64("a", "at"), blocks).cast("int").alias("own")).alias("ask")).groupBy("a").agg(F.collect_list("ask").alias("asks"))
    taken = docs.join(asked, F.col("doc_id") == F.col("a")).select("doc_id", "text", "asks")
    schema = pa.schema([("key", pa.int64()), ("blocks", pa.int32()), ("own", pa.int32()), ("a", pa.int64()), ("at", pa.int64()), ("tokens", pa.binary())])

    def cut(batches):
        for batch in batches:
            for part in slices(batch, 2 << 20):
                # a row that shares its id may have another text: the surroundings are only right where the key is
                tokens, size = tokens_of(part.column(1).to_pylist())
                asks = part.column(2)
                own, asked = np.repeat(np.arange(len(size)), asks.value_lengths().to_numpy()), asks.flatten()
                key, blocks, block, at = (asked.field(c).to_numpy() for c in ("key", "blocks", "own", "at"))
                c = unpack(at)[1]
                ok = np.flatnonzero(c + CONTEXT < size[own])
                wide, begin = spaced(tokens, size)
                place = begin[own[ok]] + c[ok]
                right = rolled(wide, place, CONTEXT, AROUND)[0].view(np.int64) == key[ok]
                ok, place = ok[right], place[right]
                wide = np.where(wide == 0, 0, short_tokens(wide)).astype("<u4")
                x = wide[place[:, None] + np.arange(-AROUND, AROUND + 1)[None, :]]
                columns = [pa.array(key[ok]), pa.array(blocks[ok]), pa.array(block[ok]), part.column(0).take(pa.array(own[ok])), pa.array(at[ok]), as_binary(x)]
                yield pa.RecordBatch.from_arrays(columns, schema=schema)

    return taken.mapInArrow(cut, TOKENS)


def short_tokens(tokens: np.ndarray) -> np.ndarray:
    """32 bits of each token; zero is kept for places outside the text."""
    return np.maximum(tokens >> np.uint64(32), np.uint64(1)).astype("<u4")


def as_matrix(tokens: pa.Array) -> np.ndarray:
    """The rows of a binary column without nulls."""
    offsets, raw = tokens.buffers()[1:]
    if not len(tokens):
        return np.zeros((0, WIDTH), "<u4")
    first = int(np.frombuffer(offsets, np.int32)[tokens.offset])
    return np.frombuffer(raw, np.uint8)[first : first + 4 * WIDTH * len(tokens)].view("<u4").reshape(-1, WIDTH)


def as_binary(x: np.ndarray) -> pa.Array:
    """The rows of a matrix as a binary column."""
    ends = np.arange(len(x) + 1, dtype=np.int64) * 4 * WIDTH
    return pa.Array.from_buffers(pa.binary(), len(x), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(x, "<u4"))])


def compared(rows: DataFrame, tasks: int, similarity: float, shortest: int) -> DataFrame:
    """Links and places among the rows of each key that fits one task."""

    def run(batches):
        held = None
        for batch in _then_none(batches):
            if batch is not None:
                columns = [*(batch.column(i).to_numpy() for i in range(3)), as_matrix(batch.column(3))]
                held = columns if held is None else [np.concatenate(x) for x in zip(held, columns, strict=True)]
            if held is None or not len(held[0]):
                continue
            k = held[0]
            ready = len(k) if batch is None else int(np.searchsorted(k, k[-1]))
            if not ready:
                continue
            now, held = [x[:ready] for x in held], [x[ready:] for x in held]
            k = now[0]
            starts = np.append(np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])), ready)
            size = np.repeat(np.diff(starts), np.diff(starts))
            small = size <= GROUP
            yield compare_small(*(x[small] for x in now), similarity, shortest)
            for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                if b - a > GROUP:
                    yield compare_large(*(x[a:b] for x in now[1:]), similarity, shortest)

    together = rows.select("key", "a", "at", "tokens").repartition(tasks, "key").sortWithinPartitions("key")
    return together.mapInArrow(run, FOUND_DDL)


def _then_none(batches):
    yield from batches
    yield None


def compared_in_blocks(rows: DataFrame, similarity: float, shortest: int) -> DataFrame:
    """The same for keys of more than ``BLOCK`` surroundings. Their tokens are counted by all tasks together; rows with
    too few that others have go. Of rows with equal masks one stands for all: it is compared with the others of its key in
    blocks dealt by pairs, the rest follow it."""

    def tokens_of(batches):
        for batch in batches:
            x = as_matrix(batch.column("tokens"))
            own = np.concatenate([np.ones((len(x), 1), bool), np.diff(np.sort(x, axis=1), axis=1) != 0], axis=1)
            row, _ = np.nonzero(own)
            yield pa.RecordBatch.from_arrays([batch.column("key").take(pa.array(row)), pa.array(np.sort(x, axis=1)[own].astype(np.int64))], names=["key", "token"])

    many = stash(rows, "many")
    # written first, so that both sides of the join below are plain shuffles, whose hot (key, token) Spark splits
    shared = stash(many.select("key", "tokens").mapInArrow(tokens_of, "key long, token long").groupBy("key", "token").count().where("count > 1 and token <> 0").select("key", "token"), "shared")

    def places_of(batches):
        for batch in batches:
            x = as_matrix(batch.column("tokens"))
            row, place = np.nonzero(x)
            take = pa.array(row)
            yield pa.RecordBatch.from_arrays([*(batch.column(c).take(take) for c in ("key", "a", "at")), pa.array(place.astype(np.int32)), pa.array(x[row, place].astype(np.int64))], names=["key", "a", "at", "place", "token"])

    placed = many.select("key", "a", "at", "tokens").mapInArrow(places_of, "key long, a long, at long, place int, token long")
    known = placed.join(shared, ["key", "token"]).groupBy("key", "a", "at").agg(F.collect_list(F.struct("place", "token")).alias("shared")).where(F.size("shared") >= COMMON)

    def mask(batches):
        for batch in batches:
            z = np.zeros((batch.num_rows, WIDTH), "<u4")
            some = batch.column("shared")
            row, pairs = np.repeat(np.arange(len(z)), some.value_lengths().to_numpy()), some.flatten()
            z[row, pairs.field("place").to_numpy()] = pairs.field("token").to_numpy()
            low, high = extent(batch.column("at").to_numpy())
            sign = row_hashes(np.concatenate([z, low[:, None], high[:, None]], axis=1)).view(np.int64)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("key", "a", "at")), pa.array(sign), as_binary(z)], names=["key", "a", "at", "mask", "tokens"])

    marked = stash(known.mapInArrow(mask, "key long, a long, at long, mask long, tokens binary"), "marked")
    classes = marked.groupBy("key", "mask").agg(F.min(F.struct("a", "at", "tokens")).alias("one"), F.max("a").alias("last"))

    def judge(batches):
        """Whether rows with this mask are similar among themselves, and where."""
        for batch in batches:
            at, z = batch.column("at").to_numpy(), as_matrix(batch.column("tokens"))
            low, high = extent(at)
            several = batch.column("last").to_numpy() != batch.column("a").to_numpy()
            one = distinct_gaps(z)
            two = np.where(z == 0, one + np.uint64(1 << 40), one)
            spans = [similar_span(one[k], two[k], int(low[k]), int(high[k]), similarity, shortest) if several[k] else None for k in range(len(z))]
            lo, hi = (pa.array([None if s is None else s[i] for s in spans], pa.int32()) for i in (0, 1))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("key", "mask", "a", "last", "at", "tokens")), lo, hi], names=["key", "mask", "a", "last", "at", "tokens", "lo", "hi"])

    heads = stash(classes.select("key", "mask", "one.a", "last", "one.at", "one.tokens").mapInArrow(judge, "key long, mask long, a long, last long, at long, tokens binary, lo int, hi int"), "heads")
    sizes = heads.groupBy("key").count().where("count > 1")
    blocks = F.ceil(F.col("count") / BLOCK).cast("int")
    dealt = heads.join(sizes, "key").select("key", "a", "at", "tokens", blocks.alias("blocks"), F.pmod(F.xxhash64("a", "at"), blocks).cast("int").alias("own"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("key", F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"), "a", "at", "tokens")

    def search(group):
        z = as_matrix(group.column("tokens").combine_chunks())
        return pa.Table.from_batches([compare_large(group.column("a").to_numpy(), group.column("at").to_numpy(), distinct_gaps(z), similarity, shortest, z=z)])

    found = stash(dealt.groupBy("key", "low", "high").applyInArrow(search, FOUND_DDL), "between")
    members = marked.select("key", "mask", "a", "at").join(heads.select("key", "mask", F.col("a").alias("head"), "last", "lo", "hi").where("head < last"), ["key", "mask"])
    zero = F.shiftright("at", 3 * REACH_BITS) - AROUND
    alike = members.where("lo is not null")
    followed = alike.where("a <> head").select(F.col("head").alias("a"), F.col("a").alias("b"), F.lit(None).cast("long").alias("start"), F.lit(None).cast("long").alias("end"))
    places = alike.select("a", F.lit(None).cast("long").alias("b"), (zero + F.col("lo")).alias("start"), (zero + F.col("hi") + SHINGLE - 1).alias("end"))
    # rows that aren't similar among themselves are all similar to whatever their head is similar to
    partners = found.where("b is not null").select("a", "b").unionByName(found.where("b is not null").select(F.col("b").alias("a"), F.col("a").alias("b")))
    loose = members.where("lo is null and a <> head").select(F.col("a").alias("own"), "head").distinct().join(partners.withColumnRenamed("a", "head"), "head").where("own <> b")
    loose = loose.select(F.least("own", "b").alias("a"), F.greatest("own", "b").alias("b"), F.lit(None).cast("long").alias("start"), F.lit(None).cast("long").alias("end"))
    return found.unionByName(followed).unionByName(places).unionByName(loose)


def distinct_gaps(z: np.ndarray) -> np.ndarray:
    """Masked rows with a different value for every masked place, so that these agree with none."""
    fill = (np.arange(z.size, dtype=np.uint64).reshape(z.shape) | np.uint64(1 << 32)).astype(np.uint64)
    return np.where(z == 0, fill, z.astype(np.uint64))


def matched(left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the left shingles that the right side has, and where: of several places the one that goes on from the
    shingle before, or else the nearest to its alignment."""
    order = np.argsort(right, kind="stable")
    lo, hi = np.searchsorted(right[order], left), np.searchsorted(right[order], left, "right")
    hits = np.flatnonzero(hi > lo)
    lo, hi = lo[hits], hi[hits]
    at = order[lo] if len(hits) else lo
    several = hi - lo > 1
    if several.any():
        shifts = (at - hits)[~several] if (~several).any() else at - hits
        shift = int(np.bincount(shifts + len(left)).argmax()) - len(left)
        along = hits + shift
        inside = (along >= 0) & (along < len(right))
        good = np.zeros(len(hits), bool)
        good[inside] = right[along[inside]] == left[hits[inside]]
        at = np.where(several & good, along, at)
        for k in np.flatnonzero(several & ~good):
            places = order[lo[k] : hi[k]]
            want = hits[k] + (at[k - 1] - hits[k - 1] if k else shift)
            at[k] = places[np.abs(places - want).argmin()]
    return hits, at


class Ranges:
    """The distinct tokens of any range of two sides, as bits of an integer; ranges are put together from two of a length
    that is a power of two."""

    def __init__(self, left: np.ndarray, right: np.ndarray):
        self.both = left, right
        self.sides: list[list[list[int]]] = []

    def _number(self) -> None:
        tokens = [*self.both[0].tolist(), *self.both[1].tolist()]
        bit = {token: 1 << k for k, token in enumerate(dict.fromkeys(tokens))}
        bits, size = [bit[token] for token in tokens], len(self.both[0])
        self.sides = [[bits[:size]], [bits[size:]]]

    def tokens(self, side: int, lo: int, hi: int) -> int:
        if not self.sides:
            self._number()
        k, levels = (hi - lo).bit_length() - 1, self.sides[side]
        while len(levels) <= k:
            levels.append([a | b for a, b in zip(levels[-1], levels[-1][1 << len(levels) - 1 :], strict=False)])
        return levels[k][lo] | levels[k][hi - (1 << k)]

    def similar(self, x: tuple[int, int], y: tuple[int, int], similarity: float) -> bool:
        a, b = self.tokens(0, *x), self.tokens(1, *y)
        return (a & b).bit_count() >= similarity * (a | b).bit_count()


def has_repeats(tokens: np.ndarray) -> bool:
    return len(set(tokens.tolist())) < len(tokens)


def widened(lo: int, hi: int, size: int, shortest: int) -> set[tuple[int, int]]:
    """The range, or where it is too short those of the shortest length that hold it at either end."""
    if hi - lo >= shortest:
        return {(lo, hi)}
    return {(x, x + shortest) for x in (max(0, min(lo, size - shortest)), max(0, hi - shortest)) if x + shortest <= size}


def verify(left: np.ndarray, right: np.ndarray, similarity: float, shortest: int) -> list[tuple[int, int, int, int]]:
    """The passages of two slices of shingles that are similar and long enough.

    Equal runs are the pieces; a passage goes from the beginning of one to the end of another, on the right over all of
    its runs there. From each beginning the furthest end is taken for which the two ranges are similar. Runs whose
    alignment is off by more than a quarter of the passage are left out first, and only where that finds nothing kept.
    """
    if len(left) >= shortest and np.array_equal(left, right):
        return [(0, len(left), 0, len(right))]
    hits, at = matched(left, right)
    if len(hits) < similarity * shortest:
        return []
    cut = np.flatnonzero((np.diff(hits) != 1) | (np.diff(at) != 1)) + 1
    begin, end = np.concatenate([[0], cut]), np.concatenate([cut, [len(hits)]])
    la, ra, size = hits[begin].tolist(), at[begin].tolist(), (end - begin).tolist()
    n, out, ranges = len(la), [], Ranges(left, right)
    repeats = has_repeats(left) or has_repeats(right)
    least, left_over = 2 * similarity * shortest / (1 + similarity), len(hits)
    behind = [left_over := left_over - x for x in [0, *size]]  # hits from a run on
    for strict in (True, False):
        s, skipped = 0, False
        while s < n and (behind[s] >= least or s == 0):
            tries, common, k, m = [], 0, len(right), 0
            for e in range(s, n):
                reach = la[e] + size[e] - la[s]
                if strict and abs(ra[e] - la[e] - ra[s] + la[s]) > reach // 4 + SHINGLE:
                    skipped = True
                    continue
                common, k, m = common + size[e], min(k, ra[e]), max(m, ra[e] + size[e])
                if common >= similarity * (max(reach, shortest) + max(m - k, shortest) - common):
                    tries.append((e, k, m))
            # with repeated shingles the distinct ones decide, and runs left out may lie within the rest: the widest range is
            # tried for as well
            if s == 0 and (repeats or skipped) and (not tries or tries[-1][0] < n - 1):
                tries.append((n - 1, k, m))
            found = next(((*x, *y, e) for e, k, m in reversed(tries) for x in sorted(widened(la[s], la[e] + size[e], len(left), shortest)) for y in sorted(widened(k, m, len(right), shortest)) if ranges.similar(x, y, similarity)), None)
            if found:
                out.append(found[:4])
                s = bisect.bisect_left(la, la[found[4]] + size[found[4]])
            else:
                s += 1
        if out or not skipped:
            break
    return out


def found_passages(docs: DataFrame, min_words: int, similarity: float) -> DataFrame:
    """Links (a, b) and places (a, start, end; b is null) of all documents."""
    shortest = min_words - SHINGLE + 1
    tasks = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    seen = scanned(stash(windows_of(docs, min_words), "windows"), tasks)
    none = F.lit(None).cast("long")
    start, end = F.greatest(F.lit(0), F.shiftright("at", 3 * REACH_BITS) - AROUND), F.shiftright("at", 3 * REACH_BITS) + F.least(F.lit(AROUND), F.col("at").bitwiseAND((1 << REACH_BITS) - 1)) + SHINGLE
    # groups that go on from one task to the next
    beside = Window.partitionBy("key", "sign").orderBy("a", "at")
    met = seen.where(F.col("kind") == EDGE).select("a", "at", F.lead("a").over(beside).alias("b"), F.lag("a").over(beside).alias("c"))
    links = seen.where(F.col("kind") == LINK).select("a", "b").unionByName(met.where("b <> a").select("a", "b"))
    places = seen.where(F.col("kind") == SPANNED).select("a", "at").unionByName(met.where("b <> a or c <> a").select("a", "at"))
    ones = seen.where(F.col("kind") == ONE).select("key", "a", "at")
    sizes = ones.groupBy("key").agg(F.count("*").alias("count"), F.min("a").alias("least"), F.max("a").alias("most")).where("least < most").select("key", "count")
    rows = stash(surroundings(docs, ones.join(sizes, "key")), "surroundings")
    found = compared(rows.where("blocks = 1"), tasks, similarity, shortest)
    many = rows.where("blocks > 1")
    if not many.isEmpty():
        found = found.unionByName(compared_in_blocks(many.select("key", "a", "at", "tokens"), similarity, shortest))
    equal = links.distinct().select("a", "b", none.alias("start"), none.alias("end")).unionByName(places.select("a", none.alias("b"), start.cast("long").alias("start"), end.cast("long").alias("end")))
    return stash(equal.unionByName(found), "found")


#: Links that a task contracts at once.
CONTRACTED = 1 << 18


def roots_of(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ends of some links and the smallest end that each hangs together with."""
    ends, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j = at[: len(a)], at[len(a) :]
    root = np.arange(len(ends))
    while (apart := root[i] != root[j]).any():
        i, j = i[apart], j[apart]
        np.minimum.at(root, np.maximum(root[i], root[j]), np.minimum(root[i], root[j]))
        while not np.array_equal(up := root[root], root):
            root = up
    return ends, ends[root]


def classes_of(edges: DataFrame) -> DataFrame:
    """(v, root) as components() has them. What hangs together within a task's links is contracted first. Links
    are dealt by ranges of their smaller end, so a chain of many documents in order becomes a star for each task, and few
    rounds are left where the chain itself would take one for each halving."""
    spark = edges.sparkSession
    tasks = min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(spark.sparkContext.defaultParallelism, -(-edges.count() // CONTRACTED)))

    def contract(batches):
        waiting, rows = [], 0
        for batch in _then_none(batches):
            if batch is not None:
                waiting.append(batch)
                rows += batch.num_rows
            if rows and (batch is None or rows >= CONTRACTED):
                v, root = roots_of(*(np.concatenate([x.column(c).to_numpy() for x in waiting]) for c in (0, 1)))
                other = v != root
                yield pa.RecordBatch.from_arrays([pa.array(v[other]), pa.array(root[other])], names=["a", "b"])
                waiting, rows = [], 0

    return components(edges.select("a", "b").repartitionByRange(tasks, "a").coalesce(tasks).mapInArrow(contract, "a long, b long"), tasks=tasks)


def passage_links(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b), a < b: links that make all documents hang together which share a passage, directly or by others."""
    found = found_passages(texts(docs, id_col, text_col).where("doc_id is not null"), min_words, similarity)
    return found.where("b is not null").select("a", "b").distinct()


def repeated_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """Documents with passages that another document repeats: doc_id, class_id, n_links, n_passages, n_repeated_words,
    spans.

    ``class_id`` is the smallest id of all documents that hang together by shared passages. ``n_links`` counts the links
    of passage_links(). ``spans`` are the merged word ranges (ends excluded) of the passages that were met; where a
    passage is only similar, those of the documents it was compared with.
    """
    found = found_passages(texts(docs, id_col, text_col).where("doc_id is not null"), min_words, similarity)
    edges = stash(found.where("b is not null").select("a", "b").distinct(), "passage-links")
    roots = classes_of(edges).select(F.col("v").alias("doc_id"), F.col("root").alias("class_id"))
    ends = edges.select(F.col("a").alias("doc_id")).unionByName(edges.select(F.col("b").alias("doc_id"))).groupBy("doc_id").agg(F.count("*").alias("n_links"))
    # a place is one of a text's shingles, so a document's places are bounded by its length
    where = found.where("b is null").groupBy(F.col("a").alias("doc_id")).agg(F.collect_set(F.struct("start", "end")).alias("places"))
    gathered = ends.join(where, "doc_id", "left").join(roots, "doc_id", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), "n_links", "places")
    schema = pa.schema([("doc_id", pa.int64()), ("class_id", pa.int64()), ("n_links", pa.int64()), ("n_passages", pa.int64()), ("n_repeated_words", pa.int64()), ("spans", pa.string())])

    def tidy(batches):
        for batch in batches:
            merged = [merge([(x["start"], x["end"]) for x in row or ()]) for row in batch.column(3).to_pylist()]
            arrays = [*batch.columns[:3], pa.array(map(len, merged), pa.int64()), pa.array([sum(b - a for a, b in m) for m in merged], pa.int64()), pa.array([",".join(f"{a}:{b}" for a, b in m) for m in merged], pa.string())]
            yield pa.RecordBatch.from_arrays(arrays, schema=schema)

    return gathered.mapInArrow(tidy, "doc_id long, class_id long, n_links long, n_passages long, n_repeated_words long, spans string")


def passage_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document: doc_id, class_id, and what repeated_passages() gives for those with a shared passage;
    the others are classes of their own."""
    ids = texts(docs, id_col, text_col).select("doc_id").where("doc_id is not null").distinct()
    found = repeated_passages(docs, id_col, text_col)
    none = {"n_links": F.lit(0), "n_passages": F.lit(0), "n_repeated_words": F.lit(0), "spans": F.lit("")}
    return ids.join(found, "doc_id", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), *[F.coalesce(c, v).alias(c) for c, v in none.items()])
