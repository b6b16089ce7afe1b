"""Byte-level BPE as a lazily determinised finite-state transducer, and a streaming decoder.

The encoding of a prefix is fixed, only its tail can still change with the bytes to come. A state of the transducer is
the last token that is certain and the bytes after it; reading a byte gives the tokens that have become certain and the
next state. A place is certain once every token that may still grow, and the next one, begin at or after it and are
reached through it, so the lookahead never exceeds the longest token. States and transitions are made when first
needed. A token may follow another exactly if merging the bytes of the two gives those two again.

Decoding goes through an automaton over UTF-8 bytes whose state is carried from chunk to chunk of ids.

Nulls and empty texts have no tokens. Repeated rows are encoded each. Of merges of equal rank the leftmost goes first. An
empty table gives an empty result. Very long texts are split into matches of the pattern one after another. Other columns
are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterable, Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame

from .chunks import HASHED, WordTable, gather, word_places
from .common import held, map_docs, texts

#: Fixed pattern for which chunks are known to be independent, and white space that doesn't part chunks.
CHUNKED = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
WIDE_SPACE = regex.compile("[\x85\xa0\u1680\u180e\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]").search
CONTROL = "\x1c\x1d\x1e\x1f"
SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (x.split() for x in f if x.strip())}


def merge_bytes(piece: bytes, ranks: dict[bytes, int], parts_left: int = 1) -> list[bytes]:
    """Plain merging: again and again the leftmost pair of the lowest rank, down to ``parts_left`` parts."""
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > parts_left:
        best, at = min(((ranks.get(a + b, 1 << 30), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False))), default=(1 << 30, 0))
        if best == 1 << 30:
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return parts


class State:
    """Bytes after the last certain token ``prev``, and the last token of each prefix of them (None: out of use)."""

    __slots__ = ("end", "lasts", "pending", "prev", "step")

    def __init__(self, prev: bytes | None, pending: bytes, lasts: tuple):
        self.prev, self.pending, self.lasts = prev, pending, lasts
        self.step: dict[int, tuple[tuple[bytes, ...], State]] = {}
        self.end: tuple[bytes, ...] | None = None


class Transducer:
    """Encoder of pieces by ``ranks``; at most ``max_states`` states and ``max_pieces`` whole pieces are remembered."""

    def __init__(self, ranks: dict[bytes, int], max_states: int = 40_000, max_pieces: int = 150_000):
        self.ranks, self.max_states, self.max_pieces = ranks, max_states, max_pieces
        self.prefixes = {t[:i] for t in ranks for i in range(1, len(t))}
        self.pairs: dict[tuple[bytes, bytes], bool] = {}
        self.alone: dict[bytes, bool] = {}
        self.halves: dict[bytes, tuple[bytes, bytes] | None] = {}
        self.longest = max(map(len, ranks), default=1)
        self.states: dict[tuple, State] = {}
        self.pieces: dict[str, bytes] = {}
        self.pack = {t: struct.pack("<I", i) for t, i in ranks.items()}

    def _follows(self, left: bytes | None, right: bytes) -> bool:
        if left is None:
            if (ok := self.alone.get(right)) is None:
                ok = self.alone[right] = merge_bytes(right, self.ranks) == [right]
            return ok
        if (ok := self.pairs.get((left, right))) is None:
            if len(self.pairs) > 400_000:
                self.pairs.clear()
            ok = self.pairs[left, right] = self._apart(left, right)
        return ok

    def _halves(self, token: bytes) -> tuple[bytes, bytes] | None:
        """The two tokens whose merge makes this one; none for a single byte."""
        if token not in self.halves:
            parts = [token[i : i + 1] for i in range(len(token))]
            self.halves[token] = tuple(merge_bytes(token, self.ranks, 2)) if len(parts) > 1 else None
        return self.halves[token]

    def _apart(self, a: bytes, b: bytes) -> bool:
        """Whether merging the bytes of two tokens keeps the border between them.

        The two are taken apart again, the later merge first. The border falls if at some time the tokens that touch
        it could merge with a rank below the merge just undone.
        """
        ranks, below = self.ranks, 1 << 30
        while True:
            if ranks.get(a + b, 1 << 30) < below:
                return False
            ha, hb = self._halves(a), self._halves(b)
            if ha is None and hb is None:
                return True
            if hb is None or (ha is not None and ranks[a] > ranks[b]):
                below, a = ranks[a], ha[1]
            else:
                # at equal ranks the leftmost pair goes first, so the border also loses against its own rank
                below, b = ranks[b] + 1, hb[0]

    def _state(self, prev: bytes | None, pending: bytes, lasts: tuple) -> State:
        if (s := self.states.get((prev, pending))) is None:
            s = self.states[prev, pending] = State(prev, pending, lasts)
        return s

    def advance(self, state: State, byte: int) -> tuple[tuple[bytes, ...], State]:
        """What becomes certain when ``byte`` is read, and the state after it."""
        text, lasts = state.pending + bytes((byte,)), [*state.lasts, None]
        n, ranks, prefixes, left = len(text), self.ranks, self.prefixes, state.prev
        live = {n}
        for p in range(n):
            # a place without a last token can't be a token's start
            if p:
                left = lasts[p - 1]
                if left is None:
                    continue
            token = text[p:]
            if lasts[-1] is None and token in ranks and self._follows(left, token):
                lasts[-1] = token
            if token in prefixes:
                live.add(p)
        # the ways back from the live places form a tree; its first common place is certain
        used = set(live)
        while len(live) > 1:
            far = max(live)
            live.discard(far)
            far -= len(lasts[far - 1])
            live.add(far)
            used.add(far)
        cut = live.pop()
        out, at = [], cut
        while at:
            out.append(lasts[at - 1])
            at -= len(lasts[at - 1])
        kept = tuple([lasts[i] if i + 1 in used else None for i in range(cut, n)])
        made = tuple(reversed(out)), self._state(lasts[cut - 1] if cut else state.prev, text[cut:], kept)
        state.step[byte] = made
        return made

    def finish(self, state: State) -> tuple[bytes, ...]:
        """Tokens of the bytes still pending, when the input ends."""
        if state.end is None:
            out, at = [], len(state.pending)
            while at:
                out.append(state.lasts[at - 1])
                at -= len(state.lasts[at - 1])
            state.end = tuple(reversed(out))
        return state.end

    def _simulate(self, prev: bytes | None, rest: bytes) -> list[bytes]:
        """Tokens after ``prev`` without making states: the last token of each prefix, then the way back."""
        ranks, longest, follows, lasts = self.ranks, self.longest, self._follows, [prev]
        for end in range(1, len(rest) + 1):
            for p in range(max(0, end - longest), end):
                token = rest[p:end]
                if token in ranks and (not p or lasts[p] is not None) and follows(lasts[p], token):
                    lasts.append(token)
                    break
            else:
                lasts.append(None)  # the last token of this prefix begins before the certain place; none begins here
        out, at = [], len(rest)
        while at:
            out.append(lasts[at])
            at -= len(lasts[at])
        out.reverse()
        return out

    def tokens(self, piece: bytes) -> list[bytes]:
        """Tokens of a piece. Once all states that may be kept are made, a missing transition is not added; the rest of
        the piece is then simulated, so memory stays bounded and frequent states stay."""
        if piece in self.ranks:
            return [piece]
        state, out = self._state(None, b"", ()), []
        for i, byte in enumerate(piece):
            made = state.step.get(byte)
            if made is None:
                if len(self.states) >= self.max_states:
                    return out + self._simulate(state.prev, state.pending + piece[i:])
                made = self.advance(state, byte)
            if made[0]:
                out += made[0]
            state = made[1]
        out += self.finish(state)
        return out

    def piece_ids(self, piece: str) -> bytes:
        """Ids of one match of the pattern, as little-endian unsigned 32-bit integers."""
        ids = self.pieces.get(piece)
        if ids is None:
            pack = self.pack
            ids = b"".join([pack[t] for t in self.tokens(piece.encode())])
            if len(piece) < 64:
                if len(self.pieces) >= self.max_pieces:
                    self.pieces.clear()
                self.pieces[piece] = ids
        return ids


class Codec:
    """Text to ids and back by a rank file and a splitting pattern.

    With the usual pattern no match crosses from a character that isn't white space to one that is, so the matches in
    white space and the word behind it are the same in any text. Such chunks are encoded once and looked up. Chunks with
    white space beyond ASCII could run on into the next one; texts that have any are split as a whole.
    """

    def __init__(self, ranks_path: str, pattern: str, most: int = 1_000_000):
        self.ranks = read_ranks(ranks_path)
        self.split = regex.compile(pattern).findall
        self.fst = Transducer(self.ranks)
        self.table = {i: t for t, i in self.ranks.items()}
        self.whole = whole_tokens(self.table)
        self.known = WordTable(np.dtype("<u4"), most)
        self.in_chunks = pattern == CHUNKED

    def encode(self, text: str) -> bytes:
        """Ids of one text, match by match."""
        ids = self.fst.piece_ids
        return b"".join([ids(piece) for piece in self.split(text)])

    def _learn(self, chunks: list[bytes]) -> list[bytes]:
        encode = self.encode
        return [encode(c.decode()) for c in chunks]

    def encode_all(self, whole: list, block: int = 2 << 20) -> list[bytes]:
        """Ids of each text; texts are taken together up to about ``block`` bytes."""
        out: list = [None] * len(whole)
        some: list[tuple[int, bytes]] = []
        size = 0
        for k, text in enumerate(whole):
            text = text or ""
            if not self.in_chunks or (not text.isascii() and WIDE_SPACE(text)) or any(x in text for x in CONTROL):
                out[k] = self.encode(text)
                continue
            raw = text.encode()
            some.append((k, raw))
            size += len(raw)
            if size > block:
                self._block(some, out)
                some, size = [], 0
        self._block(some, out)
        return out

    def _block(self, some: list[tuple[int, bytes]], out: list) -> None:
        if not some:
            return
        line = b" " + b" ".join([t for _, t in some]) + b" " * (HASHED + 8)
        raw = np.frombuffer(line, np.uint8)
        sizes = np.array([len(t) for _, t in some], np.int64)
        last = np.cumsum(sizes + 1)  # ends of the texts
        first = last - sizes
        # a chunk reaches from the end of the one before (or the text's start) to the end of a word (or the text's end)
        ends = np.union1d(word_places(raw)[1], last[sizes > 0])
        ends = ends[ends <= last[-1]]
        text = np.searchsorted(last, ends)
        starts = np.maximum(np.concatenate([[0], ends[:-1]]), first[text])
        ids, counts = gather(self.known, line, raw, starts, ends, self._learn)
        behind = np.concatenate([[0], np.cumsum(counts)])
        a, b = behind[np.searchsorted(text, np.arange(len(some)))], behind[np.searchsorted(text, np.arange(len(some)), "right")]
        for (k, _), i, j in zip(some, a.tolist(), b.tolist(), strict=True):
            out[k] = ids[i:j].tobytes()

    def decode(self, ids: bytes) -> bytes:
        """Bytes of packed ids, read through the automaton in chunks as a stream would."""
        decoder = StreamDecoder(self.table, self.whole)
        numbers = np.frombuffer(ids, "<u4")
        return b"".join([decoder.feed(numbers[k : k + 65_536]) for k in range(0, len(numbers), 65_536)] + [decoder.finish()])

    def decode_stream(self, chunks: Iterable[Iterable[int]]) -> Iterator[str]:
        """Text of chunks of ids as they come; a character is given out with its last byte."""
        decoder = StreamDecoder(self.table, self.whole)
        for chunk in chunks:
            yield decoder.feed(np.fromiter(chunk, np.int64)).decode()
        yield decoder.finish().decode()


def utf8_table() -> tuple[list[bytes], int]:
    """Transitions of an automaton over UTF-8 bytes as 256 next states for each state. State 0 lies between characters,
    1, 2 and 3 wait for as many trailing bytes, the others for the first trailing byte where its range is narrower; the
    last state is the error."""
    error = 8
    table = [[error] * 256 for _ in range(8)]
    trailing = range(0x80, 0xC0)
    for byte in range(0x80):
        table[0][byte] = 0
    for first, state in ((range(0xC2, 0xE0), 1), (range(0xE1, 0xF0), 2), (range(0xF1, 0xF4), 3)):
        for byte in first:
            table[0][byte] = state
    for state in (1, 2, 3):
        for byte in trailing:
            table[state][byte] = state - 1
    # first byte, range of the second, state after it: no overlong forms, no surrogates, nothing beyond the last code point
    for state, (first, second, after) in enumerate(((0xE0, range(0xA0, 0xC0), 1), (0xED, range(0x80, 0xA0), 1), (0xF0, range(0x90, 0xC0), 2), (0xF4, range(0x80, 0x90), 2)), 4):
        table[0][first] = state
        for byte in second:
            table[state][byte] = after
    return [bytes(row) for row in table], error


UTF8, UTF8_ERROR = utf8_table()


def whole_tokens(table: dict[int, bytes]) -> np.ndarray:
    """For each id whether its bytes lead the automaton from between two characters to between two characters."""
    out = np.zeros(max(table, default=0) + 1, bool)
    for i, token in table.items():
        state = 0
        for byte in token:
            state = UTF8[state][byte]
            if state == UTF8_ERROR:
                break
        out[i] = state == 0
    return out


class StreamDecoder:
    """Ids to bytes that end between characters, as they come. The state of the automaton, and the bytes of the character
    it is in, go from chunk to chunk. Bytes that can't be UTF-8 become U+FFFD.

    Between characters, runs of tokens that are whole (``whole`` by id) pass at once; the others go byte by byte until
    the automaton is between characters again.
    """

    REPLACEMENT = "\ufffd".encode()

    def __init__(self, table: dict[int, bytes], whole: np.ndarray):
        self.table, self.whole, self.state, self.begun = table, whole, 0, b""

    def feed(self, ids: np.ndarray) -> bytes:
        get, out, at = self.table.__getitem__, [], 0
        numbers = ids.tolist()
        for stop in [*np.flatnonzero(~self.whole[ids]).tolist(), len(numbers)]:
            while self.state and at < min(stop, len(numbers)):
                out.append(self._step(get(numbers[at])))
                at += 1
            if at < stop:
                out += map(get, numbers[at:stop])
                at = stop
            if at == stop and at < len(numbers):
                out.append(self._step(get(numbers[at])))
                at += 1
        return b"".join(out)

    def _step(self, token: bytes) -> bytes:
        """Byte by byte, in and between characters."""
        out = bytearray()
        for byte in token:
            after = UTF8[self.state][byte]
            if after == UTF8_ERROR:
                if self.begun:
                    out += self.REPLACEMENT
                    self.begun = b""
                after = UTF8[0][byte]
                if after == UTF8_ERROR:
                    out += self.REPLACEMENT
                    self.state = 0
                    continue
            self.state = after
            if after:
                self.begun += bytes((byte,))
            else:
                out += self.begun
                out.append(byte)
                self.begun = b""
        return bytes(out)

    def finish(self) -> bytes:
        out = self.REPLACEMENT if self.begun else b""
        self.state, self.begun = 0, b""
        return out


def codec(ranks_path: str, pattern: str) -> Codec:
    """The worker's codec; its caches serve all tasks of a stage that run in it."""
    return held(("codec", ranks_path, pattern), lambda: Codec(ranks_path, pattern))


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Number of tokens and digests of every text's ids and of their decoding; with the ids themselves on request."""

    def kernel(ids: list, whole: list) -> dict[str, list]:
        c = codec(ranks_path, pattern)
        out: dict = {"doc_id": ids, "n_tokens": [], "ids_sha256": [], "decoded_sha256": [], "ids": []}
        for packed in c.encode_all(whole):
            out["n_tokens"].append(len(packed) // 4)
            out["ids_sha256"].append(hashlib.sha256(packed).hexdigest())
            out["decoded_sha256"].append(hashlib.sha256(c.decode(packed)).hexdigest())
            if with_ids:
                out["ids"].append(packed)
        return out

    return map_docs(texts(docs, id_col, text_col), kernel, SCHEMA + ", ids binary" * with_ids)
