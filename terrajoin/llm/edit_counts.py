"""Token counts that follow edits.

A document is kept as a segment tree: its leaves hold runs of pre-tokens with their text, lengths and token counts, its
inner nodes the sums. An edit is located by descending over the sums. Splitting starts again two pre-tokens before the
edit, since a match of the pattern depends on the text up to two characters behind it, and ends as soon as a new boundary
falls on an old one behind the edit; from there on the old pre-tokens hold. Only what lies between is encoded again.

Nulls and empty texts have no tokens and no edits. Repeated rows are counted each. Of edits that overlap the one that
begins first counts, of those the one that ends first. Very long texts are one tree; an edit takes time with the logarithm
of its size. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterable

import regex
from pyspark.sql import DataFrame

from .common import held, map_docs, texts
from .pii import base_spans

LEAF = 64
SCHEMA = "doc_id long, n_tokens_before long, n_edits long, n_pretokens long, n_reencoded long, n_tokens long"


class PieceCounter:
    """Number of tokens of a pre-token, remembered for ``most`` pre-tokens of two generations."""

    def __init__(self, ranks_path: str, pattern: str, most: int = 150_000):
        import tiktoken

        from .bpe import read_ranks

        self.encoding = tiktoken.Encoding("counts", pat_str=pattern, mergeable_ranks=read_ranks(ranks_path), special_tokens={})
        self.split, self.most = regex.compile(pattern), most
        self.young: dict[str, int] = {}
        self.old: dict[str, int] = {}

    def count(self, piece: str) -> int:
        n = self.young.get(piece)
        if n is None:
            n = self.old.get(piece)
            if n is None:
                n = len(self.encoding._core_bpe.encode_single_piece(piece.encode()))
            if len(self.young) >= self.most:
                self.old, self.young = self.young, {}
            self.young[piece] = n
        return n

    def counts(self, pieces: list[str]) -> list[int]:
        get = self.young.get
        out = list(map(get, pieces))
        if None in out:
            out = [self.count(p) if n is None else n for p, n in zip(pieces, out, strict=True)]
        return out


class CountedText:
    """Segment tree over the pre-tokens of one text."""

    def __init__(self, text: str, counter: PieceCounter):
        self.counter, self.reencoded = counter, 0
        self._build(counter.split.findall(text))

    def _build(self, pieces: list[str]) -> None:
        counts = self.counter.counts(pieces)
        self.pieces = [pieces[i : i + LEAF] for i in range(0, len(pieces), LEAF)] or [[]]
        self.counts = [counts[i : i + LEAF] for i in range(0, len(counts), LEAF)] or [[]]
        n = 1
        while n < len(self.pieces):
            n *= 2
        self.pieces += [[] for _ in range(n - len(self.pieces))]
        self.counts += [[] for _ in range(n - len(self.counts))]
        self.base = n
        self.chars = [0] * n + [sum(map(len, p)) for p in self.pieces]
        self.tokens = [0] * n + list(map(sum, self.counts))
        for k in range(n - 1, 0, -1):
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]

    @property
    def n_tokens(self) -> int:
        return self.tokens[1]

    @property
    def n_pretokens(self) -> int:
        return sum(map(len, self.pieces))

    def _find(self, offset: int) -> tuple[int, int]:
        """Leaf that holds the character at ``offset`` (the last one with text at the end), and where it begins."""
        k, start = 1, 0
        offset = min(offset, max(0, self.chars[1] - 1))
        while k < self.base:
            k *= 2
            if offset - start >= self.chars[k]:
                start += self.chars[k]
                k += 1
        return k - self.base, start

    def _update(self, leaf: int) -> None:
        k = leaf + self.base
        self.chars[k], self.tokens[k] = sum(map(len, self.pieces[leaf])), sum(self.counts[leaf])
        while k > 1:
            k //= 2
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]

    def _step(self, leaf: int, by: int) -> int | None:
        """The next leaf with pre-tokens in a direction: up to the first subtree on that side with text, and down in it."""
        k, side = leaf + self.base, int(by > 0)
        while k > 1 and (k % 2 == side or not self.chars[k ^ 1]):
            k //= 2
        if k <= 1:
            return None
        k ^= 1
        while k < self.base:
            k = 2 * k + 1 - side
            if not self.chars[k]:
                k ^= 1
        return k - self.base

    def edit(self, start: int, end: int, new: str) -> None:
        """Replace the characters from ``start`` to ``end``."""
        first, at = self._find(start)
        i = 0
        pieces = self.pieces[first]
        while i < len(pieces) and at + len(pieces[i]) <= start:
            at += len(pieces[i])
            i += 1
        for _ in range(2):  # two pre-tokens back
            if i == 0:
                before = self._step(first, -1)
                if before is None:
                    break
                first, i = before, len(self.pieces[before])
            i -= 1
            at -= len(self.pieces[first][i])
        # old pre-tokens from here on, taken as they are needed
        leaf, j, pos, old = first, i, at, []
        text, shift = "", len(new) - (end - start)

        def take() -> bool:
            nonlocal leaf, j, pos
            while j >= len(self.pieces[leaf]):
                following = self._step(leaf, 1)
                if following is None:
                    return False
                leaf, j = following, 0
            old.append((self.pieces[leaf][j], leaf, j))
            pos += len(self.pieces[leaf][j])
            j += 1
            return True

        need = 4
        more = True
        while True:
            while more and (pos < end or need > 0):
                more = take()
                need -= pos >= end
            text = "".join(p for p, _, _ in old)
            text = text[: start - at] + new + text[end - at :]
            bounds, where = {}, 0
            for k, (p, _, _) in enumerate(old):
                if where + at >= end:
                    bounds[where + shift] = k
                where += len(p)
            # the last match of a cut text may depend on what follows, so a boundary counts only with two behind it
            made, where, meet = [], 0, None
            for m in self.counter.split.finditer(text):
                if m.start() in bounds and (not more or len(text) - m.start() > 2) and m.start() >= start - at + len(new):
                    meet = bounds[m.start()]
                    break
                made.append(m[0])
            if meet is not None or not more:
                break
            need = 2 * len(old)
        kept_from = meet if meet is not None else len(old)
        if meet is None and more is False:
            end_leaf, end_j = self.base - 1, len(self.pieces[self.base - 1])
        else:
            _, end_leaf, end_j = old[kept_from]
        counts = self.counter.counts(made)
        self.reencoded += len(made)
        if end_leaf == first:
            self.pieces[first][i:end_j] = made
            self.counts[first][i:end_j] = counts
        else:
            self.pieces[first][i:], self.counts[first][i:] = made, counts
            k = self._step(first, 1)
            while k is not None and k < end_leaf:
                self.pieces[k], self.counts[k] = [], []
                self._update(k)
                k = self._step(first, 1)
            del self.pieces[end_leaf][:end_j], self.counts[end_leaf][:end_j]
            self._update(end_leaf)
        self._update(first)
        if len(self.pieces[first]) > 8 * LEAF:
            self._build([p for leaf_ in self.pieces for p in leaf_])


def cleanup_edits(text: str) -> list[tuple[int, int, str]]:
    """Edits of a cleaning step: personal data become their kind, lines equal to an earlier one go. No two overlap."""
    edits, seen, at = [], set(), 0
    if "\n" in text:
        for line in text.split("\n"):
            if line in seen and line.strip():
                edits.append((max(0, at - 1), at + len(line), ""))
            seen.add(line)
            at += len(line) + 1
    for kind, spans in base_spans(text).items():
        edits += [(a, b, f"[{kind.upper()}]") for a, b in spans]
    edits.sort()
    out: list[tuple[int, int, str]] = []
    for e in edits:
        if not out or e[0] >= out[-1][1]:
            out.append(e)
    return out


def apply_edits(text: str, edits: Iterable[tuple[int, int, str]]) -> str:
    out, at = [], 0
    for a, b, new in edits:
        out += [text[at:a], new]
        at = b
    return "".join(out) + text[at:]


def counter(ranks_path: str, pattern: str) -> PieceCounter:
    """The worker's counter of pre-tokens."""
    return held(("counter", ranks_path, pattern), lambda: PieceCounter(ranks_path, pattern))


def edit_counts(docs: DataFrame, ranks_path: str, pattern: str, edits=cleanup_edits, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokens of every text before and after its edits, and how many pre-tokens were encoded again for them."""

    def kernel(ids: list, whole: list) -> dict[str, list]:
        c = counter(ranks_path, pattern)
        rows = []
        for text in whole:
            counted = CountedText(text or "", c)
            before, todo = counted.n_tokens, edits(text or "")
            for a, b, new in reversed(todo):  # from the end, so that the places of the others stay
                counted.edit(a, b, new)
            rows.append((before, len(todo), counted.n_pretokens, counted.reencoded, counted.n_tokens))
        names = ("n_tokens_before", "n_edits", "n_pretokens", "n_reencoded", "n_tokens")
        return {"doc_id": ids} | {n: [r[i] for r in rows] for i, n in enumerate(names)}

    return map_docs(texts(docs, id_col, text_col), kernel, SCHEMA)
