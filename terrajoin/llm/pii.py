"""Personal data by exact patterns and by a character-level bidirectional LSTM with CRF transitions.

The patterns give the base spans. The tagger adds what they miss: secrets, cards and phones in other spellings,
addresses with "(at)". It is trained in numpy on the driver, from texts of the corpus into which personal data of many
forms are set at known places. It reads overlapping windows of every whole text; of the spans that all windows give, the
set without overlaps that has the greatest total confidence is kept for the document, base spans first.

Windows without any of the signs in ``SIGNS`` (a digit, an at sign or one spelled out, a name of secrets before a colon or
an equals sign, 24 letters in a row) are not run. Of all added data of the training generator every one has such a sign;
what has none, such as a password in running prose, is not found.

Nulls count as empty texts and have no spans. Repeated rows are searched each. Ties between sets of spans go to the one
that ends first. Very long texts are read in windows; pieces of one span that neighbouring windows give are joined, so a
span may be of any length. An empty table gives an empty result (and a tagger trained without context). Other columns are
ignored.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_docs, map_rows, texts

KINDS = ("email", "ip", "card", "phone", "secret")
SIGNS = re.compile(r"[0-9@]|[(\[]\s*at\s*[)\]]|(?:passw(?:or)?d|pwd|secret|token|key)[\"']?\s*[:=]|[A-Za-z+/_-]{24}", re.I)
#: Fixed patterns of the base spans.
DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
IP = re.compile(r"(?<![0-9])[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
SECRET = re.compile(r"[^\s\"']{16,}")
#: Characters of a window and of its step, hidden units of a direction, windows run at once, least confidence.
WINDOW, STEP, HIDDEN, BATCH, CONFIDENCE = 160, 96, 20, 256, 0.85
#: Texts of the corpus (cut to pieces) that give the context of training, and windows trained on.
CONTEXT_ROWS, TRAIN_WINDOWS, EPOCHS = 400, 2_000, 14


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches, found from the at signs: the name before, bounded by the last match, and the domain behind."""
    out, end = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in LOCAL_CHARS:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            out.append((start, m.end()))
            end = m.end()
            at = text.find("@", end)
        else:
            at = text.find("@", at + 1)
    return out


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    found: dict[str, list] = {k: [] for k in KINDS[:4]}
    if "@" in text:
        found["email"] = emails(text)
    if DIGIT.search(text):
        found["ip"] = [m.span() for m in IP.finditer(text) if all(len(p) < 4 and int(p or 0) <= 255 for p in (q.lstrip("0") for q in m[0].split(".")))]
        for m in CARD.finditer(text):
            if m.end() - m.start() > 15:
                digits = m[0].replace(" ", "").replace("-", "")
                if 16 <= len(digits) <= 19 and luhn(digits):
                    found["card"].append(m.span())
        if "+" in text:
            found["phone"] = [m.span() for m in PHONE.finditer(text) if 8 <= sum("0" <= c <= "9" for c in m[0]) <= 15]
    return found


def digest(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in sorted(spans.get(k, ())))


# --- the tagger -------------------------------------------------------------------------------------------------

TAGS = 1 + 2 * len(KINDS)  # outside; first and further characters of each kind
PUNCTUATION = "@.+-()[]\"'=:_/\\,;!?#*$%&|<>{}~"
SYMBOLS = 26 + 2 + 1 + 2 + len(PUNCTUATION)


def _codes() -> np.ndarray:
    """Symbol of each code point below 256: letters without case, a digit, white space, punctuation, the rest."""
    table = np.full(257, 28, np.int64)
    for i in range(26):
        table[97 + i] = table[65 + i] = i
    table[48:58] = 26
    table[32], table[9:14] = 29, 30
    for i, c in enumerate(PUNCTUATION):
        table[ord(c)] = 31 + i
    table[192:256] = 27
    table[256] = 27
    return table


CODES = _codes()


def encode(text: str) -> np.ndarray:
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return CODES[np.minimum(points, 256)]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 + 0.5 * np.tanh(0.5 * x)


class Tagger:
    """Two LSTM directions over symbols, a linear layer, and a chain over the tags."""

    def __init__(self, seed: int = 3):
        rng = np.random.default_rng(seed)
        h = HIDDEN
        draw = lambda *shape: (rng.standard_normal(shape) * (1 / np.sqrt(shape[0]))).astype(np.float32)
        self.p = {f"{n}{d}": v for d in "fb" for n, v in (("in", 0.3 * rng.standard_normal((SYMBOLS, 4 * h)).astype(np.float32)), ("re", draw(h, 4 * h)), ("bias", np.concatenate([np.zeros(h), np.ones(h), np.zeros(2 * h)]).astype(np.float32)))}
        self.p |= {"out": draw(2 * h, TAGS), "out_bias": np.zeros(TAGS, np.float32), "move": np.zeros((TAGS, TAGS), np.float32)}
        # a further character follows only a character of its own kind
        self.illegal = np.zeros((TAGS, TAGS), np.float32)
        # windows may begin inside a span, which is then tagged as beginning there
        self.start = np.zeros(TAGS, np.float32)
        self.start[2::2] = -1e4
        for k in range(len(KINDS)):
            self.illegal[:, 2 + 2 * k] = -1e4
            self.illegal[[1 + 2 * k, 2 + 2 * k], 2 + 2 * k] = 0

    def _run(self, x: np.ndarray, d: str, keep: bool):
        """States of one direction for windows ``x`` (time first)."""
        p, h = self.p, HIDDEN
        steps, n = x.shape
        hid, cell = np.zeros((n, h), np.float32), np.zeros((n, h), np.float32)
        out, kept = np.empty((steps, n, h), np.float32), []
        table, re_, order = p["in" + d] + p["bias" + d], p["re" + d], range(steps) if d == "f" else range(steps - 1, -1, -1)
        for t in order:
            g = table[x[t]] + hid @ re_
            s = sigmoid(g[:, : 3 * h])
            i, f, o, c = s[:, :h], s[:, h : 2 * h], s[:, 2 * h :], np.tanh(g[:, 3 * h :])
            before, last = cell, hid
            cell = f * before + i * c
            tc = np.tanh(cell)
            hid = o * tc
            out[t] = hid
            if keep:
                kept.append((t, i, f, o, c, before, tc, last))
        return out, kept

    def _back(self, x: np.ndarray, d: str, kept: list, slope: np.ndarray, grad: dict) -> None:
        p, h = self.p, HIDDEN
        dh, dc = np.zeros_like(kept[0][5]), np.zeros_like(kept[0][5])
        for t, i, f, o, c, before, tc, last in reversed(kept):
            dh = dh + slope[t]
            do, dc = dh * tc, dc + dh * o * (1 - tc * tc)
            g = np.concatenate([dc * c * i * (1 - i), dc * before * f * (1 - f), do * o * (1 - o), dc * i * (1 - c * c)], axis=1)
            np.add.at(grad["in" + d], x[t], g)
            grad["bias" + d] += g.sum(axis=0)
            grad["re" + d] += last.T @ g
            dh, dc = g @ p["re" + d].T, dc * f

    def _emit(self, x: np.ndarray, keep: bool = False):
        f, kf = self._run(x, "f", keep)
        b, kb = self._run(x, "b", keep)
        both = np.concatenate([f, b], axis=2)
        return both @ self.p["out"] + self.p["out_bias"], both, kf, kb

    def _passes(self, e: np.ndarray):
        """Forward and backward messages of the chain, and the logarithm of its sum."""
        move = self.p["move"] + self.illegal
        peak = np.exp(move)
        a, b = np.empty_like(e), np.zeros_like(e)
        a[0] = e[0] + self.start
        for t in range(1, len(e)):
            m = a[t - 1].max(axis=1, keepdims=True)
            a[t] = e[t] + m + np.log(np.exp(a[t - 1] - m) @ peak + 1e-30)
        for t in range(len(e) - 2, -1, -1):
            v = e[t + 1] + b[t + 1]
            m = v.max(axis=1, keepdims=True)
            b[t] = m + np.log(np.exp(v - m) @ peak.T + 1e-30)
        m = a[-1].max(axis=1, keepdims=True)
        return a, b, m + np.log(np.exp(a[-1] - m).sum(axis=1, keepdims=True))

    def train(self, x: np.ndarray, y: np.ndarray, epochs: int = EPOCHS, batch: int = 100, rate: float = 0.02, seed: int = 5) -> float:
        """Adam on the mean log-likelihood of the tags; windows and tags are given window first."""
        rng, k, loss = np.random.default_rng(seed), 0, 0.0
        mean, square = ({n: np.zeros_like(v) for n, v in self.p.items()} for _ in range(2))
        for epoch in range(epochs):
            loss = 0.0
            for at in np.split(rng.permutation(len(x)), range(batch, len(x), batch)):
                xs, ys = x[at].T, y[at].T
                steps, n = xs.shape
                e, both, kf, kb = self._emit(xs, keep=True)
                a, b, z = self._passes(e)
                grad = {m: np.zeros_like(v) for m, v in self.p.items()}
                slope = np.exp(a + b - z[None])
                gold = np.eye(TAGS, dtype=np.float32)[ys]
                move = np.exp(self.p["move"] + self.illegal)
                left, right = a[:-1], (e + b)[1:]
                shift = left.max(axis=2, keepdims=True)
                grad["move"] = np.einsum("tni,tnj->ij", np.exp(left - shift), np.exp(np.minimum(right + shift - z[None], 60))) * move
                np.subtract.at(grad["move"], (ys[:-1].ravel(), ys[1:].ravel()), 1)
                slope = (slope - gold) / (steps * n) * 50
                grad["move"] = grad["move"] / (steps * n) * 50
                score = np.take_along_axis(e, ys[:, :, None], 2).sum() + (self.p["move"] + self.illegal)[ys[:-1], ys[1:]].sum()
                loss += float(z.sum() - score) / len(x)
                grad["out"] = np.tensordot(both, slope, ((0, 1), (0, 1)))
                grad["out_bias"] = slope.sum(axis=(0, 1))
                back = slope @ self.p["out"].T
                self._back(xs, "f", kf, back[:, :, :HIDDEN], grad)
                self._back(xs, "b", kb, back[:, :, HIDDEN:], grad)
                k += 1
                norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
                step = rate * (1 - 0.9 * (epoch / max(1, epochs)))
                for m, g in grad.items():
                    g = g * min(1.0, 5 / (norm + 1e-9))
                    mean[m] = 0.9 * mean[m] + 0.1 * g
                    square[m] = 0.99 * square[m] + 0.01 * g * g
                    self.p[m] -= (step * (mean[m] / (1 - 0.9**k)) / (np.sqrt(square[m] / (1 - 0.99**k)) + 1e-8)).astype(np.float32)
        return loss

    def decode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best tags of each window and the marginal probability of each of them (window first)."""
        e, _, _, _ = self._emit(x.T)
        a, b, z = self._passes(e)
        move, steps = self.p["move"] + self.illegal, len(e)
        best, back = e[0] + self.start, np.empty(e.shape, np.int8)
        for t in range(1, steps):
            all_ = best[:, :, None] + move[None]
            back[t] = all_.argmax(axis=1)
            best = e[t] + np.take_along_axis(all_, back[t][:, None, :].astype(np.int64), 1)[:, 0]
        tags = np.empty(x.T.shape, np.int64)
        tags[-1] = best.argmax(axis=1)
        for t in range(steps - 1, 0, -1):
            tags[t - 1] = np.take_along_axis(back[t].astype(np.int64), tags[t][:, None], 1)[:, 0]
        sure = np.exp(np.take_along_axis(a + b - z[None], tags[:, :, None], 2))[:, :, 0]
        return tags.T, sure.T


# --- labelled spans ---------------------------------------------------------------------------------------------


def made_up(kind: str, rng: np.random.Generator) -> tuple[str, int, int]:
    """A piece of personal data in some spelling; where the span begins and ends in it."""
    pick = lambda *xs: xs[rng.integers(len(xs))]
    number = lambda n: "".join(map(str, rng.integers(0, 10, n)))
    word = lambda: "".join(pick(*"abcdefghijklmnoprstuvwé"[:22]) for _ in range(rng.integers(2, 9)))
    if kind == "email":
        name = pick(word(), word() + "." + number(2), word() + "_" + word(), word() + "." + word())
        host = pick(f"mail{number(1)}.example.com", f"{word()}.example.org", f"{word()}.com", f"{word()}-{word()}.net")
        s = name + pick("@", "@", "@", " (at) ", "(at)", "[at]", " [at] ") + host
        return s, 0, len(s)
    if kind == "ip":
        s = ".".join(str(rng.integers(0, 256)) for _ in range(4)) + pick("", "", f":{rng.integers(80, 9999)}")
        return s, 0, len(s)
    if kind == "card":
        gap = pick("", "", "", " ", "-", ".")
        s = gap.join(number(4) for _ in range(4))
        return s, 0, len(s)
    if kind == "phone":
        s = pick(f"+1 ({number(3)}) 555-{number(4)}", f"+{rng.integers(1, 99)} {number(3)} {number(3)} {number(4)}", f"({number(3)}) {number(3)}-{number(4)}", f"00{rng.integers(10, 99)} {number(3)} {number(7)}", f"+{number(11)}")
        return s, 0, len(s)
    value = "".join(pick(*"0123456789abcdef") for _ in range(pick(32, 40, 40, 64)))
    if rng.random() < 0.3:
        value = "".join(pick(*"0123456789ABCDEFGHJKLMNPQRSTUVWXYZabcdefghijkmnopqrstuvwxyz") for _ in range(rng.integers(20, 44)))
        if rng.random() < 0.6:
            value = value[:-1] + "7"
    elif rng.random() < 0.15:
        value = "".join(pick(*"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz") for _ in range(rng.integers(24, 48)))
    if rng.random() < 0.15:
        value = value.upper()
    before = pick('token = "', 'token = "', 'secret: ', 'api_key="', "password = '", 'TOKEN = "', "key: ")
    after = '"' if before.endswith('"') else "'" if before.endswith("'") else ""
    return before + value + after, len(before), len(before) + len(value)


def harmless(rng: np.random.Generator) -> str:
    """Digits that are no personal data."""
    n = lambda k: "".join(map(str, rng.integers(0, 10, k)))
    options = (f"version {n(1)}", f"Version {n(1)}.{n(1)}", f"{rng.integers(1900, 2100)}", f"{n(2)}.{n(2)}.{rng.integers(1900, 2100)}", f"${n(3)},{n(3)}", f"{n(2)}:{n(2)}", f"no. {n(rng.integers(1, 7))}", f"{n(1)}.{n(3)}", f"{n(2)}%", f"{n(4)}-{n(2)}-{n(2)}", f"v{n(1)}.{n(1)}.{n(2)}", f"p. {n(3)}-{n(3)}")
    return options[rng.integers(len(options))]


def labelled_windows(context: list[str], count: int = TRAIN_WINDOWS, seed: int = 9) -> tuple[np.ndarray, np.ndarray]:
    """Windows of prose with made-up personal data and their tags. Data the prose has already are blanked first."""
    rng = np.random.default_rng(seed)
    clean = [SIGNS.sub("x", t) for t in context if t and len(t) > 40] or ["the and of to in that is was for on are as with they be at this have from or " * 8]
    x, y = np.empty((count, WINDOW), np.int64), np.zeros((count, WINDOW), np.int64)
    for k in range(count):
        text, tags = "", []
        while len(text) < WINDOW + 40:
            t = clean[rng.integers(len(clean))]
            at, n = rng.integers(0, max(1, len(t) - 20)), rng.integers(5, 90)
            piece = t[at : at + n]
            text += piece + " "
            tags += [0] * (len(piece) + 1)
            roll = rng.random()
            if roll < 0.6:
                kind = int(rng.integers(len(KINDS)))
                s, a, b = made_up(KINDS[kind], rng)
                tags += [0] * a + [1 + 2 * kind] + [2 + 2 * kind] * (b - a - 1) + [0] * (len(s) - b)
            elif roll < 0.8:
                s = harmless(rng)
                tags += [0] * len(s)
            else:
                continue
            tail = (" ", " ", ". ", ", ", "\n", "!! ", "### ", "%%% ")[rng.integers(8)]
            text, tags = text + s + tail, tags + [0] * len(tail)
        at = rng.integers(0, len(text) - WINDOW + 1)
        x[k] = encode(text)[at : at + WINDOW]
        cut = np.array(tags[at : at + WINDOW])
        if cut[0] and cut[0] % 2 == 0:
            cut[0] -= 1  # a span that begins before the window begins with it
        y[k] = cut
    return x, y


def train_tagger(docs: DataFrame, rows: int = CONTEXT_ROWS) -> Tagger:
    """A tagger whose context comes from a bounded sample: about ``rows`` texts chosen by a hash, of each a piece of 4,000
    characters at a place given by the hash. Equal rows are one, so copies don't add to it."""
    share = min(1.0, rows / max(1, docs.count()))
    drawn = F.xxhash64("doc_id", "text")
    some = texts(docs).where(F.length("text") > 40).where(F.pmod(drawn, F.lit(1 << 40)) < F.lit(int(share * (1 << 40))))
    place = F.pmod(F.xxhash64("text", "doc_id"), F.greatest(F.lit(1), F.length("text") - 4000)).cast("int") + 1
    context = sorted(r[0] for r in some.select(F.expr("text").substr(place, F.lit(4000)).alias("piece")).distinct().collect())
    tagger = Tagger()
    tagger.train(*labelled_windows(context))
    return tagger


# --- whole documents --------------------------------------------------------------------------------------------


def windows_with_signs(text: str) -> list[int]:
    """Starts of the windows over the whole text that hold a sign."""
    last = max(0, -(-(len(text) - WINDOW) // STEP))
    out: dict[int, None] = {}
    for m in SIGNS.finditer(text):
        for k in range(max(0, (m.start() - WINDOW) // STEP), min(last, m.start() // STEP) + 1):
            if k * STEP <= m.start() < k * STEP + WINDOW:
                out[k * STEP] = None
    return list(out)


def reconcile(candidates: list[tuple[int, int, str, float]], fixed: list[tuple[int, int]]) -> list[tuple[int, int, str]]:
    """The candidates without overlaps among them or with the fixed spans that have the greatest total confidence."""
    free = sorted({c for c in candidates if not any(a < c[1] and c[0] < b for a, b in fixed)}, key=lambda c: (c[1], c[0], c[2]))
    if not free:
        return []
    best: list[tuple[float, int, int]] = [(0.0, -1, -1)]  # total, candidate, state before
    ends = [c[1] for c in free]
    for i, (a, _, _, w) in enumerate(free):
        lo, hi = 0, i
        while lo < hi:
            mid = (lo + hi) // 2
            lo, hi = (mid + 1, hi) if ends[mid] <= a else (lo, mid)
        take = best[lo][0] + w
        best.append((take, i, lo) if take > best[i][0] else (best[i][0], -1, i))
    out, k = [], len(free)
    while k > 0:
        _, i, before = best[k]
        if i >= 0:
            out.append(free[i][:3])
        k = before
    return out[::-1]


def plausible(kind: str, text: str) -> list[tuple[int, int]]:
    """The parts of a tagged text that can be of its kind: secrets are unbroken, numbers have their lengths and check
    digits."""
    if kind == "secret":
        return [m.span() for m in SECRET.finditer(text)]
    digits = re.sub(r"[^0-9]", "", text)
    if kind == "card":
        if 16 <= len(digits) <= 19:
            return [(0, len(text))] if luhn(digits) else []
        return [m.span() for m in re.finditer(r"[0-9]{16,19}", text) if luhn(m[0])]
    if kind == "phone":
        return [(0, len(text))] if 8 <= len(digits) <= 15 else []
    if kind == "ip":
        return [(0, len(text))] if (m := IP.match(text)) and all(len(p) < 4 and int(p) <= 255 for p in m[0].split(".")) else []
    return [(0, len(text))]


def joined(pieces: list[tuple[int, int, float, bool, bool]]) -> list[tuple[int, int, float]]:
    """Spans of one kind from the pieces (start, end, summed confidence, goes on before, goes on behind) of all windows:
    pieces that go on are joined with those they overlap or adjoin. The confidence of a span is the mean of its pieces'."""
    out: list[list] = []
    for a, b, weight, before, behind in sorted(pieces):
        last = out[-1] if out else None
        if last and a <= last[1] and (last[4] or before):
            last[2], last[3] = last[2] + weight, last[3] + b - a
            if b >= last[1]:
                last[1], last[4] = b, behind
        else:
            out.append([a, b, weight, b - a, behind])
    return [(a, b, weight / size) for a, b, weight, size, _ in out]


def likely(text: str, a: int, b: int, kind: str) -> bool:
    """Whether a tagged part can be of its kind: numbers aren't part of longer ones, and all but secrets hold a sign."""
    if kind == "secret":
        return b - a >= 16
    if kind in ("ip", "card", "phone") and ((text[a - 1 : a].isdigit() if a else False) and text[a].isdigit() or text[b : b + 1].isdigit()):
        return False
    return bool(SIGNS.search(text, a, b))


def added_spans(docs: list[str], found: list[dict], tagger: Tagger) -> None:
    """Add the tagger's spans to each document's base spans."""
    places = [(d, at) for d, text in enumerate(docs) for at in windows_with_signs(text)]
    pieces: dict[tuple[int, int], list] = {}
    for k in range(0, len(places), BATCH):
        some = places[k : k + BATCH]
        x = np.full((len(some), WINDOW), 30, np.int64)
        for i, (d, at) in enumerate(some):
            codes = encode(docs[d][at : at + WINDOW])
            x[i, : len(codes)] = codes
        tags, sure = tagger.decode(x)
        for i in np.flatnonzero(tags.any(axis=1)):
            d, at = some[i]
            size = min(WINDOW, len(docs[d]) - at)
            j, row = 0, tags[i]
            while j < size:
                if not row[j]:
                    j += 1
                    continue
                kind, first = (row[j] - 1) // 2, j
                j += 1
                while j < size and row[j] == 2 + 2 * kind:
                    j += 1
                # a span that touches an inner edge goes on in the neighbouring window
                ends = first == 0 and at > 0, j == WINDOW and at + j < len(docs[d])
                pieces.setdefault((d, int(kind)), []).append((at + first, at + j, float(sure[i, first:j].sum()), *ends))
    candidates: dict[int, list] = {}
    for (d, kind), some in pieces.items():
        for a, b, confidence in joined(some):
            if confidence >= CONFIDENCE and b - a >= 6 and likely(docs[d], a, b, KINDS[kind]):
                for p, q in plausible(KINDS[kind], docs[d][a:b]):
                    candidates.setdefault(d, []).append((a + p, a + q, KINDS[kind], confidence * (q - p)))
    for d, some in candidates.items():
        fixed = [s for spans in found[d].values() for s in spans]
        for a, b, kind in reconcile(some, fixed):
            found[d].setdefault(kind, []).append((a, b))


def spans_of(docs: list, tagger: Tagger) -> tuple[list[dict], list[str]]:
    """All spans of each document, and the digest of its base spans."""
    docs = [t or "" for t in docs]
    found = [base_spans(t) for t in docs]
    base = [digest(f) for f in found]
    added_spans(docs, found, tagger)
    return found, base


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"


def personal_data(docs: DataFrame, tagger: Tagger | None = None) -> DataFrame:
    """Counts of base spans, their digest, and all spans of every document."""
    tagger = tagger or train_tagger(docs)

    def kernel(ids: list, whole: list) -> dict[str, list]:
        found, base = spans_of(whole, tagger)
        counts = {f"n_{k}": [b.count(f"{k}:") for b in base] for k in KINDS[:4]}
        return {"doc_id": ids, **counts, "base_sha256": [hashlib.sha256(b.encode()).hexdigest() for b in base], "spans": [digest(f) for f in found]}

    return map_docs(texts(docs), kernel, SCHEMA)


def masked(text: str, spans: dict[str, list[tuple[int, int]]]) -> str:
    """The text with every span replaced by its kind; of overlapping spans the one that begins first counts."""
    out, at = [], 0
    for a, b, kind in sorted((a, b, k) for k, all_ in spans.items() for a, b in all_):
        if a < at:
            at = max(at, b)
            continue
        out += [text[at:a], f"[{kind.upper()}]"]
        at = b
    return "".join(out) + text[at:]


def mask_documents(docs: DataFrame, tagger: Tagger | None = None) -> DataFrame:
    """The documents with every span of personal data replaced by its kind; ``n_chars`` follows the text."""
    tagger = tagger or train_tagger(docs)
    columns, types = docs.columns, dict(docs.dtypes)

    def change(batch: pa.RecordBatch) -> pa.RecordBatch:
        old = batch.column(columns.index("text")).to_pylist()
        found, _ = spans_of(old, tagger)
        new = [None if t is None else masked(t, f) for t, f in zip(old, found, strict=True)]
        arrays = list(batch.columns)
        arrays[columns.index("text")] = pa.array(new, batch.schema.field("text").type)
        if "n_chars" in types:
            kind = batch.schema.field("n_chars").type
            known = batch.column(columns.index("n_chars")).to_pylist()
            arrays[columns.index("n_chars")] = pa.array([k if t is None else len(t) for t, k in zip(new, known, strict=True)], kind)
        return pa.RecordBatch.from_arrays(arrays, schema=batch.schema)

    return map_rows(docs, change)
