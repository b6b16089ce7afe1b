"""Benchmark decontamination by Wu-Manber search over words.

Every run of 13 words of a benchmark item (or the whole item, if shorter) is a pattern. A block of two words has a
shift: how far the search may move on when the block ends at the present place without skipping an occurrence.
Where the shift is zero, the block's bucket of patterns is compared word by word.

Null texts and texts without words are never hit. Items without words give no pattern, nor do rows of the benchmark
without an item id, since nothing could name them. Equal patterns of several items are kept once with all their items.
Repeated rows are searched each. Very long texts are searched whole, very long items are cut to overlapping pieces. An
empty benchmark hits nothing. Other columns are ignored, or carried along whatever their names.
"""

from __future__ import annotations

from collections import defaultdict

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import held, slices, task_memory, texts

WINDOW = 13
#: Words of the benchmark searched in one pass over the documents, some 600 bytes each in a worker; a larger benchmark
#: takes several passes. Words of a piece of an item.
BLOCK_WORDS, PIECE_WORDS = 100_000, 5_000

_FOLD = bytes(
    c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256)
)


def words_of(text: str | None) -> list[bytes]:
    """Words of letters, digits and everything beyond ASCII, with A-Z in lower case."""
    return (text or "").encode().translate(_FOLD).split()


class WuManber:
    """Multi-pattern search in word sequences. Patterns of one length share a shift table."""

    def __init__(self, patterns: dict[tuple[bytes, ...], list]):
        self.groups = []
        by_length: dict[int, list] = defaultdict(list)
        for p in patterns:
            by_length[len(p)].append(p)
        for m, group in sorted(by_length.items()):
            block = min(2, m)
            shift: dict = {}
            bucket: dict = defaultdict(list)
            for p in group:
                for end in range(block, m + 1):
                    key = p[end - 1] if block == 1 else (p[end - 2], p[end - 1])
                    shift[key] = min(shift.get(key, m), m - end)
                bucket[p[m - 1] if block == 1 else (p[m - 2], p[m - 1])].append(p)
            # equal ends are told apart by one hash of the whole pattern before words are compared
            buckets = {k: {hash(p): [q for q in v if hash(q) == hash(p)] for p in v} for k, v in bucket.items()}
            self.groups.append((m, block, shift, buckets))
        self.patterns = patterns

    def search(self, words: list[bytes]):
        """(start, end, pattern) of every occurrence."""
        n = len(words)
        for m, block, shift, buckets in self.groups:
            away, at = m - block + 1, m - 1
            while at < n:
                key = words[at] if block == 1 else (words[at - 1], words[at])
                step = shift.get(key, away)
                if step:
                    at += step
                    continue
                seen = tuple(words[at - m + 1 : at + 1])
                for p in buckets[key].get(hash(seen), ()):
                    if p == seen:
                        yield at - m + 1, at + 1, p
                at += 1


def patterns_of(items: list[tuple[str, str]], window: int = WINDOW) -> dict[tuple[bytes, ...], list[str]]:
    found: dict[tuple[bytes, ...], set] = defaultdict(set)
    for item, text in items:
        w = words_of(text)
        for i in range(max(1, len(w) - window + 1) if w else 0):
            found[tuple(w[i : i + window])].add(item)
    return {p: sorted(v) for p, v in found.items()}


def merge(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Union of half-open intervals."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text: str = "text",
    block_words: int = BLOCK_WORDS,
) -> DataFrame:
    """Per document the words hit by benchmark windows, the items concerned and the verdict.

    The words of the benchmark are counted first. Up to ``block_words`` of them travel with the search; a larger benchmark
    is cut into blocks of about that many, and each document passes through one search after another. Nothing is shuffled.
    """
    found, (spans, names, n_words, n_hit) = _hits(texts(docs, id_col, text_col), benchmark.select(F.col(f"`{item_col}`").alias("item_id"), F.col(f"`{item_text}`").alias("text")), block_words)
    return found.select(
        "doc_id",
        F.col(n_words).alias("n_words"),
        F.col(n_hit).alias("n_hit"),
        F.size(names).cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", names), 256).alias("items_sha256"),
        contaminated(n_words, n_hit).alias("contaminated"),
        F.col(spans).alias("spans"),
        F.col(names).alias("items"),
    )


def clean_documents(docs: DataFrame, benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The documents that aren't contaminated, with all their columns."""
    found, (_, _, n_words, n_hit) = _hits(docs, benchmark, block_words)
    return found.where(~contaminated(n_words, n_hit)).select(*[F.col(f"`{c}`") for c in docs.columns])


def contaminated(n_words: str, n_hit: str) -> Column:
    """A twentieth of the words or more are benchmark text."""
    return (F.col(n_hit) > 0) & (20 * F.col(n_hit) >= F.col(n_words))


FOUND = pa.schema([("spans", pa.list_(pa.int32())), ("items", pa.list_(pa.string())), ("n_words", pa.int64()), ("n_hit", pa.int64())])


def pieces_of(benchmark: DataFrame) -> DataFrame:
    """(item, text, n_words): the benchmark's items, long ones in pieces that overlap by a window less one word."""

    def run(batches):
        for batch in batches:
            rows = []
            for item, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = words_of(text)
                for at in range(0, max(1, len(words) - WINDOW + 1) if words else 0, PIECE_WORDS):
                    some = words[at : at + PIECE_WORDS + WINDOW - 1]
                    rows.append((item, b" ".join(some).decode(), len(some)))
            columns = list(zip(*rows, strict=True)) or [()] * 3
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.string(), pa.int64()), strict=True)], names=["item", "text", "n_words"])

    items = benchmark.select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("string").alias("text"))
    return items.where("item is not null and text is not null").mapInArrow(run, "item string, text string, n_words long")


def _hits(docs: DataFrame, benchmark: DataFrame, block_words: int) -> tuple[DataFrame, list[str]]:
    """The rows with the words hit and the items concerned, under names that no column has; one search for each block."""
    pieces = pieces_of(benchmark)
    blocks = max(1, -(-(pieces.agg(F.sum("n_words")).first()[0] or 0) // block_words))
    names = [next(n for n in (c + "_" * k for k in range(len(docs.columns) + 1)) if n not in docs.columns) for c in FOUND.names]
    at = docs.columns.index("text")
    kinds = ("array<int>", "array<string>", "long", "long")
    found = docs.select(*[F.col(f"`{c}`") for c in docs.columns], *[F.expr(f"cast(null as {k})").alias(c) for c, k in zip(names, kinds, strict=True)])
    for k in range(blocks):
        part = pieces.where(F.pmod(F.xxhash64("item", "text"), F.lit(blocks)) == k) if blocks > 1 else pieces
        found = _search(found, at, [tuple(r) for r in part.select("item", "text").distinct().collect()])
    return found, names


def _search(found: DataFrame, at: int, items: list[tuple[str, str]]) -> DataFrame:
    """Add the hits of one block of items to those known; all other columns are carried along."""
    name = ("benchmark", xxhash.xxh128_hexdigest(repr(sorted(items))))

    def run(batches):
        with task_memory():
            search = held(name, lambda: WuManber(patterns_of(items)))
            for batch in batches:
                for part in slices(batch):
                    out: list = [[], [], [], []]
                    for text, old, known in zip(part.column(at).to_pylist(), *(part.column(i).to_pylist() for i in (-4, -3)), strict=True):
                        words, old = words_of(text), old or []
                        spans, items_ = list(zip(old[::2], old[1::2], strict=True)), set(known or ())
                        for a, b, p in search.search(words):
                            spans.append((a, b))
                            items_.update(search.patterns[p])
                        spans = merge(spans)
                        row = [x for s in spans for x in s], sorted(items_), len(words), sum(b - a for a, b in spans)
                        for column, value in zip(out, row, strict=True):
                            column.append(value)
                    made = [pa.array(c, f.type) for c, f in zip(out, FOUND, strict=True)]
                    yield pa.RecordBatch.from_arrays([*part.columns[:-4], *made], names=part.schema.names)

    return found.mapInArrow(run, found.schema)
