"""SimHash near-duplicates through vantage-point trees.

A vantage point splits fingerprints into those within its radius and those beyond. A search ball of ``r`` bits can
reach across only where the distance to the vantage point is within ``r`` of the radius, so the other branch is
pruned. With random 64-bit fingerprints that boundary holds most of a ball's neighbours, so a tree over the whole
corpus would send every fingerprint to many shards, more the more shards there are. The shards are therefore cells in
which blocks of bits agree (distance zero to the cell's vantage point on those bits): two fingerprints within ``r``
bits share a cell of at least one choice of blocks. Each cell is searched by its own vantage-point tree, in which
fingerprints near a boundary ask on both sides.

Equal fingerprints are one vertex, so copies cost one row. Texts without words (nulls too) have fingerprint zero and
link like others. Repeated rows share a component. Equal distances make no difference to components. Very long texts are
fingerprinted whole. An empty table gives an empty result. Other columns are ignored, or carried along.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_docs, stash, texts

SEED = 42
SHINGLE = 4
RADIUS = 4
#: Distinct fingerprints that a shard should hold on the average, and at most in a leaf of its tree.
SHARD_ROWS = 4_000
LEAF = 192

_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def fingerprint(text: str | None) -> int:
    """Bits set in over half the hashes of the four-word shingles, repeats counted."""
    words = (text or "").encode().translate(_LOWER).split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= SHINGLE:
        return digest(b" ".join(words), SEED)
    line = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]).tolist()
    starts = [0, *ends]
    hashes = [digest(line[starts[i] : ends[i + SHINGLE - 1] - 1], SEED) for i in range(len(words) - SHINGLE + 1)]
    return majority(np.array(hashes, np.uint64))


def majority(hashes: np.ndarray) -> int:
    set_bits = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 14):
        bits = np.unpackbits(hashes[at : at + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        set_bits += bits.sum(axis=0, dtype=np.uint32)
    return int(np.packbits(2 * set_bits > len(hashes), bitorder="little").view(np.uint64)[0])


def _kernel(ids: list, docs: list) -> dict[str, list]:
    prints = np.array([fingerprint(t) for t in docs], np.uint64)
    return {"doc_id": ids, "fp": prints.view(np.int64)}


def cells(count: int, shard_rows: int, reach: int) -> tuple[list[int], int]:
    """Masks of bits of which one at least agrees between two fingerprints within ``reach``, and bits of a shard's number.

    With ``m`` blocks of bits, ``reach`` differences leave ``m - reach`` blocks untouched; as many blocks are used as
    it takes for a mask to tell apart the number of shards wanted. A fingerprint lives in one shard of each mask.
    """
    want = max(0, round(float(np.log2(max(1, count / shard_rows)))))
    for blocks in range(reach + 1, 64):
        edges = [64 * i // blocks for i in range(blocks + 1)]
        parts = [((1 << edges[i + 1]) - (1 << edges[i])) for i in range(blocks)]
        masks = [sum(c) for c in combinations(parts, blocks - reach)]
        if min(m.bit_count() for m in masks) >= want or len(masks) > 500:
            return masks, want
    return masks, want


def shards_of(prints: np.ndarray, masks: list[int], bits: int) -> np.ndarray:
    """Shard numbers, one row for each mask."""
    out = np.empty((len(masks), len(prints)), np.int64)
    for k, mask in enumerate(masks):
        mixed = (prints & np.uint64(mask)) * np.uint64(0x9E3779B97F4A7C15)
        mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        out[k] = (k << bits) | ((mixed >> np.uint64(32)) & np.uint64((1 << bits) - 1)).astype(np.int64)
    return out


def links(points: np.ndarray, reach: int, leaf: int = LEAF) -> tuple[np.ndarray, np.ndarray]:
    """Edges between fingerprints of a shard that connect all which lie within ``reach`` of each other.

    A vantage-point tree over the shard: each node splits those that live in it at the median distance to one of
    them, and hands down to a side all those asking whose ball reaches it, near the boundary to both. Within a leaf
    the matching rows are joined to the smallest of their group, so a group of thousands gives a few thousand edges
    and not their square.
    """
    out: list[np.ndarray] = []
    own = np.arange(len(points))
    stack = [(own, own)]
    rng = np.random.default_rng(11)
    while stack:
        inner, asking = stack.pop()
        base = points[inner]
        if len(inner) > leaf:
            point = base[rng.integers(len(base))]
            d = np.bitwise_count(base ^ point).astype(np.int16)
            radius = int(np.median(d))
            if radius == d.max():
                radius -= 1
            low, q = d <= radius, np.bitwise_count(points[asking] ^ point).astype(np.int16)
            stack.append((inner[low], asking[q - reach <= radius]))
            stack.append((inner[~low], asking[q + reach > radius]))
            continue
        for at in range(0, len(asking), 4096):
            some = asking[at : at + 4096]
            near = np.bitwise_count(points[some][:, None] ^ base[None, :]) <= reach
            near &= some[:, None] != inner[None, :]
            if near.any():
                out.append(_join(some, inner, near))
    return (np.concatenate([e[0] for e in out]), np.concatenate([e[1] for e in out])) if out else (own[:0], own[:0])


def _join(some: np.ndarray, inner: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Star edges of the connected groups among the rows and columns of a match matrix."""
    i, j = np.nonzero(near)
    vertices, where = np.unique(np.concatenate([some[i], inner[j]]), return_inverse=True)
    a, b = where[: len(i)], where[len(i) :]
    label = np.arange(len(vertices))
    while True:
        new = label.copy()
        np.minimum.at(new, a, label[b])
        np.minimum.at(new, b, label[a])
        new = new[new]
        if (new == label).all():
            break
        label = new
    moved = label != np.arange(len(vertices))
    return np.stack([vertices[moved], vertices[label[moved]]])


def fingerprint_edges(prints: DataFrame, reach: int = RADIUS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """Edges (a, b) between distinct fingerprints of the column ``fp`` that connect all within ``reach`` bits."""
    masks, bits = cells(prints.count(), shard_rows, reach)

    def deal(batches):
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            shard = shards_of(fp, masks, bits).ravel()
            yield pa.RecordBatch.from_arrays([pa.array(shard), pa.array(np.tile(fp.view(np.int64), len(masks)))], names=["shard", "fp"])

    def search(group):
        fp = group.column("fp").to_numpy().view(np.uint64)
        a, b = links(fp, reach)
        return pa.table({"a": fp[a].view(np.int64), "b": fp[b].view(np.int64)})

    dealt = prints.select("fp").mapInArrow(deal, "shard long, fp long")
    return dealt.groupBy("shard").applyInArrow(search, "a long, b long")


def components(edges: DataFrame, max_rounds: int = 60, tasks: int | None = None) -> DataFrame:
    """(v, root) for every vertex with an edge: alternating star contraction until no edge changes.

    Each round keeps at most one row for each edge and cuts the lineage with a written table; the number of rounds
    grows with the logarithm of the longest path. The driver sees two numbers a round. ``tasks`` bounds the tasks that write a
    table, where the edges are too few for as many as a shuffle has.
    """
    put = lambda df, name: stash(df.coalesce(tasks) if tasks else df, name)
    e = put(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    last = None
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # the minima are written out, so that both sides of the joins are plain exchanges and a hot vertex can be split
        low = put(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "minima")
        big = both.join(low, "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        big = put(big.distinct(), "edges")
        low = put(big.groupBy("u").agg(F.min("v").alias("m")), "minima")
        small = big.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        e = put(small.where("u <> v").distinct(), "edges")
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == last:
            return e.select(F.col("u").alias("v"), F.col("v").alias("root"))
        last = now
    raise RuntimeError("the star contraction did not settle")


def fingerprint_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", reach: int = RADIUS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """doc_id, fp, root (one fingerprint of the component) and component_id of every row."""
    prints = stash(map_docs(texts(docs, id_col, text_col), _kernel, "doc_id long, fp long"), "prints")
    distinct = stash(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    roots = components(fingerprint_edges(distinct.select("fp"), reach, shard_rows))
    known = stash(distinct.join(roots.withColumnRenamed("v", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp")), "known")
    least = stash(known.groupBy("root").agg(F.min("first").alias("component_id")), "least")
    classes = stash(known.join(least, "root").select("fp", "root", "component_id"), "classes")
    return prints.join(classes, "fp").select("doc_id", "fp", "root", "component_id")


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", reach: int = RADIUS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """doc_id, fingerprint and component_id (the smallest doc_id that can be reached) of every row."""
    found = fingerprint_classes(docs, id_col, text_col, reach, shard_rows)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def one_of_each(docs: DataFrame, reach: int = RADIUS) -> DataFrame:
    """One row of each component: that of the smallest id, and of several rows with that id the one with the least text.

    Rows without an id stay. The ids that go grow with the corpus, so the join is a merge at every size: the texts are
    shuffled once, in proportion to the input. Only rows that share an id are told apart by their fingerprints.
    """
    found = stash(fingerprint_classes(docs.where("doc_id is not null"), reach=reach), "components")
    counts = stash(found.groupBy("doc_id").agg(F.count("*").alias("rows"), F.max(F.col("doc_id") == F.col("component_id")).alias("stays")).where("rows > 1 or not stays"), "others")
    once = docs.join(counts.select("doc_id").hint("merge"), "doc_id", "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
    twice = stash(counts.where("rows > 1 and stays").select("doc_id"), "twice")
    if twice.isEmpty():
        return once
    # struct columns of their own keep the documents' columns apart from what is joined
    again = docs.join(twice, "doc_id", "left_semi").select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").alias("id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("words"))
    again = again.join(known_prints(again), ["id", "words"])
    classes = found.where("doc_id = component_id").select(F.col("doc_id").alias("id"), "fp", "root").distinct()
    first = Window.partitionBy("id", "root").orderBy("words", F.xxhash64(F.to_json("row")))
    kept = again.join(classes, ["id", "fp"]).withColumn("n", F.row_number().over(first)).where("n = 1")
    return once.unionByName(kept.select("row.*"))


def known_prints(rows: DataFrame) -> DataFrame:
    """(id, words, fp) of the distinct texts of rows that share an id."""

    def run(batches):
        for batch in batches:
            prints = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(prints)], names=["id", "words", "fp"])

    return rows.select("id", "words").distinct().mapInArrow(run, "id long, words string, fp long")
