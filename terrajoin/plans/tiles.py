"""Tiles: the leaves of a quadtree over a point set, planned from counts.

Spark counts the points of each cell of a fine grid and rolls the counts up by levels; a node is split where it holds
more than a tile should. What the driver gets are the split nodes only: about the number of tiles, whose bound is
checked. A tile's number is its level and its Morton code in one integer.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Points that a tile should hold, levels at most, and split nodes that may go to the driver and the executors.
TILE_POINTS, MAX_LEVEL, MAX_NODES = 1000, 16, 4_000_000


@dataclass(frozen=True)
class Tiles:
    """Split nodes as sorted integers (level in the top bits) over a box."""

    box: tuple[float, float, float, float]
    split: np.ndarray

    def node_box(self, level: int, ix: np.ndarray, iy: np.ndarray) -> np.ndarray:
        x0, y0, x1, y1 = self.box
        w, h = (x1 - x0) / (1 << level), (y1 - y0) / (1 << level)
        return np.stack([x0 + ix * w, y0 + iy * h, x0 + (ix + 1) * w, y0 + (iy + 1) * h], axis=-1)

    def route(self, boxes: np.ndarray, margin: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
        """(row, tile) for every tile whose box, widened by ``margin`` of its side, a row's box touches."""
        rows, ix, iy = np.arange(len(boxes)), np.zeros(len(boxes), np.int64), np.zeros(len(boxes), np.int64)
        out_rows, out_tiles = [], []
        for level in range(MAX_LEVEL + 1):
            if not len(rows):
                break
            code = node_code(level, ix, iy)
            at = np.minimum(np.searchsorted(self.split, code), max(len(self.split) - 1, 0))
            is_split = self.split[at] == code if len(self.split) else np.zeros(len(code), bool)
            out_rows.append(rows[~is_split])
            out_tiles.append(code[~is_split])
            rows, ix, iy = rows[is_split], ix[is_split], iy[is_split]
            parts = []
            for dx in (0, 1):
                for dy in (0, 1):
                    cx, cy = 2 * ix + dx, 2 * iy + dy
                    b = self.node_box(level + 1, cx, cy)
                    m = margin * (b[:, 2:] - b[:, :2])
                    q = boxes[rows]
                    hit = (q[:, 0] <= b[:, 2] + m[:, 0]) & (q[:, 2] >= b[:, 0] - m[:, 0]) & (q[:, 1] <= b[:, 3] + m[:, 1]) & (q[:, 3] >= b[:, 1] - m[:, 1])
                    parts.append((rows[hit], cx[hit], cy[hit]))
            rows, ix, iy = (np.concatenate([p[i] for p in parts]) for i in range(3))
        if not out_rows:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        return np.concatenate(out_rows), np.concatenate(out_tiles)

    def home(self, xy: np.ndarray) -> np.ndarray:
        """The one tile of each point; upper sides belong to the next tile, the box's own sides to the last one."""
        x0, y0, x1, y1 = self.box
        fx = np.clip((xy[:, 0] - x0) / (x1 - x0), 0, 1)
        fy = np.clip((xy[:, 1] - y0) / (y1 - y0), 0, 1)
        out, open_ = np.zeros(len(xy), np.int64), np.arange(len(xy))
        for level in range(MAX_LEVEL + 1):
            n = 1 << level
            ix, iy = np.minimum((fx[open_] * n).astype(np.int64), n - 1), np.minimum((fy[open_] * n).astype(np.int64), n - 1)
            code = node_code(level, ix, iy)
            at = np.minimum(np.searchsorted(self.split, code), max(len(self.split) - 1, 0))
            is_split = self.split[at] == code if len(self.split) else np.zeros(len(code), bool)
            out[open_] = code
            open_ = open_[is_split]
        return out

    @property
    def leaves(self) -> int:
        """Number of tiles: each split node puts four in the place of one."""
        return 3 * len(self.split) + 1

    def tile_box(self, tile: int, margin: float = 0.0) -> tuple[float, float, float, float]:
        level, ix, iy = decode(tile)
        x0, y0, x1, y1 = self.node_box(level, np.array(ix), np.array(iy))
        mx, my = margin * (x1 - x0), margin * (y1 - y0)
        return x0 - mx, y0 - my, x1 + mx, y1 + my


def spread_bits(v: np.ndarray) -> np.ndarray:
    v = v.astype(np.int64)
    for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        v = (v | (v << shift)) & mask
    return v


def node_code(level: int, ix: np.ndarray, iy: np.ndarray) -> np.ndarray:
    return (np.int64(level) << 40) | spread_bits(ix) | (spread_bits(iy) << 1)


def decode(tile: int) -> tuple[int, int, int]:
    level, m = tile >> 40, tile & ((1 << 40) - 1)
    ix = sum(((m >> (2 * k)) & 1) << k for k in range(20))
    iy = sum(((m >> (2 * k + 1)) & 1) << k for k in range(20))
    return level, ix, iy


def plan(sites: DataFrame, box: tuple[float, float, float, float], tile_points: int = TILE_POINTS, max_level: int = MAX_LEVEL) -> Tiles:
    """Count by fine cells, roll up, and keep the nodes that hold more than ``tile_points``."""
    x0, y0, x1, y1 = box
    n = 1 << max_level
    cell = lambda c, lo, hi: F.least(F.floor((F.col(c) - lo) / (hi - lo) * n), F.lit(n - 1)).cast("long")
    fine = sites.select(cell("x", x0, x1).alias("cx"), cell("y", y0, y1).alias("cy")).groupBy("cx", "cy").agg(F.count("*").alias("n"))
    levels = F.explode(F.sequence(F.lit(0), F.lit(max_level - 1))).alias("level")
    up = fine.select("cx", "cy", "n", levels)
    nodes = up.groupBy("level", F.expr(f"shiftright(cx, {max_level} - level)").alias("ix"), F.expr(f"shiftright(cy, {max_level} - level)").alias("iy")).agg(F.sum("n").alias("n")).where(F.col("n") > tile_points)
    got = nodes.select("level", "ix", "iy").limit(MAX_NODES + 1).collect()
    if len(got) > MAX_NODES:
        raise ValueError(f"more than {MAX_NODES} tiles; use larger ones")
    rows = np.array([tuple(r) for r in got], np.int64).reshape(-1, 3)
    return Tiles(box, balanced(rows))


def balanced(split: np.ndarray) -> np.ndarray:
    """Codes of split nodes (level, ix, iy), with more nodes split so that tiles side by side differ by one level at most.

    A tile's margin then meets few and not much smaller tiles, so the points that come with it are bounded by a tile's
    points, also where a dense place lies beside an empty one. The number of tiles grows by a constant factor at most.
    """
    codes = []
    nodes = {level: split[split[:, 0] == level, 1:] for level in set(split[:, 0].tolist())}
    for level in range(max(nodes, default=-1), -1, -1):
        here = np.unique(nodes.get(level, np.empty((0, 2), np.int64)), axis=0)
        if not len(here):
            continue
        codes.append(node_code(level, here[:, 0], here[:, 1]))
        if level:
            around = np.concatenate([here + np.array([dx, dy]) for dx in (-1, 0, 1) for dy in (-1, 0, 1)])
            around = around[((around >= 0) & (around < (1 << level))).all(axis=1)] >> 1
            nodes[level - 1] = np.concatenate([nodes.get(level - 1, np.empty((0, 2), np.int64)), around])
    return np.sort(np.concatenate(codes)) if codes else np.empty(0, np.int64)
