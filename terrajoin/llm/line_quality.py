"""Quality of documents from a linear-chain conditional random field over their lines.

Every line is good or bad. What speaks for a line are features of itself and of the lines beside it; the chain adds
what speaks for staying good or staying bad. The marginal of each line comes from a forward and a backward pass, and a
document's score is the mean of its lines' marginals, each weighted with its length.

The weights are fitted on the driver to a bounded sample of labelled rows (``FIT_ROWS`` at most on the average), whose
lines carry their document's label. Ids, languages, sources and labels are no features.

Nulls, empty texts and texts without words have one empty line, so they get the score of an empty line. Rows of labels
without a label are left out; several labels of a document count as the largest, and of several rows of a labelled
document the least text is read. Without labels of both kinds every score is one half. A score of exactly one half counts
as good, a line's as well. Repeated rows are scored alike. Very long texts are scored whole, line by line. An empty table
gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import string
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_docs, map_rows, texts

#: Labelled documents that the fit reads, and the longest text it takes.
FIT_ROWS = 3_000
FIT_CHARS = 200_000
SYMBOLS = b"#*$%&|<>{}[]~^_=\\"
UPPER, LOWER, DIGITS = string.ascii_uppercase.encode(), string.ascii_lowercase.encode(), string.digits.encode()
ENDS = tuple(b".!?:;\"')")
WIDTH = 15


def line_features(line: bytes, seen: set) -> tuple:
    """Features of one line, between 0 and 1."""
    words = line.split()
    n, size = len(words), len(line)
    if not n:
        return (1.0, *[0.0] * (WIDTH - 1))
    upper, lower = size - len(line.translate(None, UPPER)), size - len(line.translate(None, LOWER))
    again = line in seen
    seen.add(line)
    return (
        0.0,
        min(size, 400) / 400,
        min(1.0, 4 * (size - len(line.translate(None, SYMBOLS))) / size),
        upper / (upper + lower + 4),
        min(1.0, line.count(b"!") / n),
        min(1.0, 2 * line.count(b"|") / n),
        sum(map(bytes.__eq__, words, words[1:])) / n,
        1 - len(set(words)) / n if n > 7 else 0.0,
        min(1.0, (size - n) / n / 16),
        float(line.rstrip()[-1] in ENDS),
        min(1.0, 3 * (size - len(line.translate(None, DIGITS))) / size),
        float(again and n > 2),
        float(line.lstrip()[0] in UPPER),
        float(n < 4),
        float(max(map(len, words)) > 40),
    )


def lines_of(text: str | None) -> list[bytes]:
    return [x for x in (text or "").encode().split(b"\n") if x.strip()] or [b""]


def features(docs: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Line features with the neighbours' beside them, line lengths, and the first line of each document."""
    rows, size, first = [], [], [0]
    for text in docs:
        seen: set = set()
        for line in lines_of(text):
            rows.append(line_features(line, seen))
            size.append(len(line) + 1)
        first.append(len(rows))
    own, first = np.array(rows, np.float32).reshape(-1, WIDTH), np.array(first)
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    before[first[:-1]] = 0
    after[first[1:] - 1] = 0
    return np.hstack([own, before, after, np.ones((len(own), 1), np.float32)]), np.array(size, float), first


def chains(first: np.ndarray, cells: int = 1 << 18):
    """Groups of documents with similar numbers of lines, each as a padded matrix of line numbers and its mask."""
    count = np.diff(first)
    order, at = np.argsort(count, kind="stable"), 0
    while at < len(order):
        end = at + 1
        while end < len(order) and (end + 1 - at) * count[order[end]] <= cells:
            end += 1
        docs = order[at:end]
        step = np.arange(count[docs].max())
        mask = step[None, :] < count[docs][:, None]
        yield docs, np.where(mask, first[docs][:, None] + step[None, :], 0), mask
        at = end


def log1pexp(x: np.ndarray) -> np.ndarray:
    return np.logaddexp(0, x)


def marginals(evidence: np.ndarray, mask: np.ndarray, stay: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Marginal log-odds of "good" by line, and the log-odds of what comes before, at and after it.

    With two states a message is one number, the log-odds it passes on. ``stay`` holds the weights of staying bad and
    of staying good.
    """
    bad, good = stay
    pass_on = lambda x: log1pexp(x + good) - np.logaddexp(x, bad)
    n = evidence.shape[1]
    before, after = np.zeros_like(evidence), np.zeros_like(evidence)
    for t in range(1, n):
        before[:, t] = pass_on(before[:, t - 1] + evidence[:, t - 1])
    for t in range(n - 2, -1, -1):
        after[:, t] = np.where(mask[:, t + 1], pass_on(after[:, t + 1] + evidence[:, t + 1]), 0.0)
    return before + evidence + after, before, evidence, after


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


def fit(docs: list, labels: np.ndarray, rounds: int = 80, decay: float = 2e-4) -> tuple[np.ndarray, np.ndarray]:
    """Line weights and stay weights by gradient ascent (Adam) on the mean log-likelihood of the documents' lines."""
    x, _, first = features(docs)
    groups = [(d, i, m) for d, i, m in chains(first)]
    theta = np.zeros(x.shape[1] + 2)
    mean, square = np.zeros_like(theta), np.zeros_like(theta)
    total = max(1, len(docs))
    for k in range(1, rounds + 1):
        slope = -decay * theta
        for d, i, m in groups:
            y = np.broadcast_to(labels[d][:, None], m.shape)
            e = np.where(m, x[i] @ theta[:-2], 0.0)
            odds, before, _, after = marginals(e, m, theta[-2:])
            weight = m / m.sum(axis=1, keepdims=True) / total  # a document counts once, however many lines it has
            slope[:-2] += np.tensordot(weight * (y - sigmoid(odds)), x[i], ((0, 1), (0, 1)))
            if m.shape[1] > 1:
                left, right, pair = (before + e)[:, :-1], (e + after)[:, 1:], weight[:, 1:]
                z = np.stack([np.full_like(left, theta[-2]), left, right, left + right + theta[-1]])
                p = np.exp(z - np.logaddexp.reduce(z, axis=0))
                slope[-2] += (pair * ((1 - y[:, 1:]) - p[0])).sum()
                slope[-1] += (pair * (y[:, 1:] - p[3])).sum()
        mean, square = 0.9 * mean + 0.1 * slope, 0.99 * square + 0.01 * slope**2
        theta += 0.1 * (mean / (1 - 0.9**k)) / (np.sqrt(square / (1 - 0.99**k)) + 1e-8)
        theta[-2:] = theta[-2:].clip(-1, 3)
    return theta[:-2], theta[-2:]


def lines_in_blocks(docs: list, counts: list[int], block: int = 4096):
    """Line features of all documents, ``block`` lines at a time, and the lines' lengths; ``counts`` gets the number of
    lines of each document."""
    rows, size = [], []
    for text in docs:
        seen: set = set()
        n = 0
        for line in lines_of(text):
            rows.append(line_features(line, seen))
            size.append(len(line) + 1)
            n += 1
            if len(rows) == block:
                yield np.array(rows, np.float32), size
                rows, size = [], []
        counts.append(n)
    if rows:
        yield np.array(rows, np.float32), size


def scores(docs: list, weights: np.ndarray, stay: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Length-weighted mean marginal of each document, and how many of its lines are likelier bad than good. What is kept
    of a line are four numbers, so memory follows the text and not its number of lines."""
    counts: list[int] = []
    parts = [(x @ weights[:-1].reshape(3, WIDTH).T, np.array(n, float)) for x, n in lines_in_blocks(docs, counts)]
    mine, size = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    first = np.concatenate([[0], np.cumsum(counts)])
    evidence = mine[:, 0] + weights[-1]
    before, after = np.concatenate([[0.0], mine[:-1, 1]]), np.concatenate([mine[1:, 2], [0.0]])
    before[first[:-1]] = 0
    after[first[1:] - 1] = 0
    evidence += before + after
    out, bad = np.empty(len(docs)), np.empty(len(docs), np.int64)
    for d, i, m in chains(first):
        p = sigmoid(marginals(np.where(m, evidence[i], 0.0), m, stay)[0])
        w = np.where(m, size[i], 0.0)
        out[d] = (p * w).sum(axis=1) / w.sum(axis=1)
        bad[d] = (m & (p < 0.5)).sum(axis=1)
    return out, bad


def held_out(doc_id: int | None) -> bool:
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % 3 == 1


def fit_sample(docs: DataFrame, labels: DataFrame, label_col: str = "quality", rows: int = FIT_ROWS) -> tuple[list, np.ndarray]:
    """Texts and labels of a bounded sample of labelled documents that aren't held out, chosen by a hash of the id."""
    told = labels.select(F.col("doc_id").cast("long").alias("id"), F.col(f"`{label_col}`").cast("int").alias("y")).where("y is not null")
    told = told.where(F.pmod(F.crc32(F.col("id").cast("string").cast("binary")), F.lit(3)) != 1).groupBy("id").agg(F.max("y").alias("y"))
    share = min(1.0, rows / max(1, told.count()))
    some = told.where(F.pmod(F.xxhash64("id"), F.lit(1 << 40)) < F.lit(int(share * (1 << 40))))
    got = texts(docs).join(F.broadcast(some), F.col("doc_id") == F.col("id")).where(F.length("text") <= FIT_CHARS)
    got = got.groupBy("doc_id").agg(F.min("text").alias("text"), F.min("y").alias("y")).collect()
    got.sort(key=lambda r: r[0])
    return [r[1] for r in got], np.array([min(1, max(0, r[2])) for r in got], float)


def fit_labels(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Weights fitted to the sample of labelled documents."""
    sample, y = fit_sample(docs, labels)
    return fit(sample, y) if len(set(y.tolist())) > 1 else (np.zeros(3 * WIDTH + 1), np.zeros(2))


def good_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that score one half or more, with all their columns."""
    weights, stay = fit_labels(docs, labels)
    at = docs.columns.index("text")

    def keep(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array(scores(batch.column(at).to_pylist(), weights, stay)[0] >= 0.5))

    return map_rows(docs, keep)


def line_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted and the number of lines labelled bad, for every row."""
    weights, stay = fit_labels(docs, labels)

    def kernel(ids: list, whole: list) -> dict[str, list]:
        s, bad = scores(whole, weights, stay) if whole else (np.empty(0), np.empty(0, int))
        return {"doc_id": ids, "held_out": [held_out(i) for i in ids], "score": s.tolist(), "predicted": (s >= 0.5).astype(int).tolist(), "n_bad_lines": bad.tolist()}

    return map_docs(texts(docs), kernel, "doc_id long, held_out boolean, score double, predicted int, n_bad_lines long")
