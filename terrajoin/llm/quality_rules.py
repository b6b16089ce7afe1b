"""Weak supervision of document quality.

Rules vote good (1), bad (-1) or abstain (0). Expectation-maximisation over the counts of vote patterns of all documents
estimates how accurate each rule is, and the posterior probability of "good" decides.

Nulls and empty texts have no words and fail the base rule. Repeated rows are judged alike, one by one; a posterior equal
to the threshold is kept. Very long texts are measured whole. An empty table gives an empty result. Other columns are
ignored.
"""

from __future__ import annotations

import math
import string
from collections import Counter
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_docs, stash, texts

#: Fixed values of the base rule.
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\r\x0b\x0c"
RULES = ("symbols", "repeats", "dup_lines", "capitals", "word_length", "sentence_ends", "shouting", "variety", "symbol_words", "punctuation", "letters")
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
_PUNCTUATION = string.punctuation.encode()
_LETTERS = string.ascii_letters.encode() + bytes(range(128, 256))
SCHEMA = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", " + ", ".join(f"v_{r} int" for r in RULES)


def repeated_words(words: list) -> int:
    """Words inside three-word windows that occur twice or more."""
    if len(words) < 4:
        return 0
    windows = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(windows)) == len(windows):
        return 0
    seen, covered, end = Counter(windows), 0, 0
    for i, window in enumerate(windows):
        if seen[window] > 1:
            covered += i + 3 - max(i, end)
            end = i + 3
    return covered


def vote(value: float, good: float, bad: float) -> int:
    """Good on one side of ``good``, bad beyond ``bad``, else abstain; ``good < bad`` means small values are good."""
    if good < bad:
        return 1 if value <= good else -1 if value >= bad else 0
    return 1 if value >= good else -1 if value <= bad else 0


def measure(text: str | None) -> tuple:
    """Base counts and votes of one whole text."""
    text = text or ""
    raw = text.encode()
    words = raw.split()
    n = len(words)
    if not n:
        return (0, 0, 0, 0, 0, *[0] * len(RULES))
    chars = len(text) - sum(text.count(c) for c in SPACES)
    symbols = sum(text.count(c) for c in SYMBOLS)
    lines = [x for x in text.split("\n") if x.strip(SPACES)]
    dup = len(lines) - len(set(lines))
    repeats = repeated_words(words)
    capitals = sum(w.isupper() and len(w) > 2 for w in words)
    long_words = sum(len(w) > 2 for w in words)
    ends = sum(x.rstrip(SPACES)[-1] in ".!?:;\"'”»)" for x in lines)
    votes = (
        vote(symbols / chars, 0.01, 0.06),
        vote(repeats / n, 0.1, 0.4),
        vote(dup / len(lines), 0.1, 0.6) if len(lines) > 3 else 0,
        vote(capitals / max(long_words, 1), 0.1, 0.5) if long_words > 9 else 0,
        1 if 3 <= chars / n <= 9 else -1 if not 2 <= chars / n <= 14 else 0,
        vote(ends / len(lines), 0.5, 0.05),
        vote(text.count("!!") / n, 0.01, 0.1),
        vote(len(set(words)) / n, 0.3, 0.1) if n >= 50 else 0,
        vote(symbols / n, 0.05, 0.2),
        vote((len(raw) - len(raw.translate(None, _PUNCTUATION))) / n, 0.3, 0.45),
        vote((len(raw) - len(raw.translate(None, _LETTERS))) / sum(map(len, words)), 0.93, 0.9),
    )
    return (n, chars, symbols, dup, repeats, *votes)


def _kernel(ids: list, docs: list) -> dict[str, list]:
    rows = list(map(measure, docs))
    names = (*COUNTS, *(f"v_{r}" for r in RULES))
    return {"doc_id": ids} | {c: [r[i] for r in rows] for i, c in enumerate(names)}


#: What a rule is expected to say (bad, abstain, good) of good and of bad documents, and the weight of that expectation
#: as a part of the corpus. It keeps "bad" from turning into any other frequent pattern that the votes may hold.
START = ((0.002, 0.198, 0.8), (0.35, 0.1, 0.55))
WEIGHT = 0.5
Rates = list[tuple[tuple[float, float, float], tuple[float, float, float]]]


def fit(patterns: list[tuple[tuple[int, ...], int]], rounds: int = 60, prior: float = 0.85) -> tuple[float, Rates]:
    """Prior of "good" and each rule's rates, by expectation-maximisation over (votes, number of documents).

    A rule's accuracy is kept apart for the two kinds of documents: rules that each know one kind of junk are right
    nearly always when they vote bad, and say little when they vote good.
    """
    rates: Rates = [START] * len(RULES)
    total = sum(n for _, n in patterns)
    if not total:
        return prior, rates
    weight, expected = WEIGHT * total, prior
    for _ in range(rounds):
        good = weight * expected
        counts = [[[weight * r for r in kind] for kind in rule] for rule in [START] * len(RULES)]
        known = weights(rates)
        for votes, n in patterns:
            p = posterior(votes, prior, known)
            good += n * p
            for j, v in enumerate(votes):
                counts[j][0][v + 1] += n * p
                counts[j][1][v + 1] += n * (1 - p)
        prior = min(max(good / (total + weight), 0.02), 0.98)
        rates = [tuple(tuple(c / sum(kind) for c in kind) for kind in rule) for rule in counts]
    return prior, rates


def weights(rates: Rates) -> list[tuple[float, float, float]]:
    """Log-odds that a vote of each rule (bad, abstain, good) adds."""
    return [tuple(math.log(g / b) for g, b in zip(*rule, strict=True)) for rule in rates]


def posterior(votes: tuple[int, ...], prior: float, known: list[tuple[float, float, float]]) -> float:
    """Probability of "good" by the votes' weights."""
    z = math.log(prior / (1 - prior)) + sum(w[v + 1] for v, w in zip(votes, known, strict=True))
    return 1 / (1 + math.exp(-max(-700.0, min(700.0, z))))


def quality_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """Counts, votes, posterior and verdict of every document.

    The rates are learnt from the documents that pass the base rule. The texts are read once; the counts are stored in the shared folder for the two passes. What the driver gets is
    one count for each distinct pattern of votes, at most ``3 ** len(RULES)`` rows whatever the corpus.
    """
    measured = stash(map_docs(texts(docs, id_col, text_col), _kernel, SCHEMA), "votes")
    columns = [f"v_{r}" for r in RULES]
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    patterns = [(tuple(r)[:-1], r[-1]) for r in measured.where(~failed).groupBy(*columns).count().collect()]
    prior, rates = fit(patterns)
    terms = [F.when(F.col(c) == -1, w[0]).when(F.col(c) == 0, w[1]).otherwise(w[2]) for c, w in zip(columns, weights(rates), strict=True)]
    z = reduce(lambda a, b: a + b, terms, F.lit(math.log(prior / (1 - prior))))
    return (
        measured.withColumn("base_failed", failed)
        .withColumn("p_good", 1 / (1 + F.exp(-z)))
        .withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= threshold))
    )
