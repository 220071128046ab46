"""Python kernels of toxicity scoring: token counts, segment search, calibration."""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa

TOKEN = re.compile(r"\w+")


def tokens(text: str | None) -> list[str]:
    return TOKEN.findall((text or "").lower())


#: Lengths of the stems that a word backs off to, longest first.
STEMS = (6, 5, 4)


def units(word: str) -> list[str]:
    """What a word is counted as: itself, and its stems."""
    return ["=" + word, *("^" + word[:n] for n in STEMS if len(word) > n)]


class Scores(dict):
    """word -> score: that of the longest unit which speaks, or the default. Remembers words, up to a bound."""

    LIMIT = 200_000

    def __init__(self, table: dict, default: float, shift: float = 0.0):
        super().__init__()
        self.table, self.default, self.shift = table, default, shift

    def __missing__(self, word: str) -> float:
        if len(self) >= self.LIMIT:
            self.clear()
        value = next((self.table[u] for u in units(word) if u in self.table), self.default) - self.shift
        self[word] = value
        return value


def count_tokens(batches):
    """(text, toxic) -> (token, n0, n1): documents of each label that hold the unit, summed over the batch.

    Documents count, not occurrences: a word that junk repeats a hundred times is one piece of evidence.
    """
    for batch in batches:
        words = (Counter(), Counter())
        stems = (Counter(), Counter())
        for text, toxic in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist()):
            held = set(tokens(text))
            words[1 if toxic else 0].update(held)
            stems[1 if toxic else 0].update({(n, w[:n]) for n in STEMS for w in held if len(w) > n})
        seen = tuple({"=" + w: n for w, n in words[k].items()} | {"^" + w: n for (_, w), n in stems[k].items()} for k in (0, 1))
        names = [*seen[1], *(u for u in seen[0] if u not in seen[1])]
        for at in range(0, len(names), 100_000):
            part = names[at : at + 100_000]
            yield pa.RecordBatch.from_arrays(
                [pa.array(part, pa.string()), pa.array([seen[0].get(n, 0) for n in part], pa.int64()), pa.array([seen[1].get(n, 0) for n in part], pa.int64())],
                names=["token", "n0", "n1"],
            )


def score_histogram(model: dict):
    """Texts -> (bin, n): how often words score what, in tenths."""

    def run(batches):
        scores = Scores(model["scores"], model["default"])
        for batch in batches:
            seen: Counter = Counter()
            for text in batch.column("text").to_pylist():
                values = np.array([scores[w] for w in tokens(text)])
                seen.update(dict(zip(*(x.tolist() for x in np.unique(np.round(values * 10).astype(int), return_counts=True)))))
            yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int32()), pa.array(list(seen.values()), pa.int64())], names=["bin", "n"])

    return run


def segments(values: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end, score) of a score sequence, in one pass and linear time.

    Only runs around positive scores can begin or end a segment, so the pass goes over those; what lies between is
    its prefix sum. Candidates are kept with the prefix sums at their ends and a link to the nearest earlier one that
    starts lower: a candidate that a link skips is never looked at again.
    """
    total = np.concatenate([[0.0], np.cumsum(values)])
    at = np.flatnonzero(values > 0)
    start, end, low, high, lower = [], [], [], [], []
    for a, lo, hi in zip(at.tolist(), total[at].tolist(), total[at + 1].tolist()):
        b, j = a + 1, len(low) - 1
        while True:
            while j >= 0 and low[j] >= lo:
                j = lower[j]
            if j < 0 or high[j] >= hi:
                break
            # the part reaches higher than candidate j: with all between they are one
            a, lo, before = start[j], low[j], lower[j]
            for column in (start, end, low, high, lower):
                del column[j:]
            j = before
        for column, value in zip((start, end, low, high, lower), (a, b, lo, hi, j)):
            column.append(value)
    return [(a, b, hi - lo) for a, b, lo, hi in zip(start, end, low, high)]


def best_segments(model: dict):
    """Texts -> (best, n): score of the highest segment and number of tokens, of texts that have one."""

    def run(batches):
        scores = Scores(model["scores"], model["default"], model["shift"])
        for batch in batches:
            rows = []
            for text in batch.column("text").to_pylist():
                words = tokens(text)
                found = segments(np.array([scores[w] for w in words])) if words else []
                if found:
                    rows.append((max(s for _, _, s in found), len(words)))
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.float64()), pa.array([r[1] for r in rows], pa.int64())], names=["best", "n"])

    return run


def fit_extremes(best: np.ndarray, n: np.ndarray, lam: float) -> float:
    """K of clean texts: lambda * best - ln n has a Gumbel law around ln K, whose median lies -ln ln 2 above. The
    median does not mind the few texts that are not clean after all."""
    if not len(best):
        return 0.1
    return float(np.exp(np.clip(np.median(lam * best - np.log(n)) + np.log(np.log(2)), -14, 4)))


def features(text: str | None, model: dict, scores: Scores) -> tuple[float, int, float, int, int]:
    """(evidence, significant passages, best score, its start token, its end token).

    Evidence is the extreme-value statistic lambda * S - ln(K n) of the best segment: minus the log of the expected
    number of segments as good in n background tokens.
    """
    words = tokens(text)
    if not words:
        return -model["floor"], 0, 0.0, 0, 0
    found = segments(np.array([scores[w] for w in words]))
    if not found:
        return -model["floor"], 0, 0.0, 0, 0
    a, b, best = max(found, key=lambda s: s[2])
    offset = np.log(model["K"] * len(words))
    sure = sum(model["lambda"] * s - offset >= model["significant"] for _, _, s in found)
    return float(model["lambda"] * best - offset), sure, best, a, b


def scored(model: dict):
    def run(batches):
        scores = Scores(model["scores"], model["default"], model["shift"])
        for batch in batches:
            rows = [features(t, model, scores) for t in batch.column("text").to_pylist()]
            ev = np.array([r[0] for r in rows], np.float64)
            p = np.interp(design(ev, np.array([r[1] for r in rows], np.float64)) @ np.array(model["beta"]), *model["knots"])
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(ev), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.float64()), pa.array([r[3] for r in rows], pa.int32()), pa.array([r[4] for r in rows], pa.int32()), pa.array(p, pa.float64())],
                names=["doc_id", "evidence", "passages", "best", "start", "end", "score"],
            )

    return run


def decay(values: np.ndarray, weights: np.ndarray) -> float:
    """lambda > 0 with sum w exp(lambda v) = 1: how fast the chance of a high segment falls with its score."""
    w = weights / weights.sum()
    lo, hi = 0.0, 1.0
    f = lambda x: float((w * np.exp(x * values)).sum()) - 1
    while f(hi) < 0 and hi < 1e6:
        lo, hi = hi, hi * 2
    if lo == 0.0:
        lo = 1e-9
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    return (lo + hi) / 2


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3) -> np.ndarray:
    """Newton steps on a ridge-penalised logistic; x has a constant column."""
    beta = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        grad = x.T @ (y - p) - ridge * len(y) * beta * 1e-2
        hess = (x * (p * (1 - p))[:, None]).T @ x + np.eye(x.shape[1]) * (ridge * len(y) * 1e-2 + 1e-9)
        step = np.linalg.solve(hess, grad)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    return beta


def design(evidence: np.ndarray, passages: np.ndarray) -> np.ndarray:
    return np.column_stack([np.ones(len(evidence)), np.clip(evidence, -6, 12), np.minimum(passages, 5)])


def fit_isotonic(x: np.ndarray, y: np.ndarray, prior: float = 1.0) -> tuple[list[float], list[float]]:
    """Knots (x, p) of the best non-decreasing fit: neighbouring blocks that fall are pooled.

    Each block is smoothed towards the whole by `prior` rows, so that a block of few rows does not claim certainty.
    """
    order = np.argsort(x, kind="stable")
    xs, first = np.unique(x[order], return_index=True)
    sums, sizes = np.add.reduceat(y[order], first), np.diff(np.append(first, len(x)))
    blocks: list[list[float]] = []
    for v, s, n in zip(xs.tolist(), sums.tolist(), sizes.tolist()):
        blocks.append([v, v, s, n])
        while len(blocks) > 1 and blocks[-2][2] * blocks[-1][3] >= blocks[-1][2] * blocks[-2][3]:
            _, hi, s2, n2 = blocks.pop()
            blocks[-1] = [blocks[-1][0], hi, blocks[-1][2] + s2, blocks[-1][3] + n2]
    mean = float(y.mean())
    knots = [(v, (s + prior * mean) / (n + prior)) for lo, hi, s, n in blocks for v in ((lo, hi) if hi > lo else (lo,))]
    return [k[0] for k in knots], np.maximum.accumulate([k[1] for k in knots]).tolist()


def clean(model: dict, threshold: float):
    """Whole rows whose score is below the threshold; the score goes by the column named text."""

    def run(batches):
        scores = Scores(model["scores"], model["default"], model["shift"])
        for batch in batches:
            rows = [features(t, model, scores) for t in batch.column("text").to_pylist()]
            x = design(np.array([r[0] for r in rows], np.float64), np.array([r[1] for r in rows], np.float64))
            yield batch.filter(pa.array(np.interp(x @ np.array(model["beta"]), *model["knots"]) < threshold))

    return run
