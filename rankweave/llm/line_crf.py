"""A linear-chain conditional random field over the lines of a text, with two states.

Plain numpy, exact: forward-backward for marginals and gradients, Viterbi for the best labels. Texts
of a batch run side by side, longest first, so a step costs one vector operation over those texts that still have a line;
memory is a few numbers a line.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np

#: Characters that prose hardly uses.
SYMBOLS = b"#*$%&|<>"
_UPPER = bytes(range(65, 91))
_LETTERS = _UPPER + bytes(range(97, 123)) + bytes(range(128, 256))
_DIGITS = b"0123456789"
_MARKS = b"!?~^=_"
_ENDS = (46, 44, 33, 63, 58, 59, 34, 41)
_LINK = re.compile(rb"https?:|www\.|@|\.com|\.org")
OWN = ("long", "words", "mean_word", "symbols", "upper", "digits", "marks", "distinct", "ends", "seen", "link", "short", "piped", "tagged", "echo")
#: Features of the line itself, of the line before and of the line after, and a constant.
FEATURES = len(OWN) * 3 + 1


def lines_of(text: bytes) -> list[bytes]:
    """The lines that hold a word."""
    return [x for x in text.split(b"\n") if x.strip()]


def own_features(lines: list[bytes]) -> np.ndarray:
    """(lines, OWN): each in 0..1 or so."""
    seen: set[bytes] = set()
    rows = []
    for line in lines:
        n, words = len(line), line.split()
        k = len(words)
        letters = n - len(line.translate(None, _LETTERS)) or 1
        symbols = n - len(line.translate(None, SYMBOLS))
        marks = n - len(line.translate(None, _MARKS))
        rows.append(
            (
                math.log1p(n) / 8,
                math.log1p(k) / 6,
                min(2.0, (n - k + 1) / k / 8),
                min(1.0, 5 * symbols / n),
                (n - len(line.translate(None, _UPPER))) / letters,
                (n - len(line.translate(None, _DIGITS))) / n,
                min(1.0, 5 * marks / n),
                len(set(words)) / k,
                float(line.rstrip()[-1] in _ENDS),
                float(line in seen),
                float(_LINK.search(line) is not None),
                float(k < 4),
                min(1.0, 3 * line.count(b"|") / k),
                min(1.0, symbols / k),
                sum(map(bytes.__eq__, words, words[1:])) / k,
            )
        )
        seen.add(line)
    return np.array(rows, np.float64).reshape(-1, len(OWN))


def features(lines: list[bytes]) -> np.ndarray:
    """Own features beside those of both neighbours (zero where there is none), and a constant."""
    own = own_features(lines)
    none = np.zeros((1, len(OWN)))
    return np.hstack([own, np.vstack([none, own[:-1]])[: len(own)], np.vstack([own[1:], none])[: len(own)], np.ones((len(own), 1))])


@dataclass
class LineCrf:
    """State 1 has emission ``x @ weights`` over state 0; ``links[a, b]`` scores b after a."""

    weights: np.ndarray
    links: np.ndarray

    def emissions(self, x: np.ndarray) -> np.ndarray:
        e = np.zeros((len(x), 2))
        e[:, 1] = x @ self.weights
        return e


def _schedule(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts longest first, where each starts among all lines, and how many still have a line at each step."""
    order = np.argsort(-sizes, kind="stable")
    starts = (np.cumsum(sizes) - sizes)[order]
    most = int(sizes.max(initial=0))
    alive = len(sizes) - np.searchsorted(np.sort(sizes), np.arange(most), side="right")
    return order, starts, alive


def _logsum(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.logaddexp(a, b)


def marginals(e: np.ndarray, links: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(P(state 1) by line, expected link counts, log partition of each text)."""
    order, starts, alive = _schedule(sizes)
    forward, backward = e.copy(), np.zeros_like(e)
    for t in range(1, len(alive)):
        at = starts[: alive[t]] + t
        p = forward[at - 1]
        for b in (0, 1):
            forward[at, b] += _logsum(p[:, 0] + links[0, b], p[:, 1] + links[1, b])
    for t in range(len(alive) - 2, -1, -1):
        at = starts[: alive[t + 1]] + t
        q = backward[at + 1] + e[at + 1]
        for a in (0, 1):
            backward[at, a] = _logsum(q[:, 0] + links[a, 0], q[:, 1] + links[a, 1])
    full = forward + backward
    total = _logsum(full[:, 0], full[:, 1])
    first = np.zeros(len(e), bool)
    first[(np.cumsum(sizes) - sizes)[sizes > 0]] = True
    later = np.flatnonzero(~first)
    pairs = np.zeros((2, 2))
    for a in (0, 1):
        for b in (0, 1):
            pairs[a, b] = np.exp(forward[later - 1, a] + links[a, b] + e[later, b] + backward[later, b] - total[later]).sum()
    z = np.zeros(len(sizes))
    z[sizes > 0] = total[first]
    return np.exp(full[:, 1] - total), pairs, z


def best_labels(e: np.ndarray, links: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Viterbi: the likeliest labels of each text, 0 on ties."""
    _, starts, alive = _schedule(sizes)
    score, back = e.copy(), np.zeros(e.shape, np.int8)
    for t in range(1, len(alive)):
        at = starts[: alive[t]] + t
        p = score[at - 1]
        for b in (0, 1):
            from0, from1 = p[:, 0] + links[0, b], p[:, 1] + links[1, b]
            back[at, b] = from1 > from0
            score[at, b] += np.maximum(from0, from1)
    labels = np.zeros(len(e), np.int8)
    for t in range(len(alive) - 1, -1, -1):
        ends = slice(alive[t + 1] if t + 1 < len(alive) else 0, alive[t])
        last = starts[ends] + t
        labels[last] = score[last, 1] > score[last, 0]
        if t + 1 < len(alive):
            at = starts[: alive[t + 1]] + t
            labels[at] = back[at + 1, labels[at + 1]]
    return labels


def fit(x: np.ndarray, y: np.ndarray, sizes: np.ndarray, ridge: float = 1e-3, steps: int = 200, rate: float = 0.1) -> LineCrf:
    """Maximum likelihood with a ridge, by Adam over the whole sample; y by line."""
    weights, links = np.zeros(x.shape[1]), np.zeros((2, 2))
    first = np.zeros(len(x), bool)
    first[(np.cumsum(sizes) - sizes)[sizes > 0]] = True
    later = np.flatnonzero(~first)
    seen = np.zeros((2, 2))
    np.add.at(seen, (y[later - 1], y[later]), 1.0)
    n = max(1, len(x))
    size = x.shape[1] + 4
    m, v = np.zeros(size), np.zeros(size)
    for step in range(1, steps + 1):
        model = LineCrf(weights, links)
        p, pairs, _ = marginals(model.emissions(x), links, sizes)
        g = np.concatenate([x.T @ (p - y) / n + ridge * weights, ((pairs - seen) / n + ridge * links).ravel()])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        weights, links = weights - move[:-4], links - move[-4:].reshape(2, 2)
    return LineCrf(weights, links)
